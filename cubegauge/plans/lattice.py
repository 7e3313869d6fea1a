"""The lattice of group-bys as a DataFrame, and ways to choose a part of it."""

from __future__ import annotations

from collections.abc import Iterable, Sequence
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..sources.tables import literals
from .model import CubeSpec, GroupBy, chosen


def enumerate_groupbys(spark: SparkSession, spec: CubeSpec) -> DataFrame:
    """``gid, group_by, a0..`` for every combination, as a cross product of small level tables."""
    tables = []
    for i, d in enumerate(spec.dims):
        rows = [(0, None), *((k + 1, name) for k, name in enumerate(d.levels))]
        tables.append(literals(spark, rows, f"a{i} int, n{i} string"))
    cross = reduce(lambda x, y: x.crossJoin(y), tables)
    gid = reduce(lambda acc, i: acc * (len(spec.dims[i].levels) + 1) + F.col(f"a{i}"), range(len(spec.dims)), F.lit(0))
    label = F.concat_ws(",", *(f"n{i}" for i in range(len(spec.dims))))
    return cross.select(gid.cast("int").alias("gid"), F.when(label == "", "()").otherwise(label).alias("group_by"), *(f"a{i}" for i in range(len(spec.dims))))


def enumerate_flat(spark: SparkSession, spec: CubeSpec) -> DataFrame:
    """The same for the cube without hierarchies: every subset of the finest levels."""
    return enumerate_groupbys(spark, spec.base_only())


def count(spark: SparkSession, spec: CubeSpec) -> DataFrame:
    """Number of group-bys: the product of levels plus one."""
    sizes = spark.createDataFrame([([len(d.levels) for d in spec.dims],)], "levels array<int>")
    return sizes.select(F.aggregate("levels", F.lit(1).cast("long"), lambda a, h: a * (h + 1)).alias("n"))


def table(spark: SparkSession, spec: CubeSpec, combos: Sequence[GroupBy] | None = None) -> DataFrame:
    """The lattice of the chosen group-bys from literals, ready to be broadcast: its size is that of the declaration."""
    rows = [(g.gid, g.label, *g.levels) for g in chosen(spec, combos)]
    names = ", ".join(f"a{i} int" for i in range(len(spec.dims)))
    return literals(spark, rows, f"gid int, group_by string, {names}")


def subset(spec: CubeSpec, wanted: Iterable[Iterable[str]]) -> list[GroupBy]:
    """The group-bys given as sets of level names; unknown ones raise."""
    by_name = {frozenset(g.columns): g for g in spec.groupbys()}
    return [by_name[frozenset(w)] for w in wanted]


def where(spec: CubeSpec, includes: str | None = None, max_dims: int | None = None, min_dims: int = 0) -> list[GroupBy]:
    """Group-bys that hold a level and use a number of dimensions within bounds."""
    return [
        g for g in spec.groupbys()
        if (includes is None or includes in g.columns) and min_dims <= len(g.columns) <= (len(spec.dims) if max_dims is None else max_dims)
    ]
