"""Exact sizes of group-bys: ground truth and the cost to be avoided."""

from __future__ import annotations

from collections.abc import Sequence
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.tables import literals, scratch
from ..plans.model import CubeSpec, GroupBy, chosen
from . import columnar
from .expansion import canonical, expand_values, expand_wide_hashes, named


def _filled(by_gid: DataFrame, spec: CubeSpec, combos: Sequence[GroupBy] | None) -> DataFrame:
    """All chosen group-bys; the grand total has one row even over no data, as a global aggregate does."""
    return named(by_gid, spec, combos, "size", F.when(F.col("group_by") == "()", 1).otherwise(0).cast("long"))


def by_groupby(flat: DataFrame, spec: CubeSpec, combos: Sequence[GroupBy] | None = None) -> DataFrame:
    """One distinct per group-by, each with its own scan and shuffle."""
    parts = []
    for g in chosen(spec, combos):
        rows = flat.select(*g.columns).distinct() if g.columns else flat.sparkSession.range(0, 1, 1, 1)
        parts.append(rows.agg(F.count("*").alias("size")).select(F.lit(g.gid).alias("gid"), F.lit(g.label).alias("group_by"), "size"))
    return reduce(DataFrame.unionByName, parts)


def by_expansion(flat: DataFrame, spec: CubeSpec, combos: Sequence[GroupBy] | None = None, wide: bool = False, stored: bool = False) -> DataFrame:
    """One scan: rows times lattice, distinct projected rows, counted by group-by.

    ``wide`` compares projected rows by 128 bits of hashes in place of their values, which halves the shuffle of cubes
    with many dimensions. Cubes of many group-bys are then counted by ``columnar.sizes``, exactly and without moving keys; ``stored``
    tells that ``flat`` is a table just read, which need not be written for that.
    """
    if wide and not flat.isStreaming and len(chosen(spec, combos)) >= columnar.LARGE:
        return _filled(columnar.sizes(canonical(flat.select(*spec.columns), spec.columns), spec, combos, stored), spec, combos)
    if wide:
        keys = expand_wide_hashes(flat, spec, combos)
    else:
        keys = expand_values(flat, spec, combos)
    return _filled(keys.distinct().groupBy("gid").agg(F.count("*").alias("size")), spec, combos)


def by_grouping_sets(flat: DataFrame, spec: CubeSpec, combos: Sequence[GroupBy] | None = None) -> DataFrame:
    """Native grouping sets, told apart by ``grouping_id``: one ``Expand`` of every row into every set."""
    groups = chosen(spec, combos)
    used = [c for c in spec.columns if any(c in g.columns for g in groups)]
    if not used:
        return by_groupby(flat, spec, combos)
    sets = [[F.col(c) for c in g.columns] for g in groups]
    grouped = flat.groupingSets(sets, *(F.col(c) for c in used)).agg(F.grouping_id().alias("mask"))
    mask = {g.gid: sum(1 << (len(used) - 1 - i) for i, c in enumerate(used) if c not in g.columns) for g in groups}
    sizes = grouped.groupBy("mask").agg(F.count("*").alias("size"))
    to_gid = literals(flat.sparkSession, list(mask.items()), "gid int, mask long")
    return _filled(to_gid.join(sizes.withColumn("mask", F.col("mask").cast("long")), "mask").select("gid", "size"), spec, combos)


def parent_of(spec: CubeSpec, g: GroupBy, sizes: dict[int, int] | None = None) -> int | None:
    """The group-by from which ``g`` is rolled up: one level finer in one dimension, the smallest if sizes are known.

    None if no level of ``g`` has a child, so that only the data can give it.
    """
    strides, stride = [], 1
    for d in reversed(spec.dims):
        strides.insert(0, stride)
        stride *= len(d.levels) + 1
    options = []
    for d, a, s in zip(spec.dims, g.levels, strides):
        finer = d.children(d.levels[a - 1]) if a else d.tops()
        options += [g.gid + (d.levels.index(x) + 1 - a) * s for x in finer]
    if not options:
        return None
    return min(options, key=lambda o: (sizes or {}).get(o, 0)) if sizes else options[-1]


def by_rollup(flat: DataFrame, spec: CubeSpec) -> DataFrame:
    """Each group-by as a distinct of one a level finer; only those without a finer one read the data.

    Needs levels that determine their parents. The distinct keys read from the data are written below the shared
    folder, so that the group-bys above them start there.
    """
    groups = {g.gid: g for g in spec.groupbys()}
    frames: dict[int, DataFrame] = {}

    def columns(g: GroupBy) -> list[str]:
        """The grouped levels and all that they determine, from which coarser group-bys are taken."""
        return [x for d, a in zip(spec.dims, g.levels) if a for x in d.levels if x == d.levels[a - 1] or x in d.ancestors(d.levels[a - 1])]

    def frame(gid: int) -> DataFrame:
        if gid not in frames:
            up, keep = parent_of(spec, groups[gid]), columns(groups[gid])
            source = canonical(flat, spec.columns) if up is None else frame(up)
            frames[gid] = source.select(*keep).distinct() if keep else flat.sparkSession.range(0, 1, 1, 1)
            if up is None and keep:
                path = scratch(flat.sparkSession, "base-keys")
                frames[gid].write.parquet(path)
                frames[gid] = flat.sparkSession.read.schema(frames[gid].schema).parquet(path)
        return frames[gid]

    parts = [frame(g.gid).agg(F.count("*").alias("size")).select(F.lit(g.gid).alias("gid"), F.lit(g.label).alias("group_by"), "size") for g in groups.values()]
    return reduce(DataFrame.unionByName, parts)
