"""Building the cube and answering from it."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..sources.tables import literals
from ..plans.model import CubeSpec, GroupBy, chosen


def aggregates(measure: str) -> list:
    m = F.col(measure)
    return [F.sum(m).alias("sum_m"), F.count(m).alias("count_m"), F.min(m).alias("min_m"), F.max(m).alias("max_m"), F.count("*").alias("n_rows")]


def compute(flat: DataFrame, spec: CubeSpec, measure: str, combos: Sequence[GroupBy] | None = None) -> DataFrame:
    """``gid``, level columns (null where not grouped) and distributive aggregates of every chosen group-by."""
    groups = chosen(spec, combos)
    used = [c for c in spec.columns if any(c in g.columns for g in groups)]
    if not used:
        return flat.agg(*aggregates(measure)).select(F.lit(groups[0].gid).alias("gid"), "*")
    sets = [[F.col(c) for c in g.columns] for g in groups]
    grouped = flat.groupingSets(sets, *(F.col(c) for c in used)).agg(F.grouping_id().cast("long").alias("_mask"), *aggregates(measure))
    masks = [(g.gid, sum(1 << (len(used) - 1 - i) for i, c in enumerate(used) if c not in g.columns)) for g in groups]
    to_gid = literals(flat.sparkSession, masks, "gid int, _mask long")
    return grouped.join(F.broadcast(to_gid), "_mask").select("gid", *used, "sum_m", "count_m", "min_m", "max_m", "n_rows")


def build(flat: DataFrame, spec: CubeSpec, measure: str, path: str, combos: Sequence[GroupBy] | None = None) -> None:
    """Write the cube, a folder for each group-by.

    Rows are brought together by group-by but rebalanced: the finest one, which holds most of the cube, is split over
    tasks and files, and small ones share a task.
    """
    compute(flat, spec, measure, combos).hint("rebalance", "gid").write.mode("overwrite").partitionBy("gid").parquet(path)


def source_for(spec: CubeSpec, stored: Sequence[GroupBy], levels: Sequence[str], sizes: dict[int, float] | None = None) -> GroupBy | None:
    """The stored group-by from which ``levels`` can be answered, the smallest by known or guessed size.

    It must group each wanted dimension at the wanted level or at one that determines it.
    """
    place = {name: (i, k + 1) for i, d in enumerate(spec.dims) for k, name in enumerate(d.levels)}
    wanted = dict(place[x] for x in levels)

    def fits(g: GroupBy) -> bool:
        held = {i: spec.dims[i].levels[g.levels[i] - 1] for i in wanted if g.levels[i]}
        goal = {i: spec.dims[i].levels[k - 1] for i, k in wanted.items()}
        return all(i in held and (held[i] == x or x in spec.dims[i].ancestors(held[i])) for i, x in goal.items())

    def cost(g: GroupBy) -> tuple:
        return ((sizes or {}).get(g.gid, 0), sum(1 for a in g.levels if a), -sum(g.levels), g.gid)

    return min(filter(fits, stored), key=cost, default=None)


def answer(spark: SparkSession, path: str, spec: CubeSpec, stored: Sequence[GroupBy], levels: Sequence[str], hierarchy: dict[str, DataFrame] | None = None) -> DataFrame:
    """Sums, counts, minima, maxima and means by ``levels``, from one stored group-by, rolled up where it is finer.

    ``hierarchy`` maps a finer level's name to a table (level, parents) that adds the coarser ones; it is broadcast or
    not as its size asks.
    """
    g = source_for(spec, stored, levels)
    if g is None:
        raise LookupError("no stored group-by answers this")
    rows = spark.read.parquet(path).where(F.col("gid") == g.gid)
    for d, a in zip(spec.dims, g.levels):
        for name in levels:
            if name in d.levels and a and name != d.levels[a - 1]:
                rows = rows.drop(name).join((hierarchy or {})[d.levels[a - 1]].select(d.levels[a - 1], name).distinct(), d.levels[a - 1])
    out = rows.groupBy(*levels).agg(F.sum("sum_m").alias("sum_m"), F.sum("count_m").alias("count_m"), F.min("min_m").alias("min_m"), F.max("max_m").alias("max_m"), F.sum("n_rows").alias("n_rows"))
    return out.withColumn("avg_m", F.col("sum_m") / F.col("count_m"))
