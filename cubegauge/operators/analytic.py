"""The closed form: expected distinct cells if rows fell uniformly over the product of the levels' members."""

from __future__ import annotations

from collections.abc import Sequence
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans import lattice
from ..plans.model import CubeSpec, GroupBy


def expected_distinct(n: Column, r: Column) -> Column:
    """Expected number of distinct cells among n when r rows fall uniformly; in a form that keeps large n exact."""
    n, r = n.cast("double"), r.cast("double")
    return (
        F.when(r <= 0, F.lit(0.0)).when(n <= 0, F.lit(0.0)).when(n == 1, F.lit(1.0))
        .otherwise(-n * F.expm1(r * F.log1p(-1 / n)))
    )


def domain_stats(spark: SparkSession, spec: CubeSpec, tables: dict[str, tuple[DataFrame, str]]) -> DataFrame:
    """``dim, level, n_distinct`` from dimension tables: level name to (table, column)."""
    parts = []
    for i, d in enumerate(spec.dims):
        for k, name in enumerate(d.levels):
            df, column = tables[name]
            parts.append(df.agg(F.countDistinct(column).alias("n_distinct")).select(F.lit(i).alias("dim"), F.lit(k + 1).alias("level"), "n_distinct"))
    return reduce(DataFrame.unionByName, parts)


def collect_stats(flat: DataFrame, spec: CubeSpec, source: str = "observed") -> DataFrame:
    """``dim, level, n_distinct`` of the flat view in one scan: ``observed`` or ``approx``; null is a member."""
    count = {"observed": lambda c: F.countDistinct(c), "approx": lambda c: F.approx_count_distinct(c)}[source]
    cols = spec.columns
    one = flat.agg(*((count(c) + F.max(F.col(c).isNull().cast("int"))).alias(c) for c in cols))
    places = [(c, i, k + 1) for i, d in enumerate(spec.dims) for k, c in enumerate(d.levels)]
    rows = F.array(*(F.struct(F.lit(i).alias("dim"), F.lit(k).alias("level"), F.coalesce(F.col(c), F.lit(0)).cast("long").alias("n_distinct")) for c, i, k in places))
    return one.select(F.inline(rows))


def catalog_stats(spark: SparkSession, spec: CubeSpec, tables: dict[str, tuple[str, str]]) -> DataFrame:
    """The same from column statistics that ``ANALYZE TABLE … FOR COLUMNS`` left in the catalog; reads no data."""
    rows = []
    for i, d in enumerate(spec.dims):
        for k, name in enumerate(d.levels):
            table, column = tables[name]
            found = {r.info_name: r.info_value for r in spark.sql(f"DESCRIBE EXTENDED {table} {column}").collect()}
            rows.append((i, k + 1, int(found["distinct_count"])))
    return spark.createDataFrame(rows, "dim int, level int, n_distinct long")


def cells(spark: SparkSession, spec: CubeSpec, stats: DataFrame, combos: Sequence[GroupBy] | None = None) -> DataFrame:
    """``gid, group_by, n``: the product of the levels' members, as DOUBLE since it may pass any integer."""
    out = lattice.table(spark, spec, combos)
    n = F.lit(1.0)
    for i in range(len(spec.dims)):
        side = stats.where(F.col("dim") == i).select(F.col("level").alias(f"a{i}"), F.col("n_distinct").cast("double").alias(f"m{i}"))
        out = out.join(F.broadcast(side), f"a{i}", "left")  # one row for each declared level
        n = n * F.coalesce(f"m{i}", F.lit(1.0))
    return out.select("gid", "group_by", n.alias("n"))


def estimate(spark: SparkSession, spec: CubeSpec, stats: DataFrame, n_rows: Column, combos: Sequence[GroupBy] | None = None) -> DataFrame:
    """``gid, group_by, est`` for all chosen group-bys, from statistics alone."""
    return cells(spark, spec, stats, combos).select("gid", "group_by", expected_distinct(F.col("n"), n_rows).alias("est"))


def upper_bound(spark: SparkSession, spec: CubeSpec, stats: DataFrame, n_rows: Column, combos: Sequence[GroupBy] | None = None) -> DataFrame:
    """No group-by has more rows than cells, nor more than the data."""
    return cells(spark, spec, stats, combos).select("gid", "group_by", F.least("n", n_rows.cast("double")).alias("est"))
