"""Sampling: the cube of a sample, scaled up by the ratio of the sizes."""

from __future__ import annotations

import hashlib
from collections.abc import Sequence

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..plans.model import CubeSpec, GroupBy
from ..sources.tables import scratch
from .exact import by_expansion
from .expansion import expand_hashes, expand_values


def draw_fixed(df: DataFrame, size: int, seed: int = 42) -> DataFrame:
    """A fixed number of rows without replacement: the tops of a random order, kept per task and merged."""
    return df.withColumn("_r", F.rand(seed)).orderBy("_r").limit(size).drop("_r")


def row_text(df: DataFrame) -> F.Column:
    return F.concat_ws("|", *(F.coalesce(F.col(c).cast("string"), F.lit("~")) for c in df.columns))


def draw_hashed(df: DataFrame, size: int, key: Sequence[str] | None = None, salt: str = "") -> DataFrame:
    """A fixed number of rows in the order of a hash over whole rows, or over ``key`` columns: the same in any engine."""
    named = df.select(*key) if key else df
    text = F.concat(F.lit(salt), row_text(named))
    return df.withColumn("_r", F.md5(text)).withColumn("_t", text).orderBy("_r", "_t").limit(size).drop("_r", "_t")


def placed(sample: DataFrame, key: Sequence[str] | None = None, salt: str = "") -> DataFrame:
    """A drawn sample with the ``place`` of each row in the order of ``draw_hashed``: below k are the rows of a draw of k.

    One task orders them all, so it is for samples alone.
    """
    text = F.concat(F.lit(salt), row_text(sample.select(*key) if key else sample))
    order = Window.orderBy(F.md5(text), text)
    return sample.withColumn("place", F.row_number().over(order) - 1)


def draw_bernoulli(df: DataFrame, fraction: float, seed: int = 42, with_replacement: bool = False) -> DataFrame:
    """Each row by chance; scale by the size that came out."""
    return df.sample(with_replacement, fraction, seed)


def draw_bernoulli_hashed(df: DataFrame, fraction: float, key: Sequence[str] | None = None, salt: str = "") -> DataFrame:
    """Each row by a hash over it or its ``key`` columns: one filter in the scan's own stage, the same in any engine."""
    text = F.concat(F.lit(salt), row_text(df.select(*key) if key else df))
    return df.where(F.conv(F.substring(F.md5(text), 1, 8), 16, 10).cast("long") < int(fraction * (1 << 32)))


def draw_blocks(spark: SparkSession, path: str, fraction: float, seed: int = 42) -> DataFrame:
    """The rows of whole files, chosen by a hash of their names; other files are not opened.

    Rows of one file go together, so the sample is as good as rows are spread over files. Scale by its own size. A
    fraction that chooses no file gives no rows.
    """
    whole = spark.read.parquet(path)
    chosen = [f for f in sorted(whole.inputFiles()) if _share(f"{seed}|{f.rsplit('/', 1)[-1]}") < fraction]
    return spark.read.schema(whole.schema).parquet(*chosen) if chosen else spark.createDataFrame([], whole.schema)


def draw_partitions(table: DataFrame, column: str, fraction: float, salt: str = "") -> DataFrame:
    """The rows of whole partitions of a table partitioned by ``column``, by the md5 of its value.

    The predicate is on the partition column alone, so the scan lists and reads chosen folders only; any engine
    chooses the same.
    """
    number = F.conv(F.substring(F.md5(F.concat(F.lit(salt), F.col(column).cast("string"))), 1, 8), 16, 10).cast("long")
    return table.where(number < int(fraction * (1 << 32)))


def _share(text: str) -> float:
    return int(hashlib.md5(text.encode()).hexdigest()[:8], 16) / (1 << 32)


def estimate(spec: CubeSpec, sample: DataFrame, n_rows: int, combos: Sequence[GroupBy] | None = None) -> DataFrame:
    """``gid, group_by, est``: exact sizes of the flat sample times ``n_rows`` over its own size."""
    size = sample.count()
    if not size:
        raise ValueError("an empty sample estimates nothing")
    sized = by_expansion(sample, spec, combos)
    return sized.select("gid", "group_by", (F.col("size") * (n_rows / size)).alias("est"))


def estimate_nested(spec: CubeSpec, sample: DataFrame, sizes: Sequence[int], n_rows: int, combos: Sequence[GroupBy] | None = None) -> DataFrame:
    """``size, estimate``: the cube's size by the rows of each ``place`` below each of ``sizes``, expanded once for all.

    A projected row counts for a sample if its first place is in it. Each sample is scaled by the rows it has.
    """
    held = sample.agg(*(F.count_if(F.col("place") < k).alias(f"n{k}") for k in sizes)).first()
    if not all(held):
        raise ValueError("an empty sample estimates nothing")
    keys = expand_values(sample, spec, combos, keep=("place",))
    first = keys.groupBy(*(c for c in keys.columns if c != "place")).agg(F.min("place").alias("place"))
    sized = first.groupBy("gid").agg(*(F.count_if(F.col("place") < k).alias(f"s{k}") for k in sizes))
    total = sized.agg(*(F.sum(F.col(f"s{k}") * (n_rows / held[f"n{k}"])).alias(f"e{k}") for k in sizes))
    return total.select(F.inline(F.array(*(F.struct(F.lit(k).alias("size"), F.col(f"e{k}").alias("estimate")) for k in sizes))))


def bias(flat: DataFrame, spec: CubeSpec, size: int, seeds: Sequence[int], combos: Sequence[GroupBy] | None = None) -> DataFrame:
    """Mean and spread of the estimated cube over repeated samples of about ``size`` rows each.

    All samples come from one scan: a row is in the sample of a seed if its hash for that seed falls under the
    fraction, and rows then carry the seed as a further key. Each sample is scaled by its own size.
    """
    n = flat.count()
    seeded = flat.select(*spec.columns).withColumn("_u", F.monotonically_increasing_id())
    picked = seeded.select("*", F.explode(F.filter(F.array(*(F.lit(s) for s in seeds)), lambda s: F.pmod(F.xxhash64(s, "_u"), F.lit(1 << 40)) < int(size / max(n, 1) * (1 << 40)))).alias("seed"))
    path = scratch(flat.sparkSession, "samples")
    picked.drop("_u").write.parquet(path)
    rows = flat.sparkSession.read.parquet(path)
    keys = expand_hashes(rows, spec, combos, keep=("seed",))
    cells = keys.distinct().groupBy("seed").agg(F.count("*").alias("cells"))
    sized = rows.groupBy("seed").agg(F.count("*").alias("rows")).join(cells, "seed")
    est = sized.select("seed", (F.col("cells") * F.lit(n) / F.col("rows")).alias("cube_est"))
    return est.agg(F.count("*").alias("draws"), F.avg("cube_est").alias("mean_est"), F.stddev("cube_est").alias("sd_est"))
