"""Keeping sketches and counters between loads: snapshots, periods, and a ledger of what was applied."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def save(sketch: DataFrame, path: str, snapshot_id: str) -> None:
    """Write one snapshot; writing it again replaces it and nothing else."""
    rows = sketch.withColumn("snapshot_id", F.lit(snapshot_id))
    rows.write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("snapshot_id").parquet(path)


def load(spark: SparkSession, path: str, snapshot_id: str) -> DataFrame:
    return spark.read.parquet(path).where(F.col("snapshot_id") == snapshot_id).drop("snapshot_id")


def save_period(sketch: DataFrame, path: str, period: str) -> None:
    """Write the part of one period (a sketch of its rows alone)."""
    sketch.withColumn("period", F.lit(period)).write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("period").parquet(path)


def union_periods(periods: DataFrame, first, last=None) -> DataFrame:
    """Bitmaps of all periods from ``first`` (to ``last``): retention without counters, where blocks align with periods."""
    kept = periods.where(F.col("period") >= F.lit(first))
    if last is not None:
        kept = kept.where(F.col("period") <= F.lit(last))
    return kept.groupBy("gid", "lot").agg(F.bit_or("bits").alias("bits"))


def _exists(spark: SparkSession, path: str) -> bool:
    place = spark._jvm.org.apache.hadoop.fs.Path(path)
    return place.getFileSystem(spark._jsc.hadoopConfiguration()).exists(place)


def applied(spark: SparkSession, ledger: str, batch_id: str) -> bool:
    """Whether the ledger has this batch: one look at its own folder, however many batches there are."""
    return _exists(spark, f"{ledger}/batch_id={batch_id}/_SUCCESS")


def apply_once(spark: SparkSession, path: str, ledger: str, batch_id: str, counters: Callable[[], DataFrame]) -> bool:
    """Add a batch's counters unless the ledger has it. The counters are keyed by batch, so a retry replaces them."""
    if applied(spark, ledger, batch_id):
        return False
    rows = counters().withColumn("batch_id", F.lit(batch_id))
    rows.write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("batch_id").parquet(path)
    spark.range(0, 1, 1, 1).select(F.current_timestamp().alias("applied_at")).write.mode("overwrite").parquet(f"{ledger}/batch_id={batch_id}")
    return True


def total(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.parquet(path).groupBy("gid", "lot", "bit").agg(F.sum("hits").alias("hits")).where("hits <> 0")
