"""Sketches and counters kept by Structured Streaming."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.bits import one_bit, rho
from ..functions.hashing import lot_and_bits
from ..plans.model import CubeSpec
from ..operators.expansion import expand_hashes
from ..sources import store


def event_stream(spark: SparkSession, path: str, schema, watermark: str = "1 day") -> DataFrame:
    """A table folder as a stream, with event time as TIMESTAMP (watermarks take no NTZ)."""
    raw = spark.readStream.schema(schema).parquet(path)
    return raw.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", watermark)


def hit_rows(rows: DataFrame, spec: CubeSpec, m: int, length: int, keep: list[str], family: str = "md5") -> DataFrame:
    """``keep`` columns and ``gid, lot, bit`` of every row and group-by; works on streams and tables."""
    lot, y = lot_and_bits(F.col("h"), m, length)
    return expand_hashes(rows, spec, family=family, keep=keep).select(*keep, "gid", lot.alias("lot"), rho(y, length).alias("bit"))


def windowed_sketch(stream: DataFrame, spec: CubeSpec, width: str, slide: str | None = None, m: int = 64, length: int = 32) -> DataFrame:
    """Bitmaps for each window of event time; state is at most group-bys times m rows for each open window."""
    hits = hit_rows(stream, spec, m, length, ["ts"])
    w = F.window("ts", width, slide) if slide else F.window("ts", width)
    filled = hits.groupBy(w.alias("w"), "gid", "lot").agg(F.bit_or(one_bit(F.col("bit"))).alias("bits"))
    return filled.select(F.col("w.start").alias("start"), "gid", "lot", "bits")


def running_sketch(stream: DataFrame, spec: CubeSpec, m: int = 64, length: int = 32) -> DataFrame:
    """Bitmaps of everything so far; state of group-bys times m rows, whatever the stream."""
    return hit_rows(stream, spec, m, length, []).groupBy("gid", "lot").agg(F.bit_or(one_bit(F.col("bit"))).alias("bits"))


def session_counts(stream: DataFrame, key: str, gap: str = "30 minutes") -> DataFrame:
    by = stream.groupBy(F.session_window("ts", gap).alias("s"), key).agg(F.count("*").alias("n"))
    return by.select(F.col("s.start").alias("start"), key, "n")


def deduplicated_counters(stream: DataFrame, spec: CubeSpec, event_key: str, m: int = 64, length: int = 32) -> DataFrame:
    """Hit counters of events counted once each, though the stream may replay them within the watermark."""
    once = stream.dropDuplicatesWithinWatermark([event_key])
    return hit_rows(once, spec, m, length, []).groupBy("gid", "lot", "bit").agg(F.count("*").alias("hits"))


def run_to_table(stream: DataFrame, mode: str, path: str, checkpoint: str) -> DataFrame:
    """Run what is there to the end and return the final table: appended files, or the last state of each key."""
    spark = stream.sparkSession
    if mode == "append":
        stream.writeStream.outputMode("append").format("parquet").option("checkpointLocation", checkpoint).option("path", path).trigger(availableNow=True).start().awaitTermination()
        return spark.read.schema(stream.schema).parquet(path)

    def keep(df: DataFrame, batch: int) -> None:
        df.withColumn("batch", F.lit(batch)).write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("batch").parquet(path)

    stream.writeStream.outputMode("complete").foreachBatch(keep).option("checkpointLocation", checkpoint).trigger(availableNow=True).start().awaitTermination()
    rows = spark.read.parquet(path)
    return rows.where(F.col("batch") == rows.agg(F.max("batch")).first()[0]).drop("batch")


def store_batches(stream: DataFrame, spec: CubeSpec, path: str, ledger: str, checkpoint: str, build: Callable[[DataFrame], DataFrame]) -> None:
    """Counters of each micro-batch, applied once by batch number even if a batch is delivered again."""
    spark = stream.sparkSession

    def apply(df: DataFrame, batch: int) -> None:
        store.apply_once(spark, path, ledger, f"b{batch}", lambda: build(df))

    stream.writeStream.foreachBatch(apply).option("checkpointLocation", checkpoint).trigger(availableNow=True).start().awaitTermination()
