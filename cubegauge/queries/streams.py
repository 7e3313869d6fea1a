"""Streaming queries: each runs over the events to the end and returns its final table."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import counters
from ..plans.model import CubeSpec, Dimension
from ..sources import store
from ..sources.tables import scratch, table
from ..streaming import sketches
from . import sql

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}
USERS = CubeSpec((Dimension("user", ("user_id",)), Dimension("type", ("event_type",))))
_FLAT = "SELECT user_id, event_type, ts FROM events"


def query(name: str, oracle: str | None = None):
    def register(f):
        QUERIES[name] = f
        if oracle:
            SQL[name] = oracle
        return f

    return register


def events(spark: SparkSession, sf: str, watermark: str = "1 day") -> DataFrame:
    """The events as a stream: a copy of the table in a folder of its own, which a file stream needs."""
    df, path = table(spark, sf, "events"), scratch(spark, "events")
    df.write.parquet(path)
    return sketches.event_stream(spark, path, df.schema, watermark)


def finished(stream: DataFrame, mode: str) -> DataFrame:
    spark = stream.sparkSession
    return sketches.run_to_table(stream, mode, scratch(spark, "stream"), scratch(spark, "progress"))


def _windows(width: int, slide: int, closed: bool) -> str:
    """Bitmaps by window in SQL; windows are aligned to the epoch."""
    rows = f"SELECT *, unnest(range({width // slide})) AS back FROM ({_FLAT})"
    start = f"(floor(epoch(ts))::BIGINT // {slide}) * {slide} - back * {slide}"
    flat = f"SELECT user_id, event_type, {start} AS s FROM ({rows})"
    hits = f"SELECT s, gid, (h % 64)::INTEGER AS lot, {sql.rho(f'((h // 64) & {(1 << 32) - 1}::BIGINT)', 32)} AS bit FROM ({sql.hashed(USERS, 'flat', keep=', s')})"
    only = f" WHERE s + {width} <= (SELECT epoch(max(ts)) - 86400 FROM events)" if closed else ""
    return f"WITH flat AS MATERIALIZED ({flat}) SELECT s AS start, gid, lot, bit_or(1::BIGINT << bit) AS bits FROM ({hits}){only} GROUP BY ALL"


def _seconds(df: DataFrame) -> DataFrame:
    return df.withColumn("start", F.unix_timestamp("start"))


@query("stream_tumbling_sketch", _windows(7 * 86400, 7 * 86400, True))
def tumbling(spark, sf):
    """Weekly bitmaps, appended when the watermark passes a week's end; the last week stays open."""
    return _seconds(finished(sketches.windowed_sketch(events(spark, sf), USERS, "7 days"), "append"))


@query("stream_sliding_sketch", _windows(14 * 86400, 7 * 86400, False))
def sliding(spark, sf):
    return _seconds(finished(sketches.windowed_sketch(events(spark, sf), USERS, "14 days", "7 days"), "complete"))


@query("stream_running_sketch", f"WITH flat AS ({_FLAT}) {sql.sketch(USERS)}")
def running(spark, sf):
    return finished(sketches.running_sketch(events(spark, sf), USERS), "complete")


_SESSIONS = """WITH g AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER w < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)),
s AS (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM g)
SELECT floor(epoch(min(ts)))::BIGINT AS start, user_id, count(*) AS n FROM s GROUP BY user_id, k"""


@query("stream_session_users", _SESSIONS)
def sessions(spark, sf):
    return _seconds(finished(sketches.session_counts(events(spark, sf), "user_id"), "complete"))


@query("stream_dedup_counters", f"WITH flat AS ({_FLAT}) {sql.counters(USERS)}")
def deduplicated(spark, sf):
    """Every event delivered twice, counted once."""
    df, path = table(spark, sf, "events"), scratch(spark, "events")
    df.unionByName(df).write.parquet(path)
    stream = sketches.event_stream(spark, path, df.schema, "60 days")
    return finished(sketches.deduplicated_counters(stream, USERS, "event_id"), "complete")


@query("stream_static_flatten", "SELECT c_nationkey, count(*) AS n FROM events JOIN customer ON c_custkey = user_id GROUP BY 1")
def static_flatten(spark, sf):
    """A stream joined with a static dimension."""
    customer = table(spark, sf, "customer").select("c_custkey", "c_nationkey")
    joined = events(spark, sf).join(customer, F.expr("user_id = c_custkey"))
    return finished(joined.groupBy("c_nationkey").agg(F.count("*").alias("n")), "complete")


@query("stream_foreach_store", f"WITH flat AS ({_FLAT}) {sql.counters(USERS)}")
def foreach_store(spark, sf):
    """Micro-batches applied once to a counter store by a ledger; the store's total equals the batch counters."""
    path, ledger = scratch(spark, "counters"), scratch(spark, "ledger")
    sketches.store_batches(events(spark, sf), USERS, path, ledger, scratch(spark, "progress"), lambda df: counters.build(df, USERS, family="md5"))
    return store.total(spark, path)


@query("stream_late_drop", "SELECT date_trunc('day', ts) AS start, count(*) AS n FROM events GROUP BY 1 HAVING date_trunc('day', ts) + INTERVAL 1 DAY <= (SELECT max(ts) FROM events) - INTERVAL 1 DAY")
def late_drop(spark, sf):
    """Rows that come after the watermark has passed their window are left out."""
    df = table(spark, sf, "events")
    first, path = df.agg(F.min("ts")).first()[0], scratch(spark, "events")
    df.coalesce(1).write.parquet(path)
    stream = spark.readStream.schema(df.schema).option("maxFilesPerTrigger", 1).parquet(path).withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", "1 day")
    out, progress = scratch(spark, "stream"), scratch(spark, "progress")
    daily = stream.groupBy(F.window("ts", "1 day").alias("w")).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "n")
    sketches.run_to_table(daily, "append", out, progress)
    late = spark.createDataFrame([(10**9, first, 1, "late", 0.0, "{}")], df.schema)
    late.coalesce(1).write.mode("append").parquet(path)
    return sketches.run_to_table(daily, "append", out, progress)
