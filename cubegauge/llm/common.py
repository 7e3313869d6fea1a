"""Helpers shared by the corpus operators: shared-folder staging, checked broadcasts, byte-level words."""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator
from typing import Any

import numpy as np
from py4j.protocol import Py4JJavaError
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from ..sources import tables

#: A side of a join is broadcast only if its counted rows times its row width stay below this.
BROADCAST_BYTES = 64 << 20
#: What a hash table adds to each row.
ROW_OVERHEAD = 64
#: Bytes of one Arrow batch handed to Python; texts of any length pass, since a batch holds at least one row.
ARROW_BATCH_BYTES = 4 << 20


def read_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def bounded_batches(spark: SparkSession) -> None:
    """Bound Arrow batches by bytes, so that long texts do not fill a worker's memory."""
    spark.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", str(ARROW_BATCH_BYTES))
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "4096")


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share, which also takes the checkpoints."""
    found = tables.shared_dir(spark)
    if not spark.sparkContext._jsc.sc().getCheckpointDir().isDefined():
        spark.sparkContext.setCheckpointDir(found)
    return found


def checkpointed(df: DataFrame) -> DataFrame:
    """Cut the lineage through files in the shared folder, which survive the loss of executors."""
    shared_dir(df.sparkSession)
    return df.checkpoint(eager=True)


def staged(df: DataFrame, label: str) -> DataFrame:
    """Write a table below the shared folder and read it back: columnar, prunable and with known size."""
    path = f"{shared_dir(df.sparkSession)}/{label}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    found = df.sparkSession.read.schema(df.schema).parquet(path)
    found._staged_path = path
    return found


def discard(*tables: DataFrame) -> None:
    """Delete the files of staged tables that nothing still to come reads."""
    for df in tables:
        if path := getattr(df, "_staged_path", None):
            place = df.sparkSession._jvm.org.apache.hadoop.fs.Path(path)
            place.getFileSystem(df.sparkSession._jsc.hadoopConfiguration()).delete(place, True)


def joined_with_lookup(big: DataFrame, lookup: DataFrame, on: list[str], how: str = "left", row_bytes: int | Column = 64) -> DataFrame:
    """Join a large frame with a counted lookup: broadcast while its size is proven small, else a shuffle join.

    ``row_bytes``: the width of each row, or a column that measures it where rows differ. ``lookup`` must be staged
    already, so that counting it is cheap and both join sides are plain exchanges, which adaptive execution may split
    where a key is hot.
    """
    width = F.lit(row_bytes) if isinstance(row_bytes, int) else row_bytes
    size = lookup.agg(F.sum(width.cast("long") + ROW_OVERHEAD)).first()[0] or 0
    if size <= BROADCAST_BYTES:
        return big.join(F.broadcast(lookup), on, how)
    return big.join(lookup.hint("merge"), on, how)


def utf8(column: str | Column) -> Column:
    return F.encode(F.col(column) if isinstance(column, str) else column, "UTF-8")


def word_table(kind: str) -> bytes:
    """Byte translation that lower-cases A-Z and turns bytes outside of words into spaces.

    ``blank``: words are runs of anything but ASCII white space; ``alnum``: runs of ASCII letters, digits and any
    byte of a non-ASCII character.
    """
    table = bytearray(range(256))
    for c in range(65, 91):
        table[c] = c + 32
    for c in range(128):
        ch = chr(c)
        if kind == "blank" and (c == 0x20 or 0x09 <= c <= 0x0D):
            table[c] = 0x20
        if kind == "alnum" and not (ch.isascii() and ch.isalnum()):
            table[c] = 0x20
    return bytes(table)


def mix64(x: np.ndarray) -> np.ndarray:
    """A fixed 64-bit finaliser (wrap-around arithmetic), in place on a fresh array."""
    x = x ^ (x >> np.uint64(30))
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


#: Odd base of the polynomial word hash and its inverse modulo 2^64.
_BASE = 0x9E3779B97F4A7C15 | 1
_INVERSE = pow(_BASE, -1, 1 << 64)
_POWERS: dict[str, np.ndarray] = {}


def _powers(base: int, n: int) -> np.ndarray:
    key = str(base)
    have = _POWERS.get(key)
    if have is None or len(have) < n:
        size = max(n, 1 << 16)
        out = np.full(size, np.uint64(base), dtype=np.uint64)
        out[0] = 1
        have = np.multiply.accumulate(out)
        if size <= 1 << 22:
            _POWERS[key] = have
    return have[:n]


def polynomial_hashes(raw: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """64-bit hashes of stretches of a byte buffer, with no Python object for any of them.

    A polynomial over the whole buffer gives each hash as a difference of prefix sums, moved to the stretch's start by
    the inverse power; its length joins the final mix.
    """
    n = len(raw)
    sums = np.empty(n + 1, dtype=np.uint64)
    sums[0] = 0
    np.cumsum((raw.astype(np.uint64) + np.uint64(1)) * _powers(_BASE, n), out=sums[1:])
    h = (sums[ends] - sums[starts]) * _powers(_INVERSE, n)[starts]
    return mix64(h ^ ((ends - starts).astype(np.uint64) << np.uint64(56)))


def word_hashes(data: bytes, table: bytes) -> np.ndarray:
    """64-bit hashes of the words of UTF-8 bytes, in order."""
    if not data:
        return np.empty(0, dtype=np.uint64)
    raw = np.frombuffer(data.translate(table), dtype=np.uint8)
    solid = raw != 0x20
    edges = np.flatnonzero(np.diff(solid, prepend=False, append=False))
    starts, ends = edges[0::2], edges[1::2]
    if not len(starts):
        return np.empty(0, dtype=np.uint64)
    return polynomial_hashes(raw, starts, ends)


def release_memory() -> None:
    """Give freed memory back to the system: workers stay for later tasks, and executors' memory is shared."""
    import ctypes
    import gc

    import pyarrow as pa

    gc.collect()
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (OSError, AttributeError):  # another C library
        pass


def release_driver(spark: SparkSession) -> None:
    """The same for the driver, Python and JVM, after steps of many plans or of large ones.

    Its JVM keeps what it once took, on its heap and beside it (compiled plans and the threads of jobs leave native
    memory in pieces). The collection also lets Spark's cleaner drop shuffle files and broadcasts that nothing refers to.
    """
    release_memory()
    jvm = spark._jvm
    jvm.java.lang.System.gc()
    _trim_native(spark)


def _trim_native(spark: SparkSession) -> bool:
    """Have the driver's JVM trim its native heap; False where it has no such command."""
    jvm, new = spark._jvm, spark.sparkContext._gateway.new_array
    server = jvm.java.lang.management.ManagementFactory.getPlatformMBeanServer()
    call = next(m for m in jvm.java.lang.Class.forName("javax.management.MBeanServer").getMethods() if m.getName() == "invoke")
    # Called by its interface, since the class of the server is hidden.
    values = new(jvm.java.lang.Object, 4)
    values[0] = jvm.javax.management.ObjectName("com.sun.management:type=DiagnosticCommand")
    values[1], values[2], values[3] = "systemTrimNativeHeap", new(jvm.java.lang.Object, 0), new(jvm.java.lang.String, 0)
    try:
        call.invoke(server, values)
    except Py4JJavaError:
        return False
    return True


def map_arrow(df: DataFrame, run: Callable[[Iterator], Iterator], schema: str | StructType) -> DataFrame:
    """``mapInArrow`` with bounded batches and memory released at the end of each task."""
    bounded_batches(df.sparkSession)

    def task(batches: Iterator) -> Iterator:
        yield from run(batches)
        release_memory()

    return df.mapInArrow(task, schema)


def texts_of(batch: Any, column: str) -> list[bytes | None]:
    """UTF-8 bytes of a string column of an Arrow batch, without decoding."""
    import pyarrow as pa

    return batch.column(column).cast(pa.binary()).to_pylist()
