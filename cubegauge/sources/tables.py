"""Reading the given tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """A folder that driver and executors share: the session's ``spark.checkpoint.dir``.

    Where it is unset, a session within one machine (as in tests) gets a temporary one; on a cluster it must be set,
    since no folder of one machine would do.
    """
    import tempfile

    context = spark.sparkContext
    found = spark.conf.get("spark.checkpoint.dir", None) or context.getConf().get("spark.checkpoint.dir")
    if not found:
        current = context._jsc.sc().getCheckpointDir()
        if current.isDefined():
            found = current.get()
        elif context.master == "local" or context.master.startswith("local["):
            found = f"file://{tempfile.mkdtemp(prefix='cubegauge-')}"
        else:
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        spark.conf.set("spark.checkpoint.dir", found)
    return found


def scratch(spark: SparkSession, label: str) -> str:
    """A fresh path below the shared folder."""
    import uuid

    return f"{shared_dir(spark)}/{label}-{uuid.uuid4().hex}"


def literals(spark: SparkSession, rows: list[tuple], schema: str) -> DataFrame:
    """A small table as a local relation of the plan: no job, no Python worker, one partition."""
    fields = [f.strip().rsplit(" ", 1) for f in schema.split(",")]

    def text(v) -> str:
        if v is None:
            return "NULL"
        if isinstance(v, str):
            return "'" + v.replace("\\", "\\\\").replace("'", "\\'") + "'"
        return f"{v!r}D" if isinstance(v, float) else repr(v)

    if not rows:
        return spark.createDataFrame([], schema)
    values = ", ".join("(" + ", ".join(map(text, r)) + ")" for r in rows)
    return spark.sql(f"SELECT {', '.join(f'CAST({n} AS {t}) AS {n}' for n, t in fields)} FROM VALUES {values} AS t({', '.join(n for n, _ in fields)})")
