"""Rows times group-bys: the one expansion that exact sizing, sketches and counters share."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions import hashing
from ..plans import lattice
from ..plans.model import CubeSpec, GroupBy, chosen

#: Bytes of the scan times group-bys that one task expands, and the most tasks that rows are spread over.
EXPANDED_BYTES = 8 << 20
PARTS_PER_CORE = 4


def _per_dimension(spec: CubeSpec, of, all_members: Column) -> list[Column]:
    """For each dimension an array: what stands for all members, then one entry per level."""
    return [F.array(all_members, *(of(F.col(c), i) for c in d.levels)).alias(f"_d{i}") for i, d in enumerate(spec.dims)]


def _picked(spec: CubeSpec) -> list[Column]:
    return [F.element_at(f"_d{i}", F.col(f"a{i}") + 1) for i in range(len(spec.dims))]


def canonical(rows: DataFrame, columns: Sequence[str]) -> DataFrame:
    """``rows`` with one zero and one NaN in floating-point ``columns``, as grouping has them, so that texts agree."""
    kinds = {f.name: f.dataType for f in rows.schema.fields}
    fixed = {}
    for c in columns:
        if isinstance(kinds.get(c), (T.DoubleType, T.FloatType)):
            kind, x = kinds[c], F.col(c)
            fixed[c] = F.when(x == F.lit(0.0).cast(kind), F.lit(0.0).cast(kind)).when(F.isnan(x), F.lit(float("nan")).cast(kind)).otherwise(x)
    return rows.withColumns(fixed) if fixed else rows


def spread(rows: DataFrame, copies: int, per_core: int = PARTS_PER_CORE) -> DataFrame:
    """``rows`` over all cores, if each is about to become ``copies`` and the scan has too few parts for that.

    A fact table's files may be few though its expansion is large. Where the scan alone has several parts for each
    core, or the expansion is small, rows stay where they are; else they move once, narrow as they are before it. The
    decision takes file sizes from the plan's leaves and reads nothing. Streams keep their partitions. ``per_core`` is how
    many parts each core gets at most.
    """
    if rows.isStreaming:
        return rows
    spark = rows.sparkSession
    cores = spark.sparkContext.defaultParallelism
    leaves = rows._jdf.queryExecution().optimizedPlan().collectLeaves()
    size = max((int(str(leaves.apply(i).stats().sizeInBytes())) for i in range(leaves.size())), default=0)
    split = spark._jsparkSession.sessionState().conf().filesMaxPartitionBytes()
    wanted = min(per_core * cores, -(-size * copies // EXPANDED_BYTES))
    return rows.repartition(wanted) if wanted > 1 and size // split < min(wanted, cores) else rows


def crossed(rows: DataFrame, spec: CubeSpec, combos: Sequence[GroupBy] | None) -> DataFrame:
    """Each row once for every group-by; the lattice is broadcast, as its size is the declaration's, not the data's."""
    return rows.crossJoin(F.broadcast(lattice.table(rows.sparkSession, spec, combos)))


def narrow(flat: DataFrame, spec: CubeSpec, combos: Sequence[GroupBy] | None, keep: Sequence[str] = (), per_core: int = PARTS_PER_CORE) -> DataFrame:
    """The level columns alone (and ``keep``), canonical, and spread for the expansion to come."""
    columns = list(dict.fromkeys((*keep, *spec.columns)))
    return spread(canonical(flat.select(*columns), spec.columns), len(chosen(spec, combos)), per_core)


def expand_values(flat: DataFrame, spec: CubeSpec, combos: Sequence[GroupBy] | None = None, keep: Sequence[str] = ()) -> DataFrame:
    """``keep.., gid, k0..``: projected rows as tagged texts (``A`` where a dimension is not grouped), beside columns of the row itself."""
    rows = narrow(flat, spec, combos, keep).select(*keep, *_per_dimension(spec, lambda c, i: hashing.tagged_text(c), F.lit("A")))
    return crossed(rows, spec, combos).select(*keep, "gid", *(c.alias(f"k{i}") for i, c in enumerate(_picked(spec))))


def expand_hashes(flat: DataFrame, spec: CubeSpec, combos: Sequence[GroupBy] | None = None, family: str = "xxhash64", seed: int = 42, keep: Sequence[str] = ()) -> DataFrame:
    """``keep.., gid, h``: a non-negative hash of each projected row, beside columns of the row itself.

    With xxhash64 members are hashed once per row and level, and only those numbers are mixed per group-by.
    """
    rows = narrow(flat, spec, combos, keep)
    if family == "md5":
        rows = rows.select(*keep, *_per_dimension(spec, lambda c, i: hashing.tagged_text(c), F.lit("A")))
        key = hashing.md5_number(F.concat_ws("|", F.col("gid").cast("string"), *_picked(spec)))
    elif family == "xxhash64":
        rows = rows.select(*keep, *_per_dimension(spec, lambda c, i: hashing.member_hash(c, i, seed), F.lit(0).cast("long")))
        key = hashing.non_negative(F.xxhash64("gid", *_picked(spec)))
    else:
        raise ValueError(f"unknown family {family}")
    return crossed(rows, spec, combos).select(*keep, "gid", key.alias("h"))


def expand_wide_hashes(flat: DataFrame, spec: CubeSpec, combos: Sequence[GroupBy] | None = None) -> DataFrame:
    """``gid, k0, k1``: 128 bits of hash of each projected row."""
    rows = narrow(flat, spec, combos)
    rows = rows.select(*_per_dimension(spec, lambda c, i: F.struct(hashing.member_hash(c, i, 1), hashing.member_hash(c, i, 2)), F.struct(F.lit(0).cast("long"), F.lit(0).cast("long"))))
    picked = _picked(spec)
    return crossed(rows, spec, combos).select("gid", *(F.xxhash64(F.lit(s), "gid", *picked).alias(f"k{s}") for s in range(2)))


def named(by_gid: DataFrame, spec: CubeSpec, combos: Sequence[GroupBy] | None, value: str, default: Column) -> DataFrame:
    """Join values back to all chosen group-bys, so that empty ones appear."""
    table = lattice.table(by_gid.sparkSession, spec, combos).select("gid", "group_by")
    return table.join(by_gid, "gid", "left").select("gid", "group_by", F.coalesce(value, default).alias(value))
