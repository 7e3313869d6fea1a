"""Probabilistic counting: bitmaps of hashed keys, one set per group-by, filled in one scan."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.bits import PHI, checked_bits, lowest_zero, one_bit, rho
from ..functions.hashing import FAMILIES, key_hash, lot_and_bits, md5_number, non_negative, tagged_text
from ..plans.model import CubeSpec, GroupBy, chosen
from . import columnar
from .expansion import canonical, expand_hashes, named, narrow

M, L = 64, 32


def read_out(zeros: Column, m: int, per_lot: bool = True) -> Column:
    """Keys that a sum of lowest unset positions over m bitmaps stands for."""
    return F.pow(F.lit(2.0), zeros / m) * ((m if per_lot else 1) / PHI)


def count_single(df: DataFrame, columns: Sequence[str], length: int = L, family: str = "xxhash64", bias_correct: bool = True) -> DataFrame:
    """One bitmap over the whole multiset: ``est``, within a factor of two as a rule; 0 over no rows."""
    checked_bits(length)
    df = canonical(df, columns)
    h = key_hash([F.col(c) for c in columns], F.lit(0), family)
    y = h.bitwiseAND(F.lit((1 << length) - 1).cast("long"))
    bitmap = df.select(one_bit(rho(y, length)).alias("b")).agg(F.bit_or("b").alias("bits"))
    est = F.pow(F.lit(2.0), lowest_zero(F.col("bits"))) * (1 / PHI if bias_correct else 1.0)
    return bitmap.select(F.coalesce(est, F.lit(0.0)).alias("est"))


def count_multihash(df: DataFrame, columns: Sequence[str], m: int = M, length: int = L, family: str = "xxhash64") -> DataFrame:
    """m hash functions, m bitmaps over the whole multiset, their positions averaged."""
    checked_bits(length)
    seeds = F.explode(F.sequence(F.lit(0), F.lit(m - 1))).alias("lot")
    values = [tagged_text(F.col(c)) for c in columns]
    rows = canonical(df, columns).select(F.concat_ws("|", *values).alias("k")).select("k", seeds)
    if family == "md5":
        h = md5_number(F.concat_ws("|", F.col("lot").cast("string"), F.col("k")))
    else:
        h = non_negative(F.xxhash64("lot", "k"))
    y = h.bitwiseAND(F.lit((1 << length) - 1).cast("long"))
    bitmaps = rows.select("lot", one_bit(rho(y, length)).alias("b")).groupBy("lot").agg(F.bit_or("b").alias("bits"))
    total = bitmaps.agg(F.sum(lowest_zero(F.col("bits"))).alias("z"))
    return total.select(F.coalesce(read_out(F.col("z"), m, per_lot=False), F.lit(0.0)).alias("est"))


def count_averaged(df: DataFrame, columns: Sequence[str], m: int = M, length: int = L, family: str = "xxhash64") -> DataFrame:
    """One hash, whose remainder chooses one of m bitmaps and whose rest sets the bit."""
    checked_bits(length)
    hashed = canonical(df, columns).select(key_hash([F.col(c) for c in columns], F.lit(0), family).alias("h"))
    bitmaps = _filled(hashed.withColumn("gid", F.lit(0)), m, length)
    total = bitmaps.agg(F.sum(lowest_zero(F.col("bits"))).alias("z"))
    return total.select(F.coalesce(read_out(F.col("z"), m), F.lit(0.0)).alias("est"))


def _filled(hashed: DataFrame, m: int, length: int, by: Sequence[str] = ()) -> DataFrame:
    lot, y = lot_and_bits(F.col("h"), m, length)
    bit = hashed.select(*by, "gid", lot.alias("lot"), one_bit(rho(y, length)).alias("b"))
    return bit.groupBy(*by, "gid", "lot").agg(F.bit_or("b").alias("bits"))


def build(flat: DataFrame, spec: CubeSpec, m: int = M, length: int = L, family: str = "xxhash64", combos: Sequence[GroupBy] | None = None, seed: int = 42, by: Sequence[str] = (), distinct_first: bool = False) -> DataFrame:
    """``gid, lot, bits``: the bitmaps of every group-by, in one scan; ``by`` makes a set for each load or period.

    Aggregation is partial in each task (a table of group-bys times m numbers, whatever the rows), so the shuffle
    carries at most that many rows for each task. ``distinct_first`` drops repeats of the finest rows before they are
    multiplied by the lattice, which pays where most rows repeat; bits do not change.
    """
    checked_bits(length)
    if m < 1:
        raise ValueError("at least one bitmap")
    if distinct_first:
        flat = canonical(flat.select(*dict.fromkeys((*by, *spec.columns))), spec.columns).distinct()
    if not by and not flat.isStreaming and family in FAMILIES and len(chosen(spec, combos)) >= columnar.LARGE:
        rows = narrow(flat, spec, combos, per_core=1)  # the more rows a task numbers together, the more repeats it drops
        return columnar.bitmaps(rows, spec, combos, m, length, family, seed).groupBy("gid", "lot").agg(F.bit_or("bits").alias("bits"))
    return _filled(expand_hashes(flat, spec, combos, family, seed, by), m, length, by)


def merge(*sketches: DataFrame) -> DataFrame:
    """Sketch of the union of what the given ones saw; order, repeats and overlaps do not matter."""
    out = sketches[0].select("gid", "lot", "bits")
    for s in sketches[1:]:
        out = out.unionByName(s.select("gid", "lot", "bits"))
    return out.groupBy("gid", "lot").agg(F.bit_or("bits").alias("bits"))


def update(stored: DataFrame, batch: DataFrame, spec: CubeSpec, m: int = M, length: int = L, family: str = "xxhash64", combos: Sequence[GroupBy] | None = None) -> DataFrame:
    """Stored bitmaps with a batch of new rows added; only the batch is scanned."""
    return merge(stored, build(batch, spec, m, length, family, combos))


def read(sketch: DataFrame, spec: CubeSpec, m: int = M, combos: Sequence[GroupBy] | None = None, small_range: str = "none", caps: DataFrame | None = None) -> DataFrame:
    """``gid, group_by, est``. Lots that no key reached count with position 0, so the divisor is always m.

    ``small_range``: ``none`` reads out as is, so no estimate of a group-by with keys falls below m / phi; ``kappa``
    takes the initial bias off; ``cap`` bounds by ``caps(gid, cap)``. A group-by without any key is 0.
    """
    zeros = sketch.groupBy("gid").agg(F.sum(lowest_zero(F.col("bits"))).alias("z"))
    est = read_out(F.col("z"), m)
    if small_range == "kappa":
        a = F.col("z") / m
        est = (F.pow(F.lit(2.0), a) - F.pow(F.lit(2.0), a * -1.75)) * (m / PHI)
    by_gid = zeros.select("gid", est.alias("est"))
    if small_range == "cap":
        by_gid = by_gid.join(caps, "gid", "left").select("gid", F.least("est", F.col("cap").cast("double")).alias("est"))
    elif small_range not in ("none", "kappa"):
        raise ValueError(f"unknown small_range {small_range}")
    return named(by_gid, spec, combos, "est", F.lit(0.0))


def estimate(flat: DataFrame, spec: CubeSpec, m: int = M, length: int = L, family: str = "xxhash64", combos: Sequence[GroupBy] | None = None, seed: int = 42, small_range: str = "none", caps: DataFrame | None = None) -> DataFrame:
    return read(build(flat, spec, m, length, family, combos, seed), spec, m, combos, small_range, caps)


def estimate_hll(flat: DataFrame, spec: CubeSpec, combos: Sequence[GroupBy] | None = None, lg_k: int = 12) -> DataFrame:
    """For comparison: a register sketch per group-by, also in one scan."""
    hashed = expand_hashes(flat, spec, combos)
    by_gid = hashed.groupBy("gid").agg(F.hll_sketch_estimate(F.hll_sketch_agg("h", lg_k)).cast("double").alias("est"))
    return named(by_gid, spec, combos, "est", F.lit(0.0))
