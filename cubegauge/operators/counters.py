"""Hit counters in place of bits, so that rows can be taken away again."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.bits import one_bit, rho
from ..functions.hashing import lot_and_bits
from ..plans.model import CubeSpec, GroupBy
from . import sketch
from .expansion import expand_hashes

KEY = ("gid", "lot", "bit")


class NegativeHits(ValueError):
    pass


def build(flat: DataFrame, spec: CubeSpec, m: int = sketch.M, length: int = sketch.L, family: str = "xxhash64", combos: Sequence[GroupBy] | None = None, by: Sequence[str] = ()) -> DataFrame:
    """``gid, lot, bit, hits`` for every bit that was hit; ``by`` keeps further columns, such as a period."""
    lot, y = lot_and_bits(F.col("h"), m, length)
    hit = expand_hashes(flat, spec, combos, family, keep=by).select(*by, "gid", lot.alias("lot"), rho(y, length).alias("bit"))
    return hit.groupBy(*by, *KEY).agg(F.count("*").alias("hits"))


def add(*parts: DataFrame) -> DataFrame:
    out = parts[0].select(*KEY, "hits")
    for p in parts[1:]:
        out = out.unionByName(p.select(*KEY, "hits"))
    return out.groupBy(*KEY).agg(F.sum("hits").alias("hits")).where("hits <> 0")


def remove(counters: DataFrame, removed: DataFrame) -> DataFrame:
    """Counters without the hits of ``removed`` counters; a negative result means rows that were never there."""
    return add(counters, removed.withColumn("hits", -F.col("hits")))


def check(counters: DataFrame) -> DataFrame:
    """The counters themselves; raises ``NegativeHits`` if any is below zero."""
    if not counters.where("hits < 0").isEmpty():
        raise NegativeHits("rows were removed that had not been added")
    return counters


def to_bitmaps(counters: DataFrame) -> DataFrame:
    return counters.where("hits > 0").groupBy("gid", "lot").agg(F.bit_or(one_bit(F.col("bit"))).alias("bits"))


def estimate(counters: DataFrame, spec: CubeSpec, m: int = sketch.M, combos: Sequence[GroupBy] | None = None) -> DataFrame:
    return sketch.read(to_bitmaps(counters), spec, m, combos)


def expire(periods: DataFrame, cutoff, period: str = "period") -> DataFrame:
    """Counters of the periods from ``cutoff`` on, added up: whole blocks go at once."""
    return add(periods.where(F.col(period) >= cutoff).drop(period))


def profile(counters: DataFrame) -> DataFrame:
    """Hits by group-by and bit position; about half of what the position before has."""
    return counters.groupBy("gid", "bit").agg(F.sum("hits").alias("hits"))
