"""Skewed data: a Zipf generator over declared cardinalities, and an integer remap of existing keys."""

from __future__ import annotations

import sys
from bisect import bisect_left
from decimal import Decimal
from functools import reduce
from operator import mul

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.hashing import md5_number
from ..plans.model import CubeSpec


def _weights(n: int, z: float) -> list[float]:
    w = 1.0 / np.arange(1, n + 1, dtype=float) ** z
    c = np.cumsum(w / w.sum())
    c[-1] = 1.0
    return c.tolist()


def zipf_fact(spark: SparkSession, spec: CubeSpec, sizes: dict[str, int], n_rows: int, z: float, seed: int = 42) -> DataFrame:
    """``n_rows`` rows whose finest members are Zipf-drawn per dimension (z = 0: uniform); parents map uniformly.

    ``sizes``: members of each level. A member is found by binary search of a uniform number among cumulative
    weights (a fixed array of the dimension's size), its parents by seeded hashes.
    """
    df = spark.range(n_rows)
    for i, d in enumerate(spec.dims):
        n = sizes[d.levels[0]]
        u = F.rand(seed * 1000 + i)
        if z == 0:
            df = df.withColumn(d.levels[0], F.floor(u * n).cast("long"))
        else:
            bounds = spark.createDataFrame([(_weights(n, z),)], "cum array<double>")
            # Lowest index whose cumulative weight reaches u: halve [lo, hi) as often as the size asks.
            find = (
                f"aggregate(sequence(1, {max(1, int(n).bit_length())}), named_struct('lo', 0, 'hi', {n - 1}), "
                "(s, x) -> if(s.lo >= s.hi, s, if(cum[(s.lo + s.hi) div 2] < _u, "
                "named_struct('lo', int((s.lo + s.hi) div 2) + 1, 'hi', s.hi), named_struct('lo', s.lo, 'hi', int((s.lo + s.hi) div 2)))), s -> bigint(s.lo))"
            )
            df = df.withColumn("_u", u).crossJoin(F.broadcast(bounds)).withColumn(d.levels[0], F.expr(find)).drop("_u", "cum")
        for child, parent in zip(d.levels, d.levels[1:]):
            df = df.withColumn(parent, F.pmod(F.xxhash64(F.lit(seed), F.lit(parent), F.col(child)), F.lit(sizes[parent])))
    return df.drop("id")


#: Weight of the most frequent member of a portable draw.
TOP_WEIGHT = 1 << 40


def portable_weights(n: int, z: float) -> np.ndarray:
    """Whole-number Zipf weights of n members; z is a multiple of one half, so that any engine computes the same."""
    if z < 0 or 2 * z != int(2 * z):
        raise ValueError("z must be a multiple of one half")
    k = np.arange(1, n + 1, dtype=float)
    divisor = np.sqrt(k) if 2 * z % 2 else np.ones(n)
    for _ in range(int(z)):
        divisor = divisor * k
    return np.floor(TOP_WEIGHT / divisor).astype(np.int64)


def portable_fact(spark: SparkSession, spec: CubeSpec, sizes: dict[str, int], n_rows: int, z: float) -> DataFrame:
    """``id`` and the levels of ``n_rows`` rows, Zipf-drawn by whole-number weights and md5, the same in any engine.

    A row's finest members are found by binary search among cumulative weights, a literal array of the dimension's
    size; parents are hashes of their children.
    """
    df = spark.range(n_rows)
    for d in spec.dims:
        base = d.levels[0]
        cum = np.cumsum(portable_weights(sizes[base], z))
        find = (
            f"aggregate(sequence(1, {len(cum).bit_length()}), named_struct('lo', 0, 'hi', {len(cum) - 1}), "
            "(s, x) -> if(s.lo >= s.hi, s, if(element_at(cum, int((s.lo + s.hi) div 2) + 1) <= u, "
            "named_struct('lo', int((s.lo + s.hi) div 2) + 1, 'hi', s.hi), named_struct('lo', s.lo, 'hi', int((s.lo + s.hi) div 2)))), s -> bigint(s.lo))"
        )
        u = F.pmod(md5_number(F.concat_ws("|", F.lit(base), F.col("id").cast("string"))), F.lit(int(cum[-1])))
        literal = f"cast(split('{','.join(map(str, cum))}', ',') as array<bigint>)"
        df = df.withColumn("_u", u).withColumn(base, F.expr(f"element_at(transform(array({literal}), cum -> element_at(transform(array(_u), u -> {find}), 1)), 1)")).drop("_u")
        for child, parent in zip(d.levels, d.levels[1:]):
            df = df.withColumn(parent, F.pmod(md5_number(F.concat_ws("|", F.lit(parent), F.col(child).cast("string"))), F.lit(sizes[parent])))
    return df


def skew_key(key: Column, size: int, z: int) -> Column:
    """Integer remap of keys 0..size-1 that crowds them toward 0 as z grows; 0 leaves them as they are.

    Powers beyond a long are taken as whole decimals of 38 digits, so that large dimensions lose nothing; so are those
    of keys outside that range, which tables with gaps between their keys have. A key whose place is no long raises.
    """
    if size ** (z + 1) >= 10**38:
        raise ValueError("key space too large for this skew")
    k = key.cast("long")

    def at(at_once: int) -> Column:
        powers = [reduce(mul, [k] * min(at_once, z + 1 - done)) for done in range(0, z + 1, at_once)]
        if len(powers) == 1 and z:
            return F.call_function("div", powers[0], F.lit(size**z).cast("long"))
        return F.call_function("div", reduce(mul, [p.cast("decimal(19,0)") for p in powers]), F.lit(Decimal(size**z)))

    if not z:
        return k
    at_once = next(n for n in range(z + 1, 0, -1) if n == 1 or size**n < 1 << 63)
    most = bisect_left(range(sys.maxsize), min(size**z << 63, 10**38), key=lambda x: x ** (z + 1)) - 1
    inside = F.when(k.between(0, size - 1), at(at_once)).when(k.between(-most, most), at(1))
    return inside.when(k.isNotNull(), F.raise_error(F.lit("key too large for this skew")))
