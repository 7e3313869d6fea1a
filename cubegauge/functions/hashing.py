"""Key hashes: non-negative BIGINTs from dimension members, fast (xxhash64) or the same in other engines (md5)."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column
from pyspark.sql import functions as F

FAMILIES = ("xxhash64", "md5")


def tagged_text(value: Column) -> Column:
    """A text that tells null, empty and any other value apart, by a tag and the length in front."""
    text = value.cast("string")
    return F.when(value.isNull(), "N").otherwise(F.concat(F.lit("V"), F.length(text).cast("string"), F.lit(":"), text))


def member_hash(value: Column, position: int, seed: int) -> Column:
    """Fast hash of one member; null is a member of its own and types are made equal first."""
    return F.xxhash64(F.lit(seed), F.lit(position), value.isNull(), value.cast("string"))


def md5_number(text: Column) -> Column:
    """The first 60 bits of a text's md5."""
    return F.conv(F.substring(F.md5(text), 1, 15), 16, 10).cast("long")


def non_negative(h: Column) -> Column:
    return F.shiftrightunsigned(h, 1)


def key_hash(values: Sequence[Column], gid: Column, family: str = "xxhash64", seed: int = 42) -> Column:
    """Hash of a projected row of group-by ``gid``."""
    if family == "md5":
        return md5_number(F.concat_ws("|", gid.cast("string"), *(tagged_text(v) for v in values)))
    if family != "xxhash64":
        raise ValueError(f"unknown family {family}")
    return non_negative(F.xxhash64(gid.cast("int"), *(member_hash(v, i, seed) for i, v in enumerate(values))))


def lot_and_bits(h: Column, m: int, length: int) -> tuple[Column, Column]:
    """Lot of a hash among m, and the rest of its bits, of which a bitmap has ``length``."""
    lots = F.lit(m).cast("long")
    return F.pmod(h, lots).cast("int"), F.call_function("div", h, lots).bitwiseAND(F.lit((1 << length) - 1).cast("long"))
