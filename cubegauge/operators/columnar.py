"""Large cubes within a task: group-bys are packed, told apart and hashed by numpy over columns of member numbers.

Members of each level are numbered once per run of rows, so that a projected row is a whole number of a few bits for
each dimension. Repeats within a run are dropped before anything is hashed. Hashes are those of the row-wise expansion.
"""

from __future__ import annotations

import hashlib
import sys
from collections.abc import Callable, Iterator, Sequence
from math import prod

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import hashing
from ..plans.model import CubeSpec, GroupBy, chosen
from ..sources.tables import scratch

#: From so many group-bys on, numbering members pays.
LARGE = 4
#: Rows that a task numbers together (cut between keys where sizes are counted), and keys hashed together in cache.
RUN, BLOCK = 1 << 19, 1 << 14
COUNTED_RUN = 1 << 18
#: Combinations of members (by estimated numbers) that one task counts.
FEW_CELLS = 1 << 20
#: Bits that a packed key may have.
PACKED = 63

U64, U32 = np.uint64, np.uint32


# --- Runs of rows and packed keys -------------------------------------------------------------------------------------


class Numbered:
    """A run of rows: for each level the number of each row's member, and the members themselves.

    ``by_length`` numbers texts in the order of their lengths.
    """

    def __init__(self, table, names: Sequence[str], by_length: bool = False):
        import pyarrow.compute as pc

        self.rows = table.num_rows
        self.codes, self.members, self.bits = {}, {}, {}
        for c in names:
            column = table.column(c).combine_chunks().dictionary_encode("encode")
            if hasattr(column, "chunks"):
                column = column.chunk(0)
            self.codes[c] = column.indices.to_numpy(zero_copy_only=False).astype(np.int64)
            self.members[c] = column.dictionary
            if by_length:
                order = np.argsort(pc.binary_length(column.dictionary).to_numpy(zero_copy_only=False), kind="stable")
                rank = np.empty(len(order), dtype=np.int64)
                rank[order] = np.arange(len(order))
                self.codes[c], self.members[c] = rank[self.codes[c]], column.dictionary.take(order)
            self.bits[c] = max(len(column.dictionary) - 1, 0).bit_length()


def _packed(run: Numbered, groups: Sequence[GroupBy], rank: bool) -> Iterator[tuple[GroupBy, np.ndarray | None, int]]:
    """Each group-by with the packed key of every row and its bits; group-bys that begin alike share that part.

    Keys of more than ``PACKED`` bits are None, or with ``rank`` what is packed so far is numbered anew first: numbers
    of rows and of members fit in 63 bits together.
    """
    stack: list[tuple[str, np.ndarray | None, int]] = []
    for g in sorted(groups, key=lambda g: g.levels):
        same = 0
        while same < min(len(stack), len(g.columns)) and stack[same][0] == g.columns[same]:
            same += 1
        del stack[same:]
        for c in g.columns[same:]:
            key, bits = (stack[-1][1], stack[-1][2]) if stack else (run.codes[c], 0)
            if not stack:
                bits = run.bits[c]
            elif key is not None:
                if bits + run.bits[c] > PACKED and rank:
                    known, key = np.unique(key, return_inverse=True)
                    bits = max(len(known) - 1, 0).bit_length()
                if bits + run.bits[c] > PACKED and not rank:
                    key = None
                else:
                    key = (key << run.bits[c]) | run.codes[c]
                    bits += run.bits[c]
            stack.append((c, key, bits))
        yield g, (stack[-1][1] if stack else np.zeros(min(run.rows, 1), dtype=np.int64)), (stack[-1][2] if stack else 0)


def _marked(keys: np.ndarray, bits: int) -> np.ndarray:
    seen = np.zeros(1 << bits, dtype=bool)
    seen[keys] = True
    return seen


def _count(keys: np.ndarray, bits: int) -> int:
    if bits < 62 and (1 << bits) <= 8 * len(keys):
        return int(np.count_nonzero(_marked(keys, bits)))
    ordered = np.sort(keys)
    return int(np.count_nonzero(ordered[1:] != ordered[:-1])) + 1 if len(ordered) else 0


def _distinct(keys: np.ndarray, bits: int, sort: bool) -> np.ndarray | None:
    """The different keys; None where finding them costs more than hashing repeats."""
    if bits < 62 and (1 << bits) <= (8 if sort else 2) * len(keys):
        return np.flatnonzero(_marked(keys, bits))
    if not sort:
        return None
    ordered = np.sort(keys)
    first = np.empty(len(ordered), dtype=bool)
    first[:1] = True
    np.not_equal(ordered[1:], ordered[:-1], out=first[1:])
    return ordered[first]


def _key_blocks(run: Numbered, g: GroupBy, keys: np.ndarray | None, bits: int, sort: bool) -> Iterator[list[np.ndarray]]:
    """The different projected rows of a run, at most ``BLOCK`` at a time: a list of member numbers for each level."""
    different = None if keys is None else _distinct(keys, bits, sort)
    if different is None:
        for at in range(0, run.rows, BLOCK):
            yield [run.codes[c][at : at + BLOCK] for c in g.columns]
        return
    for at in range(0, len(different), BLOCK):
        left, out = different[at : at + BLOCK], []
        for c in reversed(g.columns):
            out.append(left & ((1 << run.bits[c]) - 1))
            left = left >> run.bits[c]
        yield out[::-1]


def _runs(batches, size: int, key: str | None = None):
    """Tables of about ``size`` rows; if sorted by ``key``, no member of it is in two of them."""
    import pyarrow as pa

    held, rows = [], 0
    for batch in batches:
        if not batch.num_rows:
            continue
        held.append(batch)
        rows += batch.num_rows
        if rows < size:
            continue
        table = pa.Table.from_batches(held)
        cut = rows
        if key is not None:
            codes = table.column(key).combine_chunks().dictionary_encode("encode")
            codes = (codes.chunk(0) if hasattr(codes, "chunks") else codes).indices.to_numpy(zero_copy_only=False)
            cut = int(np.flatnonzero(codes != codes[-1])[-1]) + 1 if codes[0] != codes[-1] else 0
        if cut:
            yield table.slice(0, cut)
        held = table.slice(cut).combine_chunks().to_batches() if cut < rows else []
        rows -= cut
        if not cut:  # one member fills the run, which grows until another follows
            size = 2 * rows
    if rows:
        yield pa.Table.from_batches(held)


# --- Hashes as Spark's functions have them ----------------------------------------------------------------------------

P1, P2, P3, P4, P5 = (U64(x) for x in (0x9E3779B185EBCA87, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x85EBCA77C2B2AE63, 0x27D4EB2F165667C5))


def _turned(x, r: int):
    return (x << U64(r)) | (x >> U64(64 - r))


def _mixed(h):
    h = h ^ (h >> U64(33))
    h = h * P2
    h = h ^ (h >> U64(29))
    h = h * P3
    return h ^ (h >> U64(32))


def _prepared(values):
    """What a long brings into xxhash64, whatever was hashed before it."""
    return _turned(values * P2, 31) * P1


def _hash_int(value: int, seed: int):
    h = np.array([seed], dtype=U64) + P5 + U64(4)
    h = h ^ (np.array([value], dtype=U64) * P1)
    return _mixed(_turned(h, 23) * P2 + P3)


def _hash_prepared(prepared, seed):
    h = (seed + (P5 + U64(8))) ^ prepared
    return _mixed(_turned(h, 27) * P1 + P4)


_NOTHING = _prepared(np.zeros(1, dtype=U64))


class Xxhash:
    """``xxhash64(gid, member hashes..)`` without its sign bit; members come hashed."""

    sort = False

    def __init__(self, run: Numbered):
        self.values = {c: _prepared(m.to_numpy(zero_copy_only=False).astype(np.int64).view(U64)) for c, m in run.members.items()}

    def __call__(self, g: GroupBy, dims: Sequence[str | None], codes: list[np.ndarray]) -> np.ndarray:
        h, left = _hash_int(g.gid, 42), iter(codes)
        for c in dims:
            h = _hash_prepared(_NOTHING if c is None else self.values[c][next(left)], h)
        return h >> U64(1)


_START = (0x67452301, 0xEFCDAB89, 0x98BADCFE, 0x10325476)


def _md5_steps() -> list[tuple]:
    """For each step its round, its word's place, the sine and the left shift."""
    turns, out = [(7, 12, 17, 22), (5, 9, 14, 20), (4, 11, 16, 23), (6, 10, 15, 21)], []
    for i in range(64):
        step, k = divmod(i, 16)
        out.append((step, (k, (5 * i + 1) % 16, (3 * i + 5) % 16, 7 * i % 16)[step], int(abs(np.sin(i + 1.0)) * 4294967296.0), turns[step][i % 4]))
    return out


_STEPS = _md5_steps()
#: Sine and shifts as arrays, which numpy takes faster than numbers.
_AS_ARRAYS = [tuple(np.array(x, dtype=U32) for x in (sine, left, 32 - left)) for _, _, sine, left in _STEPS]
#: Bytes of a text that one block of md5 holds.
ONE_BLOCK = 55
ALL_32 = (1 << 32) - 1


def md5_of_block(words: list[np.ndarray | int | None], n: int) -> np.ndarray:
    """The first 60 bits of the md5 of n texts of one block each; words that are numbers are the same in all, None is 0.

    Steps before the first word that differs are taken once for all texts.
    """
    state, done = list(_START), 0
    while done < 16 and not isinstance(words[done], np.ndarray):
        a, b, c, d = state
        x = (a + (d ^ (b & (c ^ d))) + _STEPS[done][2] + (words[done] or 0)) & ALL_32
        left = _STEPS[done][3]
        state = [d, (b + (x << left | x >> (32 - left))) & ALL_32, b, c]
        done += 1
    a, b, c, d = (np.full(n, x, dtype=U32) for x in state)
    t, u, e = (np.empty(n, dtype=U32) for _ in range(3))
    for i in range(done, 64):
        (step, place, number, _), (sine, left, right) = _STEPS[i], _AS_ARRAYS[i]
        if step == 0:
            np.bitwise_xor(c, d, t), np.bitwise_and(t, b, t), np.bitwise_xor(t, d, t)
        elif step == 1:
            np.bitwise_xor(b, c, t), np.bitwise_and(t, d, t), np.bitwise_xor(t, c, t)
        elif step == 2 and i % 2 == 0:
            np.bitwise_xor(b, c, e), np.bitwise_xor(e, d, t)
        elif step == 2:  # what was b and c in the step before is now c and d
            np.bitwise_xor(b, e, t)
        else:
            np.invert(d, t), np.bitwise_or(t, b, t), np.bitwise_xor(t, c, t)
        word = words[place]
        if isinstance(word, np.ndarray):
            np.add(t, word, t)
        elif word:
            sine = np.array((number + word) & ALL_32, dtype=U32)
        np.add(t, sine, t)
        np.add(t, a, t)
        np.left_shift(t, left, u)
        np.right_shift(t, right, t)
        np.bitwise_or(t, u, t)
        np.add(t, b, a)  # a is free: it becomes the new b
        a, b, c, d = d, a, b, c
    first = (a + U32(_START[0])).byteswap().astype(U64) << U64(32)
    return (first | (b + U32(_START[1])).byteswap().astype(U64)) >> U64(4)


class Md5:
    """The first 60 bits of the md5 of group-by and tagged texts, joined by bars; members come as tagged texts."""

    sort = True

    def __init__(self, run: Numbered):
        self.texts = {c: [t.encode() for t in m.to_pylist()] for c, m in run.members.items()}
        self.longest = {c: max(map(len, t), default=0) for c, t in self.texts.items()}
        self.pieces: dict[tuple, tuple[list[np.ndarray], np.ndarray]] = {}

    def piece(self, c: str, before: bytes, after: bytes):
        """Texts of a level with what surrounds them, as words from the left, and their lengths."""
        if (c, before, after) not in self.pieces:
            texts = [before + t + after for t in self.texts[c]]
            width = -(-max(map(len, texts)) // 8)
            words = np.array(texts, dtype=f"S{8 * width}").view(U64).reshape(len(texts), width)
            lengths = np.array([len(t) for t in texts], dtype=np.uint8)
            self.pieces[c, before, after] = [np.ascontiguousarray(words[:, j]) for j in range(width)], lengths
        return self.pieces[c, before, after]

    def __call__(self, g: GroupBy, dims: Sequence[str | None], codes: list[np.ndarray]) -> np.ndarray:
        if not codes:
            return np.array([_md5_number(b"|".join([str(g.gid).encode(), *[b"A"] * len(dims)]))], dtype=U64)
        if len(str(g.gid)) + sum(1 + (1 if c is None else self.longest[c]) for c in dims) > ONE_BLOCK:
            return self.plain(g, dims, codes)
        n = len(codes[0])
        words: list[np.ndarray | int] = [0] * 7
        pending, left = str(g.gid).encode(), iter(codes)
        same, start = 0, None  # bytes that all texts begin with, and the place of the next one: an array where it differs
        last = max(i for i, c in enumerate(dims) if c is not None)
        for i, c in enumerate(dims[: last + 1]):
            if c is None:
                pending += b"|A"
                continue
            after = b"|A" * (len(dims) - 1 - last) + b"\x80" if i == last else b""
            of = next(left)
            pending += b"|"
            if start is None:
                same = start = len(pending)
                for j in range(0, same, 8):
                    words[j // 8] = int.from_bytes(pending[j : j + 8], "little")
                pending = b""
            values, lengths = self.piece(c, pending, after)
            self.put(words, start, [v.take(of, mode="clip") for v in values])
            mine = lengths.take(of, mode="clip")
            fewest = int(mine.min())
            if fewest == int(mine.max()):
                start = start + (U64(fewest) if isinstance(start, np.ndarray) else fewest)
            else:
                start = start + mine.astype(U64)
            pending = b""
        halves: list[np.ndarray | int | None] = []
        for w in words:
            if isinstance(w, np.ndarray):
                low = int(w[0]) & ALL_32 if 4 * len(halves) + 4 <= same else w.astype(U32)
                halves += [low, np.ascontiguousarray(w.view(U32)[1::2])]
            else:
                halves += [w & ALL_32, w >> 32]
        length = ((start - U64(1)) << U64(3)).astype(U32) if isinstance(start, np.ndarray) else (start - 1) << 3
        return md5_of_block([*halves, length, None], n)

    @staticmethod
    def put(words: list[np.ndarray | int], start: np.ndarray | int, values: list[np.ndarray]) -> None:
        """Texts put into words from their places on; ``values`` are the caller's to change."""

        def add(place: int, part: np.ndarray) -> None:
            if place >= len(words):  # nothing of a text of one block
                return
            held = words[place]
            words[place] = np.bitwise_or(part, held if isinstance(held, np.ndarray) else U64(held), part) if isinstance(held, np.ndarray) or held else part

        at, shift = start >> 3 if isinstance(start, int) else start >> U64(3), None
        if isinstance(start, int):
            shift = 8 * (start & 7)
            back = None if shift == 0 else U64(64 - shift)
            if back is None:
                parts = values
            else:
                over = [v >> back for v in values]
                parts = [np.left_shift(v, U64(shift), v) for v in values] + [over[-1]]
                for low, high in zip(parts[1:-1], over):
                    np.bitwise_or(low, high, low)
            for j, part in enumerate(parts):
                add(at + j, part)
            return
        shift = (start & U64(7)) << U64(3)
        back = U64(63) - shift
        over = [(v >> U64(1)) >> back for v in values]
        parts = [np.left_shift(v, shift, v) for v in values] + [over[-1]]
        for low, high in zip(parts[1:-1], over):
            np.bitwise_or(low, high, low)
        lowest, highest = int(at.min()), int(at.max())
        for place in range(lowest, highest):
            only = U64(0) - (at == U64(place)).astype(U64)
            for j, part in enumerate(parts):
                mine = part & only
                np.bitwise_xor(part, mine, part)  # what is left begins further on
                add(place + j, mine)
        for j, part in enumerate(parts):
            add(highest + j, part)

    def plain(self, g: GroupBy, dims: Sequence[str | None], codes: list[np.ndarray]) -> np.ndarray:
        columns, left = [], iter(codes)
        for c in dims:
            columns.append([b"A"] * len(codes[0]) if c is None else [self.texts[c][k] for k in next(left)])
        gid = str(g.gid).encode()
        return np.array([_md5_number(b"|".join((gid, *row))) for row in zip(*columns)], dtype=U64)


def _md5_number(text: bytes) -> int:
    return int(hashlib.md5(text).hexdigest()[:15], 16)


# --- Bitmaps ----------------------------------------------------------------------------------------------------------


def _places(h: np.ndarray, m: int, length: int) -> np.ndarray:
    """Lot and bit of each hash as one number; where m is a power of two, half a hash tells them unless its bits are all 0."""
    least = m.bit_length() - 1
    if not m & (m - 1) and length <= 32 and least < 32:
        half = h.astype(U32)
        y = half >> U32(least)
        if y.all():
            bit = np.minimum(np.bitwise_count(~y & (y - U32(1))), np.uint8(length - 1))
            return ((half & U32(m - 1)) * U32(length) + bit).astype(np.int64)
    if m & (m - 1):
        lot, y = h % U64(m), h // U64(m)
    else:
        lot, y = h & U64(m - 1), h >> U64(m.bit_length() - 1)
    y = y & U64((1 << length) - 1)
    bit = np.minimum(np.bitwise_count(~y & (y - U64(1))), length - 1)
    return (lot * U64(length) + bit).astype(np.int64)


def _dims(spec: CubeSpec, g: GroupBy) -> list[str | None]:
    return [d.levels[a - 1] if a else None for d, a in zip(spec.dims, g.levels)]


def bitmaps(rows: DataFrame, spec: CubeSpec, combos: Sequence[GroupBy] | None, m: int, length: int, family: str, seed: int) -> DataFrame:
    """``gid, lot, bits``: bitmaps of the rows of each task; ``rows`` are level columns."""
    hasher: Callable = {"md5": Md5, "xxhash64": Xxhash}[family]
    groups = chosen(spec, combos)
    names = [c for c in spec.columns if any(c in g.columns for g in groups)]
    position = {c: i for i, d in enumerate(spec.dims) for c in d.levels}
    if family == "md5":
        values = [hashing.tagged_text(F.col(c)).alias(c) for c in names]
    else:
        values = [hashing.member_hash(F.col(c), position[c], seed).alias(c) for c in names]
    values = values or [F.lit(0).alias("none")]

    def fill(batches):
        import pyarrow as pa

        hits = np.zeros((len(groups), m * length), dtype=bool)
        place = {g.gid: i for i, g in enumerate(groups)}
        for table in _runs(batches, RUN):
            run = Numbered(table, names, by_length=family == "md5")  # texts of equal length have what follows in equal places
            hashed = hasher(run)
            for g, keys, bits in _packed(run, groups, rank=False):
                dims, mine = _dims(spec, g), hits[place[g.gid]]
                blocks = _key_blocks(run, g, keys, bits, hashed.sort) if g.columns else [[]]
                for codes in blocks:
                    mine[_places(hashed(g, dims, codes), m, length)] = True
        lots = hits.reshape(len(groups), m, length)
        at, lot = np.nonzero(lots.any(axis=2))
        sums = (lots[at, lot] * (np.int64(1) << np.arange(length, dtype=np.int64))).sum(axis=1, dtype=np.int64)
        gids = np.array([g.gid for g in groups], dtype=np.int32)[at]
        if len(gids):
            yield pa.RecordBatch.from_arrays([pa.array(gids), pa.array(lot.astype(np.int32)), pa.array(sums)], ["gid", "lot", "bits"])

    return rows.select(*values).mapInArrow(fill, "gid int, lot int, bits long")


# --- Exact sizes ------------------------------------------------------------------------------------------------------


def sizes(rows: DataFrame, spec: CubeSpec, combos: Sequence[GroupBy] | None, stored: bool = False) -> DataFrame:
    """``gid, size`` of every chosen group-by that has a column; ``rows`` are canonical level columns.

    Rows are written once below the shared folder, unless they are ``stored`` and as cheap to read again. Each group-by is counted among rows dealt by one of its own
    columns, that with the most members, so that its keys of different tasks differ and no key travels: rows move once
    for each such column. Where the columns still needed have few combinations, only those move.
    """
    spark, groups = rows.sparkSession, [g for g in chosen(spec, combos) if g.columns]
    if not groups:
        return spark.createDataFrame([], "gid int, size long")
    kept = rows
    if not stored:
        path = scratch(spark, "levels")
        rows.write.parquet(path)
        kept = spark.read.schema(rows.schema).parquet(path)
    names = [c for c in spec.columns if any(c in g.columns for g in groups)]
    counted = kept.agg(F.count(F.lit(1)).alias("_n"), *(F.approx_count_distinct(c).alias(c) for c in names)).first()
    n = counted["_n"]
    parts = max(1, min(4 * spark.sparkContext.defaultParallelism, n >> 14), n >> 19)

    def cells(columns) -> int:
        return prod(max((counted[c] + 1 for c in d.levels if c in columns), default=1) for d in spec.dims)

    out, left = None, groups
    while left:
        used = [c for c in names if any(c in g.columns for g in left)]
        if cells(used) <= FEW_CELLS:  # what is left fits a task, however many rows there are
            found = kept.select(*used).distinct().repartition(1).mapInArrow(_counter(spec, left, None), "gid int, size long")
            left = []
        else:
            by = max(used, key=lambda c: counted[c])
            mine = [g for g in left if by in g.columns]
            left = [g for g in left if by not in g.columns]
            base = kept.select(*[c for c in used if any(c in g.columns for g in mine)])
            if cells(base.columns) < n // 8:
                base = base.distinct()
            dealt = base.repartition(parts, by).sortWithinPartitions(by)
            found = dealt.mapInArrow(_counter(spec, mine, by), "gid int, size long")
        out = found if out is None else out.unionByName(found)
    return out.groupBy("gid").agg(F.sum("size").alias("size"))


def _counter(spec: CubeSpec, groups: list[GroupBy], by: str | None):
    """Sizes within a task that has all rows of a member of ``by``, or all rows there are."""
    names = [c for c in spec.columns if any(c in g.columns for g in groups)]

    def count(batches):
        import pyarrow as pa

        total = dict.fromkeys((g.gid for g in groups), 0)
        for table in _runs(batches, COUNTED_RUN if by else sys.maxsize, by):
            run = Numbered(table, names)
            for g, keys, bits in _packed(run, groups, rank=True):
                total[g.gid] += _count(keys, bits)
        yield pa.RecordBatch.from_arrays([pa.array(list(total), pa.int32()), pa.array(list(total.values()), pa.int64())], ["gid", "size"])

    return count
