"""Benchmark decontamination by suffix arrays over training shards.

A task turns its documents into shards of about half a million words. In a shard, the suffix array holds every position at
which a match can begin (its next words form a pair that the test set has), sorted by the words that follow, as deep
as the longest test item. Every test suffix is binary-searched in it, column by column of packed word numbers. The
range of a window gives all its occurrences; the test suffixes whose places are next to a position, before and after,
give the longest verbatim match that begins there. Shards are built, searched and dropped within a task, so nothing of
the corpus is shuffled.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import map_arrow, read_table, utf8, word_hashes, word_table

WINDOW = 10
#: Test texts reach the tasks in blocks of at most about so many bytes, one pass over the documents for each.
BLOCK_BYTES = 16 << 20
SHARD_WORDS = 1 << 19
#: Positions compared with their neighbours at a time.
_SLICE = 1 << 17
_TABLE = word_table("alnum")
_U = np.uint64


class TestSet:
    """Numbered words of a block of test items and their searchable suffixes."""

    __test__ = False

    def __init__(self, items: list[tuple[str, bytes]], window: int = WINDOW):
        hashed = [(i, word_hashes(t, _TABLE)) for i, t in items]
        hashed = [(i, h) for i, h in hashed if len(h)]
        self.names = sorted({i for i, _ in hashed})
        at = {n: k for k, n in enumerate(self.names)}
        self.vocabulary = np.unique(np.concatenate([h for _, h in hashed])) if hashed else np.empty(0, _U)
        self.bits = max(1, int(len(self.vocabulary)).bit_length())
        self.width = 64 // self.bits
        self.deepest = max((len(h) for _, h in hashed), default=1)
        words, starts, lengths, owner = [], [], [], []
        base = 0
        for name, h in hashed:
            for o in range(max(1, len(h) - window + 1)):
                starts.append(base + o)
                lengths.append(min(window, len(h)))
                owner.append(at[name])
            words.append(np.append(np.searchsorted(self.vocabulary, h) + 1, 0))
            base += len(h) + 1
        self.words = np.concatenate([*words, np.zeros(self.deepest + self.width, np.int64)]) if words else np.zeros(1, np.int64)
        self.packed = pack(self.words, self.bits, self.width)
        self._group_windows(*(np.array(x, np.int64) for x in (starts, lengths, owner)))
        shortest = int(self.lengths.min()) if len(starts) else 2
        inside = np.flatnonzero((self.words[:-1] > 0) & (self.words[1:] > 0))
        #: All suffixes in order, those shorter than a window too.
        self.suffixes = suffix_array(self.packed, np.flatnonzero(self.words > 0), self.width, self.deepest)
        self.pairs = None if shortest < 2 else np.unique((self.words[inside] << self.bits) | self.words[inside + 1])

    def _group_windows(self, starts: np.ndarray, lengths: np.ndarray, owner: np.ndarray) -> None:
        """Keep one of equal windows, with the items that have it (``owners`` from ``first`` to the next)."""
        columns = []
        for depth in range(0, int(lengths.max(initial=0)), self.width):
            left = np.clip(lengths - depth, 0, self.width)
            whole = self.packed[starts + np.minimum(depth, np.maximum(lengths - 1, 0))]
            columns.append(np.where(left > 0, whole >> ((self.width - left) * self.bits).astype(_U), _U(0)))
        order = np.lexsort((owner, *columns[::-1], lengths)) if len(starts) else np.zeros(0, np.int64)
        new = np.ones(len(order), bool)
        if len(order):
            same = lengths[order[1:]] == lengths[order[:-1]]
            for c in columns:
                same &= c[order[1:]] == c[order[:-1]]
            new[1:] = ~same
        self.starts, self.lengths, self.owners = starts[order[new]], lengths[order[new]], owner[order]
        self.first = np.append(np.flatnonzero(new), len(order))

    def number(self, hashes: np.ndarray) -> np.ndarray:
        """Word numbers, 0 for words that no item has."""
        if not len(self.vocabulary):
            return np.zeros(len(hashes), np.int64)
        i = np.minimum(np.searchsorted(self.vocabulary, hashes), len(self.vocabulary) - 1)
        return np.where(self.vocabulary[i] == hashes, i + 1, 0)


def pack(words: np.ndarray, bits: int, width: int) -> np.ndarray:
    """At each position, the next ``width`` word numbers in one integer that sorts as they do."""
    padded = np.concatenate([words, np.zeros(width, words.dtype)]).astype(_U)
    out = np.zeros(len(words), _U)
    for i in range(width):
        out = (out << _U(bits)) | padded[i : i + len(words)]
    return out


def suffix_array(packed: np.ndarray, starts: np.ndarray, width: int, deepest: int) -> np.ndarray:
    """``starts`` in the order of the words that follow them, to ``deepest`` words; only ties are looked at again."""
    order = np.argsort(packed[starts], kind="stable")
    sa = starts[order]
    key = packed[sa]
    new = np.ones(len(sa), bool)
    new[1:] = key[1:] != key[:-1]
    depth = width
    while depth < deepest:
        group = np.cumsum(new) - 1
        tied = np.bincount(group)[group] > 1 if len(sa) else np.zeros(0, bool)
        if not tied.any():
            break
        where = np.flatnonzero(tied)
        nxt = packed[sa[where] + depth]
        by = np.lexsort((nxt, group[where]))
        sa[where] = sa[where][by]
        nxt, g = nxt[by], group[where]
        new[where[1:]] |= (g[1:] == g[:-1]) & (nxt[1:] != nxt[:-1])
        depth += width
    return sa


def _bound(values, sa, packed, depth, shift, lo, hi, right):
    """Vectorised binary search of one column within each suffix's current range."""
    lo, hi = lo.copy(), hi.copy()
    while (open_ := np.flatnonzero(lo < hi)).size:
        mid = (lo[open_] + hi[open_]) >> 1
        seen = packed[sa[mid] + depth] >> shift[open_]
        go = seen <= values[open_] if right else seen < values[open_]
        lo[open_] = np.where(go, mid + 1, lo[open_])
        hi[open_] = np.where(go, hi[open_], mid)
    return lo


def search(test: TestSet, sa: np.ndarray, packed: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Ranges of the suffix array that begin with each test suffix's window."""
    lo, hi = np.zeros(len(test.starts), np.int64), np.full(len(test.starts), len(sa), np.int64)
    for depth in range(0, int(test.lengths.max(initial=0)), test.width):
        left = test.lengths - depth
        live = np.flatnonzero((left > 0) & (lo < hi))
        if not len(live):
            break
        shift = (np.maximum(test.width - left[live], 0) * test.bits).astype(_U)
        values = test.packed[test.starts[live] + depth] >> shift
        a = _bound(values, sa, packed, depth, shift, lo[live], hi[live], False)
        b = _bound(values, sa, packed, depth, shift, lo[live], hi[live], True)
        lo[live], hi[live] = a, b
    return lo, np.maximum(lo, hi)


def insertion_points(test: TestSet, sa: np.ndarray, packed: np.ndarray) -> np.ndarray:
    """For each test suffix, in order, how many entries of the suffix array sort before it."""
    lo, hi = np.zeros(len(test.suffixes), np.int64), np.full(len(test.suffixes), len(sa), np.int64)
    for depth in range(0, test.deepest, test.width):
        live = np.flatnonzero(lo < hi)
        if not len(live):
            break
        values, shift = test.packed[test.suffixes[live] + depth], np.zeros(len(live), _U)
        a = _bound(values, sa, packed, depth, shift, lo[live], hi[live], False)
        b = _bound(values, sa, packed, depth, shift, a, hi[live], True)
        lo[live], hi[live] = a, b
    return lo


def match_lengths(test: TestSet, words: np.ndarray, suffix: np.ndarray, at: np.ndarray) -> np.ndarray:
    """Words that agree from a test position and a shard position on."""
    length = np.zeros(len(suffix), np.int64)
    live = np.arange(len(suffix))
    for _ in range(test.deepest):
        x = test.words[suffix[live] + length[live]]
        live = live[(x > 0) & (x == words[at[live] + length[live]])]
        if not len(live):
            break
        length[live] += 1
    return length


def longest_matches(test: TestSet, words: np.ndarray, sa: np.ndarray, packed: np.ndarray) -> np.ndarray:
    """At each entry of the suffix array, the words of the longest match with any test suffix: one of its neighbours."""
    points, out = insertion_points(test, sa, packed), np.zeros(len(sa), np.int64)
    for i in range(0, len(sa), _SLICE):
        at = sa[i : i + _SLICE]
        after = np.searchsorted(points, np.arange(i, i + len(at)), "right")
        for j in (np.maximum(after - 1, 0), np.minimum(after, len(points) - 1)):
            np.maximum(out[i : i + len(at)], match_lengths(test, words, test.suffixes[j], at), out=out[i : i + len(at)])
    return out


def search_shard(test: TestSet, hashes: list[np.ndarray]):
    """For each document of a shard: spans of hit words, item numbers with a window in it, its longest match."""
    sizes = np.array([len(h) + 1 for h in hashes], np.int64)
    begin = np.concatenate([[0], np.cumsum(sizes)])
    words = np.zeros(int(begin[-1]) + test.deepest + 2 * test.width + 1, np.int64)
    for b, h in zip(begin, hashes):
        words[b : b + len(h)] = test.number(h)
    packed = pack(words, test.bits, test.width)
    if test.pairs is None:
        starts = np.flatnonzero(words > 0)
    else:
        starts = np.flatnonzero((words[:-1] > 0) & (words[1:] > 0))
        two = (words[starts] << test.bits) | words[starts + 1]
        i = np.minimum(np.searchsorted(test.pairs, two), max(0, len(test.pairs) - 1))
        starts = starts[test.pairs[i] == two] if len(test.pairs) else starts[:0]
    starts = starts[starts < begin[-1]]
    empty = np.zeros((0, 2), np.int64)
    spans, found, longest = [empty] * len(hashes), [empty[:, 0]] * len(hashes), np.zeros(len(hashes), np.int64)
    if len(hashes):
        # A match of a single word needs no pair.
        longest = np.logical_or.reduceat(words[: begin[-1]] > 0, begin[:-1]).astype(np.int64)
    if not len(starts) or not len(test.starts):
        return spans, found, longest
    sa = suffix_array(packed, starts, test.width, test.deepest)
    np.maximum.at(longest, np.searchsorted(begin, sa, "right") - 1, longest_matches(test, words, sa, packed))
    lo, hi = search(test, sa, packed)
    hits = np.flatnonzero(hi > lo)
    if not len(hits):
        return spans, found, longest
    count = (hi - lo)[hits]
    suffix = np.repeat(hits, count)
    at = sa[np.repeat(lo[hits] - np.concatenate([[0], np.cumsum(count)[:-1]]), count) + np.arange(int(count.sum()))]
    doc = np.searchsorted(begin, at, "right") - 1
    cover = np.zeros(len(words) + 1, np.int64)
    np.add.at(cover, at, 1)
    np.add.at(cover, at + test.lengths[suffix], -1)
    inside = np.cumsum(cover) > 0
    edges = np.flatnonzero(np.diff(inside, prepend=False, append=False)).reshape(-1, 2)
    home = np.searchsorted(begin, edges[:, 0], "right") - 1
    # Documents meet the items of a window once, however often either repeats.
    met = np.unique(doc * len(test.starts) + suffix)
    home_doc, window = met // len(test.starts), met % len(test.starts)
    many = (test.first[1:] - test.first[:-1])[window]
    item = test.owners[np.repeat(test.first[window] - np.concatenate([[0], np.cumsum(many)[:-1]]), many) + np.arange(int(many.sum()))]
    pairs = np.unique(np.repeat(home_doc, many) * len(test.names) + item)
    for d in np.unique(doc):
        spans[d] = edges[home == d] - begin[d] if len(hashes) < 8 else edges[np.searchsorted(home, d) : np.searchsorted(home, d, "right")] - begin[d]
        found[d] = pairs[np.searchsorted(pairs, d * len(test.names)) : np.searchsorted(pairs, (d + 1) * len(test.names))] % len(test.names)
    return spans, found, longest


def _pass(shared):
    """One pass over the documents: adds what a block of test items has in them to what earlier passes found."""

    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa

        test, held, hashes, total = shared.value, [], [], 0

        def flush():
            spans, found, longest = search_shard(test, hashes)
            at = 0
            for b in held:
                n = b.num_rows
                old = b.column("spans").to_pylist(), b.column("items").to_pylist(), b.column("longest").to_pylist()
                yield pa.RecordBatch.from_arrays(
                    [
                        b.column("row"),
                        pa.array([len(h) for h in hashes[at : at + n]], pa.int64()),
                        pa.array([x + s.ravel().tolist() for x, s in zip(old[0], spans[at : at + n])], pa.list_(pa.int64())),
                        pa.array([x + [test.names[i] for i in f] for x, f in zip(old[1], found[at : at + n])], pa.list_(pa.string())),
                        pa.array([max(x, int(y)) for x, y in zip(old[2], longest[at : at + n])], pa.int64()),
                    ],
                    names=["row", "n_words", "spans", "items", "longest"],
                )
                at += n

        for b in batches:
            texts = b.column("row").field(b.column("row").type.get_field_index("text")).cast(pa.binary()).to_pylist()
            held.append(b)
            for t in texts:
                hashes.append(word_hashes(t or b"", _TABLE))
                total += len(hashes[-1])
            if total >= SHARD_WORDS:
                yield from flush()
                held, hashes, total = [], [], 0
        if held:
            yield from flush()

    return run


def _summary(batches: Iterator) -> Iterator:
    import pyarrow as pa

    for b in batches:
        hit, items = [], []
        for flat, names in zip(b.column("spans").to_pylist(), b.column("items").to_pylist()):
            end = covered = 0
            for s, e in sorted(zip(flat[0::2], flat[1::2])):
                covered += max(0, e - max(s, end))
                end = max(end, e)
            hit.append(covered)
            items.append(sorted(set(names)))
        yield pa.RecordBatch.from_arrays(
            [
                b.column("row"), b.column("n_words"), pa.array(hit, pa.int64()), pa.array([len(i) for i in items], pa.int64()),
                pa.array([hashlib.sha256(",".join(i).encode()).hexdigest() for i in items]), pa.array([h > 0 for h in hit]), b.column("longest"), b.column("spans"), pa.array(items, pa.list_(pa.string())),
            ],
            names=["row", "n_words", "n_hit", "n_items", "items_sha256", "contaminated", "longest_match", "spans", "items"],
        )


def find_contamination(documents: DataFrame, benchmark: DataFrame) -> DataFrame:
    """What of ``benchmark(item_id, text)`` stands verbatim in each row of ``documents``.

    Returns ``row`` (the whole input row, so that no other name can clash), ``n_words``, ``n_hit`` (words inside any
    occurrence of a window: 10 consecutive words of an item, or a shorter item whole), ``n_items``, ``items_sha256``,
    ``contaminated``, ``longest_match`` (words of the longest verbatim match), ``spans`` (word starts and ends of hit
    stretches, flat) and ``items``. Null and empty texts have no words and are never hit; items without words never
    occur; a null item_id counts as the name ``null``; rows of one item_id count as one item. Empty tables give empty
    or clean results. Item texts are read in blocks of bounded size, one pass over the documents for each.
    """
    spark = documents.sparkSession
    items = benchmark.select(F.coalesce(F.col("item_id").cast("string"), F.lit("null")).alias("name"), F.coalesce("text", F.lit("")).alias("text"))
    size = items.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    blocks = max(1, -(-size // BLOCK_BYTES))
    row = documents.select(F.struct("*").alias("row"))
    schema = T.StructType(list(row.schema.fields)).add("n_words", "long").add("spans", T.ArrayType(T.LongType())).add("items", T.ArrayType(T.StringType())).add("longest", "long")
    found = row.select("row", F.array().cast("array<bigint>").alias("spans"), F.array().cast("array<string>").alias("items"), F.lit(0).cast("long").alias("longest"))
    out = T.StructType(list(row.schema.fields))
    for name, kind in (("n_words", "long"), ("n_hit", "long"), ("n_items", "long"), ("items_sha256", "string"), ("contaminated", "boolean"), ("longest_match", "long")):
        out = out.add(name, kind)
    out = out.add("spans", T.ArrayType(T.LongType())).add("items", T.ArrayType(T.StringType()))
    for k in range(blocks):
        block = items if blocks == 1 else items.where(F.pmod(F.xxhash64("name", "text"), F.lit(blocks)) == k)
        test = TestSet([(r.name, bytes(r.text)) for r in block.select("name", utf8("text").alias("text")).collect()])
        search_block = _pass(spark.sparkContext.broadcast(test))
        if k < blocks - 1:
            found = map_arrow(found, search_block, schema)
        else:
            found = map_arrow(found, lambda batches: _summary(search_block(batches)), out)
    return found


def remove_contaminated(documents: DataFrame, benchmark: DataFrame) -> DataFrame:
    """``documents`` without rows that hold a window of the test set; columns as they were."""
    return find_contamination(documents, benchmark).where("not contaminated").select("row.*")


def op5_suffix_array_decontamination(spark, sf_dir: str) -> DataFrame:
    found = find_contamination(read_table(spark, sf_dir, "documents").select("doc_id", "text"), read_table(spark, sf_dir, "benchmark"))
    return found.select("row.doc_id", "n_words", "n_hit", "n_items", "items_sha256", "contaminated", "longest_match")


# Runs of shared neighbouring pairs of words along a diagonal are the matches of two words or more. Those of a window's
# length hold it wherever they are; shorter items must be matched whole.
OP5_SQL = f"""
WITH d AS MATERIALIZED (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+') AS w FROM documents),
i AS MATERIALIZED (
  SELECT row_number() OVER () AS r, coalesce(item_id::VARCHAR, 'null') AS item,
         regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+') AS w FROM benchmark),
dp AS (SELECT doc_id, p, w[p] AS a, w[p + 1] AS b FROM (SELECT doc_id, w, unnest(range(1, len(w) + 1)) AS p FROM d)),
ip AS (SELECT r, p, w[p] AS a, w[p + 1] AS b FROM (SELECT r, w, unnest(range(1, len(w) + 1)) AS p FROM i)),
m AS (SELECT doc_id, r, dp.p AS p, dp.p - ip.p AS diagonal FROM dp JOIN ip ON dp.a = ip.a AND dp.b = ip.b),
n AS (SELECT *, p - row_number() OVER (PARTITION BY doc_id, r, diagonal ORDER BY p) AS island FROM m),
runs AS MATERIALIZED (SELECT doc_id, r, diagonal, min(p) AS first, count(*) + 1 AS words FROM n GROUP BY doc_id, r, diagonal, island),
hits AS MATERIALIZED (
  SELECT doc_id, item, first, words FROM runs JOIN i USING (r) WHERE words >= {WINDOW}
  UNION ALL SELECT doc_id, item, first, words FROM runs JOIN i USING (r) WHERE len(w) < {WINDOW} AND first - diagonal = 1 AND words = len(w)
  UNION ALL SELECT doc_id, item, p, 1 FROM dp JOIN i ON len(w) = 1 AND dp.a = w[1]),
covered AS (SELECT doc_id, count(DISTINCT p) AS n_hit FROM (SELECT doc_id, unnest(range(first, first + words)) AS p FROM hits) GROUP BY doc_id),
items AS (SELECT doc_id, count(*) AS n_items, string_agg(item, ',' ORDER BY item) AS names FROM (SELECT DISTINCT doc_id, item FROM hits) GROUP BY doc_id),
longest AS (SELECT doc_id, max(words) AS words FROM (
  SELECT doc_id, words FROM runs UNION ALL SELECT doc_id, 1 FROM dp WHERE a IN (SELECT a FROM ip)) GROUP BY doc_id)
SELECT doc_id, len(d.w)::BIGINT AS n_words, coalesce(n_hit, 0)::BIGINT AS n_hit, coalesce(n_items, 0)::BIGINT AS n_items,
       sha256(coalesce(names, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated, coalesce(longest.words, 0)::BIGINT AS longest_match
FROM d LEFT JOIN covered USING (doc_id) LEFT JOIN items USING (doc_id) LEFT JOIN longest USING (doc_id)
"""
