"""N-gram Jaccard join by parity sketches.

A document is the set of its distinct word 5-grams, as 64-bit hashes. Within a size band the hash range is cut into
``m`` equal cells and a document's sketch holds, per cell, the XOR of its hashes there. A token that only one of two
sets holds changes one cell, so the number of differing cells (their Hamming distance) never exceeds the symmetric
difference, which Jaccard >= 3/4 bounds by a seventh of the summed sizes. Hence two linked sets agree on all but that
many cells; equal non-empty cells are the join keys. Documents whose cells are too few for that promise also publish
their empty cells. As linked sets agree on several cells, each may leave out its most frequent ones (all but the
promise's excess), which takes boilerplate shared by thousands of documents out of the join without losing a link.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import (
    checkpointed, discard, joined_with_lookup, map_arrow, mix64, read_table, release_driver, release_memory, staged, texts_of,
    word_hashes, word_table,
)
from .components import connected_components

WORDS_PER_SHINGLE = 5
#: Jaccard threshold as a fraction: 3 of 4.
NUM, DEN = 3, 4
_BAND = 3
_CELLS = 1.05
#: Keys that a task packs at a time, that a bucket has on average, and that one entry of a bucket holds at most.
_FLUSH_KEYS = 800_000
_BUCKET_KEYS = 1_200_000
_ENTRY_KEYS = 127
#: Runs of a key up to this length list their pairs; longer ones are compared block by block.
SHORT_RUN = 64
#: Members of a long run that one block holds at most, and the words of sketches that it compares at a time.
BLOCK = 512
_BLOCK_WORDS = 1 << 20
#: Bytes of whole sets that one block holds at most, a single set aside.
BLOCK_BYTES = 16 << 20
#: Sizes of linked sets are apart by 4/3 at most; classes are a little wider, so that rounding cannot part them.
_CLASS_RATIO = 1.34
_TABLE = word_table("blank")
_U = np.uint64


def shingle_set(data: bytes | None, words: int = WORDS_PER_SHINGLE) -> np.ndarray:
    """Sorted distinct 64-bit shingle hashes of a text; fewer words than a shingle give one for all of them."""
    w = word_hashes(data or b"", _TABLE)
    k = min(words, len(w))
    if not k:
        return w
    n = len(w) - k + 1
    acc = np.full(n, k, dtype=np.uint64)
    for i in range(k):
        acc = acc * _U(0xD6E8FEB86659FD93) + w[i : i + n]
    return np.unique(mix64(acc))


def set_identities(s: np.ndarray) -> tuple[int, int]:
    """Two 64-bit identities of a set: mixed from XOR, sum and size of its hashes, and from the sum of their remixes."""
    if not len(s):
        return 0, 0
    x = mix64(np.array([np.bitwise_xor.reduce(s), np.add.reduce(s) + _U(len(s))], dtype=np.uint64))
    one = mix64(x[:1] * _U(3) + x[1:])[0]
    two = mix64(np.array([np.add.reduce(mix64(s ^ _U(0xA0761D6478BD642F))) + _U(len(s))], dtype=np.uint64))[0]
    return int(one.astype(np.int64)), int(two.astype(np.int64))


def set_identity(s: np.ndarray, clashing: frozenset[int] = frozenset()) -> int:
    """The first identity, or the second of sets whose first one is known to stand for different sets."""
    one, two = set_identities(s)
    return two if one in clashing else one


def most_difference(a: int, b: int) -> int:
    """Largest symmetric difference of sets of these sizes whose Jaccard similarity reaches the threshold."""
    return (a + b) * (DEN - NUM) // (DEN + NUM)


def bands_of(a: int) -> list[int]:
    """The band of a size and, if a larger partner may lie in it, the next one."""
    k, low = 0, 1
    while low * _BAND <= a:
        k, low = k + 1, low * _BAND
    return [k, k + 1] if a * DEN // NUM >= low * _BAND else [k]


def sketch_cells(s: np.ndarray, band: int) -> tuple[np.ndarray, int]:
    """Join keys of a set in a band, and how many of them any partner in that band must share."""
    m = int(np.ceil(_CELLS * _BAND**band))
    cell = ((s >> _U(32)) * _U(m)) >> _U(32)
    first = np.flatnonzero(np.diff(cell, prepend=_U(m + 1)))
    index = cell[first]
    parity = np.bitwise_xor.reduceat(s, first)
    a = len(s)
    differ = most_difference(a, min(a * DEN // NUM, _BAND ** (band + 1) - 1))
    share = len(index) - differ
    if share < 1:
        empty = np.setdiff1d(np.arange(m, dtype=np.uint64), index)
        index = np.concatenate([index, empty])
        parity = np.concatenate([parity, np.zeros(len(empty), dtype=np.uint64)])
        share = 1
    return mix64(parity ^ mix64(index * _U(64) + _U(band + 1))), share


def similar(a: np.ndarray, b: np.ndarray) -> bool:
    inter = len(np.intersect1d(a, b, assume_unique=True))
    return DEN * inter >= NUM * (len(a) + len(b) - inter)


def sketch_bits(a: int) -> int:
    """Bits of the sketch of a set of this size: a power of two, twice to four times the size."""
    return max(64, 1 << int(2 * a - 1).bit_length())


def may_link(x: np.ndarray, y: np.ndarray, a: int, b: int) -> bool:
    """False only if the sketches (of sizes a and b) differ in more bits than linked sets can; the longer is folded."""
    if min(a, b) * DEN < max(a, b) * NUM:
        return False
    while len(x) > len(y):
        x = x[: len(x) // 2] ^ x[len(x) // 2 :]
    while len(y) > len(x):
        y = y[: len(y) // 2] ^ y[len(y) // 2 :]
    return int(np.bitwise_count(x ^ y).sum()) <= most_difference(a, b)


def parity_bits(s: np.ndarray, bits: int) -> np.ndarray:
    """Bit sketch of a set: each hash flips one bit; packed into 64-bit words."""
    flips = np.bincount((s & _U(bits - 1)).astype(np.int64), minlength=bits) & 1
    return np.packbits(flips.astype(np.uint8), bitorder="little").view("<u8")


# --- Python stages -------------------------------------------------------------------------------------------------


def _identify(batches: Iterator) -> Iterator:
    import pyarrow as pa

    for b in batches:
        found = [(len(s), *set_identities(s)) for s in map(shingle_set, texts_of(b, "text"))]
        yield pa.RecordBatch.from_arrays(
            [b.column("doc_id"), b.column("text_key"), *(pa.array([f[i] for f in found], pa.int64()) for i in range(3))],
            names=["doc_id", "text_key", "n_shingles", "set_id", "second_id"],
        )


class _Packer:
    """Collects per-document key lists and writes them as one row of packed arrays per bucket.

    An entry is what a set has in a bucket: the set, a byte with the number of keys and the band, and the keys. What
    holds for a set as a whole (how many keys its partners must share) goes to its home bucket alone, so that a key
    travels with no more than its set, into however many buckets the keys are dealt.
    """

    NAMES = ("bucket", "docs", "counts", "keys", "homes", "seconds", "shares")

    def __init__(self, buckets: int):
        self.buckets, self.parts, self.size = buckets, [], 0

    def add(self, doc: int, second: int, share: int, keys: np.ndarray) -> None:
        """``second``: 1 for the second band that a set publishes in, else 0."""
        self.parts.append((doc, second, share, keys))
        self.size += len(keys)

    def rows(self):
        import pyarrow as pa

        keys = np.concatenate([p[3] for p in self.parts]) if self.parts else np.empty(0, np.uint64)
        owner = np.repeat(np.arange(len(self.parts)), [len(p[3]) for p in self.parts])
        bucket = (keys % _U(self.buckets)).astype(np.int64)
        order = np.argsort(bucket, kind="stable")
        keys, owner, bucket = keys[order], owner[order], bucket[order]
        # Of a key's quotient by the number of buckets, 32 bits: buckets have a bounded number of keys, so that chance
        # meetings stay a fixed small share of all keys, and pairs are verified.
        packed = (keys // _U(self.buckets)).astype("<u4")
        doc = np.array([p[0] for p in self.parts], np.int64)
        second = np.array([p[1] for p in self.parts], np.uint8)
        share = np.array([p[2] for p in self.parts], np.uint32)
        first = np.flatnonzero((np.diff(bucket, prepend=-1) != 0) | (np.diff(owner, prepend=-1) != 0))
        n = np.diff(first, append=len(keys))
        entries = -(-n // _ENTRY_KEYS)
        run = np.repeat(np.arange(len(first)), entries)
        nth = np.arange(len(run)) - np.repeat(np.cumsum(entries) - entries, entries)
        who, at = owner[first][run], bucket[first][run]
        counts = (np.minimum(n[run] - nth * _ENTRY_KEYS, _ENTRY_KEYS) * 2 + second[who]).astype(np.uint8)
        home = _home(doc, self.buckets)
        by = np.argsort(home, kind="stable")
        found = np.unique(np.concatenate([at, home]))
        out: list[list] = [[] for _ in self.NAMES]
        cuts = [np.searchsorted(x, np.append(found, self.buckets)) for x in (at, bucket, home[by])]
        for i, b in enumerate(found.tolist()):
            e, k, h = (slice(c[i], c[i + 1]) for c in cuts)
            of = by[h]
            for column, value in zip(out, (b, *(x.tobytes() for x in (doc[who[e]], counts[e], packed[k], doc[of], second[of], share[of])))):
                column.append(value)
        self.parts, self.size = [], 0
        kinds = [pa.int64(), *[pa.binary()] * 6]
        return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(out, kinds)], names=list(self.NAMES))


def _home(docs: np.ndarray, buckets: int) -> np.ndarray:
    """The bucket in which the keys of a set meet again."""
    return (docs.view(np.uint64) % _U(buckets)).astype(np.int64)


def _column(pdf, name: str, kind) -> np.ndarray:
    return np.frombuffer(b"".join(pdf[name]), kind)


PACKED = "bucket long, docs binary, counts binary, keys binary, homes binary, seconds binary, shares binary"
#: Keys that two or more sets hold, by a set's home; ``source`` is the bucket that a row's keys come from.
SHARED = "bucket long, source long, docs binary, bands binary, counts binary, keys binary, homes binary, seconds binary, shares binary"


def _publish(buckets: int, clashing: frozenset[int]):
    def run(batches: Iterator) -> Iterator:
        pack, seen = _Packer(buckets), set()
        for b in batches:
            for t in texts_of(b, "text"):
                s = shingle_set(t)
                if not len(s) or (who := set_identity(s, clashing)) in seen:
                    continue
                if len(seen) > 1_000_000:
                    seen.clear()  # only spares work: a repeated set publishes the same keys again
                seen.add(who)
                for second, band in enumerate(bands_of(len(s))):
                    keys, share = sketch_cells(s, band)
                    pack.add(who, second, share, keys)
                if pack.size >= _FLUSH_KEYS:
                    yield pack.rows()
        if pack.size:
            yield pack.rows()

    return run


def _shared_keys(buckets: int):
    """Per bucket: keep keys that two or more sets hold, with that count, and pass them on by document."""

    def run(pdf):
        import pandas as pd

        docs, counts, keys = _column(pdf, "docs", np.int64), _column(pdf, "counts", np.uint8), _column(pdf, "keys", "<u4")
        entry = np.repeat(np.arange(len(docs), dtype=np.uint32), counts >> 1)
        order = np.argsort(keys)
        k = keys[order]
        edge = np.flatnonzero(np.concatenate([[True], k[1:] != k[:-1], [True]])) if len(k) else np.zeros(1, np.int64)
        run_len = np.diff(edge)
        order = order[np.repeat(run_len > 1, run_len)]
        k, entry = keys[order], entry[order]
        order = np.lexsort((docs[entry], k))
        k, entry = k[order], entry[order]
        d = docs[entry]
        fresh = np.ones(len(k), bool)
        fresh[1:] = (k[1:] != k[:-1]) | (d[1:] != d[:-1])
        k, d, band = k[fresh], d[fresh], counts[entry[fresh]] & 1
        edge = np.flatnonzero(np.concatenate([[True], k[1:] != k[:-1], [True]])) if len(k) else np.zeros(1, np.int64)
        run_len = np.diff(edge)
        freq = np.repeat(run_len, run_len).astype(np.uint32)
        k, d, band, freq = k[freq > 1], d[freq > 1], band[freq > 1], freq[freq > 1]
        home = _home(d, buckets)
        by = np.argsort(home, kind="stable")
        cuts = np.append(np.flatnonzero(np.diff(home[by], prepend=-1)), len(by))
        own = int(pdf["bucket"].iloc[0])
        rows = [
            (int(home[i[0]]), own, d[i].tobytes(), band[i].tobytes(), freq[i].tobytes(), k[i].tobytes(), b"", b"", b"")
            for i in (by[lo:hi] for lo, hi in zip(cuts[:-1], cuts[1:]))
        ]
        homes = _column(pdf, "homes", np.int64)
        if len(homes):
            # Sets that several tasks published are named once.
            seconds, shares = _column(pdf, "seconds", np.uint8), _column(pdf, "shares", np.uint32)
            order = np.lexsort((seconds, homes))
            fresh = np.ones(len(order), bool)
            fresh[1:] = (np.diff(homes[order]) != 0) | (np.diff(seconds[order].astype(np.int8)) != 0)
            i = order[fresh]
            rows.append((own, own, b"", b"", b"", b"", homes[i].tobytes(), seconds[i].tobytes(), shares[i].tobytes()))
        return pd.DataFrame(rows, columns=[c.split()[0] for c in SHARED.split(", ")])

    return run


def _rarest(buckets: int):
    """Per document and band: leave out the most frequent keys that the promise of shared cells can spare."""

    def run(pdf):
        import pandas as pd

        doc, band, freq = _column(pdf, "docs", np.int64), _column(pdf, "bands", np.uint8), _column(pdf, "counts", np.uint32)
        source = np.repeat(pdf["source"].to_numpy().astype(np.uint64), [len(x) // 4 for x in pdf["keys"]])
        keys = _column(pdf, "keys", "<u4").astype(np.uint64) * _U(buckets) + source
        homes, place = np.unique(_column(pdf, "homes", np.int64), return_inverse=True)
        shares = np.zeros((len(homes), 2), np.int64)
        shares[place, _column(pdf, "seconds", np.uint8)] = _column(pdf, "shares", np.uint32)
        order = np.lexsort((keys, freq, band, doc))
        doc, band, keys = doc[order], band[order], keys[order]
        share = shares[np.searchsorted(homes, doc), band]
        new = np.ones(len(doc), bool)
        new[1:] = (doc[1:] != doc[:-1]) | (band[1:] != band[:-1])
        group = np.cumsum(new) - 1
        ends = np.append(np.flatnonzero(new)[1:], len(doc)) if len(doc) else np.zeros(0, np.int64)
        from_top = ends[group] - 1 - np.arange(len(doc)) if len(doc) else np.zeros(0, np.int64)
        kept = from_top >= share - 1
        return pd.DataFrame({"join_key": keys[kept].view(np.int64), "set_id": doc[kept]})

    return run


def _sets(clashing: frozenset[int]):
    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa

        seen: set[int] = set()
        for b in batches:
            ids, blobs, bits = [], [], []
            for t in texts_of(b, "text"):
                s = shingle_set(t)
                who = set_identity(s, clashing)
                if who not in seen:
                    if len(seen) > 1_000_000:
                        seen.clear()
                    seen.add(who)
                    ids.append(who)
                    blobs.append(s.tobytes())
                    bits.append(parity_bits(s, sketch_bits(len(s))).tobytes())
            yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(blobs, pa.binary()), pa.array(bits, pa.binary())], names=["set_id", "hashes", "sketch"])

    return run


def _prune(batches: Iterator) -> Iterator:
    import pyarrow as pa

    for b in batches:
        x, y, m, n = (b.column(c).to_pylist() for c in ("x", "y", "m", "n"))
        mask = pa.array([may_link(np.frombuffer(p, "<u8"), np.frombuffer(q, "<u8"), i, j) for p, q, i, j in zip(x, y, m, n)], pa.bool_())
        yield pa.RecordBatch.from_arrays([b.column("a").filter(mask), b.column("b").filter(mask)], names=["a", "b"])


def _verify(batches: Iterator) -> Iterator:
    import pyarrow as pa

    for b in batches:
        left, right = b.column("x").to_pylist(), b.column("y").to_pylist()
        good = [similar(np.frombuffer(x, np.uint64), np.frombuffer(y, np.uint64)) for x, y in zip(left, right)]
        mask = pa.array(good, pa.bool_())
        yield pa.RecordBatch.from_arrays([b.column("a").filter(mask), b.column("b").filter(mask)], names=["a", "b"])


def folded(sketches: np.ndarray, words: int) -> np.ndarray:
    """Bit sketches, one a row, folded to so many 64-bit words: a flip of a bit stays one, so distances never grow."""
    while sketches.shape[1] > words:
        half = sketches.shape[1] // 2
        sketches = sketches[:, :half] ^ sketches[:, half:]
    return sketches


def _near_pairs(pdf) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Rows of one block, pair by pair, whose bit sketches allow a link and that lie in different components."""
    comp, side, sizes = (pdf[c].to_numpy() for c in ("component", "side", "size"))
    raw = pdf["sketch"].to_numpy()
    words = np.array([len(x) // 8 for x in raw])
    both = len(set(side)) > 1
    for w in np.unique(words):
        # Those of just this length, which come first, against all that are as long or longer.
        lengths = [v for v in np.unique(words) if v >= w]
        rows = np.concatenate([np.flatnonzero(words == v) for v in lengths])
        bits = np.concatenate([folded(np.frombuffer(b"".join(raw[words == v]), "<u8").reshape(-1, v), w) for v in lengths])
        own = int((words == w).sum())
        step = max(1, _BLOCK_WORDS // max(1, len(rows) * int(w)))
        for i in range(0, own, step):
            at, to = rows[i : min(i + step, own)], rows[i:]
            apart = np.bitwise_count(bits[i : i + len(at), None, :] ^ bits[None, i:, :]).sum(axis=2, dtype=np.int32)
            a, b = sizes[at][:, None], sizes[to][None, :]
            near = (apart <= (a + b) * (DEN - NUM) // (DEN + NUM)) & (np.minimum(a, b) * DEN >= np.maximum(a, b) * NUM) & (comp[at][:, None] != comp[to][None, :])
            if both:
                near &= side[at][:, None] != side[to][None, :]
            x, y = np.nonzero(near)
            yield at[x], to[y]


def _open_members(pdf):
    """Members of a block that may link with another one."""
    open_ = np.zeros(len(pdf), bool)
    for x, y in _near_pairs(pdf):
        open_[x] = open_[y] = True
    return pdf.loc[open_, ["join_key", "p", "q", "side", "set_id", "component"]]


def _links_of_block(pdf):
    """Links that join components of one block: sets are compared only while theirs are still apart."""
    import pandas as pd

    comp, ids = pdf["component"].to_numpy(), pdf["set_id"].to_numpy()
    sets = [np.frombuffer(h, np.uint64) for h in pdf["hashes"]]
    parent = {int(c): int(c) for c in comp}

    def root(c: int) -> int:
        while parent[c] != c:
            parent[c] = c = parent[parent[c]]
        return c

    links = []
    for x, y in _near_pairs(pdf):
        for i, j in zip(x.tolist(), y.tolist()):
            p, q = root(int(comp[i])), root(int(comp[j]))
            if p != q and similar(sets[i], sets[j]):
                parent[max(p, q)] = min(p, q)
                links.append((int(ids[i]), int(ids[j])))
    return pd.DataFrame(links, columns=["a", "b"]).astype("int64")


# --- The operator --------------------------------------------------------------------------------------------------


def _released(f):
    def group(pdf):
        out = f(pdf)
        release_memory()
        return out

    return group


def candidate_keys(docs: DataFrame, total_shingles: int, clashing: frozenset[int] = frozenset()) -> DataFrame:
    """(join_key, set_id): the sketch cells on which linked sets must meet, boilerplate left out where it can be."""
    buckets = max(32, -(-total_shingles * 2 // (3 * _BUCKET_KEYS)))
    packed = map_arrow(docs.select("text"), _publish(buckets, clashing), PACKED)
    shared = packed.groupBy("bucket").applyInPandas(_released(_shared_keys(buckets)), SHARED)
    return shared.groupBy("bucket").applyInPandas(_released(_rarest(buckets)), "join_key long, set_id long")


def _told_apart(known: DataFrame) -> tuple[DataFrame, frozenset[int]]:
    """``known`` with identities that stand for one set each, and the first identities that did not.

    Those are about n*n / 2^65 for n sets (some three hundred for 10^11), so few that they may be listed. Their sets
    take the second identity; should even that clash, the run fails rather than merge different sets.
    """

    def clashes(rows: DataFrame) -> list[int]:
        by = rows.where("n_shingles > 0").groupBy("set_id").agg(F.min("second_id").alias("x"), F.max("second_id").alias("y"))
        return [r.set_id for r in by.where("x <> y").select("set_id").take(100_000)]

    found = frozenset(clashes(known))
    if found:
        known = known.withColumn("set_id", F.when(F.col("set_id").isin(*found), F.col("second_id")).otherwise(F.col("set_id")))
        if clashes(known):
            raise RuntimeError("two sets share both identities")
    return known.drop("second_id"), found


def near_duplicates(documents: DataFrame) -> DataFrame:
    """``(doc_id, n_shingles, component_id)`` for every row of ``documents(doc_id, text)``.

    Two texts link at Jaccard >= 3/4 of their word 5-gram sets; ``component_id`` is the smallest doc_id reachable.
    A null or word-less text has no shingles and links with nothing: its component is its own doc_id. Repeated rows
    appear as often as they came. Null doc_ids take part but never name a component unless all of it are null.
    Further columns are ignored; an empty table gives an empty result. Sets are told apart by 128
    bits of identity and compared by 64-bit shingle hashes.
    """
    spark = documents.sparkSession
    docs = documents.select("doc_id", "text", F.xxhash64("text").alias("text_key"))
    known = staged(map_arrow(docs, _identify, "doc_id long, text_key long, n_shingles long, set_id long, second_id long"), "shingle-sets")
    known, clashing = _told_apart(known)
    classes = known.where("n_shingles > 0").groupBy("set_id").agg(F.min("n_shingles").alias("n"), F.min("text_key").alias("text_key"))
    total = classes.agg(F.sum("n")).first()[0] or 0
    if not total:
        return known.select("doc_id", "n_shingles", F.col("doc_id").alias("component_id"))

    kept = staged(candidate_keys(docs, total, clashing), "sketch-keys")
    release_driver(spark)
    members = (F.count("*").alias("n"), F.min("set_id").alias("center"), F.bit_xor(F.xxhash64("set_id")).alias("x"), F.bit_xor(F.xxhash64(F.lit(1), "set_id")).alias("y"))
    runs = kept.groupBy("join_key").agg(*members).where("n > 1")
    # Linked sets meet on many keys, so most runs repeat the members of another; one of each is enough.
    runs = staged(runs.groupBy("n", "center", "x", "y").agg(F.min("join_key").alias("join_key")).select("join_key", "center", "n"), "sketch-runs")
    stars = joined_with_lookup(kept, runs.select("join_key", "center"), ["join_key"], "inner", 24)
    pairs = staged(stars.where("set_id <> center").select(F.col("center").alias("a"), F.col("set_id").alias("b")).distinct(), "candidates")

    needed = pairs.select(F.col("a").alias("set_id")).union(pairs.select("b")).distinct()
    keys = staged(classes.join(needed, "set_id", "left_semi").select("text_key").distinct(), "needed-texts")
    sets = joined_with_lookup(docs.select("text", "text_key"), keys, ["text_key"], "left_semi", 16).select("text")
    sets = staged(map_arrow(sets, _sets(clashing), "set_id long, hashes binary, sketch binary").dropDuplicates(["set_id"]), "candidate-sets")

    # A copy of a needed text may carry another set only if 64-bit text keys clash; the joins below ignore such rows.
    links = verified(pairs, sets)
    found = staged(connected_components(links), "components-1")
    release_driver(spark)
    more = _links_within_runs(kept, runs, found, sets)
    if more is not None:
        found = staged(connected_components(links.unionByName(more)), "components-2")
    discard(kept, runs, pairs, keys, sets)
    release_driver(spark)
    labelled = joined_with_lookup(known, found.select(F.col("node").alias("set_id"), "component"), ["set_id"], "left", 24)
    labelled = labelled.select("doc_id", "n_shingles", F.when(F.col("n_shingles") > 0, F.coalesce("component", "set_id")).alias("component"))
    names = labelled.where("component is not null").groupBy("component").agg(F.min("doc_id").alias("component_id"), F.count("*").alias("n"))
    names = staged(names.where("n > 1").drop("n"), "component-names")
    named = joined_with_lookup(labelled, names, ["component"], "left", 24)
    return named.select("doc_id", "n_shingles", F.coalesce("component_id", "doc_id").alias("component_id"))


def _needed(sets: DataFrame, ids: DataFrame) -> DataFrame:
    """Those of ``sets`` that ``ids`` name, so that only they travel."""
    return joined_with_lookup(sets, staged(ids.distinct(), "needed-sets"), ["set_id"], "left_semi", 8)


def verified(pairs: DataFrame, sets: DataFrame) -> DataFrame:
    """Pairs ``(a, b)`` that link: those whose bit sketches allow it, then those whose sets say so."""
    light = sets.select("set_id", "sketch", (F.octet_length("hashes") / 8).cast("int").alias("size"))
    both = pairs.join(light.select(F.col("set_id").alias("a"), F.col("sketch").alias("x"), F.col("size").alias("m")), "a")
    both = both.join(light.select(F.col("set_id").alias("b"), F.col("sketch").alias("y"), F.col("size").alias("n")), "b")
    likely = checkpointed(map_arrow(both, _prune, "a long, b long"))
    sets = _needed(sets, likely.select(F.col("a").alias("set_id")).union(likely.select("b")))
    whole = likely.join(sets.select(F.col("set_id").alias("a"), F.col("hashes").alias("x")), "a")
    whole = whole.join(sets.select(F.col("set_id").alias("b"), F.col("hashes").alias("y")), "b")
    return checkpointed(map_arrow(whole, _verify, "a long, b long"))


def _links_within_runs(kept: DataFrame, runs: DataFrame, found: DataFrame, sets: DataFrame) -> DataFrame | None:
    """Links between members of a key's run that the stars around its first member left in different components.

    Pairs within short runs are listed and, once each, verified; long
    runs are compared block by block.
    """
    inside = joined_with_lookup(kept, runs.where("n > 2").select("join_key", "n"), ["join_key"], "inner", 24)
    inside = inside.join(found.select(F.col("node").alias("set_id"), "component"), "set_id", "left")
    inside = staged(inside.withColumn("component", F.coalesce("component", "set_id")), "run-members")
    split = inside.groupBy("join_key").agg(F.min("component").alias("lo"), F.max("component").alias("hi")).where("lo <> hi").select("join_key")
    split = staged(split, "split-runs")
    if split.isEmpty():
        return None
    open_ = staged(joined_with_lookup(inside, split, ["join_key"], "left_semi", 8), "open-runs")
    short = open_.where(F.col("n") <= SHORT_RUN)
    listed = short.select("join_key", F.col("set_id").alias("a"), F.col("component").alias("p"))
    listed = listed.join(short.select("join_key", F.col("set_id").alias("b"), F.col("component").alias("q")), "join_key")
    near = verified(checkpointed(listed.where("a < b and p <> q").select("a", "b").distinct()), sets)
    return near.unionByName(_links_in_long_runs(open_.where(F.col("n") > SHORT_RUN), sets))


def _links_in_long_runs(members: DataFrame, sets: DataFrame) -> DataFrame:
    """Links ``(a, b)`` that join components within long runs of ``members(join_key, set_id, component, n)``.

    Blocks hold a bounded number of members and bytes; runs of several blocks are cut by size class, then by hash, and
    linked sizes lie in one class or in neighbours. Each pair of blocks is compared by bit sketches; whole sets travel
    only for members that these leave open, and links come back one for each two components joined.
    """
    light = sets.select("set_id", "sketch", (F.octet_length("hashes") / 8).cast("int").alias("size"))
    rows = members.join(light, "set_id")
    size_class = F.when(F.col("n") > BLOCK, F.floor(F.log(F.col("size").cast("double")) / F.log(F.lit(_CLASS_RATIO)))).otherwise(0).cast("long")
    rows = staged(rows.select("join_key", "set_id", "component", "size", "sketch", size_class.alias("class")), "long-runs")
    blocks = F.ceil(F.greatest(F.count("*") / BLOCK, F.sum(F.col("size").cast("long")) * 8 / BLOCK_BYTES))
    chunks = staged(rows.groupBy("join_key", "class").agg(blocks.cast("long").alias("chunks")), "run-chunks")
    near = chunks.select("join_key", "class", F.col("chunks").alias("own")).join(chunks.select("join_key", F.col("class").alias("c"), F.col("chunks").alias("k")), "join_key")
    to = near.where("abs(class - c) <= 1").groupBy("join_key", "class", "own").agg(F.collect_list(F.struct("c", "k")).alias("to"))
    dealt = joined_with_lookup(rows, staged(to, "chunk-pairs"), ["join_key", "class"], "inner", 96)
    mine = F.shiftleft("class", 40) + F.pmod(F.xxhash64("set_id"), F.col("own"))
    dealt = dealt.select("join_key", "set_id", "component", "size", "sketch", mine.alias("mine"), F.explode("to").alias("t"))
    dealt = dealt.select("*", F.explode(F.sequence(F.lit(0).cast("long"), F.col("t.k") - 1)).alias("o")).withColumn("other", F.shiftleft("t.c", 40) + F.col("o"))
    dealt = dealt.select("join_key", "set_id", "component", "size", "sketch", F.least("mine", "other").alias("p"), F.greatest("mine", "other").alias("q"), F.when(F.col("mine") > F.col("other"), 1).otherwise(0).alias("side"))
    open_ = dealt.groupBy("join_key", "p", "q").applyInPandas(_released(_open_members), "join_key long, p long, q long, side int, set_id long, component long")
    open_ = staged(open_, "open-members")
    work = open_.join(_needed(sets, open_.select("set_id")).select("set_id", "hashes", "sketch", (F.octet_length("hashes") / 8).cast("int").alias("size")), "set_id")
    return checkpointed(work.groupBy("join_key", "p", "q").applyInPandas(_released(_links_of_block), "a long, b long"))


def keep_one_per_group(documents: DataFrame) -> DataFrame:
    """Rows of ``documents`` without those that near-duplicate one of a smaller doc_id; columns stay as they are.

    Rows with a null doc_id stay. Of rows that repeat a doc_id, all stay or go together.
    """
    groups = near_duplicates(documents)
    gone = staged(groups.where("doc_id <> component_id").select("doc_id").distinct(), "near-copies")
    return joined_with_lookup(documents, gone, ["doc_id"], "left_anti", 16)


def op2_parity_sketch_join(spark, sf_dir: str) -> DataFrame:
    return near_duplicates(read_table(spark, sf_dir, "documents"))


# Sets as lists of shingle texts; equal sets are one node; closure of the links among them.
OP2_SQL = """
WITH RECURSIVE d AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\\x20\\x09-\\x0D]+') AS w FROM documents),
s AS MATERIALIZED (
  SELECT doc_id, list_sort(list_distinct(CASE WHEN len(w) = 0 THEN [] WHEN len(w) < 5 THEN [array_to_string(w, ' ')]
    ELSE list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i:i + 4], ' ')) END)) AS sh FROM d),
u AS MATERIALIZED (SELECT min(doc_id) AS rep, sh, len(sh) AS n FROM s WHERE len(sh) > 0 GROUP BY sh),
x AS MATERIALIZED (SELECT rep, n, unnest(sh) AS g FROM u),
p AS (SELECT a.rep AS a, b.rep AS b, any_value(a.n) AS na, any_value(b.n) AS nb, count(*) AS c
      FROM x a JOIN x b ON a.g = b.g AND a.rep < b.rep AND 100 * least(a.n, b.n) >= 75 * greatest(a.n, b.n) GROUP BY a.rep, b.rep),
l AS MATERIALIZED (SELECT a, b FROM p WHERE 100 * c >= 75 * (na + nb - c)),
e AS MATERIALIZED (SELECT a, b FROM l UNION ALL SELECT b, a FROM l),
r AS (SELECT rep AS a, rep AS b FROM u UNION SELECT r.a, e.b FROM r JOIN e ON r.b = e.a),
c AS (SELECT a, min(b) AS component_id FROM r GROUP BY a)
SELECT s.doc_id, len(s.sh)::BIGINT AS n_shingles, coalesce(c.component_id, s.doc_id) AS component_id
FROM s LEFT JOIN u ON u.sh = s.sh LEFT JOIN c ON c.a = u.rep
"""
