"""Byte-level BPE encoding and decoding by higher-order functions that fold ranked merges over distinct words.

A word's pieces are an array of binaries; each step of the fold joins the neighbouring pair of the lowest rank, which
it looks up in a literal map (cut into small buckets, because Spark searches literal maps in turn). Decoding
concatenates the binary pieces of the ids.

Over a corpus, words are counted first. The most frequent ones, as many as a byte bound holds, are folded once each and
broadcast; every text is cut into words, which numpy looks up there. What a text has of rarer words travels beside it as
an array and is folded in the same task, wherever it occurs, so neither texts nor ids are shuffled.
"""

from __future__ import annotations

import base64
import json
import zlib
from collections.abc import Iterator
from dataclasses import dataclass
from functools import lru_cache
from typing import NamedTuple

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import discard, map_arrow, read_table, release_driver, staged
from .word_split import gathered, joined, small_parts, word_keys, words_of

#: Bound of the table of frequent words, by the most that each of them can take.
FREQUENT_BYTES = 96 << 20
#: Words over so many bytes are folded in Python with a heap, since the array fold takes the square of the length.
LONG_WORD = 512
#: Buckets of the literal rank map.
BUCKETS = 8192
#: Distinct words that a task counts before it passes them on.
COUNTED_WORDS = 200_000
#: Characters of a printed plan.
PLAN_CHARACTERS = 1 << 16
#: Words that one task folds.
WORDS_PER_TASK = 20_000


@lru_cache(maxsize=2)
def load_ranks(path: str) -> dict[bytes, int]:
    with open(path, "rb") as f:
        return {base64.b64decode(a): int(b) for a, b in (line.split() for line in f if line.strip())}


def merge_word(word: bytes, ranks: dict[bytes, int]) -> list[int]:
    """Ids of one word: join the adjacent pair of the lowest rank (the first of equals) until none has a rank."""
    whole = ranks.get(word)
    if whole is not None:
        return [whole]
    if len(word) > 256:
        return _merge_long(word, ranks)
    parts = [word[i : i + 1] for i in range(len(word))]
    get = ranks.get
    pair = [get(parts[i] + parts[i + 1]) for i in range(len(parts) - 1)]
    while True:
        best, at = None, -1
        for i, r in enumerate(pair):
            if r is not None and (best is None or r < best):
                best, at = r, i
        if best is None:
            return [ranks[p] for p in parts]
        parts[at : at + 2] = [parts[at] + parts[at + 1]]
        del pair[at]
        if at:
            pair[at - 1] = get(parts[at - 1] + parts[at])
        if at < len(pair):
            pair[at] = get(parts[at] + parts[at + 1])


def _merge_long(word: bytes, ranks: dict[bytes, int]) -> list[int]:
    """The same with a heap and linked pieces, for words of any length."""
    import heapq

    n = len(word)
    end, nxt, prev, alive = list(range(1, n + 1)), list(range(1, n + 1)), list(range(-1, n - 1)), [True] * n
    heap = [(r, i, i + 2) for i in range(n - 1) if (r := ranks.get(word[i : i + 2])) is not None]
    heapq.heapify(heap)
    while heap:
        _, i, stop = heapq.heappop(heap)
        j = nxt[i] if alive[i] else n
        if j >= n or end[j] != stop:
            continue
        end[i], nxt[i], alive[j] = stop, nxt[j], False
        if nxt[i] < n:
            prev[nxt[i]] = i
            if (r := ranks.get(word[i : end[nxt[i]]])) is not None:
                heapq.heappush(heap, (r, i, end[nxt[i]]))
        if (p := prev[i]) >= 0 and (r := ranks.get(word[p:stop])) is not None:
            heapq.heappush(heap, (r, p, stop))
    return [ranks[word[i : end[i]]] for i in range(n) if alive[i]]


# --- Higher-order functions -----------------------------------------------------------------------------------------


@lru_cache(maxsize=2)
def rank_map_sql(path: str) -> str:
    """SQL of the literal rank map: an array of maps from hexadecimal piece to rank, by the piece's crc32."""
    buckets: list[dict[str, int]] = [{} for _ in range(BUCKETS)]
    for piece, rank in load_ranks(path).items():
        buckets[zlib.crc32(piece) % BUCKETS][piece.hex().upper()] = rank
    # One literal text that is parsed while the plan is made, in place of an expression for each entry.
    return f"from_json('{json.dumps(buckets, separators=(',', ':'))}', 'array<map<string, int>>')"


@lru_cache(maxsize=2)
def pieces_sql(path: str) -> str:
    """SQL of a literal array of hexadecimal pieces, by rank; ranks without a piece are empty."""
    ranks = load_ranks(path)
    pieces = [""] * (max(ranks.values(), default=-1) + 1)
    for piece, rank in ranks.items():
        pieces[rank] = piece.hex().upper()
    return "split('" + ",".join(pieces) + "', ',')"


def brief_plans(spark: SparkSession) -> None:
    """Cut the plans that the driver prints and keeps: those with the literals have megabytes of them."""
    held = spark.conf.get("spark.sql.maxPlanStringLength").rstrip("bB")
    if held.isdigit() and int(held) > PLAN_CHARACTERS:
        spark.conf.set("spark.sql.maxPlanStringLength", str(PLAN_CHARACTERS))


def _let(name: str, value: str, body: str) -> str:
    return f"element_at(transform(array({value}), {name} -> {body}), 1)"


def fold_sql(word: str) -> str:
    """SQL of the ids of one binary ``word``; the rank map is bound to ``t``.

    The state holds the cuts ``c`` between pieces (1-based starts and the end) and the ranks ``r`` of neighbouring
    pairs, with a null to either side. A step finds the first pair of the lowest rank, takes out the cut inside it,
    and looks up the two pairs that this makes.
    """
    rank = lambda x: f"try_element_at(element_at(t, int(crc32({x}) % {BUCKETS}) + 1), hex({x}))"
    piece = lambda a, z: f"substring(w, element_at(s.c, {a}), element_at(s.c, {z}) - element_at(s.c, {a}))"
    pairs = f"transform(sequence(1, octet_length(w) - 1), i -> {rank('substring(w, i, 2)')})"
    start = f"named_struct('c', sequence(1, octet_length(w) + 1), 'r', concat(array(int(null)), {pairs}, array(int(null))))"
    made = f"array(if(q > 2, {rank(piece('q - 2', 'q + 1'))}, null), if(q + 1 < size(s.r), {rank(piece('q - 1', 'q + 2'))}, null))"
    merged = (
        "named_struct('c', array_remove(s.c, element_at(s.c, q)), "
        f"'r', concat(slice(s.r, 1, q - 2), {made}, slice(s.r, q + 2, size(s.r))))"
    )
    step = _let("q", "int(array_position(s.r, array_min(s.r)))", f"if(q is null, s, {merged})")
    ids = f"transform(sequence(1, size(s.c) - 1), k -> {rank(piece('k', 'k + 1'))})"
    fold = f"aggregate(sequence(1, octet_length(w) - 1), {start}, (s, k) -> {step}, s -> {ids})"
    whole = _let("one", rank("w"), f"if(one is not null or octet_length(w) = 1, array(one), {fold})")
    return _let("w", word, f"if(octet_length(w) = 0, cast(array() as array<int>), {whole})")


def decoded_sql(ids: str) -> str:
    """SQL of the bytes that an array of ids stands for; the literal array of pieces is bound to ``d``."""
    return f"unhex(array_join(transform({ids}, x -> element_at(d, x + 1)), ''))"


def encode_words(words: DataFrame, path: str, column: str = "word") -> DataFrame:
    """Add ``ids`` to a table of words (strings or binaries). Null words have null ids, empty ones none."""
    return words.withColumn("ids", F.expr(_let("t", rank_map_sql(path), fold_sql(f"cast({column} as binary)"))))


def decode_ids(encoded: DataFrame, path: str, column: str = "ids") -> DataFrame:
    """Add ``decoded`` (binary): the pieces of each id, concatenated. A null array decodes to null."""
    return encoded.withColumn("decoded", F.expr(_let("d", pieces_sql(path), decoded_sql(column))))


# --- Words of a corpus ----------------------------------------------------------------------------------------------


def _counted(pattern: str):
    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa

        known: dict[bytes, int] = {}

        def out():
            return pa.RecordBatch.from_arrays([pa.array(list(known), pa.binary()), pa.array(list(known.values()), pa.int64())], names=["word", "n"])

        for b in small_parts(batches, 0):
            raw, texts = joined(b.column(0))
            data = raw.tobytes()
            edges = words_of(data, texts[:-1], pattern)
            keys = word_keys(raw, edges)
            _, first, counts = np.unique(keys, return_index=True, return_counts=True)
            short = edges[first + 1] - edges[first] <= LONG_WORD
            first, counts = first[short], counts[short]
            # Words whose hashes clash count as one here; counts only choose which words are looked up where.
            for s, e, n in zip(edges[first].tolist(), edges[first + 1].tolist(), counts.tolist()):
                word = data[s:e]
                known[word] = known.get(word, 0) + n
            if len(known) > COUNTED_WORDS:
                yield out()
                known = {}
        if known:
            yield out()

    return run


def count_words(documents: DataFrame, pattern: str) -> DataFrame:
    """``(word, n)``: distinct words of all texts, as binaries, and how often they occur; tasks pre-aggregate."""
    parts = map_arrow(documents.select("text"), _counted(pattern), "word binary, n long")
    return parts.groupBy("word").agg(F.sum("n").alias("n"))


class Opened(NamedTuple):
    """Frequent words as they are looked up: ids, the same in decimal, and decoded bytes, as blobs with edges.

    A last, empty entry stands for every word that is not held.
    """

    keys: np.ndarray
    ids: np.ndarray
    id_edges: np.ndarray
    texts: np.ndarray
    text_edges: np.ndarray
    pieces: np.ndarray
    piece_edges: np.ndarray


@dataclass
class Frequent:
    """Encoded words in the order of their hashes, as small as they travel: ids and decoded bytes with their counts."""

    keys: np.ndarray
    ids: np.ndarray
    counts: np.ndarray
    pieces: np.ndarray
    sizes: np.ndarray

    def opened(self) -> Opened:
        """Made once in each worker, which keeps the broadcast value."""
        if "_opened" not in self.__dict__:
            shown = [f"{i} ".encode() for i in range(int(self.ids.max(initial=-1)) + 1)]
            width = np.array([len(x) for x in shown], np.int64)[self.ids] if shown else np.zeros(0, np.int64)
            place = np.concatenate([[0], np.cumsum([len(x) for x in shown], dtype=np.int64)])[self.ids] if shown else width
            id_edges, piece_edges = (np.concatenate([[0], np.cumsum(x, dtype=np.int64)]) for x in (np.append(self.counts, 0), np.append(self.sizes, 0)))
            texts = gathered(np.frombuffer(b"".join(shown), np.uint8), place, width)
            text_edges = np.concatenate([[0], np.cumsum(width)])[id_edges]
            self._opened = Opened(self.keys, self.ids, id_edges, texts, text_edges, self.pieces, piece_edges)
        return self._opened


def frequent_words(words: DataFrame, path: str, most_bytes: int = FREQUENT_BYTES) -> Frequent:
    """The most frequent of staged ``words(word, n)``, encoded, as many as surely take no more than ``most_bytes``.

    Opened, a word takes at most 11 bytes for each of its own (an id of 4 bytes for every byte, its five digits and a
    blank, and the byte) and 32 for its key and places. The level at which the bound is met is taken in part, by hash.
    """
    weight = F.octet_length("word") * 11 + 32
    level = F.floor(F.log2(F.col("n").cast("double")) * 16)
    steps = words.groupBy(level.alias("level")).agg(F.sum(weight).alias("bytes"), F.count("*").alias("words")).orderBy(F.desc("level")).collect()
    left, count, least, share = most_bytes, 0, None, 0.0
    for r in steps:
        least, share = r.level, min(1.0, left / r.bytes)
        count += int(r.words * share)
        left -= r.bytes
        if left <= 0:
            break
    if not count:
        return _empty_table()
    part = F.pmod(F.xxhash64("word"), F.lit(1000)) < int(950 * share if share < 1 else 1000)
    chosen = words.where((level > least) | ((level == least) & part)).select("word")
    # Plans with the literals are shown, and kept, with all of them; those that fold words have no other stage.
    chosen = staged(chosen.repartition(max(1, -(-count // WORDS_PER_TASK))), "chosen-words")
    stored = staged(decode_ids(encode_words(chosen, path), path).select("word", "ids", F.col("decoded").alias("pieces")), "frequent-words")
    discard(chosen)
    # One task packs the bounded table, so that the driver takes a few blobs and need not touch single words.
    found = map_arrow(stored.coalesce(1), _packed, PACKED).toArrow().to_batches()
    discard(stored)
    if not found:
        return _empty_table()
    (row,) = found
    return Frequent(*(np.frombuffer(row.column(c).buffers()[2], kind) for c, kind in _BLOBS.items()))


_BLOBS = {"keys": np.uint64, "ids": np.int32, "counts": np.uint16, "pieces": np.uint8, "sizes": np.uint16}
PACKED = ", ".join(f"{name} binary" for name in _BLOBS)


def _packed(batches: Iterator) -> Iterator:
    import pyarrow as pa

    parts = list(batches)
    if not parts:
        return
    found = pa.Table.from_batches(parts)
    table = _table(*(found.column(c).combine_chunks() for c in ("word", "ids", "pieces")))
    yield pa.RecordBatch.from_arrays([pa.array([getattr(table, c).tobytes()], pa.binary()) for c in _BLOBS], names=list(_BLOBS))


def _empty_table() -> Frequent:
    import pyarrow as pa

    none = pa.array([], pa.binary())
    return _table(none, pa.array([], pa.list_(pa.int32())), none)


def _table(words, ids, pieces) -> Frequent:
    """From Arrow columns: words, their ids and their decoded bytes."""
    import pyarrow.compute as pc

    keys = word_keys(*joined(words))
    # Of words whose hashes clash one is kept; the others are told apart by their bytes and count as rare.
    keys, order = np.unique(keys, return_index=True)

    def in_order(blob: np.ndarray, edges: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        sizes = np.diff(edges)[order]
        return gathered(blob, edges[:-1][order], sizes), sizes.astype(np.uint16)

    edges = np.concatenate([[0], np.cumsum(pc.list_value_length(ids).to_numpy(zero_copy_only=False), dtype=np.int64)])
    return Frequent(keys, *in_order(ids.flatten().to_numpy(zero_copy_only=False).astype(np.int32), edges), *in_order(*joined(pieces)))


# --- Texts ----------------------------------------------------------------------------------------------------------

LOOKED_UP = "row {0}, n_known long, texts array<string>, pieces array<binary>, rare array<binary>, given array<array<int>>"


def _looked_up(shared, path: str, pattern: str, with_ids: bool):
    """What frequent words stand for, cut where others are: decimal ids and decoded bytes (and ids), beside the others.

    ``given`` has the ids of long words, which are folded here, at their places among the rare ones.
    """

    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa

        table = shared.value.opened()
        none = len(table.keys)
        lengths, id_counts, text_sizes = np.diff(table.piece_edges), np.diff(table.id_edges), np.diff(table.text_edges)

        def binaries(blob: np.ndarray, edges: np.ndarray, kind=pa.binary()):
            return pa.Array.from_buffers(kind, len(edges) - 1, [None, pa.py_buffer(edges.astype(np.int32)), pa.py_buffer(np.ascontiguousarray(blob))])

        for b in small_parts(batches, 1):
            raw, texts = joined(b.column(1))
            edges = words_of(raw.tobytes(), texts[:-1], pattern)
            starts, sizes = edges[:-1], np.diff(edges)
            code = np.full(len(starts), none, np.int64)
            if len(starts) and none:
                kinds, back = np.unique(word_keys(raw, edges), return_inverse=True)
                at = np.minimum(np.searchsorted(table.keys, kinds), none - 1)
                code = np.where(table.keys[at] == kinds, at, none)[back]
            # Known are words whose decoded bytes are the text's own; this also tells apart words of equal hashes.
            code[lengths[code] != sizes] = none
            own = lengths[code]
            told = gathered(table.pieces, table.piece_edges[code], own)
            differs = told != raw[np.repeat(code < none, sizes)]
            if differs.any():
                code[np.unique(np.repeat(np.arange(len(code)), own)[differs])] = none
                own = lengths[code]
                told = gathered(table.pieces, table.piece_edges[code], own)
            rare = np.flatnonzero(code == none)
            words = np.searchsorted(starts, texts)  # at which each text starts, and the end
            in_text = np.searchsorted(rare, words)
            # Each text and each rare word begins a piece of what is known; a text comes before its first word.
            place = np.concatenate([words[:-1], rare])
            place = place[np.lexsort((np.repeat([0, 1], [len(words) - 1, len(rare)]), place))]
            piece_list = pa.array(in_text + np.arange(len(words)), pa.int32())

            def cut(values: np.ndarray, widths: np.ndarray, array):
                at = np.concatenate([[0], np.cumsum(widths)])
                return pa.ListArray.from_arrays(piece_list, array(values, at[np.append(place, len(code))]))

            width, count = text_sizes[code], id_counts[code]
            shown = gathered(table.texts, table.text_edges[code], width)
            counted = np.concatenate([[0], np.cumsum(count)])
            others = [raw[s:e].tobytes() for s, e in zip(starts[rare].tolist(), edges[1:][rare].tolist())]
            given = [[None] * int(n) for n in np.diff(in_text)]
            for k in np.flatnonzero(sizes[rare] > LONG_WORD):
                text = int(np.searchsorted(in_text, k, "right")) - 1
                given[text][int(k - in_text[text])] = merge_word(others[k], load_ranks(path))
            given = [g if any(g) else [] for g in given]
            columns = [
                b.column(0), pa.array(counted[words[1:]] - counted[words[:-1]], pa.int64()), cut(shown, width, lambda v, e: binaries(v, e, pa.string())), cut(told, own, binaries),
                pa.ListArray.from_arrays(pa.array(in_text, pa.int32()), pa.array(others, pa.binary())), pa.array(given, pa.list_(pa.list_(pa.int32()))),
            ]
            names = ["row", "n_known", "texts", "pieces", "rare", "given"]
            if with_ids:
                ids = gathered(table.ids, table.id_edges[code], count)
                columns.append(cut(ids, count, lambda v, e: pa.ListArray.from_arrays(pa.array(e, pa.int32()), pa.array(v, pa.int32()))))
                names.append("known_ids")
            yield pa.RecordBatch.from_arrays(columns, names=names)

    return run


def encode_texts(documents: DataFrame, path: str, pattern: str, with_ids: bool = True, keep: str | None = None, frequent_bytes: int | None = None) -> DataFrame:
    """Encode every row's whole text; ``row`` holds the input row (or just column ``keep`` of it).

    Null and empty texts have no tokens; repeated rows are encoded each; an empty table gives an empty one. Returns
    counts, the SHA-256 of the ids (decimal, joined by spaces), the SHA-256 of the bytes decoded from those ids, and
    the ids themselves on request. ``path`` names a rank file that the driver and every executor have; ``pattern``
    must cover its texts. Words over ``LONG_WORD`` bytes are folded in Python. ``frequent_bytes`` bounds the table of
    frequent words (``FREQUENT_BYTES``): a smaller one takes less memory and more time, and changes no result.
    """
    brief_plans(documents.sparkSession)
    words = staged(count_words(documents, pattern), "counted-words")
    release_driver(documents.sparkSession)
    shared = documents.sparkSession.sparkContext.broadcast(frequent_words(words, path, FREQUENT_BYTES if frequent_bytes is None else frequent_bytes))
    discard(words)
    release_driver(documents.sparkSession)
    row = (F.col(keep) if keep else F.struct("*")).alias("row")
    frame = documents.select(row, F.col("text").alias("_text"))
    kind = frame.schema["row"].dataType.simpleString()
    schema = LOOKED_UP.format(kind) + ", known_ids array<array<int>>" * with_ids
    found = map_arrow(frame, _looked_up(shared, path, pattern, with_ids), schema)
    # Both literals are bound once for a row; rows without a rare word have nothing to fold.
    fold = _let("t", rank_map_sql(path), f"transform(rare, (x, i) -> if(octet_length(x) > {LONG_WORD}, get(given, i), {fold_sql('x')}))")
    found = found.withColumn("rare_ids", F.expr(f"if(size(rare) = 0, cast(array() as array<array<int>>), {fold})"))
    told = _let("d", pieces_sql(path), "transform(rare_ids, ids -> array_join(transform(ids, x -> element_at(d, x + 1)), ''))")
    decoded = f"unhex(array_join(zip_with(pieces, {told}, (p, r) -> concat(hex(p), coalesce(r, ''))), ''))"
    shown = "array_join(zip_with(texts, rare_ids, (p, r) -> if(r is null, p, concat(p, array_join(r, ' '), ' '))), '')"
    found = found.select(
        "row", F.expr("n_known + aggregate(rare_ids, 0L, (n, r) -> n + size(r))").alias("n_tokens"),
        F.expr(f"if(size(rare) = 0, element_at(texts, 1), {shown})").alias("shown"), F.expr(f"if(size(rare) = 0, element_at(pieces, 1), {decoded})").alias("decoded"),
        *([F.expr("flatten(zip_with(known_ids, rare_ids, (p, r) -> if(r is null, p, concat(p, r))))").alias("ids")] if with_ids else []),
    )
    hashes = F.sha2(F.expr("rtrim(shown)").cast("binary"), 256).alias("ids_sha256"), F.sha2("decoded", 256).alias("decoded_sha256")
    return found.select("row", "n_tokens", *hashes, *(["ids"] if with_ids else []))


def public_vocabulary() -> tuple[str, str]:
    from cubegauge import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN


def op9_ranked_merge_bpe(spark, sf_dir: str) -> DataFrame:
    path, pattern = public_vocabulary()
    coded = encode_texts(read_table(spark, sf_dir, "documents"), path, pattern, with_ids=False, keep="doc_id")
    return coded.select(F.col("row").alias("doc_id"), "n_tokens", "ids_sha256", "decoded_sha256")
