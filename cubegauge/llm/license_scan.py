"""License scans: exact phrases, and short notices within a bounded number of edits.

A notice that occurs with at most k edits contains one of k + 1 pieces of it unchanged. The pieces are found exactly;
around each the ``regex`` library matches the whole notice with bounded errors, which gives span and edits.
"""

from __future__ import annotations

from bisect import bisect
from collections.abc import Iterator
from functools import lru_cache
from typing import NamedTuple

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import map_arrow, read_table, word_table

#: Exact phrases and their labels.
PHRASES = (("under the mit license", "mit"), ("apache license version 2", "apache-2"), ("cc by nc", "cc-by-nc"))
#: Short notices (label, words), searched with one edit for every eight characters.
NOTICES = (
    ("mit", "released under the mit license"),
    ("apache-2", "licensed under the apache license version 2 0"),
    ("cc-by-nc", "licensed under cc by nc 4 0"),
    ("gpl-3", "licensed under the gnu general public license version 3"),
    ("bsd", "redistribution and use in source and binary forms"),
    ("mpl-2", "subject to the terms of the mozilla public license"),
)
CHARS_PER_EDIT = 8
_TABLE = word_table("alnum")


class Notice(NamedTuple):
    label: str
    text: str
    edits: int
    pieces: tuple[tuple[bytes, int], ...]


@lru_cache
def compiled(chars_per_edit: int = CHARS_PER_EDIT) -> tuple[tuple[Notice, object], ...]:
    import regex

    out = []
    for label, text in NOTICES:
        k = len(text) // chars_per_edit
        cuts = [round(i * len(text) / (k + 1)) for i in range(k + 2)]
        pieces = tuple((text[a:b].encode(), a) for a, b in zip(cuts, cuts[1:]))
        out.append((Notice(label, text, k, pieces), regex.compile(f"(?b)(?:{regex.escape(text)}){{e<={k}}}")))
    return tuple(out)


def _places(haystack: bytes, needle: bytes) -> list[int]:
    out, at = [], haystack.find(needle)
    while at >= 0:
        out.append(at)
        at = haystack.find(needle, at + 1)
    return out


@lru_cache
def _masks(text: str) -> dict[str, int]:
    return {c: sum(1 << i for i, x in enumerate(text) if x == c) for c in set(text)}


def within_edits(text: str, edits: int, piece: str) -> bool:
    """Whether ``text`` stands anywhere in ``piece`` with at most so many edits; a column of distances in two integers."""
    masks, full, top = _masks(text), (1 << len(text)) - 1, 1 << (len(text) - 1)
    up, down, distance = full, 0, len(text)
    for c in piece:
        same = masks.get(c, 0)
        level = (((same & up) + up) ^ up) | same | down
        right_up, right_down = (down | ~(level | up)) & full, up & level
        distance += bool(right_up & top) - bool(right_down & top)
        if distance <= edits:
            return True
        right_up = right_up << 1 & full
        up, down = ((right_down << 1) | ~(same | down | right_up)) & full, right_up & (same | down)
    return False


def _matches(notice: Notice, search, piece: str, a: int, b: int) -> Iterator[tuple[int, int, int]]:
    """(start, stop, edits) of the best match in ``piece[a:b]``, and of those in what stands before and after it.

    A match may have taken up to ``edits`` characters of its neighbour in place of its own, so these count for both.
    """
    if b - a < len(notice.text) - notice.edits or not within_edits(notice.text, notice.edits, piece[a:b]):
        return
    if m := search.search(piece, a, b):
        yield m.start(), m.end(), sum(m.fuzzy_counts)
        yield from _matches(notice, search, piece, a, m.start() + notice.edits)
        yield from _matches(notice, search, piece, m.end() - notice.edits, b)


def fuzzy_notices(plain: bytes) -> list[tuple[str, int, int, int]]:
    """(label, start, stop, edits) in normalised bytes (words joined by single spaces).

    Of matches of one notice that overlap by more than its edits, the one with the fewest edits.
    """
    found = []
    for notice, search in compiled():
        seeds = sorted({p - at for piece, at in notice.pieces for p in _places(plain, piece)})
        # Each edit may put in a character of four bytes.
        reach = 4 * notice.edits
        windows: list[list[int]] = []
        for s in seeds:
            # Close seeds share a window, but windows stay short however often a notice is repeated.
            if windows and s - reach <= windows[-1][0] + reach:
                windows[-1][1] = s + len(notice.text) + reach
            else:
                windows.append([max(0, s - reach), s + len(notice.text) + reach])
        seen = set()
        for a, b in windows:
            # Cut at characters, so that edits count code points.
            while a > 0 and plain[a] & 0xC0 == 0x80:
                a -= 1
            while b < len(plain) and plain[b] & 0xC0 == 0x80:
                b += 1
            piece = plain[a:b].decode()
            for start, stop, edits in _matches(notice, search, piece, 0, len(piece)):
                seen.add((edits, a + len(piece[:start].encode()), a + len(piece[:stop].encode())))
        kept: list[tuple[int, int]] = []
        for edits, start, stop in sorted(seen):
            i = bisect(kept, (start, stop))
            if all(len(plain[max(start, x) : min(stop, y)].decode()) <= notice.edits for x, y in kept[max(0, i - 1) : i + 1]):
                kept.insert(i, (start, stop))
                found.append((notice.label, start, stop, edits))
    return sorted(found, key=lambda x: (x[1], x[0]))


def scan_text(data: bytes) -> tuple[int, list[tuple[str, int]], list[tuple[str, int, int, int]]]:
    """Number of words; (label, start word) of exact phrases; (label, first word, last word, edits) of notices."""
    words = data.translate(_TABLE).split()
    plain = b" ".join(words)
    if not any(seed in plain for seed in _seeds()):
        return len(words), [], []
    padded = b" " + plain + b" "
    starts = np.cumsum([0] + [len(w) + 1 for w in words[:-1]]) if words else np.zeros(0, np.int64)
    exact = [(label, int(np.searchsorted(starts, p))) for phrase, label in PHRASES for p in _places(padded, f" {phrase} ".encode())]
    fuzzy = [
        (label, int(np.searchsorted(starts, a, "right")) - 1, int(np.searchsorted(starts, b - 1, "right")) - 1, edits)
        for label, a, b, edits in fuzzy_notices(plain)
    ]
    return len(words), sorted(exact, key=lambda x: x[1]), fuzzy


@lru_cache
def _seeds() -> tuple[bytes, ...]:
    """Pieces of all notices and the phrases: a text without any of them has nothing to report."""
    return tuple({p for n, _ in compiled() for p, _ in n.pieces} | {t.encode() for t, _ in PHRASES})


SCANNED = "row {0}, n_words long, exact array<struct<label: string, word: long>>, notices array<struct<label: string, first: long, last: long, edits: int>>"


def _scan(batches: Iterator) -> Iterator:
    import pyarrow as pa

    one = pa.list_(pa.struct([("label", pa.string()), ("word", pa.int64())]))
    two = pa.list_(pa.struct([("label", pa.string()), ("first", pa.int64()), ("last", pa.int64()), ("edits", pa.int32())]))
    for b in batches:
        rows = [scan_text(t or b"") for t in b.column(1).cast(pa.binary()).to_pylist()]
        exact = [[{"label": x, "word": w} for x, w in r[1]] for r in rows]
        fuzzy = [[{"label": x, "first": s, "last": e, "edits": k} for x, s, e, k in r[2]] for r in rows]
        yield pa.RecordBatch.from_arrays([b.column(0), pa.array([r[0] for r in rows], pa.int64()), pa.array(exact, one), pa.array(fuzzy, two)], names=["row", "n_words", "exact", "notices"])


def scan_licenses(documents: DataFrame, keep: str | None = None) -> DataFrame:
    """Exact phrases and fuzzy notices of every row's whole text, with word positions and edits.

    ``row`` holds the input row, or just its column ``keep``. Null and empty texts have no words and no finding;
    repeated rows are reported each.
    """
    row = (F.col(keep) if keep else F.struct("*")).alias("row")
    frame = documents.select(row, F.col("text").alias("_text"))
    return map_arrow(frame, _scan, SCANNED.format(frame.schema["row"].dataType.simpleString()))


def op7_fuzzy_license_notices(spark, sf_dir: str) -> DataFrame:
    found = scan_licenses(read_table(spark, sf_dir, "documents"), keep="doc_id")
    joined = lambda labels: F.array_join(F.array_sort(F.array_distinct(labels)), ",")
    longest = F.expr("array_max(transform(notices, x -> 1D - x.edits / 64D))")
    return found.select(
        F.col("row").alias("doc_id"), "n_words", F.size("exact").cast("long").alias("n_base"),
        F.array_min("exact.word").alias("first_word"), F.array_max("exact.word").alias("last_word"),
        joined(F.col("exact.label")).alias("base_labels"), joined(F.concat("exact.label", "notices.label")).alias("labels"),
        F.when(F.size("exact") > 0, 1.0).otherwise(F.coalesce(longest, F.lit(0.0))).alias("score"),
    )
