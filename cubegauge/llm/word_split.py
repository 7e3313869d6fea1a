"""Cutting texts into the words of a byte-level BPE pattern, for a whole Arrow batch at a time.

The usual pattern (contractions, letters, digits and other signs with one space in front, white space) follows from
classes of code points and the borders between them, so numpy finds all words of a batch at once. Any other pattern
that covers its text goes through the ``regex`` library. Words tile the bytes: each ends where the next one starts.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import lru_cache

import numpy as np

from .common import polynomial_hashes

#: Fixed value: the pattern that the class borders stand for.
PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
OTHER, LETTER, DIGIT, SPACE = range(4)
_SLICE = 1 << 18
#: Text that is cut into words at a time.
PART_BYTES = 1 << 20
_ONE = np.frombuffer(b"stmd", np.uint8)
_TWO = tuple((ord(a), ord(b)) for a, b in ("re", "ve", "ll"))


@lru_cache(maxsize=1)
def classes() -> np.ndarray:
    """Class of every code point, as the ``regex`` library has it."""
    import regex

    every = "".join(map(chr, (*range(0xD800), *range(0xE000, 0x110000))))
    table = np.zeros(0x110000, np.uint8)
    for kind, signs in ((LETTER, r"\p{L}+"), (DIGIT, r"\p{N}+"), (SPACE, r"\s+")):
        for m in regex.finditer(signs, every):
            table[ord(every[m.start()]) : ord(every[m.end() - 1]) + 1] = kind
    return table


def word_starts(codes: np.ndarray, texts: np.ndarray) -> np.ndarray:
    """Indexes of the code points at which words start; ``texts`` are those at which texts do, in order."""
    n = len(codes)
    if not n:
        return np.zeros(0, np.int64)
    kinds = classes()[codes]
    opens = np.zeros(n + 1, bool)
    opens[texts] = True
    opens[n] = True
    cut = np.ones(n + 1, bool)
    cut[1:n] = (kinds[1:] != kinds[:-1]) | opens[1:n]
    runs = np.flatnonzero(cut[:n])
    ends = np.append(runs[1:], n)
    kind = kinds[runs]
    # White space before something else leaves its last sign to stand alone or, if that is a blank, in front of it.
    blank = np.flatnonzero((kind == SPACE) & ~opens[ends])
    last = ends[blank] - 1
    cut[last] = True
    cut[ends[blank][codes[last] == 0x20]] = False
    # A lone apostrophe that starts a word takes the letters of a contraction with it.
    mark = np.flatnonzero((kind[:-1] == OTHER) & (ends[:-1] - runs[:-1] == 1) & (codes[runs[:-1]] == 0x27))
    mark = mark[cut[runs[mark]] & (kind[mark + 1] == LETTER) & ~opens[runs[mark + 1]]]
    at = runs[mark + 1]
    size = ends[mark + 1] - at
    c, d = codes[at], codes[np.minimum(at + 1, n - 1)]
    pair = np.zeros(len(at), bool)
    for x, y in _TWO:
        pair |= (c == x) & (d == y)
    taken = np.where(np.isin(c, _ONE), 1, np.where(pair & (size > 1), 2, 0))
    cut[at[taken > 0]] = False
    cut[(at + taken)[(taken > 0) & (taken < size)]] = True
    return np.flatnonzero(cut[:n])


def words_of(data: bytes, texts: np.ndarray, pattern: str) -> np.ndarray:
    """Byte offsets at which words start in joined UTF-8 texts, and the end; ``texts``: offsets where texts start."""
    text = data.decode()
    if len(text) == len(data):
        codes, place = np.frombuffer(data, np.uint8), None
    else:
        codes = np.frombuffer(text.encode("utf-32-le"), np.uint32)
        place = np.zeros(len(codes) + 1, np.int64)
        np.cumsum(1 + (codes >= 0x80).astype(np.int8) + (codes >= 0x800) + (codes >= 0x10000), out=place[1:])
    first = texts if place is None else np.searchsorted(place, texts)
    if pattern == PATTERN:
        starts = word_starts(codes, first)
    else:
        starts = _by_regex(text, first, pattern)
    return np.append(starts if place is None else place[starts], len(data)).astype(np.int64)


def _by_regex(text: str, first: np.ndarray, pattern: str) -> np.ndarray:
    import regex

    find, out = regex.compile(pattern).finditer, []
    for a, b in zip(first, np.append(first[1:], len(text))):
        at = 0
        for m in find(text[a:b]):
            if m.start() != at or m.end() == at:
                raise ValueError("the pattern leaves out a part of the text")
            out.append(int(a) + at)
            at = m.end()
        if at != b - a:
            raise ValueError("the pattern leaves out a part of the text")
    return np.array(out, np.int64)


def _slices(edges: np.ndarray) -> Iterator[tuple[int, int]]:
    """Ranges of pieces between ``edges`` of about ``_SLICE`` bytes each, so that work arrays stay small."""
    if len(edges) > 1:
        cuts = np.unique(np.append(np.searchsorted(edges, np.arange(0, edges[-1], _SLICE)), len(edges) - 1))
        cuts = np.unique(np.append(0, cuts))
        yield from zip(cuts[:-1].tolist(), cuts[1:].tolist())


def word_keys(raw: np.ndarray, edges: np.ndarray) -> np.ndarray:
    """64-bit hashes of the words between neighbouring edges, wherever they stand."""
    out = np.empty(max(0, len(edges) - 1), np.uint64)
    for i, j in _slices(edges):
        own = edges[i : j + 1] - edges[i]
        out[i:j] = polynomial_hashes(raw[edges[i] : edges[j]], own[:-1], own[1:])
    return out


def joined(column) -> tuple[np.ndarray, np.ndarray]:
    """Bytes of a string or binary Arrow column one after another, and the offsets of its rows; null is empty."""
    import pyarrow as pa
    import pyarrow.compute as pc

    whole = pc.fill_null(column.cast(pa.large_binary()), b"")
    offsets = np.frombuffer(whole.buffers()[1], np.int64)[whole.offset : whole.offset + len(whole) + 1] if len(whole) else np.zeros(1, np.int64)
    body = whole.buffers()[2]
    raw = np.frombuffer(body, np.uint8)[offsets[0] : offsets[-1]] if body is not None else np.zeros(0, np.uint8)
    return raw, offsets - offsets[0]


def small_parts(batches: Iterator, column: int) -> Iterator:
    """The rows of Arrow batches in parts of about ``PART_BYTES`` of text, a longer text being a part of its own."""
    import pyarrow as pa
    import pyarrow.compute as pc

    for b in batches:
        size = np.cumsum(pc.fill_null(pc.binary_length(b.column(column).cast(pa.large_binary())), 0).to_numpy(zero_copy_only=False)) // PART_BYTES
        cuts = [0, *(np.flatnonzero(size[1:] != size[:-1]) + 1).tolist(), b.num_rows]
        yield from (b.slice(i, j - i) for i, j in zip(cuts, cuts[1:]) if j > i)


def gathered(blob: np.ndarray, begin: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """The pieces of ``blob`` (bytes or numbers) of the given sizes, one after another."""
    edges = np.concatenate([[0], np.cumsum(sizes)])
    out = np.empty(int(edges[-1]), blob.dtype)
    for i, j in _slices(edges):
        at = np.arange(edges[i], edges[j]) + np.repeat(begin[i:j] - edges[i:j], sizes[i:j])
        out[edges[i] : edges[j]] = blob[at]
    return out
