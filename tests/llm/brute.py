"""Plain-Python statements of what the corpus queries must return."""

import base64
import collections
import hashlib
import re
import zlib

LOWER = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
ALNUM = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
BLANK = re.compile(r"[^\x20\x09-\x0D]+")
SECRETS = [
    ("assign", re.compile(r"""(?i:(password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.A), lambda m: len(m[2]) >= 6),
    ("access", re.compile("AKIA[A-Z0-9]+"), lambda m: len(m[0]) >= 20),
    ("hex", re.compile("[0-9a-f]+"), lambda m: len(m[0]) >= 24),
]
PHRASES = [("under the mit license", "mit"), ("apache license version 2", "apache-2"), ("cc by nc", "cc-by-nc")]


def rows(df, *columns):
    return sorted((tuple(r) for r in df.select(*columns).collect()), key=str)


def sha(x):
    return hashlib.sha256(x if isinstance(x, bytes) else x.encode()).hexdigest()


def words(text):
    return ALNUM.findall((text or "").translate(LOWER))


def shingles(text):
    w = BLANK.findall((text or "").translate(LOWER))
    return frozenset(tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))) if w else frozenset()


def near_duplicates(docs):
    """doc_id to (size of the set, smallest doc_id reachable by links)."""
    sets = [(d, shingles(t)) for d, t in docs]
    holders = collections.defaultdict(list)
    for i, (_, s) in enumerate(sets):
        for x in s:
            holders[x].append(i)
    parent = list(range(len(sets)))

    def root(i):
        while parent[i] != i:
            i = parent[i]
        return i

    for i, (_, s) in enumerate(sets):
        for j, n in collections.Counter(j for x in s for j in holders[x] if j > i).items():
            if 100 * n >= 75 * (len(s) + len(sets[j][1]) - n):
                a, b = root(i), root(j)
                parent[max(a, b)] = min(a, b)
    least = {}
    for i, (d, _) in enumerate(sets):
        if d is not None:
            least[root(i)] = min(d, least.get(root(i), d))
    return sorted(((d, len(s), least.get(root(i)) if s else d) for i, (d, s) in enumerate(sets)), key=str)


def contamination(docs, bench):
    windows = collections.defaultdict(set)
    for i, t in bench:
        w = words(t)
        k = min(10, len(w))
        for o in range(len(w) - k + 1 if w else 0):
            windows[tuple(w[o : o + k])].add("null" if i is None else str(i))
    sizes, out = sorted({len(k) for k in windows}), []
    for d, t in docs:
        w = words(t)
        hit, items = bytearray(len(w)), set()
        for n in sizes:
            for p in range(len(w) - n + 1):
                if found := windows.get(tuple(w[p : p + n])):
                    items |= found
                    hit[p : p + n] = b"\1" * n
        out.append((d, len(w), sum(hit), len(items), sha(",".join(sorted(items))), any(hit)))
    return sorted(out, key=str)


def secrets(docs):
    out = []
    for d, t in docs:
        spans, n = [], [0, 0, 0]
        for k, (_, p, good) in enumerate(SECRETS):
            for m in p.finditer(t or ""):
                if good(m):
                    spans.append((m.start(), k, m.end()))
                    n[k] += 1
        text = ",".join(f"{SECRETS[k][0]}:{a}:{b}" for a, k, b in sorted(spans))
        out.append((d, *n, sha(text), text))
    return sorted(out, key=str)


def licenses(docs):
    out = []
    for d, t in docs:
        w, places, labels = words(t), [], set()
        for phrase, label in PHRASES:
            q = phrase.split()
            at = [i for i in range(len(w) - len(q) + 1) if w[i : i + len(q)] == q]
            places += at
            labels |= {label} if at else set()
        out.append((d, len(w), len(places), min(places, default=None), max(places, default=None), ",".join(sorted(labels))))
    return sorted(out, key=str)


def tokens(docs):
    from cubegauge import _tokenizer_assets as P
    import tiktoken

    with open(P.path("byte_bpe_50k.tiktoken"), "rb") as f:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
    coder = tiktoken.Encoding("own", pat_str=P.PATTERN, mergeable_ranks=ranks, special_tokens={})
    out = []
    for d, t in docs:
        ids = coder.encode_ordinary(t or "")
        out.append((d, len(ids), sha(" ".join(map(str, ids))), sha(t or "")))
    return sorted(out, key=str)


def media(docs):
    out = []
    for d, t in docs:
        b = (t or "").encode()
        p = b + b"\0" * (-len(b) % 64 if b else 64)
        out.append((d, len(b), len(p), sha(p), zlib.crc32(p[-64:])))
    return sorted(out, key=str)
