"""Language identification: averaged hashed subword embeddings, a linear softmax, and calibrated rejection.

A text is the average of the embeddings of its byte n-grams within words; a linear layer and a softmax turn it into
language probabilities. Both layers are trained by stochastic gradient descent in numpy on a bounded sample of
labelled rows, a part of which calibrates the softmax temperature and the score under which a text is rejected.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import map_arrow, read_table, release_driver, utf8

UNDETERMINED = "und"
_U = np.uint64


@dataclass(frozen=True)
class Settings:
    #: Labelled rows that the model is fitted on, at most.
    sample_rows: int = 2000
    #: Labelled rows beyond these that calibrate alone, at most.
    calibration_rows: int = 4000
    #: Bytes of text that the driver takes for both, at most, in the order of a hash of the rows.
    sample_bytes: int = 64 << 20
    buckets: int = 1 << 15
    width: int = 16
    orders: tuple[int, ...] = (1, 2, 3)
    epochs: int = 4
    rate: float = 2.0
    #: Words of a training example, and examples drawn over each row's whole text.
    example_words: int = 60
    examples: int = 3
    #: Share of held-back labelled rows that rejection may cost, and of texts in no language that it lets pass where
    #: the held-back rows are too few to show the former.
    rejected_share: float = 0.0005
    passed_share: float = 0.01
    seed: int = 7


@dataclass(frozen=True)
class Model:
    languages: tuple[str, ...]
    table: np.ndarray  # buckets x languages: embeddings times the linear layer
    bias: np.ndarray
    temperature: float
    bar: float
    orders: tuple[int, ...]
    #: Measured on held-back rows: share of them that the bar rejects, and of the same texts enciphered that it lets
    #: pass.
    lost: float = 0.0
    passed: float = 1.0


#: ASCII letters in lower case, everything else of ASCII a space; bytes of other characters stay.
_TABLE = bytes(c + 32 if 65 <= c <= 90 else c if c >= 128 or 97 <= c <= 122 else 32 for c in range(256))


def grams(data: bytes, buckets: int, orders: tuple[int, ...]) -> np.ndarray:
    """Hashed byte n-grams of all orders; those that consist of or lead across a space inside are left out."""
    raw = np.frombuffer(b" " + data.translate(_TABLE) + b" ", np.uint8)
    out = []
    for n in orders:
        m = len(raw) - n + 1
        if m <= 0:
            continue
        h = np.full(m, n * 0x9E3779B1 & 0xFFFFFFFF, np.uint32)
        for i in range(n):
            h = (h ^ raw[i : i + m]) * np.uint32(0x01000193)
            h ^= h >> np.uint32(15)
        letter = raw != 32
        keep = letter[:m].copy() if n == 1 else letter[n // 2 : n // 2 + m].copy()
        out.append(h[keep] & np.uint32(buckets - 1))
    return np.concatenate(out) if out else np.zeros(0, np.uint32)


def has_letter(text: str | None) -> bool:
    return bool(text) and any(c.isalpha() for c in text)


def _examples(text: bytes, size: int) -> list[bytes]:
    words = text.split()
    return [b" ".join(words[i : i + size]) for i in range(0, len(words), size)] or [text]


def _softmax(z: np.ndarray) -> np.ndarray:
    e = np.exp(z - z.max(axis=-1, keepdims=True))
    return e / e.sum(axis=-1, keepdims=True)


def enciphered(text: bytes, rng: np.random.Generator) -> bytes:
    """The text with its ASCII letters exchanged by a random permutation: words as long, but in no language."""
    table = bytearray(range(256))
    table[97:123] = bytes((97 + rng.permutation(26)).tolist())
    return text.translate(_TABLE).translate(bytes(table))


def rejection_bar(scores: np.ndarray, junk: np.ndarray, share: float, passed: float, languages: int) -> float:
    """The score under which texts go: ``share`` of the held-back rows stay below it.

    Too few rows cannot show so small a quantile, and their minimum would cost more than the share. Then the bar is no
    higher than it takes to keep all but ``passed`` of the junk out, nor than halfway between even odds of the
    languages and certainty.
    """
    bar = float(np.quantile(scores, share))
    if len(scores) * share >= 1:
        return bar
    return min(bar, (1 + 1 / languages) / 2, float(np.quantile(junk, 1 - passed)) if len(junk) else bar)


def fit(rows: list[tuple[bytes, str]], settings: Settings = Settings()) -> Model:
    """Train on (text, language) rows; calibrate on those beyond ``sample_rows``, or on one in eight if that is more."""
    s = settings
    languages = tuple(sorted({lang for _, lang in rows}))
    rng = np.random.default_rng(s.seed)
    number = {lang: i for i, lang in enumerate(languages)}
    order = rng.permutation(len(rows))
    reserve = max(len(rows) // 8, len(rows) - s.sample_rows)
    held, used = order[:reserve], order[reserve:]
    parts = []
    for i in used:
        pieces = _examples(rows[i][0], s.example_words)
        chosen = rng.permutation(len(pieces))[: s.examples]
        for g in (grams(pieces[j], s.buckets, s.orders) for j in chosen):
            if len(g):
                kinds, counts = np.unique(g, return_counts=True)
                parts.append((kinds, (counts / len(g)).astype(np.float32), number[rows[i][1]]))
    emb = rng.normal(0, 0.1, (s.buckets, s.width)).astype(np.float32)
    lin = np.zeros((s.width, len(languages)), np.float32)
    bias = np.zeros(len(languages), np.float32)
    steps, step = max(1, s.epochs * len(parts)), 0
    if len(languages) > 1:
        for _ in range(s.epochs):
            for k in rng.permutation(len(parts)):
                g, share, y = parts[k]
                rate = s.rate * (1 - step / steps)
                step += 1
                hidden = share @ emb[g]
                grad = _softmax(hidden @ lin + bias)
                grad[y] -= 1
                back = lin @ grad
                lin -= rate * np.outer(hidden, grad)
                bias -= rate * 0.1 * grad
                emb[g] -= rate * np.outer(share, back)
    table = emb @ lin
    model = Model(languages, table, bias, 1.0, 0.0, s.orders)
    logits = [(_logits(model, rows[i][0]), number[rows[i][1]]) for i in held]
    logits = [(z, y) for z, y in logits if z is not None]
    if not logits:
        return model
    z, y = np.array([a for a, _ in logits]), np.array([b for _, b in logits])
    grid = np.geomspace(0.25, 8, 60)
    loss = [-np.log(_softmax(z / t)[np.arange(len(y)), y] + 1e-12).mean() for t in grid]
    warm = float(grid[int(np.argmin(loss))])
    scores = _softmax(z / warm).max(axis=1)
    mixed = [_logits(model, enciphered(rows[i][0], rng)) for i in held]
    junk = np.array([_softmax(x / warm).max() for x in mixed if x is not None])
    bar = rejection_bar(scores, junk, s.rejected_share, s.passed_share, len(languages))
    return Model(languages, table, bias, warm, bar, s.orders, float((scores < bar).mean()), float((junk >= bar).mean()) if len(junk) else 1.0)


def _logits(model: Model, text: bytes) -> np.ndarray | None:
    g = grams(text, len(model.table), model.orders)
    if not len(g):
        return None
    # Mean over all grams of the text; long texts go through in blocks.
    total = np.zeros(len(model.languages))
    for i in range(0, len(g), 1 << 18):
        total += np.bincount(g[i : i + (1 << 18)], minlength=len(model.table)) @ model.table if len(g) > len(model.table) else model.table[g[i : i + (1 << 18)]].sum(axis=0, dtype=np.float64)
    return total / len(g) + model.bias


def predict(model: Model, text: str | None) -> tuple[str, float, bool]:
    """(language, score, rejected); ``und`` with score 0 for null texts and texts without any letter."""
    if not has_letter(text):
        return UNDETERMINED, 0.0, True
    z = _logits(model, text.encode())
    p = _softmax((model.bias if z is None else z) / model.temperature)
    best = int(p.argmax())
    return model.languages[best], float(min(1.0, p[best])), bool(p[best] < model.bar)


def held_out(doc_id: str = "doc_id"):
    """crc32 of the id as text leaves remainder 2 by 4; a null id counts as held out."""
    return F.coalesce(F.crc32(F.col(doc_id).cast("string").cast("binary")) % 4 == 2, F.lit(True))


def train(documents: DataFrame, settings: Settings = Settings()) -> Model | None:
    """Fit on a hash sample of labelled rows outside of the held-out part; None if there is none with text.

    At most ``sample_rows`` rows train and ``calibration_rows`` more calibrate, and their texts together take no more
    than ``sample_bytes`` (the first of them aside): lengths are looked at before any text is fetched.
    """
    rows = documents.where(~held_out() & F.col("lang").isNotNull() & (F.octet_length("text") > 0)).select("doc_id", "lang", "text")
    draw = F.xxhash64("doc_id", F.lit(settings.seed))
    most = settings.sample_rows + settings.calibration_rows
    first = rows.select(draw.alias("h"), F.octet_length("text").alias("n")).orderBy("h", "n").limit(most).collect()
    if not first:
        return None
    fits = np.cumsum([r.n for r in first]) <= settings.sample_bytes
    last = max(0, int(fits.sum()) - 1)
    # Rows of one id share a hash, so the bound may cut between them; the limit then holds it.
    sample = rows.where(draw <= first[last].h).select("doc_id", "lang", utf8("text").alias("text")).orderBy(draw, F.octet_length("text")).limit(last + 1)
    collected = sorted(sample.collect(), key=lambda r: (r.doc_id, r.text))
    model = fit([(r.text, r.lang) for r in collected], settings)
    del first, collected
    release_driver(documents.sparkSession)
    return model


def _predict(shared):
    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa

        model = shared.value
        for b in batches:
            out = [(UNDETERMINED, 0.0, True) if model is None else predict(model, t) for t in b.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays(
                [b.column(0), pa.array([o[0] for o in out]), pa.array([o[1] for o in out], pa.float64()), pa.array([o[2] for o in out], pa.bool_())],
                names=["row", "lang_pred", "score", "rejected"],
            )

    return run


def identify(documents: DataFrame, model: Model | None, keep: str | None = None) -> DataFrame:
    """Add ``lang_pred``, ``score`` and ``rejected`` to every row, from its whole text alone.

    ``row`` holds the input row, or just its column ``keep``. Without a model (no labelled row to learn from) every
    text is ``und``.
    """
    row = (F.col(keep) if keep else F.struct("*")).alias("row")
    frame = documents.select(row, F.col("text").alias("_text"))
    kind = frame.schema["row"].dataType.simpleString()
    shared = documents.sparkSession.sparkContext.broadcast(model)
    return map_arrow(frame, _predict(shared), f"row {kind}, lang_pred string, score double, rejected boolean")


def drop_rejected(documents: DataFrame) -> DataFrame:
    """``documents`` without rows whose language cannot be told; columns as they were."""
    return identify(documents, train(documents)).where("not rejected").select("row.*")


def op4_subword_language_id(spark, sf_dir: str) -> DataFrame:
    docs = read_table(spark, sf_dir, "documents")
    found = identify(docs.select("doc_id", "text"), train(docs), keep="doc_id")
    return found.withColumnRenamed("row", "doc_id").select("doc_id", held_out().alias("held_out"), "lang_pred", "score", "rejected")
