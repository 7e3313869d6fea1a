import base64
import hashlib
import random
import sys
from collections import Counter
from math import comb
from pathlib import Path

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

sys.path.insert(0, str(Path(__file__).parent))
import brute  # noqa: E402
from brute import rows  # noqa: E402

from cubegauge.llm import byte_bpe, common, decontamination, language_id, license_scan, media_sequences, near_duplicates, secrets, sharding, url_filter, warc  # noqa: E402
from cubegauge.llm.components import connected_components  # noqa: E402
from cubegauge.llm.queries import queries  # noqa: E402

SF = "/root/testdata/sf0.001"
BENCH = [(1, "one"), (2, "alpha beta gamma delta epsilon"), (3, None), (4, ""), (None, "w5 w6 w7 w8 w9 w10 w11 w12 w13 w14 w15 w16 w17"), (1, "x y")]


# --- Sharding -------------------------------------------------------------------------------------------------------


def test_hypergeometric_law(spark):
    for n, k, d in ((10, 4, 5), (50, 7, 20), (7, 7, 3), (9, 2, 8)):
        draw = sharding.hypergeometric_sql(f"{n}L", f"{k}L", f"{d}L", "((shiftrightunsigned(xxhash64(id, 7), 11) + 0.5D) / 9007199254740992D)")
        got = {r.k: r["count"] / 20_000 for r in spark.range(20_000).select(F.expr(draw).alias("k")).groupBy("k").count().collect()}
        want = {x: comb(k, x) * comb(n - k, d - x) / comb(n, d) for x in range(min(k, d) + 1) if d - x <= n - k}
        assert set(got) <= set(want) and all(abs(got.get(x, 0) - p) < 0.015 for x, p in want.items())


def test_matrix_has_exact_sums(spark):
    counts = spark.range(37).select(F.col("id").alias("part"), (F.col("id") * 11 % 60).alias("n"))
    found = sharding.communication_matrix(counts, 5, 3).collect()
    m, total = np.array([r.counts for r in found]), sum(i * 11 % 60 for i in range(37))
    assert list(m.sum(axis=0)) == [total // 5 + (s < total % 5) for s in range(5)]
    assert all(sum(r.counts) == r.part * 11 % 60 for r in found)


def test_shards_are_gapless_and_level(spark, odd, odd_rows, empty):
    out = sharding.shuffle_into_shards(odd, 4)
    got = [(r.shard, r.slot) for r in out.collect()]
    by = Counter(s for s, _ in got)
    assert len(got) == len(odd_rows) and max(by.values()) - min(by.values()) <= 1
    assert all(sorted(x for s, x in got if s == k) == list(range(n)) for k, n in by.items())
    assert sharding.shuffle_into_shards(empty, 4).count() == 0
    thousand = sharding.shuffle_into_shards(spark.range(0, 1000, 1, 7), 3, 5)
    assert sorted(r.id for r in thousand.collect()) == list(range(1000))
    together = thousand.where("shard = 0").orderBy("slot").select("id").collect()
    assert sum(b.id == a.id + 1 for a, b in zip(together, together[1:])) < 10


# --- Near duplicates ------------------------------------------------------------------------------------------------


def test_sketches_lose_no_link():
    rng = np.random.default_rng(1)
    for a in (1, 2, 3, 5, 8, 9, 20, 27, 60, 81, 200, 700):
        for _ in range(20):
            s = np.unique(rng.integers(0, 2**63, a, dtype=np.uint64) * np.uint64(2))
            inter = s[rng.permutation(len(s))[: max(1, -(-len(s) * 6 // 7))]]
            t = np.unique(np.concatenate([inter, rng.integers(0, 2**63, max(0, a - len(inter)), dtype=np.uint64)]))
            if not near_duplicates.similar(np.sort(s), t):
                continue
            shared = set(near_duplicates.bands_of(len(s))) & set(near_duplicates.bands_of(len(t)))
            band = max(near_duplicates.bands_of(max(len(s), len(t)))[0], min(shared))
            (x, p), (y, q) = (near_duplicates.sketch_cells(v, band) for v in (s, t))
            both = len(np.intersect1d(x, y))
            assert both >= 1 and (len(x) == len(y) or both >= max(p, q) or min(p, q) == 1)
            bits = [near_duplicates.parity_bits(v, near_duplicates.sketch_bits(len(v))) for v in (s, t)]
            assert near_duplicates.may_link(*bits, len(s), len(t))


def test_components(spark):
    rng = random.Random(3)
    pairs = [(rng.randrange(300), rng.randrange(300)) for _ in range(220)] + [(i, i + 1) for i in range(1000, 1060)] + [(5, 5), (None, 3)]
    got = {r.node: r.component for r in connected_components(spark.createDataFrame(pairs, "a long, b long")).collect()}
    parent: dict[int, int] = {}

    def root(x):
        while parent.setdefault(x, x) != x:
            x = parent[x]
        return x

    for a, b in pairs:
        if a is not None and a != b:
            x, y = root(a), root(b)
            parent[max(x, y)] = min(x, y)
    assert got == {x: root(x) for x in parent}
    assert connected_components(spark.createDataFrame([], "a long, b long")).count() == 0


def test_near_duplicates_of_odd_rows(odd, odd_rows, empty):
    assert rows(near_duplicates.near_duplicates(odd), "doc_id", "n_shingles", "component_id") == brute.near_duplicates(odd_rows)
    assert near_duplicates.near_duplicates(empty).count() == 0


def test_hot_boilerplate_and_large_groups(spark, monkeypatch):
    """Runs longer than the listing bound, cut into chunks, with links at and around the threshold."""
    monkeypatch.setattr(near_duplicates, "SHORT_RUN", 4)
    monkeypatch.setattr(near_duplicates, "BLOCK", 8)
    rng = random.Random(5)
    common = [f"c{i}" for i in range(60)]
    docs = []
    for i in range(60):
        own = [f"u{rng.randrange(9) if i % 2 else 1000 + i}_{j}" for j in range(rng.choice((6, 9, 12, 14)))]
        docs.append((i, " ".join(common + own)))
    docs += [(100 + i, " ".join(common + [f"z{j}" for j in range(i % 5)])) for i in range(20)]
    got = rows(near_duplicates.near_duplicates(spark.createDataFrame(docs, "doc_id long, text string")), "doc_id", "n_shingles", "component_id")
    assert got == brute.near_duplicates(docs)


@pytest.mark.parametrize("buckets", [16, 5000])
def test_keys_travel_with_little_beside_them(buckets):
    """A key takes its 4 bytes and its set's 8, no more than a tenth above, into however many buckets keys are dealt."""
    rng = np.random.default_rng(3)
    pack, held, promised = near_duplicates._Packer(buckets), set(), {}
    for doc in range(-400, 400):
        for second in range(1 + doc % 2):
            keys = rng.integers(0, 1 << 32, 300 if doc else 9000, dtype=np.uint64)
            pack.add(doc, second, 3, keys)
            held |= {(doc, second, k) for k in keys.tolist()}
            promised[doc, second] = 3
    size = pack.size
    found = pack.rows().to_pandas()
    assert sum(len(x) for c in found.columns if c != "bucket" for x in found[c]) < size * 12 * 1.1
    assert len(found) <= buckets
    read, homes = set(), {}
    for r in found.itertuples():
        counts = np.frombuffer(r.counts, np.uint8)
        docs, bands = (np.repeat(x, counts >> 1).tolist() for x in (np.frombuffer(r.docs, np.int64), counts & 1))
        keys = np.frombuffer(r.keys, "<u4").astype(np.uint64) * np.uint64(buckets) + np.uint64(r.bucket)
        read |= set(zip(docs, bands, keys.tolist()))
        own = np.frombuffer(r.homes, np.int64)
        assert (near_duplicates._home(own, buckets) == r.bucket).all()
        homes |= dict(zip(zip(own.tolist(), np.frombuffer(r.seconds, np.uint8).tolist()), np.frombuffer(r.shares, np.uint32).tolist()))
    assert read == held and homes == promised


def test_one_of_each_group_stays(odd):
    kept = near_duplicates.keep_one_per_group(odd)
    assert kept.columns == odd.columns and {r.doc_id for r in kept.collect()} >= {1, 2, 3, 4, None}
    assert kept.where("doc_id = 5").count() == 0 and kept.where("doc_id = 8").count() == 3


def test_driver_gives_memory_back(spark, odd):
    """Stages with many plans, a sample or large literals leave a collected heap and a trimmed native one."""
    collectors = spark._jvm.java.lang.management.ManagementFactory.getGarbageCollectorMXBeans()

    def full() -> int:
        return sum(c.getCollectionCount() for c in collectors if "Old" in c.getName() or "MarkSweep" in c.getName())

    path, pattern = byte_bpe.public_vocabulary()
    for stage in (lambda: near_duplicates.near_duplicates(odd), lambda: language_id.drop_rejected(odd), lambda: byte_bpe.encode_texts(odd, path, pattern, keep="doc_id")):
        before = full()
        stage()
        assert full() > before
    assert common._trim_native(spark)


# --- Media ----------------------------------------------------------------------------------------------------------


def test_png_round_trip():
    for data in (b"", b"x", b"\0" * 64, bytes(range(256)) * 5):
        samples = media_sequences.padded(data)
        assert media_sequences.decode_png(media_sequences.encode_png(samples, len(data))) == (samples, len(data))
    with pytest.raises(ValueError):
        media_sequences.decode_png(media_sequences.encode_png(b"a" * 64, 3)[:-20] + b"0" * 20)


def test_sequences_keep_order_and_captions(spark):
    page = "<h1>T &amp; U</h1><p>one<script>no()</script> two</p><figure><img src='sha256:aa'><figcaption>Cap</figcaption></figure>tail<img src='sha256:bb' alt='A'><img src='http://x/y.png'>"
    want = [("text", "T & U", None), ("text", "one two", None), ("media", "aa", "Cap"), ("text", "tail", None), ("media", "bb", "A")]
    assert [(x["kind"], x["text"] or x["digest"], x["caption"]) for x in media_sequences.sequence_of(page)] == want
    assert media_sequences.sequence_of(None) == media_sequences.sequence_of("") == []
    pages = spark.createDataFrame([(1, page), (2, None), (3, "<p>only")], "id int, html string")
    store = spark.createDataFrame([("aa", 5)], "digest string, n int")
    seqs = media_sequences.parse_sequences(pages)
    assert rows(media_sequences.resolve(seqs, store), "row.id", "position", "caption", "n") == [(1, 2, "Cap", 5), (1, 4, "A", None)]
    whole = {r.row.id: r.resolved for r in media_sequences.with_payloads(seqs, store, "id").collect()}
    assert whole[1][2].n == 5 and whole[2] is None


def test_media_query_on_odd_rows(odd, odd_rows, empty):
    stored = media_sequences.store_texts_as_media(odd)
    found = media_sequences.resolve(media_sequences.parse_sequences(stored.select("doc_id", "html"), keep="doc_id"), media_sequences.media_features(stored))
    assert rows(found, "row", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32") == brute.media(odd_rows)
    assert media_sequences.store_texts_as_media(empty).count() == 0


# --- Language -------------------------------------------------------------------------------------------------------


def test_held_out_accuracy(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    found = language_id.identify(docs, language_id.train(docs)).withColumn("doc_id", F.col("row.doc_id")).where(language_id.held_out())
    counts = found.agg(F.avg((F.col("row.lang") == F.col("lang_pred")).cast("double")).alias("right"), F.avg(F.col("rejected").cast("double")).alias("gone")).first()
    assert counts.right > 0.97 and counts.gone < 0.01


def test_language_of_odd_rows(odd, odd_rows, empty):
    assert language_id.train(empty) is None
    nothing = language_id.identify(odd, None)
    assert nothing.count() == len(odd_rows) and nothing.where("lang_pred <> 'und'").count() == 0
    model = language_id.fit([(b"the cat and the dog", "en"), (b"le chat et le chien", "fr")] * 20)
    got = language_id.identify(odd, model).select("row.text", "lang_pred", "score").collect()
    assert all((r.lang_pred == "und") == (not language_id.has_letter(r.text)) and 0 <= r.score <= 1 for r in got)
    assert language_id.predict(model, "the dog")[0] == "en" and language_id.predict(model, "le chien")[0] == "fr"


def test_letters_of_no_learned_language_are_rejected():
    import zlib

    import pyarrow.parquet as pq

    docs = pq.read_table("/root/testdata/sf0.1/documents.parquet", columns=["doc_id", "text", "lang"]).to_pylist()
    docs = [(zlib.crc32(str(r["doc_id"]).encode()) % 4 == 2, r["text"].encode(), r["lang"]) for r in docs if r["text"] and r["lang"]]
    foreign = ["Привет как дела сегодня хорошая погода", "Καλημέρα σήμερα ο καιρός είναι πολύ καλός", "これは日本語の文章です", "zzqx qqxz wvkk jjqz xkcd vvbb"]
    for languages in (("de", "en", "es", "fr"), ("en", "fr")):
        own = [(t, lang) for out, t, lang in docs if not out and lang in languages]
        model = language_id.fit(own[:6000])
        assert all(language_id.predict(model, t)[2] for t in foreign)
        clean = [t.decode() for out, t, lang in docs if out and lang in languages and language_id.has_letter(t.decode())]
        assert sum(language_id.predict(model, t)[2] for t in clean) < 0.005 * len(clean)


# --- Decontamination ------------------------------------------------------------------------------------------------


@pytest.mark.parametrize("block", [1 << 24, 40])
def test_contamination_of_odd_rows(spark, odd, odd_rows, empty, monkeypatch, block):
    monkeypatch.setattr(decontamination, "BLOCK_BYTES", block)
    bench = spark.createDataFrame(BENCH, "item_id long, text string")
    found = decontamination.find_contamination(odd, bench)
    assert rows(found, "row.doc_id", "n_words", "n_hit", "n_items", "items_sha256", "contaminated") == brute.contamination(odd_rows, BENCH)
    assert decontamination.find_contamination(empty, bench).count() == 0
    assert decontamination.remove_contaminated(odd, bench.limit(0)).count() == len(odd_rows)
    assert decontamination.remove_contaminated(odd, bench).columns == odd.columns


def test_suffix_array_is_sorted_and_complete():
    rng = np.random.default_rng(2)
    words = np.concatenate([rng.integers(0, 4, 3000), np.zeros(80, np.int64)])
    packed = decontamination.pack(words, 3, 21)
    sa = decontamination.suffix_array(packed, np.arange(3000), 21, 42)
    keys = [tuple(words[i : i + 42]) for i in sa]
    assert keys == sorted(keys) and sorted(sa) == list(range(3000))


def test_longest_match_below_a_window(spark):
    rng = random.Random(8)
    bench = [(i, " ".join(rng.choice("abcdefgh") for _ in range(n))) for i, n in enumerate((25, 14, 11, 3))]
    docs = [(i, " ".join(rng.choice("abcdefghxyz") for _ in range(rng.randrange(40)))) for i in range(60)]
    docs += [(100 + o, "x " + " ".join(bench[1][1].split()[o : o + n]) + " y") for o, n in ((0, 9), (0, 9), (5, 9), (9, 5), (12, 2), (13, 1))]
    for items in (bench, bench[:3]):

        def longest(text):
            w, runs = text.split(), [t.split() for _, t in items]
            return max((n for r in runs for o in range(len(r)) for p in range(len(w)) for n in range(1, len(r) - o + 1) if w[p : p + n] == r[o : o + n]), default=0)

        found = decontamination.find_contamination(spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string"))
        assert rows(found, "row.doc_id", "longest_match") == sorted(((d, longest(t)) for d, t in docs), key=str)


# --- URLs -----------------------------------------------------------------------------------------------------------


def test_rules_and_aliases(spark):
    link = '<link rel="canonical" href="{}">'
    pages = spark.createDataFrame(
        [
            (1, "http://WWW.Shop.com/en/x?q#f", link.format("http://mirror.test/a")), (2, "https://mirror.test/a", ""), (3, "http://mirror.test/b", link.format("/a")),
            (4, "http://example.com/en/71", link.format("http://other.test/1")), (5, "http://other.test/1", None), (6, "http://bad.com/en/q", link.format("http://other.test/1")),
            (7, None, "x"), (8, "no scheme", None), (9, "http://a.example.net/de/8", ""), (10, "http://fresh.test/", '<meta http-equiv=refresh content="0; url=http://x.org/es/1">'), (2, "https://mirror.test/a", ""),
            (11, "http://notexample.com/en/7", ""), (12, "http://free.test/", ""),
        ],
        "page_id long, url string, html string",
    )
    got = {r.page_id: (r.host, r.path, r.rule, r.verdict) for r in url_filter.judge(pages).collect()}
    assert got[1] == ("www.shop.com", "/en/x", "com/en/", "block") and got[2] == ("mirror.test", "/a", None, "block") and got[3][3] == "block"
    assert got[4][2:] == ("example.com/en/7", "allow") and got[5][3] == "allow" and got[6][3] == "block"
    assert got[7] == got[8] == ("", "", None, "allow") and got[9][2:] == ("example.net/de/8", "block") and got[10][3] == "block"
    assert got[11][2] == "com/en/" and got[12][3] == "allow" and url_filter.judge(pages).count() == 13
    assert url_filter.judge(pages.limit(0)).count() == 0


# --- Licenses -------------------------------------------------------------------------------------------------------


def test_phrases_of_odd_rows(odd, odd_rows, empty):
    found = license_scan.scan_licenses(odd).select("row.doc_id", "n_words", F.size("exact").alias("n"), F.array_min("exact.word").alias("a"), F.array_max("exact.word").alias("b"), F.array_join(F.array_sort(F.array_distinct("exact.label")), ",").alias("l"))
    assert rows(found, *found.columns) == brute.licenses(odd_rows)
    assert license_scan.scan_licenses(empty).count() == 0


def test_no_notice_within_its_edits_is_missed():
    import regex

    rng = random.Random(4)
    for notice, _ in license_scan.compiled():
        for _ in range(15):
            text = list(notice.text)
            for _ in range(notice.edits):
                at = rng.randrange(len(text))
                rng.choice((lambda: text.__setitem__(at, "q"), lambda: text.insert(at, "q"), lambda: text.pop(at)))()
            plain = b"zz yy " + "".join(text).encode() + b" xx"
            brute_force = regex.search(f"(?b)(?:{regex.escape(notice.text)}){{e<={notice.edits}}}", plain.decode())
            assert brute_force and any(f[0] == notice.label for f in license_scan.fuzzy_notices(plain))


@pytest.mark.parametrize("other", ["\u200b", "\u4e2d", "\U0001f600"])
def test_edits_of_many_bytes(other):
    for notice, _ in license_scan.compiled():
        text, k = notice.text, notice.edits
        middle = len(text) // 2
        for changed in (text[: -k - 1] + other * k + text[-1], text[0] + other * k + text[k + 1 :], text[: k + 1] + other * k + text[k + 1 :], text[: -k - 1] + other * k + text[-k - 1 :], text[:middle] + other * k + text[middle:]):
            plain = f"zz yy {changed} xx".encode()
            assert (notice.label, k) in [(f[0], f[3]) for f in license_scan.fuzzy_notices(plain)]


def test_neighbouring_notices_are_all_found():
    text = "released undr the mit license x released under the mit license y released under the mit licens"
    assert [f[3] for f in license_scan.fuzzy_notices(text.encode())] == [1, 0, 1]
    rng = random.Random(10)
    for notice, _ in license_scan.compiled():
        lines, edits = [], []
        for _ in range(25):
            line, k = list(notice.text), rng.randrange(notice.edits + 1)
            for at in rng.sample(range(len(line) // 2), k):
                line[at] = "q"
            lines.append("".join(line))
            edits.append(k)
        for between in (" ", " zz "):
            got = [f[1:] for f in license_scan.fuzzy_notices(between.join(lines).encode()) if f[0] == notice.label]
            assert len(got) == 25 and all(k <= want for (_, _, k), want in zip(got, edits))
            assert all(abs(a - i * (len(notice.text) + len(between))) <= notice.edits for i, (a, _, _) in enumerate(got))


def test_edit_bound_of_a_stretch():
    def least(text, piece):
        column = list(range(len(text) + 1))
        out = column[-1]
        for c in piece:
            new = [0]
            for i, x in enumerate(text, 1):
                new.append(min(column[i] + 1, new[-1] + 1, column[i - 1] + (x != c)))
            column, out = new, min(out, new[-1])
        return out

    rng = random.Random(9)
    for _ in range(2000):
        text, piece = ("".join(rng.choice("abc ") for _ in range(rng.randrange(a, 14))) for a in (1, 0))
        k = rng.randrange(len(text))
        assert license_scan.within_edits(text, k, piece) == (least(text, piece) <= k)


# --- Secrets --------------------------------------------------------------------------------------------------------


def test_secrets_of_odd_rows(odd, odd_rows, empty):
    count = lambda k: F.expr(f"size(filter(spans, s -> s.kind = '{k}'))").alias(k)
    text = F.expr(secrets._spans_text("spans"))
    found = secrets.find_secrets(odd).select("doc_id", count("assign"), count("access"), count("hex"), F.sha2(text, 256).alias("h"), text.alias("t"))
    assert rows(found, *found.columns) == brute.secrets(odd_rows)
    assert secrets.find_secrets(empty).count() == 0


def test_ledger_scans_only_unseen(spark, odd):
    ledger = secrets.update_ledger(odd.where("doc_id < 12"), secrets.empty_ledger(spark)).cache()
    fresh = secrets.scan_unseen(odd, ledger)
    assert fresh.join(ledger, "blob").count() == 0 and fresh.count() == odd.select(F.coalesce("text", F.lit(""))).distinct().count() - ledger.count()
    assert secrets.scan_unseen(odd, ledger, "base-2").count() == fresh.count() + ledger.count()
    assert sorted(map(str, secrets.find_secrets(odd, ledger).collect())) == sorted(map(str, secrets.find_secrets(odd).collect()))


def test_query_reads_findings_from_the_ledger(spark, odd, monkeypatch):
    seen = []
    update = secrets.update_ledger
    monkeypatch.setattr(secrets, "update_ledger", lambda *a: seen.append(update(*a)) or seen[-1])
    secrets.op8_blob_ledger_secrets(spark, SF)
    secrets.redact_secrets(odd)
    blobs = spark.read.parquet(f"{SF}/documents.parquet").select(F.coalesce("text", F.lit(""))).distinct().count()
    assert len(seen) == 2 and seen[0].columns == ["blob", "rule_version", "spans"] and seen[0].count() == blobs


def test_redaction(odd, odd_rows):
    out = secrets.redact_secrets(odd)
    assert out.columns == odd.columns and out.count() == len(odd_rows)
    text = out.where("doc_id = 12").first()
    assert "hunter22" not in text.text and "04dbebab" not in text.text and text.n_chars == len(text.text)
    assert out.where("doc_id = 13").first().n_chars == 7


# --- Tokens ---------------------------------------------------------------------------------------------------------


def test_tokens_of_odd_rows(odd, odd_rows, empty):
    path, pattern = byte_bpe.public_vocabulary()
    coded = byte_bpe.encode_texts(odd, path, pattern)
    assert rows(coded, "row.doc_id", "n_tokens", "ids_sha256", "decoded_sha256") == brute.tokens(odd_rows)
    back = byte_bpe.decode_ids(coded, path).select("row.text", "decoded").collect()
    assert all(bytes(r.decoded) == (r.text or "").encode() for r in back)
    assert byte_bpe.encode_texts(empty, path, pattern).count() == 0


@pytest.mark.parametrize("most", [0, 2_000, 1 << 20])
def test_tokens_with_few_frequent_words(odd, odd_rows, monkeypatch, most):
    """Frequent words, rare ones folded beside their texts, long ones, and words whose hashes clash."""
    path, pattern = byte_bpe.public_vocabulary()
    monkeypatch.setattr(byte_bpe, "FREQUENT_BYTES", most)
    monkeypatch.setattr(byte_bpe.frequent_words, "__defaults__", (most,))
    coded = byte_bpe.encode_texts(odd, path, pattern)
    assert rows(coded, "row.doc_id", "n_tokens", "ids_sha256", "decoded_sha256") == brute.tokens(odd_rows)
    assert rows(byte_bpe.encode_texts(odd, path, pattern + "|never", keep="doc_id"), "row", "n_tokens", "ids_sha256", "decoded_sha256") == brute.tokens(odd_rows)


def test_words_of_equal_hashes_are_told_apart():
    import pyarrow as pa

    words = [b"ab", b" cd"]
    table = byte_bpe._table(pa.array(words), pa.array([[1], [2, 3]], pa.list_(pa.int32())), pa.array(words))
    opened = table.opened()
    order = [opened.pieces[a:b].tobytes() for a, b in zip(opened.piece_edges, opened.piece_edges[1:])]
    wrong = {b"ab": b"xy", b" cd": b" zz"}
    path, pattern = byte_bpe.public_vocabulary()

    class Shared:
        value = table

    batch = pa.RecordBatch.from_arrays([pa.array([1, 2, 3]), pa.array(["ab cd", None, "ab ef cd"])], names=["row", "_text"])
    (out,) = byte_bpe._looked_up(Shared, path, pattern, True)(iter([batch]))
    assert out.column("rare").to_pylist() == [[], [], [b" ef"]] and out.column("texts").to_pylist() == [["1 2 3 "], [""], ["1 ", "2 3 "]]
    assert out.column("known_ids").to_pylist() == [[[1, 2, 3]], [[]], [[1], [2, 3]]] and out.column("n_known").to_pylist() == [3, 0, 3]
    Shared.value = byte_bpe.Frequent(table.keys, table.ids, table.counts, np.frombuffer(b"".join(wrong.get(x, x) for x in order), np.uint8), table.sizes)
    (out,) = byte_bpe._looked_up(Shared, path, pattern, False)(iter([batch]))
    assert out.column("rare").to_pylist() == [[b"ab", b" cd"], [], [b"ab", b" ef", b" cd"]] and out.column("pieces").to_pylist() == [[b""] * 3, [b""], [b""] * 4]


_SIGNS = ["'s", "'", "ll", "re", "t", "d", "m", " ", "  ", "\n", "\t", "a", "Z", "é", "ß", "中", "7", "²", "!", "’", "\u200b", "\xa0", "\x1c", "\x85", "\U0001f642"]


@settings(max_examples=300, deadline=None)
@given(st.lists(st.lists(st.sampled_from(_SIGNS), max_size=9).map("".join), min_size=1, max_size=4))
def test_words_are_those_of_the_pattern(texts):
    import regex

    from cubegauge.llm import word_split

    data = b"".join(t.encode() for t in texts)
    at = np.cumsum([0] + [len(t.encode()) for t in texts])
    for pattern in (word_split.PATTERN, word_split.PATTERN + "|never"):
        edges = word_split.words_of(data, at[:-1], pattern)
        assert [data[a:b].decode() for a, b in zip(edges, edges[1:])] == [w for t in texts for w in regex.findall(pattern, t)]


def test_long_words_merge_alike():
    path, _ = byte_bpe.public_vocabulary()
    ranks, rng = byte_bpe.load_ranks(path), random.Random(6)
    for _ in range(40):
        word = "".join(rng.choice("theringaeo ñ") for _ in range(rng.randrange(2, 120))).encode()
        if word not in ranks:
            assert byte_bpe._merge_long(word, ranks) == byte_bpe.merge_word(word, ranks)


def test_higher_order_functions_merge_alike(spark):
    path, _ = byte_bpe.public_vocabulary()
    words = spark.createDataFrame([("",), (" the",), ("anonon",), ("réaution",), ("🙂",), ("zzqx",)], "word string")
    got = {r.word: r.ids for r in byte_bpe.encode_words(words, path).collect()}
    ranks = byte_bpe.load_ranks(path)
    assert got == {w: byte_bpe.merge_word(w.encode(), ranks) if w else [] for w in got}


# --- WARC -----------------------------------------------------------------------------------------------------------


def test_archives_round_trip(spark):
    html = [(1, "u", "<p>a"), (2, "u", "<p>a"), (3, None, None), (4, "u", ""), (5, "v\r\nX: y", "é" * 9), (9, "u", "<p>a"), (9, "u", "<p>a"), (None, "u", "<p>a")]
    pages = spark.createDataFrame(html, "page_id long, url string, html string")
    for compress in (True, False):
        read = warc.read_archives(warc.write_archives(pages, compress=compress))
        got = sorted(((r.record_id, r.record_type, r.refers_to, r.payload_bytes, r.payload_digest, r.problem) for r in read.collect()), key=str)
        digest = lambda t: base64.b32encode(hashlib.sha1((t or "").encode()).digest()).decode()
        kind = {"1": ("revisit", "9"), "2": ("revisit", "9"), "3": ("revisit", "4"), "": ("revisit", "9")}
        want = [(str(i or ""), *kind.get(str(i or ""), ("response", None)), len((t or "").encode()), digest(t), None) for i, _, t in html]
        assert got == sorted(want, key=str)
    assert warc.read_archives(warc.write_archives(pages.limit(0))).count() == 0


@pytest.mark.parametrize("compress", [True, False])
def test_salvage_recovers_all_sound_records(compress):
    rng = random.Random(7)
    records = [warc.record_bytes("response", f"urn:page:{i}", "u", body := rng.randbytes(200 * i), len(body), warc.payload_digest(body), None) for i in range(1, 9)]
    parts = [warc.member(r) if compress else r for r in records]
    damaged = parts[:]
    damaged[2] = damaged[2][: len(damaged[2]) // 2]
    damaged[5] = damaged[5][:40] + bytes([damaged[5][40] ^ 255]) + damaged[5][41:]
    blob = b"junk" + b"".join(damaged) + b"\x1f\x8b\x08tail"
    found = list(warc.salvage(blob))
    kept = [f[2]["WARC-Record-ID"] for f in found if f[2]]
    assert kept == [f"<urn:page:{i}>" for i in (1, 2, 4, 5, 7, 8)]
    assert sum(f[1] for f in found) == len(blob) and all(f[4] for f in found if not f[2]) and list(warc.salvage(b"")) == []


def test_salvage_inside_a_member():
    rng = random.Random(11)
    bodies = [rng.randbytes(30_000) for _ in range(6)]
    records = [warc.record_bytes("response", f"urn:page:{i}", "u", b, len(b), warc.payload_digest(b), None) for i, b in enumerate(bodies)]
    numbers = lambda found: [int(f[2]["WARC-Record-ID"][10:-1]) for f in found if f[2]]
    broken = records[:]
    broken[2] = broken[2][:20_000] + b"?" + broken[2][20_001:]
    whole = warc.member(b"".join(records))
    found = list(warc.salvage(warc.member(b"".join(broken)) + warc.member(records[0])))
    assert numbers(found) == [0, 1, 3, 4, 5, 0] and [f[4] for f in found if not f[2]] == [f"block digest differs: bytes {2 * len(records[0])} to {3 * len(records[0])} inside the member"]
    cut = list(warc.salvage(whole[: len(whole) * 4 // 6 + 2000]))
    assert numbers(cut) == [0, 1, 2, 3] and cut[-1][:2] == (0, len(whole) * 4 // 6 + 2000) and all(f[4] for f in cut)
    at = len(whole) * 4 // 6 + 2000
    damaged = whole[:at] + bytes(b ^ 255 for b in whole[at : at + 300]) + whole[at + 300 :]
    kept = list(warc.salvage(damaged + warc.member(records[5])))
    assert numbers(kept)[:4] == [0, 1, 2, 3] and numbers(kept)[-1] == 5 and not kept[-1][4]
    trailer = whole[:-8] + b"12345678"
    assert numbers(warc.salvage(trailer)) == [0, 1, 2, 3, 4, 5]
    assert sum(f[1] for f in kept) == len(damaged) + kept[-1][1]


@pytest.mark.parametrize("digest", ["sha256:{}", "SHA-256:{}", "xxh3:0000"])
def test_block_digests_of_other_algorithms(digest):
    sound = warc.record_bytes("response", "urn:page:1", "u", b"abc", 3, warc.payload_digest(b"abc"), None)
    old = b"WARC-Block-Digest: sha1:" + warc.payload_digest(b"abc").encode()
    labelled = sound.replace(old, b"WARC-Block-Digest: " + digest.format(hashlib.sha256(b"abc").hexdigest()).encode())
    assert labelled != sound and [f[3] for f in warc.salvage(warc.member(labelled) + labelled)] == [b"abc", b"abc"]
    if "256" in digest:
        assert [f[3] for f in warc.salvage(warc.member(labelled.replace(b"abc", b"abd")))] == [None]


# --- Queries and pipeline -------------------------------------------------------------------------------------------


def test_queries_against_brute_force(spark, small_rows):
    q = queries()
    bench = [(r.item_id, r.text) for r in spark.read.parquet(f"{SF}/benchmark.parquet").collect()]
    want = {
        "op2_parity_sketch_join": brute.near_duplicates(small_rows), "op5_suffix_array_decontamination": [r for r in brute.contamination(small_rows, bench)],
        "op8_blob_ledger_secrets": brute.secrets(small_rows), "op9_ranked_merge_bpe": brute.tokens(small_rows), "op3_interleaved_media": brute.media(small_rows), "op7_fuzzy_license_notices": brute.licenses(small_rows),
    }
    for name, rows_ in want.items():
        df = q[name](spark, SF)
        assert rows(df, *df.columns[: len(rows_[0])]) == rows_, name


def test_pipeline_against_its_parts(spark, small_rows):
    import corpus_pipeline

    out = corpus_pipeline.run(spark, SF).select("doc_id", "n_tokens", "ids_sha256").collect()
    bench = [(r.item_id, r.text) for r in spark.read.parquet(f"{SF}/benchmark.parquet").collect()]
    docs = [(d, t) for d, t in small_rows if language_id.has_letter(t)]
    docs = [x for x, (d, _, c) in zip(sorted(docs, key=lambda x: x[0]), sorted(brute.near_duplicates(docs), key=lambda x: x[0])) if d == c]
    dirty = {r[0] for r in brute.contamination(docs, bench) if r[5]}
    docs = [(d, t) for d, t in docs if d not in dirty]
    found = {r[0]: r[5] for r in brute.secrets(docs)}

    def masked(text, spans):
        at, parts = 0, []
        for s, e in sorted((int(a), int(b)) for _, a, b in (x.split(":") for x in spans.split(",") if x)):
            if s >= at:
                parts += [text[at:s], "[secret]"]
                at = e
            at = max(at, e)
        return "".join(parts) + text[at:]

    want = [r[:3] for r in brute.tokens([(d, masked(t, found[d])) for d, t in docs])]
    assert sorted(map(tuple, out), key=str) == want
