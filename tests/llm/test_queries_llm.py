"""Corpus queries as registered, and operators on the cases that their tables lack, against plain Python."""

import hashlib
import random
import sys
import zlib
from pathlib import Path
from urllib.parse import urljoin

import numpy as np
import pytest
from pyspark.sql import functions as F

sys.path.insert(0, str(Path(__file__).parent))
import brute  # noqa: E402
from brute import rows  # noqa: E402

from cubegauge.llm import byte_bpe, decontamination, language_id, license_scan, media_sequences, near_duplicates, secrets, sharding, url_filter, warc  # noqa: E402
from cubegauge.llm.queries import queries  # noqa: E402

SF = "/root/testdata/sf0.001"


# --- op1 ------------------------------------------------------------------------------------------------------------


def test_shards_of_the_query(spark, small_rows):
    got = queries()["op1_hypergeometric_shards"](spark, SF).collect()
    want = sorted((d, len((t or "").encode()) + 8, zlib.crc32((t or "").encode())) for d, t in small_rows)
    assert sorted((r.doc_id, r.size, r.text_crc32) for r in got) == want
    assert {(r.law, r.grown_shard) for r in got} == {("rows", None)}
    by = {s: sorted(r.slot for r in got if r.shard == s) for s in range(24)}
    assert all(slots == list(range(len(slots))) for slots in by.values())
    assert max(map(len, by.values())) - min(map(len, by.values())) <= 1
    again = queries()["op1_hypergeometric_shards"](spark, SF).collect()
    assert sorted(map(tuple, again), key=str) == sorted(map(tuple, got), key=str)


def test_draws_from_large_urns(spark):
    for n, k, d in ((10**6, 40_000, 500_000), (10**11, 4 * 10**9, 5 * 10**10), (64, 63, 32)):
        draw = sharding.hypergeometric_sql(f"{n}L", f"{k}L", f"{d}L", sharding._uniform("5L", "id"))
        r = spark.range(0, 2000, 1, 4).select(F.expr(draw).cast("double").alias("k")).agg(F.avg("k").alias("m"), F.stddev("k").alias("s")).first()
        var = d * (k / n) * (1 - k / n) * (n - d) / (n - 1)
        assert abs(r.m - d * k / n) < 4 * (var / 2000) ** 0.5 and 0.9 < r.s / var**0.5 < 1.1


def test_matrix_over_several_levels(spark, monkeypatch):
    monkeypatch.setattr(sharding, "FAN", 3)
    counts = spark.range(40).select((F.col("id") * 7).alias("part"), (F.col("id") * 13 % 29).alias("n"))
    found = sharding.communication_matrix(counts, 4, 1).collect()
    m, total = np.array([r.counts for r in found]), sum(i * 13 % 29 for i in range(40))
    assert list(m.sum(axis=0)) == [total // 4 + (s < total % 4) for s in range(4)] and (m >= 0).all()
    assert {r.part: sum(r.counts) for r in found} == {i * 7: i * 13 % 29 for i in range(40)}


# --- op2 ------------------------------------------------------------------------------------------------------------


def test_sets_of_equal_first_identity_stay_apart(spark, monkeypatch):
    """Eight sets share a first identity; the second one keeps them apart. Each task sees the same identities."""
    docs = [(i, " ".join(f"t{i % 8}_{j}" for j in range(20))) for i in range(16)] + [(99, None)]
    want = brute.near_duplicates(docs)
    true = near_duplicates.set_identities
    one = spark.createDataFrame(docs, "doc_id long, text string")
    known = [(d, 7 if len(s) else 0, true(s)[1], len(s)) for d, s in ((d, near_duplicates.shingle_set((t or "").encode())) for d, t in docs)]
    told, clashing = near_duplicates._told_apart(spark.createDataFrame([(d, x, y, n) for d, x, y, n in known], "doc_id long, set_id long, second_id long, n_shingles long"))
    assert clashing == {7} and {r.doc_id: r.set_id for r in told.collect()} == {d: (y if n else 0) for d, _, y, n in known}
    with pytest.raises(RuntimeError):
        near_duplicates._told_apart(spark.createDataFrame([(1, 7, 8, 3), (2, 7, 9, 3), (3, 8, 1, 3), (4, 8, 8, 3), (5, 9, 4, 3)], "doc_id long, set_id long, second_id long, n_shingles long"))
    s = near_duplicates.shingle_set(b"a b c d e f")
    assert near_duplicates.set_identity(s, frozenset({true(s)[0]})) == true(s)[1]
    assert rows(near_duplicates.near_duplicates(one), "doc_id", "n_shingles", "component_id") == want


def test_blocks_find_every_near_pair():
    import pandas as pd

    rng = np.random.default_rng(3)
    base = [rng.integers(0, 1 << 63, int(n), dtype=np.uint64) for n in rng.integers(20, 90, 12)]
    sets = [np.unique(np.concatenate([b[: len(b) - k], rng.integers(0, 1 << 63, k, dtype=np.uint64)])) for b in base for k in (0, 2, 5, 9)]
    for sides in (np.zeros(len(sets), int), np.arange(len(sets)) % 2):
        pdf = pd.DataFrame({
            "set_id": range(len(sets)), "component": np.arange(len(sets)) // 2, "size": [len(s) for s in sets], "side": sides,
            "sketch": [near_duplicates.parity_bits(s, near_duplicates.sketch_bits(len(s))).tobytes() for s in sets], "hashes": [s.tobytes() for s in sets],
            "join_key": 1, "p": 0, "q": int(sides.any()),
        })
        found = {frozenset((int(i), int(j))) for x, y in near_duplicates._near_pairs(pdf) for i, j in zip(x, y)}
        whole = len(set(sides)) == 1
        want = {frozenset((i, j)) for i in range(len(sets)) for j in range(i) if i // 2 != j // 2 and (whole or sides[i] != sides[j]) and near_duplicates.similar(sets[i], sets[j])}
        assert want and want <= found
        links = near_duplicates._links_of_block(pdf)
        assert {frozenset(x) for x in zip(links["a"], links["b"])} <= want and len(near_duplicates._open_members(pdf)) >= len({i for w in want for i in w})


def test_long_runs_of_several_blocks(spark, monkeypatch):
    """A passage that most texts share, near copies that only each other's neighbours link, blocks cut by size and bytes."""
    monkeypatch.setattr(near_duplicates, "SHORT_RUN", 3)
    monkeypatch.setattr(near_duplicates, "BLOCK", 6)
    monkeypatch.setattr(near_duplicates, "BLOCK_BYTES", 1200)
    rng = random.Random(11)
    common = [f"c{i}" for i in range(40)]
    chain = [f"k{i}" for i in range(60)]
    docs = [(i, " ".join(common[: rng.choice((20, 40))] + [f"u{i}_{j}" for j in range(rng.choice((1, 3, 8, 30)))])) for i in range(50)]
    docs += [(100 + i, " ".join(common + chain[i : i + 30])) for i in range(30)]
    got = rows(near_duplicates.near_duplicates(spark.createDataFrame(docs, "doc_id long, text string")), "doc_id", "n_shingles", "component_id")
    assert got == brute.near_duplicates(docs)


# --- op3 ------------------------------------------------------------------------------------------------------------


def plain_sequence(page):
    return [(x["kind"], x["text"] or x["digest"], x["caption"]) for x in media_sequences.sequence_of(page)]


def test_captions_before_and_after_their_media():
    img = "<img src='sha256:{}'>".format
    assert plain_sequence(f"<figure><figcaption>First</figcaption>{img('a')}</figure>") == [("media", "a", "First")]
    assert plain_sequence(f"<figure>{img('a')}{img('b')}<figcaption>Both</figcaption></figure>x") == [("media", "a", "Both"), ("media", "b", "Both"), ("text", "x", None)]
    assert plain_sequence("<figure>t<figcaption>Alone</figcaption>u</figure>") == [("text", "t", None), ("text", "Alone", None), ("text", "u", None)]
    assert plain_sequence(f"<figure>{img('a')}<figure><figcaption>In</figcaption>{img('b')}</figure><figcaption>Out</figcaption></figure>") == [("media", "a", "Out"), ("media", "b", "Out")]
    assert plain_sequence(f"<noscript>no{img('n')}</noscript><template>{img('t')}</template>{img('a')}") == [("media", "a", None)]
    assert plain_sequence(f"p<figure>{img('a')}<figcaption>open") == [("text", "p", None), ("media", "a", "open")]
    assert plain_sequence("<figcaption>loose</figcaption>") == [("text", "loose", None)]


def test_media_columns_of_the_query(spark, small_rows):
    texts = dict(small_rows)
    for r in queries()["op3_interleaved_media"](spark, SF).collect():
        data = (texts[r.doc_id] or "").encode()
        samples = media_sequences.padded(data)
        png = media_sequences.encode_png(samples, len(data))
        assert (r.media_bytes, r.media_sha256) == (len(png), hashlib.sha256(png).hexdigest())
        assert r.feature == f"position={1 + len(data) % 4};caption={len(data)} bytes;" + media_sequences.feature_of(samples)


def test_payloads_of_shared_media_and_repeated_pages(spark):
    page = "".join(f"<p>{i}</p><img src='sha256:{d}' alt='{i}'>" for i, d in enumerate("aabca"))
    pages = spark.createDataFrame([(1, page, "own"), (2, None, "own"), (3, page, None)], "id int, html string, digest string")
    store = spark.createDataFrame([("a", bytearray(b"A")), ("b", bytearray(b"B"))], "digest string, media binary")
    seqs = media_sequences.parse_sequences(pages)
    whole = {r.row.id: r.resolved for r in media_sequences.with_payloads(seqs, store, "id").collect()}
    for i in (1, 3):
        assert {p: bytes(x.media) if x.media else None for p, x in whole[i].items()} == {1: b"A", 3: b"A", 5: b"B", 7: None, 9: b"A"}
    assert whole[2] is None


# --- op4 ------------------------------------------------------------------------------------------------------------


def test_predictions_of_the_query(spark, small_rows):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    model, texts = language_id.train(docs), dict(small_rows)
    got = queries()["op4_subword_language_id"](spark, SF).collect()
    assert len(got) == len(small_rows)
    for r in got:
        lang, score, rejected = language_id.predict(model, texts[r.doc_id])
        assert (r.held_out, r.lang_pred, r.rejected) == (zlib.crc32(str(r.doc_id).encode()) % 4 == 2, lang, rejected) and abs(r.score - score) < 1e-9
        assert (r.lang_pred == "und") == (not language_id.has_letter(texts[r.doc_id])) and 0 <= r.score <= 1


def test_training_keeps_out_held_rows_and_bounds_bytes(spark, monkeypatch):
    rows_ = [(i, f"the cat number {i} and the dog " * 50, "en" if i % 2 else "fr", "s") for i in range(400)] + [(5, "again the same id", "en", "s")] * 3 + [(None, "no id", "en", "s")]
    docs = spark.createDataFrame(rows_, "doc_id long, text string, lang string, source string")
    seen = []
    monkeypatch.setattr(language_id, "fit", lambda sample, settings: seen.append(sample))
    language_id.train(docs)
    held = {t for d, t, _, _ in rows_ if d is None or zlib.crc32(str(d).encode()) % 4 == 2}
    assert seen[0] and not {t.decode() for t, _ in seen[0]} & held
    language_id.train(docs, language_id.Settings(sample_bytes=20_000))
    assert 0 < sum(len(t) for t, _ in seen[1]) <= 20_000
    language_id.train(docs, language_id.Settings(sample_rows=5, calibration_rows=2))
    assert len(seen[2]) == 7


def test_calibration_reports_both_rates(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    model = language_id.train(docs)
    assert model.lost <= 0.01 and 0 <= model.passed <= 1
    text = "the quick brown fox jumps over the lazy dog and runs away".encode()
    junk = language_id.enciphered(text, np.random.default_rng(1))
    assert junk != text and [len(w) for w in junk.split()] == [len(w) for w in text.split()]
    large = language_id.train(spark.read.parquet("/root/testdata/sf0.1/documents.parquet"))
    assert large.lost <= 0.001 and large.passed < 0.5


# --- op5 ------------------------------------------------------------------------------------------------------------


def test_equal_windows_are_searched_once(spark):
    shared = " ".join(f"s{i}" for i in range(14))
    bench = [(i, f"own{i} {shared} end{i}") for i in range(60)] + [(100, shared), (101, "s1 s2 s3")]
    test = decontamination.TestSet([(str(i), t.encode()) for i, t in bench])
    assert len(test.starts) == 60 * 2 + 5 + 1 and len(test.owners) == 60 * 7 + 5 + 1
    docs = [(i, f"x {shared} y " * (i % 3)) for i in range(9)] + [(50, "s1 s2 s3 s4"), (51, None)]
    found = decontamination.find_contamination(spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(bench, "item_id long, text string"))
    assert rows(found, "row.doc_id", "n_words", "n_hit", "n_items", "items_sha256", "contaminated") == brute.contamination(docs, bench)


# --- op6 ------------------------------------------------------------------------------------------------------------


def plain_judge(pages):
    """Verdicts by rules, else by the class of addresses that links join."""

    def parts(url):
        if url is None or "://" not in url:
            return "", ""
        rest = url.split("://", 1)[1]
        cut = min([len(rest)] + [rest.index(c) for c in "/?#" if c in rest])
        path = rest[cut:]
        end = min([len(path)] + [path.index(c) for c in "?#" if c in path])
        return rest[:cut].translate(brute.LOWER), path[:end]

    def rule(url):
        host, path = parts(url)
        fits = [(len(h + p), h + p, v) for v, h, p in url_filter.RULES if (host == h or host.endswith("." + h)) and path.startswith(p)]
        return max(fits)[1:] if fits else (None, None)

    node = lambda url: None if url is None or "://" not in url else "".join(parts(url)) + (("?" + url.split("#")[0].split("?", 1)[1]) if "?" in url.split("#")[0] else "")
    parent, verdicts = {}, {}

    def root(x):
        parent.setdefault(x, x)
        while parent[x] != x:
            x = parent[x]
        return x

    for _, url, target in pages:
        if node(url) and target:
            goal = urljoin(url, target)
            parent[root(node(url))] = root(node(goal))
            for u in (url, goal):
                verdicts.setdefault(node(u), set()).add(rule(u)[1])
    by_class = {}
    for n in parent:
        by_class.setdefault(root(n), set()).update(verdicts.get(n, set()))
    out = []
    for page_id, url, _ in pages:
        name, own = rule(url)
        found = by_class.get(root(node(url)), set()) if node(url) in parent else set()
        out.append((page_id, *parts(url), name, own or ("allow" if "allow" in found else "block" if "block" in found else "allow")))
    return sorted(out, key=str)


def test_generated_chains_of_aliases(spark):
    rng = random.Random(4)
    hosts = ["a.com", "www.example.com", "b.net", "example.net", "c.org", "d.test", "E.test", "f.test:80", "com"]
    paths = ["/", "/en/1", "/en/7x", "/de/8", "/de/1?x=1", "/es/2#f", "/x/y", "", "/" + "long" * 400]
    pages = []
    for i in range(400):
        url = rng.choice([None, "", "no scheme", "mailto:x"]) if rng.random() < 0.05 else f"http://{rng.choice(hosts)}{rng.choice(paths)}"
        target = None
        if rng.random() < 0.4:
            target = rng.choice([f"https://{rng.choice(hosts)}{rng.choice(paths)}", rng.choice(["/x/y", "/en/1", "other"])])
        pages.append((i, url, target))
    # A chain of addresses of which the last one is blocked, and a class with both decisions.
    pages += [(1000 + i, f"http://chain{i}.test/", f"http://chain{i + 1}.test/" if i < 9 else "http://z.org/es/1") for i in range(10)]
    pages += [(2000, "http://both.test/", "http://example.com/en/7"), (2001, "http://both.test/?q", "http://both.test/"), (2002, "http://both.test/?q", "http://x.com/en/0")]
    html = [(i, u, None if t is None else f'<html><LINK href="{t}" rel="Canonical"></html>', "own") for i, u, t in pages]
    table = spark.createDataFrame(html, "page_id long, url string, html string, node string")
    assert rows(url_filter.judge(table), "page_id", "host", "path", "rule", "verdict") == plain_judge(pages)


def test_links_from_elsewhere_and_ties(spark):
    pages = spark.createDataFrame([(1, "http://q.test/1", None), (2, "http://q.test/2", ""), (None, "http://q.test/1", None)], "page_id long, url string, html string")
    known = spark.createDataFrame([("http://q.test/1", "http://z.org/es/4"), (None, "http://q.test/2"), ("x", "y")], "source string, target string")
    got = rows(url_filter.judge(pages, known), "page_id", "verdict")
    assert got == sorted([(1, "block"), (2, "allow"), (None, "block")], key=str)
    twice = (("block", "q.test", "/"), ("allow", "q.test", "/"))
    assert {r.verdict for r in url_filter.judge(pages, rules=twice).collect()} == {"allow"}
    assert {r.verdict for r in url_filter.judge(pages, rules=()).collect()} == {"allow"}


def test_verdicts_of_the_query(spark):
    pages = [(r.page_id, r.url, None) for r in spark.read.parquet(f"{SF}/pages.parquet").collect()]
    assert rows(queries()["op6_redirect_equivalence"](spark, SF), "page_id", "host", "path", "rule", "verdict") == plain_judge(pages)


# --- op7 ------------------------------------------------------------------------------------------------------------


def test_labels_and_scores_of_the_query(spark, small_rows):
    texts = dict(small_rows)
    for r in queries()["op7_fuzzy_license_notices"](spark, SF).collect():
        _, exact, fuzzy = license_scan.scan_text((texts[r.doc_id] or "").encode())
        assert r.labels == ",".join(sorted({x for x, _ in exact} | {f[0] for f in fuzzy})) and set(r.base_labels.split(",")) - {""} <= set(r.labels.split(","))
        assert r.score == (1.0 if exact else max((1 - f[3] / 64 for f in fuzzy), default=0.0))


# --- op8 ------------------------------------------------------------------------------------------------------------


def test_ledger_of_a_grown_table(spark, odd, odd_rows):
    from cubegauge.llm.common import staged

    first = staged(secrets.update_ledger(odd.where("doc_id < 12"), secrets.empty_ledger(spark)), "ledger-1")
    second = staged(secrets.update_ledger(odd, first), "ledger-2")
    assert second.count() == second.select("blob", "rule_version").distinct().count() > first.count()
    assert second.exceptAll(staged(secrets.update_ledger(odd, second), "ledger-3")).isEmpty()
    text = F.expr(secrets._spans_text("spans")).alias("t")
    assert rows(secrets.find_secrets(odd, second).select("doc_id", text), "doc_id", "t") == sorted(((r[0], r[5]) for r in brute.secrets(odd_rows)), key=str)


def test_redaction_leaves_columns_of_any_name(spark):
    docs = spark.createDataFrame([(1, "token=abcdefgh x", 16, "a", "b", "c"), (2, None, None, None, None, None)], "doc_id long, text string, n_chars long, _spans string, _blob string, blob string")
    out = {r.doc_id: tuple(r) for r in secrets.redact_secrets(docs).collect()}
    assert out[1] == (1, "[secret] x", 10, "a", "b", "c") and out[2] == (2, None, None, None, None, None)


# --- op10 -----------------------------------------------------------------------------------------------------------


def test_foreign_headers():
    body = b"HTTP/1.1 200 OK\r\nX: y\r\n\r\n<p>payload"
    digest = warc.payload_digest(b"<p>payload")

    def record(*head):
        return b"WARC/1.0\r\n" + b"".join(h + b"\r\n" for h in head) + b"\r\n" + body + b"\r\n\r\n"

    size = b"Content-Length:%d" % len(body)
    lower = record(b"warc-type: response", b"CONTENT-TYPE: application/http; msgtype=response", size, b"X-Payload-Length: zz", b"x-folded: one", b"\ttwo", b"WARC-Payload-Digest: sha1:" + digest.encode())
    (found,) = warc.salvage(warc.member(lower))
    assert found[4] is None and found[2]["x-folded"] == "one two" and warc.payload_of(found[2], found[3]) == b"<p>payload"
    wrong = lower.replace(digest.encode(), warc.payload_digest(b"other").encode())
    assert [f[4] is not None and f[2] is None for f in warc.salvage(warc.member(wrong))] == [True]
    assert [f[2] is None for f in warc.salvage(record(b"no colon here", size))] == [True]
    assert warc._number("zz") == warc._number(None) == 0


def test_reader_on_any_table(spark):
    page = warc.record_bytes("revisit", "urn:page:7", None, b"", 3, "X", "urn:page:8").replace(b"X-Payload-Length: 3", b"X-Payload-Length: zz")
    table = spark.createDataFrame([("a", bytearray(page), "own"), ("b", None, "own"), ("a", bytearray(b""), None)], "archive string, content binary, problem string")
    (r,) = warc.read_archives(table).collect()
    assert (r.record_type, r.refers_to, r.payload_bytes, r.problem) == ("revisit", "8", 0, None)
    assert warc.read_archives(table.limit(0)).count() == 0


def test_query_fails_where_its_archives_have_gaps(spark, monkeypatch):
    write = warc.write_archives
    damaged = lambda pages: write(pages).withColumn("content", F.expr("concat(substring(content, 1, 40), binary('zz'), substring(content, 43))"))
    monkeypatch.setattr(warc, "write_archives", damaged)
    with pytest.raises(Exception, match="gap in|USER_RAISED"):
        warc.op10_warc_salvage(spark, SF).collect()


# --- Pipeline -------------------------------------------------------------------------------------------------------


def test_stages_on_odd_and_empty_tables(spark, odd, empty):
    """Null ids, clashing columns and tables without rows pass every stage; all but the last keep their columns."""
    import corpus_pipeline

    for docs in (empty, odd.select("doc_id", "text", "lang", "source", "n_chars", "row", "spans", "blob")):
        columns = docs.columns
        for name, stage in corpus_pipeline.STAGES[:-1]:
            docs = stage(spark, docs, SF)
            assert docs.columns == columns, name
            from cubegauge.llm.common import staged

            docs = staged(docs, "stage")
        last = corpus_pipeline.STAGES[-1][1](spark, docs, SF)
        assert last.count() == docs.count()


# --- SQL ------------------------------------------------------------------------------------------------------------


@pytest.mark.parametrize("name", ["op2_parity_sketch_join", "op5_suffix_array_decontamination", "op6_redirect_equivalence", "op8_blob_ledger_secrets", "op10_warc_salvage"])
def test_query_equals_its_sql(spark, name):
    import duckdb

    from cubegauge.llm.queries import oracle_sql

    con = duckdb.connect()
    for t in ("documents", "pages", "benchmark"):
        con.sql(f"CREATE VIEW {t} AS FROM '{SF}/{t}.parquet'")
    want = con.sql(oracle_sql()[name])
    df = queries()[name](spark, SF)
    assert sorted(df.columns) == sorted(want.columns)
    place = [want.columns.index(c) for c in df.columns]
    assert sorted(map(str, map(tuple, df.collect()))) == sorted(str(tuple(r[i] for i in place)) for r in want.fetchall())


def test_sql_of_verdicts_fails_where_pages_hold_links():
    import duckdb

    con = duckdb.connect()
    con.sql("CREATE TABLE pages AS SELECT 1 AS page_id, 'http://a.com/x' AS url, '<link rel=canonical href=/y>' AS html")
    with pytest.raises(duckdb.Error, match="holds links"):
        con.sql(url_filter.OP6_SQL).fetchall()
