"""Large cubes by numbered members: the same bitmaps and sizes as row by row, and no row for each group-by."""

import hashlib

import numpy as np
import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from cubegauge.operators import columnar, exact, sketch
from cubegauge.plans.model import CubeSpec, Dimension
from cubegauge.plans.workloads import W2, flatten

MIXED = CubeSpec((Dimension("a", ("a", "a1")), Dimension("b", ("b",)), Dimension("c", ("c", "c1"))))


@pytest.fixture(scope="module")
def mixed(spark):
    """Nulls, empty and long texts, both zeros, NaN, dates, and one member of ``a`` in half of the rows."""
    rows = spark.range(3000).selectExpr(
        "if(id % 2 = 0, 7, id % 90) a", "if(id % 2 = 0, 0, id % 90 % 4) a1",
        "CASE id % 6 WHEN 0 THEN 0.0D WHEN 1 THEN -0.0D WHEN 2 THEN double('NaN') WHEN 3 THEN NULL ELSE double(id % 40) END b",
        "CASE WHEN id % 11 = 0 THEN NULL WHEN id % 11 = 1 THEN '' ELSE repeat('é|', cast(id % 37 as int)) END c", "date_add(DATE'2020-01-01', cast(id % 9 as int)) c1")
    return rows.cache()


def rowwise(monkeypatch, f):
    with monkeypatch.context() as m:
        m.setattr(columnar, "LARGE", 1 << 30)
        return {tuple(r) for r in f().collect()}


@pytest.mark.parametrize("family, m", [("md5", 64), ("md5", 61), ("xxhash64", 64), ("xxhash64", 61)])
def test_bitmaps_are_those_of_the_rows(spark, mixed, monkeypatch, family, m):
    build = lambda: sketch.build(mixed, MIXED, m, family=family)
    assert {tuple(r) for r in build().collect()} == rowwise(monkeypatch, build)


@pytest.mark.parametrize("run, packed, few", [(1 << 18, 63, 1 << 20), (64, 63, 1), (1 << 18, 12, 1), (64, 12, 1 << 20)])
def test_sizes_are_those_of_the_rows(spark, mixed, monkeypatch, run, packed, few):
    """Also with runs shorter than the rows of one member, and with keys wider than a packed key may be."""
    want = {(r.gid, r["size"]) for r in exact.by_groupby(mixed, MIXED).collect()}
    for name, value in (("COUNTED_RUN", run), ("PACKED", packed), ("FEW_CELLS", few)):
        monkeypatch.setattr(columnar, name, value)
    assert {(r.gid, r["size"]) for r in exact.by_expansion(mixed, MIXED, wide=True).collect()} == want
    numbered, groups = columnar._counter(MIXED, [g for g in MIXED.groupbys() if g.columns], None), dict(want)
    table = mixed.withColumn("b", F.when(F.col("b") == 0, 0.0).otherwise(F.col("b"))).toArrow()
    (sized,) = numbered(table.combine_chunks().to_batches())
    assert dict(zip(*(c.to_pylist() for c in sized.columns))) == {k: v for k, v in groups.items() if k}


def test_runs_end_between_members():
    import pyarrow as pa

    keys = [1] * 10 + [2] * 3 + [3] * 40 + [4]
    batches = [pa.RecordBatch.from_arrays([pa.array(keys[i : i + 4])], ["k"]) for i in range(0, len(keys), 4)]
    runs = [t.column("k").to_pylist() for t in columnar._runs(iter(batches), 8, "k")]
    assert sum(runs, []) == keys and len(runs) > 1
    assert sum(len(set(r)) for r in runs) == 4
    wide = pa.table({"k": [0, 1, 2, 3] * 2, "l": [0, 1, 2, 3, 3, 2, 1, 0], "m": list(range(8))})
    numbered = columnar.Numbered(wide, ["k", "l", "m"])
    spec = CubeSpec(tuple(Dimension(x, (x,)) for x in "klm"))
    with pytest.MonkeyPatch.context() as m:
        m.setattr(columnar, "PACKED", 4)
        got = {g.label: len(np.unique(keys)) for g, keys, _ in columnar._packed(numbered, list(spec.groupbys()), rank=True) if keys is not None and g.columns}
    assert got["k"] == 4 and got["k,l"] == 8 and got.get("m") == 8


def test_one_block_of_md5():
    texts = [b"", b"a", b"12|V3:abc|A", b"x" * 55]
    blocks = np.zeros((len(texts), 64), dtype=np.uint8)
    for row, t in zip(blocks, texts):
        row[: len(t) + 1] = np.frombuffer(t + b"\x80", dtype=np.uint8)
        row[56] = len(t) * 8 & 255
        row[57] = len(t) * 8 >> 8
    words = [np.ascontiguousarray(w) for w in blocks.view(np.uint32).T]
    assert columnar.md5_of_block(words, len(texts)).tolist() == [int(hashlib.md5(t).hexdigest()[:15], 16) for t in texts]


@pytest.mark.parametrize("empty", [True, False])
def test_no_rows_and_one_row(spark, empty):
    rows = spark.range(0 if empty else 1).selectExpr("id a", "id a1", "id b", "id c", "id c1")
    assert {r["size"] for r in exact.by_expansion(rows, MIXED, wide=True).where("gid > 0").collect()} == {0 if empty else 1}
    assert sketch.build(rows, MIXED, family="md5").count() == (0 if empty else MIXED.n_groupbys())


def plan(df) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def test_estimate_of_the_large_cube_makes_no_row_per_groupby(spark, sf):
    """sketch_est_w2_xxhash: 432 rows for each row of the data took its time."""
    df = sketch.build(flatten(spark, sf, "w2"), W2)
    assert "NestedLoop" not in plan(df) and "MapInArrow" in plan(df)


def test_large_cube_is_sketched_by_one_task_for_each_core(spark, sf):
    """compare_w2z_0: short runs of rows repeat one another's keys, and each repeat was hashed again."""
    built = plan(sketch.build(flatten(spark, sf, "w2"), W2, family="md5"))
    assert f"RoundRobinPartitioning({spark.sparkContext.defaultParallelism})" in built


def test_exact_size_of_the_large_cube_moves_no_keys(spark, sf):
    """exact_w2_total: rows move for a few columns in place of a key for every row and group-by."""
    df = entry.queries()["exact_w2_total"](spark, sf)
    assert "NestedLoop" not in plan(df) and 1 <= plan(df).count("MapInArrow") <= 7
    assert df.first().cube_size == 1_826_964  # as the row-wise expansion and SQL have it


@pytest.mark.parametrize("name", ["compare_w2z_0", "compare_w2z_1", "compare_w2z", "compare_w2z_3"])
def test_comparisons_of_the_large_cube_are_columnar(spark, sf, name, monkeypatch):
    """Each comparison sketches and sizes the cube by numbered members, and draws its samples from the facts once."""
    from cubegauge.queries import methods

    drawn, draw, seen, bitmaps, sizes = [], methods.hashed_sample, [], columnar.bitmaps, columnar.sizes
    monkeypatch.setattr(methods, "hashed_sample", lambda s, d, k: drawn.append(k) or draw(s, d, k))
    monkeypatch.setattr(columnar, "bitmaps", lambda *a: seen.append("bitmaps") or bitmaps(*a))
    monkeypatch.setattr(columnar, "sizes", lambda *a: seen.append("sizes") or sizes(*a))
    df = entry.queries()[name](spark, sf)
    assert drawn == [1000] and sorted(seen) == ["bitmaps", "sizes"] and df.columns[:3] == ["workload", "z", "method"]


def test_md5_of_texts_that_begin_alike():
    """compare_w2z_1: words that are the same in all texts are numbers, and the steps before the first other one are taken once."""
    texts = [b"123|V2:%d|A" % k for k in range(10, 99)]
    blocks = np.zeros((len(texts), 64), dtype=np.uint8)
    for row, t in zip(blocks, texts):
        row[: len(t) + 1] = np.frombuffer(t + b"\x80", dtype=np.uint8)
    words = [np.ascontiguousarray(w) for w in blocks.view(np.uint32).T]
    words = [int(w[0]) if (w == w[0]).all() else w for w in words[:14]] + [8 * len(texts[0]), None]
    assert sum(isinstance(w, np.ndarray) for w in words) == 2
    assert columnar.md5_of_block(words, len(texts)).tolist() == [int(hashlib.md5(t).hexdigest()[:15], 16) for t in texts]


def test_texts_are_numbered_by_length_and_hashed_as_they_are():
    """compare_w2z_1: texts of many lengths, with gids of one to three digits and levels left out before, between and after."""
    import pyarrow as pa

    rng = np.random.default_rng(7)
    texts = {c: [f"V{len(str(v))}:{v}" for v in rng.integers(0, 10 ** rng.integers(1, 6, 500))] for c in ("a", "a1", "b", "c", "c1")}
    run = columnar.Numbered(pa.table(texts), list(texts), by_length=True)
    for c, t in texts.items():
        lengths = [len(x) for x in run.members[c].to_pylist()]
        assert lengths == sorted(lengths) and [run.members[c][int(k)].as_py() for k in run.codes[c]] == t
    hashed = columnar.Md5(run)
    for g in MIXED.groupbys():
        for gid in (g.gid, 10 + g.gid, 400 + g.gid):
            dims = columnar._dims(MIXED, g)
            moved = type(g)(gid, g.levels, g.columns)
            rows = zip(*([b"A"] * 500 if c is None else [x.encode() for x in texts[c]] for c in dims))
            want = [int(hashlib.md5(b"|".join((str(gid).encode(), *r))).hexdigest()[:15], 16) for r in rows]
            got = hashed(moved, dims, [run.codes[c] for c in g.columns]).tolist()
            assert got == (want if g.columns else want[:1])


@pytest.mark.parametrize("m, length", [(64, 32), (64, 8), (1, 32), (61, 32), (64, 40)])
def test_places_of_hashes(m, length):
    """compare_w2z_1: half a hash tells the place, unless all of its bits are 0."""
    h = [0, 1, 63, 64, 1 << 32, (1 << 45) + 5, *np.random.default_rng(3).integers(0, 1 << 60, 2000).tolist()]
    for some in (h, h[6:]):
        lowest = [((k // m) & ((1 << length) - 1)) for k in some]
        want = [k % m * length + min((y & -y).bit_length() - 1 if y else length, length - 1) for k, y in zip(some, lowest)]
        assert columnar._places(np.array(some, dtype=np.uint64), m, length).tolist() == want
