"""Worked examples, exact baselines, invariants and edge cases of the estimators."""

import math

import pytest
from pyspark.sql import functions as F

from cubegauge.functions import bits, hashing
from cubegauge.operators import accuracy, analytic, counters, exact, materialize, sampling, sketch
from cubegauge.plans import advice, lattice, model
from cubegauge.plans.model import CubeSpec, Dimension
from cubegauge.plans.workloads import DENSE, EXAMPLE, SPREAD, SYNTHETIC, W1, W3, W4, example_flat, flatten
from cubegauge.sources import datagen, store
from cubegauge.sources.tables import literals, scratch

SIZES = {
    "()": (1, 1), "product": (3, 8), "kind": (1, 2), "category": (1, 1), "store": (5, 10), "region": (1, 2),
    "product,store": (15, 15), "kind,store": (5, 15), "category,store": (5, 10), "product,region": (3, 14),
    "kind,region": (1, 4), "category,region": (1, 2),
}
TINY = CubeSpec((Dimension("a", ("a",)), Dimension("b", ("b",))))


def table(df, value="size"):
    return {r.group_by: r[value] for r in df.collect()}


@pytest.mark.parametrize("cells, column, total", [(DENSE, 0, 42), (SPREAD, 1, 84)])
@pytest.mark.parametrize("size", [exact.by_expansion, exact.by_groupby, exact.by_grouping_sets, exact.by_rollup])
def test_worked_examples(spark, cells, column, total, size):
    found = table(size(example_flat(spark, cells), EXAMPLE))
    assert found == {k: v[column] for k, v in SIZES.items()} and sum(found.values()) == total


def test_number_of_groupbys(spark):
    assert [s.n_groupbys() for s, _, _ in SYNTHETIC.values()] == [12, 432, 4]
    assert lattice.count(spark, EXAMPLE).first().n == 12 == lattice.enumerate_groupbys(spark, EXAMPLE).count()
    assert lattice.enumerate_flat(spark, EXAMPLE).count() == 4


def test_subcubes():
    assert [g.label for g in lattice.subset(EXAMPLE, [("product",), ("store", "product")])] == ["product", "product,store"]
    assert {g.label for g in lattice.where(EXAMPLE, includes="product")} == {"product", "product,store", "product,region"}


def test_closed_form_of_schemas(spark):
    for (name, (spec, sizes, n)), want in zip(SYNTHETIC.items(), (311_586.4, 18_393_570.4, 10_133.6)):
        rows = [(i, k + 1, sizes[c]) for i, d in enumerate(spec.dims) for k, c in enumerate(d.levels)]
        est = analytic.estimate(spark, spec, literals(spark, rows, "dim int, level int, n_distinct long"), F.lit(n))
        assert est.agg(F.sum("est")).first()[0] == pytest.approx(want, abs=0.1), name


def test_counter_array(spark):
    spec = CubeSpec((Dimension("x", ("x",)),))
    hits = literals(spark, [(0, 0, 0, 5), (0, 0, 1, 3), (0, 0, 2, 1), (0, 0, 4, 1)], "gid int, lot int, bit int, hits long")
    assert [r.bits for r in counters.to_bitmaps(hits).collect()] == [0b10111]
    low = lambda c: counters.to_bitmaps(c).select(bits.lowest_zero(F.col("bits")).alias("r")).first().r
    assert low(hits) == 3
    once = literals(spark, [(0, 0, 2, 1)], "gid int, lot int, bit int, hits long")
    less = counters.remove(hits, once)
    assert low(counters.check(less)) == 2
    with pytest.raises(counters.NegativeHits):
        counters.check(counters.remove(less, once))
    assert spec.n_groupbys() == 2


def test_sketch_against_plain_python(spark):
    import hashlib

    rows = [(a, b) for a in (None, 0, 1, 2) for b in ("", "~", None, "N")]
    df = spark.createDataFrame(rows, "a int, b string")
    tag = lambda v: "N" if v is None else f"V{len(str(v))}:{v}"
    want = {}
    for g in TINY.groupbys():
        for row in rows:
            text = "|".join([str(g.gid), *(tag(v) if lv else "A" for v, lv in zip(row, g.levels))])
            h = int(hashlib.md5(text.encode()).hexdigest()[:15], 16)
            y = (h // 61) & (2**32 - 1)
            bit = min((y & -y).bit_length() - 1, 31) if y else 31
            want[g.gid, h % 61] = want.get((g.gid, h % 61), 0) | 1 << bit
    assert {(r.gid, r.lot): r.bits for r in sketch.build(df, TINY, m=61, family="md5").collect()} == want
    assert exact.by_expansion(df, TINY).agg(F.sum("size")).first()[0] == 1 + 4 + 4 + 16


def test_nulls_do_not_collide(spark):
    df = spark.createDataFrame([(None, "a"), ("a", None), ("", "a"), ("N", "a")], "a string, b string")
    for family in hashing.FAMILIES:
        h = df.select(hashing.key_hash([F.col("a"), F.col("b")], F.lit(0), family).alias("h"))
        assert h.distinct().count() == 4 and h.where("h < 0").count() == 0


def test_invariants_of_sketches(spark, sf):
    flat = flatten(spark, sf, "w3")
    whole = sorted(map(tuple, sketch.build(flat, W3).collect()))
    a, b = flat.where("supp < 4"), flat.where("supp >= 3")
    parts = sketch.build(a, W3), sketch.build(b, W3)
    assert sorted(map(tuple, sketch.merge(*parts).collect())) == whole == sorted(map(tuple, sketch.merge(parts[1], parts[0], parts[0]).collect()))
    assert sorted(map(tuple, sketch.build(flat.union(flat).repartition(7), W3).collect())) == whole
    less = sketch.read(parts[0], W3).join(sketch.read(sketch.merge(*parts), W3).withColumnRenamed("est", "more"), "gid")
    assert less.where("est > more").count() == 0


def test_removal_equals_rebuild(spark, sf):
    flat = flatten(spark, sf, "w1", keep=("l_quantity",))
    left = counters.remove(counters.build(flat, W1), counters.build(flat.where("l_quantity > 20"), W1))
    assert sorted(map(tuple, left.collect())) == sorted(map(tuple, counters.build(flat.where("l_quantity <= 20"), W1).collect()))


@pytest.mark.parametrize("m", [61, 64, 256])
def test_standard_error(spark, m):
    n, draws = 5000, 200
    keys = spark.range(n).crossJoin(F.broadcast(spark.range(draws).select(F.col("id").cast("int").alias("gid"))))
    lot, y = hashing.lot_and_bits(F.col("h"), m, 32)
    hit = keys.select("gid", hashing.non_negative(F.xxhash64("gid", "id")).alias("h")).select("gid", lot.alias("lot"), bits.one_bit(bits.rho(y, 32)).alias("b"))
    zeros = hit.groupBy("gid", "lot").agg(F.bit_or("b").alias("b")).groupBy("gid").agg(F.sum(bits.lowest_zero(F.col("b"))).alias("z"))
    se = accuracy.empirical_se(zeros.select(sketch.read_out(F.col("z"), m).alias("e")), "e", F.lit(float(n))).first()
    assert 0.7 < se.rms / accuracy.predicted_se(m) < 1.3 and abs(se["mean"]) < 0.03


def test_single_bitmap_mean_position(spark):
    n, draws = 5000, 300
    keys = spark.range(n).crossJoin(F.broadcast(spark.range(draws).select(F.col("id").alias("seed"))))
    bit = keys.select("seed", bits.one_bit(bits.rho(hashing.non_negative(F.xxhash64("seed", "id")).bitwiseAND(F.lit(2**32 - 1)), 32)).alias("b"))
    mean = bit.groupBy("seed").agg(bits.lowest_zero(F.bit_or("b")).alias("r")).agg(F.avg("r")).first()[0]
    assert mean == pytest.approx(math.log2(bits.PHI * n), abs=0.25)


def test_methods_under_skew(spark, tmp_path):
    """Closed form near-exact without skew and rising with it; samples far too high where rows repeat."""
    spec, sizes, n = SYNTHETIC["schema3"]
    over = []
    for z in (0, 1.5):
        path = f"{tmp_path}/{z}"
        datagen.zipf_fact(spark, spec, sizes, n, z).write.parquet(path)
        fact = spark.read.parquet(path)
        actual = exact.by_expansion(fact, spec).agg(F.sum("size")).first()[0]
        stats = analytic.collect_stats(fact, spec)
        over.append(analytic.estimate(spark, spec, stats, F.lit(n)).agg(F.sum("est")).first()[0] / actual)
        base = {r.group_by: r for r in accuracy.relative_error(sketch.estimate(fact, spec), exact.by_expansion(fact, spec)).collect()}["d0,d1"]
        assert abs(base.rel_err) < 4 * accuracy.predicted_se(64)
        sample = sampling.draw_fixed(fact, 100, 1)
        assert sampling.estimate(spec, sample, n).agg(F.sum("est")).first()[0] > 3 * actual
    assert over[0] == pytest.approx(1, abs=0.02) and over[1] > 1.2


def test_zipf_ranks(spark):
    spec = CubeSpec((Dimension("k", ("k",)),))
    top = datagen.zipf_fact(spark, spec, {"k": 1000}, 100_000, 1.0).groupBy("k").count().where("k in (0, 9)").orderBy("k").collect()
    assert top[0]["count"] / top[1]["count"] == pytest.approx(10, rel=0.15)


def test_sampling_special_cases(spark):
    rows = spark.range(1000).select(F.col("id").alias("a"), (F.col("id") % 3).alias("b"))
    assert table(sampling.estimate(TINY, rows, 1000), "est") == {"()": 1, "a": 1000, "b": 3, "a,b": 1000}
    half = table(sampling.estimate(TINY, sampling.draw_fixed(rows, 100, 3), 1000), "est")
    assert half["a"] == 1000 and half["()"] == 10 and half["b"] == 30
    with pytest.raises(ValueError):
        sampling.estimate(TINY, rows.limit(0), 1000)
    projected = spark.range(200_000).select((F.col("id") % 100_000).alias("a"), F.lit(0).alias("b"))
    assert table(sampling.estimate(TINY, sampling.draw_fixed(projected, 1000, 1), 200_000), "est")["a"] > 190_000


def test_empty_and_limits(spark):
    none = spark.createDataFrame([], "a int, b string")
    assert table(exact.by_expansion(none, TINY)) == {"()": 1, "a": 0, "b": 0, "a,b": 0} == table(exact.by_groupby(none, TINY))
    assert set(table(sketch.estimate(none, TINY), "est").values()) == {0.0}
    one = spark.createDataFrame([(1, "x")], "a int, b string")
    for m, length in ((1, 62), (61, 32), (64, 1)):
        assert sketch.estimate(one, TINY, m, length).count() == 4
    for bad in (0, 63):
        with pytest.raises(ValueError):
            sketch.build(one, TINY, length=bad)
    with pytest.raises(ValueError):
        CubeSpec((Dimension("a", ("a", "a")),))


def test_declarations_are_checked(spark, sf):
    part = spark.read.parquet(f"{sf}/part.parquet")
    model.check(part, CubeSpec((Dimension("part", ("p_partkey", "p_brand"), {"p_partkey": ("p_brand", "p_type")}),)))
    with pytest.raises(model.InvalidCube):
        model.check(part, CubeSpec((Dimension("part", ("p_brand", "p_type")),)))
    with pytest.raises(model.InvalidCube):
        model.check(part, CubeSpec((Dimension("part", ("nothing",)),)))


def test_store_and_ledger(spark, sf):
    flat = flatten(spark, sf, "w3")
    path, ledger = scratch(spark, "c"), scratch(spark, "l")
    build = lambda: counters.build(flat, W3)
    assert store.apply_once(spark, path, ledger, "b1", build) and not store.apply_once(spark, path, ledger, "b1", build)
    assert sorted(map(tuple, store.total(spark, path).collect())) == sorted(map(tuple, build().collect()))


def test_one_scan_of_the_fact(spark, sf):
    plan = sketch.estimate(flatten(spark, sf, "w3"), W3)._jdf.queryExecution().executedPlan().toString()
    assert plan.count("FileScan") == 1 and "ReadSchema: struct<l_suppkey:bigint,l_quantity:double>" in plan
    assert "Python" not in plan


def test_answer_picks_the_smallest_source():
    stored = lattice.subset(W1, [("cust", "part"), ("cust_nation", "brand"), ()])
    assert materialize.source_for(W1, stored, ["cust_region", "brand"]).label == "cust_nation,brand"
    assert materialize.source_for(W1, stored, []).label == "()"
    assert materialize.source_for(W1, stored[2:], ["brand"]) is None


def test_advice():
    assert advice.recommend(True, True, True, False) == "sketch"
    assert advice.recommend(False, False, True, False) == "analytic"
    assert advice.recommend(False, False, False, True) == "sampling"


def test_both_zeros_and_all_nans_are_one_member(spark):
    rows = [(x, y) for x in (0.0, -0.0, float("nan"), None, 1.5) for y in (1, 2)]
    for kind in ("double", "float"):
        df = spark.createDataFrame(rows, "a double, b int").withColumn("a", F.col("a").cast(kind))
        want = {"()": 1, "a": 4, "b": 2, "a,b": 8}
        for size in (exact.by_expansion, exact.by_groupby, exact.by_grouping_sets, exact.by_rollup, lambda f, s: exact.by_expansion(f, s, wide=True)):
            assert table(size(df, TINY)) == want
        one = df.where("a = 0 and b = 1")
        for family in hashing.FAMILIES:
            assert sketch.build(one, TINY, family=family).count() == 4
        assert {r.hits for r in counters.build(one, TINY).collect()} == {2}


def test_two_parents_of_one_child(spark):
    spec = CubeSpec((Dimension("part", ("part", "brand", "type"), {"part": ("brand", "type")}), Dimension("b", ("b",))))
    rows = [(p, p % 5, p % 3, b) for p in range(30) for b in range(4) if (p + b) % 7]
    df = spark.createDataFrame(rows, "part int, brand int, type int, b int")
    truth = table(exact.by_groupby(df, spec))
    assert truth["brand"] == 5 and truth["type"] == 3
    assert table(exact.by_rollup(df, spec)) == truth
    groups = {g.label: g for g in spec.groupbys()}
    up = {name: exact.parent_of(spec, g) for name, g in groups.items()}
    assert up["type"] in (groups["part"].gid, groups["type,b"].gid) and up["brand"] != groups["type"].gid
    stored = [groups["brand"], groups["part"]]
    assert materialize.source_for(spec, stored, ["type"]).label == "part"
    assert materialize.source_for(spec, [groups["brand"]], ["type"]) is None


def test_measures_of_nothing_are_null(spark):
    none = spark.createDataFrame([], "a int, b int")
    est, size = sketch.estimate(none, TINY), exact.by_expansion(none, TINY)
    errors = {r.group_by: r.rel_err for r in accuracy.relative_error(est, size).collect()}
    assert errors["a"] is None and errors["()"] == -1
    assert accuracy.blowup(size, F.lit(0), "size").first().blowup is None
    assert {r.dup_ratio for r in accuracy.duplicate_ratio(size, F.lit(0)).collect()} == {None, 0.0}
    assert accuracy.combined_error(accuracy.relative_error(est, size).where("group_by <> '()'")).first().combined is None


def test_expansion_uses_all_cores(spark, sf, tmp_path, monkeypatch):
    """A fact of one file spreads before the lattice multiplies it; what is wide, small or streaming stays."""
    from cubegauge.operators import expansion

    flat = flatten(spark, sf, "w1")
    monkeypatch.setattr(expansion, "EXPANDED_BYTES", 1 << 14)
    plan = sketch.build(flat, W1)._jdf.queryExecution().executedPlan().toString()
    assert "REPARTITION_BY_NUM" in plan and plan.count("lineitem.parquet") == 1
    monkeypatch.setattr(expansion, "EXPANDED_BYTES", 1 << 40)
    assert "REPARTITION_BY_NUM" not in sketch.build(flat, W1)._jdf.queryExecution().executedPlan().toString()


@pytest.mark.parametrize("name", ["w1", "w2"])
def test_sketch_of_a_star_scans_the_fact_once(spark, sf, name):
    from cubegauge.plans.workloads import SPECS

    plan = sketch.build(flatten(spark, sf, name), SPECS[name])._jdf.queryExecution().executedPlan().toString()
    assert plan.count("lineitem.parquet") == 1 and "BatchEvalPython" not in plan


def test_closed_form_reads_no_fact(spark):
    spec, sizes, n = SYNTHETIC["schema1"]
    rows = [(i, k + 1, sizes[c]) for i, d in enumerate(spec.dims) for k, c in enumerate(d.levels)]
    plan = analytic.estimate(spark, spec, literals(spark, rows, "dim int, level int, n_distinct long"), F.lit(n))._jdf.queryExecution().executedPlan().toString()
    assert "FileScan" not in plan


def test_samples_are_drawn_below_the_joins(spark, sf):
    from cubegauge.queries import methods

    plan = methods.sample_flat(spark, sf, "w2", 100)._jdf.queryExecution().executedPlan().toString()
    top, join = plan.index("TakeOrderedAndProject"), plan.index("HashJoin")
    assert top > join  # further down the tree


def test_blocks_that_are_not_chosen_are_not_read(spark, tmp_path):
    path = str(tmp_path / "t")
    spark.range(4000).withColumn("part", F.col("id") % 40).repartition(40, "id").write.parquet(path)
    some = sampling.draw_blocks(spark, path, 0.3)
    whole = spark.read.parquet(path)
    assert 0 < len(some.inputFiles()) < len(whole.inputFiles()) and set(some.inputFiles()) < set(whole.inputFiles())
    assert some.exceptAll(whole).isEmpty() and sampling.draw_blocks(spark, path, 0.0).count() == 0
    kept = str(tmp_path / "p")
    whole.repartition("part").write.partitionBy("part").parquet(kept)
    chosen = sampling.draw_partitions(spark.read.parquet(kept), "part", 0.3)
    plan = chosen._jdf.queryExecution().executedPlan().toString()
    assert "PartitionFilters: [isnotnull(part" in plan or "PartitionFilters: [(cast(conv" in plan
    assert 0 < chosen.select("part").distinct().count() < 40 and chosen.count() == 100 * chosen.select("part").distinct().count()


def test_sampling_overestimates_where_rows_repeat(spark):
    from cubegauge.queries import methods

    got = {r.group_by: (r.est, r.actual) for r in methods.sample_projection_large(spark, "").collect()}
    assert got["value"][0] > 1.9 * got["value"][1]


def test_portable_draws_follow_their_weights(spark):
    spec, sizes, _ = SYNTHETIC["schema3"]
    w = datagen.portable_weights(100, 1.5)
    assert w[0] == 1 << 40 and w[3] == (1 << 40) // 8
    fact = datagen.portable_fact(spark, spec, sizes, 40_000, 1.5)
    seen = {r.d0: r["count"] for r in fact.groupBy("d0").count().collect()}
    for k in (0, 1, 4):
        want = 40_000 * w[k] / w.sum()
        assert abs(seen[k] - want) < 6 * want**0.5
    with pytest.raises(ValueError):
        datagen.portable_weights(10, 0.3)


def test_biased_in_the_mean(spark, sf):
    """Samples of a cube with repeats overshoot on average, by far more than their spread."""
    flat = flatten(spark, sf, "w3")
    r = sampling.bias(flat, W3, 200, range(30)).first()
    actual = exact.by_expansion(flat, W3).agg(F.sum("size")).first()[0]
    assert r.draws == 30 and r.mean_est - actual > 3 * r.sd_est


def test_register_sketch_is_close(spark, sf):
    flat = flatten(spark, sf, "w1")
    est, size = table(sketch.estimate_hll(flat, W1), "est"), table(exact.by_expansion(flat, W1))
    assert set(est) == set(size) and all(abs(est[k] - size[k]) <= 0.08 * size[k] + 1 for k in size)


def test_repeats_dropped_first_leave_the_same_bits(spark, sf):
    flat = flatten(spark, sf, "w3")
    assert sketch.build(flat, W3, distinct_first=True).exceptAll(sketch.build(flat, W3)).isEmpty()
    zeros = spark.createDataFrame([(0.0, 1), (-0.0, 1)], "a double, b int")
    assert sketch.build(zeros, TINY, distinct_first=True).count() == 4


def test_samples_by_chance(spark):
    df = spark.range(20_000).withColumn("x", F.lit(None).cast("string"))
    for some in (sampling.draw_bernoulli(df, 0.1, 3), sampling.draw_bernoulli_hashed(df, 0.1), sampling.draw_bernoulli_hashed(df, 0.1, ("id",), "s")):
        assert 1800 < some.count() < 2200 and some.columns == df.columns and some.exceptAll(df).isEmpty()
    assert sampling.draw_bernoulli(df, 2.0, 3, with_replacement=True).count() > 30_000


def test_statistics_agree(spark, sf):
    from cubegauge.plans.workloads import domain_tables

    flat = flatten(spark, sf, "w1")
    stats = {k: {(r.dim, r.level): r.n_distinct for r in analytic.collect_stats(flat, W1, k).collect()} for k in ("observed", "approx")}
    domain = {(r.dim, r.level): r.n_distinct for r in analytic.domain_stats(spark, W1, domain_tables(spark, sf, "w1")).collect()}
    assert all(stats["observed"][k] <= domain[k] and abs(stats["approx"][k] - stats["observed"][k]) <= 0.2 * stats["observed"][k] for k in domain)
    nulls = spark.createDataFrame([(None, 1), (1, 1), (None, None)], "a int, b int")
    assert [r.n_distinct for r in analytic.collect_stats(nulls, TINY).collect()] == [2, 2]


def test_batches_apply_once_however_many_there_are(spark):
    path, ledger = scratch(spark, "c"), scratch(spark, "l")
    one = lambda: spark.createDataFrame([(0, 1, 2, 3)], "gid int, lot int, bit int, hits long")
    assert [store.apply_once(spark, path, ledger, b, one) for b in ("b0", "b1", "b0", "b1", "b2")] == [True, True, False, False, True]
    assert store.applied(spark, ledger, "b2") and not store.applied(spark, ledger, "b3") and store.total(spark, path).first().hits == 9


def test_one_scan_for_all_periods(spark, sf):
    weekly = sketch.build(flatten(spark, sf, "w4"), W4, by=("week",))
    plan = weekly._jdf.queryExecution().executedPlan().toString()
    assert plan.count("events.parquet") == 1 and weekly.columns == ["week", "gid", "lot", "bits"]


def test_keys_of_large_dimensions_are_skewed_exactly(spark):
    """Powers that no long holds, such as the fourth of 120,000, and those of null and of the ends."""
    for size in (1500, 60_000, 120_000, 1_200_000):
        keys = [0, 1, size // 3, size // 2, size - 2, size - 1]
        df = spark.createDataFrame([(k,) for k in keys] + [(None,)], "k long")
        for z in range(4):
            got = df.select("k", datagen.skew_key(F.col("k"), size, z).alias("v"))
            assert dict(got.collect()) == {k: k ** (z + 1) // size**z for k in keys} | {None: None}
    with pytest.raises(ValueError):
        datagen.skew_key(F.col("k"), 1 << 62, 2)
