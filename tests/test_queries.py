"""A spread of registered queries against DuckDB on the smallest tables, and the registry itself."""

import math
from datetime import date, timedelta
from itertools import product

import duckdb
import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry

NAMES = [
    "lattice_w1", "subcube_estimate_w1", "exact_w3_z2", "analytic_w1_domain", "sample_est_w3_100", "sketch_w1", "counters_removed_w1",
    "exact_doubles", "sketch_doubles", "exact_alternatives", "answer_alternatives", "ablation_w3", "sample_partitions", "sample_projection_large", "agg_mode",
    "retention_65_weeks", "retention_union_weeks", "err_relative_w1", "answer_rolled_up", "agg_salted", "join_asof_snapshot", "win_range_frame", "stream_tumbling_sketch",
]


def plain(v):
    if isinstance(v, float):
        return "nan" if math.isnan(v) else round(v, 6)
    return round(float(v), 6) if isinstance(v, int) and not isinstance(v, bool) else str(v)


@pytest.mark.parametrize("name", NAMES)
def test_query_equals_sql(spark, sf, name):
    con = duckdb.connect()
    for t in "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split():
        con.sql(f"CREATE VIEW {t} AS FROM '{sf}/{t}.parquet'")
    df, want = entry.queries()[name](spark, sf), con.sql(entry.oracle_sql()[name])
    assert sorted(df.columns) == sorted(want.columns)
    cols = sorted(df.columns)
    rows = sorted(str([plain(r[c]) for c in cols]) for r in df.collect())
    place = [want.columns.index(c) for c in cols]
    assert rows == sorted(str([plain(r[i]) for i in place]) for r in want.fetchall())


def test_standard_error_uses_all_keys(spark, tmp_path, monkeypatch):
    from cubegauge.operators import accuracy

    seen, measure = [], accuracy.empirical_se
    monkeypatch.setattr(accuracy, "empirical_se", lambda draws, est, actual: seen.append(draws.select(actual.alias("n")).first().n) or measure(draws, est, actual))
    spark.range(6000).withColumnRenamed("id", "o_orderkey").write.parquet(str(tmp_path / "orders.parquet"))
    got = entry.queries()["se_over_seeds"](spark, str(tmp_path)).collect()
    assert seen == [6000.0] * 3 and all(r.draws == 40 and r.rms < 2 * r.predicted for r in got)


def test_large_cube_has_all_skews(spark, sf, monkeypatch):
    from cubegauge.queries import methods

    seen = []
    monkeypatch.setattr(methods, "compare", lambda s, d, name, skews: seen.extend((name, z) for z in skews))
    monkeypatch.setattr(methods, "synthetic", lambda s, schema, z: seen.append((schema, z)))
    for name, run in entry.queries().items():
        if name.startswith(("compare_w2z", "figures_schema2")):
            run(spark, sf)
    assert sorted(seen) == [("schema2", z) for z in (0, 0.5, 1, 1.5, 2)] + [("w2", z) for z in (0, 1, 2, 3)]


def test_registry():
    names, oracles = entry.queries(), entry.oracle_sql()
    assert set(oracles) <= set(names) and len(names) > 180


def test_flagship(spark):
    df = entry.entry(spark)
    assert df.columns == ["gid", "group_by", "est", "actual", "rel_err"] and df.count() == 12


def test_streams_drop_late_rows_and_replays(spark, sf):
    late = entry.queries()["stream_late_drop"](spark, sf)
    assert late.where("start < '1990-01-01'").count() == 0 and late.count() == late.select("start").distinct().count()


@pytest.fixture(scope="module")
def wide(spark, tmp_path_factory):
    """Few facts over dimensions so large that the fourth power of their size is no long; DuckDB's SQL overflows here."""
    at = str(tmp_path_factory.mktemp("wide"))
    spark.range(5).selectExpr("cast(id as int) n_nationkey", "concat('N', id) n_name", "cast(id % 2 as int) n_regionkey").write.parquet(f"{at}/nation.parquet")
    spark.range(70_000).selectExpr("id c_custkey", "cast(id % 5 as int) c_nationkey").write.parquet(f"{at}/customer.parquet")
    spark.range(60_000).selectExpr("id s_suppkey", "cast(id % 5 as int) s_nationkey").write.parquet(f"{at}/supplier.parquet")
    spark.range(120_000).selectExpr("id p_partkey", "concat('Brand#', id % 7) p_brand").write.parquet(f"{at}/part.parquet")
    spark.range(100).selectExpr("id o_orderkey", "id * 700 + 699 o_custkey", "timestamp_ntz'1995-01-01' + make_dt_interval(cast(id as int) * 9) o_orderdate").write.parquet(f"{at}/orders.parquet")
    facts = spark.range(400).selectExpr(
        "id % 100 l_orderkey", "id * 300 + 299 l_partkey", "id * 150 + 149 l_suppkey", "cast(id % 4 as int) l_linenumber", "cast(id % 50 + 1 as double) l_quantity",
        "cast(id as double) l_extendedprice", "'N' l_returnflag", "'O' l_linestatus")
    facts.write.parquet(f"{at}/lineitem.parquet")
    return at, facts.collect()


def _skewed(key, size, z):
    return key ** (z + 1) // size**z


def _wide_w1(facts, z):
    """The rows of W1 in plain Python: cust, its nation and region, part, its brand."""
    for r in facts:
        c, p = _skewed(r.l_orderkey * 700 + 699, 70_000, z), _skewed(r.l_partkey, 120_000, z)
        yield (c, c % 5, c % 5 % 2), (p, p % 7)


def _wide_sizes(facts, z):
    rows = list(_wide_w1(facts, z))
    return [len({(a[:0] if i is None else a[i], b[:0] if k is None else b[k]) for a, b in rows}) for i in (None, 0, 1, 2) for k in (None, 0, 1)]


def test_exact_sizes_of_large_skewed_dimensions(spark, wide):
    got = entry.queries()["exact_w1_z3"](spark, wide[0]).orderBy("gid").collect()
    assert [r["size"] for r in got] == _wide_sizes(wide[1], 3)


def test_normalised_errors_of_large_skewed_dimensions(spark, wide):
    got = entry.queries()["err_normalised_w1z"](spark, wide[0]).where("method = 'sampling_500'").collect()
    assert {r.z: r.normalised for r in got} == {0: 100.0, 3: 100.0}  # all 400 rows are in the sample


def test_comparison_of_large_skewed_dimensions(spark, wide):
    got = entry.queries()["compare_w1z"](spark, wide[0]).where("method = 'sampling_1000'").collect()
    assert {r.z: (r.actual, r.rel_err) for r in got} == {z: (sum(_wide_sizes(wide[1], z)), 0.0) for z in range(4)}


def test_comparison_of_many_skewed_suppliers(spark, wide):
    def total(z):
        rows = {(_skewed(r.l_suppkey, 60_000, z), r.l_quantity) for r in wide[1]}
        return 1 + len({s for s, _ in rows}) + len({q for _, q in rows}) + len(rows)

    got = entry.queries()["compare_w3z"](spark, wide[0]).where("method = 'sampling_1000'").collect()
    assert {r.z: (r.actual, r.rel_err) for r in got} == {z: (total(z), 0.0) for z in range(4)}


@pytest.fixture(scope="module")
def gaps(spark, wide, tmp_path_factory):
    """The same facts over few suppliers whose keys have gaps: powers of 60,000 overflow a long where those of their number do not."""
    at = str(tmp_path_factory.mktemp("gaps"))
    spark.range(1000).selectExpr("id * 60 s_suppkey", "cast(id % 5 as int) s_nationkey").write.parquet(f"{at}/supplier.parquet")
    for name in ("lineitem", "orders", "nation", "customer", "part"):
        spark.read.parquet(f"{wide[0]}/{name}.parquet").write.parquet(f"{at}/{name}.parquet")
    return at, wide[1]


def test_comparison_of_suppliers_with_gaps_between_keys(spark, gaps):
    def total(z):
        rows = {(_skewed(r.l_suppkey, 1000, z), r.l_quantity) for r in gaps[1]}
        return 1 + len({s for s, _ in rows}) + len({q for _, q in rows}) + len(rows)

    got = entry.queries()["compare_w3z"](spark, gaps[0]).where("method = 'sampling_1000'").collect()
    assert {r.z: (r.actual, r.rel_err) for r in got} == {z: (total(z), 0.0) for z in range(4)}


def test_keys_beyond_the_number_of_members_are_skewed_exactly(spark):
    """Keys with gaps between them: a power overflowed, or a place beyond a long wrapped to another one."""
    from cubegauge.sources.datagen import skew_key

    keys = [0, 999, 1000, 54_321, 59_999, 5_000_000]
    df = spark.createDataFrame([(k,) for k in keys], "k long").repartition(2)
    for size, z in ((1000, 2), (1000, 3), (60_000, 3)):
        assert dict(df.select("k", skew_key(F.col("k"), size, z)).collect()) == {k: k ** (z + 1) // size**z for k in keys}
    with pytest.raises(Exception, match="key too large"):
        df.select(skew_key(F.col("k") * 1000, 60_000, 3)).collect()


def _wide_w2(facts, z):
    """The rows of W2 in plain Python: for each dimension what stands for all members, then its levels."""
    for r in facts:
        p, c, s = _skewed(r.l_partkey, 120_000, z), _skewed(r.l_orderkey * 700 + 699, 70_000, z), _skewed(r.l_suppkey, 60_000, z)
        day, qty = date(1995, 1, 1) + timedelta(days=9 * r.l_orderkey), int(r.l_quantity)
        yield (None, p, p % 7), (None, day.year * 12 + day.month, day.year), (None, qty, (qty - 1) // 10), (None, c, c % 5, c % 5 % 2), (None, s, s % 5, s % 5 % 2)


@pytest.mark.parametrize("name, z", [("compare_w2z_1", 1), ("compare_w2z", 2), ("compare_w2z_3", 3)])
def test_comparison_of_the_large_cube_over_large_skewed_dimensions(spark, wide, name, z):
    rows = list(_wide_w2(wide[1], z))
    total = sum(len({tuple(d[i] for d, i in zip(r, levels)) for r in rows}) for levels in product(range(3), range(3), range(3), range(4), range(4)))
    (got,) = entry.queries()[name](spark, wide[0]).where("method = 'sampling_1000'").collect()
    assert (got.z, got.actual, got.rel_err) == (z, total, 0.0)


def test_comparison_reads_its_flat_view_where_it_lies(spark, sf, monkeypatch):
    """compare_w2z: the flat view was written again to be sized, and each sample expanded and counted by jobs of its own."""
    from cubegauge.operators import columnar, sampling

    again, nested, estimate = [], [], sampling.estimate_nested
    monkeypatch.setattr(columnar, "scratch", lambda s, label: again.append(label))
    monkeypatch.setattr(sampling, "estimate", lambda *a: again.append("estimate"))
    monkeypatch.setattr(sampling, "estimate_nested", lambda *a: nested.append(a[2]) or estimate(*a))
    assert entry.queries()["compare_w2z"](spark, sf).columns[:3] == ["workload", "z", "method"]
    assert not again and nested == [(100, 500, 1000)]


def test_nested_samples_are_estimated_as_each_alone(spark):
    """compare_w2z: also where a sample has fewer rows than asked for; none at all raises as it does alone."""
    from cubegauge.operators import sampling
    from cubegauge.plans.model import CubeSpec, Dimension

    spec = CubeSpec((Dimension("a", ("a", "a1")), Dimension("b", ("b",))))
    rows = spark.range(60).selectExpr("if(id % 9 = 0, null, id % 7) a", "id % 7 % 3 a1", "id % 11 b", "cast(id * 2 as int) place").cache()
    got = {r["size"]: r.estimate for r in sampling.estimate_nested(spec, rows, (1, 10, 70, 500), 900).collect()}
    for k in (1, 10, 70, 500):
        alone = sampling.estimate(spec, rows.where(F.col("place") < k), 900).agg(F.sum("est").alias("e")).first().e
        assert got[k] == pytest.approx(alone, rel=1e-12)
    with pytest.raises(ValueError, match="empty sample"):
        sampling.estimate_nested(spec, rows.where("place >= 10"), (5, 100), 900)
