"""Queries of the methods, their baselines, measures and workloads, each with its SQL where SQL can say it."""

from __future__ import annotations

from collections.abc import Callable
from concurrent.futures import ThreadPoolExecutor
from functools import reduce

from pyspark import inheritable_thread_target
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import bits, hashing
from ..operators import accuracy, analytic, counters, exact, materialize, sampling, sketch
from ..plans import advice, lattice
from ..plans.model import CubeSpec, Dimension
from ..plans.workloads import (
    DENSE, EXAMPLE, ONE_ROW, PLACE, SPECS, SPREAD, SYNTHETIC, W1, W2, W3, W4, W7, W9_DOCUMENTS, domain_tables, example_flat,
    example_sql, flat_sql, flatten,
)
from ..sources import datagen, store
from ..sources.tables import literals, scratch, table
from . import sql

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}
#: Whole-row key of the deterministic sample: integer, text and date columns print alike in every engine.
SAMPLE_KEY = ("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_returnflag", "l_linestatus", "l_quantity_i", "l_extendedprice_c")


def query(name: str, oracle: str | None = None):
    def register(f):
        QUERIES[name] = f
        if oracle:
            SQL[name] = oracle
        return f

    return register


def rounded(df: DataFrame, **places: int) -> DataFrame:
    return df.withColumns({c: F.round(c, k) for c, k in places.items()})


def n_lineitem(spark: SparkSession, sf: str) -> int:
    return table(spark, sf, "lineitem").count()


def union(parts) -> DataFrame:
    return reduce(DataFrame.unionByName, parts)


# --- Lattices and sub-cubes -----------------------------------------------------------------------------------------

for _name, _spec in (("w1", W1), ("w2", W2)):
    query(f"lattice_{_name}", sql.lattice_joined(_spec))(lambda s, d, spec=_spec: lattice.enumerate_groupbys(s, spec))
query("lattice_flat_w1", sql.lattice_joined(W1.base_only()))(lambda s, d: lattice.enumerate_flat(s, W1))


@query("lattice_count", "SELECT * FROM (VALUES ('w1', 12::BIGINT), ('w2', 432), ('w3', 4), ('schema1', 12), ('schema2', 432), ('schema3', 4)) AS t(cube, n)")
def lattice_count(spark, sf):
    specs = {"w1": W1, "w2": W2, "w3": W3} | {k: v[0] for k, v in SYNTHETIC.items()}
    return union(lattice.count(spark, spec).select(F.lit(k).alias("cube"), "n") for k, spec in specs.items())


PART_W1 = lattice.where(W1, includes="part")
SET_W1 = lattice.subset(W1, [("part",), ("part", "cust")])


@query("subcube_part_w1", sql.exact("w1", combos=PART_W1))
def subcube_part(spark, sf):
    return exact.by_expansion(flatten(spark, sf, "w1"), W1, PART_W1)


@query("subcube_explicit_w1", sql.exact("w1", combos=SET_W1))
def subcube_explicit(spark, sf):
    return exact.by_expansion(flatten(spark, sf, "w1"), W1, SET_W1)


def _with(name: str, body: str, z: int = 0) -> str:
    return f"WITH flat AS MATERIALIZED ({flat_sql(name, z)}) {body}"


def estimate_sql(name: str, m: int = 64, combos=None, kappa: bool = False) -> str:
    spec = SPECS[name]
    return _with(name, sql.rounded(sql.read(spec, sql.sketch(spec, m=m, combos=combos), m, combos, kappa), {"est": 3}))


@query("subcube_estimate_w1", estimate_sql("w1", combos=PART_W1))
def subcube_estimate(spark, sf):
    return rounded(sketch.estimate(flatten(spark, sf, "w1"), W1, family="md5", combos=PART_W1), est=3)


PART_W2 = lattice.where(W2, includes="part", max_dims=2)


@query("subcube_estimate_w2", estimate_sql("w2", combos=PART_W2))
def subcube_estimate_w2(spark, sf):
    return rounded(sketch.estimate(flatten(spark, sf, "w2"), W2, family="md5", combos=PART_W2), est=3)


# --- Exact sizes ----------------------------------------------------------------------------------------------------

query("exact_w1_groupby", sql.exact("w1"))(lambda s, d: exact.by_groupby(flatten(s, d, "w1"), W1))
query("exact_w1_expand", sql.exact("w1"))(lambda s, d: exact.by_expansion(flatten(s, d, "w1"), W1))
query("exact_w1_gsets", sql.exact("w1"))(lambda s, d: exact.by_grouping_sets(flatten(s, d, "w1"), W1))
query("exact_w1_rollup", sql.exact("w1"))(lambda s, d: exact.by_rollup(flatten(s, d, "w1"), W1))
for _name, _key in (("w3", "exact_w3"), ("w4", "exact_events"), ("documents", "exact_documents"), ("conversations", "exact_conversations"), ("pages", "exact_pages"), ("embeddings", "exact_embeddings"), ("benchmark", "exact_benchmark")):
    query(_key, sql.exact(_name))(lambda s, d, n=_name: exact.by_expansion(flatten(s, d, n), SPECS[n]))


@query("exact_w2_total", f"SELECT sum(size)::BIGINT AS cube_size FROM ({sql.exact('w2')})")
def exact_w2_total(spark, sf):
    return exact.by_expansion(flatten(spark, sf, "w2"), W2, wide=True).agg(F.sum("size").alias("cube_size"))


for _z in (1, 2, 3):
    query(f"exact_w1_z{_z}", sql.exact("w1", _z))(lambda s, d, z=_z: exact.by_expansion(flatten(s, d, "w1", z), W1))
    query(f"exact_w3_z{_z}", sql.exact("w3", _z))(lambda s, d, z=_z: exact.by_expansion(flatten(s, d, "w3", z), W3))

for _key, _cells in (("example_dense", DENSE), ("example_spread", SPREAD), ("example_row", ONE_ROW)):
    query(_key, f"WITH flat AS ({example_sql(_cells)}) {sql.sizes(EXAMPLE)}")(lambda s, d, c=_cells: exact.by_expansion(example_flat(s, c), EXAMPLE))


def _projected_sql() -> str:
    parts = []
    for g in EXAMPLE.groupbys():
        values = " || ',' || ".join(f"{c}::VARCHAR" for c in g.columns) or "''"
        parts.append(f"SELECT {g.gid} AS gid, '{g.label}' AS group_by, {values} AS projected FROM flat")
    return f"WITH flat AS ({example_sql(ONE_ROW)}) " + " UNION ALL ".join(parts)


@query("example_projections", _projected_sql())
def example_projections(spark, sf):
    """What one row becomes in every group-by."""
    one, names = example_flat(spark, ONE_ROW), lattice.enumerate_groupbys(spark, EXAMPLE)
    value = lambda d, i: F.element_at(F.array(F.lit(None).cast("string"), *(F.col(c).cast("string") for c in d.levels)), F.col(f"a{i}") + 1)
    return one.crossJoin(names).select("gid", "group_by", F.concat_ws(",", *(value(d, i) for i, d in enumerate(EXAMPLE.dims))).alias("projected"))


# Group-bys over part and supplier filters: dense and spread cells of real tables.
_CELLS = "SELECT p_partkey AS part, p_type AS kind, s_suppkey AS supp, n_nationkey AS supp_nation FROM part, supplier JOIN nation ON s_nationkey = n_nationkey WHERE "
CELLS = CubeSpec((Dimension("part", ("part", "kind")), Dimension("supplier", ("supp", "supp_nation"))))
for _key, _where in (("cells_dense", "p_partkey < 3 AND s_suppkey < 5"), ("cells_spread", "p_partkey < 8 AND s_suppkey < 10 AND (3 * p_partkey + 7 * s_suppkey) % 16 < 3")):

    @query(f"example_{_key}", f"WITH flat AS ({_CELLS}{_where}) {sql.sizes(CELLS)}")
    def cells(spark, sf, where=_where):
        supplier = table(spark, sf, "supplier").join(table(spark, sf, "nation"), F.expr("s_nationkey = n_nationkey"))
        flat = table(spark, sf, "part").join(supplier, F.expr(where))
        return exact.by_expansion(flat.selectExpr("p_partkey part", "p_type kind", "s_suppkey supp", "n_nationkey supp_nation"), CELLS)


# --- The closed form ------------------------------------------------------------------------------------------------

_GRID = "SELECT n::DOUBLE AS n, r::DOUBLE AS r FROM (VALUES (1.0), (2.0), (1000.0), (1e7), (1e12), (1e20)) AS a(n), (VALUES (0.0), (1.0), (1000.0), (6e4), (1e9)) AS b(r)"


@query("analytic_one", f"SELECT n, r, round({sql.expected()}, 4) AS est FROM ({_GRID})")
def analytic_one(spark, sf):
    n = literals(spark, [(float(x),) for x in (1, 2, 1000, 1e7, 1e12, 1e20)], "n double")
    r = literals(spark, [(float(x),) for x in (0, 1, 1000, 6e4, 1e9)], "r double")
    return n.crossJoin(r).select("n", "r", F.round(analytic.expected_distinct(F.col("n"), F.col("r")), 4).alias("est"))


ROWS = "SELECT count(*) FROM lineitem"


def _domain(spark, sf, name):
    return analytic.domain_stats(spark, SPECS[name], domain_tables(spark, sf, name))


def analytic_sql(name: str, form: str | None = None) -> str:
    spec = SPECS[name]
    return f"WITH stats AS ({sql.stats_domain(spec)}) " + sql.rounded(sql.analytic(spec, "stats", ROWS, form=form), {"est": 4})


for _name, _key in (("w1", "analytic_w1_domain"), ("w2", "analytic_w2"), ("w3", "analytic_w3")):
    query(_key, analytic_sql(_name))(lambda s, d, n=_name: rounded(analytic.estimate(s, SPECS[n], _domain(s, d, n), F.lit(n_lineitem(s, d))), est=4))


@query("analytic_w1_observed", _with("w1", "").rstrip() + f", stats AS ({sql.stats_observed(W1)}) " + sql.rounded(sql.analytic(W1, "stats", ROWS), {"est": 4}))
def analytic_observed(spark, sf):
    stats = analytic.collect_stats(flatten(spark, sf, "w1"), W1)
    return rounded(analytic.estimate(spark, W1, stats, F.lit(n_lineitem(spark, sf))), est=4)


@query("analytic_cap", analytic_sql("w1", "least(n, r)"))
def analytic_cap(spark, sf):
    return rounded(analytic.upper_bound(spark, W1, _domain(spark, sf, "w1"), F.lit(n_lineitem(spark, sf))), est=4)


@query("analytic_schemas")
def analytic_schemas(spark, sf):
    """The closed form over the declared cardinalities of the synthetic schemas."""
    parts = []
    for name, (spec, sizes, n) in SYNTHETIC.items():
        rows = [(i, k + 1, sizes[c]) for i, d in enumerate(spec.dims) for k, c in enumerate(d.levels)]
        stats = literals(spark, rows, "dim int, level int, n_distinct long")
        parts.append(analytic.estimate(spark, spec, stats, F.lit(n)).agg(F.round(F.sum("est"), 1).alias("cube_est")).withColumn("schema", F.lit(name)))
    return union(parts)


SQL["analytic_schemas"] = " UNION ALL ".join(
    "SELECT round(sum(est), 1) AS cube_est, '{0}' AS schema FROM ({1})".format(
        name,
        sql.analytic(spec, "stats", str(n)).replace(" stats s", " (" + " UNION ALL ".join(f"SELECT {i} AS dim, {k + 1} AS level, {sizes[c]} AS n_distinct" for i, d in enumerate(spec.dims) for k, c in enumerate(d.levels)) + ") s"),
    )
    for name, (spec, sizes, n) in SYNTHETIC.items()
)
query("stats_domain", sql.stats_domain(W1))(lambda s, d: _domain(s, d, "w1"))
query("stats_observed", _with("w1", sql.stats_observed(W1)))(lambda s, d: analytic.collect_stats(flatten(s, d, "w1"), W1))
query("stats_observed_nulls", _with("documents", sql.stats_observed(W9_DOCUMENTS)))(lambda s, d: analytic.collect_stats(flatten(s, d, "documents"), W9_DOCUMENTS))
query("stats_approx")(lambda s, d: analytic.collect_stats(flatten(s, d, "w1"), W1, "approx"))


# --- Sampling -------------------------------------------------------------------------------------------------------

_NUMBERED = "SELECT *, l_quantity::INTEGER AS l_quantity_i, round(l_extendedprice * 100)::BIGINT AS l_extendedprice_c FROM lineitem"


def numbered(spark, sf) -> DataFrame:
    return table(spark, sf, "lineitem").withColumns({"l_quantity_i": F.col("l_quantity").cast("int"), "l_extendedprice_c": F.round(F.col("l_extendedprice") * 100).cast("long")})


def hashed_sample(spark, sf, size: int) -> DataFrame:
    return sampling.draw_hashed(numbered(spark, sf), size, SAMPLE_KEY)


def sample_flat(spark, sf, name: str, size: int, z: int = 0) -> DataFrame:
    """A sample of fact rows, flattened after sampling: dimension joins keep the number of rows."""
    facts = hashed_sample(spark, sf, size)
    if name == "w3":
        facts = facts.withColumn("l_quantity", F.col("l_quantity_i"))
    return flatten(spark, sf, name, z, facts=facts)


def sample_sql(name: str, size: int, z: int = 0, cte: str = "smp") -> str:
    keep = ", " + ", ".join(c for c in SAMPLE_KEY[:6]) + ", l_quantity::INTEGER AS l_quantity_i, round(l_extendedprice * 100)::BIGINT AS l_extendedprice_c"
    return f"{cte} AS MATERIALIZED (SELECT * FROM ({sql.sampled(f'({flat_sql(name, z, keep)})', size, SAMPLE_KEY)}))"


for _s in (100, 500, 1000):

    @query(f"sample_hashed_{_s}", f"SELECT l_orderkey, l_linenumber, l_partkey FROM ({sql.sampled(f'({_NUMBERED})', _s, SAMPLE_KEY)})")
    def sample_hashed(spark, sf, size=_s):
        return hashed_sample(spark, sf, size).select("l_orderkey", "l_linenumber", "l_partkey")

    for _name in ("w1", "w3"):

        @query(f"sample_est_{_name}_{_s}", f"WITH {sample_sql(_name, _s)} " + sql.rounded(sql.scaled(SPECS[_name], "smp", ROWS), {"est": 4}))
        def sample_est(spark, sf, name=_name, size=_s):
            return rounded(sampling.estimate(SPECS[name], sample_flat(spark, sf, name, size), n_lineitem(spark, sf)), est=4)


@query("sample_est_w2_500", f"WITH {sample_sql('w2', 500)} SELECT round(sum(est), 2) AS cube_est FROM ({sql.scaled(W2, 'smp', ROWS)})")
def sample_est_w2(spark, sf):
    est = sampling.estimate(W2, sample_flat(spark, sf, "w2", 500), n_lineitem(spark, sf))
    return est.agg(F.round(F.sum("est"), 2).alias("cube_est"))


ROW = CubeSpec((Dimension("row", ("row_key",)),))
_ROW_KEY = "concat_ws('|', " + ", ".join(f"{c}::VARCHAR" for c in SAMPLE_KEY) + ")"


@query("sample_all_distinct", f"WITH smp AS (SELECT {_ROW_KEY} AS row_key FROM ({sql.sampled(f'({_NUMBERED})', 500, SAMPLE_KEY)})) " + sql.rounded(sql.scaled(ROW, "smp", ROWS), {"est": 4}))
def sample_all_distinct(spark, sf):
    """Where all rows differ, scaling up is exact."""
    rows = hashed_sample(spark, sf, 500).select(F.concat_ws("|", *SAMPLE_KEY).alias("row_key"))
    return rounded(sampling.estimate(ROW, rows, n_lineitem(spark, sf)), est=4)


@query("sample_projection", f"WITH smp AS ({sql.sampled(f'({_NUMBERED})', 1000, SAMPLE_KEY)}) " + sql.rounded(sql.scaled(W7, "smp", ROWS), {"est": 4}))
def sample_projection(spark, sf):
    """One column with many duplicates: the case in which scaling up fails."""
    return rounded(sampling.estimate(W7, hashed_sample(spark, sf, 1000), n_lineitem(spark, sf)), est=4)


query("sample_fixed")(lambda s, d: sampling.estimate(W1, sampling.draw_fixed(flatten(s, d, "w1"), 500), n_lineitem(s, d)))
query("sample_bernoulli")(lambda s, d: sampling.estimate(W1, sampling.draw_bernoulli(flatten(s, d, "w1"), 0.02), n_lineitem(s, d)))
query("sample_bias")(lambda s, d: sampling.bias(flatten(s, d, "w1"), W1, 200, range(20)))


_BY_CHANCE = "('0x' || substr(md5(" + _ROW_KEY + "), 1, 8))::BIGINT < 429496729"


@query("sample_bernoulli_hashed", f"WITH smp AS (SELECT l_suppkey AS supp, l_quantity_i AS qty FROM ({_NUMBERED}) WHERE {_BY_CHANCE}) " + sql.rounded(sql.scaled(W3, "smp", ROWS), {"est": 4}))
def sample_bernoulli_hashed(spark, sf):
    """Each row by the hash of its values, a tenth of them; scaled by the size that came out."""
    rows = sampling.draw_bernoulli_hashed(numbered(spark, sf), 0.1, SAMPLE_KEY).select(F.col("l_suppkey").alias("supp"), F.col("l_quantity_i").alias("qty"))
    return rounded(sampling.estimate(W3, rows, n_lineitem(spark, sf)), est=4)


@query("sample_blocks")
def sample_blocks(spark, sf):
    """A quarter of the files of a fact table written in 64; other files are not opened."""
    path = scratch(spark, "files")
    table(spark, sf, "lineitem").select("l_suppkey", "l_quantity").repartition(64).write.parquet(path)
    rows = sampling.draw_blocks(spark, path, 0.25).select(F.col("l_suppkey").alias("supp"), F.col("l_quantity").cast("int").alias("qty"))
    return sampling.estimate(W3, rows, n_lineitem(spark, sf))


_PARTS = "('0x' || substr(md5((l_orderkey % 64)::VARCHAR), 1, 8))::BIGINT < 1073741824"


@query("sample_partitions", f"WITH smp AS (SELECT l_suppkey AS supp, l_quantity::INTEGER AS qty FROM lineitem WHERE {_PARTS}) " + sql.rounded(sql.scaled(W3, "smp", ROWS), {"est": 4}))
def sample_partitions(spark, sf):
    """A quarter of the partitions of a fact table kept in 64; other folders are pruned."""
    path = scratch(spark, "parts")
    rows = table(spark, sf, "lineitem").select(F.col("l_suppkey").alias("supp"), F.col("l_quantity").cast("int").alias("qty"), (F.col("l_orderkey") % 64).alias("part"))
    rows.repartition("part").write.partitionBy("part").parquet(path)
    return rounded(sampling.estimate(W3, sampling.draw_partitions(spark.read.parquet(path), "part", 0.25), n_lineitem(spark, sf)), est=4)


PAIRS = CubeSpec((Dimension("value", ("value",)),))


@query("sample_projection_large", "WITH smp AS (SELECT id % 500000 AS value FROM range(1000000) AS r(id) ORDER BY md5(id::VARCHAR), id::VARCHAR LIMIT 1000) SELECT group_by, size * 1000.0::DOUBLE AS est, CASE WHEN group_by = '()' THEN 1 ELSE 500000 END::BIGINT AS actual FROM (" + sql.sizes(PAIRS, "smp") + ")")
def sample_projection_large(spark, sf):
    """A million rows of half a million values, each twice: the sample shows hardly any repeat, so it estimates nearly all rows."""
    rows = spark.range(1_000_000).select("id", (F.col("id") % 500_000).alias("value"))
    est = sampling.estimate(PAIRS, sampling.draw_hashed(rows, 1000, ("id",)).select("value"), 1_000_000)
    return est.select("group_by", "est", F.when(F.col("group_by") == "()", 1).otherwise(500_000).cast("long").alias("actual"))


# --- Probabilistic counting -----------------------------------------------------------------------------------------

_H = sql.number("concat_ws('|', 0, " + sql.tagged("l_partkey") + ")")
_Y32 = f"({_H} & {(1 << 32) - 1}::BIGINT)"


@query("pc_hash_md5", f"SELECT DISTINCT l_partkey AS k, {_H} AS value FROM lineitem")
def pc_hash_md5(spark, sf):
    return table(spark, sf, "lineitem").select(F.col("l_partkey").alias("k"), hashing.key_hash([F.col("l_partkey")], F.lit(0), "md5").alias("value")).distinct()


@query("pc_rho", f"SELECT DISTINCT l_partkey AS k, {sql.rho('l_partkey', 32)} AS value FROM lineitem")
def pc_rho(spark, sf):
    return table(spark, sf, "lineitem").select(F.col("l_partkey").alias("k"), bits.rho(F.col("l_partkey"), 32).alias("value")).distinct()


@query("pc_lowest_zero", f"SELECT DISTINCT l_partkey AS k, {sql.trailing('l_partkey')}::INTEGER AS value FROM lineitem")
def pc_lowest_zero(spark, sf):
    return table(spark, sf, "lineitem").select(F.col("l_partkey").alias("k"), bits.lowest_zero(F.col("l_partkey")).alias("value")).distinct()


_SINGLE = f"SELECT bit_or(1::BIGINT << {sql.rho(_Y32, 32)}) AS bits FROM lineitem"


@query("pc_single_partkey", f"SELECT round(pow(2.0, {sql.trailing('bits')}) / {bits.PHI}, 4) AS est, pow(2.0, {sql.trailing('bits')}) AS plain FROM ({_SINGLE})")
def pc_single(spark, sf):
    rows = table(spark, sf, "lineitem")
    one = sketch.count_single(rows, ["l_partkey"], family="md5").select(F.round("est", 4).alias("est"))
    return one.crossJoin(sketch.count_single(rows, ["l_partkey"], family="md5", bias_correct=False).select(F.col("est").alias("plain")))


_MULTI_H = sql.number("concat_ws('|', lot, " + sql.tagged("l_partkey") + ")")
_MULTI = f"SELECT lot, bit_or(1::BIGINT << {sql.rho(f'({_MULTI_H} & {(1 << 32) - 1}::BIGINT)', 32)}) AS bits FROM (SELECT DISTINCT l_partkey FROM lineitem), range(16) AS r(lot) GROUP BY lot"


@query("pc_multihash_partkey", f"SELECT round(pow(2.0, sum({sql.trailing('bits')}) / 16.0) / {bits.PHI}, 4) AS est FROM ({_MULTI})")
def pc_multihash(spark, sf):
    return sketch.count_multihash(table(spark, sf, "lineitem"), ["l_partkey"], m=16, family="md5").select(F.round("est", 4).alias("est"))


for _m in (1, 16, 61, 64, 256):
    _lots = f"SELECT h % {_m} AS lot, bit_or(1::BIGINT << {sql.rho(f'((h // {_m}) & {(1 << 32) - 1}::BIGINT)', 32)}) AS bits FROM (SELECT {_H} AS h FROM lineitem) GROUP BY 1"

    @query(f"pc_averaged_partkey_m{_m}", f"SELECT round(pow(2.0, sum({sql.trailing('bits')}) / {_m}.0) * {_m / bits.PHI!r}, 4) AS est FROM ({_lots})")
    def pc_averaged(spark, sf, m=_m):
        return sketch.count_averaged(table(spark, sf, "lineitem"), ["l_partkey"], m=m, family="md5").select(F.round("est", 4).alias("est"))


query("sketch_w1", _with("w1", sql.sketch(W1)))(lambda s, d: sketch.build(flatten(s, d, "w1"), W1, family="md5"))
query("sketch_est_w1", estimate_sql("w1"))(lambda s, d: rounded(sketch.estimate(flatten(s, d, "w1"), W1, family="md5"), est=3))
query("sketch_est_w1_m61", estimate_sql("w1", 61))(lambda s, d: rounded(sketch.estimate(flatten(s, d, "w1"), W1, 61, family="md5"), est=3))
query("sketch_est_w1_m256", estimate_sql("w1", 256))(lambda s, d: rounded(sketch.estimate(flatten(s, d, "w1"), W1, 256, family="md5"), est=3))
query("sketch_est_w3", estimate_sql("w3"))(lambda s, d: rounded(sketch.estimate(flatten(s, d, "w3"), W3, family="md5"), est=3))
query("sketch_distinct_w3", estimate_sql("w3"))(lambda s, d: rounded(sketch.read(sketch.build(flatten(s, d, "w3"), W3, family="md5", distinct_first=True), W3), est=3))
query("sketch_est_events", estimate_sql("w4"))(lambda s, d: rounded(sketch.estimate(flatten(s, d, "w4"), W4, family="md5"), est=3))
query("sketch_nulls_documents", estimate_sql("documents"))(lambda s, d: rounded(sketch.estimate(flatten(s, d, "documents"), W9_DOCUMENTS, family="md5"), est=3))
ONE = lattice.subset(W1, [("cust", "brand")])
query("sketch_one_groupby", estimate_sql("w1", combos=ONE))(lambda s, d: rounded(sketch.estimate(flatten(s, d, "w1"), W1, family="md5", combos=ONE), est=3))
query("sketch_est_w2_xxhash")(lambda s, d: accuracy.blowup(sketch.estimate(flatten(s, d, "w2"), W2), F.lit(n_lineitem(s, d))))
query("sketch_est_w1_xxhash")(lambda s, d: sketch.estimate(flatten(s, d, "w1"), W1))
query("sketch_est_hll_w1")(lambda s, d: sketch.estimate_hll(flatten(s, d, "w1"), W1))


@query("sketch_total_w1", f"SELECT round(sum(est), 2) AS cube_est, round(sum(est) / ({ROWS}), 6) AS blowup FROM ({_with('w1', sql.read(W1, sql.sketch(W1)))})")
def sketch_total(spark, sf):
    total = accuracy.blowup(sketch.estimate(flatten(spark, sf, "w1"), W1, family="md5"), F.lit(n_lineitem(spark, sf)))
    return total.select(F.round("cube_est", 2).alias("cube_est"), F.round("blowup", 6).alias("blowup"))


query("small_range_kappa", estimate_sql("w3", kappa=True))(lambda s, d: rounded(sketch.estimate(flatten(s, d, "w3"), W3, family="md5", small_range="kappa"), est=3))


@query("small_range_cap", f"WITH flat AS ({flat_sql('w3')}), stats AS ({sql.stats_domain(W3)}) SELECT gid, group_by, round(least(e.est, c.est), 3) AS est FROM ({sql.read(W3, sql.sketch(W3))}) e JOIN ({sql.analytic(W3, 'stats', ROWS, form='least(n, r)')}) c USING (gid, group_by)")
def small_range_cap(spark, sf):
    caps = analytic.upper_bound(spark, W3, _domain(spark, sf, "w3"), F.lit(n_lineitem(spark, sf))).select("gid", F.col("est").alias("cap"))
    return rounded(sketch.estimate(flatten(spark, sf, "w3"), W3, family="md5", small_range="cap", caps=caps), est=3)


# --- Loads and removals ---------------------------------------------------------------------------------------------


@query("sketch_merge_weeks", _with("w4", sql.sketch(W4)))
def sketch_merge_weeks(spark, sf):
    """A sketch for each week, all in one scan, merged: the sketch of all weeks."""
    return sketch.merge(sketch.build(flatten(spark, sf, "w4"), W4, family="md5", by=("week",)))


@query("sketch_incremental_events", estimate_sql("w4"))
def sketch_incremental(spark, sf):
    """All but the last week stored, loaded, and updated by the last week alone."""
    flat, path = flatten(spark, sf, "w4"), scratch(spark, "sketches")
    last = flat.agg(F.max("week")).first()[0]
    store.save(sketch.build(flat.where(F.col("week") < last), W4, family="md5"), path, "before")
    after = sketch.update(store.load(spark, path, "before"), flat.where(F.col("week") == last), W4, family="md5")
    return rounded(sketch.read(after, W4), est=3)


_SHIPPED = ", l_shipdate"


def w5(spark, sf) -> DataFrame:
    return flatten(spark, sf, "w1", keep=("l_shipdate",))


query("counters_w1", _with("w1", sql.counters(W1)))(lambda s, d: counters.build(flatten(s, d, "w1"), W1, family="md5"))


@query("counters_removed_w1", f"WITH flat AS ({flat_sql('w1', keep=_SHIPPED)} WHERE l_shipdate >= '1997-01-01') {sql.counters(W1)}")
def counters_removed(spark, sf):
    """Counters stored once, loaded, and taken down by the removed block alone."""
    flat, path = w5(spark, sf), scratch(spark, "counters")
    store.save(counters.build(flat, W1, family="md5"), path, "all")
    gone = counters.build(flat.where("l_shipdate < '1997-01-01'"), W1, family="md5")
    return counters.check(counters.remove(store.load(spark, path, "all"), gone))


@query("counters_estimate_after_removal", f"WITH flat AS MATERIALIZED ({flat_sql('w1', keep=_SHIPPED)} WHERE l_shipdate >= '1997-01-01') " + sql.rounded(sql.read(W1, sql.sketch(W1)), {"est": 3}))
def counters_estimate(spark, sf):
    return rounded(counters.estimate(counters_removed(spark, sf), W1), est=3)


@query("counters_profile", _with("w1", f"SELECT gid, bit, sum(hits)::BIGINT AS hits FROM ({sql.counters(W1)}) GROUP BY gid, bit"))
def counters_profile(spark, sf):
    return counters.profile(counters.build(flatten(spark, sf, "w1"), W1, family="md5"))


_RETAINED = f"WITH flat AS MATERIALIZED (SELECT * FROM ({flat_sql('w1', keep=_SHIPPED)}) WHERE date_trunc('week', l_shipdate) >= (SELECT date_trunc('week', max(l_shipdate)) FROM lineitem) - INTERVAL 448 DAY) "
_RETAINED += sql.rounded(sql.read(W1, sql.sketch(W1)), {"est": 3})


def _weekly(spark, sf) -> tuple[DataFrame, object]:
    flat = w5(spark, sf).withColumn("period", F.date_trunc("week", F.col("l_shipdate").cast("timestamp")))
    newest = flat.agg((F.max("period") - F.expr("INTERVAL 448 DAYS")).alias("c")).first().c
    return flat, newest


@query("retention_65_weeks", _RETAINED)
def retention(spark, sf):
    """Weekly counters, of which the last 65 weeks stay: their sum reads out as if the rest had never been."""
    flat, cutoff = _weekly(spark, sf)
    periods = counters.build(flat, W1, family="md5", by=("period",))
    return rounded(counters.estimate(counters.expire(periods, F.lit(cutoff)), W1), est=3)


@query("retention_union_weeks", _RETAINED)
def retention_union(spark, sf):
    """The same from weekly bitmaps alone, since whole weeks go."""
    flat, cutoff = _weekly(spark, sf)
    weekly = sketch.build(flat, W1, family="md5", by=("period",))
    return rounded(sketch.read(store.union_periods(weekly, cutoff), W1), est=3)


# --- Measures -------------------------------------------------------------------------------------------------------

_PAIR = f"SELECT e.gid, e.group_by, e.est, x.size, (e.est - x.size) / x.size AS rel_err FROM ({sql.read(W1, sql.sketch(W1))}) e JOIN ({sql.sizes(W1)}) x ON e.gid = x.gid"


def errors_w1(spark, sf) -> DataFrame:
    flat = flatten(spark, sf, "w1")
    return accuracy.relative_error(sketch.estimate(flat, W1, family="md5"), exact.by_expansion(flat, W1))


@query("err_relative_w1", _with("w1", f"SELECT gid, group_by, round(est, 3) AS est, size, round(rel_err, 6) AS rel_err FROM ({_PAIR})"))
def err_relative(spark, sf):
    return rounded(errors_w1(spark, sf), est=3, rel_err=6)


@query("err_combined_w1", _with("w1", f"SELECT round(sum(size * rel_err) / sum(size), 6) AS combined, round(max(abs(rel_err)), 6) AS largest FROM ({_PAIR})"))
def err_combined(spark, sf):
    return rounded(accuracy.combined_error(errors_w1(spark, sf)), combined=6, largest=6)


@query("err_sum_bound", _with("w1", f"SELECT abs(sum(size * rel_err) / sum(size)) <= max(abs(rel_err)) AS holds FROM ({_PAIR})"))
def err_sum_bound(spark, sf):
    return accuracy.check_sum_bound(errors_w1(spark, sf)).select("holds")


@query("blowup_w1", f"SELECT sum(size)::BIGINT AS cube_size, round(sum(size) / ({ROWS})::DOUBLE, 6) AS blowup FROM ({sql.exact('w1')})")
def blowup_w1(spark, sf):
    total = accuracy.blowup(exact.by_expansion(flatten(spark, sf, "w1"), W1), F.lit(n_lineitem(spark, sf)), "size")
    return total.select(F.col("cube_est").alias("cube_size"), F.round("blowup", 6).alias("blowup"))


@query("duplicate_ratio", f"SELECT gid, group_by, round(({ROWS}) / size::DOUBLE, 6) AS dup_ratio FROM ({sql.exact('w1')})")
def duplicate_ratio(spark, sf):
    return rounded(accuracy.duplicate_ratio(exact.by_expansion(flatten(spark, sf, "w1"), W1), F.lit(n_lineitem(spark, sf))), dup_ratio=6)


_COSTS = ", ".join(f"('{n}', {s.n_groupbys()})" for n, s in (("w1", W1), ("w2", W2), ("w3", W3)))


@query("cost_bitmap_bits", f"SELECT cube, c * 32 * 64::BIGINT AS bits FROM (VALUES {_COSTS}) AS t(cube, c)")
def cost_bitmap_bits(spark, sf):
    return literals(spark, [(n, accuracy.bitmap_bits(s, 64, 32)) for n, s in (("w1", W1), ("w2", W2), ("w3", W3))], "cube string, bits long")


@query("cost_counter_bits", f"SELECT cube, c * 32 * 64::BIGINT * 64 AS bits FROM (VALUES {_COSTS}) AS t(cube, c)")
def cost_counter_bits(spark, sf):
    return literals(spark, [(n, accuracy.counter_bits(s, 64, 32)) for n, s in (("w1", W1), ("w2", W2), ("w3", W3))], "cube string, bits long")


@query("cost_work_model", f"SELECT method, r::BIGINT AS rows_read, u::BIGINT AS updates FROM (SELECT ({ROWS}) AS n) c, LATERAL (VALUES ('analytic', 0, 12), ('sampling', 1000, 12000), ('probabilistic', n, n * 12), ('exact_by_groupby', n * 12, n * 12)) AS t(method, r, u)")
def cost_work_model(spark, sf):
    model = accuracy.work_model(W1, F.lit(n_lineitem(spark, sf)), 1000)
    return spark.range(1).select(F.inline(F.array(*(F.struct(F.lit(m).alias("method"), r.alias("rows_read"), u.alias("updates")) for m, r, u in model))))


_HELD = "SELECT 'bitmaps' AS store, count(*) AS rows, {0}::BIGINT AS formula_bits FROM ({1}) UNION ALL SELECT 'counters' AS store, count(*) AS rows, {2}::BIGINT AS formula_bits FROM ({3})"


@query("store_sizes", _with("w1", _HELD.format(accuracy.bitmap_bits(W1, 64, 32), sql.sketch(W1), accuracy.counter_bits(W1, 64, 32), sql.counters(W1))))
def store_sizes(spark, sf):
    """Rows that sketches and counters of W1 really hold, beside the formulas."""
    flat = flatten(spark, sf, "w1")
    held = [("bitmaps", sketch.build(flat, W1, family="md5"), accuracy.bitmap_bits(W1, 64, 32)), ("counters", counters.build(flat, W1, family="md5"), accuracy.counter_bits(W1, 64, 32))]
    return union(df.agg(F.count("*").alias("rows")).select(F.lit(k).alias("store"), "rows", F.lit(b).alias("formula_bits")) for k, df, b in held)


_WIDTHS = {"cust": 8, "cust_nation": 4, "cust_region": 4, "part": 8, "brand": 10}
_BYTES = ", ".join(f"({g.gid}, {8 + sum(_WIDTHS[c] for c in g.columns)})" for g in W1.groupbys())


@query("bytes_estimate", _with("w1", f"SELECT gid, group_by, round(est * width, 2) AS est_bytes FROM ({sql.read(W1, sql.sketch(W1))}) JOIN (VALUES {_BYTES}) AS w(gid, width) USING (gid)"))
def bytes_estimate(spark, sf):
    return rounded(accuracy.to_bytes(sketch.estimate(flatten(spark, sf, "w1"), W1, family="md5"), W1, _WIDTHS), est_bytes=2)


_FLAGS = "need_bound, may_scan, uniform, few_duplicates"


@query("advice_table", f"SELECT {_FLAGS}, CASE WHEN may_scan AND (need_bound OR NOT uniform) THEN 'sketch' WHEN uniform THEN 'analytic' WHEN few_duplicates THEN 'sampling' ELSE 'analytic' END AS method FROM " + ", ".join(f"(VALUES (TRUE), (FALSE)) AS {c[:2]}({c})" for c in _FLAGS.split(", ")))
def advice_table(spark, sf):
    flags = _FLAGS.split(", ")
    rows = spark.range(16).select(*(((F.shiftright("id", i) % 2) == 1).alias(c) for i, c in enumerate(flags)))
    return rows.withColumn("method", advice.recommend_column(*(F.col(c) for c in flags)))


@query("se_over_seeds")
def se_over_seeds(spark, sf):
    """Root mean square error of averaged bitmaps over forty hash seeds, in one scan, beside what theory expects."""
    path = scratch(spark, "keys")
    table(spark, sf, "orders").select("o_orderkey").distinct().write.parquet(path)
    keys = spark.read.parquet(path)
    seeded = keys.crossJoin(F.broadcast(spark.range(40).select(F.col("id").cast("int").alias("gid"))))
    n = keys.count()
    parts = []
    for m in (61, 64, 256):
        lot, y = hashing.lot_and_bits(F.col("h"), m, 32)
        hit = seeded.select("gid", hashing.non_negative(F.xxhash64("gid", "o_orderkey")).alias("h")).select("gid", lot.alias("lot"), bits.one_bit(bits.rho(y, 32)).alias("b"))
        zeros = hit.groupBy("gid", "lot").agg(F.bit_or("b").alias("b")).groupBy("gid").agg(F.sum(bits.lowest_zero(F.col("b"))).alias("z"))
        se = accuracy.empirical_se(zeros.select(sketch.read_out(F.col("z"), m).alias("est")), "est", F.lit(float(n)))
        parts.append(se.select(F.lit(m).alias("m"), "rms", "mean", "draws", F.lit(accuracy.predicted_se(m)).alias("predicted")))
    return union(parts)


# --- Comparisons under skew -----------------------------------------------------------------------------------------

SAMPLE_SIZES = (100, 500, 1000)
ESTIMATORS = ("analytic", *(f"sampling_{k}" for k in SAMPLE_SIZES), "probabilistic")


def report(workload: str, z: float, estimates: dict[str, DataFrame], actual: DataFrame, totals: DataFrame | None = None) -> DataFrame:
    """``workload, z, method, estimate, actual, normalised, rel_err``, a row for each method; ``totals`` has methods already summed."""
    est = union([*(df.agg(F.sum("est").alias("estimate")).select(F.lit(k).alias("method"), "estimate") for k, df in estimates.items()), *([totals] if totals else [])])
    both = est.crossJoin(F.broadcast(actual))  # one row
    return both.select(
        F.lit(workload).alias("workload"), F.lit(z).alias("z"), "method", F.round("estimate", 2).alias("estimate"), "actual",
        F.round(accuracy.normalised(F.col("estimate"), F.col("actual")), 4).alias("normalised"),
        F.round(F.try_divide(F.col("estimate") - F.col("actual"), F.col("actual")), 6).alias("rel_err"),
    )


def compare(spark, sf, name: str, skews) -> DataFrame:
    """Every estimator at every skew. The flat view of a skew is written once and read by each of them.

    Statistics and the sampled facts are the same at every skew and taken once. The facts are drawn in one order, so
    the smaller samples are the first rows of the largest, which alone is flattened and expanded. Statistics, samples and
    flat views do not wait for one another.
    """
    spec, n, drawn = SPECS[name], n_lineitem(spark, sf), scratch(spark, "sample")

    def counted():
        return literals(spark, [tuple(r) for r in _domain(spark, sf, name).collect()], "dim int, level int, n_distinct long")

    def draw():
        sampling.placed(hashed_sample(spark, sf, max(SAMPLE_SIZES)), SAMPLE_KEY).write.parquet(drawn)

    def sampled(z):
        small = scratch(spark, "flat-sample")
        flatten(spark, sf, name, z, keep=("place",), facts=spark.read.parquet(drawn)).write.parquet(small)
        found = sampling.estimate_nested(spec, spark.read.parquet(small), SAMPLE_SIZES, n)
        return found.select(F.concat(F.lit("sampling_"), F.col("size").cast("string")).alias("method"), "estimate")

    def whole(z):
        path = scratch(spark, "flat")
        flatten(spark, sf, name, z).write.parquet(path)
        flat = spark.read.parquet(path)
        return exact.by_expansion(flat, spec, wide=True, stored=True).agg(F.sum("size").alias("actual")), sketch.estimate(flat, spec, family="md5")

    with ThreadPoolExecutor(3) as pool:  # the flat views have a thread each time, so that they follow one another
        run = lambda f, *z: pool.submit(inheritable_thread_target(spark)(f), *z)
        stats, drawing, flats = run(counted), run(draw), [run(whole, z) for z in skews]
        drawing.result()
        samples = [run(sampled, z) for z in skews]
        parts = []
        for z, flat, sample in zip(skews, flats, samples):
            actual, est = flat.result()
            parts.append(report(name, z, {"analytic": analytic.estimate(spark, spec, stats.result(), F.lit(n)), "probabilistic": est}, actual, sample.result()))
    return union(parts)


def compare_sql(name: str, skews) -> str:
    spec, parts = SPECS[name], []
    ctes = [f"stats AS ({sql.stats_domain(spec)})"]
    for z in skews:
        ctes.append(f"flat{z} AS MATERIALIZED ({flat_sql(name, z)})")
        ctes += [sample_sql(name, k, z, f"smp{z}_{k}") for k in (100, 500, 1000)]
        by = {"analytic": sql.analytic(spec, "stats", ROWS), "probabilistic": sql.read(spec, sql.sketch(spec, f"flat{z}"))}
        by |= {f"sampling_{k}": sql.scaled(spec, f"smp{z}_{k}", ROWS) for k in (100, 500, 1000)}
        ctes.append(f"actual{z} AS MATERIALIZED (SELECT sum(size)::BIGINT AS actual FROM ({sql.sizes(spec, f'flat{z}')}))")
        parts += [f"SELECT '{name}' AS workload, {z} AS z, '{k}' AS method, sum(est) AS e, (SELECT actual FROM actual{z}) AS actual FROM ({by[k]})" for k in ESTIMATORS]
    return f"WITH {', '.join(ctes)} SELECT workload, z, method, round(e, 2) AS estimate, actual, round(e * 100 / actual, 4) AS normalised, round((e - actual) / actual, 6) AS rel_err FROM ({' UNION ALL '.join(parts)})"


for _name, _skews in (("w1", (0, 1, 2, 3)), ("w3", (0, 1, 2, 3)), ("w2", (2,))):
    query(f"compare_{_name}z", compare_sql(_name, _skews))(lambda s, d, n=_name, k=_skews: compare(s, d, n, k))
for _z in (0, 1, 3):  # beside compare_w2z, a query for each of the other skews of the large cube
    query(f"compare_w2z_{_z}", compare_sql("w2", (_z,)))(lambda s, d, z=_z: compare(s, d, "w2", (z,)))
query("err_normalised_w1z", f"SELECT method, z, normalised FROM ({compare_sql('w1', (0, 3))})")(lambda s, d: compare(s, d, "w1", (0, 3)).select("method", "z", "normalised"))


def synthetic(spark, schema: str, z: float) -> DataFrame:
    """All estimates of a synthetic schema at one Zipf skew, beside its actual size; rows are the same in any engine."""
    spec, sizes, n = SYNTHETIC[schema]
    path = scratch(spark, "fact")
    datagen.portable_fact(spark, spec, sizes, n, z).write.parquet(path)
    fact = spark.read.parquet(path)
    rows = [(i, k + 1, sizes[c]) for i, d in enumerate(spec.dims) for k, c in enumerate(d.levels)]
    by = {"analytic": analytic.estimate(spark, spec, literals(spark, rows, "dim int, level int, n_distinct long"), F.lit(n))}
    by |= {f"sampling_{k}": sampling.estimate(spec, sampling.draw_hashed(fact, k, ("id",)), n) for k in SAMPLE_SIZES}
    by["probabilistic"] = sketch.estimate(fact, spec, family="md5")
    return report(schema, float(z), by, exact.by_expansion(fact, spec, wide=True).agg(F.sum("size").alias("actual")))


def synthetic_sql(schema: str, skews) -> str:
    spec, sizes, n = SYNTHETIC[schema]
    stats = ", ".join(f"({i}, {k + 1}, {sizes[c]})" for i, d in enumerate(spec.dims) for k, c in enumerate(d.levels))
    ctes, parts = [f"stats AS (SELECT * FROM (VALUES {stats}) AS t(dim, level, n_distinct))"], []
    for i, z in enumerate(skews):
        fact = f"fact{i}"
        ctes += sql.portable_fact(spec, sizes, n, z, fact)
        ctes += [f"{fact}_smp_{k} AS MATERIALIZED ({sql.sampled(fact, k, ('id',))})" for k in SAMPLE_SIZES]
        ctes.append(f"{fact}_actual AS MATERIALIZED (SELECT sum(size)::BIGINT AS actual FROM ({sql.sizes(spec, fact)}))")
        by = {"analytic": sql.analytic(spec, "stats", str(n)), "probabilistic": sql.read(spec, sql.sketch(spec, fact))}
        by |= {f"sampling_{k}": sql.scaled(spec, f"{fact}_smp_{k}", str(n)) for k in SAMPLE_SIZES}
        parts += [f"SELECT '{schema}' AS workload, {float(z)}::DOUBLE AS z, '{k}' AS method, sum(est) AS e, (SELECT actual FROM {fact}_actual) AS actual FROM ({by[k]})" for k in ESTIMATORS]
    return f"WITH {', '.join(ctes)} SELECT workload, z, method, round(e, 2) AS estimate, actual, round(e * 100 / actual, 4) AS normalised, round((e - actual) / actual, 6) AS rel_err FROM ({' UNION ALL '.join(parts)})"


SKEWS = (0, 0.5, 1, 1.5, 2)
for _schema in ("schema1", "schema3"):
    query(f"figures_{_schema}", synthetic_sql(_schema, SKEWS))(lambda s, d, n=_schema: union(synthetic(s, n, z) for z in SKEWS))
for _z in SKEWS:  # the large cube has a query for each skew
    _key = f"figures_schema2_z{_z}".replace(".", "_")
    query(_key, synthetic_sql("schema2", (_z,)))(lambda s, d, z=_z: synthetic(s, "schema2", z))


# --- Numbers of bitmaps and ways of counting ------------------------------------------------------------------------

BITMAPS = (1, 16, 61, 64, 256)


def _ablation_sql(name: str, columns) -> str:
    spec = SPECS[name]
    parts = [f"SELECT 'averaged' AS variant, {m} AS m, round(sum(est), 2) AS cube_est FROM ({sql.read(spec, sql.sketch(spec, m=m), m)})" for m in BITMAPS]
    tagged = ", ".join(map(sql.tagged, columns))
    y = f"({sql.number(f"concat_ws('|', 0, {tagged})")} & {(1 << 32) - 1}::BIGINT)"
    parts.append(f"SELECT 'single' AS variant, 1 AS m, round(pow(2.0, {sql.trailing('bits')}) / {bits.PHI}, 2) AS cube_est FROM (SELECT bit_or(1::BIGINT << {sql.rho(y, 32)}) AS bits FROM flat)")
    h = sql.number(f"concat_ws('|', lot, {tagged})")
    lots = f"SELECT lot, bit_or(1::BIGINT << {sql.rho(f'({h} & {(1 << 32) - 1}::BIGINT)', 32)}) AS bits FROM (SELECT DISTINCT {', '.join(columns)} FROM flat), range(16) AS r(lot) GROUP BY lot"
    parts.append(f"SELECT 'multihash' AS variant, 16 AS m, round(pow(2.0, sum({sql.trailing('bits')}) / 16.0) / {bits.PHI}, 2) AS cube_est FROM ({lots})")
    return _with(name, " UNION ALL ".join(parts))


def ablation(spark, sf, name: str, columns) -> DataFrame:
    """The cube's estimate with each number of bitmaps; and the finest group-by counted by one bitmap and by many hashes."""
    spec, path = SPECS[name], scratch(spark, "flat")
    flatten(spark, sf, name).write.parquet(path)
    flat = spark.read.parquet(path)
    parts = [sketch.estimate(flat, spec, m, family="md5").agg(F.sum("est").alias("e")).select(F.lit("averaged").alias("variant"), F.lit(m).alias("m"), "e") for m in BITMAPS]
    parts.append(sketch.count_single(flat, columns, family="md5").select(F.lit("single").alias("variant"), F.lit(1).alias("m"), F.col("est").alias("e")))
    parts.append(sketch.count_multihash(flat, columns, 16, family="md5").select(F.lit("multihash").alias("variant"), F.lit(16).alias("m"), F.col("est").alias("e")))
    return union(parts).select("variant", "m", F.round("e", 2).alias("cube_est"))


for _name, _columns in (("w1", ("cust", "part")), ("w3", ("supp", "qty"))):
    query(f"ablation_{_name}", _ablation_sql(_name, _columns))(lambda s, d, n=_name, c=_columns: ablation(s, d, n, c))


# --- Hierarchies with two parents, and floating-point members -------------------------------------------------------

TWO_PARENTS = CubeSpec((PLACE, Dimension("part", ("part", "brand", "type"), {"part": ("brand", "type")})))
_TWO_SQL = f"SELECT f.*, p_type AS type FROM ({flat_sql('w1')}) f JOIN part ON p_partkey = f.part"


def two_parents(spark, sf) -> DataFrame:
    types = table(spark, sf, "part").select(F.col("p_partkey").alias("part"), F.col("p_type").alias("type"))
    return flatten(spark, sf, "w1", keep=()).join(types, "part")


@query("exact_alternatives", f"WITH flat AS MATERIALIZED ({_TWO_SQL}) " + " UNION ALL ".join(f"SELECT '{m}' AS way, * FROM ({sql.sizes(TWO_PARENTS)})" for m in ("expansion", "grouping_sets", "rollup")))
def exact_alternatives(spark, sf):
    """A part has a brand and a type, neither of which determines the other: all exact ways agree."""
    flat = two_parents(spark, sf)
    ways = {"expansion": exact.by_expansion, "grouping_sets": exact.by_grouping_sets, "rollup": exact.by_rollup}
    return union(f(flat, TWO_PARENTS).select(F.lit(k).alias("way"), "*") for k, f in ways.items())


STORED_TWO = lattice.subset(TWO_PARENTS, [("cust_nation", "brand"), ("cust_nation", "part"), ()])


@query("answer_alternatives", f"SELECT cust_region, type, sum(l_quantity)::BIGINT AS sum_m, count(*) AS n_rows FROM (SELECT f.*, p_type AS type FROM ({flat_sql('w1', keep=', l_quantity')}) f JOIN part ON p_partkey = f.part) GROUP BY ALL")
def answer_alternatives(spark, sf):
    """Answers by type must come from stored parts, though a stored brand is smaller."""
    types = table(spark, sf, "part").select(F.col("p_partkey").alias("part"), F.col("p_type").alias("type"))
    path = scratch(spark, "cube")
    materialize.build(_measured(spark, sf).join(types, "part"), TWO_PARENTS, "l_quantity", path, STORED_TWO)
    nation = table(spark, sf, "nation").select(F.col("n_nationkey").alias("cust_nation"), F.col("n_regionkey").alias("cust_region"))
    out = materialize.answer(spark, path, TWO_PARENTS, STORED_TWO, ["cust_region", "type"], {"cust_nation": nation, "part": types})
    return out.select("cust_region", "type", "sum_m", "n_rows")


DOUBLES = CubeSpec((Dimension("rate", ("rate", "rate_sign")), Dimension("line", ("line",))))
_RATE = "CASE l_linenumber % 5 WHEN 0 THEN 'zero' WHEN 1 THEN 'zero' WHEN 2 THEN 'nan' WHEN 3 THEN NULL ELSE (l_orderkey % 11)::VARCHAR END"
_DOUBLES_SQL = f"SELECT CASE WHEN rate = '0' THEN 'zero' ELSE rate END AS rate, CASE WHEN rate IS NULL THEN 'none' WHEN rate = 'nan' THEN 'nan' WHEN rate IN ('zero', '0') THEN 'zero' ELSE 'some' END AS rate_sign, line FROM (SELECT {_RATE} AS rate, l_suppkey AS line FROM lineitem)"


def doubles(spark, sf) -> DataFrame:
    """A dimension of doubles with both zeros, NaN and null."""
    rate = F.expr("CASE l_linenumber % 5 WHEN 0 THEN 0.0D WHEN 1 THEN -0.0D WHEN 2 THEN double('NaN') WHEN 3 THEN NULL ELSE double(l_orderkey % 11) END")
    rows = table(spark, sf, "lineitem").select(rate.alias("rate"), F.col("l_suppkey").alias("line"))
    sign = F.when(F.col("rate").isNull(), "none").when(F.isnan("rate"), "nan").when(F.col("rate") == 0, "zero").otherwise("some")
    return rows.select("rate", sign.alias("rate_sign"), "line")


@query("exact_doubles", f"WITH flat AS MATERIALIZED ({_DOUBLES_SQL}) " + " UNION ALL ".join(f"SELECT '{m}' AS way, * FROM ({sql.sizes(DOUBLES)})" for m in ("expansion", "groupby", "grouping_sets", "rollup", "wide")))
def exact_doubles(spark, sf):
    """Both zeros are one member, as are all NaNs, in whichever way the cube is sized."""
    flat = doubles(spark, sf)
    ways = {"groupby": exact.by_groupby, "expansion": exact.by_expansion, "grouping_sets": exact.by_grouping_sets, "rollup": exact.by_rollup, "wide": lambda f, s: exact.by_expansion(f, s, wide=True)}
    return union(f(flat, DOUBLES).select(F.lit(k).alias("way"), "*") for k, f in ways.items())


@query("sketch_doubles", f"WITH flat AS MATERIALIZED (SELECT CASE WHEN rate = 'zero' THEN '0.0' WHEN rate = 'nan' THEN 'NaN' WHEN rate IS NULL THEN NULL ELSE rate || '.0' END AS rate, rate_sign, line FROM ({_DOUBLES_SQL})) " + sql.rounded(sql.read(DOUBLES, sql.sketch(DOUBLES)), {"est": 3}))
def sketch_doubles(spark, sf):
    return rounded(sketch.estimate(doubles(spark, sf), DOUBLES, family="md5"), est=3)


# --- The cube itself ------------------------------------------------------------------------------------------------


def _cube_sql() -> str:
    parts = []
    for g in W1.groupbys():
        cols = ", ".join(c if c in g.columns else f"NULL AS {c}" for c in W1.columns)
        group = f" GROUP BY {', '.join(g.columns)}" if g.columns else ""
        parts.append(f"SELECT {g.gid} AS gid, {cols}, sum(l_quantity)::BIGINT AS sum_m, count(l_quantity) AS count_m, min(l_quantity)::BIGINT AS min_m, max(l_quantity)::BIGINT AS max_m, count(*) AS n_rows FROM flat{group}")
    return f"WITH flat AS MATERIALIZED ({flat_sql('w1', keep=', l_quantity::BIGINT AS l_quantity')}) " + " UNION ALL ".join(parts)


def _measured(spark, sf) -> DataFrame:
    return flatten(spark, sf, "w1", keep=("l_quantity",)).withColumn("l_quantity", F.col("l_quantity").cast("long"))


@query("cube_materialised_w1", _cube_sql())
def cube_materialised(spark, sf):
    path = scratch(spark, "cube")
    materialize.build(_measured(spark, sf), W1, "l_quantity", path)
    return spark.read.parquet(path).select("gid", *W1.columns, "sum_m", "count_m", "min_m", "max_m", "n_rows")


STORED = lattice.subset(W1, [("cust_nation", "part"), ("cust_nation", "brand"), ()])


def _answered(spark, sf, levels) -> DataFrame:
    path = scratch(spark, "cube")
    materialize.build(_measured(spark, sf), W1, "l_quantity", path, STORED)
    nation = table(spark, sf, "nation").select(F.col("n_nationkey").alias("cust_nation"), F.col("n_regionkey").alias("cust_region"))
    part = table(spark, sf, "part").select(F.col("p_partkey").alias("part"), F.col("p_brand").alias("brand"))
    out = materialize.answer(spark, path, W1, STORED, levels, {"cust_nation": nation, "part": part})
    return out.select(*levels, "sum_m", "count_m", "min_m", "max_m", "n_rows", F.round("avg_m", 6).alias("avg_m"))


def _answer_sql(levels) -> str:
    return f"SELECT {', '.join(levels)}, sum(l_quantity)::BIGINT AS sum_m, count(l_quantity) AS count_m, min(l_quantity)::BIGINT AS min_m, max(l_quantity)::BIGINT AS max_m, count(*) AS n_rows, round(avg(l_quantity), 6) AS avg_m FROM ({flat_sql('w1', keep=', l_quantity')}) GROUP BY ALL"


query("answer_exact_match", _answer_sql(["cust_nation", "brand"]))(lambda s, d: _answered(s, d, ["cust_nation", "brand"]))
query("answer_rolled_up", _answer_sql(["cust_region", "brand"]))(lambda s, d: _answered(s, d, ["cust_region", "brand"]))


def flagship(spark: SparkSession, sf: str) -> DataFrame:
    """Estimates of the whole cube in one scan beside actual sizes: ``gid, group_by, est, actual, rel_err``."""
    flat = flatten(spark, sf, "w1")
    both = accuracy.relative_error(sketch.estimate(flat, W1), exact.by_expansion(flat, W1))
    return both.select("gid", "group_by", "est", F.col("size").alias("actual"), "rel_err")
