"""Surrounding operators on the given tables: what users of the estimators need around them, each with its SQL."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T


from ..operators import exact, sketch
from ..plans.model import orphans, violations
from ..plans.workloads import W1, W3, flat_sql, flatten
from ..sources.tables import literals, scratch, table
from . import sql

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}


def query(name: str, oracle: str | None = None):
    def register(f):
        QUERIES[name] = f
        if oracle:
            SQL[name] = oracle
        return f

    return register


TABLES = "lineitem orders customer supplier part nation region events documents labels pages conversations embeddings benchmark".split()


def plain(name: str, oracle: str, spark_sql: str | None = None) -> None:
    """A query that is SQL text in both engines; ``{table}`` stands for the file in Spark and the view in DuckDB."""
    text = spark_sql or oracle
    QUERIES[name] = lambda spark, sf: spark.sql(text.format(**{t: f"parquet.`{sf}/{t}.parquet`" for t in TABLES}))
    SQL[name] = oracle.format(**{t: t for t in TABLES})


T_ = table

# --- Scans and sinks ------------------------------------------------------------------------------------------------

query("scan_parquet_pruned", "SELECT l_partkey, l_suppkey FROM lineitem")(lambda s, d: T_(s, d, "lineitem").select("l_partkey", "l_suppkey"))
query("scan_pushdown", "SELECT l_orderkey, l_partkey FROM lineitem WHERE l_shipdate >= TIMESTAMP '1998-01-01' AND l_shipdate < TIMESTAMP '1998-02-01'")(
    lambda s, d: T_(s, d, "lineitem").where("l_shipdate >= TIMESTAMP_NTZ '1998-01-01' AND l_shipdate < TIMESTAMP_NTZ '1998-02-01'").select("l_orderkey", "l_partkey"))


def _roundtrip(kind: str):
    def run(spark, sf):
        df, path = T_(spark, sf, "nation"), scratch(spark, kind)
        writer = df.write.option("header", True) if kind == "csv" else df.write
        writer.format(kind).save(path)
        reader = spark.read.schema(df.schema)
        return (reader.option("header", True) if kind == "csv" else reader).format(kind).load(path)

    return run


for _kind in ("csv", "json", "orc"):
    query(f"scan_{_kind}_roundtrip", "SELECT * FROM nation")(_roundtrip(_kind))
query("scan_literals", "SELECT * FROM (VALUES (1, 'soap'), (4, 'shampoo')) AS t(product, kind)")(lambda s, d: literals(s, [(1, "soap"), (4, "shampoo")], "product int, kind string"))
query("scan_range", "SELECT range AS id FROM range(0, 1000, 7)")(lambda s, d: s.range(0, 1000, 7))


@query("sink_partitioned", f"SELECT part, n FROM (SELECT part, count(*) AS n FROM ({flat_sql('w1')}) GROUP BY part)")
def sink_partitioned(spark, sf):
    """Two group-bys written by gid; one read back through its folder alone."""
    flat, path = flatten(spark, sf, "w1"), scratch(spark, "cube")
    rows = flat.groupBy("part").agg(F.count("*").alias("n")).withColumn("gid", F.lit(1)).unionByName(
        flat.agg(F.count("*").alias("n")).select(F.lit(None).cast("long").alias("part"), "n", F.lit(0).alias("gid")))
    rows.write.partitionBy("gid").parquet(path)
    return spark.read.parquet(path).where("gid = 1").select("part", "n")


@query("sink_snapshot", f"WITH flat AS ({flat_sql('w3')}) {sql.sketch(W3)}")
def sink_snapshot(spark, sf):
    """A snapshot written twice is there once."""

    from ..sources import store

    path = scratch(spark, "snapshots")
    for _ in range(2):
        store.save(sketch.build(flatten(spark, sf, "w3"), W3, family="md5"), path, "s1")
    return store.load(spark, path, "s1")


# --- Projection, filter ---------------------------------------------------------------------------------------------

plain("proj_levels", "SELECT o_orderkey, CAST(year(o_orderdate) * 12 + month(o_orderdate) AS INTEGER) AS order_month, CAST(year(o_orderdate) AS INTEGER) AS order_year FROM {orders}")
plain("proj_case", "SELECT doc_id, CASE WHEN n_chars < 500 THEN 'short' WHEN n_chars < 2000 THEN 'medium' ELSE 'long' END AS band FROM {documents}")
plain("filter_slice", "SELECT p_partkey, p_brand FROM {part} WHERE p_brand = 'Brand#1'", None)
plain("filter_dice", "SELECT l_orderkey, l_suppkey, CAST(l_quantity AS INTEGER) AS qty FROM {lineitem} WHERE l_suppkey IN (1, 2, 3) AND (l_quantity BETWEEN 10 AND 20 OR l_quantity = 50)")
plain("filter_like", "SELECT p_partkey, p_name FROM {part} WHERE p_brand LIKE 'Brand#2%'")
plain("filter_null", "SELECT d.doc_id FROM {documents} d LEFT JOIN {labels} l ON d.doc_id = l.doc_id WHERE l.quality IS NULL")
plain("filter_nullsafe", "SELECT d.doc_id FROM {documents} d LEFT JOIN {labels} l ON d.doc_id = l.doc_id WHERE NOT (l.quality IS NOT DISTINCT FROM l.toxic)")

# --- Joins ----------------------------------------------------------------------------------------------------------

query("join_broadcast_star", f"SELECT cust_region, brand, count(*) AS n FROM ({flat_sql('w1')}) GROUP BY ALL")(lambda s, d: flatten(s, d, "w1").groupBy("cust_region", "brand").agg(F.count("*").alias("n")))
for _key, _hint in (("join_sort_merge", "merge"), ("join_shuffle_hash", "shuffle_hash")):
    query(_key, "SELECT o_orderpriority, count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1")(
        lambda s, d, h=_hint: T_(s, d, "lineitem").join(T_(s, d, "orders").hint(h), F.expr("l_orderkey = o_orderkey")).groupBy("o_orderpriority").agg(F.count("*").alias("n")))
plain("join_left", "SELECT d.doc_id, l.quality FROM {documents} d LEFT JOIN {labels} l ON d.doc_id = l.doc_id")
plain("join_right", "SELECT d.doc_id, l.quality FROM {labels} l RIGHT JOIN {documents} d ON d.doc_id = l.doc_id")
plain("join_full", "SELECT s_nationkey, c_nationkey, coalesce(n, 0) AS n, coalesce(m, 0) AS m FROM (SELECT s_nationkey, count(*) AS n FROM {supplier} GROUP BY s_nationkey) a FULL JOIN (SELECT c_nationkey, count(*) AS m FROM {customer} GROUP BY c_nationkey) b ON s_nationkey = c_nationkey")
plain("join_self_nation", "SELECT n_name, count(*) AS pairs FROM {customer} JOIN {supplier} ON c_nationkey = s_nationkey JOIN {nation} ON n_nationkey = c_nationkey GROUP BY n_name")
plain("join_semi_used", "SELECT p_partkey FROM {part} SEMI JOIN {lineitem} ON p_partkey = l_partkey", "SELECT p_partkey FROM {part} LEFT SEMI JOIN {lineitem} ON p_partkey = l_partkey")
plain("join_anti_unused", "SELECT p_partkey FROM {part} ANTI JOIN (SELECT l_partkey FROM {lineitem} WHERE l_quantity > 49) ON p_partkey = l_partkey", "SELECT p_partkey FROM {part} LEFT ANTI JOIN (SELECT l_partkey FROM {lineitem} WHERE l_quantity > 49) ON p_partkey = l_partkey")
plain("join_range_band", "SELECT band, count(*) AS n FROM {lineitem} JOIN (VALUES ('low', 1, 10), ('mid', 11, 30), ('high', 31, 50)) AS b(band, lo, hi) ON l_quantity >= lo AND l_quantity <= hi GROUP BY band")
plain("join_interval_week", "SELECT wk, count(*) AS n FROM {events} JOIN (VALUES (1, TIMESTAMP '2024-01-01', TIMESTAMP '2024-01-08'), (2, TIMESTAMP '2024-01-08', TIMESTAMP '2024-01-15')) AS w(wk, lo, hi) ON ts >= lo AND ts < hi GROUP BY wk")


@query("join_asof_snapshot", "WITH w AS (SELECT date_trunc('week', ts)::DATE AS wk, count(*) AS total FROM events GROUP BY 1), d AS (SELECT DISTINCT ts::DATE AS day FROM events) SELECT day::VARCHAR AS day, total FROM d ASOF JOIN w ON d.day >= w.wk")
def join_asof(spark, sf):
    """Latest weekly snapshot not after each day: days and snapshots sorted as one, the last total carried on."""
    ev = T_(spark, sf, "events").select("ts")
    weeks = ev.groupBy(F.to_date(F.date_trunc("week", "ts")).alias("day")).agg(F.count("*").alias("total")).withColumn("kind", F.lit(0))
    days = ev.select(F.to_date("ts").alias("day")).distinct().select("day", F.lit(None).cast("long").alias("total"), F.lit(1).alias("kind"))
    w = Window.orderBy("day", "kind").rowsBetween(Window.unboundedPreceding, 0)  # a row per day and week: calendar-sized
    return weeks.unionByName(days).withColumn("last", F.last("total", True).over(w)).where("kind = 1 and last is not null").select(F.col("day").cast("string").alias("day"), F.col("last").alias("total"))


plain("join_cross_lattice", "SELECT a, b FROM (VALUES ('all'), ('cust'), ('nation')) AS x(a), (VALUES ('all'), ('part')) AS y(b)", "SELECT a, b FROM VALUES ('all'), ('cust'), ('nation') AS x(a) CROSS JOIN VALUES ('all'), ('part') AS y(b)")

# --- Aggregates -----------------------------------------------------------------------------------------------------

plain("agg_basic", "SELECT l_partkey, CAST(sum(l_quantity) AS BIGINT) AS total, count(*) AS n, round(avg(l_quantity), 4) AS mean, CAST(min(l_quantity) AS BIGINT) AS lo, CAST(max(l_quantity) AS BIGINT) AS hi FROM {lineitem} GROUP BY l_partkey")
plain("agg_distinct", "SELECT count(DISTINCT l_partkey) AS parts FROM {lineitem}")
plain("agg_multi_distinct", "SELECT l_returnflag, count(DISTINCT l_partkey) AS parts, count(DISTINCT l_suppkey) AS supps, count(DISTINCT l_orderkey) AS orders FROM {lineitem} GROUP BY l_returnflag")
query("agg_approx_distinct")(lambda s, d: T_(s, d, "lineitem").agg(F.approx_count_distinct("l_partkey", 0.02).alias("parts")))
plain("agg_percentile", "SELECT l_returnflag, quantile_cont(l_quantity, 0.5) AS med, quantile_cont(l_quantity, 0.9) AS p90 FROM {lineitem} GROUP BY l_returnflag", "SELECT l_returnflag, percentile(l_quantity, 0.5) AS med, percentile(l_quantity, 0.9) AS p90 FROM {lineitem} GROUP BY l_returnflag")
query("agg_percentile_approx")(lambda s, d: T_(s, d, "lineitem").agg(F.percentile_approx("l_quantity", [0.5, 0.9]).alias("q")))
plain("agg_bitwise", "SELECT l_suppkey, bit_or(l_partkey) AS o, bit_and(l_partkey) AS a, bit_xor(l_partkey) AS x FROM {lineitem} GROUP BY l_suppkey")
plain("agg_stats", "SELECT round(stddev_samp(l_quantity), 4) AS sd, round(var_samp(l_quantity), 4) AS v, round(corr(l_quantity, l_extendedprice), 4) AS c, round(covar_pop(l_quantity, l_discount), 4) AS cv FROM {lineitem}")
plain("agg_filter", "SELECT o_orderpriority, count(*) FILTER (WHERE o_orderstatus = 'F') AS done, count(*) AS n FROM {orders} GROUP BY o_orderpriority")
plain("agg_having", "SELECT o_custkey, count(*) AS n FROM {orders} GROUP BY o_custkey HAVING count(*) > 10")
plain("agg_collect", "SELECT p_brand, list_sort(list(DISTINCT p_type)) AS kinds FROM {part} GROUP BY p_brand", "SELECT p_brand, sort_array(collect_set(p_type)) AS kinds FROM {part} GROUP BY p_brand")
plain("agg_max_by", "SELECT p_brand, max(p_partkey) AS newest, max_by(p_name, p_partkey) AS name FROM {part} GROUP BY p_brand")
plain("agg_mode", "SELECT o_orderpriority AS most, n FROM (SELECT o_orderpriority, count(*) AS n FROM {orders} GROUP BY o_orderpriority) ORDER BY n DESC, o_orderpriority LIMIT 1", "SELECT most, (SELECT count(*) FROM {orders} WHERE o_orderpriority = most) AS n FROM (SELECT mode() WITHIN GROUP (ORDER BY o_orderpriority) AS most FROM {orders})")
query("agg_pivot", "SELECT year(o_orderdate)::INTEGER AS y, count(*) FILTER (WHERE o_orderstatus = 'F') AS F, count(*) FILTER (WHERE o_orderstatus = 'O') AS O FROM orders GROUP BY 1")(
    lambda s, d: T_(s, d, "orders").groupBy(F.year("o_orderdate").alias("y")).pivot("o_orderstatus", ["F", "O"]).agg(F.count(F.lit(1))).fillna(0))
query("agg_unpivot", "SELECT s_suppkey, field, v FROM (SELECT s_suppkey, s_nationkey::BIGINT AS nation, s_suppkey % 7 AS lot FROM supplier) UNPIVOT (v FOR field IN (nation, lot))")(
    lambda s, d: T_(s, d, "supplier").select("s_suppkey", F.col("s_nationkey").cast("long").alias("nation"), (F.col("s_suppkey") % 7).alias("lot")).unpivot("s_suppkey", ["nation", "lot"], "field", "v"))
_SKEWED = flat_sql("w3", 3)


@query("agg_salted", f"SELECT supp, sum(qty)::BIGINT AS total FROM ({_SKEWED}) GROUP BY supp")
def agg_salted(spark, sf):
    """Two-stage sum of a skewed key, salted so that a hot key spreads over tasks."""
    flat = flatten(spark, sf, "w3", 3).withColumn("salt", F.pmod(F.xxhash64("qty"), F.lit(16)))
    return flat.groupBy("supp", "salt").agg(F.sum("qty").alias("t")).groupBy("supp").agg(F.sum("t").alias("total"))


# --- Grouping sets --------------------------------------------------------------------------------------------------

_FLAT1 = f"({flat_sql('w1')})"
query("cube_flat", f"SELECT cust_region, brand, count(*) AS n FROM {_FLAT1} GROUP BY CUBE (cust_region, brand)")(lambda s, d: flatten(s, d, "w1").cube("cust_region", "brand").agg(F.count("*").alias("n")))
query("rollup_geo", f"SELECT cust_region, cust_nation, count(*) AS n FROM {_FLAT1} GROUP BY ROLLUP (cust_region, cust_nation)")(lambda s, d: flatten(s, d, "w1").rollup("cust_region", "cust_nation").agg(F.count("*").alias("n")))
query("gsets_hier", f"SELECT cust_region, cust_nation, brand, count(*) AS n FROM {_FLAT1} GROUP BY GROUPING SETS ((cust_region, brand), (cust_nation), ())")(
    lambda s, d: flatten(s, d, "w1").groupingSets([[F.col("cust_region"), F.col("brand")], [F.col("cust_nation")], []], "cust_region", "cust_nation", "brand").agg(F.count("*").alias("n")))
query("grouping_flags", f"SELECT quality, toxic, grouping(quality)::INTEGER AS gq, grouping(toxic)::INTEGER AS gt, count(*) AS n FROM ({flat_sql('documents')}) GROUP BY CUBE (quality, toxic)")(
    lambda s, d: flatten(s, d, "documents").cube("quality", "toxic").agg(F.grouping("quality").cast("int").alias("gq"), F.grouping("toxic").cast("int").alias("gt"), F.count("*").alias("n")))

# --- Windows over group-by sizes (a row per group-by: as many as the declaration has) --------------------------------

_SIZES = f"({sql.exact('w1')})"


def sizes(spark, sf) -> DataFrame:
    return exact.by_expansion(flatten(spark, sf, "w1"), W1)


@query("win_rank_sizes", f"SELECT gid, rank() OVER w AS r, dense_rank() OVER w AS dr, row_number() OVER v AS rn, ntile(4) OVER v AS q, round(percent_rank() OVER w, 6) AS pr, round(cume_dist() OVER w, 6) AS cd FROM {_SIZES} WINDOW w AS (ORDER BY size DESC), v AS (ORDER BY size DESC, gid)")
def win_rank(spark, sf):
    w, v = Window.orderBy(F.desc("size")), Window.orderBy(F.desc("size"), "gid")
    return sizes(spark, sf).select("gid", F.rank().over(w).cast("long").alias("r"), F.dense_rank().over(w).cast("long").alias("dr"), F.row_number().over(v).cast("long").alias("rn"), F.ntile(4).over(v).cast("long").alias("q"), F.round(F.percent_rank().over(w), 6).alias("pr"), F.round(F.cume_dist().over(w), 6).alias("cd"))


@query("win_budget", f"SELECT gid, size, total FROM (SELECT gid, size, sum(size) OVER (ORDER BY size, gid ROWS UNBOUNDED PRECEDING)::BIGINT AS total FROM {_SIZES}) WHERE total <= 50000")
def win_budget(spark, sf):
    w = Window.orderBy("size", "gid").rowsBetween(Window.unboundedPreceding, 0)
    return sizes(spark, sf).select("gid", "size", F.sum("size").over(w).alias("total")).where("total <= 50000")


query("win_share", f"SELECT gid, round(size / sum(size) OVER (), 6) AS share FROM {_SIZES}")(lambda s, d: sizes(s, d).select("gid", F.round(F.col("size") / F.sum("size").over(Window.partitionBy()), 6).alias("share")))
_WEEKLY = "(SELECT CAST(date_trunc('week', ts) AS DATE) AS wk, count(*) AS n FROM {events} GROUP BY 1)"
_DAILY = "(SELECT CAST(ts AS DATE) AS day, count(*) AS n FROM {events} GROUP BY 1)"
plain("win_growth", f"SELECT CAST(wk AS VARCHAR) AS wk, n - lag(n) OVER (ORDER BY wk) AS up, lead(n) OVER (ORDER BY wk) AS nxt FROM {_WEEKLY}", f"SELECT CAST(wk AS STRING) AS wk, n - lag(n) OVER (ORDER BY wk) AS up, lead(n) OVER (ORDER BY wk) AS nxt FROM {_WEEKLY}")
plain("win_moving", f"SELECT CAST(day AS VARCHAR) AS day, round(avg(n) OVER (ORDER BY day ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 4) AS m FROM {_DAILY}", f"SELECT CAST(day AS STRING) AS day, round(avg(n) OVER (ORDER BY day ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 4) AS m FROM {_DAILY}")
plain("win_range_frame", f"SELECT CAST(day AS VARCHAR) AS day, CAST(sum(n) OVER (ORDER BY day RANGE BETWEEN INTERVAL 6 DAY PRECEDING AND CURRENT ROW) AS BIGINT) AS m FROM {_DAILY}", f"SELECT CAST(day AS STRING) AS day, sum(n) OVER (ORDER BY day RANGE BETWEEN INTERVAL 6 DAY PRECEDING AND CURRENT ROW) AS m FROM {_DAILY}")
_FRAME = "(PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)"
plain("win_first_last", f"SELECT event_id, first_value(event_type) OVER w AS f, last_value(event_type) OVER w AS l, nth_value(event_type, 2) OVER w AS s FROM {{events}} WINDOW w AS {_FRAME}")

# --- Sort, top-k, sets ----------------------------------------------------------------------------------------------

query("sort_multi", f"SELECT gid, size FROM {_SIZES}")(lambda s, d: sizes(s, d).select("gid", "size").orderBy(F.desc("size"), "gid"))
query("topk_groupbys", f"SELECT gid, size FROM {_SIZES} ORDER BY size DESC, gid LIMIT 5")(lambda s, d: sizes(s, d).select("gid", "size").orderBy(F.desc("size"), "gid").limit(5))
query("limit_offset", f"SELECT gid, size FROM {_SIZES} ORDER BY size DESC, gid LIMIT 3 OFFSET 2")(lambda s, d: sizes(s, d).select("gid", "size").orderBy(F.desc("size"), "gid").offset(2).limit(3))
plain("topk_per_group", "SELECT p_brand, p_partkey FROM (SELECT p_brand, p_partkey, row_number() OVER (PARTITION BY p_brand ORDER BY p_retailprice DESC, p_partkey) AS rn FROM {part}) WHERE rn <= 3")
_A, _B = ("SELECT l_partkey FROM {lineitem} WHERE l_shipdate " + c for c in ("< '1996-01-01'", ">= '1995-07-01' AND l_shipdate < '1997-01-01'"))
for _key, _op in (("set_union_all", "UNION ALL"), ("set_union", "UNION"), ("set_intersect", "INTERSECT"), ("set_intersect_all", "INTERSECT ALL"), ("set_except", "EXCEPT"), ("set_except_all", "EXCEPT ALL")):
    plain(_key, f"{_A} {_op} {_B}")
query("set_union_by_name", "SELECT s_suppkey AS key, s_nationkey AS nation FROM supplier UNION ALL SELECT c_custkey, c_nationkey FROM customer")(
    lambda s, d: T_(s, d, "supplier").selectExpr("s_suppkey key", "s_nationkey nation").unionByName(T_(s, d, "customer").selectExpr("c_nationkey nation", "c_custkey key")))

# --- Scalar functions -----------------------------------------------------------------------------------------------

plain("str_basic", "SELECT p_partkey, substr(p_brand, 7) AS num, lpad(CAST(p_size AS VARCHAR), 4, '0') AS padded, length(p_name) AS len, upper(p_type) AS up, concat_ws('-', p_brand, p_type) AS both FROM {part}", "SELECT p_partkey, substr(p_brand, 7) AS num, lpad(CAST(p_size AS STRING), 4, '0') AS padded, length(p_name) AS len, upper(p_type) AS up, concat_ws('-', p_brand, p_type) AS both FROM {part}")
query("str_regex", "SELECT page_id, regexp_extract(url, '^https?://([^/]+)', 1) AS host FROM pages")(lambda s, d: T_(s, d, "pages").select("page_id", F.regexp_extract("url", "^https?://([^/]+)", 1).alias("host")))
query("str_split", "SELECT page_id, len(string_split(url, '/'))::INTEGER AS n, string_split(url, '/')[3] AS host FROM pages")(lambda s, d: T_(s, d, "pages").select("page_id", F.size(F.split("url", "/")).alias("n"), F.element_at(F.split("url", "/"), 3).alias("host")))
plain("str_hash", "SELECT p_partkey, md5(p_name) AS h FROM {part}")
plain("date_parts", "SELECT o_orderkey, CAST(year(o_orderdate) AS INTEGER) AS y, CAST(quarter(o_orderdate) AS INTEGER) AS q, CAST(month(o_orderdate) AS INTEGER) AS m, CAST(dayofweek(o_orderdate) + 1 AS INTEGER) AS dow FROM {orders}", "SELECT o_orderkey, year(o_orderdate) AS y, quarter(o_orderdate) AS q, month(o_orderdate) AS m, dayofweek(o_orderdate) AS dow FROM {orders}")
plain("date_trunc", "SELECT CAST(CAST(date_trunc('month', l_shipdate) AS DATE) AS VARCHAR) AS mon, CAST(CAST(date_trunc('week', l_shipdate) AS DATE) AS VARCHAR) AS wk, count(*) AS n FROM {lineitem} GROUP BY 1, 2", "SELECT CAST(CAST(date_trunc('month', l_shipdate) AS DATE) AS STRING) AS mon, CAST(CAST(date_trunc('week', l_shipdate) AS DATE) AS STRING) AS wk, count(*) AS n FROM {lineitem} GROUP BY 1, 2")
plain("date_arith", "SELECT o_orderkey, CAST(date_diff('day', CAST(o_orderdate AS DATE), DATE '2002-01-01') AS INTEGER) AS age, CAST(CAST(CAST(o_orderdate AS DATE) + INTERVAL 3 MONTH AS DATE) AS VARCHAR) AS later FROM {orders}", "SELECT o_orderkey, datediff(DATE '2002-01-01', CAST(o_orderdate AS DATE)) AS age, CAST(add_months(CAST(o_orderdate AS DATE), 3) AS STRING) AS later FROM {orders}")
plain("math_basic", "SELECT l_orderkey, l_linenumber, l_partkey, round(l_extendedprice, 1) AS r, CAST(floor(l_extendedprice) AS BIGINT) AS f, CAST(ceil(l_extendedprice) AS BIGINT) AS c, abs(l_quantity - 25) AS a FROM {lineitem}")
plain("math_log", "SELECT l_partkey, round(ln(l_partkey + 1), 6) AS l, round(log2(l_partkey + 1), 6) AS b, round(pow(l_partkey, 0.5), 6) AS p FROM {lineitem}")
query("bit_ops", "SELECT l_partkey, bit_count(l_partkey)::INTEGER AS n, l_partkey << 3 AS up, l_partkey & 255 AS low, xor(l_partkey, -1::BIGINT) AS inv FROM lineitem")(
    lambda s, d: T_(s, d, "lineitem").select("l_partkey", F.bit_count("l_partkey").alias("n"), F.shiftleft("l_partkey", 3).alias("up"), F.col("l_partkey").bitwiseAND(255).alias("low"), F.bitwise_not("l_partkey").alias("inv")))
plain("decimal_sum", "SELECT l_returnflag, CAST(sum(CAST(l_extendedprice AS DECIMAL(12,2))) AS DECIMAL(22,2)) AS total FROM {lineitem} GROUP BY l_returnflag")
query("arr_levels", "SELECT n_nationkey, [n_nationkey, n_regionkey] AS levels FROM nation")(lambda s, d: T_(s, d, "nation").select("n_nationkey", F.array("n_nationkey", "n_regionkey").alias("levels")))
query("arr_hof", "SELECT vec_id, len(list_filter(embedding, lambda x: x > 0))::INTEGER AS pos, len(list_filter(embedding, lambda x: x > 0.5)) > 0 AS big FROM embeddings")(
    lambda s, d: T_(s, d, "embeddings").select("vec_id", F.size(F.filter("embedding", lambda x: x > 0)).alias("pos"), F.exists("embedding", lambda x: x > 0.5).alias("big")))
query("arr_explode", "SELECT vec_id, i::INTEGER AS i, round(e::DOUBLE, 4) AS e FROM (SELECT vec_id, unnest(embedding) AS e, unnest(range(len(embedding))) AS i FROM embeddings)")(
    lambda s, d: T_(s, d, "embeddings").select("vec_id", F.posexplode("embedding").alias("i", "e")).select("vec_id", "i", F.round(F.col("e").cast("double"), 4).alias("e")))
query("map_levels", "SELECT n_nationkey, n_name AS nation, n_regionkey::VARCHAR AS region FROM nation")(
    lambda s, d: T_(s, d, "nation").select("n_nationkey", F.map_from_arrays(F.array(F.lit("nation"), F.lit("region")), F.array("n_name", F.col("n_regionkey").cast("string"))).alias("m")).select("n_nationkey", F.element_at("m", "nation").alias("nation"), F.element_at("m", "region").alias("region")))
query("struct_key", f"SELECT count(*) AS n FROM (SELECT DISTINCT cust_nation, brand FROM {_FLAT1})")(lambda s, d: flatten(s, d, "w1").select(F.struct("cust_nation", "brand").alias("k")).distinct().agg(F.count("*").alias("n")))
query("json_props", "SELECT json_extract_string(props, '$.k') AS k, count(*) AS n FROM events GROUP BY 1")(lambda s, d: T_(s, d, "events").groupBy(F.get_json_object("props", "$.k").alias("k")).agg(F.count("*").alias("n")))
plain("sub_scalar", "SELECT l_returnflag, round(count(*) / (SELECT count(*) FROM {lineitem}), 6) AS share FROM {lineitem} GROUP BY l_returnflag")
plain("sub_exists", "SELECT p_partkey FROM {part} p WHERE EXISTS (SELECT 1 FROM {lineitem} WHERE l_partkey = p.p_partkey AND l_quantity = 50)")
plain("sub_in", "SELECT s_suppkey FROM {supplier} WHERE s_suppkey NOT IN (SELECT l_suppkey FROM {lineitem} WHERE l_quantity > 49 AND l_discount > 0.09)")
plain("cte_chain", "WITH a AS (SELECT l_partkey, count(*) AS n FROM {lineitem} GROUP BY l_partkey), b AS (SELECT n, count(*) AS parts FROM a GROUP BY n) SELECT n, parts FROM b")

# --- User-defined forms, held against the native ones ----------------------------------------------------------------

_RHO = f"SELECT DISTINCT l_partkey AS k, {sql.rho('l_partkey', 32)} AS value FROM lineitem"


def _rho_python(y: int) -> int:
    return min((y & -y).bit_length() - 1, 31) if y else 31


@query("udf_scalar", _RHO)
def udf_scalar(spark, sf):
    rho = F.udf(_rho_python, T.IntegerType())
    return T_(spark, sf, "lineitem").select(F.col("l_partkey").alias("k")).distinct().select("k", rho("k").alias("value"))


@query("udf_pandas", _RHO)
def udf_pandas(spark, sf):
    def rho(y):
        return y.map(_rho_python).astype("int32")

    return T_(spark, sf, "lineitem").select(F.col("l_partkey").alias("k")).distinct().select("k", F.pandas_udf(rho, T.IntegerType(), F.PandasUDFType.SCALAR)("k").alias("value"))


@query("udaf_bitmap", f"SELECT l_suppkey, bit_or(1::BIGINT << {sql.rho('l_partkey', 32)}) AS bits FROM lineitem GROUP BY l_suppkey")
def udaf_bitmap(spark, sf):
    """The bitmap as an Arrow-backed grouped function, per supplier and salt, then merged natively."""
    import pandas as pd

    def fill(pdf):
        out = 0
        for y in pdf["l_partkey"]:
            out |= 1 << _rho_python(int(y))
        return pd.DataFrame({"l_suppkey": pdf["l_suppkey"].iloc[:1], "bits": [out]})

    rows = T_(spark, sf, "lineitem").select("l_suppkey", "l_partkey").withColumn("salt", F.pmod(F.xxhash64("l_partkey"), F.lit(4)))
    parts = rows.groupBy("l_suppkey", "salt").applyInPandas(fill, "l_suppkey long, bits long")
    return parts.groupBy("l_suppkey").agg(F.bit_or("bits").alias("bits"))


@query("udtf_combinations", "SELECT a::INTEGER AS a, b::INTEGER AS b FROM range(4) AS x(a), range(3) AS y(b)")
def udtf_combinations(spark, sf):
    class Combinations:
        def eval(self, h1: int, h2: int):
            for a in range(h1 + 1):
                for b in range(h2 + 1):
                    yield a, b

    return F.udtf(Combinations, returnType="a int, b int")(F.lit(3), F.lit(2))


@query("sql_function_rho", _RHO)
def sql_function_rho(spark, sf):
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION lowest_one(y BIGINT) RETURNS INT RETURN least(bit_count(~y & (y - 1)), 31)")
    return T_(spark, sf, "lineitem").select(F.col("l_partkey").alias("k")).distinct().select("k", F.expr("lowest_one(k)").alias("value"))


# --- Checks of declarations -----------------------------------------------------------------------------------------

query("valid_fd_nation", "SELECT n_nationkey AS child, count(DISTINCT n_regionkey) AS parents FROM nation GROUP BY 1 HAVING count(DISTINCT n_regionkey) > 1")(lambda s, d: violations(T_(s, d, "nation"), "n_nationkey", "n_regionkey"))
query("invalid_fd_brand_type", "SELECT p_brand AS child, count(DISTINCT p_type) AS parents FROM part GROUP BY 1 HAVING count(DISTINCT p_type) > 1")(lambda s, d: violations(T_(s, d, "part"), "p_brand", "p_type"))
query("valid_orphans", "SELECT count(*) AS n FROM lineitem WHERE l_partkey IS NOT NULL AND l_partkey NOT IN (SELECT p_partkey FROM part)")(lambda s, d: orphans(T_(s, d, "lineitem"), "l_partkey", T_(s, d, "part"), "p_partkey").agg(F.count("*").alias("n")))
query("valid_join_rowcount", f"SELECT (SELECT count(*) FROM lineitem) AS fact, (SELECT count(*) FROM ({flat_sql('w1')})) AS flat")(lambda s, d: T_(s, d, "lineitem").agg(F.count("*").alias("fact")).crossJoin(F.broadcast(flatten(s, d, "w1").agg(F.count("*").alias("flat")))))


@query("scan_catalog_stats")
def scan_catalog_stats(spark, sf):
    """Column statistics that the catalog keeps, as the closed form's input."""
    from ..operators.analytic import catalog_stats
    from ..plans.model import CubeSpec, Dimension

    name = f"cubegauge_part_{uuid.uuid4().hex}"
    T_(spark, sf, "part").select("p_partkey", "p_brand").write.saveAsTable(name)
    try:
        spark.sql(f"ANALYZE TABLE {name} COMPUTE STATISTICS FOR COLUMNS p_partkey, p_brand")
        return catalog_stats(spark, CubeSpec((Dimension("part", ("part", "brand")),)), {"part": (name, "p_partkey"), "brand": (name, "p_brand")})
    finally:
        spark.sql(f"DROP TABLE IF EXISTS {name}")
