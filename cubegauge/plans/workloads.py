"""Workloads: cube declarations over the given tables, as flat views and as SQL of the same views."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..sources.datagen import skew_key
from ..sources.tables import literals, table
from .model import CubeSpec, Dimension

PLACE = Dimension("customer", ("cust", "cust_nation", "cust_region"))
PRODUCT = Dimension("part", ("part", "brand"))

W1 = CubeSpec((PLACE, PRODUCT))
W2 = CubeSpec((
    PRODUCT, Dimension("ordered", ("order_month", "order_year")), Dimension("quantity", ("qty", "qty_band")),
    PLACE, Dimension("supplier", ("supp", "supp_nation", "supp_region")),
))
W3 = CubeSpec((Dimension("supplier", ("supp",)), Dimension("quantity", ("qty",))))
W4 = CubeSpec((Dimension("user", ("user_id",)), Dimension("type", ("event_type",)), Dimension("time", ("day", "week"))))
W9_DOCUMENTS = CubeSpec(tuple(Dimension(x, (x,)) for x in ("source", "lang", "quality", "toxic", "len_band")))
W9_CONVERSATIONS = CubeSpec(tuple(Dimension(x, (x,)) for x in ("conv_id", "turn", "role")))
W9_PAGES = CubeSpec((Dimension("host", ("host", "domain")),))
W9_EMBEDDINGS = CubeSpec((Dimension("label", ("label",)),))
W9_BENCHMARK = CubeSpec((Dimension("len_band", ("len_band",)),))
EXAMPLE = CubeSpec((Dimension("product", ("product", "kind", "category")), Dimension("store", ("store", "region"))))
W7 = CubeSpec((Dimension("order", ("l_orderkey",)),))

#: Cardinalities of the three synthetic schemas.
SCHEMA1 = CubeSpec((Dimension("d0", ("d0", "d0_1", "d0_2")), Dimension("d1", ("d1", "d1_1"))))
SCHEMA1_SIZES = {"d0": 1000, "d0_1": 200, "d0_2": 50, "d1": 10_000, "d1_1": 500}
SCHEMA2 = CubeSpec((
    Dimension("d0", ("d0", "d0_1")), Dimension("d1", ("d1", "d1_1")), Dimension("d2", ("d2", "d2_1")),
    Dimension("d3", ("d3", "d3_1", "d3_2")), Dimension("d4", ("d4", "d4_1", "d4_2")),
))
SCHEMA2_SIZES = {
    "d0": 1000, "d0_1": 20, "d1": 100, "d1_1": 4, "d2": 2000, "d2_1": 50, "d3": 10_000, "d3_1": 500, "d3_2": 10,
    "d4": 750, "d4_1": 250, "d4_2": 25,
}
SCHEMA3 = CubeSpec((Dimension("d0", ("d0",)), Dimension("d1", ("d1",))))
SCHEMA3_SIZES = {"d0": 100, "d1": 100}
SYNTHETIC = {"schema1": (SCHEMA1, SCHEMA1_SIZES, 60_000), "schema2": (SCHEMA2, SCHEMA2_SIZES, 50_000), "schema3": (SCHEMA3, SCHEMA3_SIZES, 50_000)}

#: The worked examples: (product, store) cells with a value.
DENSE = [(p, s) for p in range(1, 4) for s in range(1, 6)]
SPREAD = [(4, 1), (5, 2), (6, 3), (7, 4), (8, 5), (4, 6), (5, 7), (6, 8), (6, 9), (1, 1), (2, 2), (3, 3), (1, 10), (2, 6), (3, 7)]
ONE_ROW = [(1, 7)]


def _remap_sql(key: str, dim: str, z: int) -> str:
    if not z:
        return key
    return f"(({' * '.join([key] * (z + 1))}) // ({' * '.join([f'(SELECT count(*) FROM {dim})'] * z)}))"


def flat_sql(name: str, z: int = 0, keep: str = "") -> str:
    """SELECT text (for DuckDB) of a workload's flat view at skew z; ``keep`` adds columns.

    With skew, the join of the facts is materialised before keys are computed from it, since DuckDB 2.0 may fail on
    expressions over dictionary-coded columns that a join hands on.
    """
    part, cust, supp = (_remap_sql(k, d, z) for k, d in (("l_partkey", "part"), ("o_custkey", "customer"), ("l_suppkey", "supplier")))
    facts = "lineitem JOIN orders ON l_orderkey = o_orderkey"
    if z:
        facts = f"(WITH lo AS MATERIALIZED (SELECT * FROM {facts}) SELECT * FROM lo) lo"
    star = f"""
 FROM {facts}
 JOIN customer ON c_custkey = {cust} JOIN nation cn ON c_nationkey = cn.n_nationkey
 JOIN part ON p_partkey = {part}"""
    texts = {
        "w1": f"SELECT c_custkey AS cust, cn.n_nationkey AS cust_nation, cn.n_regionkey AS cust_region, p_partkey AS part, p_brand AS brand{keep}{star}",
        "w2": f"""SELECT p_partkey AS part, p_brand AS brand, (year(o_orderdate) * 12 + month(o_orderdate))::INTEGER AS order_month,
 year(o_orderdate)::INTEGER AS order_year, l_quantity::INTEGER AS qty, ((l_quantity::INTEGER - 1) // 10)::INTEGER AS qty_band,
 c_custkey AS cust, cn.n_nationkey AS cust_nation, cn.n_regionkey AS cust_region,
 s_suppkey AS supp, sn.n_nationkey AS supp_nation, sn.n_regionkey AS supp_region{keep}{star}
 JOIN supplier ON s_suppkey = {supp} JOIN nation sn ON s_nationkey = sn.n_nationkey""",
        "w3": f"SELECT {supp} AS supp, l_quantity::INTEGER AS qty{keep} FROM lineitem",
        "w4": f"SELECT user_id, event_type AS event_type, strftime(ts, '%Y-%m-%d') AS day, strftime(date_trunc('week', ts), '%Y-%m-%d') AS week{keep} FROM events",
        "documents": f"SELECT source AS source, lang AS lang, quality, toxic, CASE WHEN n_chars < 500 THEN 'short' WHEN n_chars < 2000 THEN 'medium' ELSE 'long' END AS len_band{keep} FROM documents LEFT JOIN labels USING (doc_id)",
        "conversations": f"SELECT conv_id, turn, role AS role{keep} FROM conversations",
        "pages": f"SELECT host, regexp_extract(host || '/', '([a-z0-9]+\\.[a-z]+)/', 1) AS domain FROM (SELECT regexp_extract(url, '^https?://([^/]+)', 1) AS host{keep} FROM pages)",
        "embeddings": f"SELECT label{keep} FROM embeddings",
        "benchmark": f"SELECT length(text) < 200 AS len_band{keep} FROM benchmark",
        "w7": "SELECT l_orderkey FROM lineitem",
    }
    return texts[name]


SPECS = {
    "w1": W1, "w2": W2, "w3": W3, "w4": W4, "documents": W9_DOCUMENTS, "conversations": W9_CONVERSATIONS,
    "pages": W9_PAGES, "embeddings": W9_EMBEDDINGS, "benchmark": W9_BENCHMARK, "w7": W7,
}


def size_of(spark: SparkSession, sf_dir: str, name: str) -> int:
    return table(spark, sf_dir, name).count()  # from footers


def _remapped(spark: SparkSession, sf_dir: str, key: str, dim: str, z: int) -> Column:
    return skew_key(F.col(key), size_of(spark, sf_dir, dim), z) if z else F.col(key)


def flatten(spark: SparkSession, sf_dir: str, name: str, z: int = 0, keep: tuple[str, ...] = (), facts: DataFrame | None = None) -> DataFrame:
    """A workload's flat view: fact rows with the level columns; ``keep`` adds fact columns.

    Dimensions are joined once, and parents looked up after keys are skewed. ``facts`` stands in for the fact table of
    the star workloads, such as a sample of it: joins of keys with their dimension rows keep the number of rows.
    """
    lineitem = table(spark, sf_dir, "lineitem") if facts is None else facts
    t = lambda n: table(spark, sf_dir, n)
    if name in ("w1", "w2"):
        nation = t("nation").select("n_nationkey", "n_regionkey")
        customer = t("customer").join(nation, F.col("c_nationkey") == F.col("n_nationkey")).select(F.col("c_custkey").alias("cust"), F.col("n_nationkey").alias("cust_nation"), F.col("n_regionkey").alias("cust_region"))
        part = t("part").select(F.col("p_partkey").alias("part"), F.col("p_brand").alias("brand"))
        rows = lineitem.join(t("orders"), F.col("l_orderkey") == F.col("o_orderkey"))
        rows = rows.withColumn("_c", _remapped(spark, sf_dir, "o_custkey", "customer", z)).withColumn("_p", _remapped(spark, sf_dir, "l_partkey", "part", z))
        rows = rows.join(customer, F.col("_c") == F.col("cust")).join(part, F.col("_p") == F.col("part"))
        if name == "w1":
            return rows.select(*W1.columns, *keep)
        supplier = t("supplier").join(nation, F.col("s_nationkey") == F.col("n_nationkey")).select(F.col("s_suppkey").alias("supp"), F.col("n_nationkey").alias("supp_nation"), F.col("n_regionkey").alias("supp_region"))
        rows = rows.withColumn("_s", _remapped(spark, sf_dir, "l_suppkey", "supplier", z)).join(supplier, F.col("_s") == F.col("supp"))
        rows = rows.withColumns({
            "order_month": (F.year("o_orderdate") * 12 + F.month("o_orderdate")).cast("int"), "order_year": F.year("o_orderdate"),
            "qty": F.col("l_quantity").cast("int"), "qty_band": F.floor((F.col("l_quantity").cast("int") - 1) / 10).cast("int"),
        })
        return rows.select(*W2.columns, *keep)
    if name == "w3":
        return lineitem.select(_remapped(spark, sf_dir, "l_suppkey", "supplier", z).alias("supp"), F.col("l_quantity").cast("int").alias("qty"), *keep)
    if name == "w4":
        return t("events").select("user_id", "event_type", F.date_format("ts", "yyyy-MM-dd").alias("day"), F.date_format(F.date_trunc("week", "ts"), "yyyy-MM-dd").alias("week"), *keep)
    if name == "documents":
        band = F.when(F.col("n_chars") < 500, "short").when(F.col("n_chars") < 2000, "medium").otherwise("long")
        return t("documents").select("doc_id", "source", "lang", "n_chars", *keep).join(t("labels"), "doc_id", "left").select("source", "lang", "quality", "toxic", band.alias("len_band"), *keep)
    if name == "pages":
        host = F.regexp_extract("url", r"^https?://([^/]+)", 1)
        return t("pages").select(host.alias("host"), *keep).withColumn("domain", F.regexp_extract(F.concat("host", F.lit("/")), r"([a-z0-9]+\.[a-z]+)/", 1))
    if name == "benchmark":
        return t("benchmark").select((F.length("text") < 200).alias("len_band"), *keep)
    if name == "w7":
        return t("lineitem").select("l_orderkey")
    return t(name).select(*SPECS[name].columns, *keep)


def domain_tables(spark: SparkSession, sf_dir: str, name: str) -> dict[str, tuple[DataFrame, str]]:
    """Level to (table, column) for statistics from dimension tables."""
    t = lambda n: table(spark, sf_dir, n)
    nation = t("nation")
    found = {
        "cust": (t("customer"), "c_custkey"), "cust_nation": (nation, "n_nationkey"), "cust_region": (nation, "n_regionkey"),
        "part": (t("part"), "p_partkey"), "brand": (t("part"), "p_brand"), "supp": (t("supplier"), "s_suppkey"),
        "supp_nation": (nation, "n_nationkey"), "supp_region": (nation, "n_regionkey"),
        "order_month": (t("orders").select((F.year("o_orderdate") * 12 + F.month("o_orderdate")).alias("m")), "m"),
        "order_year": (t("orders").select(F.year("o_orderdate").alias("y")), "y"),
        "qty": (t("lineitem").select(F.col("l_quantity").cast("int").alias("q")), "q"),
        "qty_band": (t("lineitem").select(F.floor((F.col("l_quantity").cast("int") - 1) / 10).alias("q")), "q"),
    }
    return {c: found[c] for c in SPECS[name].columns}


DOMAIN_SQL = {
    "cust": "SELECT count(DISTINCT c_custkey) FROM customer", "cust_nation": "SELECT count(DISTINCT n_nationkey) FROM nation",
    "cust_region": "SELECT count(DISTINCT n_regionkey) FROM nation", "part": "SELECT count(DISTINCT p_partkey) FROM part",
    "brand": "SELECT count(DISTINCT p_brand) FROM part", "supp": "SELECT count(DISTINCT s_suppkey) FROM supplier",
    "supp_nation": "SELECT count(DISTINCT n_nationkey) FROM nation", "supp_region": "SELECT count(DISTINCT n_regionkey) FROM nation",
    "order_month": "SELECT count(DISTINCT year(o_orderdate) * 12 + month(o_orderdate)) FROM orders", "order_year": "SELECT count(DISTINCT year(o_orderdate)) FROM orders",
    "qty": "SELECT count(DISTINCT l_quantity::INTEGER) FROM lineitem", "qty_band": "SELECT count(DISTINCT (l_quantity::INTEGER - 1) // 10) FROM lineitem",
}


def example_flat(spark: SparkSession, cells: list[tuple[int, int]]) -> DataFrame:
    """The worked examples' rows with their hierarchies."""
    return literals(spark, cells, "product int, store int").select(
        "product", F.when(F.col("product") <= 3, "soap").otherwise("shampoo").alias("kind"), F.lit("hygiene").alias("category"),
        "store", F.when(F.col("store") <= 5, "california").otherwise("wisconsin").alias("region"),
    )


def example_sql(cells: list[tuple[int, int]]) -> str:
    values = ", ".join(f"({p}, {s})" for p, s in cells)
    return f"SELECT product, CASE WHEN product <= 3 THEN 'soap' ELSE 'shampoo' END AS kind, 'hygiene' AS category, store, CASE WHEN store <= 5 THEN 'california' ELSE 'wisconsin' END AS region FROM (VALUES {values}) AS t(product, store)"
