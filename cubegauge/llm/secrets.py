"""Secret scans over an incremental ledger of blobs, in DataFrame and SQL functions only.

Every version of every path is addressed by the SHA-256 of its content. Only blobs that a rule version has not seen
are scanned, each once however many paths hold it; findings are kept by blob and joined back to all paths.
"""

from __future__ import annotations

from typing import NamedTuple

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import joined_with_lookup, read_table, staged


class Rule(NamedTuple):
    kind: str
    pattern: str
    #: Group whose length decides (0: the whole match) and the least length.
    group: int
    least: int


#: The base rules, in their order.
RULES = (
    Rule("assign", r"""(?i:(password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", 2, 6),
    Rule("access", r"AKIA[A-Z0-9]+", 0, 20),
    Rule("hex", r"[0-9a-f]{24,}", 0, 24),
)
RULE_VERSION = "base-1"
SPANS = "array<struct<start: bigint, rank: int, kind: string, stop: bigint>>"


def match_spans(text: str, rule: Rule, rank: int) -> Column:
    """Leftmost non-overlapping matches of a rule as (start, rank, kind, stop), in code points.

    The stretches between matches and the matches themselves alternate, so their lengths give the positions.
    """
    p = rule.pattern.replace("\\", "\\\\").replace("'", "\\'")
    deciding = f"regexp_extract_all({text}, '{p}', {rule.group})"
    whole = f"regexp_extract_all({text}, '{p}', 0)"
    fold = (
        f"aggregate(arrays_zip({whole}, {deciding}, slice(split({text}, '{p}', -1), 1, size({whole}))), "
        f"named_struct('at', 0L, 'out', cast(array() as {SPANS})), "
        "(a, x) -> named_struct('at', a.at + length(x.`2`) + length(x.`0`), 'out', "
        f"if(length(x.`1`) < {rule.least}, a.out, concat(a.out, array(named_struct('start', a.at + length(x.`2`), 'rank', {rank}, 'kind', '{rule.kind}', 'stop', a.at + length(x.`2`) + length(x.`0`)))))), "
        "a -> a.out)"
    )
    return F.expr(f"case when {text} rlike '{p}' then {fold} else cast(array() as {SPANS}) end")


def _spans_text(spans: str) -> str:
    return f"array_join(transform({spans}, s -> concat(s.kind, ':', s.start, ':', s.stop)), ',')"


def scan(blobs: DataFrame) -> DataFrame:
    """``blobs(blob, text)`` to ``(blob, spans)``, spans in order of start and rule."""
    found = [match_spans("text", rule, i) for i, rule in enumerate(RULES)]
    return blobs.select("blob", F.array_sort(F.concat(*found)).alias("spans"))


def address(documents: DataFrame) -> DataFrame:
    """Content-address texts: ``blob`` is the SHA-256 of the UTF-8 text, null being the empty text."""
    return documents.select("doc_id", F.coalesce("text", F.lit("")).alias("text")).withColumn("blob", F.sha2("text", 256))


def empty_ledger(spark) -> DataFrame:
    return spark.createDataFrame([], f"blob string, rule_version string, spans {SPANS}")


def scan_unseen(documents: DataFrame, ledger: DataFrame | None = None, rule_version: str = RULE_VERSION) -> DataFrame:
    """Ledger rows ``(blob, rule_version, spans)`` for blobs that this rule version has not seen, clean ones too.

    Copies meet on the map side already (one text per blob and task is shuffled), so a text that makes up a third of
    all rows is neither moved nor scanned more than once per task.
    """
    blobs = address(documents).groupBy("blob").agg(F.first("text").alias("text"))
    if ledger is not None:
        blobs = blobs.join(ledger.where(F.col("rule_version") == rule_version).select("blob"), "blob", "left_anti")
    fresh = scan(blobs)
    return fresh.select("blob", F.lit(rule_version).alias("rule_version"), "spans")


def update_ledger(documents: DataFrame, ledger: DataFrame, rule_version: str = RULE_VERSION) -> DataFrame:
    return ledger.unionByName(scan_unseen(documents, ledger, rule_version))


def recorded_findings(documents: DataFrame, ledger: DataFrame | None = None, rule_version: str = RULE_VERSION) -> DataFrame:
    """Findings ``(blob, spans)`` from the ledger (an empty one, if none is given) once it knows all of ``documents``."""
    known = empty_ledger(documents.sparkSession) if ledger is None else ledger
    kept = staged(update_ledger(documents, known, rule_version), "ledger")
    return kept.where((F.col("rule_version") == rule_version) & (F.size("spans") > 0)).select("blob", "spans")


def _found_bytes() -> Column:
    """Bytes of a finding and its spans, each of which holds two numbers, a rank and a kind."""
    return F.lit(96) + F.size("spans") * 72


def find_secrets(documents: DataFrame, ledger: DataFrame | None = None, rule_version: str = RULE_VERSION) -> DataFrame:
    """``(doc_id, blob, spans)`` for every row of ``documents(doc_id, text)``.

    Repeated rows and equal texts get equal findings; null and empty texts have none; other columns are ignored.
    With a ledger, what it holds is reused and only the rest is scanned.
    """
    found = recorded_findings(documents, ledger, rule_version)
    paths = address(documents).select("doc_id", "blob")
    return joined_with_lookup(paths, found, ["blob"], "left", _found_bytes()).select("doc_id", "blob", F.coalesce("spans", F.expr(f"cast(array() as {SPANS})")).alias("spans"))


def redact_secrets(documents: DataFrame, mark: str = "[secret]") -> DataFrame:
    """``documents`` with every finding replaced by a mark; all rows and columns stay, ``n_chars`` follows the text.

    The input row travels as one struct, so that columns of any name stay apart from those used here.
    """
    found = recorded_findings(documents)
    rows = documents.select(F.struct("*").alias("row"), F.sha2(F.coalesce("text", F.lit("")), 256).alias("blob"))
    rows = joined_with_lookup(rows, found, ["blob"], "left", _found_bytes())
    pieces = (
        "aggregate(spans, named_struct('at', 0L, 'out', ''), (a, s) -> if(s.start >= a.at, "
        f"named_struct('at', s.stop, 'out', concat(a.out, substring(row.text, int(a.at + 1), int(s.start - a.at)), '{mark}')), "
        "named_struct('at', greatest(a.at, s.stop), 'out', a.out)), a -> concat(a.out, substring(row.text, int(a.at + 1))))"
    )
    rows = rows.select("row", "spans", F.when(F.col("spans").isNull(), F.col("row.text")).otherwise(F.expr(pieces)).alias("cleaned"))
    chars = F.when(F.col("spans").isNull(), F.col("row.n_chars")).otherwise(F.length("cleaned").cast("long")) if "n_chars" in documents.columns else None
    named = {"text": F.col("cleaned"), "n_chars": chars}
    return rows.select(*(named[c].alias(c) if c in named else F.col("row").getField(c).alias(c) for c in documents.columns))


def op8_blob_ledger_secrets(spark, sf_dir: str) -> DataFrame:
    found = find_secrets(read_table(spark, sf_dir, "documents"))
    count = lambda kind: F.expr(f"bigint(size(filter(spans, s -> s.kind = '{kind}')))").alias(f"n_{kind}")
    joined = F.expr(_spans_text("spans"))
    return found.select("doc_id", count("assign"), count("access"), count("hex"), F.sha2(joined, 256).alias("base_sha256"), joined.alias("spans"))


def _secrets_sql() -> str:
    """The stretches between matches and the matches alternate, so their lengths give places; in code points."""
    parts = []
    for rank, rule in enumerate(RULES):
        p = rule.pattern.replace("'", "''")
        parts.append(
            f"SELECT doc_id, {rank} AS rank, '{rule.kind}' AS kind, {rule.least} AS least, regexp_extract_all(text, '{p}', 0) AS m, "
            f"regexp_extract_all(text, '{p}', {rule.group}) AS g, regexp_split_to_array(text, '{p}') AS gaps FROM t"
        )
    lengths = "coalesce(list_sum(list_transform({0}, lambda x: length(x))), 0)"
    counts = ", ".join(f"count(kind) FILTER (WHERE kind = '{r.kind}') AS n_{r.kind}" for r in RULES)
    return f"""
WITH t AS (SELECT doc_id, coalesce(text, '') AS text FROM documents),
k AS ({' UNION ALL '.join(parts)}),
f AS (SELECT doc_id, rank, kind, least, m, g, gaps, unnest(range(1, len(m) + 1)) AS i FROM k WHERE len(m) > 0),
a AS (SELECT doc_id, rank, kind, {lengths.format('gaps[1:i]')} + {lengths.format('m[1:i - 1]')} AS s, length(m[i]) AS n FROM f WHERE length(g[i]) >= least),
j AS (SELECT doc_id, kind, rank, s, kind || ':' || s::BIGINT || ':' || (s + n)::BIGINT AS span FROM t LEFT JOIN a USING (doc_id)),
o AS (SELECT doc_id, {counts}, coalesce(string_agg(span, ',' ORDER BY s, rank), '') AS spans FROM j GROUP BY doc_id)
SELECT doc_id, {', '.join(f'n_{r.kind}' for r in RULES)}, sha256(spans) AS base_sha256, spans FROM o
"""


OP8_SQL = _secrets_sql()
