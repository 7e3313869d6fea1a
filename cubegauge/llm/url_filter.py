"""URL filters with redirect equivalence.

Rules decide what they fit. Pages that name another address as canonical, or refresh to it, form alias classes: the
connected components of those links. A page that no rule fits takes its class's decision: allow if any member is
explicitly allowed, else block if any member is blocked, else allow.
"""

from __future__ import annotations

import html as html_text
import re
from collections.abc import Iterator
from urllib.parse import urljoin

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import joined_with_lookup, map_arrow, read_table, staged
from .components import connected_components

#: Fixed values: (verdict, host suffix, path prefix).
RULES = (
    ("block", "com", "/en/"), ("allow", "example.com", "/en/7"), ("allow", "net", "/de/"),
    ("block", "example.net", "/de/8"), ("block", "org", "/es/"),
)
_TAG = re.compile(r"<(?:link|meta)\b[^>]*>", re.I)
_PART = re.compile(r"""([a-zA-Z-]+)\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s>]+))""")


def host_of(url: str | Column = "url") -> Column:
    rest = F.regexp_extract(url, r"^(?s:.*?)://([^/?#]*)", 1)
    return F.coalesce(F.translate(rest, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"), F.lit(""))


def path_of(url: str | Column = "url") -> Column:
    return F.coalesce(F.regexp_extract(url, r"^(?s:.*?)://[^/?#]*([^?#]*)", 1), F.lit(""))


def node_key(url: str | Column = "url") -> Column:
    """Two addresses are one node if they differ in scheme, host case or fragment only; null without ``://``."""
    query = F.regexp_extract(url, r"^(?s:.*?)://[^?#]*(\?[^#]*)", 1)
    return F.when(F.instr(url, "://") > 0, F.xxhash64(F.concat(host_of(url), path_of(url), F.coalesce(query, F.lit("")))))


def with_rules(pages: DataFrame, rules=RULES) -> DataFrame:
    """Add ``host``, ``path``, ``rule`` (the longest that fits, like ``net/de/``; else null) and ``ruled`` (its verdict).

    Rules of equal length are taken in order of their text; a rule given twice, once to allow, allows.
    """
    best = None
    for verdict, host, path in sorted(rules, key=lambda r: (len(r[1] + r[2]), r[1] + r[2], r[0] == "allow")):
        fits = ((F.col("host") == host) | F.col("host").endswith("." + host)) & F.col("path").startswith(path)
        one = F.struct(F.lit(host + path).alias("rule"), F.lit(verdict).alias("ruled"))
        best = F.when(fits, one) if best is None else F.when(fits, one).otherwise(best)
    # The last one wrapped is asked first: the longest.
    found = pages.withColumn("host", host_of()).withColumn("path", path_of())
    if best is None:
        return found.withColumn("rule", F.lit(None).cast("string")).withColumn("ruled", F.lit(None).cast("string"))
    return found.withColumn("_best", best).withColumn("rule", F.col("_best.rule")).withColumn("ruled", F.col("_best.ruled")).drop("_best")


def alias_targets(url: str, page: str) -> list[str]:
    """Addresses that a page names as canonical or refreshes to, made absolute."""
    out = []
    for tag in _TAG.findall(page):
        parts = {k.lower(): html_text.unescape(a or b or c) for k, a, b, c in _PART.findall(tag)}
        target = None
        if tag[1:5].lower() == "link" and "canonical" in parts.get("rel", "").lower().split():
            target = parts.get("href")
        elif tag[1:5].lower() == "meta" and parts.get("http-equiv", "").lower() == "refresh":
            found = re.search(r"url\s*=\s*['\"]?([^'\"]+)", parts.get("content", ""), re.I)
            target = found and found[1]
        if target:
            try:
                out.append(urljoin(url, target.strip()))
            except ValueError:
                continue
    return out


def _links(batches: Iterator) -> Iterator:
    import pyarrow as pa

    for b in batches:
        src, dst = [], []
        for url, page in zip(b.column(0).to_pylist(), b.column(1).to_pylist()):
            for target in alias_targets(url, page):
                src.append(url)
                dst.append(target)
        yield pa.RecordBatch.from_arrays([pa.array(src, pa.string()), pa.array(dst, pa.string())], names=["source", "target"])


def page_links(pages: DataFrame) -> DataFrame:
    """``(source, target)`` addresses of canonical links and refreshes; pages that cannot hold one stay in the JVM."""
    may = pages.where(F.col("html").rlike("(?i)canonical|refresh") & F.col("url").contains("://")).select("url", "html")
    return map_arrow(may, _links, "source string, target string")


def judge(pages: DataFrame, redirects: DataFrame | None = None, rules=RULES, default: str = "allow") -> DataFrame:
    """``(page_id, url, host, path, rule, verdict)`` for every row of ``pages(page_id, url, html)``.

    ``redirects(source, target)`` adds links known from elsewhere. A null url, or one without ``://``, has empty host
    and path, fits no rule, has no alias and gets the default; null html has no links; repeated rows are judged each.
    """
    links = page_links(pages)
    if redirects is not None:
        links = links.unionByName(redirects.select("source", "target"))
    ends = staged(links.select(node_key("source").alias("a"), node_key("target").alias("b"), F.col("source").alias("sa"), F.col("target").alias("sb")).where("a is not null and b is not null"), "alias-links")
    own = with_rules(pages.select("page_id", "url"), rules).withColumn("node", node_key())
    if ends.isEmpty():
        return own.select("page_id", "url", "host", "path", "rule", F.coalesce("ruled", F.lit(default)).alias("verdict"))
    classes = staged(connected_components(ends.select("a", "b")), "alias-classes")
    # Rules also decide addresses that no page of the table has, such as targets outside of it.
    named = ends.select(F.col("a").alias("node"), F.col("sa").alias("url")).union(ends.select("b", "sb"))
    ruled = with_rules(named, rules).where("ruled is not null").select("node", "ruled").distinct()
    decided = classes.join(ruled, "node").groupBy("component").agg(F.when(F.bool_or(F.col("ruled") == "allow"), "allow").otherwise("block").alias("by_class"))
    lookup = staged(classes.join(decided, "component").select("node", "by_class"), "alias-verdicts")
    full = joined_with_lookup(own, lookup, ["node"], "left", 32)
    return full.select("page_id", "url", "host", "path", "rule", F.coalesce("ruled", "by_class", F.lit(default)).alias("verdict"))


def op6_redirect_equivalence(spark, sf_dir: str) -> DataFrame:
    return judge(read_table(spark, sf_dir, "pages")).select("page_id", "host", "path", "rule", "verdict")


def _rules_sql(rules=RULES) -> str:
    ordered = sorted(rules, key=lambda r: (-len(r[1] + r[2]), r[1] + r[2], r[0] != "allow"))
    fits = [f"(host = '{h}' OR ends_with(host, '.{h}')) AND starts_with(path, '{p}')" for _, h, p in ordered]
    case = lambda values, rest: "CASE " + " ".join(f"WHEN {f} THEN '{v}'" for f, v in zip(fits, values)) + f" ELSE {rest} END"
    return f"{case([h + p for _, h, p in ordered], 'NULL')} AS rule, {case([v for v, _, _ in ordered], chr(39) + 'allow' + chr(39))} AS verdict"


# Rules and the default. Where pages hold links, classes of aliases decide too, which this does not state: it fails then.
OP6_SQL = f"""
WITH p AS (
  SELECT page_id, coalesce(translate(regexp_extract(url, '^(?s:.*?)://([^/?#]*)', 1), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '') AS host,
         coalesce(regexp_extract(url, '^(?s:.*?)://[^/?#]*([^?#]*)', 1), '') AS path,
         CASE WHEN contains(url, '://') AND regexp_matches(html, '(?i)<(link|meta)[^>]*(canonical|refresh)') THEN error('a page holds links') END AS linked
  FROM pages)
SELECT page_id, host, path, {_rules_sql()} FROM p WHERE linked IS NULL
"""
