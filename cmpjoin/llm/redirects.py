"""URL rules with redirect equivalence.

A rule names a host and a path beginning; it fits the host and its subdomains, and the longest fitting rule decides (at equal length, allow).
Pages that redirect to each other or name a canonical address are aliases: connected components over those edges. A block
decision reaches every alias that has no rule of its own; an alias with an explicit allow keeps it.

All of it is DataFrame functions. Edges come from `<link rel=canonical>` and `<meta http-equiv=refresh>` in the pages and, if given, from a
table of redirects.

Defined cases: a null url, or one without "://", has empty host and path, fits no rule and is allowed; null html has no edges;
addresses are compared without scheme and fragment and with the host in lower case; relative addresses are resolved against the page; equal urls
get equal verdicts; an empty table gives no rows; other columns are not read.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .components import connected_components
from .shared import stage

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
PARTS = r"(?s)^.*?://([^/?#]*)([^?#]*)(\?[^#]*)?"


@dataclass(frozen=True)
class Rule:
    """host and path beginning as one string, like example.com/en/, and what it says."""

    text: str
    allow: bool

    @property
    def host(self) -> str:
        return self.text.partition("/")[0].lower()

    @property
    def path(self) -> str:
        return self.text[len(self.host) :]


#: Most rules that become one expression; more are joined on host suffixes.
EXPRESSION_RULES = 200


def url_part(url: Column, k: int) -> Column:
    return F.coalesce(F.regexp_extract(url, PARTS, k), F.lit(""))


def host_of(url: Column) -> Column:
    return F.translate(url_part(url, 1), UPPER, LOWER)


def path_of(url: Column) -> Column:
    return url_part(url, 2)


def address_of(url: Column) -> Column:
    """Host, path and query: what aliases are compared by. Null where the url has no host part."""
    return F.when(F.instr(url, "://") > 0, F.concat(host_of(url), path_of(url), url_part(url, 3)))


def with_rule(df: DataFrame, rules: list[Rule], host: str = "host", path: str = "path") -> DataFrame:
    """Adds rule (text or null) and rule_allows (boolean or null)."""
    if not rules:
        return df.withColumn("rule", F.lit(None).cast("string")).withColumn("rule_allows", F.lit(None).cast("boolean"))
    if len(rules) <= EXPRESSION_RULES:
        made = []
        for r in rules:
            fits = ((F.col(host) == r.host) | F.endswith(F.col(host), F.lit("." + r.host))) & F.startswith(F.col(path), F.lit(r.path))
            made.append(F.when(fits, F.struct(F.lit(len(r.text)).alias("n"), F.lit(r.allow).alias("allow"), F.lit(r.text).alias("text"))))
        best = F.greatest(*made) if len(made) > 1 else made[0]
        return df.withColumn("_best", best).withColumn("rule", F.col("_best.text")).withColumn("rule_allows", F.col("_best.allow")).drop("_best")
    spark = df.sparkSession
    known = spark.createDataFrame([(r.host, r.path, len(r.text), r.allow, r.text) for r in rules], "rule_host string, rule_path string, n int, allow boolean, text string")
    keyed = df.select(host, path).distinct()
    labels = F.split(F.col(host), r"\.")
    suffixes = F.transform(F.sequence(F.lit(1), F.size(labels)), lambda i: F.array_join(F.slice(labels, i, F.size(labels)), "."))
    hits = keyed.withColumn("rule_host", F.explode(suffixes)).join(known, "rule_host").where(F.startswith(F.col(path), F.col("rule_path")))
    best = hits.groupBy(host, path).agg(F.max(F.struct("n", "allow", "text")).alias("b")).select(host, path, F.col("b.text").alias("rule"), F.col("b.allow").alias("rule_allows"))
    return df.join(best, [host, path], "left")


def _resolved(target: Column, url: Column) -> Column:
    scheme = F.regexp_extract(url, r"(?s)^(.*?)://", 1)
    base = F.concat(scheme, F.lit("://"), host_of(url))
    folder = F.regexp_extract(path_of(url), r"(?s)^(.*/)", 1)
    return (
        F.when(F.instr(target, "://") > 0, target)
        .when(F.startswith(target, F.lit("//")), F.concat(scheme, F.lit(":"), target))
        .when(F.startswith(target, F.lit("/")), F.concat(base, target))
        .otherwise(F.concat(base, F.when(folder == "", F.lit("/")).otherwise(folder), target))
    )


def alias_edges(pages: DataFrame, url_col: str = "url", html_col: str = "html") -> DataFrame:
    """(a, b): addresses that a page's own markup makes equal."""
    quoted = r"""\s*=\s*["']?\s*([^"'>\s]+)"""
    tags = pages.select(F.col(url_col).alias("url"), F.explode(F.regexp_extract_all(F.col(html_col), F.lit(r"(?is)<(?:link|meta)\b[^>]*>"), F.lit(0))).alias("tag"))
    low = F.lower("tag")
    canonical = F.when(low.rlike(r"""^<link\b""") & low.rlike(r"""\brel\s*=\s*["']?\s*canonical\b"""), F.regexp_extract("tag", r"(?i)\bhref" + quoted, 1))
    refresh = F.when(low.rlike(r"""^<meta\b""") & low.rlike(r"""\bhttp-equiv\s*=\s*["']?\s*refresh\b"""), F.regexp_extract("tag", r"""(?i)\burl\s*=\s*["']?([^"'>\s]+)""", 1))
    target = F.regexp_replace(F.coalesce(canonical, refresh), "&amp;", "&")
    found = tags.select("url", target.alias("target")).where(F.col("target").isNotNull() & (F.col("target") != "") & (F.instr("url", "://") > 0))
    return found.select(address_of(F.col("url")).alias("a"), address_of(_resolved(F.col("target"), F.col("url"))).alias("b")).where("a is not null and b is not null and a <> b").distinct()


def judge(pages: DataFrame, rules: list[Rule], redirects: DataFrame | None = None, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> DataFrame:
    """Per page: page_id, host, path, rule, verdict (allow or block), address, component (null if it has no alias).

    redirects: optional (source, target) urls.
    """
    urls = pages.select(F.col(id_col).alias("page_id"), F.col(url_col).alias("url"))
    edges = alias_edges(pages, url_col, html_col)
    if redirects is not None:
        edges = edges.unionByName(redirects.select(address_of(F.col("source")).alias("a"), address_of(F.col("target")).alias("b")).where("a is not null and b is not null and a <> b"))
    edges = stage(edges, "alias-edges")
    judged = with_rule(urls.withColumn("host", host_of(F.col("url"))).withColumn("path", path_of(F.col("url"))).withColumn("address", address_of(F.col("url"))), rules)
    if edges.isEmpty():
        judged = judged.withColumn("component", F.lit(None).cast("string")).withColumn("spread", F.lit(None).cast("boolean"))
    else:
        nodes = stage(connected_components(edges), "alias-components")
        split = F.concat(F.lit("x://"), F.col("node"))
        ruled = with_rule(nodes.withColumn("host", host_of(split)).withColumn("path", path_of(split)), rules)
        blocked = ruled.groupBy("component").agg(F.max(F.coalesce(~F.col("rule_allows"), F.lit(False))).alias("spread"))
        alias = nodes.join(blocked, "component").select(F.col("node").alias("address"), "component", "spread")
        # pages without an address have no alias and stay out of the join, where they would all meet
        placed = judged.where("address is not null").join(alias, "address", "left")
        judged = placed.unionByName(judged.where("address is null").withColumn("component", F.lit(None).cast("string")).withColumn("spread", F.lit(None).cast("boolean")))
    verdict = F.when(F.coalesce("rule_allows", ~F.col("spread"), F.lit(True)), F.lit("allow")).otherwise(F.lit("block"))
    return judged.select("page_id", "host", "path", "rule", verdict.alias("verdict"), "address", "component")
