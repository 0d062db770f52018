"""URL filtering: host and path rules, and trust and distrust spread over the host link graph.

A rule judges every url of its host and subdomains under its path; the longest that fits wins. Hosts' judged pages are
seeds: personalised PageRank carries trust from allowed seeds along links, and distrust from blocked seeds against them
(who links to bad hosts is suspect). A url without a rule gets its host's verdict: block where distrust is at least
`ratio` times the trust earned from allowed pages. The half trust that pages without a rule carry of their own is shown
but has no say in that, for it would outweigh the distrust of nearly every host. DataFrame functions only.
"""

from __future__ import annotations

from collections.abc import Sequence
from typing import NamedTuple

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from lockscope.llm.exchange import use_checkpoints

DAMPING = 0.85
ROUNDS = 100  # a ceiling: at this damping the ranks move by less than the tolerance after 90
TOLERANCE = 1e-6
RATIO = 2.0
#: Rules up to this many stand in the plan as constants; more are joined to the distinct hosts.
INLINE_RULES = 200

_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


class Rule(NamedTuple):
    host: str
    path: str
    verdict: str  # allow or block


# The rules of the query.
RULES = (Rule("com", "/", "allow"), Rule("example.com", "/en/", "block"), Rule("www.example.com", "/en/", "allow"), Rule("net", "/es/", "block"), Rule("net", "/fr/", "block"))


def host_of(url: Column) -> Column:
    return F.translate(F.coalesce(F.regexp_extract(url, r"(?s)^.*?://([^/?#]*)", 1), F.lit("")), _UPPER, _LOWER)


def path_of(url: Column) -> Column:
    return F.coalesce(F.regexp_extract(url, r"(?s)^.*?://[^/?#]*([^?#]*)", 1), F.lit(""))


def _best(rules: Column, host: Column, path: Column) -> Column:
    """The longest of an array of rules (host, path, verdict) that fits; of equal ones, a block."""
    fits = lambda r: ((host == r["host"]) | F.endswith(host, F.concat(F.lit("."), r["host"]))) & F.startswith(path, r["path"])
    sized = lambda r: F.struct((F.length(r["host"]) + F.length(r["path"])).alias("size"), (r["verdict"] == "block").cast("int").alias("strict"), r["host"].alias("host"), r["path"].alias("path"), r["verdict"].alias("verdict"))
    return F.array_max(F.transform(F.filter(rules, fits), sized))


def with_rules(pages: DataFrame, rules: Sequence[Rule]) -> DataFrame:
    """pages (host, path, ...) with best: the rule that judges each, or null."""
    if not rules:
        return pages.withColumn("best", F.lit(None).cast("struct<size:int,strict:int,host:string,path:string,verdict:string>"))
    if len(rules) <= INLINE_RULES:
        table = F.array(*(F.struct(F.lit(r.host).alias("host"), F.lit(r.path).alias("path"), F.lit(r.verdict).alias("verdict")) for r in rules))
        return pages.withColumn("best", _best(table, F.col("host"), F.col("path")))
    spark = pages.sparkSession
    table = spark.createDataFrame([tuple(r) for r in rules], "rule_host string, rule_path string, verdict string")
    labels = F.split("host", r"\.")
    suffixes = F.transform(F.sequence(F.lit(1), F.size(labels)), lambda i: F.array_join(F.slice(labels, i, F.size(labels)), "."))
    hosts = pages.select("host").distinct().select("host", F.explode(suffixes).alias("rule_host")).join(table, "rule_host")
    hosts = hosts.groupBy("host").agg(F.collect_list(F.struct(F.col("rule_host").alias("host"), F.col("rule_path").alias("path"), "verdict")).alias("rules"))
    return pages.join(hosts, "host", "left").withColumn("best", _best(F.coalesce("rules", F.array().cast("array<struct<host:string,path:string,verdict:string>>")), F.col("host"), F.col("path"))).drop("rules")


def link_edges(pages: DataFrame) -> DataFrame:
    """(source, target, weight) of links that name a host, with a scheme or without, between different hosts; pages has host and html."""
    links = F.regexp_extract_all("html", F.lit(r"""(?i)href\s*=\s*["']?((?:[a-z][a-z0-9+.-]*:)?//[^"'\s>]+)"""), 1)
    found = pages.where(F.contains("html", F.lit("//"))).select(F.col("host").alias("source"), F.explode(links).alias("url"))
    found = found.select("source", host_of(F.when(F.startswith("url", F.lit("//")), F.concat(F.lit("http:"), "url")).otherwise(F.col("url"))).alias("target")).where("source <> target and source <> '' and target <> ''")
    return found.groupBy("source", "target").agg(F.count("*").alias("weight"))


def spread(edges: DataFrame, seeds: DataFrame, source: str, target: str, damping: float = DAMPING, rounds: int = ROUNDS, tolerance: float = TOLERANCE) -> DataFrame:
    """(host, rank): personalised PageRank from seeds (host, seed) along edges source -> target.

    The seeds are made to sum to 1. A host without out-links sends its rank back to the seeds by way of the damping loss;
    ranks are then those of the walk that ends there.
    """
    total = seeds.agg(F.sum("seed").alias("t")).first()["t"] or 0.0
    start = seeds.select("host", (F.col("seed") / F.lit(total) if total else F.lit(0.0)).alias("seed"))
    out = edges.groupBy(source).agg(F.sum("weight").alias("out"))
    steps = edges.join(out, source).select(F.col(source).alias("host"), F.col(target).alias("to"), (F.col("weight") / F.col("out")).alias("share")).checkpoint()
    ranks = start.select("host", F.col("seed").alias("rank"), "seed")
    for _ in range(rounds if steps.limit(1).count() else 0):
        came = steps.join(ranks, "host").groupBy(F.col("to").alias("host")).agg(F.sum(F.col("rank") * F.col("share")).alias("came"))
        new = ranks.join(came, "host", "full").select("host", F.coalesce("seed", F.lit(0.0)).alias("seed"), ((1 - damping) * F.coalesce("seed", F.lit(0.0)) + damping * F.coalesce("came", F.lit(0.0))).alias("rank"), F.coalesce("rank", F.lit(0.0)).alias("old")).checkpoint()
        moved = new.agg(F.sum(F.abs(F.col("rank") - F.col("old"))).alias("m")).first()["m"] or 0.0
        ranks = new.select("host", "rank", "seed")
        if moved < tolerance:
            break
    return ranks.select("host", "rank")


def judge(pages: DataFrame, rules: Sequence[Rule] = RULES, damping: float = DAMPING, ratio: float = RATIO, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> DataFrame:
    """A row for each input row: the id, host, path, rule (host + path, or null), verdict, trust, distrust.

    host: after the first :// up to /, ?, # or the end, A-Z lower-cased; path: on up to ? or #; both empty without ://
    and for null urls. Seeds are shares of a host's pages: of trust, those allowed and half of those no rule judges; of
    distrust, those blocked. trust and distrust are on the scale of the seeds. The verdict compares distrust with the
    trust that allowed pages alone give: a host that links to a blocked one and that no allowed one leads to is blocked. A host
    whose pages are all allowed passes no distrust on.
    A host that no seed reaches is allowed; so is the empty host. Repeated rows count as often
    as they come. Other columns are left out.
    """
    use_checkpoints(pages.sparkSession)
    rows = pages.select(F.col(id_col), host_of(F.col(url_col)).alias("host"), path_of(F.col(url_col)).alias("path"))
    ruled = with_rules(rows, rules)
    verdict = F.col("best.verdict")
    seeds = ruled.where("host <> ''").groupBy("host").agg(
        (F.sum(F.when(verdict == "allow", 1.0).when(verdict.isNull(), 0.5).otherwise(0.0)) / F.count("*")).alias("trust_seed"),
        (F.sum(F.when(verdict == "allow", 1.0).otherwise(0.0)) / F.count("*")).alias("allow_seed"),
        (F.sum(F.when(verdict == "block", 1.0).otherwise(0.0)) / F.count("*")).alias("distrust_seed"),
    ).checkpoint()
    edges = link_edges(pages.select(host_of(F.col(url_col)).alias("host"), F.col(html_col).cast("string").alias("html"))).checkpoint()
    scale = seeds.agg(F.sum("trust_seed").alias("t"), F.sum("distrust_seed").alias("d"), F.sum("allow_seed").alias("a")).first()
    # back to the scale of the seeds, so that they compare
    scaled = lambda name, seed, total, a, b: spread(edges, seeds.select("host", F.col(seed).alias("seed")), a, b, damping).select("host", (F.col("rank") * F.lit(total or 0.0)).alias(name))
    hosts = scaled("trust", "trust_seed", scale["t"], "source", "target").join(scaled("earned", "allow_seed", scale["a"], "source", "target"), "host", "full")
    edges = edges.join(seeds.where("allow_seed = 1").select(F.col("host").alias("target")), "target", "left_anti").checkpoint()
    hosts = hosts.join(scaled("distrust", "distrust_seed", scale["d"], "target", "source"), "host", "full")
    hosts = hosts.select("host", *(F.coalesce(c, F.lit(0.0)).alias(c) for c in ("trust", "earned", "distrust")))
    bad = (F.col("distrust") > 0) & (F.col("distrust") >= ratio * F.col("earned"))
    return ruled.join(hosts, "host", "left").select(
        id_col, "host", "path", F.concat("best.host", "best.path").alias("rule"),
        F.coalesce(verdict, F.when(bad, "block").otherwise("allow")).alias("verdict"),
        F.coalesce("trust", F.lit(0.0)).alias("trust"), F.coalesce("distrust", F.lit(0.0)).alias("distrust"),
    )
