"""URL verdicts from rules and from trust that travels over a host graph.

Everything here is DataFrame expressions. A rule is host/path with a verdict; it fits its host, all
subdomains, and paths that start with its path; the longest that fits wins. For other pages the host
decides: hosts with allowed pages are trusted seeds and hosts with blocked pages distrusted
ones, each by their number of such pages. Personalised PageRank runs from the trusted seeds
along links and from the distrusted ones against them. Edges are links between
hosts, counted, and each host's ties with its parent domain. A host whose distrust is above
``threshold`` of trust and distrust together is blocked, every other one allowed.

Links are counted for each pair of hosts before any shuffle meets a hub; ranks are written
tables every few rounds, so joins read plain exchanges that adaptive execution can split.

Defined results: null urls and urls without ``://`` have empty host and path, fit no rule and
are allowed; null html has no links; repeated rows get equal verdicts; an empty table stays empty;
further columns are ignored.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from vertimine.llm.textkit import drop, written

#: (verdict, host, path); fixed values
RULES = (("block", "com", "/en/"), ("allow", "example.com", "/en/7"), ("allow", "net", "/de/"), ("block", "example.net", "/de/8"), ("block", "org", "/es/"))
LITERAL_RULES = 1000
UPPER, LOWERED = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
DAMPING, TOLERANCE, WRITE_EVERY, THRESHOLD = 0.5, 1e-6, 5, 0.5
#: every round shrinks what is not settled by DAMPING at least, so after these less than TOLERANCE of the mass is open
ROUNDS = math.ceil(math.log(TOLERANCE) / math.log(DAMPING))
SPLIT = r"(?s)^.*?://([^/?#]*)([^?#]*)"


def host_of(url: Column) -> Column:
    return F.translate(F.coalesce(F.regexp_extract(url, SPLIT, 1), F.lit("")), UPPER, LOWERED)


def path_of(url: Column) -> Column:
    return F.coalesce(F.regexp_extract(url, SPLIT, 2), F.lit(""))


def suffixes(host: Column) -> Column:
    """The host and its parent domains."""
    labels = F.split(host, r"\.")
    return F.transform(F.sequence(F.lit(1), F.size(labels)), lambda i: F.array_join(F.slice(labels, i, F.size(labels) - i + 1), "."))


def with_rule(pages: DataFrame, rules=RULES) -> DataFrame:
    """Pages (page_id, url, host, path) with rule and ruled (its verdict)."""
    if len(rules) > LITERAL_RULES:
        return _with_joined_rule(pages, rules)
    kind = "array<struct<n:int,verdict:string,path:string,rule:string>>"
    by_host: dict[str, list] = {}
    for verdict, host, path in rules:
        by_host.setdefault(host, []).append(F.struct(F.lit(len(host + path)).alias("n"), F.lit(verdict).alias("verdict"), F.lit(path).alias("path"), F.lit(host + path).alias("rule")))
    if by_host:
        table = F.create_map(*[x for host, own in by_host.items() for x in (F.lit(host), F.array(*own))])
        found = F.flatten(F.transform(suffixes(F.col("host")), lambda s: F.coalesce(F.try_element_at(table, s), F.array().cast(kind))))
    else:
        found = F.array().cast(kind)
    best = F.array_max(F.filter(found, lambda r: F.col("path").startswith(r["path"])))
    return pages.withColumn("best", best).select("page_id", "url", "host", "path", F.col("best.rule").alias("rule"), F.col("best.verdict").alias("ruled"))


def _with_joined_rule(pages: DataFrame, rules) -> DataFrame:
    """The way for long lists: rules are joined by host suffix."""
    table = pages.sparkSession.createDataFrame([(h, p, v, len(h + p), h + p) for v, h, p in rules], "rule_host string, rule_path string, verdict string, n int, rule string")
    fits = pages.select("host", "path").distinct().withColumn("rule_host", F.explode(suffixes(F.col("host")))).join(table, "rule_host").where(F.col("path").startswith(F.col("rule_path")))
    best = fits.groupBy("host", "path").agg(F.max(F.struct("n", "verdict", "rule_path", "rule")).alias("best")).select(F.col("host").alias("h"), F.col("path").alias("p"), F.col("best.rule").alias("rule"), F.col("best.verdict").alias("ruled"))
    return pages.join(best, (F.col("host") == F.col("h")) & (F.col("path") == F.col("p")), "left").select("page_id", "url", "host", "path", "rule", "ruled")


def host_edges(pages: DataFrame, parent_ties: bool = True) -> DataFrame:
    """(src, dst, w): links between different hosts and, both ways, ties of hosts with their parent domains."""
    href = F.explode(F.regexp_extract_all(F.coalesce("html", F.lit("")), F.lit(r"(?i)href\s*=\s*[\"']?((?:[a-z][a-z0-9+.-]*:)?//[^\"'\s>]*)"), F.lit(1))).alias("href")
    links = pages.select(host_of(F.col("url")).alias("src"), href).select("src", host_of(F.when(F.col("href").startswith("//"), F.concat(F.lit("x:"), "href")).otherwise(F.col("href"))).alias("dst"))
    counted = links.where("src != dst and src != '' and dst != ''").groupBy("src", "dst").agg(F.count("*").cast("double").alias("w"))
    if not parent_ties:
        return counted
    hosts = pages.select(host_of(F.col("url")).alias("host")).where("host != ''").distinct()
    chain = hosts.select(F.filter(suffixes(F.col("host")), lambda s: F.instr(s, ".") > 0).alias("s")).select(F.explode(F.transform(F.sequence(F.lit(1), F.greatest(F.size("s") - 1, F.lit(1))), lambda i: F.struct(F.try_element_at("s", i).alias("a"), F.try_element_at("s", i + 1).alias("b")))).alias("e")).select("e.a", "e.b").where("b is not null").distinct()
    ties = chain.select(F.col("a").alias("src"), F.col("b").alias("dst"), F.lit(1.0).alias("w")).unionAll(chain.select("b", "a", F.lit(1.0)))
    return counted.unionAll(ties).groupBy("src", "dst").agg(F.sum("w").alias("w"))


def propagate(edges: DataFrame, seeds: DataFrame, rounds: int = ROUNDS) -> DataFrame:
    """(host, trust, distrust) from edges (src, dst, w) and seeds (kind, host, weight).

    What reaches a host without onward edges leaves the walk."""
    spark = edges.sparkSession
    both = edges.select(F.lit("trust").alias("kind"), "src", "dst", "w").unionAll(edges.select(F.lit("distrust"), "dst", "src", "w"))
    out = both.groupBy("kind", "src").agg(F.sum("w").alias("all"))
    steps = written(spark, both.join(out, ["kind", "src"]).select("kind", "src", "dst", (F.col("w") / F.col("all")).alias("p")))
    totals = seeds.groupBy("kind").agg(F.sum("weight").alias("all"))
    start = written(spark, seeds.join(F.broadcast(totals), "kind").select("kind", "host", (F.col("weight") / F.col("all")).alias("r")))
    home = start.select("kind", "host", (F.col("r") * F.lit(1 - DAMPING)).alias("r"))
    rank = at = start
    for k in range(1, rounds + 1):
        moved = rank.join(steps, (rank.kind == steps.kind) & (rank.host == steps.src)).select(rank.kind, F.col("dst").alias("host"), (F.col("r") * F.col("p") * F.lit(DAMPING)).alias("r"))
        rank = moved.unionAll(home).groupBy("kind", "host").agg(F.sum("r").alias("r"))
        if k % WRITE_EVERY == 0 or k == rounds:
            before, at = at, written(spark, rank, "ranks")
            rank = at
            drop(*(() if before is start else (before,)))
    return rank.groupBy("host").agg(F.coalesce(F.sum(F.when(F.col("kind") == "trust", F.col("r"))), F.lit(0.0)).alias("trust"), F.coalesce(F.sum(F.when(F.col("kind") == "distrust", F.col("r"))), F.lit(0.0)).alias("distrust"))


def judge(pages: DataFrame, rules=RULES, threshold: float = THRESHOLD) -> DataFrame:
    """page_id, host, path, rule, verdict, and the host's trust and distrust."""
    spark = pages.sparkSession
    pages = pages.select("page_id", F.col("url").cast("string").alias("url"), F.col("html").cast("string").alias("html"))
    ruled = with_rule(pages.select("page_id", "url", host_of(F.col("url")).alias("host"), path_of(F.col("url")).alias("path")), rules)
    seeds = ruled.where("ruled is not null and host != ''").groupBy(F.when(F.col("ruled") == "allow", "trust").otherwise("distrust").alias("kind"), "host").agg(F.count("*").cast("double").alias("weight"))
    ranks = propagate(host_edges(pages), seeds)
    hosts = written(spark, ranks.select(F.col("host").alias("h"), "trust", "distrust", (F.col("distrust") > F.lit(threshold) * (F.col("trust") + F.col("distrust")) + F.lit(1e-12)).alias("bad")))
    joined = ruled.join(hosts, ruled.host == hosts.h, "left")
    return joined.select("page_id", "host", "path", "rule", F.coalesce("ruled", F.when(F.col("bad"), "block").otherwise("allow")).alias("verdict"), F.round(F.coalesce("trust", F.lit(0.0)), 9).alias("trust"), F.round(F.coalesce("distrust", F.lit(0.0)), 9).alias("distrust"))


def op8_url_filters(spark, sf_dir: str) -> DataFrame:
    return judge(spark.read.parquet(f"{sf_dir}/pages.parquet")).drop("trust", "distrust")
