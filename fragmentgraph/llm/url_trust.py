"""URL filtering by rules and by trust and distrust on the host graph.

A url is judged by the longest rule that fits its host (or a parent domain) and
the start of its path.  Urls without a rule are judged by their host:

* seeds: the share of a host's pages that a rule allows, and that a rule blocks;
* edges: host to host, from absolute and scheme-relative links and redirects in
  the pages; from a host to itself (relative links, its own pages); and between
  a host and its parent domain, both ways, since who runs a domain hands out its
  names;
* trust is a personalised PageRank from the allowed seeds along the edges,
  distrust one from the blocked seeds against them.  A host without other edges
  keeps its seed as its score;
* a host is blocked where distrust exceeds trust by ``threshold`` percent of the
  score of a host whose every page is blocked.

Scores are integers (units of 1e-9), so sums do not depend on their order.  A
round shrinks what is still missing by the damping; rounds go on until that is
below a thousandth.  Per host and per edge everything is summed before the
shuffle; a host that holds a third of all pages is one row of the graph, and
hosts with more than a thousandth of the pages (fewer than a thousand) get their
scores by broadcast.  Defined results: a null url or one without ``://`` has
empty host and path, no rule, and is allowed; null html has no links.
"""

from __future__ import annotations

import math
from string import ascii_lowercase, ascii_uppercase

from pyspark.sql import Column, DataFrame, functions as F

from ..storage import stash

UNIT = 1_000_000_000
#: Rules are compared inside one expression; longer lists are refused, not cut.
MAX_RULES = 1000


def host_of(url: Column) -> Column:
    rest = F.when(F.instr(url, "://") > 0, F.substr(url, F.instr(url, "://") + 3))
    host = F.regexp_extract(rest, "^[^/?#]*", 0)
    return F.coalesce(F.translate(host, ascii_uppercase, ascii_lowercase), F.lit(""))


def path_of(url: Column) -> Column:
    rest = F.when(F.instr(url, "://") > 0, F.substr(url, F.instr(url, "://") + 3))
    return F.coalesce(F.regexp_extract(F.regexp_replace(rest, "^[^/?#]*", ""), "^[^?#]*", 0), F.lit(""))


def rule_of(host: Column, path: Column, rules: list[tuple[str, str]]) -> Column:
    """The longest fitting rule as a struct (rule, verdict), or null."""
    if len(rules) > MAX_RULES:
        raise ValueError("too many rules for one expression")
    out = F.lit(None).cast("struct<rule:string,verdict:string>")
    for rule, verdict in sorted(rules, key=lambda r: (len(r[0]), r)):
        own, slash, rest = rule.partition("/")
        fits = ((host == own) | F.endswith(host, F.lit("." + own))) & F.startswith(path, F.lit(slash + rest))
        out = F.when(fits, F.struct(F.lit(rule).alias("rule"), F.lit(verdict).alias("verdict"))).otherwise(out)
    return out


#: Fixed patterns of link attributes and redirects in pages.
LINK = r"(?i)(?:href|src|action)\s*=\s*[\"']((?:[a-z][a-z0-9+.-]*:)?//[^\"'\s>]+)"
REDIRECT = r"(?i)content\s*=\s*[\"'][0-9]+\s*;\s*url\s*=\s*((?:[a-z][a-z0-9+.-]*:)?//[^\"'\s>]+)"


def host_edges(pages: DataFrame) -> DataFrame:
    """``src, dst``: distinct links between hosts, to themselves, and to and from parent domains."""
    own = host_of(F.col("url"))
    links = F.explode(F.concat(*[F.coalesce(F.regexp_extract_all("html", F.lit(x), 1), F.array().cast("array<string>")) for x in (LINK, REDIRECT)]))
    linked = pages.select(own.alias("src"), links.alias("link"))
    linked = linked.select("src", host_of(F.when(F.startswith("link", F.lit("//")), F.concat(F.lit("x:"), "link")).otherwise(F.col("link"))).alias("dst"))
    linked = linked.where("src <> '' and dst <> ''").distinct()
    hosts = pages.select(own.alias("host")).where("host <> ''").distinct().union(linked.select("dst")).distinct()
    # Each name above a host, down to two labels; numbers have none.
    labels = hosts.where("host rlike '[a-z]$'").select(F.split("host", r"\.").alias("part")).where(F.size("part") > 2)
    above = labels.select(F.explode(F.sequence(F.lit(1), F.size("part") - 2)).alias("k"), "part")
    name = lambda k: F.array_join(F.slice("part", k, F.size("part")), ".")
    above = above.select(name(F.col("k")).alias("src"), name(F.col("k") + 1).alias("dst")).distinct()
    return linked.union(hosts.select("host", "host")).union(above).union(above.select("dst", "src")).distinct()


def rounds_for(damping: int, rest: float = 0.001) -> int:
    """Rounds until at most ``rest`` of the seeds' mass can still move; ``damping`` in percent."""
    return math.ceil(math.log(rest) / math.log(damping / 100))


def propagate(seeds: DataFrame, edges: DataFrame, damping: int = 50) -> DataFrame:
    """``host, score`` from ``seeds(host, seed)`` over ``edges(src, dst)``; ``damping`` in percent."""
    degree = edges.groupBy("src").agg(F.count(F.lit(1)).alias("degree"))
    weighted = stash(edges.join(degree, "src"), "edges")
    seeds = stash(seeds.groupBy("host").agg(F.sum("seed").alias("seed")), "seeds")
    base = seeds.selectExpr("host", f"(seed * {100 - damping}) div 100 as got")
    score = seeds.withColumnRenamed("seed", "score")
    for k in range(rounds_for(damping)):
        sent = weighted.join(score.withColumnRenamed("host", "src"), "src").selectExpr("dst as host", f"(score * {damping}) div (100 * degree) as got")
        score = sent.union(base).groupBy("host").agg(F.sum("got").alias("score")).where("score > 0")
        if k % 4 == 3:
            score = stash(score, "score")
    return score


def judge_urls(pages: DataFrame, rules: list[tuple[str, str]], damping: int = 50, threshold: int = 50) -> DataFrame:
    """``page_id, host, path, rule, verdict, trust, distrust``; ``threshold`` in percent."""
    host, path = host_of(F.col("url")), path_of(F.col("url"))
    judged = pages.select("page_id", host.alias("host"), path.alias("path")).withColumn("hit", rule_of(F.col("host"), F.col("path"), rules))
    judged = stash(judged.select("page_id", "host", "path", F.col("hit.rule").alias("rule"), F.col("hit.verdict").alias("ruled")), "judged")
    hosts = judged.where("host <> ''").groupBy("host").agg(F.count(F.lit(1)).alias("n"), F.count_if(F.col("ruled") == "allow").alias("good"), F.count_if(F.col("ruled") == "block").alias("bad"))
    hosts = stash(hosts, "hosts")
    edges = stash(host_edges(pages), "links")
    share = lambda c: hosts.where(F.col(c) > 0).selectExpr("host", f"({c} * {UNIT}) div n as seed")
    trust = propagate(share("good"), edges, damping).withColumnRenamed("score", "trust")
    against = edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"))
    distrust = propagate(share("bad"), against, damping).withColumnRenamed("score", "distrust")
    total = hosts.agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0]
    scored = hosts.select("host", "n").join(trust, "host", "left").join(distrust, "host", "left")
    scored = stash(scored.select("host", "n", *[F.coalesce(c, F.lit(0)).alias(c) for c in ("trust", "distrust")]), "scored")
    hot, cold = scored.where(F.col("n") * 1000 > total).drop("n"), scored.where(F.col("n") * 1000 <= total).drop("n")
    out = judged.join(F.broadcast(hot), "host").unionByName(judged.join(F.broadcast(hot), "host", "left_anti").join(cold, "host", "left"), allowMissingColumns=True)
    out = out.withColumns({"trust": F.coalesce("trust", F.lit(0)), "distrust": F.coalesce("distrust", F.lit(0))})
    by_host = F.when(F.col("distrust") - F.col("trust") >= UNIT * threshold // 100, "block").otherwise("allow")
    return out.select("page_id", "host", "path", "rule", F.coalesce("ruled", by_host).alias("verdict"), "trust", "distrust")
