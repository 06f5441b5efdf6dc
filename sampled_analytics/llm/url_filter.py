"""URL filtering by rules and by trust that spreads over the graph of hosts, in SQL expressions only.

Rules settle the urls that they fit.  For the others, trust is a personalised PageRank from hosts with allowed
pages along links, and distrust one from hosts with blocked pages against the direction of links (who links to a bad host is
suspect).  A host whose distrust exceeds its trust by the given factor is blocked.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .shared import stash, unstash

#: verdict, rule; a rule is a host, then the start of a path.
Rule = tuple[str, str]
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
LINK = r"""(?i)(?:href|src|action)\s*=\s*["']?\s*((?:[a-z][a-z0-9+.-]*:)?//[^"'\s>]+)"""


def host_of(url: Column) -> Column:
    return F.translate(F.coalesce(F.regexp_extract(url, r"(?s)^.*?://([^/?#]*)", 1), F.lit("")), UPPER, LOWER)


def path_of(url: Column) -> Column:
    return F.coalesce(F.regexp_extract(url, r"(?s)^.*?://[^/?#]*([^?#]*)", 1), F.lit(""))


def split_rule(rule: str) -> tuple[str, str]:
    host, slash, path = rule.partition("/")
    return host, slash + path


_RULES = "array<struct<start:string,rule:string,verdict:string>>"


def _suffixes(host: Column) -> Column:
    """The host and every domain above it."""
    labels = F.split(host, r"\.")
    return F.transform(F.sequence(F.lit(1), F.size(labels)), lambda i: F.array_join(F.slice(labels, i, F.size(labels)), "."))


def _longest(found: Column, path: Column) -> Column:
    """Struct (rule, verdict) of the longest of an array of rules whose path the url's starts with, or null; of equal rules the first by verdict."""
    none = F.lit(None).cast("struct<rule:string,verdict:string>")
    longer = lambda a, r: a.isNull() | (F.length(r["rule"]) > F.length(a["rule"])) | ((r["rule"] == a["rule"]) & (r["verdict"] < a["verdict"]))
    fits = F.filter(found, lambda r: F.startswith(path, r["start"]))
    return F.reduce(fits, none, lambda a, r: F.when(longer(a, r), F.struct(r["rule"].alias("rule"), r["verdict"].alias("verdict"))).otherwise(a))


def matching_rule(host: Column, path: Column, rules: Sequence[Rule]) -> Column:
    """Struct (rule, verdict) of the longest rule that fits, or null; for lists short enough to be written in code.

    Rules are grouped by their host, and a url looks up each of its host's suffixes in one constant map, so the cost follows the number of
    labels in a host, not the number of rules.
    """
    by_host: dict[str, list[tuple[str, str, str]]] = {}
    for verdict, rule in rules:
        own, start = split_rule(rule)
        by_host.setdefault(own, []).append((start, rule, verdict))
    made = [x for own, found in by_host.items() for x in (F.lit(own), F.array(*(F.struct(F.lit(a).alias("start"), F.lit(b).alias("rule"), F.lit(c).alias("verdict")) for a, b, c in found)).cast(_RULES))]
    if not made:
        return F.lit(None).cast("struct<rule:string,verdict:string>")
    table = F.create_map(*made)
    return _longest(F.flatten(F.transform(_suffixes(host), lambda s: F.coalesce(F.try_element_at(table, s), F.array().cast(_RULES)))), path)


def _by_host(pages: DataFrame, hosts: DataFrame) -> DataFrame:
    """Left join of pages (host) with a table of one row per host (at).

    The key on the right is an expression that the optimizer does not know to be that table's own, so both sides are shuffled for the join and the
    adaptive skew join may split the pages of a host that has most of them.  Pages without a host join nothing.
    """
    turned = hosts.withColumn("at", F.reverse("at"))
    return pages.join(turned, F.when(F.col("host") != "", F.col("host")) == F.reverse("at"), "left").drop("at")


def _ruled(parsed: DataFrame, rules: Sequence[Rule] | DataFrame) -> DataFrame:
    """``parsed`` (host, path, ...) with rule and ruled, the verdict of the longest rule."""
    if not isinstance(rules, DataFrame):
        return parsed.withColumn("m", matching_rule(F.col("host"), F.col("path"), rules)).withColumns({"rule": F.col("m.rule"), "ruled": F.col("m.verdict")}).drop("m")
    own = F.regexp_extract("rule", r"(?s)^[^/]*", 0)
    listed = rules.where("rule is not null").select(own.alias("suffix"), F.struct(F.expr("substring(rule, length(regexp_extract(rule, '(?s)^[^/]*', 0)) + 1)").alias("start"), "rule", "verdict").alias("r")).distinct()
    above = parsed.select("host").where("host <> ''").distinct().select("host", F.explode(_suffixes(F.col("host"))).alias("suffix"))
    found = above.join(listed, "suffix").groupBy(F.col("host").alias("at")).agg(F.collect_list("r").cast(_RULES).alias("rules"))
    return _by_host(parsed, found).withColumn("m", _longest(F.col("rules"), F.col("path"))).withColumns({"rule": F.col("m.rule"), "ruled": F.col("m.verdict")}).drop("m", "rules")


def host_edges(pages: DataFrame, url_col: str = "url", html_col: str = "html") -> DataFrame:
    """Links between different hosts: src, dst, weight (number of links)."""
    links = F.regexp_extract_all(F.coalesce(F.col(html_col), F.lit("")), F.lit(LINK), F.lit(1))
    hosts = F.filter(F.transform(links, lambda u: host_of(F.concat(F.lit("x:"), F.regexp_replace(u, "^[^/]*", "")))), lambda h: h != "")
    found = pages.select(host_of(F.col(url_col)).alias("src"), F.explode(hosts).alias("dst")).where("src <> '' and src <> dst")
    return found.groupBy("src", "dst").agg(F.count("*").cast("double").alias("weight"))


def spread_rank(edges: DataFrame, seeds: DataFrame, damping: float = 0.85, rounds: int = 200, tolerance: float = 1e-6) -> DataFrame:
    """Personalised PageRank for several kinds at once.

    edges: kind, src, dst, weight; seeds: kind, host, weight.  Result: kind, host, score, each kind's scores summing to 1 if it has a seed.
    Mass at hosts without outgoing links returns to the seeds.  Every round is written to the shared folder.  Rounds go on until the scores of all
    kinds together move by less than ``tolerance``, fewer than 100 by default; an error says so if ``rounds`` are not enough.
    """
    total = seeds.groupBy("kind").agg(F.sum("weight").alias("total"))
    start = seeds.join(F.broadcast(total), "kind").select("kind", "host", (F.col("weight") / F.col("total")).alias("seed"))
    start = stash(start, "seeds")
    out = edges.groupBy("kind", "src").agg(F.sum("weight").alias("out"))
    steps = stash(edges.join(out, ["kind", "src"]).select("kind", "src", "dst", (F.col("weight") / F.col("out")).alias("share")), "steps")
    if steps.isEmpty():
        return start.select("kind", "host", F.col("seed").alias("score"))
    now = start.select("kind", "host", F.col("seed").alias("score"))
    for _ in range(rounds):
        moved = now.join(steps, (now["kind"] == steps["kind"]) & (now["host"] == steps["src"])).select(steps["kind"], F.col("dst").alias("host"), (F.col("score") * F.col("share") * damping).alias("score"))
        kept = moved.groupBy("kind", "host").agg(F.sum("score").alias("score"))
        lost = kept.groupBy("kind").agg((1 - F.sum("score")).alias("back"))  # a row for each kind
        back = start.join(F.broadcast(lost), "kind", "left").select("kind", "host", (F.col("seed") * F.coalesce("back", F.lit(1.0))).alias("score"))
        new = stash(kept.unionByName(back).groupBy("kind", "host").agg(F.sum("score").alias("score")), "ranks")
        moved_by = new.alias("a").join(now.alias("b"), ["kind", "host"], "full").agg(F.sum(F.abs(F.coalesce("a.score", F.lit(0.0)) - F.coalesce("b.score", F.lit(0.0))))).first()[0]
        unstash(now)
        now = new
        if moved_by is None or moved_by < tolerance:
            break
    else:
        raise RuntimeError("ranks did not settle")
    return now


def judge_urls(pages: DataFrame, rules: Sequence[Rule] | DataFrame, factor: float = 1.0, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> DataFrame:
    """Verdict on every url: ``id_col``, host, path, rule, verdict, trust, distrust.

    A rule's verdict holds where one fits, the longest winning.  Elsewhere a host is blocked when its distrust exceeds ``factor`` times its
    trust; hosts that neither reaches, and urls without a host, are allowed.  Null urls and urls without ``://`` have an empty host
    and path.  Repeated rows each get their row; null html has no links; an empty table gives an empty result.  ``rules`` is a short list or, for blocklists of any
    length, a table (verdict, rule) that is joined by host; among equal rules with both verdicts ``allow`` holds.
    """
    url = F.col(url_col)
    parsed = pages.select(F.col(id_col).alias("page"), host_of(url).alias("host"), path_of(url).alias("path"))
    ruled = _ruled(parsed, rules)
    kinds = F.when(F.col("ruled") == "allow", "trust").otherwise("distrust")
    seeds = ruled.where("ruled is not null and host <> ''").groupBy(kinds.alias("kind"), "host").agg(F.count("*").cast("double").alias("weight"))
    links = stash(host_edges(pages, url_col, html_col), "links")
    both = links.select(F.lit("trust").alias("kind"), "src", "dst", "weight").unionByName(links.select(F.lit("distrust").alias("kind"), F.col("dst").alias("src"), F.col("src").alias("dst"), "weight"))
    ranks = spread_rank(both, seeds)
    score = lambda kind: F.sum(F.when(F.col("kind") == kind, F.col("score")).otherwise(0.0))
    hosts = ranks.groupBy("host").agg(score("trust").alias("trust"), score("distrust").alias("distrust")).withColumnRenamed("host", "at")
    judged = F.when(F.col("distrust") > F.col("trust") * factor, "block").otherwise("allow")
    zero = lambda c: F.coalesce(c, F.lit(0.0)).alias(c)
    return _by_host(ruled, hosts).select(F.col("page").alias(id_col), "host", "path", "rule", F.coalesce("ruled", judged).alias("verdict"), zero("trust"), zero("distrust"))
