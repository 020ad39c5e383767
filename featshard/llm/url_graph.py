"""Operator 9: URL rules, and trust and distrust propagated over the host graph."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from featshard.llm.common import stage

# The rules of the production query.
RULES = (("block", "com/en/"), ("allow", "example.com/en/7"), ("allow", "net/de/"), ("block", "example.net/de/8"), ("block", "org/es/"))


def _rest(url: Column) -> Column:
    return F.when(F.instr(url, "://") > 0, F.regexp_replace(url, r"(?s)^.*?://", "")).otherwise(F.lit(""))


def _ascii_lower(c: Column) -> Column:
    return F.translate(c, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def host_of(url: Column) -> Column:
    """After the first ``://`` up to ``/``, ``?``, ``#`` or the end, A-Z lower-cased; else empty."""
    return F.coalesce(_ascii_lower(F.regexp_extract(_rest(url), r"(?s)^([^/?#]*)", 1)), F.lit(""))


def path_of(url: Column) -> Column:
    return F.coalesce(F.regexp_extract(_rest(url), r"(?s)^[^/?#]*([^?#]*)", 1), F.lit(""))


def rule_of(host: Column, path: Column, rules=RULES) -> Column:
    """(verdict, rule) of the longest rule that fits, or null. A rule is a host and a path prefix; it
    fits its host and all subdomains."""
    found = F.lit(None).cast("struct<verdict:string,rule:string>")
    for verdict, rule in sorted(rules, key=lambda r: len(r[1])):
        h, slash, p = rule.partition("/")
        fits = ((host == h) | host.endswith("." + h)) & path.startswith(slash + p)
        found = F.when(fits, F.struct(F.lit(verdict).alias("verdict"), F.lit(rule).alias("rule"))).otherwise(found)
    return found


def host_edges(pages: DataFrame) -> DataFrame:
    """(src, dst, n): links between different hosts, counted. Links are absolute or
    protocol-relative href attributes; relative ones stay on their host."""
    link = F.explode(F.expr(r"""regexp_extract_all(coalesce(html, ''), '(?i)href\\s*=\\s*["\']?\\s*((?:[a-z][a-z0-9+.-]*:)?//[^"\'\\s>]+)', 1)"""))
    pairs = pages.select(F.col("host").alias("src"), link.alias("link"))
    full = F.when(F.col("link").startswith("//"), F.concat(F.lit("x:"), F.col("link"))).otherwise(F.col("link"))
    return pairs.select("src", host_of(full).alias("dst")).where("src <> '' and dst <> '' and src <> dst").groupBy("src", "dst").agg(F.count(F.lit(1)).alias("n"))


def personalised_rank(spark: SparkSession, edges: DataFrame, seeds: DataFrame, damping: float = 0.85, tolerance: float = 1e-6, hub_links: int = 100_000) -> DataFrame:
    """(host, rank): PageRank over edges (src, dst, n) that restarts at the seeds (host, weight); ranks add
    up to one. Ranks are only kept for hosts reached from a seed; a host without links sends its rank
    back to the seeds, which is the same as dropping it and scaling all ranks at the end.

    A round is a join and an aggregation by host; what a round adds shrinks by ``damping`` at least, and
    rounds end when the last four added less than ``tolerance`` of all rank. Links of a host with more than
    ``hub_links`` of them are dealt to several keys, and its rank is sent to each."""
    total = seeds.agg(F.sum("weight")).first()[0]
    if not total:
        return spark.createDataFrame([], "host string, rank double")
    shares = edges.groupBy("src").agg(F.sum("n").alias("_all"), F.ceil(F.count(F.lit(1)) / F.lit(float(hub_links))).cast("int").alias("fan"))
    shares = stage(spark, shares, "degrees")
    of_dst = shares.select(F.col("src").alias("dst"), F.col("fan").alias("dst_fan"))
    steps = edges.join(shares, "src").join(of_dst, "dst", "left")
    steps = stage(spark, steps.select("src", F.pmod(F.xxhash64("dst"), "fan").cast("int").alias("salt"), "dst", F.coalesce("dst_fan", F.lit(0)).alias("dst_fan"), (F.col("n") / F.col("_all")).alias("share")), "steps")
    start = seeds.groupBy("host").agg((F.sum("weight") / F.lit(float(total))).alias("start"))
    start = start.join(shares, start.host == shares.src, "left").select("host", "start", F.coalesce("fan", F.lit(0)).alias("fan"))
    start = stage(spark, start, "seeds")
    rank, sent = start.select("host", F.col("start").alias("rank"), "fan"), 1.0
    if not steps.limit(1).count():
        return rank.select("host", "rank")
    while True:
        for _ in range(4):
            dealt = rank.where("fan > 0").select("host", "rank", F.explode(F.sequence(F.lit(0), F.col("fan") - 1)).alias("salt"))
            flow = dealt.join(steps, (dealt.host == steps.src) & (dealt.salt == steps.salt)).groupBy(F.col("dst").alias("host"))
            flow = flow.agg(F.sum(F.col("rank") * F.col("share") * F.lit(damping)).alias("flow"), F.max("dst_fan").alias("to_fan"))
            joined = flow.join(start, "host", "full_outer")
            rank = joined.select("host", (F.coalesce("flow", F.lit(0.0)) + F.coalesce("start", F.lit(0.0))).alias("rank"), F.coalesce("to_fan", "fan").alias("fan"))
        rank = stage(spark, rank, "rank")
        now = float(rank.agg(F.sum("rank")).first()[0])
        if now - sent < tolerance * now:
            return rank.select("host", (F.col("rank") / F.lit(now)).alias("rank"))
        sent = now


def judge_pages(spark: SparkSession, pages: DataFrame, rules=RULES, threshold: float = 1.0) -> DataFrame:
    """page_id, host, path, rule, verdict, trust, distrust of every page.

    Pages that a rule allows (blocks) seed their host with trust (distrust), in proportion to their
    number; trust follows links, distrust goes against them (who links to bad hosts is bad). Pages
    without a rule are blocked if their host's distrust exceeds ``threshold`` times its trust, where
    both are shares of one unit; hosts that neither reaches, and empty hosts, are allowed. Null
    columns count as empty, repeated rows are judged alike, an empty table gives no rows."""
    slim = pages.select(F.col("page_id"), F.col("url"), F.col("html"))
    slim = slim.withColumn("host", host_of(F.col("url"))).withColumn("path", path_of(F.col("url")))
    ruled = slim.withColumn("found", rule_of(F.col("host"), F.col("path"), rules))
    edges = stage(spark, host_edges(slim), "links")
    votes = ruled.where("found is not null and host <> ''").groupBy("host", F.col("found.verdict").alias("verdict")).agg(F.count(F.lit(1)).alias("weight"))
    votes = stage(spark, votes, "votes")
    trust = personalised_rank(spark, edges, votes.where("verdict = 'allow'").select("host", "weight"))
    against = edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "n")
    distrust = personalised_rank(spark, against, votes.where("verdict = 'block'").select("host", "weight"))
    scores = trust.withColumnRenamed("rank", "trust").join(distrust.withColumnRenamed("rank", "distrust"), "host", "full_outer")
    scores = stage(spark, scores, "scores")
    zero = F.lit(0.0)
    out = ruled.drop("html", "url").join(scores, "host", "left").withColumn("trust", F.coalesce("trust", zero)).withColumn("distrust", F.coalesce("distrust", zero))
    spread = F.when((F.col("host") != "") & (F.col("distrust") > F.lit(threshold) * F.col("trust")), F.lit("block")).otherwise(F.lit("allow"))
    return out.select("page_id", "host", "path", F.col("found.rule").alias("rule"), F.coalesce("found.verdict", spread).alias("verdict"), "trust", "distrust")
