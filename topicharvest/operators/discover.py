"""Discovery queries that combine topic, link and time; monitoring of a running crawl."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def neighbor_topic_lift(links: DataFrame, state: DataFrame, topic: int, min_support: int = 5) -> DataFrame:
    """kcid, n, lift: other topics one link away from a topic, by their share there over their share everywhere."""
    k = state.select("oid", "kcid")
    both = links.select("oid_src", "oid_dst").union(links.select(F.col("oid_dst"), F.col("oid_src"))).distinct()
    near = both.join(k.filter(F.col("kcid") == topic).select(F.col("oid").alias("oid_src")), "oid_src", "left_semi").select(F.col("oid_dst").alias("oid")).distinct()
    local = near.join(k.filter(F.col("kcid") != topic), "oid").groupBy("kcid").agg(F.count("*").alias("n"))
    share = local.withColumn("local", F.col("n") / F.sum("n").over(Window.partitionBy()))
    everywhere = k.groupBy("kcid").agg(F.count("*").alias("m")).withColumn("all", F.col("m") / F.sum("m").over(Window.partitionBy()))
    return share.join(everywhere, "kcid").filter(F.col("n") >= min_support).select("kcid", "n", (F.col("local") / F.col("all")).alias("lift"))


def typed_path(links: DataFrame, state: DataFrame, a: int, via: int, b: int, min_count: int = 1) -> DataFrame:
    """oid, ends: pages of topic a with links through a page of topic `via` to at least `min_count` pages of topic b."""
    at = lambda t, c: state.filter(F.col("kcid") == t).select(F.col("oid").alias(c))
    first = links.select("oid_src", F.col("oid_dst").alias("mid")).join(at(a, "oid_src"), "oid_src", "left_semi").join(at(via, "mid"), "mid", "left_semi")
    second = links.select(F.col("oid_src").alias("mid"), "oid_dst").join(at(b, "oid_dst"), "oid_dst", "left_semi")
    return first.join(second, "mid").groupBy(F.col("oid_src").alias("oid")).agg(F.count_distinct("oid_dst").alias("ends")).filter(F.col("ends") >= min_count)


def suspicious(links: DataFrame, state: DataFrame, a: int, b: int, k: int = 2) -> DataFrame:
    """oid, citing: pages of topic a cited by k or more pages of topic b."""
    src = state.filter(F.col("kcid") == b).select(F.col("oid").alias("oid_src"))
    dst = state.filter(F.col("kcid") == a).select(F.col("oid").alias("oid_dst"))
    hit = links.join(src, "oid_src", "left_semi").join(dst, "oid_dst", "left_semi")
    return hit.groupBy(F.col("oid_dst").alias("oid")).agg(F.count_distinct("oid_src").alias("citing")).filter(F.col("citing") >= k)


def link_evolution(links: DataFrame, state: DataFrame, a: int, b: int, start: str, end: str, every: str = "30 days") -> DataFrame:
    """w_start, n: links from topic a to topic b by when they were seen."""
    src = state.filter(F.col("kcid") == a).select(F.col("oid").alias("oid_src"))
    dst = state.filter(F.col("kcid") == b).select(F.col("oid").alias("oid_dst"))
    seen = links.filter((F.col("seen_at") >= F.lit(start).cast("timestamp_ntz")) & (F.col("seen_at") < F.lit(end).cast("timestamp_ntz")))
    hit = seen.join(src, "oid_src", "left_semi").join(dst, "oid_dst", "left_semi")
    return hit.groupBy(F.window("seen_at", every).alias("w")).agg(F.count("*").alias("n")).select(F.col("w.start").alias("w_start"), "n")


def last_hour(log: DataFrame, hours: int = 1) -> DataFrame:
    """Rows of the last hours of a log; "now" is its last time."""
    now = log.agg(F.max("ts").alias("now"))
    return log.join(F.broadcast(now)).filter(F.col("ts") > F.col("now") - F.expr(f"interval {hours} hours"))


def harvest_per_minute(log: DataFrame, hours: int = 1, bucket: str = "tumbling") -> DataFrame:
    """Mean relevance of fetches per minute, by the minute or by the minute of the hour."""
    at = F.date_trunc("minute", "ts").alias("minute") if bucket == "tumbling" else F.minute("ts").alias("minute")
    return last_hour(log, hours).groupBy(at).agg(F.avg("relevance").alias("harvest"), F.count("*").alias("n"))


def census(state: DataFrame, topics: DataFrame, unclassified: bool = True) -> DataFrame:
    """name, n: pages of each class, pages without one on a row of their own."""
    out = state.join(F.broadcast(topics.select("kcid", "name")), "kcid", "left" if unclassified else "inner")
    return out.groupBy(F.coalesce("name", F.lit("unclassified")).alias("name")).agg(F.count("*").alias("n"))


def remark_suggestion(census_rows: DataFrame, paths: list[str], share: float = 0.5) -> DataFrame:
    """name, n of path topics that hold more than `share` of a stagnating crawl: candidates to be marked good."""
    total = Window.partitionBy()
    return census_rows.withColumn("all", F.sum("n").over(total)).filter(F.col("name").isin(paths) & (F.col("n") > share * F.col("all"))).select("name", "n")
