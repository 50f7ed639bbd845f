"""Measures of crawls, classifiers and distillers."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .graph import bfs


def harvest(log: DataFrame) -> DataFrame:
    return log.agg(F.avg("relevance").alias("harvest"), F.count("*").alias("fetched"))


def harvest_curve(log: DataFrame, w: int, block: int = 1 << 16) -> DataFrame:
    """seq, harvest: mean relevance of the last w fetches.

    Fetch numbers are cut into blocks of `block`, or of w where that is more; each block gets copies of the w - 1
    fetches before it, so no task sorts the whole log.
    """
    block = max(block, w)
    home = log.select("seq", "relevance", F.floor(F.col("seq") / block).alias("b"))
    copies = F.when((F.col("seq") % block) + w > block, F.array("b", F.col("b") + 1)).otherwise(F.array("b"))
    dealt = home.withColumn("at", F.explode(copies))
    over = Window.partitionBy("at").orderBy("seq").rowsBetween(-(w - 1), 0)
    return dealt.withColumn("harvest", F.avg("relevance").over(over)).filter("at = b").select("seq", "harvest")


def harvest_ratio(log: DataFrame, base: DataFrame) -> DataFrame:
    """ratio, magnitudes of mean relevance against a baseline crawl."""
    a, b = harvest(log).select(F.col("harvest").alias("a")), harvest(base).select(F.col("harvest").alias("b"))
    return a.join(F.broadcast(b)).select((F.col("a") / F.col("b")).alias("ratio"), F.log10(F.col("a") / F.col("b")).alias("magnitudes"))


def coverage(reference: DataFrame, test: DataFrame, log_cut: float = -1.0, key: str = "oid", block: int = 1 << 16) -> DataFrame:
    """seq, covered: share of the reference crawl's relevant pages (or servers) that the test crawl has reached by each of its new ones.

    First fetches are numbered within blocks of `block` fetch numbers, and only the blocks' counts are summed in order.
    """
    want = reference.filter(F.ln("relevance") > log_cut).select(key).distinct()
    total = want.agg(F.count("*").alias("total"))
    hits = test.groupBy(key).agg(F.min("seq").alias("seq")).join(want, key, "left_semi")
    dealt = hits.select("seq", F.floor(F.col("seq") / block).alias("b"))
    inner = dealt.withColumn("n", F.row_number().over(Window.partitionBy("b").orderBy("seq")))
    before = Window.orderBy("b").rowsBetween(Window.unboundedPreceding, -1)
    offsets = dealt.groupBy("b").agg(F.count("*").alias("c")).select("b", F.coalesce(F.sum("c").over(before), F.lit(0)).alias("earlier"))
    found = inner.join(offsets, "b")
    return found.join(F.broadcast(total)).select("seq", ((F.col("n") + F.col("earlier")) / F.col("total")).alias("covered"))


def distance_histogram(links: DataFrame, seeds: DataFrame, authorities: DataFrame, k: int = 100, max_depth: int = 20) -> DataFrame:
    """dist, n: distances of the k best authorities from the start set; -1 for those out of reach."""
    best = authorities.orderBy(F.desc("score"), "oid").limit(k).select("oid")
    return best.join(bfs(links, seeds, max_depth), "oid", "left").groupBy(F.coalesce("dist", F.lit(-1)).alias("dist")).agg(F.count("*").alias("n"))


def rate(log: DataFrame) -> DataFrame:
    """pages, seconds, per_second, per_hour of a fetch log."""
    span = F.unix_seconds(F.max("ts").cast("timestamp")) - F.unix_seconds(F.min("ts").cast("timestamp"))
    out = log.agg(F.count("*").alias("pages"), span.alias("seconds"))
    return out.select("pages", "seconds", (F.col("pages") / F.nullif(F.col("seconds"), F.lit(0))).alias("per_second"), (3600 * F.col("pages") / F.nullif(F.col("seconds"), F.lit(0))).alias("per_hour"))


def radius1(links: DataFrame, state: DataFrame, topic: int) -> DataFrame:
    """base, given: share of targets on a topic, and of those linked from a page on it."""
    k = state.select("oid", (F.col("kcid") == topic).cast("int").alias("on"))
    rows = links.join(k.select(F.col("oid").alias("oid_src"), F.col("on").alias("s")), "oid_src").join(k.select(F.col("oid").alias("oid_dst"), F.col("on").alias("t")), "oid_dst")
    return rows.agg(F.avg("t").alias("base"), F.avg(F.when(F.col("s") == 1, F.col("t"))).alias("given"))


def radius2(links: DataFrame, state: DataFrame, topic: int) -> DataFrame:
    """base, given: share of pages with a link to a topic, and with a second one where there is one."""
    on = state.filter(F.col("kcid") == topic).select(F.col("oid").alias("oid_dst"), F.lit(1).alias("on"))
    per = links.join(on, "oid_dst", "left").groupBy("oid_src").agg(F.sum(F.coalesce("on", F.lit(0))).alias("n"))
    return per.agg(F.avg((F.col("n") >= 1).cast("int")).alias("base"), F.avg(F.when(F.col("n") >= 1, (F.col("n") >= 2).cast("int"))).alias("given"))


def classifier(best_leaf: DataFrame, truth: DataFrame) -> DataFrame:
    """topic, kcid, n: the confusion matrix of best leaves."""
    return best_leaf.join(truth, "did").groupBy("topic", "kcid").agg(F.count("*").alias("n"))


def accuracy(best_leaf: DataFrame, truth: DataFrame) -> DataFrame:
    """accuracy, log_loss (of the true leaf is not at hand here: of the chosen one), n."""
    j = best_leaf.join(truth, "did")
    return j.agg(F.avg((F.col("topic") == F.col("kcid")).cast("int")).alias("accuracy"), F.avg(-F.col("log_prob")).alias("surprise"), F.count("*").alias("n"))


def log_loss(probs: DataFrame, truth: DataFrame) -> DataFrame:
    return probs.join(truth.withColumnRenamed("topic", "kcid"), ["did", "kcid"]).agg(F.avg(-F.col("log_prob")).alias("log_loss"), F.count("*").alias("n"))


def stagnated(state: DataFrame, threshold: float) -> DataFrame:
    """One row: whether no page of the frontier passes."""
    return state.filter("not visited").agg((F.coalesce(F.max("relevance"), F.lit(-1.0)) < threshold).alias("stagnated"))


def compare_top(a: DataFrame, b: DataFrame, relevance: DataFrame, k: int = 100) -> DataFrame:
    """overlap, mean_a, mean_b of the k best pages of two rankings."""
    ta, tb = (x.orderBy(F.desc("score"), "oid").limit(k).select("oid") for x in (a, b))
    mean = lambda t, name: t.join(relevance, "oid").agg(F.avg("relevance").alias(name))
    both = ta.join(tb, "oid", "left_semi").agg((F.count("*") / k).alias("overlap"))
    return both.join(F.broadcast(mean(ta, "mean_a"))).join(F.broadcast(mean(tb, "mean_b")))


def mean_relevance(log: DataFrame, links: DataFrame, seeds: DataFrame, max_depth: int = 50) -> DataFrame:
    """objective, reachable: the crawl's objective, and the share of its pages that links from the seeds reach."""
    r = bfs(links, seeds, max_depth).select("oid", F.lit(1).alias("ok"))
    return log.join(r, "oid", "left").agg(F.avg("relevance").alias("objective"), F.avg(F.coalesce("ok", F.lit(0))).alias("reachable"))
