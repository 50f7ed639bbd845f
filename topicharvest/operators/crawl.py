"""A simulated crawl over a universe of pages and links; the policies and baselines that it is compared with."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.text import portable_id
from ..sources.tables import small, snapshot
from .distill import run as distil
from .frontier import boost_from_hubs, checkout

POLICIES = {"soft": [("numtries", True), ("relevance", False)], "fifo": [("seq", True)], "random": [("lot", True)]}


@dataclass
class Crawl:
    """log: seq, round, oid, relevance of each fetch; state: all known pages."""

    log: DataFrame
    state: DataFrame
    rounds: int
    stagnated: bool


def run(universe: DataFrame, links: DataFrame, seeds: DataFrame, budget: int, batch: int = 10, policy: str = "soft", rule: str = "soft", inherit: str = "max", max_tries: int = 3, boost_every: int | None = None, rho: float = 0.5, max_rounds: int | None = None) -> Crawl:
    """Visit up to `budget` pages from `seeds`, `batch` at a time.

    universe: oid, sid, relevance, passes (the hard gate), fails, dead. A page is read only once it is checked out.
    policy orders the frontier: soft (tries, then relevance), fifo (discovery), random (a hash). rule: soft inserts
    every out-link, hard only those of pages that pass. A page seen but not visited carries the greatest (`max`),
    `mean` or `latest` relevance of the pages that cite it. Nothing is updated in place: each round unions and
    aggregates by page, and is written as a snapshot.
    """
    spark = universe.sparkSession
    start = seeds.select("oid").distinct()
    seq = F.row_number().over
    state = start.join(universe.select("oid", "sid"), "oid").select("oid", "sid", F.lit(1.0).alias("relevance"), F.lit(0).alias("numtries"), F.lit(False).alias("visited"), F.col("oid").alias("seq"))
    state = snapshot(state)
    log = spark.createDataFrame([], "seq long, round int, oid long, relevance double")
    fetched, rounds, stagnated, order = 0, 0, False, POLICIES[policy]
    while fetched < budget and rounds != max_rounds:
        rounds += 1
        open_pages = state.filter(~F.col("visited") & (F.col("numtries") <= max_tries)).withColumn("lot", portable_id(F.col("oid").cast("string")))
        picked = checkout(open_pages, order, min(batch, budget - fetched)).select("oid", "numtries")
        failed = F.col("dead") | F.col("fails") & (F.col("numtries") == 0)
        got = snapshot(picked.join(universe, "oid").withColumn("failed", failed).drop("numtries"))
        n, n_ok = got.agg(F.count("*"), F.count_if(~F.col("failed"))).first()
        if not n:
            stagnated = True
            break
        ok = got.filter(~F.col("failed"))
        w = Window.orderBy(F.desc("relevance"), "oid")  # one batch, at most `batch` rows
        log = log.unionByName(ok.select((seq(w) + fetched).cast("long").alias("seq"), F.lit(rounds).alias("round"), "oid", "relevance"))
        fetched += n_ok
        citing = ok if rule == "soft" else ok.filter("passes")
        out = links.join(small(citing.select(F.col("oid").alias("oid_src"), F.col("relevance").alias("r")), known=n_ok), "oid_src")
        agg = {"max": F.max("r"), "mean": F.avg("r"), "latest": F.max_by("r", "oid_src")}[inherit]
        found = out.groupBy(F.col("oid_dst").alias("oid")).agg(F.first("sid_dst").alias("sid"), agg.alias("cited"), F.min("oid_src").alias("by"))
        marks = got.select("oid", "failed", F.col("relevance").alias("own"))
        merged = state.join(found.select("oid", F.col("sid").alias("f_sid"), "cited"), "oid", "full").join(marks, "oid", "left")
        visited = F.coalesce("visited", F.lit(False)) | ~F.coalesce("failed", F.lit(True))
        merge_rel = F.greatest("relevance", "cited") if inherit == "max" else F.coalesce("cited", "relevance")
        state = snapshot(
            merged.select(
                "oid", F.coalesce("sid", "f_sid").alias("sid"),
                F.when(~F.coalesce("failed", F.lit(True)), F.col("own")).when(F.coalesce("visited", F.lit(False)), F.col("relevance")).otherwise(merge_rel).alias("relevance"),
                (F.coalesce("numtries", F.lit(0)) + F.col("failed").isNotNull().cast("int")).alias("numtries"), visited.alias("visited"), F.coalesce("seq", F.lit(rounds) * F.lit(1 << 40) + F.col("oid")).alias("seq"),
            )
        )
        if rounds % 20 == 0:
            log = snapshot(log)
        if boost_every and rounds % boost_every == 0:
            seen = links.join(state.filter("visited").select(F.col("oid").alias("oid_src")), "oid_src", "left_semi")
            hubs = distil(seen, state.select("oid", "relevance"), rho=rho, max_iter=2).hubs
            state = snapshot(boost_from_hubs(state, hubs, links))
    return Crawl(snapshot(log), state, rounds, stagnated)


def keyword_start(doc_terms: DataFrame, tids: list[int], k: int) -> DataFrame:
    """oid of the k pages that hold the given terms most often."""
    hits = doc_terms.filter(F.col("tid").isin(tids)).groupBy(F.col("did").alias("oid")).agg(F.sum("freq").alias("n"))
    return hits.orderBy(F.desc("n"), "oid").limit(k).select("oid")


def crawl_then_filter(universe: DataFrame, threshold: float) -> DataFrame:
    """The baseline that visits everything and filters by relevance afterwards."""
    return universe.filter(F.col("relevance") > threshold).select("oid", "relevance")
