"""The frontier: orders of checkout, dead pages, server load, boosts from hubs."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..sources.tables import small

#: (column, ascending); nulls come first where ascending, last where descending. The last key is always the id.
ORDERS = {
    "discover": [("numtries", True), ("relevance", False), ("serverload", True)],
    "revisit": [("lastvisited", True), ("hub", False)],
    "retry": [("numtries", False), ("authority", False), ("relevance", False)],
    "fifo": [("seq", True)],
}


def checkout(state: DataFrame, order: str | list[tuple[str, bool]] = "discover", n: int = 100) -> DataFrame:
    """The first n pages of an order; each partition keeps n rows, so nothing is sorted as a whole."""
    keys = ORDERS[order] if isinstance(order, str) else order
    return state.orderBy(*[F.col(c).asc_nulls_first() if up else F.col(c).desc_nulls_last() for c, up in keys], "oid").limit(n)


def checkout_per_server(state: DataFrame, quota: int, order: str = "discover") -> DataFrame:
    """At most `quota` pages of each server."""
    keys = [F.col(c).asc_nulls_first() if up else F.col(c).desc_nulls_last() for c, up in ORDERS[order]]
    return state.withColumn("r", F.row_number().over(Window.partitionBy("sid").orderBy(*keys, "oid"))).filter(F.col("r") <= quota).drop("r")


def split_dead(state: DataFrame, max_tries: int) -> tuple[DataFrame, DataFrame]:
    return state.filter(F.col("numtries") <= max_tries), state.filter(F.col("numtries") > max_tries)


def server_load(log: DataFrame, approximate: bool = False) -> DataFrame:
    """sid, load: distinct pages fetched from each server."""
    count = F.approx_count_distinct("oid") if approximate else F.count_distinct("oid")
    return log.groupBy("sid").agg(count.alias("load"))


def refresh_serverload(state: DataFrame, log: DataFrame) -> DataFrame:
    load = server_load(log)
    rest = [c for c in state.columns if c != "serverload"]
    return state.select(rest).join(small(load), "sid", "left").select(*rest, F.coalesce("load", F.lit(0)).alias("serverload"))


def update_interval(log: DataFrame) -> DataFrame:
    """oid, visits, gap_s: mean seconds between visits of a page."""
    w = Window.partitionBy("oid").orderBy("ts", "seq")
    at = F.unix_seconds(F.col("ts").cast("timestamp"))
    gaps = log.withColumn("gap", at - F.lag(at).over(w))
    return gaps.groupBy("oid").agg(F.count("*").alias("visits"), F.avg("gap").alias("gap_s"))


def hub_cut(hubs: DataFrame, q: float = 0.9, approximate: bool = False) -> DataFrame:
    return hubs.agg((F.percentile_approx("score", q) if approximate else F.percentile("score", F.lit(q))).alias("psi"))


def missed_neighbours(hubs: DataFrame, links: DataFrame, state: DataFrame, q: float = 0.9) -> DataFrame:
    """oid of untried pages on other servers that hubs above the q-quantile link to."""
    great = hubs.join(F.broadcast(hub_cut(hubs, q))).filter("score > psi").select(F.col("oid").alias("oid_src"))
    cited = links.filter("sid_src != sid_dst").join(great, "oid_src", "left_semi").select(F.col("oid_dst").alias("oid"))
    return state.filter("numtries = 0").join(cited, "oid", "left_semi").select("oid")


def boost_from_hubs(state: DataFrame, hubs: DataFrame, links: DataFrame, q: float = 0.9, value: float | None = None) -> DataFrame:
    """Relevance of missed neighbours raised to `value`, by default the 0.9-quantile of the frontier's."""
    missed = missed_neighbours(hubs, links, state, q).withColumn("boosted", F.lit(True))
    raised = F.lit(value) if value is not None else F.col("v")
    base = state.join(missed, "oid", "left")
    if value is None:
        base = base.join(F.broadcast(state.filter("numtries = 0").agg(F.percentile("relevance", F.lit(0.9)).alias("v"))))
    return base.withColumn("relevance", F.when(F.col("boosted"), F.greatest("relevance", raised)).otherwise(F.col("relevance"))).select(state.columns)
