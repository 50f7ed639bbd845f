"""Link rows: weights, deflation, extraction, truncation, backward links."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import urls


def weight(links: DataFrame, relevance: DataFrame) -> DataFrame:
    """Forward weight: the target's relevance; reverse weight: the source's. Pages without one weigh 0."""
    src, dst = relevance.select(F.col("oid").alias("oid_src"), F.col("relevance").alias("wgt_rev")), relevance.select(F.col("oid").alias("oid_dst"), F.col("relevance").alias("wgt_fwd"))
    return links.join(src, "oid_src", "left").join(dst, "oid_dst", "left").fillna(0.0, ["wgt_rev", "wgt_fwd"])


def deflate(links: DataFrame, mode: str = "server_fan") -> DataFrame:
    """Weights shared out among the links of one server into a page, and of a page into one server.

    The counts come from aggregates joined back, which combine before they shuffle; no window holds a hot pair.
    """
    if mode == "none":
        return links
    fan_in = links.groupBy("sid_src", "oid_dst").agg(F.count("*").alias("k_in"))
    fan_out = links.groupBy("oid_src", "sid_dst").agg(F.count("*").alias("k_out"))
    out = links.join(fan_in, ["sid_src", "oid_dst"]).join(fan_out, ["oid_src", "sid_dst"])
    return out.withColumns({"wgt_fwd": F.col("wgt_fwd") / F.col("k_in"), "wgt_rev": F.col("wgt_rev") / F.col("k_out")}).drop("k_in", "k_out")


def extract(pages: DataFrame) -> DataFrame:
    """page_id, target of every link of raw pages."""
    return pages.select("page_id", "url", F.explode(urls.hrefs(F.col("html"))).alias("href")).select("page_id", urls.canonical(urls.resolve(F.col("url"), F.col("href"))).alias("target"))


def truncations(pages: DataFrame) -> DataFrame:
    """page_id, prefix: shorter paths of a page's own URL."""
    return pages.select("page_id", F.explode(urls.truncations(F.col("url"))).alias("prefix"))


def backlinks(links: DataFrame, ids: DataFrame) -> DataFrame:
    """oid, citing: pages that link to the given ones."""
    return links.join(ids.select(F.col("oid").alias("oid_dst")).distinct(), "oid_dst").select(F.col("oid_dst").alias("oid"), F.col("oid_src").alias("citing")).distinct()
