"""Graph helpers: distances, degrees, co-citation."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.tables import snapshot


def bfs(links: DataFrame, seeds: DataFrame, max_depth: int = 20) -> DataFrame:
    """oid, dist: links from the nearest seed. Each level joins the frontier with the links and drops what was seen."""
    edges = links.select("oid_src", "oid_dst").distinct()
    seen = snapshot(seeds.select("oid").distinct().withColumn("dist", F.lit(0)))
    frontier = seen
    for d in range(1, max_depth + 1):
        nxt = frontier.select(F.col("oid").alias("oid_src")).join(edges, "oid_src").select(F.col("oid_dst").alias("oid")).distinct()
        frontier = snapshot(nxt.join(seen, "oid", "left_anti").withColumn("dist", F.lit(d)))
        if frontier.isEmpty():
            break
        seen = seen.unionByName(frontier)
    return seen


def neighbourhood(links: DataFrame, seeds: DataFrame, hops: int) -> DataFrame:
    """oid within some hops of the seeds, links followed forwards."""
    return bfs(links, seeds, hops).select("oid")


def degrees(links: DataFrame) -> DataFrame:
    """oid, n_out, n_in."""
    ends = links.select(F.explode(F.array(F.struct(F.col("oid_src").alias("oid"), F.lit(1).alias("o"), F.lit(0).alias("i")), F.struct(F.col("oid_dst").alias("oid"), F.lit(0).alias("o"), F.lit(1).alias("i")))).alias("x"))
    return ends.groupBy("x.oid").agg(F.sum("x.o").alias("n_out"), F.sum("x.i").alias("n_in"))


def cocitation(links: DataFrame, block: int = 1000) -> DataFrame:
    """a < b, n: pages that cite both. One side of a source's links is dealt to blocks of about `block`, so no task pairs all links of a portal."""
    parts = links.groupBy("oid_src").agg(F.ceil(F.count("*") / block).cast("int").alias("parts"))
    e = links.select("oid_src", "oid_dst").join(parts, "oid_src")
    left = e.select("oid_src", F.col("oid_dst").alias("a"), F.pmod(F.xxhash64("oid_dst"), "parts").cast("int").alias("block"))
    right = e.select("oid_src", F.col("oid_dst").alias("b"), F.explode(F.sequence(F.lit(0), F.col("parts") - 1)).alias("block"))
    return left.join(right, ["oid_src", "block"]).filter("a < b").groupBy("a", "b").agg(F.count("*").alias("n"))


def coupling(links: DataFrame, block: int = 1000) -> DataFrame:
    """a < b, n: pages that both cite."""
    turned = links.select(F.col("oid_dst").alias("oid_src"), F.col("oid_src").alias("oid_dst"))
    return cocitation(turned, block)
