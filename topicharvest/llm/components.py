"""Connected components of a distributed edge list, by hooking to the least neighbour and pointer jumping."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import kept


def components(edges: DataFrame) -> DataFrame:
    """edges (a long, b long) -> node, root: the least node of each node's component; nodes without edges are absent.

    Every round maps each root to the least root next to it and then follows these steps until they end, so chains
    shrink by half or more. All state stays in the shared folder; only counts come to the driver.
    """
    both = edges.select("a", "b").filter("a != b")
    links = kept(both.union(both.select("b", "a")).distinct())
    label = kept(links.select(F.col("a").alias("node")).distinct().withColumn("root", F.col("node")))
    while not links.isEmpty():
        hook = links.groupBy("a").agg(F.min("b").alias("b")).select("a", F.least("a", "b").alias("to"))
        hook = kept(hook)
        while True:
            nxt = hook.select(F.col("a").alias("to"), F.col("to").alias("far"))
            jumped = kept(hook.join(nxt, "to", "left").select("a", F.coalesce("far", "to").alias("to"), (F.col("far") < F.col("to")).alias("moved")))
            hook = jumped.select("a", "to")
            if jumped.filter("moved").isEmpty():
                break
        label = kept(label.join(hook.withColumnRenamed("a", "root"), "root", "left").select("node", F.coalesce("to", "root").alias("root")))
        h = hook.withColumnRenamed("to", "a2")
        links = links.join(h, "a").select("a2", F.col("b").alias("a")).join(hook, "a").select(F.col("a2").alias("a"), F.col("to").alias("b"))
        links = kept(links.filter("a != b").distinct())
    return label
