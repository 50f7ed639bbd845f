"""Hub and authority scores as joins and aggregates; the baselines that they are compared with."""

from __future__ import annotations

import time
from collections.abc import Iterator
from dataclasses import dataclass, field

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.tables import snapshot
from .links import deflate, weight


def _normalised(sums: DataFrame) -> DataFrame:
    """oid, s -> oid, score with a sum of one; no rows where the total is zero. The total is a one-row join."""
    total = sums.agg(F.sum("s").alias("total"))
    return sums.join(F.broadcast(total)).filter("total > 0 and s > 0").select("oid", (F.col("s") / F.col("total")).alias("score"))


def step_hubs(auth: DataFrame, links: DataFrame, salt: int = 1) -> DataFrame:
    """Hub score: authority of what a page links to, by reverse weight."""
    return _half(auth, links, "oid_dst", "oid_src", "wgt_rev", salt)


def step_auth(hubs: DataFrame, links: DataFrame, salt: int = 1) -> DataFrame:
    """Authority score: hub score of what links to a page, by forward weight."""
    return _half(hubs, links, "oid_src", "oid_dst", "wgt_fwd", salt)


def _half(scores: DataFrame, links: DataFrame, at: str, to: str, w: str, salt: int) -> DataFrame:
    if salt > 1:  # a page with very many links is spread over `salt` keys
        spread = scores.withColumn("_s", F.explode(F.sequence(F.lit(0), F.lit(salt - 1))))
        joined = links.withColumn("_s", F.pmod(F.xxhash64(to), F.lit(salt)).cast("int")).join(spread.withColumnRenamed("oid", at), [at, "_s"])
    else:
        joined = links.join(scores.withColumnRenamed("oid", at), at)
    return _normalised(joined.groupBy(F.col(to).alias("oid")).agg(F.sum(F.col("score") * F.col(w)).alias("s")))


@dataclass
class Distilled:
    hubs: DataFrame
    authorities: DataFrame
    trace: list[dict] = field(default_factory=list)


def prepare(links: DataFrame, relevance: DataFrame, rho: float, inflation: str, nepotism: bool, split: bool) -> tuple[DataFrame, DataFrame]:
    """What no round changes, worked out once: weighted links of either half-step.

    Links within a server go first; the authority side keeps targets above rho only.
    """
    kept = links if not nepotism else links.filter("sid_src != sid_dst")
    kept = weight(kept, relevance)
    above = F.col("wgt_fwd") > rho
    if not split:
        kept = kept.withColumns({"_above": above.cast("int"), "wgt_fwd": F.lit(1.0), "wgt_rev": F.lit(1.0)})
    else:
        kept = kept.withColumn("_above", above.cast("int"))
    kept = deflate(kept, inflation)
    return kept.select("oid_src", "oid_dst", "wgt_rev"), kept.filter("_above = 1").select("oid_src", "oid_dst", "wgt_fwd")


def uniform(links: DataFrame) -> DataFrame:
    return _normalised(links.select(F.col("oid_dst").alias("oid")).distinct().withColumn("s", F.lit(1.0)))


def change(old: DataFrame, new: DataFrame) -> float:
    """L1 distance of two score vectors."""
    j = old.select("oid", F.col("score").alias("a")).join(new.select("oid", F.col("score").alias("b")), "oid", "full")
    return j.agg(F.sum(F.abs(F.coalesce("a", F.lit(0.0)) - F.coalesce("b", F.lit(0.0))))).first()[0] or 0.0


def run(links: DataFrame, relevance: DataFrame, rho: float = 0.5, max_iter: int = 10, tol: float | None = None, order: str = "hubs_first", inflation: str = "none", nepotism: bool = True, split: bool = True, start: DataFrame | None = None, every: int = 2, salt: int = 1) -> Distilled:
    """The relevance-weighted distiller.

    Ablations: nepotism=False keeps links within a server, rho=-1 keeps all targets, split=False weighs links by one.
    `start` warm-starts from earlier authorities. Lineage is cut every `every` rounds by a snapshot.
    """
    hub_side, auth_side = prepare(links, relevance, rho, inflation, nepotism, split)
    if max_iter > 1:
        hub_side, auth_side = snapshot(hub_side.repartition("oid_dst")), snapshot(auth_side.repartition("oid_src"))
    # earlier scores bring their own lineage, which every half-step would read twice
    auth = uniform(hub_side) if start is None else _normalised(snapshot(start.select("oid", F.col("score").alias("s"))))
    hubs = None
    if order == "auth_first":
        hubs = _normalised(hub_side.select(F.col("oid_src").alias("oid")).distinct().withColumn("s", F.lit(1.0)))
    trace = []
    for i in range(max_iter):
        before = auth
        if order == "hubs_first":
            hubs = step_hubs(auth, hub_side, salt)
            auth = step_auth(hubs, auth_side, salt)
        else:
            auth = step_auth(hubs, auth_side, salt)
            hubs = step_hubs(auth, hub_side, salt)
        if (i + 1) % every == 0 and i + 1 < max_iter or tol is not None:
            hubs, auth = snapshot(hubs), snapshot(auth)
        if tol is not None:
            trace.append({"round": i + 1, "change": change(before, auth)})
            if trace[-1]["change"] < tol:
                break
    return Distilled(hubs, auth, trace)


def mutual(links: DataFrame, max_iter: int = 10, tol: float | None = None) -> Distilled:
    """The unweighted recursion, authorities first, over all links."""
    ones = links.select("oid_src").union(links.select("oid_dst")).distinct().select(F.col("oid_src").alias("oid"), F.lit(1.0).alias("relevance"))
    return run(links, ones, rho=-1.0, max_iter=max_iter, tol=tol, order="auth_first", nepotism=False, split=False)


def prestige(links: DataFrame, damping: float | None = None, iters: int = 10) -> DataFrame:
    """oid, score of the adjacency matrix' dominant vector; with damping, links share a page's score and dangling mass is spread."""
    nodes = links.select(F.col("oid_src").alias("oid")).union(links.select("oid_dst")).distinct()
    out = links.groupBy("oid_src").agg(F.count("*").alias("deg"))
    edges = links.select("oid_src", "oid_dst").join(out, "oid_src")
    n = nodes.agg(F.count("*").alias("nodes"))
    score = nodes.join(F.broadcast(n)).select("oid", (1.0 / F.col("nodes")).alias("score"))
    for i in range(iters):
        share = F.col("score") / F.col("deg") if damping else F.col("score")
        sums = edges.join(score.withColumnRenamed("oid", "oid_src"), "oid_src").groupBy(F.col("oid_dst").alias("oid")).agg(F.sum(share).alias("s"))
        if damping:
            full = nodes.join(sums, "oid", "left").fillna(0.0, ["s"])
            got = full.agg(F.sum("s").alias("got"), F.count("*").alias("nodes"))
            score = full.join(F.broadcast(got)).select("oid", ((1 - damping) / F.col("nodes") + damping * (F.col("s") + (1 - F.col("got")) / F.col("nodes"))).alias("score"))
        else:
            score = _normalised(sums)
        if (i + 1) % 3 == 0 and i + 1 < iters:
            score = snapshot(score)
    return score


def edge_walk(links: DataFrame, iters: int) -> DataFrame:
    """kind, oid, score by a sequential walk over the links with score look-ups and updates, one edge at a time.

    The baseline keeps all scores in one process, as it is meant to; row (counter, name, value) tell its work and seconds.
    """
    schema = "kind string, oid long, score double"

    def walk(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        begun = time.perf_counter()
        edges = [(a, b) for p in parts for a, b in zip(p["oid_src"].tolist(), p["oid_dst"].tolist(), strict=True)]
        scan = time.perf_counter() - begun
        hubs = dict.fromkeys((a for a, _ in edges), 1.0)
        auth: dict[int, float] = {}
        lookups = updates = 0
        for _ in range(iters):
            for name in ("auth", "hubs"):
                new: dict[int, float] = {}
                for a, b in edges:
                    to, by = (b, hubs.get(a, 0.0)) if name == "auth" else (a, auth.get(b, 0.0))
                    new[to] = new.get(to, 0.0) + by
                    lookups += 2
                    updates += 1
                total = sum(new.values())
                new = {k: v / total for k, v in new.items()} if total else {}
                if name == "auth":
                    auth = new
                else:
                    hubs = new
        spent = time.perf_counter() - begun - scan
        rows = [("hub", k, v) for k, v in hubs.items()] + [("authority", k, v) for k, v in auth.items()]
        rows += [("edges_scanned", 2 * iters, float(len(edges))), ("lookups", 0, float(lookups)), ("updates", 0, float(updates)), ("scan_s", 0, scan), ("walk_s", 0, spent)]
        yield pd.DataFrame(rows, columns=["kind", "oid", "score"])

    return links.select("oid_src", "oid_dst").coalesce(1).mapInPandas(walk, schema)


def refresh(previous: Distilled, links: DataFrame, delta: DataFrame, relevance: DataFrame, threshold: float = 0.05, **kw) -> Distilled:
    """Distil again from the earlier scores where new links are more than `threshold` of the old; else the earlier result."""
    n = links.count()
    if delta.count() <= threshold * n:
        return previous
    return run(links.unionByName(delta).distinct(), relevance, start=previous.authorities, **kw)


def top(scores: DataFrame, k: int) -> DataFrame:
    return scores.orderBy(F.desc("score"), "oid").limit(k)
