"""Cost measures: probes, rows, model sizes, the page-cache model, output scaling."""

from __future__ import annotations

import time
from collections import OrderedDict
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .train import Model, pack

BYTES_PER_VERTEX = 336


def logical_io(doc_terms: DataFrame, model: Model, node: int) -> DataFrame:
    """variant, probes, rows_joined: look-ups of the probe forms and rows that the bulk join makes at a node."""
    c = model.denoms.filter(F.col("pcid") == node).agg(F.count("*").alias("c"))
    t = doc_terms.agg(F.count("*").alias("t"))
    stats = model.stats.filter(F.col("pcid") == node).select("tid")
    j = doc_terms.join(stats, "tid").agg(F.count("*").alias("j"))
    one = t.join(F.broadcast(c)).join(F.broadcast(j))
    rows = F.explode(F.array(*[F.struct(F.lit(n).alias("variant"), p.alias("probes"), r.alias("rows_joined")) for n, p, r in (("narrow", F.col("t") * F.col("c"), F.lit(0).cast("long")), ("packed", F.col("t"), F.lit(0).cast("long")), ("bulk", F.lit(0).cast("long"), F.col("j")))]))
    return one.select(rows.alias("x")).select("x.*")


def model_size(model: Model) -> DataFrame:
    """form, rows, bytes of the narrow and of the packed statistics, counted by the width of their fields."""
    narrow = model.stats.agg(F.lit("narrow").alias("form"), F.count("*").alias("rows"), (F.count("*") * 24).alias("bytes"))
    packed = pack(model.stats).agg(F.lit("packed").alias("form"), F.count("*").alias("rows"), F.sum(12 + 12 * F.size("recs")).cast("long").alias("bytes"))
    return narrow.unionByName(packed)


def graph_bytes(links: DataFrame) -> DataFrame:
    """vertices, bytes of a main-memory graph."""
    v = links.select(F.col("oid_src").alias("oid")).union(links.select("oid_dst")).distinct()
    return v.agg(F.count("*").alias("vertices"), (F.count("*") * BYTES_PER_VERTEX).alias("bytes"))


def cache_misses(doc_terms: DataFrame, model: Model, node: int, pools: list[int], page_rows: int = 64) -> DataFrame:
    """variant, pool, misses: page faults of a probe trace under least-recently-used caches, and of one bulk pass.

    Statistics rows lie on pages in the order of their terms. A trace is sequential by nature, so it is replayed in one process.
    """
    w = Window.orderBy("tid", "kcid")
    pages = model.stats.filter(F.col("pcid") == node).select("tid", F.floor((F.row_number().over(w) - 1) / page_rows).cast("long").alias("page"))
    n_pages = pages.agg(F.max("page")).first()[0]
    trace = doc_terms.join(pages, "tid").select("did", "tid", "page").distinct().orderBy("did", "tid").coalesce(1)

    def replay(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        caches = {m: OrderedDict() for m in pools}
        misses = dict.fromkeys(pools, 0)
        for part in parts:
            for p in part["page"].tolist():
                for m, c in caches.items():
                    if p in c:
                        c.move_to_end(p)
                    else:
                        misses[m] += 1
                        c[p] = None
                        if len(c) > m:
                            c.popitem(last=False)
        yield pd.DataFrame([("probe", m, x) for m, x in misses.items()] + [("bulk", m, (n_pages or 0) + 1) for m in pools], columns=["variant", "pool", "misses"])

    return trace.select("page").mapInPandas(replay, "variant string, pool long, misses long")


def timed(df: DataFrame) -> float:
    """Seconds to work out every row of a plan."""
    begun = time.perf_counter()
    df.write.format("noop").mode("overwrite").save()
    return time.perf_counter() - begun


def output_scaling(runs: DataFrame) -> DataFrame:
    """slope, r2 of seconds against output rows: runs (size, seconds)."""
    return runs.agg(F.regr_slope("seconds", "size").alias("slope"), F.regr_r2("seconds", "size").alias("r2"))


def classifier_breakdown(doc_terms: DataFrame, model: Model, node: int) -> DataFrame:
    """variant, part, seconds, per_doc for the two probe forms and the bulk form, each up to the normalised posterior.

    read: the documents' terms are read and, for the probes, dealt to the index, timed alone. probe: look-ups, or the
    bulk form's join. compute: sums, normalising, priors. What a probe form takes beside reading is split as the
    clocks of its tasks are.
    """
    from . import classify

    n, slices = max(doc_terms.select("did").distinct().count(), 1), classify.index_slices(model, node)
    dealt, at, rows = timed(classify.dealt_terms(doc_terms, slices)), F.lit(node).cast("int"), []
    for name, packed in (("narrow", False), ("packed", True)):
        begun = time.perf_counter()
        sums = classify.probe_totals(classify.probe_sums(doc_terms, model, node, packed, slices), model, node).withColumn("pcid", at)
        done = classify.conditional(sums, model, keep=("probe_s", "compute_s"))
        _, p, c = done.agg(F.sum("lp"), F.sum("probe_s"), F.sum("compute_s")).first()
        whole = time.perf_counter() - begun
        read = min(dealt, whole)
        probe = (whole - read) * (p or 0.0) / max((p or 0.0) + (c or 0.0), 1e-9)
        rows += [(name, "read", read), (name, "probe", probe), (name, "compute", whole - read - probe)]
    model.packed([node])  # as the index of the probes: statistics are written before the clock starts
    read, joined = timed(doc_terms), timed(classify.bulk_join(doc_terms, model, [node]))
    whole = timed(classify.conditional(classify.bulk_node(doc_terms, model, node).withColumn("pcid", at), model))
    read = min(read, whole)
    joined = min(max(joined, read), whole)
    rows += [("bulk", "read", read), ("bulk", "probe", joined - read), ("bulk", "compute", whole - joined)]
    return doc_terms.sparkSession.createDataFrame([(*r, r[2] / n) for r in rows], "variant string, part string, seconds double, per_doc double")


def distiller_breakdown(links: DataFrame, iters: int = 3) -> DataFrame:
    """variant, part, seconds: scan and look-ups of the edge walk, and the join form."""
    from . import distill

    got = {r.kind: r.score for r in distill.edge_walk(links, iters).filter(F.col("kind").isin("scan_s", "walk_s")).collect()}
    joined = timed(distill.mutual(links, iters).authorities)
    rows = [("edge_walk", "scan", got["scan_s"]), ("edge_walk", "lookup_update", got["walk_s"]), ("join", "all", joined)]
    return links.sparkSession.createDataFrame(rows, "variant string, part string, seconds double")


def memory_sweep(doc_terms: DataFrame, model: Model, node: int, limits: list[int]) -> DataFrame:
    """broadcast_limit, seconds of the bulk form as its statistics may or may not be broadcast."""
    from . import classify

    spark, key = doc_terms.sparkSession, "spark.sql.autoBroadcastJoinThreshold"
    before = spark.conf.get(key)
    rows = []
    try:
        for x in limits:
            spark.conf.set(key, str(x))
            rows.append((x, timed(classify.bulk_node(doc_terms, model, node))))
    finally:
        spark.conf.set(key, before)
    return spark.createDataFrame(rows, "broadcast_limit long, seconds double")
