"""Graphs, example sets and page states derived from the given tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import urls
from ..functions.text import doc_terms, portable_id
from .tables import read, stored

LEAF = {"en": 11, "de": 12, "es": 21, "fr": 22}


def leaf_of(lang) -> F.Column:
    out = F.when(F.lit(False), F.lit(0))
    for k, v in LEAF.items():
        out = out.when(lang == k, F.lit(v))
    return out


def lang_terms(spark: SparkSession, d: str, half: str | None = None) -> DataFrame:
    """Terms of `documents`, a table kept with the terms of a document side by side; half: train (even ids) or test (odd ids)."""
    if half is None:
        return lang_terms(spark, d, "train").unionByName(lang_terms(spark, d, "test"))
    docs = read(spark, d, "documents").filter(F.col("doc_id") % 2 == (0 if half == "train" else 1))
    return stored(spark, d, f"doc_terms {half}", lambda: doc_terms(docs).repartition("did"))


def lang_examples(spark: SparkSession, d: str) -> DataFrame:
    return read(spark, d, "documents").filter("doc_id % 2 = 0").select(F.col("doc_id").alias("did"), leaf_of(F.col("lang")).alias("topic"))


def basket_terms(spark: SparkSession, d: str) -> DataFrame:
    """Customers as documents, parts as terms."""
    lines = read(spark, d, "lineitem").join(read(spark, d, "orders"), F.col("l_orderkey") == F.col("o_orderkey"))
    counts = lines.groupBy(F.col("o_custkey").alias("did"), F.col("l_partkey").alias("tid")).agg(F.count("*").alias("freq"))
    return stored(spark, d, "basket_terms", lambda: counts.repartition("did"))


def geo_examples(spark: SparkSession, d: str) -> DataFrame:
    return read(spark, d, "customer").filter("c_custkey % 2 = 0").select(F.col("c_custkey").alias("did"), (100 + F.col("c_nationkey")).cast("int").alias("topic"))


def ranked_docs(spark: SparkSession, d: str) -> DataFrame:
    """doc_id, lang, sid, r, n, total: rank within the language, its size, all documents."""
    docs = read(spark, d, "documents").select("doc_id", "lang", F.regexp_extract("source", "([0-9]+)", 1).cast("long").alias("sid"))
    sizes = docs.groupBy("lang").agg(F.count("*").alias("n"))
    total = docs.agg(F.count("*").alias("total"))
    ranked = docs.withColumn("r", F.row_number().over(Window.partitionBy("lang").orderBy("doc_id")).cast("long") - 1)
    return ranked.join(F.broadcast(sizes), "lang").join(F.broadcast(total))


def gdoc(spark: SparkSession, d: str) -> DataFrame:
    """Document graph with built-in topic locality: oid_src, sid_src, oid_dst, sid_dst, seen_at."""
    docs = ranked_docs(spark, d)
    slots = docs.withColumn("j", F.explode(F.sequence(F.lit(0).cast("long"), F.when(F.col("r") % 20 == 0, F.lit(23)).otherwise(F.lit(4)).cast("long"))))
    inside = (7 * F.col("r") + 3 * F.col("j")) % 10 < 8
    near = (F.col("r") + F.when(F.col("j") < 5, 1 + F.expr("j * (j + 1) div 2")).otherwise(5 + 7 * F.col("j"))) % F.col("n")
    far = (31 * F.col("doc_id") + 17 * F.col("j") * F.col("j") + 101 * F.col("j") + 11) % F.col("total")
    slots = slots.select(F.col("doc_id").alias("oid_src"), F.col("sid").alias("sid_src"), "lang", F.when(inside, near).alias("rank"), F.when(~inside, far).alias("far"))
    at = docs.select(F.col("doc_id").alias("oid_dst"), F.col("sid").alias("sid_dst"), F.col("lang").alias("t_lang"), F.col("r").alias("t_r"))
    by_rank = slots.filter("rank is not null").join(at, (F.col("lang") == F.col("t_lang")) & (F.col("rank") == F.col("t_r")))
    by_id = slots.filter("far is not null").join(at, F.col("far") == F.col("oid_dst"))
    cols = ["oid_src", "sid_src", "oid_dst", "sid_dst"]
    links = by_rank.select(cols).unionByName(by_id.select(cols)).filter("oid_src != oid_dst").distinct()
    day = (37 * F.col("oid_src") + 11 * F.col("oid_dst")) % 365
    return links.withColumn("seen_at", F.date_add(F.lit("2024-01-01").cast("date"), day.cast("int")).cast("timestamp_ntz"))


def gdoc_state(spark: SparkSession, d: str) -> DataFrame:
    """oid, sid, lang, kcid, relevance: 0.9 for Spanish documents, else 0.1."""
    return ranked_docs(spark, d).select(F.col("doc_id").alias("oid"), "sid", "lang", leaf_of(F.col("lang")).alias("kcid"), F.when(F.col("lang") == "es", 0.9).otherwise(0.1).alias("relevance"), "r")


def gsupply(spark: SparkSession, d: str) -> DataFrame:
    """Customers linked to suppliers; nations are servers. Supplier ids follow customer ids."""
    lines = read(spark, d, "lineitem").join(read(spark, d, "orders"), F.col("l_orderkey") == F.col("o_orderkey"))
    pairs = lines.groupBy("o_custkey", "l_suppkey").agg(F.min("o_orderdate").alias("seen_at"))
    cust = read(spark, d, "customer").select("c_custkey", F.col("c_nationkey").cast("long").alias("sid_src"))
    supp = read(spark, d, "supplier").select("s_suppkey", F.col("s_nationkey").cast("long").alias("sid_dst"))
    out = pairs.join(cust, F.col("o_custkey") == F.col("c_custkey")).join(supp, F.col("l_suppkey") == F.col("s_suppkey"))
    return out.select(F.col("o_custkey").alias("oid_src"), "sid_src", (1_000_000_000 + F.col("l_suppkey")).alias("oid_dst"), "sid_dst", "seen_at")


def gsupply_relevance(links: DataFrame) -> DataFrame:
    """oid, relevance for both sides of the supply graph."""
    src = links.select(F.col("oid_src").alias("oid")).distinct().select("oid", F.when(F.col("oid") % 3 == 0, 0.75).otherwise(0.25).alias("relevance"))
    dst = links.select(F.col("oid_dst").alias("oid")).distinct().select("oid", F.when((F.col("oid") - 1_000_000_000) % 4 == 0, 0.75).otherwise(0.25).alias("relevance"))
    return src.unionByName(dst)


def gbasket(spark: SparkSession, d: str) -> DataFrame:
    """A part linked to the next part of its order; brands are servers."""
    w = Window.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey", "l_suppkey")
    lines = read(spark, d, "lineitem").select("l_partkey", F.lead("l_partkey").over(w).alias("nxt")).filter("nxt is not null and nxt != l_partkey").distinct()
    part = read(spark, d, "part").select("p_partkey", portable_id(F.col("p_brand")).alias("sid"))
    a, b = part.toDF("k1", "sid_src"), part.toDF("k2", "sid_dst")
    return lines.join(a, F.col("l_partkey") == F.col("k1")).join(b, F.col("nxt") == F.col("k2")).select(F.col("l_partkey").alias("oid_src"), "sid_src", F.col("nxt").alias("oid_dst"), "sid_dst")


def gpage(spark: SparkSession, d: str) -> DataFrame:
    """Links of real pages, resolved: page_id, url, target, sid_src, sid_dst."""
    pages = read(spark, d, "pages").select("page_id", "url", F.explode(urls.hrefs(F.col("html"))).alias("href"))
    out = pages.withColumn("target", urls.canonical(urls.resolve(F.col("url"), F.col("href"))))
    return out.select("page_id", "url", "target", portable_id(urls.host(F.col("url"))).alias("sid_src"), portable_id(urls.host(F.col("target"))).alias("sid_dst"))


def gconv(spark: SparkSession, d: str) -> DataFrame:
    """A turn linked to the one before it."""
    t = read(spark, d, "conversations").select((F.col("conv_id") * 1000 + F.col("turn")).alias("oid_src"), "conv_id", "turn")
    prev = t.select(F.col("oid_src").alias("oid_dst"), F.col("conv_id").alias("c2"), (F.col("turn") + 1).alias("t2"))
    return t.join(prev, (F.col("conv_id") == F.col("c2")) & (F.col("turn") == F.col("t2"))).select("oid_src", F.lit(0).cast("long").alias("sid_src"), "oid_dst", F.lit(1).cast("long").alias("sid_dst"))


def fetch_log(spark: SparkSession, d: str) -> DataFrame:
    """seq, ts, oid, sid, ok, relevance of each fetch in `events`."""
    return read(spark, d, "events").select(
        F.col("event_id").alias("seq"), "ts", F.get_json_object("props", "$.k").cast("long").alias("oid"), F.col("user_id").alias("sid"),
        (F.col("event_type") != "error").alias("ok"), "event_type", (F.least(F.col("value"), F.lit(100.0)) / 100).alias("relevance"),
    )


def events_state(spark: SparkSession, d: str) -> DataFrame:
    """A page_state from the fetch log: one row per key."""
    e = read(spark, d, "events").withColumn("oid", F.get_json_object("props", "$.k").cast("long"))
    kinds = e.groupBy("oid", "event_type").agg(F.count("*").alias("n")).groupBy("oid").agg(F.min_by("event_type", F.struct(-F.col("n"), "event_type")).alias("topic"))
    agg = e.groupBy("oid").agg(F.count("*").alias("numtries"), F.max("ts").alias("lastvisited"), F.ln(F.least(F.avg("value"), F.lit(100.0)) / 100).alias("log_relevance"), F.count_distinct("user_id").alias("serverload"))
    return agg.join(kinds, "oid").select("oid", (F.col("oid") % 10).alias("sid"), "numtries", "lastvisited", "log_relevance", "serverload", "topic")
