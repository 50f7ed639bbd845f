"""The surrounding relational operators on the given tables, each with its SQL."""

from __future__ import annotations

import uuid

from pyspark.sql import Window
from pyspark.sql import functions as F

from ..functions import urls
from ..functions.text import portable_id
from ..functions.udfs import log_sum_exp_agg, register, url_resolve
from ..sources import fixtures as fx
from ..sources.tables import SCHEMAS, SnapshotStore, read, shared_dir, write_bucketed
from .graphs import GDOC, LOG, STATE, W
from .registry import query


def two(name: str, sql: str, f) -> None:
    """Register a query given as an expression of (table reader, session, folder)."""

    def run(spark, d):
        return f(lambda t: read(spark, d, t), spark, d)

    run.__name__ = name
    query(sql, name)(run)


r6 = lambda c: F.round(c, 6)

# scans and round trips -----------------------------------------------------------------------------------
two("scan_pruned", "SELECT l_orderkey, l_quantity FROM lineitem WHERE l_shipdate < TIMESTAMP '1996-01-01' AND l_quantity > 45", lambda t, s, d: t("lineitem").filter((F.col("l_shipdate") < F.lit("1996-01-01").cast("timestamp_ntz")) & (F.col("l_quantity") > 45)).select("l_orderkey", "l_quantity"))


def _round_trip(fmt):
    def f(t, s, d):
        path = f"{shared_dir(s)}/trip-{uuid.uuid4().hex}"
        df = t("nation").select("n_nationkey", "n_name", "n_regionkey")
        writer = df.write.format(fmt)
        (writer.option("header", "true") if fmt == "csv" else writer).save(path)
        reader = s.read.format(fmt).schema(df.schema)
        return (reader.option("header", "true") if fmt == "csv" else reader).load(path)

    return f


for _fmt in ("csv", "json", "orc", "parquet"):
    two(f"round_trip_{_fmt}", "SELECT n_nationkey, n_name, n_regionkey FROM nation", _round_trip(_fmt))


@query("SELECT n_name AS value FROM nation")
def round_trip_text(spark, d):
    path = f"{shared_dir(spark)}/trip-{uuid.uuid4().hex}"
    read(spark, d, "nation").select("n_name").write.text(path)
    return spark.read.text(path)


@query("SELECT c_nationkey, count(*) AS n FROM customer GROUP BY c_nationkey")
def snapshot_store(spark, d):
    store = SnapshotStore(spark, f"{shared_dir(spark)}/store-{uuid.uuid4().hex}")
    df = read(spark, d, "customer")
    store.write("state", 1, df.limit(0))
    store.write("state", 2, df)
    return store.read("state").groupBy("c_nationkey").agg(F.count("*").alias("n"))


@query("SELECT o_custkey, count(*) AS n FROM orders GROUP BY o_custkey")
def bucketed_write(spark, d):
    name = f"orders_{uuid.uuid4().hex}"
    return write_bucketed(read(spark, d, "orders").select("o_orderkey", "o_custkey"), name, "o_custkey", 8).groupBy("o_custkey").agg(F.count("*").alias("n"))


two("html_titles", r"SELECT page_id, trim(regexp_extract(html, '(?is)<title>(.*?)</title>', 1)) AS title FROM pages", lambda t, s, d: t("pages").select("page_id", F.trim(urls.title(F.col("html"))).alias("title")))
two("json_props", "SELECT CAST(json_extract_string(props, '$.k') AS BIGINT) AS k, count(*) AS n FROM events GROUP BY ALL", lambda t, s, d: t("events").groupBy(F.from_json("props", "k long")["k"].alias("k")).agg(F.count("*").alias("n")))

# predicates -------------------------------------------------------------------------------------------------
two("case_marks", "SELECT n_nationkey, CASE WHEN n_regionkey = 0 THEN 'good' WHEN n_regionkey = 1 THEN 'path' ELSE 'null' END AS mark FROM nation", lambda t, s, d: t("nation").select("n_nationkey", F.when(F.col("n_regionkey") == 0, "good").when(F.col("n_regionkey") == 1, "path").otherwise("null").alias("mark")))
two("relevance_cut", W + STATE + " SELECT oid FROM ps WHERE log_relevance > -1 AND numtries > 5", lambda t, s, d: fx.events_state(s, d).filter("log_relevance > -1 and numtries > 5").select("oid"))
two("cross_server", W + GDOC + " SELECT count(*) AS n FROM links WHERE sid_src <> sid_dst", lambda t, s, d: fx.gdoc(s, d).filter("sid_src != sid_dst").agg(F.count("*").alias("n")))
two("in_subquery_nested", "SELECT p_partkey FROM part WHERE p_partkey IN (SELECT l_partkey FROM lineitem WHERE l_orderkey IN (SELECT o_orderkey FROM orders WHERE o_totalprice > 300000))", lambda t, s, d: t("part").join(t("lineitem").join(t("orders").filter("o_totalprice > 300000").select(F.col("o_orderkey").alias("l_orderkey")), "l_orderkey", "left_semi").select(F.col("l_partkey").alias("p_partkey")), "p_partkey", "left_semi").select("p_partkey"))
two("prefix_like", "SELECT doc_id FROM documents WHERE text LIKE 'The%' OR text LIKE 'De%'", lambda t, s, d: t("documents").filter(F.col("text").startswith("The") | F.col("text").startswith("De")).select("doc_id"))
two("last_day_events", "SELECT event_id FROM events WHERE ts > (SELECT max(ts) FROM events) - INTERVAL 1 DAY", lambda t, s, d: t("events").join(F.broadcast(t("events").agg(F.max("ts").alias("now")))).filter(F.col("ts") > F.col("now") - F.expr("interval 1 day")).select("event_id"))
two("null_defaults", "SELECT d.doc_id, coalesce(quality, -1) AS quality, toxic IS NULL AS unlabelled FROM documents d LEFT JOIN labels USING (doc_id)", lambda t, s, d: t("documents").select("doc_id").join(t("labels"), "doc_id", "left").select("doc_id", F.coalesce("quality", F.lit(-1)).alias("quality"), F.col("toxic").isNull().alias("unlabelled")))

# joins ----------------------------------------------------------------------------------------------------------
_JOIN_SQL = "SELECT c_nationkey, count(*) AS n, round(sum(o_totalprice), 2) AS total FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY c_nationkey"


def _joined(hint):
    def f(t, s, d):
        c = t("customer").select("c_custkey", "c_nationkey")
        return t("orders").join(c.hint(hint), F.col("o_custkey") == F.col("c_custkey")).groupBy("c_nationkey").agg(F.count("*").alias("n"), F.round(F.sum("o_totalprice"), 2).alias("total"))

    return f


for _name, _hint in (("broadcast", "broadcast"), ("sort_merge", "merge"), ("shuffle_hash", "shuffle_hash")):
    two(f"join_{_name}", _JOIN_SQL, _joined(_hint))
two("join_left_default", "SELECT c_custkey, coalesce(count(o_orderkey), 0) AS n FROM customer LEFT JOIN orders ON o_custkey = c_custkey GROUP BY c_custkey", lambda t, s, d: t("customer").join(t("orders").groupBy("o_custkey").agg(F.count("*").alias("k")), F.col("c_custkey") == F.col("o_custkey"), "left").select("c_custkey", F.coalesce("k", F.lit(0)).alias("n")))
two("join_semi", "SELECT count(*) AS n FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders)", lambda t, s, d: t("customer").join(t("orders"), F.col("c_custkey") == F.col("o_custkey"), "left_semi").agg(F.count("*").alias("n")))
two("join_anti_frontier", W + GDOC + " SELECT DISTINCT oid_dst AS oid FROM links WHERE oid_dst NOT IN (SELECT doc_id FROM docs WHERE lang = 'en')", lambda t, s, d: fx.gdoc(s, d).select(F.col("oid_dst").alias("oid")).distinct().join(t("documents").filter("lang = 'en'").select(F.col("doc_id").alias("oid")), "oid", "left_anti"))
two("join_cross_children", "SELECT n_nationkey, r_regionkey FROM nation CROSS JOIN region", lambda t, s, d: t("nation").select("n_nationkey").crossJoin(F.broadcast(t("region").select("r_regionkey"))))
two("join_band", "SELECT s_suppkey, count(*) AS n FROM supplier JOIN part ON p_retailprice >= s_acctbal AND p_retailprice < s_acctbal + 100 GROUP BY s_suppkey", lambda t, s, d: t("part").join(F.broadcast(t("supplier").select("s_suppkey", "s_acctbal")), (F.col("p_retailprice") >= F.col("s_acctbal")) & (F.col("p_retailprice") < F.col("s_acctbal") + 100)).groupBy("s_suppkey").agg(F.count("*").alias("n")))
two("join_full_crawls", W + LOG + " SELECT coalesce(a.oid, b.oid) AS oid, a.n AS n_a, b.n AS n_b FROM (SELECT oid, count(*) AS n FROM lg WHERE seq % 3 = 0 GROUP BY oid) a FULL JOIN (SELECT oid, count(*) AS n FROM lg WHERE seq % 3 = 1 GROUP BY oid) b ON a.oid = b.oid", lambda t, s, d: fx.fetch_log(s, d).filter("seq % 3 = 0").groupBy("oid").agg(F.count("*").alias("n_a")).join(fx.fetch_log(s, d).filter("seq % 3 = 1").groupBy("oid").agg(F.count("*").alias("n_b")), "oid", "full"))
two("join_two_hop", W + GDOC + " SELECT a.oid_src AS oid, count(DISTINCT b.oid_dst) AS n FROM links a JOIN links b ON a.oid_dst = b.oid_src GROUP BY a.oid_src", lambda t, s, d: fx.gdoc(s, d).select(F.col("oid_src").alias("oid"), F.col("oid_dst").alias("mid")).join(fx.gdoc(s, d).select(F.col("oid_src").alias("mid"), F.col("oid_dst").alias("far")), "mid").groupBy("oid").agg(F.count_distinct("far").alias("n")))


@query(W + LOG + ", a AS (SELECT seq, oid, ts FROM lg WHERE event_type = 'click'), b AS (SELECT oid, ts, max(relevance) AS relevance FROM lg WHERE event_type = 'view' GROUP BY oid, ts) SELECT seq, round(relevance, 6) AS relevance FROM a ASOF LEFT JOIN b ON a.oid = b.oid AND a.ts >= b.ts")
def join_asof(spark, d):
    """Each click with the relevance of its page's last view: one union and a window, no range join."""
    log = fx.fetch_log(spark, d)
    views = log.filter("event_type = 'view'").groupBy("oid", "ts").agg(F.max("relevance").alias("relevance")).select("oid", "ts", F.lit(0).alias("side"), F.lit(None).cast("long").alias("seq"), "relevance")
    clicks = log.filter("event_type = 'click'").select("oid", "ts", F.lit(1).alias("side"), "seq", F.lit(None).cast("double").alias("relevance"))
    w = Window.partitionBy("oid").orderBy("ts", "side").rowsBetween(Window.unboundedPreceding, 0)
    return views.unionByName(clicks).withColumn("r", F.last("relevance", ignorenulls=True).over(w)).filter("side = 1").select("seq", r6("r").alias("relevance"))


@query(W + LOG + " SELECT a.seq, count(*) AS n FROM lg a JOIN lg b ON a.oid = b.oid AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR WHERE a.event_type = 'error' GROUP BY a.seq")
def join_interval(spark, d):
    log = fx.fetch_log(spark, d)
    a = log.filter("event_type = 'error'").select("seq", "oid", F.col("ts").alias("t0"))
    return a.join(log.select("oid", "ts"), "oid").filter((F.col("ts") > F.col("t0")) & (F.col("ts") <= F.col("t0") + F.expr("interval 1 hour"))).groupBy("seq").agg(F.count("*").alias("n"))


two("join_star", "SELECT r_name, p_type, count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey JOIN part ON l_partkey = p_partkey GROUP BY ALL", lambda t, s, d: t("lineitem").join(t("orders"), F.col("l_orderkey") == F.col("o_orderkey")).join(t("customer"), F.col("o_custkey") == F.col("c_custkey")).join(F.broadcast(t("nation")), F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(t("region")), F.col("n_regionkey") == F.col("r_regionkey")).join(t("part"), F.col("l_partkey") == F.col("p_partkey")).groupBy("r_name", "p_type").agg(F.count("*").alias("n")))

# aggregates ---------------------------------------------------------------------------------------------------
two("agg_basic", "SELECT event_type, count(*) AS n, round(sum(value), 4) AS s, round(avg(value), 6) AS a, min(value) AS lo, max(value) AS hi FROM events GROUP BY event_type", lambda t, s, d: t("events").groupBy("event_type").agg(F.count("*").alias("n"), F.round(F.sum("value"), 4).alias("s"), r6(F.avg("value")).alias("a"), F.min("value").alias("lo"), F.max("value").alias("hi")))
two("agg_collect", "SELECT n_regionkey, array_to_string(list_sort(list(n_name)), ',') AS names FROM nation GROUP BY n_regionkey", lambda t, s, d: t("nation").groupBy("n_regionkey").agg(F.array_join(F.sort_array(F.collect_list("n_name")), ",").alias("names")))
two("agg_distinct_mixed", "SELECT event_type, count(DISTINCT user_id) AS users, round(sum(value), 4) AS s FROM events GROUP BY event_type", lambda t, s, d: t("events").groupBy("event_type").agg(F.count_distinct("user_id").alias("users"), F.round(F.sum("value"), 4).alias("s")))
two("agg_approx_distinct", None, lambda t, s, d: t("events").groupBy("event_type").agg(F.approx_count_distinct("user_id", 0.02).alias("users")))
two("agg_percentile", "SELECT event_type, round(quantile_cont(value, 0.9), 6) AS p FROM events GROUP BY event_type", lambda t, s, d: t("events").groupBy("event_type").agg(r6(F.percentile("value", F.lit(0.9))).alias("p")))
two("agg_approx_percentile", None, lambda t, s, d: t("events").groupBy("event_type").agg(F.percentile_approx("value", 0.9).alias("p")))
two("agg_argmax", "SELECT event_type, arg_max(event_id, struct_pack(a := value, b := event_id)) AS best, arg_min(event_id, struct_pack(a := value, b := event_id)) AS worst FROM events GROUP BY event_type", lambda t, s, d: t("events").groupBy("event_type").agg(F.max_by("event_id", F.struct("value", "event_id")).alias("best"), F.min_by("event_id", F.struct("value", "event_id")).alias("worst")))
two("agg_global_share", "SELECT event_type, round(count(*) / (SELECT count(*) FROM events), 6) AS share FROM events GROUP BY event_type", lambda t, s, d: t("events").groupBy("event_type").agg(F.count("*").alias("n")).join(F.broadcast(t("events").agg(F.count("*").alias("all")))).select("event_type", r6(F.col("n") / F.col("all")).alias("share")))
two("topic_rollup", "SELECT r_name, n_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ROLLUP (r_name, n_name)", lambda t, s, d: t("customer").join(t("nation"), F.col("c_nationkey") == F.col("n_nationkey")).join(t("region"), F.col("n_regionkey") == F.col("r_regionkey")).rollup("r_name", "n_name").agg(F.count("*").alias("n")))
two("topic_cube", "SELECT lang, source, count(*) AS n FROM documents GROUP BY CUBE (lang, source)", lambda t, s, d: t("documents").cube("lang", "source").agg(F.count("*").alias("n")))


@query("SELECT lang, source, CAST(grouping(lang) * 2 + grouping(source) AS BIGINT) AS g, count(*) AS n FROM documents GROUP BY GROUPING SETS ((lang), (source), ())")
def grouping_sets(spark, d):
    return read(spark, d, "documents").groupingSets([["lang"], ["source"], []], "lang", "source").agg(F.grouping_id().cast("long").alias("g"), F.count("*").alias("n"))


two("pivot_confusion", "SELECT lang, count(*) FILTER (quality = 0) AS q0, count(*) FILTER (quality = 1) AS q1 FROM documents JOIN labels USING (doc_id) GROUP BY lang", lambda t, s, d: t("documents").join(t("labels"), "doc_id").groupBy("lang").pivot("quality", [0, 1]).count().select("lang", F.coalesce(F.col("0"), F.lit(0)).alias("q0"), F.coalesce(F.col("1"), F.lit(0)).alias("q1")))
two("unpivot", "SELECT doc_id, 'quality' AS label, quality AS value FROM labels UNION ALL SELECT doc_id, 'toxic', toxic FROM labels", lambda t, s, d: t("labels").unpivot("doc_id", ["quality", "toxic"], "label", "value"))
two("agg_log_sum_exp", "SELECT event_type, round(max(value) + ln(sum(exp(value - m))), 6) AS lse FROM (SELECT *, max(value) OVER (PARTITION BY event_type) AS m FROM events) GROUP BY event_type", lambda t, s, d: t("events").groupBy("event_type").agg(r6(log_sum_exp_agg("value")).alias("lse")))
two("histogram", "SELECT CAST(CASE WHEN value < 0 THEN 0 WHEN value >= 500 THEN 11 ELSE floor(value / 50) + 1 END AS BIGINT) AS bucket, count(*) AS n FROM events GROUP BY ALL", lambda t, s, d: t("events").groupBy(F.width_bucket("value", F.lit(0.0), F.lit(500.0), F.lit(10)).alias("bucket")).agg(F.count("*").alias("n")))
two("agg_having", "SELECT o_custkey, count(*) AS n FROM orders GROUP BY o_custkey HAVING count(*) >= 12", lambda t, s, d: t("orders").groupBy("o_custkey").agg(F.count("*").alias("n")).filter("n >= 12"))
two("agg_regression", "SELECT round(regr_slope(l_extendedprice, l_quantity), 4) AS slope, round(regr_r2(l_extendedprice, l_quantity), 6) AS r2, round(corr(l_extendedprice, l_quantity), 6) AS c FROM lineitem", lambda t, s, d: t("lineitem").agg(F.round(F.regr_slope("l_extendedprice", "l_quantity"), 4).alias("slope"), r6(F.regr_r2("l_extendedprice", "l_quantity")).alias("r2"), r6(F.corr("l_extendedprice", "l_quantity")).alias("c")))
two("agg_top_per_group", "SELECT c_nationkey, c_custkey FROM customer QUALIFY row_number() OVER (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey) <= 3", lambda t, s, d: t("customer").withColumn("r", F.row_number().over(Window.partitionBy("c_nationkey").orderBy(F.desc("c_acctbal"), "c_custkey"))).filter("r <= 3").select("c_nationkey", "c_custkey"))
two("agg_variance", "SELECT event_type, round(var_pop(value), 4) AS v, round(stddev_samp(value), 6) AS sd FROM events GROUP BY event_type", lambda t, s, d: t("events").groupBy("event_type").agg(F.round(F.var_pop("value"), 4).alias("v"), r6(F.stddev_samp("value")).alias("sd")))
two("agg_conditional", "SELECT user_id, count(*) FILTER (event_type = 'error') AS errors, round(coalesce(sum(value) FILTER (event_type = 'view'), 0), 4) AS viewed FROM events GROUP BY user_id", lambda t, s, d: t("events").groupBy("user_id").agg(F.count_if(F.col("event_type") == "error").alias("errors"), F.round(F.coalesce(F.sum(F.when(F.col("event_type") == "view", F.col("value"))), F.lit(0.0)), 4).alias("viewed")))

# windows ----------------------------------------------------------------------------------------------------------
_BAL = lambda: Window.partitionBy("c_nationkey").orderBy("c_acctbal", "c_custkey")
two("win_rank", "SELECT c_custkey, CAST(row_number() OVER w AS INTEGER) AS rn, CAST(rank() OVER v AS INTEGER) AS rk, CAST(dense_rank() OVER v AS INTEGER) AS dr FROM customer WINDOW w AS (PARTITION BY c_nationkey ORDER BY c_acctbal, c_custkey), v AS (PARTITION BY c_nationkey ORDER BY c_mktsegment)", lambda t, s, d: t("customer").select("c_custkey", F.row_number().over(_BAL()).alias("rn"), F.rank().over(Window.partitionBy("c_nationkey").orderBy("c_mktsegment")).alias("rk"), F.dense_rank().over(Window.partitionBy("c_nationkey").orderBy("c_mktsegment")).alias("dr")))
two("win_lag_lead", W + LOG + " SELECT seq, lag(seq) OVER w AS before, lead(seq) OVER w AS after FROM lg WINDOW w AS (PARTITION BY oid ORDER BY seq)", lambda t, s, d: fx.fetch_log(s, d).select("seq", F.lag("seq").over(Window.partitionBy("oid").orderBy("seq")).alias("before"), F.lead("seq").over(Window.partitionBy("oid").orderBy("seq")).alias("after")))
two("win_running_sum", W + LOG + " SELECT seq, round(sum(relevance) OVER (PARTITION BY oid ORDER BY seq), 6) AS s FROM lg", lambda t, s, d: fx.fetch_log(s, d).select("seq", r6(F.sum("relevance").over(Window.partitionBy("oid").orderBy("seq").rowsBetween(Window.unboundedPreceding, 0))).alias("s")))
two("win_last_hour", "SELECT event_id, round(avg(value) OVER (PARTITION BY event_type ORDER BY CAST(epoch(date_trunc('second', ts)) AS BIGINT) RANGE BETWEEN 3600 PRECEDING AND CURRENT ROW), 6) AS a FROM events", lambda t, s, d: t("events").withColumn("sec", F.unix_seconds(F.col("ts").cast("timestamp"))).select("event_id", r6(F.avg("value").over(Window.partitionBy("event_type").orderBy("sec").rangeBetween(-3600, 0))).alias("a")))
two("win_ntile", "SELECT c_custkey, CAST(ntile(4) OVER w AS INTEGER) AS q, round(percent_rank() OVER w, 6) AS pr, round(cume_dist() OVER w, 6) AS cd FROM customer WINDOW w AS (PARTITION BY c_nationkey ORDER BY c_acctbal, c_custkey)", lambda t, s, d: t("customer").select("c_custkey", F.ntile(4).over(_BAL()).alias("q"), r6(F.percent_rank().over(_BAL())).alias("pr"), r6(F.cume_dist().over(_BAL())).alias("cd")))
two("win_share", "SELECT c_custkey, round(c_acctbal / sum(c_acctbal) OVER (PARTITION BY c_nationkey), 6) AS share FROM customer", lambda t, s, d: t("customer").select("c_custkey", r6(F.col("c_acctbal") / F.sum("c_acctbal").over(Window.partitionBy("c_nationkey"))).alias("share")))
two("win_first_last", "SELECT c_custkey, first_value(c_custkey) OVER w AS f, last_value(c_custkey) OVER w AS l, nth_value(c_custkey, 2) OVER w AS n2 FROM customer WINDOW w AS (PARTITION BY c_nationkey ORDER BY c_acctbal, c_custkey ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)", lambda t, s, d: (lambda w: t("customer").select("c_custkey", F.first("c_custkey").over(w).alias("f"), F.last("c_custkey").over(w).alias("l"), F.nth_value("c_custkey", 2).over(w).alias("n2")))(_BAL().rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)))

# sorts, limits, sets -----------------------------------------------------------------------------------------------
two("sort_mixed_top", "SELECT event_id FROM events ORDER BY user_id, value DESC NULLS LAST, event_id LIMIT 100", lambda t, s, d: t("events").orderBy(F.asc_nulls_first("user_id"), F.desc_nulls_last("value"), "event_id").limit(100).select("event_id"))
two("page_of_rows", "SELECT doc_id FROM documents ORDER BY doc_id LIMIT 20 OFFSET 40", lambda t, s, d: t("documents").orderBy("doc_id").offset(40).limit(20).select("doc_id"))
two("sorted_partitions", W + GDOC + " SELECT oid_src, oid_dst FROM links", lambda t, s, d: fx.gdoc(s, d).select("oid_src", "oid_dst").repartition("oid_src").sortWithinPartitions("oid_src", "oid_dst"))
two("union_missing", "SELECT n_nationkey AS id, n_name AS name, n_regionkey AS up FROM nation UNION ALL SELECT r_regionkey, r_name, NULL FROM region", lambda t, s, d: t("nation").select(F.col("n_nationkey").alias("id"), F.col("n_name").alias("name"), F.col("n_regionkey").alias("up")).unionByName(t("region").select(F.col("r_regionkey").alias("id"), F.col("r_name").alias("name")), allowMissingColumns=True))
_EV = lambda s, d, k: fx.fetch_log(s, d).filter(F.col("seq") % 3 == k).select("oid", "sid")
two("set_intersect", W + LOG + " SELECT oid, sid FROM lg WHERE seq % 3 = 0 INTERSECT SELECT oid, sid FROM lg WHERE seq % 3 = 1", lambda t, s, d: _EV(s, d, 0).intersect(_EV(s, d, 1)))
two("set_intersect_all", W + LOG + " SELECT oid, sid FROM lg WHERE seq % 3 = 0 INTERSECT ALL SELECT oid, sid FROM lg WHERE seq % 3 = 1", lambda t, s, d: _EV(s, d, 0).intersectAll(_EV(s, d, 1)))
two("set_except_all", W + LOG + " SELECT oid, sid FROM lg WHERE seq % 3 = 0 EXCEPT ALL SELECT oid, sid FROM lg WHERE seq % 3 = 1", lambda t, s, d: _EV(s, d, 0).exceptAll(_EV(s, d, 1)))
two("set_subtract", W + LOG + " SELECT oid, sid FROM lg WHERE seq % 3 = 0 EXCEPT SELECT oid, sid FROM lg WHERE seq % 3 = 1", lambda t, s, d: _EV(s, d, 0).subtract(_EV(s, d, 1)))
two("distinct_urls", "SELECT DISTINCT url FROM pages", lambda t, s, d: t("pages").select("url").dropDuplicates(["url"]))

# scalar families ----------------------------------------------------------------------------------------------------
two("fn_strings", "SELECT page_id, regexp_extract(url, '://([^/]+)', 1) AS host, length(url) AS n, upper(substr(url, 1, 5)) AS head, replace(url, '/', '|') AS bars FROM pages", lambda t, s, d: t("pages").select("page_id", F.parse_url("url", F.lit("HOST")).alias("host"), F.length("url").cast("long").alias("n"), F.upper(F.substring("url", 1, 5)).alias("head"), F.translate("url", "/", "|").alias("bars")))
two("fn_portable_hash", "SELECT page_id, ('0x' || substr(md5(url), 1, 15))::BIGINT AS h FROM pages", lambda t, s, d: t("pages").select("page_id", portable_id(F.col("url")).alias("h")))
two("fn_native_hash", None, lambda t, s, d: t("pages").select("page_id", F.xxhash64("url").alias("h"), F.crc32(F.col("url").cast("binary")).alias("c")))
two("fn_math", "SELECT event_id, round(ln(1 + value), 6) AS l, round(sqrt(value), 6) AS q, greatest(value, 50.0) AS g FROM events", lambda t, s, d: t("events").select("event_id", r6(F.log1p("value")).alias("l"), r6(F.sqrt("value")).alias("q"), F.greatest("value", F.lit(50.0)).alias("g")))
two("fn_dates", "SELECT o_orderkey, CAST(year(o_orderdate) AS INTEGER) AS y, CAST(month(o_orderdate) AS INTEGER) AS m, CAST(date_diff('day', DATE '1992-01-01', CAST(o_orderdate AS DATE)) AS INTEGER) AS days FROM orders", lambda t, s, d: t("orders").select("o_orderkey", F.year("o_orderdate").alias("y"), F.month("o_orderdate").alias("m"), F.datediff(F.col("o_orderdate").cast("date"), F.lit("1992-01-01").cast("date")).alias("days")))
two("fn_arrays", "SELECT vec_id, round(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x::DOUBLE)), 6) AS sq, len(list_filter(embedding, lambda x: x > 0)) AS pos FROM embeddings", lambda t, s, d: t("embeddings").select("vec_id", r6(F.aggregate("embedding", F.lit(0.0), lambda a, x: a + x.cast("double") * x.cast("double"))).alias("sq"), F.size(F.filter("embedding", lambda x: x > 0)).cast("long").alias("pos")))
two("fn_maps", "SELECT user_id, count(DISTINCT event_type) AS kinds, max(n) AS most FROM (SELECT user_id, event_type, count(*) AS n FROM events GROUP BY ALL) GROUP BY user_id", lambda t, s, d: t("events").groupBy("user_id", "event_type").agg(F.count("*").alias("n")).groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m")).select("user_id", F.size(F.map_keys("m")).cast("long").alias("kinds"), F.array_max(F.map_values("m")).alias("most")))
two("fn_json_out", """SELECT event_id, '{"k":' || json_extract_string(props, '$.k') || '}' AS j FROM events""", lambda t, s, d: t("events").select("event_id", F.to_json(F.struct(F.get_json_object("props", "$.k").cast("long").alias("k"))).alias("j")))
two("fn_null_safe", "SELECT event_id, value / nullif(CAST(user_id % 3 AS DOUBLE), 0) AS v FROM events", lambda t, s, d: t("events").select("event_id", F.try_divide("value", (F.col("user_id") % 3).cast("double")).alias("v")))

# registered functions and sources ---------------------------------------------------------------------------------------
two("udf_resolve", r"""WITH pl AS (SELECT page_id, url, unnest(regexp_extract_all(html, 'href="([^"]+)"', 1)) AS href FROM pages) SELECT page_id, regexp_extract(url, '^([a-z]+://[^/?#]+)', 1) || href AS target FROM pl WHERE starts_with(href, '/')""", lambda t, s, d: t("pages").select("page_id", "url", F.explode(urls.hrefs(F.col("html"))).alias("href")).filter("href like '/%'").select("page_id", url_resolve("url", "href").alias("target")))


@query(r"""WITH u AS (SELECT page_id, list_filter(string_split(regexp_replace(regexp_replace(url, '[?#].*$', ''), '^[a-z]+://[^/]+/?', ''), '/'), lambda x: x <> '') AS p FROM pages) SELECT page_id, len(p) AS n FROM u WHERE len(p) > 0""")
def udtf_prefixes(spark, d):
    register(spark)
    read(spark, d, "pages").createOrReplaceTempView("pages_for_prefixes")
    return spark.sql("SELECT page_id, count(*) AS n FROM pages_for_prefixes, LATERAL url_prefixes(url) GROUP BY page_id")


@query("SELECT count(*) AS n FROM documents WHERE doc_id % 7 = 0")
def frontier_feed_source(spark, d):
    from ..sources.feed import FrontierFeed

    spark.dataSource.register(FrontierFeed)
    n = read(spark, d, "documents").count()
    feed = spark.read.format("frontier_feed").option("pages", str(n)).option("batch", "100").load()
    return feed.filter("oid % 7 = 0").agg(F.count("*").alias("n"))


@query()
def state_schemas(spark, d):
    """Names and column counts of the engine's state tables."""
    return spark.createDataFrame([(k, len(v.split(", "))) for k, v in SCHEMAS.items()], "name string, n_columns int")
