"""The engine as one system: classifier, distiller and frontier together, and what triggers them again."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import udfs
from ..operators import classify, crawl, distill, evaluate, frontier, graph, train
from ..operators.taxonomy import T_LANG, build
from ..sources import fixtures as fx
from ..sources.tables import read, stored
from .classification import COND, LANG_EX, LIK, chain_sql, lang_model, rounded, terms_sql, train_sql
from .graphs import _SEEDS, GDOC, LOG, STATE, W, crawl_sql, seeds, weighted_sql
from .registry import query

#: All documents classified by the model of the even ones: rl (did, rel, kcid of the best leaf).
ALL_PROBS = terms_sql("train_terms", "WHERE doc_id % 2 = 0") + ", " + train_sql(LANG_EX, T_LANG) + ", " + terms_sql("test_terms") + ", " + LIK + ", " + COND + ", " + chain_sql(T_LANG)
RL = ALL_PROBS + ", rl AS (SELECT did, round(sum(CASE WHEN kcid = 21 THEN exp(log_prob) ELSE 0 END), 3) AS rel, arg_max(kcid, log_prob) FILTER (WHERE kcid > 2) AS best FROM probs GROUP BY did)"
CLASSIFIED = RL + ", " + GDOC.replace("CASE WHEN lang = 'es' THEN 0.9::DOUBLE ELSE 0.1::DOUBLE END AS rel FROM documents", "coalesce(rl.rel, 0) AS rel, coalesce(rl.best = 21, false) AS passes FROM documents LEFT JOIN rl ON rl.did = doc_id")
LOT = "('0x' || substr(md5(s.oid::VARCHAR), 1, 15))::BIGINT"


def hard_sql(rounds: int) -> str:
    """The unrolled crawl in which only pages that pass the hard gate insert their links."""
    return crawl_sql(rounds, "s.tries, s.relevance DESC").replace("doc_id % 17 = 3 AS fails", "passes, doc_id % 17 = 3 AS fails").replace("SELECT s.oid, u.rel,", "SELECT s.oid, u.rel, u.passes,").replace("WHERE NOT failed GROUP BY oid_dst", "WHERE NOT failed AND passes GROUP BY oid_dst")


def classified(spark, d) -> DataFrame:
    """oid, relevance (three digits), kcid of every document with terms, by the model of the even ones."""

    def work() -> DataFrame:
        probs = classify.bulk_tree(fx.lang_terms(spark, d), lang_model(spark, d))
        leaf = classify.route_best_leaf(probs, T_LANG).select("did", "kcid")
        return rounded(classify.relevance(probs, T_LANG).join(leaf, "did").select(F.col("did").alias("oid"), "relevance", "kcid"), relevance=3)

    return stored(spark, d, "classified", work)


def universe(spark, d, good: tuple[int, ...] = (21,)) -> DataFrame:
    """Pages with the classifier's relevance and gate; the crawler reads a page's once it has checked it out."""
    s = fx.gdoc_state(spark, d).select("oid", "sid").join(classified(spark, d), "oid", "left")
    return s.select("oid", "sid", F.coalesce("relevance", F.lit(0.0)).alias("relevance"), F.coalesce(F.col("kcid").isin(*good), F.lit(False)).alias("passes"), (F.col("oid") % 17 == 3).alias("fails"), (F.col("oid") % 97 == 5).alias("dead"))


def _rounds(spark, d, policy: str, rule: str = "soft") -> DataFrame:
    return crawl.run(universe(spark, d), fx.gdoc(spark, d), seeds(spark, d), 1_000, 10, policy=policy, rule=rule, max_rounds=3).log.select("round", "oid", "relevance")


@query(W + CLASSIFIED + _SEEDS + crawl_sql(3, "s.tries, s.relevance DESC"))
def classified_crawl_soft(spark, d):
    """The first rounds of a crawl steered by the classifier."""
    return _rounds(spark, d, "soft")


@query(W + CLASSIFIED + _SEEDS + hard_sql(3))
def classified_crawl_hard(spark, d):
    return _rounds(spark, d, "soft", "hard")


@query(W + CLASSIFIED + _SEEDS + crawl_sql(3, "s.seq"))
def classified_crawl_fifo(spark, d):
    return _rounds(spark, d, "fifo")


@query(W + CLASSIFIED + _SEEDS + crawl_sql(3, LOT))
def classified_crawl_random(spark, d):
    return _rounds(spark, d, "random")


@query()
def harvest_curves(spark, d):
    """Moving harvest of the four crawls after each fetch, classifier-steered, with boosts from hubs for the soft one; budget a fifth of the pages."""
    u, s = stored(spark, d, "universe", lambda: universe(spark, d)), seeds(spark, d)
    g = stored(spark, d, "gdoc by source", lambda: fx.gdoc(spark, d).repartition("oid_src"))
    budget = max(20, u.count() // 5)
    out = None
    for name, kw in {"soft": {"boost_every": 2}, "hard": {"rule": "hard"}, "fifo": {"policy": "fifo"}, "random": {"policy": "random"}}.items():
        log = crawl.run(u, g, s, budget, -(-budget // 5), **kw).log
        curve = evaluate.harvest_curve(log, max(5, budget // 5)).withColumn("crawl", F.lit(name))
        out = curve if out is None else out.unionByName(curve)
    return rounded(out.select("crawl", "seq", "harvest"), harvest=6)


@query()
def stagnation_repair(spark, d):
    """The crawl of a topic, and again with its parent marked good: the harvest must not fall, nor the crawl end earlier."""
    rows = []
    probs = stored(spark, d, "classified tree", lambda: classify.bulk_tree(fx.lang_terms(spark, d), lang_model(spark, d)))
    for name, tree in (("topic", T_LANG), ("parent", T_LANG.remark(2))):
        rel = rounded(classify.relevance(probs, tree).select(F.col("did").alias("oid"), "relevance"), relevance=3)
        leaves = tuple(k for k in tree.leaves() if tree.good & set(tree.ancestors(k)))
        u = universe(spark, d, leaves).drop("relevance").join(rel, "oid", "left").fillna(0.0, ["relevance"])
        r = crawl.run(u, fx.gdoc(spark, d), seeds(spark, d), 60, 20, rule="hard")
        h = evaluate.harvest(r.log).first()
        rows.append((name, h.harvest, h.fetched, r.stagnated))
    return spark.createDataFrame(rows, "marked string, harvest double, fetched long, stagnated boolean")


@query(W + RL + " SELECT CAST(CASE WHEN kcid IN (2, 21, 22) THEN 2 ELSE kcid END AS INTEGER) AS topic, count(*) AS n FROM (SELECT CAST(best AS INTEGER) AS kcid FROM rl) GROUP BY ALL")
def remarked_topic_counts(spark, d):
    """Pages by topic once the parent stands for its children."""
    tree = T_LANG.remark(2)
    under = [k for k in tree.parent if 2 in tree.ancestors(k)]
    return classified(spark, d).groupBy(F.when(F.col("kcid").isin(under), 2).otherwise(F.col("kcid")).alias("topic")).agg(F.count("*").alias("n"))


@query(W + RL + ", " + LOG + " SELECT max(rel) < 0.95 AS stagnated FROM rl WHERE did % 3 = 0")
def stagnation_classified(spark, d):
    """Whether no page of a frontier (every third document) passes."""
    s = classified(spark, d).filter("oid % 3 = 0").withColumn("visited", F.lit(False))
    return evaluate.stagnated(s, 0.95)


@query(W + LOG + " SELECT round(avg(relevance) FILTER (ok) / avg(relevance) FILTER (NOT ok), 6) AS ratio, round(log10(avg(relevance) FILTER (ok) / avg(relevance) FILTER (NOT ok)), 6) AS magnitudes FROM lg")
def harvest_ratio_log(spark, d):
    log = fx.fetch_log(spark, d)
    return rounded(evaluate.harvest_ratio(log.filter("ok"), log.filter("not ok")), ratio=6, magnitudes=6)


@query(W + CLASSIFIED + " SELECT doc_id AS oid, rel AS relevance FROM docs WHERE rel > 0.5")
def crawl_all_then_filter(spark, d):
    return crawl.crawl_then_filter(universe(spark, d), 0.5)


@query(W + RL + " SELECT doc_id AS oid, round(CASE WHEN doc_id % 2 = 1 AND rl.did IS NOT NULL THEN CASE WHEN rl.rel > 0 THEN ln(rl.rel) ELSE -745 END ELSE -1 END, 4) AS log_relevance, CAST(CASE WHEN doc_id % 2 = 1 AND rl.did IS NOT NULL THEN best ELSE 0 END AS INTEGER) AS kcid FROM documents LEFT JOIN rl ON rl.did = doc_id")
def rescore_visited(spark, d):
    """Visited pages (odd ids) under a new model; the others keep what they had. Relevance counts to three digits here."""
    state = fx.gdoc_state(spark, d).select("oid", (F.col("oid") % 2).cast("int").alias("numtries"), F.lit(-1.0).alias("log_relevance"), F.lit(0).alias("kcid"))
    got = classify.rescore(state, fx.lang_terms(spark, d), lang_model(spark, d))
    three = F.round(F.exp("log_relevance"), 3)
    shown = F.when((F.col("kcid") != 0) & (three > 0), F.ln(three)).when(F.col("kcid") != 0, F.lit(classify.FLOOR)).otherwise(F.col("log_relevance"))
    return got.select("oid", F.round(shown, 4).alias("log_relevance"), "kcid")


_REL = "SELECT doc_id AS oid, rel AS relevance FROM docs"
_OLD = weighted_sql(2, _REL, 0.5).replace("FROM links l", "FROM links_old l")
_WARM = re.sub(r"\b([ah])([12])\b", r"\g<1>x\2", weighted_sql(2, _REL, 0.5)).replace("wl AS", "wlx AS").replace("FROM wl ", "FROM wlx ").split("wlx AS", 1)[1].split("a0 AS", 1)
_WARM = "wlx AS" + _WARM[0] + "hx1 AS" + _WARM[1].split("hx1 AS", 1)[1].replace("JOIN a0 ON", "JOIN a2 ON")


@query(W + GDOC + ", links_old AS (SELECT * FROM links WHERE seen_at < DATE '2024-07-01'), " + _OLD + ", " + _WARM + " SELECT oid, round(score, 8) AS score FROM ax2")
def redistil_after_new_links(spark, d):
    """More than a twentieth of the links are new, so the scores are worked out again, from the earlier ones on."""
    g, s = fx.gdoc(spark, d), fx.gdoc_state(spark, d).select("oid", "relevance")
    old, new = g.filter("seen_at < date '2024-07-01'"), g.filter("seen_at >= date '2024-07-01'")
    before = distill.run(old, s, rho=0.5, max_iter=2)
    return rounded(distill.refresh(before, old, new, s, rho=0.5, max_iter=2).authorities, score=8)


@query(W + GDOC + _SEEDS + ", n1 AS (SELECT oid FROM seeds UNION SELECT oid_dst FROM links JOIN seeds ON oid_src = oid) SELECT oid FROM n1 UNION SELECT oid_dst FROM links JOIN n1 ON oid_src = oid")
def neighbourhood_2hops(spark, d):
    return graph.neighbourhood(fx.gdoc(spark, d), seeds(spark, d), 2)


@query(W + GDOC + ", " + weighted_sql(3, _REL, 0.5) + " SELECT oid, round(score, 9) AS score FROM h3 ORDER BY round(score, 9) DESC, oid LIMIT 10")
def top_hubs(spark, d):
    r = distill.run(fx.gdoc(spark, d), fx.gdoc_state(spark, d).select("oid", "relevance"), rho=0.5, max_iter=3)
    return distill.top(rounded(r.hubs, score=9), 10)


@query(W + STATE + " SELECT ps.oid, CAST(coalesce(load, 0) AS BIGINT) AS serverload FROM ps LEFT JOIN (SELECT sid, count(DISTINCT oid) AS load FROM lg GROUP BY sid) USING (sid)")
def refreshed_serverload(spark, d):
    return frontier.refresh_serverload(fx.events_state(spark, d), fx.fetch_log(spark, d)).select("oid", "serverload")


@query(W + RL + " SELECT CAST(best AS INTEGER) AS kcid, count(*) AS n, round(avg(rel), 4) AS relevance FROM rl GROUP BY ALL")
def adhoc_views(spark, d):
    """Ad-hoc SQL over the views of relevance and topic."""
    c = classified(spark, d)
    udfs.register_views(c.select("oid", "relevance"), c.select("oid", "kcid"))
    return spark.sql("SELECT kcid, count(*) AS n, round(avg(relevance), 4) AS relevance FROM relevance_of JOIN topic_of USING (oid) GROUP BY kcid")


@query("SELECT doc_id, CAST(length(text) AS BIGINT) AS plain, CAST(length(text) AS BIGINT) AS arrow, CAST(length(text) AS BIGINT) AS vectorised FROM documents")
def udf_variants(spark, d):
    """One function as a plain, an Arrow-optimised and a pandas UDF."""
    plain, arrow, vectorised = udfs.length_variants()
    return read(spark, d, "documents").select("doc_id", plain("text").alias("plain"), arrow("text").alias("arrow"), vectorised("text").alias("vectorised"))


@query("SELECT true AS recovered")
def sampler_recovery(spark, d):
    """Documents drawn from a model train a model whose frequent parameters lie near the first one's."""
    terms = spark.createDataFrame([(1, 1, 60), (1, 2, 30), (1, 3, 10), (2, 3, 40), (2, 4, 60)], "did long, tid long, freq long")
    tree = build([(0, 1, "A"), (0, 2, "B")], (1,))
    model = train.fit(terms, spark.createDataFrame([(1, 1), (2, 2)], "did long, topic int"), tree)
    drawn = train.generate_docs(model, 400, 60)
    again = train.fit(drawn.select("did", "tid", "freq"), drawn.select("did", "topic").distinct(), tree)
    both = train.theta_of(model).join(train.theta_of(again).withColumnRenamed("theta", "got"), ["pcid", "kcid", "tid"])
    return both.agg((F.max(F.abs(F.col("theta") - F.col("got"))) < 0.02).alias("recovered"))

