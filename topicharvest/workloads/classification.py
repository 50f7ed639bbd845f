"""Workloads of the classifier on languages, labels, baskets and vectors."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import urls
from ..functions.text import doc_terms, packed_terms
from ..operators import baseline, classify, costs, evaluate, train
from ..operators.taxonomy import T_FLAT, T_LABEL, T_LANG, Tree, t_geo
from ..sources import fixtures as fx
from ..sources.tables import read, snapshot
from .registry import query

HASH = "('0x' || substr(md5(term), 1, 15))::BIGINT"
LEAF = "CASE lang WHEN 'en' THEN 11 WHEN 'de' THEN 12 WHEN 'es' THEN 21 WHEN 'fr' THEN 22 END"


def terms_sql(name: str, where: str = "", src: str = "documents", did: str = "doc_id", text: str = "text") -> str:
    return rf"{name} AS (SELECT did, {HASH} AS tid, CAST(count(*) AS BIGINT) AS freq FROM (SELECT {did} AS did, unnest(regexp_extract_all(lower({text}), '(\p{{L}}+)', 1)) AS term FROM {src} {where}) GROUP BY did, term)"


def edges_sql(tree: Tree) -> str:
    up = tree.parent
    rows = ", ".join(f"({k}, {up[a]}, {a})" for k in up for a in tree.ancestors(k) if a in up)
    return f"edges(topic, pcid, kcid) AS (VALUES {rows})"


def train_sql(examples: str, tree: Tree | None = None, edges: str | None = None) -> str:
    """CTEs ex, cnt, den, st from `train_terms` and a query of (did, topic)."""
    return f"""{edges or edges_sql(tree)}, ex AS (SELECT pcid, kcid, did FROM ({examples}) JOIN edges USING (topic)),
    cnt AS (SELECT pcid, kcid, tid, sum(freq) AS cnt, count(*) AS docs FROM train_terms JOIN ex USING (did) GROUP BY ALL),
    w AS (SELECT pcid, count(DISTINCT tid) AS w FROM cnt GROUP BY pcid), mass AS (SELECT pcid, kcid, sum(cnt) AS mass FROM cnt GROUP BY ALL),
    sz AS (SELECT pcid, kcid, count(*) AS n FROM ex GROUP BY ALL),
    den AS (SELECT pcid, kcid, ln(w + mass) AS logdenom, ln(n * 1.0 / sum(n) OVER (PARTITION BY pcid)) AS logprior FROM sz JOIN mass USING (pcid, kcid) JOIN w USING (pcid)),
    st AS (SELECT pcid, kcid, tid, ln(1 + cnt) - logdenom AS logtheta FROM cnt JOIN den USING (pcid, kcid))"""


LIK = """feat AS (SELECT DISTINCT pcid, tid FROM st), len AS (SELECT did, pcid, sum(freq) AS len FROM test_terms JOIN feat USING (tid) GROUP BY ALL),
    m AS (SELECT did, pcid, kcid, sum(freq * (logtheta + logdenom)) AS m FROM test_terms JOIN st USING (tid) JOIN den USING (pcid, kcid) GROUP BY ALL),
    lik AS (SELECT d.did, den.pcid, den.kcid, coalesce(m, 0) - coalesce(len, 0) * logdenom AS loglik, logprior FROM (SELECT DISTINCT did FROM test_terms) d CROSS JOIN den LEFT JOIN len ON len.did = d.did AND len.pcid = den.pcid LEFT JOIN m ON m.did = d.did AND m.pcid = den.pcid AND m.kcid = den.kcid)"""
COND = """x AS (SELECT *, max(loglik + logprior) OVER (PARTITION BY did, pcid) AS top FROM lik),
    cond AS (SELECT did, pcid, kcid, loglik + logprior - top - ln(sum(exp(loglik + logprior - top)) OVER (PARTITION BY did, pcid)) AS lp FROM x)"""


def chain_sql(tree: Tree) -> str:
    rows = ", ".join(f"({a}, {k})" for k in tree.parent for a in tree.ancestors(k) if a != 0)
    return f"closure(anc, des) AS (VALUES {rows}), probs AS (SELECT did, CAST(des AS INTEGER) AS kcid, sum(lp) AS log_prob FROM cond JOIN closure ON anc = kcid GROUP BY did, des)"


LANG_EX = f"SELECT doc_id AS did, {LEAF} AS topic FROM documents WHERE doc_id % 2 = 0"
TRAIN = "WITH " + terms_sql("train_terms", "WHERE doc_id % 2 = 0") + ", " + train_sql(LANG_EX, T_LANG)
TEST = TRAIN + ", " + terms_sql("test_terms", "WHERE doc_id % 2 = 1") + ", " + LIK
PROBS = TEST + ", " + COND + ", " + chain_sql(T_LANG)
BEST = PROBS + ", best AS (SELECT did, CAST(kcid AS INTEGER) AS kcid, log_prob FROM probs WHERE kcid IN (11, 12, 21, 22) QUALIFY row_number() OVER (PARTITION BY did ORDER BY log_prob DESC, kcid) = 1)"


_MODELS: dict[tuple, train.Model] = {}


def kept_model(spark, d, name, build) -> train.Model:
    """A model of an input folder, trained once in an application; its statistics are snapshots."""
    key = (spark.sparkContext.applicationId, d, name)
    if key not in _MODELS:
        m = build()
        _MODELS[key] = train.Model(m.tree, snapshot(m.stats), snapshot(m.denoms))
    return _MODELS[key]


def lang_model(spark, d, tree=T_LANG, **kw):
    build = lambda: train.fit(fx.lang_terms(spark, d, "train"), fx.lang_examples(spark, d), tree, **kw)
    return kept_model(spark, d, f"lang {sorted(tree.parent.items())} {sorted(tree.good)} {sorted(kw.items())}", build)


def geo_model(spark, d):
    tree, terms, ex = geo(spark, d)
    return kept_model(spark, d, "geo", lambda: train.fit(terms, ex, tree))


def prepare(spark, d) -> None:
    """Terms and models that the classification workloads share."""
    fx.lang_terms(spark, d, "test")
    for m in (lang_model(spark, d), geo_model(spark, d)):
        m.packed([0]), m.packed(m.tree.inner())


def lang_probs(spark, d, **kw) -> DataFrame:
    return classify.bulk_tree(fx.lang_terms(spark, d, "test"), lang_model(spark, d), **kw)


def rounded(df: DataFrame, **digits: int) -> DataFrame:
    """Rounded, so that the order of summation doesn't show."""
    return df.withColumns({c: F.round(c, n) for c, n in digits.items()})


@query("WITH " + terms_sql("dt") + " SELECT count(*) AS n_rows, CAST(sum(freq) AS BIGINT) AS n_tokens, count(DISTINCT tid) AS n_terms FROM dt")
def doc_terms_count(spark, d):
    return fx.lang_terms(spark, d).agg(F.count("*").alias("n_rows"), F.sum("freq").alias("n_tokens"), F.count_distinct("tid").alias("n_terms"))


@query("WITH " + terms_sql("dt") + " SELECT tid, CAST(sum(freq) AS BIGINT) AS freq, count(*) AS docs FROM dt GROUP BY tid HAVING count(*) >= 5")
def term_document_frequency(spark, d):
    return fx.lang_terms(spark, d).groupBy("tid").agg(F.sum("freq").alias("freq"), F.count("*").alias("docs")).filter("docs >= 5")


@query(TRAIN + " SELECT CAST(kcid AS INTEGER) AS kcid, tid, round(logtheta, 6) AS logtheta FROM st WHERE pcid = 0")
def train_stats_root(spark, d):
    return rounded(lang_model(spark, d).stats.filter("pcid = 0").select("kcid", "tid", "logtheta"), logtheta=6)


@query(TRAIN + " SELECT CAST(pcid AS INTEGER) AS pcid, CAST(kcid AS INTEGER) AS kcid, round(logdenom, 6) AS logdenom, round(logprior, 6) AS logprior FROM den")
def train_denominators_priors(spark, d):
    return rounded(lang_model(spark, d).denoms, logdenom=6, logprior=6)


@query(TRAIN + " SELECT CAST(pcid AS INTEGER) AS pcid, tid, CAST(count(*) AS INTEGER) AS n_recs, CAST(min(kcid) AS INTEGER) AS first_child FROM st GROUP BY ALL")
def packed_stats(spark, d):
    return train.pack(lang_model(spark, d).stats).select("pcid", "tid", F.size("recs").alias("n_recs"), F.col("recs")[0]["kcid"].alias("first_child"))


@query(TRAIN + " SELECT CAST(pcid AS INTEGER) AS pcid, tid FROM (SELECT pcid, tid, sum(docs) AS score FROM cnt GROUP BY ALL) QUALIFY row_number() OVER (PARTITION BY pcid ORDER BY score DESC, tid) <= 50")
def feature_topk_df(spark, d):
    by = train.examples_by_edge(fx.lang_examples(spark, d), T_LANG)
    return train.select_features(fx.lang_terms(spark, d, "train"), by, "df", 50)


_FULL = """, pairs AS (SELECT DISTINCT pcid, tid FROM cnt), filled AS (SELECT p.pcid, s.kcid, p.tid, s.n, coalesce(c.docs, 0) AS docs FROM pairs p JOIN sz s USING (pcid) LEFT JOIN cnt c ON c.pcid = p.pcid AND c.kcid = s.kcid AND c.tid = p.tid),
    f AS (SELECT *, sum(n) OVER (PARTITION BY pcid, tid) AS al, sum(docs) OVER (PARTITION BY pcid, tid) AS wi FROM filled)"""


@query(TRAIN + _FULL + """ SELECT CAST(pcid AS INTEGER) AS pcid, tid, round(sum(CASE WHEN n * wi > 0 THEN (docs - n * wi / al) ** 2 / (n * wi / al) ELSE 0 END + CASE WHEN n * (al - wi) > 0 THEN (n - docs - n * (al - wi) / al) ** 2 / (n * (al - wi) / al) ELSE 0 END), 4) AS score FROM f GROUP BY ALL HAVING sum(docs) >= 20""")
def feature_scores_chi2(spark, d):
    return _scores(spark, d, "chi2")


@query(TRAIN + _FULL + """ SELECT CAST(pcid AS INTEGER) AS pcid, tid, round(sum(CASE WHEN docs > 0 AND n * wi > 0 THEN docs / al * ln(docs * al / (n * wi)) ELSE 0 END + CASE WHEN n - docs > 0 AND al > wi THEN (n - docs) / al * ln((n - docs) * al / (n * (al - wi))) ELSE 0 END), 4) AS score FROM f GROUP BY ALL HAVING sum(docs) >= 20""")
def feature_scores_mutual_info(spark, d):
    return _scores(spark, d, "mutual_info")


@query(TRAIN + """, ln_ AS (SELECT did, sum(freq) AS len FROM train_terms GROUP BY did), r AS (SELECT pcid, kcid, tid, sum(freq / len) AS s1, sum((freq / len) ** 2) AS s2, count(*) AS docs FROM train_terms JOIN ln_ USING (did) JOIN ex USING (did) GROUP BY ALL),
    pairs AS (SELECT pcid, tid, sum(docs) AS docs FROM r GROUP BY ALL HAVING sum(docs) >= 20), g AS (SELECT p.pcid, p.tid, coalesce(s1, 0) / n AS mean, greatest(coalesce(s2, 0) / n - (coalesce(s1, 0) / n) ** 2, 0) AS var FROM pairs p JOIN sz s USING (pcid) LEFT JOIN r ON r.pcid = p.pcid AND r.kcid = s.kcid AND r.tid = p.tid)
    SELECT CAST(pcid AS INTEGER) AS pcid, tid, round(CASE WHEN sum(var) > 0 THEN greatest(count(*) * sum(mean * mean) - sum(mean) ** 2, 0) / sum(var) ELSE 0 END, 4) AS score FROM g GROUP BY ALL""")
def feature_scores_fisher(spark, d):
    return _scores(spark, d, "fisher")


def _scores(spark, d, method):
    terms, by = fx.lang_terms(spark, d, "train"), train.examples_by_edge(fx.lang_examples(spark, d), T_LANG)
    often = terms.join(by, "did").groupBy("pcid", "tid").agg(F.count("*").alias("docs")).filter("docs >= 20").drop("docs")
    return rounded(train.feature_scores(terms, by, method).join(often, ["pcid", "tid"], "left_semi"), score=4)


@query(TEST + " SELECT did, CAST(kcid AS INTEGER) AS kcid, round(loglik, 4) AS loglik FROM lik WHERE pcid = 0")
def bulk_root_loglik(spark, d):
    return rounded(classify.bulk_node(fx.lang_terms(spark, d, "test"), lang_model(spark, d), 0), loglik=4)


@query(TEST + " SELECT did, CAST(kcid AS INTEGER) AS kcid, round(loglik, 4) AS loglik FROM lik WHERE pcid = 0 AND did IN (SELECT did FROM len WHERE pcid = 0)")
def bulk_root_printed_scope(spark, d):
    return rounded(classify.bulk_node(fx.lang_terms(spark, d, "test"), lang_model(spark, d), 0, keep_featureless=False), loglik=4)


@query(TEST + " SELECT did, CAST(kcid AS INTEGER) AS kcid, round(loglik, 4) AS loglik FROM lik WHERE pcid = 0")
def probe_narrow_loglik(spark, d):
    return rounded(classify.probe_narrow(fx.lang_terms(spark, d, "test"), lang_model(spark, d), 0).drop("probes"), loglik=4)


@query(TEST + " SELECT did, CAST(kcid AS INTEGER) AS kcid, round(loglik, 4) AS loglik FROM lik WHERE pcid = 0")
def probe_packed_loglik(spark, d):
    return rounded(classify.probe_packed(fx.lang_terms(spark, d, "test"), lang_model(spark, d), 0).drop("probes"), loglik=4)


@query(TEST + " SELECT did, CAST(kcid AS INTEGER) AS kcid, round(loglik, 4) AS loglik FROM lik WHERE pcid = 2 AND did IN (SELECT did FROM len WHERE pcid = 2)")
def packed_dot_loglik(spark, d):
    return rounded(classify.packed_dot(packed_terms(fx.lang_terms(spark, d, "test")), lang_model(spark, d), 2), loglik=4)


@query(TEST + " SELECT did, CAST(pcid AS INTEGER) AS pcid, CAST(kcid AS INTEGER) AS kcid, round(loglik, 4) AS loglik FROM lik")
def single_pass_loglik(spark, d):
    return rounded(classify.single_pass(fx.lang_terms(spark, d, "test"), lang_model(spark, d)), loglik=4)


@query(TEST + ", " + COND + " SELECT did, CAST(kcid AS INTEGER) AS kcid, round(exp(lp), 6) AS prob FROM cond WHERE pcid = 0")
def bulk_root_posterior(spark, d):
    lik = classify.bulk_node(fx.lang_terms(spark, d, "test"), lang_model(spark, d), 0).withColumn("pcid", F.lit(0))
    return classify.conditional(lik, lang_model(spark, d)).select("did", "kcid", F.round(F.exp("lp"), 6).alias("prob"))


@query(TEST + """, y AS (SELECT *, max(loglik) OVER (PARTITION BY did, pcid) AS top FROM lik) SELECT did, CAST(kcid AS INTEGER) AS kcid, round(exp(loglik - top - ln(sum(exp(loglik - top)) OVER (PARTITION BY did, pcid)) + logprior), 6) AS prob FROM y WHERE pcid = 0""")
def root_posterior_after_norm(spark, d):
    lik = classify.bulk_node(fx.lang_terms(spark, d, "test"), lang_model(spark, d), 0).withColumn("pcid", F.lit(0))
    return classify.conditional(lik, lang_model(spark, d), "after_norm").select("did", "kcid", F.round(F.exp("lp"), 6).alias("prob")).orderBy("did")


@query(PROBS + " SELECT did, kcid, round(exp(log_prob), 6) AS prob FROM probs")
def tree_posterior(spark, d):
    return lang_probs(spark, d).select("did", "kcid", F.round(F.exp("log_prob"), 6).alias("prob"))


@query(PROBS + " SELECT did, kcid, round(exp(log_prob), 6) AS prob FROM probs")
def tree_posterior_levelwise(spark, d):
    return lang_probs(spark, d, strategy="levelwise").select("did", "kcid", F.round(F.exp("log_prob"), 6).alias("prob"))


@query(PROBS + " SELECT did, kcid, round(exp(log_prob), 6) AS prob FROM probs")
def tree_posterior_wide_beam(spark, d):
    """With a beam that no document leaves, pruning changes nothing."""
    probs = classify.pruned_tree(fx.lang_terms(spark, d, "test"), lang_model(spark, d), -1e9)
    return probs.select("did", "kcid", F.round(F.exp("log_prob"), 6).alias("prob"))


@query(BEST + " SELECT kcid, count(*) AS n FROM best GROUP BY kcid")
def best_leaf_counts(spark, d):
    return classify.route_best_leaf(lang_probs(spark, d), T_LANG).groupBy("kcid").agg(F.count("*").alias("n"))


@query(PROBS + """, up(kcid, pcid) AS (VALUES (1, 0), (2, 0), (11, 1), (12, 1), (21, 2), (22, 2)), lv AS (SELECT did, pcid, up.kcid, log_prob FROM probs JOIN up USING (kcid) QUALIFY row_number() OVER (PARTITION BY did, pcid ORDER BY log_prob DESC, up.kcid) = 1)
    SELECT b.kcid, count(*) AS n FROM lv a JOIN lv b ON a.did = b.did AND b.pcid = a.kcid WHERE a.pcid = 0 GROUP BY b.kcid""")
def greedy_leaf_counts(spark, d):
    return classify.route_greedy(lang_probs(spark, d), T_LANG).groupBy("kcid").agg(F.count("*").alias("n"))


@query(PROBS + " SELECT did, round(sum(CASE WHEN kcid = 21 THEN exp(log_prob) ELSE 0 END), 6) AS relevance FROM probs GROUP BY did")
def soft_relevance_es(spark, d):
    return rounded(classify.relevance(lang_probs(spark, d), T_LANG).select("did", "relevance"), relevance=6)


@query(PROBS + " SELECT did, round(sum(CASE WHEN kcid = 21 THEN exp(log_prob) ELSE 0 END), 6) AS relevance FROM probs GROUP BY did")
def soft_relevance_path_scope(spark, d):
    return rounded(classify.relevance(lang_probs(spark, d, scope="path"), T_LANG).select("did", "relevance"), relevance=6)


@query(BEST + " SELECT did, kcid = 21 AS passes FROM best")
def hard_gate_docs(spark, d):
    return classify.hard_gate(classify.route_best_leaf(lang_probs(spark, d), T_LANG), T_LANG)


@query(BEST + f" SELECT {LEAF} AS topic, kcid, count(*) AS n FROM best JOIN documents ON doc_id = did GROUP BY ALL")
def classifier_confusion(spark, d):
    truth = read(spark, d, "documents").select(F.col("doc_id").alias("did"), fx.leaf_of(F.col("lang")).alias("topic"))
    return evaluate.classifier(classify.route_best_leaf(lang_probs(spark, d), T_LANG), truth)


@query(PROBS + f" SELECT round(avg(-log_prob), 4) AS log_loss, count(*) AS n FROM probs JOIN documents ON doc_id = did WHERE kcid = {LEAF}")
def classifier_log_loss(spark, d):
    truth = read(spark, d, "documents").select(F.col("doc_id").alias("did"), fx.leaf_of(F.col("lang")).alias("topic"))
    return rounded(evaluate.log_loss(lang_probs(spark, d), truth), log_loss=4)


@query()
def feature_effect(spark, d):
    """Accuracy against the number of features for each score (flat tree)."""
    truth = read(spark, d, "documents").select(F.col("doc_id").alias("did"), fx.leaf_of(F.col("lang")).alias("topic"))
    test, out = fx.lang_terms(spark, d, "test"), None
    for method in ("fisher", "chi2", "df"):
        for k in (5, 100):
            m = lang_model(spark, d, T_FLAT, method=method, k=k)
            acc = evaluate.accuracy(classify.route_best_leaf(classify.bulk_tree(test, m), T_FLAT), truth).select(F.lit(method).alias("method"), F.lit(k).alias("k"), "accuracy")
            out = acc if out is None else out.unionByName(acc)
    return out


@query("WITH " + terms_sql("train_terms", "WHERE doc_id % 2 = 0") + ", " + train_sql("SELECT doc_id AS did, CASE WHEN quality = 0 THEN 10 ELSE 20 END + toxic AS topic FROM labels JOIN documents USING (doc_id) WHERE doc_id % 2 = 0", T_LABEL) + ", " + terms_sql("test_terms", "WHERE doc_id % 2 = 1") + ", " + LIK + ", " + COND + " SELECT did, CAST(kcid AS INTEGER) AS kcid, round(exp(lp), 6) AS prob FROM cond WHERE pcid = 0")
def label_posterior(spark, d):
    ex = read(spark, d, "labels").join(read(spark, d, "documents").filter("doc_id % 2 = 0").select("doc_id"), "doc_id").select(F.col("doc_id").alias("did"), (F.when(F.col("quality") == 0, 10).otherwise(20) + F.col("toxic")).cast("int").alias("topic"))
    m = train.fit(fx.lang_terms(spark, d, "train"), ex, T_LABEL)
    lik = classify.bulk_node(fx.lang_terms(spark, d, "test"), m, 0).withColumn("pcid", F.lit(0))
    return classify.conditional(lik, m).select("did", "kcid", F.round(F.exp("lp"), 6).alias("prob"))


_GEO_TERMS = "bt AS (SELECT o_custkey AS did, l_partkey AS tid, count(*) AS freq FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY ALL), train_terms AS (SELECT * FROM bt), test_terms AS (SELECT * FROM bt WHERE did % 2 = 1)"
_GEO = "WITH " + _GEO_TERMS + ", " + train_sql("SELECT c_custkey AS did, 100 + c_nationkey AS topic FROM customer WHERE c_custkey % 2 = 0", edges="edges(topic, pcid, kcid) AS (SELECT 100 + n_nationkey, 0, 1 + n_regionkey FROM nation UNION ALL SELECT 100 + n_nationkey, 1 + n_regionkey, 100 + n_nationkey FROM nation)") + ", " + LIK


def geo(spark, d) -> tuple[Tree, DataFrame, DataFrame]:
    tree = t_geo([(r.n_nationkey, r.n_regionkey) for r in read(spark, d, "nation").collect()])
    terms = fx.basket_terms(spark, d)
    return tree, terms, fx.geo_examples(spark, d)


@query(_GEO + " SELECT did, CAST(kcid AS INTEGER) AS kcid, round(loglik, 4) AS loglik FROM lik WHERE pcid = 0")
def geo_bulk_loglik(spark, d):
    terms, m = fx.basket_terms(spark, d), geo_model(spark, d)
    return rounded(classify.single_pass(terms.filter("did % 2 = 1"), m, [0]).drop("pcid"), loglik=4)


@query(_GEO + ", " + COND + " SELECT CAST(pcid AS INTEGER) AS pcid, count(*) AS n, round(sum(exp(lp)), 3) AS mass FROM cond GROUP BY pcid")
def geo_topics_sweep(spark, d):
    terms, m = fx.basket_terms(spark, d), geo_model(spark, d)
    return classify.conditional(classify.single_pass(terms.filter("did % 2 = 1"), m), m).groupBy("pcid").agg(F.count("*").alias("n"), F.round(F.sum(F.exp("lp")), 3).alias("mass"))


@query("""WITH v AS (SELECT vec_id, CAST(label AS INTEGER) AS label, unnest(embedding)::DOUBLE AS x, unnest(range(0, 64)) AS dim FROM embeddings), p AS (SELECT label, dim, avg(x) AS mean, greatest(var_pop(x), 1e-6) AS var FROM v WHERE vec_id % 2 = 0 GROUP BY ALL),
    pr AS (SELECT CAST(label AS INTEGER) AS label, ln(count(*) / sum(count(*)) OVER ()) AS lp FROM embeddings WHERE vec_id % 2 = 0 GROUP BY label)
    SELECT vec_id AS did, p.label + 1 AS topic, round(sum(-0.5 * ln(2 * pi() * var) - (x - mean) ** 2 / (2 * var)) + any_value(lp), 4) AS score FROM v JOIN p USING (dim) JOIN pr ON pr.label = p.label WHERE vec_id % 2 = 1 GROUP BY ALL""")
def gaussian_root(spark, d):
    v = read(spark, d, "embeddings").select(F.col("vec_id").alias("did"), (F.col("label") + 1).cast("int").alias("topic"), F.transform("embedding", lambda x: x.cast("double")).alias("values"))
    return rounded(classify.gaussian_bulk(v.filter("did % 2 = 1"), classify.gaussian_fit(v.filter("did % 2 = 0"))), score=4)


@query(TRAIN + " SELECT 'narrow' AS form, count(*) AS rows, CAST(24 * count(*) AS BIGINT) AS bytes FROM st UNION ALL SELECT 'packed', count(*), CAST(sum(12 + 12 * n) AS BIGINT) FROM (SELECT count(*) AS n FROM st GROUP BY pcid, tid)")
def model_size(spark, d):
    return costs.model_size(lang_model(spark, d))


@query(TRAIN + ", " + terms_sql("test_terms", "WHERE doc_id % 2 = 1") + """ SELECT 'narrow' AS variant, CAST((SELECT count(*) FROM test_terms) * (SELECT count(*) FROM den WHERE pcid = 0) AS BIGINT) AS probes, 0::BIGINT AS rows_joined UNION ALL SELECT 'packed', (SELECT count(*) FROM test_terms), 0 UNION ALL SELECT 'bulk', 0, (SELECT count(*) FROM test_terms JOIN st USING (tid) WHERE pcid = 0)""")
def logical_io(spark, d):
    return costs.logical_io(fx.lang_terms(spark, d, "test"), lang_model(spark, d), 0)


@query()
def cache_misses(spark, d):
    """Page faults of the probe trace and of the bulk pass for growing caches."""
    return costs.cache_misses(fx.lang_terms(spark, d, "test"), lang_model(spark, d), 0, [8, 32, 128, 512, 2048])


@query()
def classifier_breakdown(spark, d):
    """Seconds of the two probe forms and of the bulk form, split into reading, probing and computing."""
    return costs.classifier_breakdown(fx.lang_terms(spark, d, "test"), lang_model(spark, d), 0)


@query()
def output_scaling(spark, d):
    """Seconds of the bulk form against children x documents, with a fitted line."""
    model, test, rows = lang_model(spark, d), fx.lang_terms(spark, d, "test"), []
    for node, kids in ((0, 2), (1, 2), (2, 2)):
        for share in (2, 4, 10):
            part = test.filter(F.col("did") % 10 < share)
            rows.append((float(kids * part.select("did").distinct().count()), costs.timed(classify.bulk_node(part, model, node))))
    return costs.output_scaling(spark.createDataFrame(rows, "size double, seconds double"))


@query(rf"WITH {terms_sql('dt')} SELECT did, round(lgamma(sum(freq) + 1) - sum(lgamma(freq + 1)), 4) AS coef FROM dt GROUP BY did")
def log_multinomial_coef(spark, d):
    return rounded(classify.log_multinomial_coef(fx.lang_terms(spark, d)), coef=4)


_PAGE_TEXT = r"""pg AS (SELECT page_id, regexp_extract(url, '/(en|de|es|fr)/', 1) AS lang, regexp_replace(regexp_replace(regexp_replace(html, '(?is)<(script|style)[^>]*>.*?</(script|style)>', ' ', 'g'), '(?s)<!--.*?-->', ' ', 'g'), '(?s)<[^>]*>', ' ', 'g') AS body FROM pages)"""


@query("WITH " + _PAGE_TEXT + ", " + terms_sql("dt", src="pg", did="page_id", text="body") + " SELECT did, count(*) AS n_terms, CAST(sum(freq) AS BIGINT) AS n_tokens FROM dt GROUP BY did")
def page_terms(spark, d):
    pages = read(spark, d, "pages").select("page_id", urls.stripped(F.col("html")).alias("body"))
    return doc_terms(pages, "page_id", "body").groupBy("did").agg(F.count("*").alias("n_terms"), F.sum("freq").alias("n_tokens"))


@query("WITH " + _PAGE_TEXT + ", " + terms_sql("train_terms", "WHERE doc_id % 2 = 0") + ", " + train_sql(LANG_EX, T_LANG) + ", " + terms_sql("test_terms", src="pg", did="page_id", text="body") + ", " + LIK + ", " + COND + ", " + chain_sql(T_LANG) + " SELECT kcid, count(*) AS n FROM (SELECT did, kcid FROM probs WHERE kcid IN (11, 12, 21, 22) QUALIFY row_number() OVER (PARTITION BY did ORDER BY log_prob DESC, kcid) = 1) GROUP BY kcid")
def page_transfer(spark, d):
    """Trained on documents, applied to the text of raw pages."""
    pages = read(spark, d, "pages").select("page_id", urls.stripped(F.col("html")).alias("body"))
    probs = classify.bulk_tree(doc_terms(pages, "page_id", "body"), lang_model(spark, d))
    return classify.route_best_leaf(probs, T_LANG).groupBy("kcid").agg(F.count("*").alias("n"))


@query("WITH q AS (SELECT embedding FROM embeddings WHERE vec_id = 0) SELECT vec_id, round(list_distance(embedding::DOUBLE[], (SELECT embedding::DOUBLE[] FROM q)), 6) AS dist FROM embeddings QUALIFY row_number() OVER (ORDER BY dist, vec_id) <= 10")
def knn_embeddings(spark, d):
    v = read(spark, d, "embeddings")
    q = v.filter("vec_id = 0").first()
    return rounded(baseline.knn(v, q.embedding if q else [0.0] * 64, 10), dist=6)


@query(r"SELECT doc_id FROM documents WHERE regexp_matches(text, '(^|[^\p{L}\p{N}_])(?i:esta|solo)')")
def keyword_select(spark, d):
    return baseline.keyword_select(read(spark, d, "documents"), ["esta", "solo"])
