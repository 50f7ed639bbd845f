"""Workloads of links: graphs, distillers, crawls, measures, discovery, monitoring."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..functions.text import portable_id
from ..operators import costs, crawl, discover, distill, evaluate, frontier, graph, links as lk
from ..sources import fixtures as fx
from ..sources.tables import read
from .classification import LEAF, rounded
from .registry import query

DOCS = f"""docs AS (SELECT doc_id, lang, CAST(regexp_extract(source, '([0-9]+)', 1) AS BIGINT) AS sid, row_number() OVER (PARTITION BY lang ORDER BY doc_id) - 1 AS r, count(*) OVER (PARTITION BY lang) AS n, count(*) OVER () AS total, {LEAF} AS kcid, CASE WHEN lang = 'es' THEN 0.9::DOUBLE ELSE 0.1::DOUBLE END AS rel FROM documents)"""
GDOC = DOCS + """, slots AS (SELECT doc_id, lang, sid, r, n, total, unnest(range(0, CASE WHEN r % 20 = 0 THEN 24 ELSE 5 END)) AS j FROM docs),
    g AS (SELECT DISTINCT s.doc_id AS oid_src, s.sid AS sid_src, t.doc_id AS oid_dst, t.sid AS sid_dst FROM slots s JOIN docs t ON (7 * s.r + 3 * j) % 10 < 8 AND t.lang = s.lang AND t.r = CASE WHEN j < 5 THEN (s.r + 1 + j * (j + 1) // 2) % s.n ELSE (s.r + 5 + 7 * j) % s.n END WHERE s.doc_id <> t.doc_id
      UNION SELECT DISTINCT s.doc_id, s.sid, t.doc_id, t.sid FROM slots s JOIN docs t ON (7 * s.r + 3 * j) % 10 >= 8 AND t.doc_id = (31 * s.doc_id + 17 * j * j + 101 * j + 11) % s.total WHERE s.doc_id <> t.doc_id),
    links AS (SELECT *, DATE '2024-01-01' + CAST((37 * oid_src + 11 * oid_dst) % 365 AS INTEGER) AS seen_at FROM g)"""
W = "WITH "
SUPPLY = """links AS (SELECT o_custkey AS oid_src, CAST(any_value(c_nationkey) AS BIGINT) AS sid_src, 1000000000 + l_suppkey AS oid_dst, CAST(any_value(s_nationkey) AS BIGINT) AS sid_dst, min(o_orderdate) AS seen_at FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON c_custkey = o_custkey JOIN supplier ON s_suppkey = l_suppkey GROUP BY o_custkey, l_suppkey)"""


def norm(name: str, sums: str) -> str:
    return f"{name} AS (SELECT oid, s / sum(s) OVER () AS score FROM ({sums}) WHERE s > 0)"


def weighted_sql(rounds: int, rel: str, rho: float, deflated: bool = False) -> str:
    """CTEs h1..hn and a1..an of the weighted distiller; rel: a query of (oid, relevance)."""
    out = f"""rel AS ({rel}), wl AS (SELECT l.oid_src, l.oid_dst, s.relevance / {"count(*) OVER (PARTITION BY l.oid_src, l.sid_dst)" if deflated else "1"} AS wr, d.relevance / {"count(*) OVER (PARTITION BY l.sid_src, l.oid_dst)" if deflated else "1"} AS wf, d.relevance AS rd
      FROM links l JOIN rel s ON s.oid = l.oid_src JOIN rel d ON d.oid = l.oid_dst WHERE l.sid_src <> l.sid_dst), """ + norm("a0", "SELECT DISTINCT oid_dst AS oid, 1.0::DOUBLE AS s FROM wl")
    for i in range(1, rounds + 1):
        out += ", " + norm(f"h{i}", f"SELECT oid_src AS oid, sum(score * wr) AS s FROM wl JOIN a{i - 1} ON oid = oid_dst GROUP BY oid_src")
        out += ", " + norm(f"a{i}", f"SELECT oid_dst AS oid, sum(score * wf) AS s FROM wl JOIN h{i} ON oid = oid_src WHERE rd > {rho} GROUP BY oid_dst")
    return out


def mutual_sql(rounds: int) -> str:
    out = norm("h0", "SELECT DISTINCT oid_src AS oid, 1.0::DOUBLE AS s FROM links")
    for i in range(1, rounds + 1):
        out += ", " + norm(f"a{i}", f"SELECT oid_dst AS oid, sum(score) AS s FROM links JOIN h{i - 1} ON oid = oid_src GROUP BY oid_dst")
        out += ", " + norm(f"h{i}", f"SELECT oid_src AS oid, sum(score) AS s FROM links JOIN a{i} ON oid = oid_dst GROUP BY oid_src")
    return out


DOC_REL = "SELECT doc_id AS oid, rel AS relevance FROM docs"
SUPPLY_REL = "SELECT DISTINCT oid_src AS oid, CASE WHEN oid_src % 3 = 0 THEN 0.75::DOUBLE ELSE 0.25::DOUBLE END AS relevance FROM links UNION ALL SELECT DISTINCT oid_dst, CASE WHEN (oid_dst - 1000000000) % 4 = 0 THEN 0.75::DOUBLE ELSE 0.25::DOUBLE END FROM links"


def scores(df):
    return df.select("oid", F.round("score", 8).alias("score"))


@query(W + GDOC + " SELECT oid_src, sid_src, oid_dst, sid_dst, CAST(seen_at AS TIMESTAMP) AS seen_at FROM links")
def gdoc_links(spark, d):
    return fx.gdoc(spark, d)


@query(W + GDOC + " SELECT oid, CAST(sum(o) AS BIGINT) AS n_out, CAST(sum(i) AS BIGINT) AS n_in FROM (SELECT oid_src AS oid, 1 AS o, 0 AS i FROM links UNION ALL SELECT oid_dst, 0, 1 FROM links) GROUP BY oid")
def gdoc_degree(spark, d):
    return graph.degrees(fx.gdoc(spark, d))


@query(W + SUPPLY + " SELECT sid_src, sid_dst, count(*) AS n, CAST(sum(oid_src) AS BIGINT) AS s FROM links GROUP BY ALL")
def gsupply_links(spark, d):
    return fx.gsupply(spark, d).groupBy("sid_src", "sid_dst").agg(F.count("*").alias("n"), F.sum("oid_src").alias("s"))


@query("""WITH l AS (SELECT l_partkey AS a, lead(l_partkey) OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey) AS b FROM lineitem), e AS (SELECT DISTINCT a, b FROM l WHERE b IS NOT NULL AND a <> b)
    SELECT x.p_type AS from_type, y.p_type AS to_type, count(*) AS n FROM e JOIN part x ON a = x.p_partkey JOIN part y ON b = y.p_partkey GROUP BY ALL""")
def gbasket_types(spark, d):
    p = read(spark, d, "part").select("p_partkey", "p_type")
    e = fx.gbasket(spark, d)
    return e.join(p.toDF("oid_src", "from_type"), "oid_src").join(p.toDF("oid_dst", "to_type"), "oid_dst").groupBy("from_type", "to_type").agg(F.count("*").alias("n"))


_GPAGE = r"""pl AS (SELECT page_id, url, unnest(regexp_extract_all(html, 'href="([^"]+)"', 1)) AS href FROM pages), gp AS (SELECT page_id, regexp_replace(regexp_replace(regexp_replace(CASE WHEN regexp_matches(href, '^[a-z]+://') THEN href WHEN starts_with(href, '/') THEN regexp_extract(url, '^([a-z]+://[^/?#]+)', 1) || href ELSE regexp_replace(regexp_replace(url, '[?#].*$', ''), '[^/]*$', '') || href END, '#.*$', ''), '([?&])(utm_[a-z]+|sessionid|ref)=[^&]*', '\1', 'g'), '[?&]+$', '') AS target FROM pl)"""


@query(W + _GPAGE + " SELECT page_id, target, count(*) AS n FROM gp GROUP BY ALL")
def gpage_links(spark, d):
    return lk.extract(read(spark, d, "pages")).groupBy("page_id", "target").agg(F.count("*").alias("n"))


@query()
def gpage_distilled(spark, d):
    """All links of the pages stay on their server, so no score is left: an empty result, never a NaN."""
    g = fx.gpage(spark, d).select(portable_id(F.col("url")).alias("oid_src"), "sid_src", portable_id(F.col("target")).alias("oid_dst"), "sid_dst").distinct()
    rel = g.select(F.col("oid_src").alias("oid")).distinct().withColumn("relevance", F.lit(0.9))
    return distill.run(g, rel, max_iter=1).hubs


@query(r"""WITH u AS (SELECT page_id, regexp_extract(url, '^([a-z]+://[^/?#]+)', 1) AS root, list_filter(string_split(regexp_replace(regexp_replace(url, '[?#].*$', ''), '^[a-z]+://[^/]+/?', ''), '/'), lambda x: x <> '') AS p FROM pages), i AS (SELECT *, unnest(range(0, len(p))) AS k FROM u)
    SELECT page_id, root || '/' || CASE WHEN k = 0 THEN '' ELSE array_to_string(p[1:k], '/') || '/' END AS prefix FROM i""")
def url_truncations(spark, d):
    return lk.truncations(read(spark, d, "pages"))


@query(W + GDOC + " SELECT DISTINCT oid_dst AS oid, oid_src AS citing FROM links WHERE oid_dst < 20")
def backlinks(spark, d):
    return lk.backlinks(fx.gdoc(spark, d), spark.range(20).select(F.col("id").alias("oid")))


@query(W + GDOC + ", " + mutual_sql(3) + " SELECT 'hub' AS kind, oid, round(score, 8) AS score FROM h3 UNION ALL SELECT 'authority', oid, round(score, 8) FROM a3")
def mutual_3rounds(spark, d):
    r = distill.mutual(fx.gdoc(spark, d), 3)
    return scores(r.hubs).withColumn("kind", F.lit("hub")).unionByName(scores(r.authorities).withColumn("kind", F.lit("authority"))).select("kind", "oid", "score")


@query(W + SUPPLY + ", " + mutual_sql(3) + " SELECT oid, round(score, 8) AS score FROM a3")
def mutual_3rounds_supply(spark, d):
    return scores(distill.mutual(fx.gsupply(spark, d), 3).authorities)


@query(W + GDOC + ", " + mutual_sql(3) + " SELECT 'hub' AS kind, oid, round(score, 8) AS score FROM h3 UNION ALL SELECT 'authority', oid, round(score, 8) FROM a3")
def edge_walk_3rounds(spark, d):
    return distill.edge_walk(fx.gdoc(spark, d), 3).filter("kind in ('hub', 'authority')").select("kind", "oid", F.round("score", 8).alias("score"))


@query(W + GDOC + ", " + weighted_sql(3, DOC_REL, 0.5) + " SELECT 'hub' AS kind, oid, round(score, 8) AS score FROM h3 UNION ALL SELECT 'authority', oid, round(score, 8) FROM a3")
def weighted_3rounds_gdoc(spark, d):
    r = distill.run(fx.gdoc(spark, d), fx.gdoc_state(spark, d).select("oid", "relevance"), max_iter=3)
    return scores(r.hubs).withColumn("kind", F.lit("hub")).unionByName(scores(r.authorities).withColumn("kind", F.lit("authority"))).select("kind", "oid", "score")


@query(W + GDOC + ", " + weighted_sql(3, DOC_REL, 0.5, True) + " SELECT oid, round(score, 8) AS score FROM h3")
def deflated_3rounds_gdoc(spark, d):
    return scores(distill.run(fx.gdoc(spark, d), fx.gdoc_state(spark, d).select("oid", "relevance"), max_iter=3, inflation="server_fan").hubs)


@query(W + SUPPLY + ", " + weighted_sql(3, SUPPLY_REL, 0.5) + " SELECT oid, round(score, 8) AS score FROM a3")
def weighted_3rounds_supply(spark, d):
    g = fx.gsupply(spark, d)
    return scores(distill.run(g, fx.gsupply_relevance(g), max_iter=3).authorities)


@query(W + SUPPLY + ", " + weighted_sql(3, SUPPLY_REL, 0.5) + " SELECT oid, round(score, 8) AS score FROM h3")
def salted_3rounds_supply(spark, d):
    g = fx.gsupply(spark, d)
    return scores(distill.run(g, fx.gsupply_relevance(g), max_iter=3, salt=4).hubs)


@query(W + GDOC + """, p0 AS (SELECT oid, 1.0 / count(*) OVER () AS score FROM (SELECT oid_src AS oid FROM links UNION SELECT oid_dst FROM links)), """ + ", ".join(norm(f"p{i}", f"SELECT oid_dst AS oid, sum(score) AS s FROM links JOIN p{i - 1} ON oid = oid_src GROUP BY oid_dst") for i in (1, 2, 3)) + " SELECT oid, round(score, 8) AS score FROM p3")
def prestige_3rounds(spark, d):
    return scores(distill.prestige(fx.gdoc(spark, d), None, 3))


@query(W + GDOC + """, nodes AS (SELECT oid_src AS oid FROM links UNION SELECT oid_dst FROM links), deg AS (SELECT oid_src, count(*) AS deg FROM links GROUP BY oid_src), p0 AS (SELECT oid, 1.0 / count(*) OVER () AS score FROM nodes), """ + ", ".join(f"q{i} AS (SELECT nodes.oid, coalesce(s, 0) AS s FROM nodes LEFT JOIN (SELECT oid_dst AS oid, sum(score / deg) AS s FROM links JOIN p{i - 1} ON oid = oid_src JOIN deg USING (oid_src) GROUP BY oid_dst) x USING (oid)), p{i} AS (SELECT oid, 0.15 / count(*) OVER () + 0.85 * (s + (1 - sum(s) OVER ()) / count(*) OVER ()) AS score FROM q{i})" for i in (1, 2, 3)) + " SELECT oid, round(score, 8) AS score FROM p3")
def prestige_damped_3rounds(spark, d):
    return scores(distill.prestige(fx.gdoc(spark, d), 0.85, 3))


@query()
def distill_trace(spark, d):
    """Change of the authorities by round."""
    r = distill.run(fx.gdoc(spark, d), fx.gdoc_state(spark, d).select("oid", "relevance"), max_iter=6, tol=1e-6)
    return spark.createDataFrame([(x["round"], x["change"]) for x in r.trace], "round int, change double")


@query(W + GDOC + ", " + weighted_sql(2, DOC_REL, 0.5) + " SELECT round(quantile_cont(score, 0.9), 8) AS psi FROM h2")
def hub_quantile_cut(spark, d):
    r = distill.run(fx.gdoc(spark, d), fx.gdoc_state(spark, d).select("oid", "relevance"), max_iter=2)
    return frontier.hub_cut(r.hubs).select(F.round("psi", 8).alias("psi"))


@query(W + GDOC + ", " + weighted_sql(2, DOC_REL, 0.5) + ", psi AS (SELECT quantile_cont(score, 0.85) AS psi FROM h2) SELECT DISTINCT oid_dst AS oid FROM links JOIN h2 ON oid = oid_src CROSS JOIN psi WHERE score > psi AND sid_src <> sid_dst AND oid_dst % 3 <> 0")
def missed_neighbours(spark, d):
    g, s = fx.gdoc(spark, d), fx.gdoc_state(spark, d)
    hubs = distill.run(g, s.select("oid", "relevance"), max_iter=2).hubs
    state = s.select("oid", F.when(F.col("oid") % 3 == 0, 1).otherwise(0).alias("numtries"), "relevance")
    return frontier.missed_neighbours(hubs, g, state, 0.85)


@query()
def boosted_frontier(spark, d):
    g, s = fx.gdoc(spark, d), fx.gdoc_state(spark, d)
    hubs = distill.run(g, s.select("oid", "relevance"), max_iter=2).hubs
    state = s.select("oid", F.when(F.col("oid") % 3 == 0, 1).otherwise(0).alias("numtries"), "relevance")
    return frontier.boost_from_hubs(state, hubs, g)


@query(W + GDOC + ", n AS (SELECT oid_src AS o FROM links UNION SELECT oid_dst FROM links) SELECT count(*) AS vertices, 336 * count(*) AS bytes FROM n")
def graph_bytes(spark, d):
    return costs.graph_bytes(fx.gdoc(spark, d))


@query()
def distiller_breakdown(spark, d):
    return costs.distiller_breakdown(fx.gsupply(spark, d))


_SEEDS = ", seeds AS (SELECT doc_id AS oid FROM docs WHERE lang = 'es' AND r < 3)"


def seeds(spark, d, lo=0, hi=3):
    return fx.gdoc_state(spark, d).filter((F.col("lang") == "es") & (F.col("r") >= lo) & (F.col("r") < hi)).select("oid")


def second_seeds(spark, d):
    """The second start set of FIXTURES: ranks 50 to 54, or 8 to 12 where the topic has too few pages."""
    lo = 50 if seeds(spark, d, 0, 55).count() == 55 else 8
    return seeds(spark, d, lo, lo + 5)


def _bfs_sql(depth: int) -> str:
    out = ", b0 AS (SELECT oid, 0 AS dist FROM seeds)"
    for i in range(1, depth + 1):
        out += f", b{i} AS (SELECT * FROM b{i - 1} UNION ALL SELECT DISTINCT oid_dst, {i} FROM links JOIN (SELECT oid FROM b{i - 1} WHERE dist = {i - 1}) ON oid = oid_src WHERE oid_dst NOT IN (SELECT oid FROM b{i - 1}))"
    return out


@query(W + GDOC + _SEEDS + _bfs_sql(4) + " SELECT CAST(dist AS INTEGER) AS dist, count(*) AS n FROM b4 GROUP BY dist")
def bfs_histogram_gdoc(spark, d):
    return graph.bfs(fx.gdoc(spark, d), seeds(spark, d), 4).groupBy("dist").agg(F.count("*").alias("n"))


@query(W + GDOC + _SEEDS + _bfs_sql(4) + " SELECT round(avg(CASE WHEN lang = 'es' THEN 0.9 ELSE 0.1 END), 6) AS objective, round(avg(CASE WHEN b4.oid IS NULL THEN 0 ELSE 1 END), 6) AS reachable FROM docs LEFT JOIN b4 ON b4.oid = doc_id")
def mean_relevance_gdoc(spark, d):
    log = read(spark, d, "documents").select(F.col("doc_id").alias("oid"), F.when(F.col("lang") == "es", 0.9).otherwise(0.1).alias("relevance"))
    out = evaluate.mean_relevance(log, fx.gdoc(spark, d), seeds(spark, d), 4)
    return out.select(F.round("objective", 6).alias("objective"), F.round("reachable", 6).alias("reachable"))


@query("WITH m AS (SELECT conv_id, max(turn) AS t FROM conversations GROUP BY conv_id), c AS (SELECT conv_id, turn FROM conversations) SELECT CAST(t - turn AS INTEGER) AS dist, count(*) AS n FROM c JOIN m USING (conv_id) GROUP BY ALL")
def bfs_conversations(spark, d):
    g = fx.gconv(spark, d)
    last = read(spark, d, "conversations").groupBy("conv_id").agg(F.max("turn").alias("turn")).select((F.col("conv_id") * 1000 + F.col("turn")).alias("oid"))
    return graph.bfs(g, last).groupBy("dist").agg(F.count("*").alias("n"))


@query(W + GDOC + _SEEDS + _bfs_sql(6) + ", " + weighted_sql(3, DOC_REL, 0.5) + ", best AS (SELECT oid FROM a3 ORDER BY round(score, 9) DESC, oid LIMIT 50) SELECT CAST(coalesce(dist, -1) AS INTEGER) AS dist, count(*) AS n FROM best LEFT JOIN b6 USING (oid) GROUP BY ALL")
def distance_of_authorities(spark, d):
    g = fx.gdoc(spark, d)
    r = distill.run(g, fx.gdoc_state(spark, d).select("oid", "relevance"), max_iter=3)
    return evaluate.distance_histogram(g, seeds(spark, d), r.authorities.select("oid", F.round("score", 9).alias("score")), 50, 6)


@query(W + GDOC + ", e AS (SELECT oid_src, oid_dst FROM links) SELECT x.oid_dst AS a, y.oid_dst AS b, count(*) AS n FROM e x JOIN e y ON x.oid_src = y.oid_src AND x.oid_dst < y.oid_dst GROUP BY ALL HAVING count(*) >= 2")
def cocitation_pairs(spark, d):
    return graph.cocitation(fx.gdoc(spark, d)).filter("n >= 2")


@query(W + GDOC + ", e AS (SELECT oid_src, oid_dst FROM links) SELECT x.oid_src AS a, y.oid_src AS b, count(*) AS n FROM e x JOIN e y ON x.oid_dst = y.oid_dst AND x.oid_src < y.oid_src GROUP BY ALL HAVING count(*) >= 2")
def coupling_pairs(spark, d):
    return graph.coupling(fx.gdoc(spark, d)).filter("n >= 2")


@query(W + GDOC + " SELECT round(avg(CASE WHEN t.kcid = 21 THEN 1 ELSE 0 END), 6) AS base, round(avg(CASE WHEN s.kcid = 21 THEN CASE WHEN t.kcid = 21 THEN 1 ELSE 0 END END), 6) AS given FROM links JOIN docs s ON s.doc_id = oid_src JOIN docs t ON t.doc_id = oid_dst")
def radius1_lift(spark, d):
    return rounded(evaluate.radius1(fx.gdoc(spark, d), fx.gdoc_state(spark, d), 21), base=6, given=6)


@query(W + GDOC + ", p AS (SELECT oid_src, count(*) FILTER (kcid = 21) AS n FROM links JOIN docs ON doc_id = oid_dst GROUP BY oid_src) SELECT round(avg(CASE WHEN n >= 1 THEN 1 ELSE 0 END), 6) AS base, round(avg(CASE WHEN n >= 1 THEN CASE WHEN n >= 2 THEN 1 ELSE 0 END END), 6) AS given FROM p")
def radius2_lift(spark, d):
    return rounded(evaluate.radius2(fx.gdoc(spark, d), fx.gdoc_state(spark, d), 21), base=6, given=6)


@query(W + GDOC + """, both_ AS (SELECT oid_src AS x, oid_dst AS y FROM links UNION SELECT oid_dst, oid_src FROM links), near AS (SELECT DISTINCT y FROM both_ JOIN docs ON doc_id = x WHERE kcid = 21), loc AS (SELECT kcid, count(*) AS n FROM near JOIN docs ON doc_id = y WHERE kcid <> 21 GROUP BY kcid),
    ls AS (SELECT *, n / sum(n) OVER () AS sh FROM loc), gl AS (SELECT kcid, count(*) / sum(count(*)) OVER () AS sh FROM docs GROUP BY kcid) SELECT CAST(kcid AS INTEGER) AS kcid, n, round(ls.sh / gl.sh, 6) AS lift FROM ls JOIN gl USING (kcid) WHERE n >= 5""")
def neighbor_topic_lift(spark, d):
    return rounded(discover.neighbor_topic_lift(fx.gdoc(spark, d), fx.gdoc_state(spark, d), 21), lift=6)


@query(W + GDOC + " SELECT a.oid_src AS oid, count(DISTINCT b.oid_dst) AS ends FROM links a JOIN links b ON a.oid_dst = b.oid_src JOIN docs x ON x.doc_id = a.oid_src AND x.kcid = 21 JOIN docs y ON y.doc_id = a.oid_dst AND y.kcid = 11 JOIN docs z ON z.doc_id = b.oid_dst AND z.kcid = 12 GROUP BY ALL")
def typed_path(spark, d):
    return discover.typed_path(fx.gdoc(spark, d), fx.gdoc_state(spark, d), 21, 11, 12)


@query(W + GDOC + " SELECT oid_dst AS oid, count(DISTINCT oid_src) AS citing FROM links JOIN docs s ON s.doc_id = oid_src AND s.kcid = 11 JOIN docs t ON t.doc_id = oid_dst AND t.kcid = 22 GROUP BY ALL HAVING count(DISTINCT oid_src) >= 2")
def suspicious_pages(spark, d):
    return discover.suspicious(fx.gdoc(spark, d), fx.gdoc_state(spark, d), 22, 11, 2)


@query(W + GDOC + " SELECT CAST(TIMESTAMP '1970-01-01' + to_days(CAST(30 * (date_diff('day', DATE '1970-01-01', seen_at) // 30) AS INTEGER)) AS TIMESTAMP) AS w_start, count(*) AS n FROM links JOIN docs s ON s.doc_id = oid_src AND s.kcid = 11 JOIN docs t ON t.doc_id = oid_dst AND t.kcid = 21 WHERE seen_at >= DATE '2024-02-01' AND seen_at < DATE '2024-11-01' GROUP BY ALL")
def link_evolution(spark, d):
    return discover.link_evolution(fx.gdoc(spark, d), fx.gdoc_state(spark, d), 11, 21, "2024-02-01", "2024-11-01")


# -- crawls -------------------------------------------------------------------------------------------


def universe(spark, d):
    return fx.gdoc_state(spark, d).select("oid", "sid", "relevance", (F.col("lang") == "es").alias("passes"), (F.col("oid") % 17 == 3).alias("fails"), (F.col("oid") % 97 == 5).alias("dead"))


def _crawl(spark, d, budget=30, batch=10, **kw):
    return crawl.run(universe(spark, d), fx.gdoc(spark, d), seeds(spark, d), budget, batch, **kw)


def crawl_sql(rounds: int, order: str, batch: int = 10) -> str:
    """A crawl unrolled: s holds known pages (relevance, tries, visited, seq), f the fetched ones."""
    out = ", u AS (SELECT doc_id AS oid, rel, doc_id % 17 = 3 AS fails, doc_id % 97 = 5 AS dead FROM docs), s0 AS (SELECT oid, 1.0::DOUBLE AS relevance, 0 AS tries, false AS visited, oid AS seq FROM seeds)"
    for i in range(1, rounds + 1):
        out += f""", k{i} AS (SELECT s.oid, u.rel, (u.dead OR (u.fails AND s.tries = 0)) AS failed FROM s{i - 1} s JOIN u USING (oid) WHERE NOT visited AND tries <= 3 ORDER BY {order}, s.oid LIMIT {batch}),
        c{i} AS (SELECT oid_dst AS oid, max(rel) AS cited FROM links JOIN k{i} ON oid_src = oid WHERE NOT failed GROUP BY oid_dst),
        s{i} AS (SELECT coalesce(s.oid, c.oid) AS oid, CASE WHEN k.failed IS NOT NULL AND NOT k.failed THEN k.rel WHEN coalesce(s.visited, false) THEN s.relevance ELSE greatest(s.relevance, c.cited) END AS relevance,
          coalesce(s.tries, 0) + CASE WHEN k.failed IS NOT NULL THEN 1 ELSE 0 END AS tries, coalesce(s.visited, false) OR coalesce(NOT k.failed, false) AS visited, coalesce(s.seq, {i} * (1::BIGINT << 40) + coalesce(s.oid, c.oid)) AS seq
          FROM s{i - 1} s FULL JOIN c{i} c ON s.oid = c.oid LEFT JOIN k{i} k ON k.oid = coalesce(s.oid, c.oid))"""
    return out + " SELECT CAST(round_ AS INTEGER) AS round, oid, relevance FROM (" + " UNION ALL ".join(f"SELECT {i} AS round_, oid, rel AS relevance FROM k{i} WHERE NOT failed" for i in range(1, rounds + 1)) + ")"


@query(W + GDOC + _SEEDS + crawl_sql(3, "s.tries, s.relevance DESC"))
def crawl_3rounds_soft(spark, d):
    return _rounds(spark, d, 3, "soft")


@query(W + GDOC + _SEEDS + crawl_sql(3, "s.seq"))
def crawl_3rounds_fifo(spark, d):
    return _rounds(spark, d, 3, "fifo")


def _rounds(spark, d, n, policy):
    """The first rounds of a crawl with batches of ten."""
    out = crawl.run(universe(spark, d), fx.gdoc(spark, d), seeds(spark, d), 1_000, 10, policy=policy, max_rounds=n)
    return out.log.select("round", "oid", "relevance")


@query()
def crawl_harvest_by_policy(spark, d):
    """Harvest of the soft, hard and unguided crawls from one start set."""
    rows = []
    for policy, rule in (("soft", "soft"), ("soft", "hard"), ("fifo", "soft"), ("random", "soft")):
        r = _crawl(spark, d, 60, 20, policy=policy, rule=rule)
        h = evaluate.harvest(r.log).first()
        rows.append((f"{policy}/{rule}", h.harvest, h.fetched, r.stagnated))
    return spark.createDataFrame(rows, "crawl string, harvest double, fetched long, stagnated boolean")


@query()
def crawl_coverage(spark, d):
    """Relevant pages of a reference crawl that a crawl from a disjoint start set reaches."""
    g, u = fx.gdoc(spark, d), universe(spark, d)
    ref = crawl.run(u, g, seeds(spark, d, 0, 5), 60, 20).log
    test = crawl.run(u, g, second_seeds(spark, d), 60, 20).log
    return evaluate.coverage(ref, test)


@query()
def crawl_boosted(spark, d):
    """The soft crawl with boosts from great hubs every second round."""
    return _crawl(spark, d, 50, 25, boost_every=2).log.select("round", "oid", "relevance")


@query()
def keyword_start_compare(spark, d):
    """Authorities around a keyword start set against those of a crawl."""
    g, s = fx.gdoc(spark, d), fx.gdoc_state(spark, d)
    terms = fx.lang_terms(spark, d)
    es = terms.join(s.filter("lang = 'es'").select(F.col("oid").alias("did")), "did", "left_semi").groupBy("tid").agg(F.sum("freq").alias("n")).orderBy(F.desc("n"), "tid").limit(3)
    start = crawl.keyword_start(terms, [r.tid for r in es.collect()], 20)
    near = graph.neighbourhood(g, start, 1)
    ring = g.join(near.select(F.col("oid").alias("oid_src")), "oid_src", "left_semi")
    seen = _crawl(spark, d, 60, 20).log
    walked = g.join(seen.select(F.col("oid").alias("oid_src")), "oid_src", "left_semi")
    rel = s.select("oid", "relevance")
    return evaluate.compare_top(distill.run(ring, rel, max_iter=2).authorities, distill.run(walked, rel, max_iter=2).authorities, rel, 20)


# -- monitoring over the fetch log ---------------------------------------------------------------------

LOG = "lg AS (SELECT event_id AS seq, ts, CAST(json_extract_string(props, '$.k') AS BIGINT) AS oid, user_id AS sid, event_type, event_type <> 'error' AS ok, least(value, 100.0) / 100 AS relevance FROM events)"
STATE = LOG + ", kd AS (SELECT oid, event_type AS topic FROM lg GROUP BY oid, event_type QUALIFY row_number() OVER (PARTITION BY oid ORDER BY count(*) DESC, event_type) = 1), ps AS (SELECT e.oid, e.oid % 10 AS sid, count(*) AS numtries, max(ts) AS lastvisited, ln(least(avg(value), 100.0) / 100) AS log_relevance, count(DISTINCT user_id) AS serverload, any_value(topic) AS topic FROM (SELECT *, CAST(json_extract_string(props, '$.k') AS BIGINT) AS oid FROM events) e JOIN kd USING (oid) GROUP BY e.oid)"


@query(W + LOG + " SELECT date_trunc('minute', ts) AS minute, round(avg(relevance), 6) AS harvest, count(*) AS n FROM lg WHERE ts > (SELECT max(ts) FROM lg) - INTERVAL 24 HOUR GROUP BY ALL")
def harvest_per_minute(spark, d):
    return rounded(discover.harvest_per_minute(fx.fetch_log(spark, d), 24), harvest=6)


@query(W + LOG + " SELECT CAST(minute(ts) AS INTEGER) AS minute, round(avg(relevance), 6) AS harvest, count(*) AS n FROM lg WHERE ts > (SELECT max(ts) FROM lg) - INTERVAL 24 HOUR GROUP BY ALL")
def harvest_minute_of_hour(spark, d):
    return rounded(discover.harvest_per_minute(fx.fetch_log(spark, d), 24, "minute_of_hour"), harvest=6)


@query(W + LOG + " SELECT seq, round(avg(relevance) OVER (ORDER BY seq ROWS BETWEEN 99 PRECEDING AND CURRENT ROW), 6) AS harvest FROM lg")
def harvest_moving_avg(spark, d):
    return rounded(evaluate.harvest_curve(fx.fetch_log(spark, d), 100, block=2048), harvest=6)


@query(W + LOG + ", want AS (SELECT DISTINCT oid FROM lg WHERE seq % 2 = 0 AND ln(relevance) > -1), hit AS (SELECT oid, min(seq) AS seq FROM lg WHERE seq % 2 = 1 GROUP BY oid) SELECT seq, round(row_number() OVER (ORDER BY seq) / (SELECT count(*) FROM want), 6) AS covered FROM hit WHERE oid IN (SELECT oid FROM want)")
def coverage_curve(spark, d):
    log = fx.fetch_log(spark, d)
    return rounded(evaluate.coverage(log.filter("seq % 2 = 0"), log.filter("seq % 2 = 1")), covered=6)


@query(W + LOG + ", want AS (SELECT DISTINCT sid FROM lg WHERE seq % 2 = 0 AND ln(relevance) > -1), hit AS (SELECT sid, min(seq) AS seq FROM lg WHERE seq % 2 = 1 GROUP BY sid) SELECT seq, round(row_number() OVER (ORDER BY seq) / (SELECT count(*) FROM want), 6) AS covered FROM hit WHERE sid IN (SELECT sid FROM want)")
def server_coverage_curve(spark, d):
    log = fx.fetch_log(spark, d)
    return rounded(evaluate.coverage(log.filter("seq % 2 = 0"), log.filter("seq % 2 = 1"), key="sid"), covered=6)


_CUTS = (-2.0, -1.0, -0.5)


@query(W + LOG + " SELECT * FROM (" + " UNION ALL ".join(f"SELECT {c}::DOUBLE AS cut, round(count(DISTINCT oid) FILTER (oid IN (SELECT oid FROM lg WHERE seq % 2 = 1)) / count(DISTINCT oid), 6) AS covered FROM lg WHERE seq % 2 = 0 AND ln(relevance) > {c}" for c in _CUTS) + ")")
def coverage_by_threshold(spark, d):
    log, out = fx.fetch_log(spark, d), None
    seen = log.filter("seq % 2 = 1").select("oid", F.lit(1).alias("hit")).distinct()
    for c in _CUTS:
        want = log.filter("seq % 2 = 0").filter(F.ln("relevance") > c).select("oid").distinct().join(seen, "oid", "left")
        one = want.agg(F.lit(c).alias("cut"), F.round(F.count("hit") / F.count("*"), 6).alias("covered"))
        out = one if out is None else out.unionByName(one)
    return out


@query(W + LOG + " SELECT count(*) AS pages, CAST(epoch(max(date_trunc('second', ts))) - epoch(min(date_trunc('second', ts))) AS BIGINT) AS seconds, round(count(*) / (epoch(max(date_trunc('second', ts))) - epoch(min(date_trunc('second', ts)))), 6) AS per_second FROM lg")
def discovery_rate(spark, d):
    return rounded(evaluate.rate(fx.fetch_log(spark, d)).drop("per_hour"), per_second=6)


@query(W + STATE + " SELECT topic AS name, count(*) AS n FROM ps GROUP BY topic")
def census_by_class(spark, d):
    return fx.events_state(spark, d).groupBy(F.col("topic").alias("name")).agg(F.count("*").alias("n")).orderBy("n")


@query(W + GDOC + f" SELECT coalesce(name, 'unclassified') AS name, count(*) AS n FROM (SELECT CASE WHEN doc_id % 11 = 0 THEN NULL ELSE kcid END AS kcid FROM docs) LEFT JOIN (VALUES (11, 'en'), (12, 'de'), (21, 'es'), (22, 'fr')) t(kcid, name) USING (kcid) GROUP BY ALL")
def census_with_unclassified(spark, d):
    from ..operators.taxonomy import T_LANG

    s = fx.gdoc_state(spark, d).withColumn("kcid", F.when(F.col("oid") % 11 != 0, F.col("kcid")))
    return discover.census(s, T_LANG.frame(spark))


def _order(state):
    return state.withColumn("relevance", F.exp("log_relevance"))


@query(W + STATE + " SELECT oid FROM ps ORDER BY numtries, log_relevance DESC, serverload, oid LIMIT 50")
def frontier_discover_top(spark, d):
    return frontier.checkout(_order(fx.events_state(spark, d)), "discover", 50).select("oid")


@query(W + STATE + " SELECT oid FROM ps ORDER BY lastvisited, oid LIMIT 50")
def frontier_revisit_top(spark, d):
    return frontier.checkout(_order(fx.events_state(spark, d)).withColumn("hub", F.lit(0.0)), "revisit", 50).select("oid")


@query(W + STATE + " SELECT oid FROM ps ORDER BY numtries DESC, (oid * 7 % 13) DESC, log_relevance DESC, oid LIMIT 50")
def frontier_retry_top(spark, d):
    return frontier.checkout(_order(fx.events_state(spark, d)).withColumn("authority", F.col("oid") * 7 % 13), "retry", 50).select("oid")


@query(W + STATE + " SELECT oid, sid FROM ps QUALIFY row_number() OVER (PARTITION BY sid ORDER BY numtries, log_relevance DESC, serverload, oid) <= 3")
def frontier_server_quota(spark, d):
    return frontier.checkout_per_server(_order(fx.events_state(spark, d)), 3).select("oid", "sid")


@query(W + STATE + " SELECT oid FROM ps ORDER BY serverload DESC, oid LIMIT 20")
def frontier_custom_order(spark, d):
    return frontier.checkout(fx.events_state(spark, d), [("serverload", False)], 20).select("oid")


@query(W + STATE + " SELECT oid, numtries FROM ps WHERE numtries > (SELECT avg(numtries) FROM ps)")
def dead_pages(spark, d):
    s = fx.events_state(spark, d)
    mean = s.agg(F.avg("numtries")).first()[0] or 0.0
    return frontier.split_dead(s, mean)[1].select("oid", "numtries")


@query(W + LOG + " SELECT sid, count(DISTINCT oid) AS load FROM lg GROUP BY sid")
def server_load(spark, d):
    return frontier.server_load(fx.fetch_log(spark, d))


@query(W + LOG + ", g AS (SELECT oid, epoch(date_trunc('second', ts)) - lag(epoch(date_trunc('second', ts))) OVER (PARTITION BY oid ORDER BY ts, seq) AS gap FROM lg) SELECT oid, count(*) AS visits, round(avg(gap), 3) AS gap_s FROM g GROUP BY oid")
def revisit_gap(spark, d):
    return rounded(frontier.update_interval(fx.fetch_log(spark, d)), gap_s=3)


@query(W + GDOC + " SELECT 0.9::DOUBLE < 0.95 AS stagnated")
def stagnation(spark, d):
    s = fx.gdoc_state(spark, d).withColumn("visited", F.lit(False))
    return evaluate.stagnated(s, 0.95)
