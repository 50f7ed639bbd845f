"""Worked examples, invariants and plans of the engine."""

import math

import pytest
from pyspark.sql import functions as F

from topicharvest.operators import classify, distill, evaluate, graph, train
from topicharvest.operators.taxonomy import T_LANG, build

X, Y, Z, OTHER = 1, 2, 3, 9


@pytest.fixture(scope="module")
def tiny(spark):
    """Two children: A {x:2, y:1}, B {y:1, z:1}."""
    terms = spark.createDataFrame([(1, X, 2), (1, Y, 1), (2, Y, 1), (2, Z, 1)], "did long, tid long, freq long")
    examples = spark.createDataFrame([(1, 1), (2, 2)], "did long, topic int")
    doc = spark.createDataFrame([(7, X, 1), (7, Z, 1), (7, OTHER, 3), (8, OTHER, 1)], "did long, tid long, freq long")
    return train.fit(terms, examples, build([(0, 1, "A"), (0, 2, "B")], (1,))), doc


def test_parameters(tiny):
    theta = {(r.kcid, r.tid): r.theta for r in train.theta_of(tiny[0]).collect()}
    want = {(1, X): 1 / 2, (1, Y): 1 / 3, (1, Z): 1 / 6, (2, X): 1 / 5, (2, Y): 2 / 5, (2, Z): 2 / 5}
    assert theta == pytest.approx(want)


def test_likelihood_forms_agree(tiny):
    model, doc = tiny
    want = {(7, 1): math.log(1 / 12), (7, 2): math.log(2 / 25), (8, 1): 0.0, (8, 2): 0.0}
    for form in (classify.bulk_node, classify.probe_narrow, classify.probe_packed):
        assert {(r.did, r.kcid): r.loglik for r in form(doc, model, 0).collect()} == pytest.approx(want)
    assert {(r.did, r.kcid): r.loglik for r in classify.single_pass(doc, model).collect()} == pytest.approx(want)
    assert classify.bulk_node(doc, model, 0, keep_featureless=False).filter("did = 8").count() == 0


def test_posterior_modes_and_relevance(tiny):
    model, doc = tiny
    lik = classify.single_pass(doc.filter("did = 7"), model)
    bayes = {r.kcid: math.exp(r.lp) for r in classify.conditional(lik, model).collect()}
    assert bayes == pytest.approx({1: 0.510204, 2: 0.489796}, abs=1e-6)
    late = sum(math.exp(r.lp) for r in classify.conditional(lik, model, "after_norm").collect())
    assert late == pytest.approx(0.5)
    probs = classify.bulk_tree(doc, model)
    assert {r.did: r.relevance for r in classify.relevance(probs, model.tree).collect()} == pytest.approx({7: 0.510204, 8: 0.5}, abs=1e-6)
    assert {r.relevance for r in classify.relevance(probs, model.tree.marked(0)).collect()} == {1.0}


def test_tree_rules():
    assert T_LANG.mark(2) == "path" and T_LANG.mark(21) == "good" and T_LANG.mark(1) == "null" and T_LANG.path_nodes() == [0, 2]
    assert T_LANG.remark(2).good == {2} and T_LANG.remark(2).mark(21) == "subsumed"
    for bad in ((2, 21), (77,)):
        with pytest.raises(ValueError):
            T_LANG.marked(*bad)


@pytest.fixture(scope="module")
def four(spark):
    links = spark.createDataFrame([(1, 1, 3, 3), (1, 1, 4, 1), (1, 1, 5, 4), (2, 2, 3, 3)], "oid_src long, sid_src long, oid_dst long, sid_dst long")
    rel = spark.createDataFrame([(1, 0.5), (2, 1.0), (3, 0.8), (4, 0.9), (5, 0.4)], "oid long, relevance double")
    return links, rel


def test_distiller_example(four):
    links, rel = four
    r = distill.run(links, rel, rho=0.5, max_iter=2)
    assert {x.oid: x.score for x in r.authorities.collect()} == pytest.approx({3: 1.0})
    assert {x.oid: x.score for x in r.hubs.collect()} == pytest.approx({1: 1 / 3, 2: 2 / 3})


def test_distiller_without_links_left(four):
    links, rel = four
    assert distill.run(links.filter("sid_src = sid_dst"), rel, max_iter=2).hubs.count() == 0


def test_unweighted_forms_agree(four):
    links, _ = four
    joined = {x.oid: x.score for x in distill.mutual(links, 3).authorities.collect()}
    walked = {x.oid: x.score for x in distill.edge_walk(links, 3).filter("kind = 'authority'").collect()}
    assert joined == pytest.approx(walked)


def test_distances(four):
    links, _ = four
    seeds = links.sparkSession.createDataFrame([(2,)], "oid long")
    assert {r.oid: r.dist for r in graph.bfs(links, seeds).collect()} == {2: 0, 3: 1}


def test_moving_average_across_blocks(spark):
    log = spark.range(50).selectExpr("id AS seq", "CAST(id % 7 AS DOUBLE) AS relevance")
    got = {r.seq: r.harvest for r in evaluate.harvest_curve(log, 10, block=16).collect()}
    assert got == pytest.approx({i: sum(j % 7 for j in range(max(0, i - 9), i + 1)) / min(i + 1, 10) for i in range(50)})


def test_bulk_plan_stays_in_the_jvm(tiny):
    from topicharvest.plans.checks import physical

    plan = physical(classify.single_pass(tiny[1], tiny[0]))
    assert "BroadcastHashJoin" in plan and not any(x in plan for x in ("EvalPython", "InPandas", "InArrow"))


def test_entry_points(spark):
    import __spark_entry__ as e

    q, sql = e.queries(), e.oracle_sql()
    assert set(sql) <= set(q) and len(q) > 150
    assert e.entry(spark).columns == ["did", "relevance"]


def test_pages_of_many_links_keep_their_pairs(spark):
    from topicharvest.operators import graph

    rows = [(0, i) for i in range(1, 1202)] + [(5000, 1), (5000, 1200)]
    links = spark.createDataFrame(rows, "oid_src long, oid_dst long")
    for got in (graph.cocitation(links), graph.coupling(links.toDF("oid_dst", "oid_src"))):
        assert got.count() == 1201 * 1200 // 2
        assert [tuple(r) for r in got.filter("n > 1").collect()] == [(1, 1200, 2)]


@pytest.mark.parametrize(("sf", "lo"), [("sf0.001", 8), ("sf0.01", 50)])
def test_second_start_set_follows_the_table(spark, sf, lo):
    from topicharvest.workloads import graphs

    d = f"/root/testdata/{sf}"
    want = sorted(r.oid for r in graphs.seeds(spark, d, lo, lo + 5).collect())
    assert len(want) == 5 and sorted(r.oid for r in graphs.second_seeds(spark, d).collect()) == want


@pytest.mark.parametrize("block", [1, 3, 7, 1 << 16])
def test_coverage_across_blocks(spark, block):
    ref = spark.createDataFrame([(i, i, 0.9 if i % 3 else 0.1) for i in range(30)], "seq long, oid long, relevance double")
    test = spark.createDataFrame([(s, s * 7 % 40, 0.5) for s in range(50)], "seq long, oid long, relevance double")
    want, seen, out = {i for i in range(30) if i % 3}, set(), []
    for s in range(50):
        oid = s * 7 % 40
        if oid in want and oid not in seen:
            seen.add(oid)
            out.append((s, pytest.approx(len(seen) / len(want))))
    assert sorted(tuple(r) for r in evaluate.coverage(ref, test, block=block).collect()) == out


def test_coverage_of_nothing(spark):
    none = spark.createDataFrame([], "seq long, oid long, relevance double")
    assert evaluate.coverage(none, none).count() == 0


def test_pruned_tree_keeps_a_nodes_plan_short(spark):
    """A later node reads the earlier ones' results, not their plans again."""
    from topicharvest.plans.checks import physical

    terms = spark.createDataFrame([(i, i % 7, 1 + i % 3) for i in range(1, 41)], "did long, tid long, freq long")
    examples = spark.createDataFrame([(i, (11, 12, 21, 22)[i % 4]) for i in range(1, 41)], "did long, topic int")
    model = train.fit(terms, examples, T_LANG)
    got = classify.pruned_tree(terms, model, -1e9)
    assert "Join" not in physical(got)
    want = {(r.did, r.kcid): r.log_prob for r in classify.bulk_tree(terms, model).collect()}
    assert len(want) == 240 and {(r.did, r.kcid): r.log_prob for r in got.collect()} == pytest.approx(want)


def test_wide_tables_are_broadcast_by_bytes(spark):
    """A million rows of 36 columns are 300 MB: the row count alone let them be broadcast."""
    from topicharvest.plans.checks import physical
    from topicharvest.sources.tables import small

    wide = spark.range(1_000_000).select("id", *[F.lit(float(i)).alias(f"w_{i}") for i in range(36)])
    few = spark.range(1000).select("id", F.lit(1.0).alias("w"))
    docs, key = spark.range(5_000_000), "spark.sql.autoBroadcastJoinThreshold"
    before = spark.conf.get(key)
    spark.conf.set(key, "-1")
    try:
        assert "BroadcastHashJoin" not in physical(docs.join(small(wide), "id"))
        assert "BroadcastHashJoin" in physical(docs.join(small(few), "id"))
    finally:
        spark.conf.set(key, before)


@pytest.mark.parametrize("packed", [True, False], ids=["packed", "narrow"])
def test_probes_by_slices_agree_and_collect_nothing(spark, monkeypatch, packed):
    """The index is cut into slices of terms; statistics of more rows than a process should hold once raised or filled the driver."""
    from pyspark.sql import DataFrame

    monkeypatch.setattr(classify, "INDEX_ROWS", 5)
    terms = spark.createDataFrame([(i, i * j % 101, 1 + j % 3) for i in range(1, 61) for j in range(1, 9)] + [(None, 7, 2), (99, 100_000, 1)], "did long, tid long, freq long")
    examples = spark.createDataFrame([(i, (11, 12, 21, 22)[i % 4]) for i in range(1, 41)], "did long, topic int")
    model = train.fit(terms, examples, T_LANG)
    model.edges([0])
    assert classify.index_slices(model, 0) > 10
    collect = DataFrame.collect
    with monkeypatch.context() as m:
        m.setattr(DataFrame, "collect", lambda self: pytest.fail("collected"))
        got = (classify.probe_packed if packed else classify.probe_narrow)(terms, model, 0)
    rows = collect(got)
    want = {(r.did, r.kcid): r.loglik for r in classify.bulk_node(terms, model, 0).collect()}
    assert len(rows) == len(want) == 124 and {(r.did, r.kcid): r.loglik for r in rows} == pytest.approx(want)
    assert {r.did: r.probes for r in rows} == {r.did: r.n * (1 if packed else 2) for r in terms.groupBy("did").agg(F.count("*").alias("n")).collect()}


@pytest.mark.parametrize("packed", [True, False], ids=["packed", "narrow"])
def test_probes_send_no_lists_to_python(spark, monkeypatch, packed):
    """Spark asks for a batch's size before each row; a list column made that grow with the square of the batch."""
    from pyspark.sql.classic.dataframe import DataFrame as Frame
    from pyspark.sql.types import AtomicType

    terms = spark.createDataFrame([(i, j, 1) for i in (1, 2, 3, 4) for j in (1, i)], "did long, tid long, freq long")
    model = train.fit(terms, spark.createDataFrame([(1, 11), (2, 21)], "did long, topic int"), T_LANG)
    sent, real = [], Frame.mapInArrow
    monkeypatch.setattr(Frame, "mapInArrow", lambda self, *a, **b: (sent.append(self.schema), real(self, *a, **b))[1])
    slices = classify.index_slices(model, 0)
    assert slices % spark.sparkContext.defaultParallelism == 0
    classify.probe_sums(terms, model, 0, packed, slices)
    assert sent and all(isinstance(f.dataType, AtomicType) for f in sent[0])


def test_classifier_breakdown_has_all_parts(tiny):
    """Reading, probing and computing of each form; once only a total."""
    from topicharvest.operators import costs

    rows = costs.classifier_breakdown(tiny[1], tiny[0], 0).collect()
    assert [(r.variant, r.part) for r in rows] == [(v, p) for v in ("narrow", "packed", "bulk") for p in ("read", "probe", "compute")]
    assert all(r.seconds >= 0 and r.per_doc == pytest.approx(r.seconds / 2) for r in rows)
    assert all(r.seconds > 0 for r in rows if r.variant != "bulk" and r.part != "compute")


def test_moving_average_wider_than_a_block(spark):
    log = spark.range(50).selectExpr("id AS seq", "CAST(id % 7 AS DOUBLE) AS relevance")
    got = {r.seq: r.harvest for r in evaluate.harvest_curve(log, 20, block=4).collect()}
    assert got == pytest.approx({i: sum(j % 7 for j in range(max(0, i - 19), i + 1)) / min(i + 1, 20) for i in range(50)})


def test_harvest_curves_hold_every_fetch(spark):
    """Each crawl's curve has a point for each fetch, once one in a fifth of the budget."""
    from topicharvest.workloads import system

    rows = system.harvest_curves(spark, "/root/testdata/sf0.001").collect()
    by = {}
    for r in rows:
        by.setdefault(r.crawl, []).append(r.seq)
    assert set(by) == {"soft", "hard", "fifo", "random"}
    assert all(sorted(seqs) == list(range(1, len(seqs) + 1)) and len(seqs) > 5 for seqs in by.values())
