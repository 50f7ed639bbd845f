"""Training of the hierarchical Bayes classifier: roll-up of examples, feature choice, parameters, packing."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..sources.tables import small, snapshot
from .taxonomy import Tree

SCORES = ("all", "df", "fisher", "mutual_info", "chi2")


@dataclass
class Model:
    """stats: pcid, kcid, tid, logtheta of seen features; denoms: pcid, kcid, logdenom, logprior; the tree."""

    tree: Tree
    stats: DataFrame
    denoms: DataFrame
    _known: dict = field(default_factory=dict, repr=False)

    def edges(self, nodes: list[int]) -> list[tuple[int, int, float, float]]:
        """pcid, kcid, logdenom, logprior of the trained edges below some nodes; as many rows as the tree has at most."""
        if "edges" not in self._known:
            self._known["edges"] = sorted(tuple(r) for r in self.denoms.select("pcid", "kcid", "logdenom", "logprior").collect())
        return [e for e in self._known["edges"] if e[0] in nodes]

    def packed(self, nodes: list[int]) -> DataFrame:
        """tid, w_<child> (logtheta + logdenom), f_<node> (1 for its features): a row for each feature, written once."""
        key = tuple(sorted(nodes))
        if key not in self._known:
            edges = self.edges(nodes)
            at = lambda p, k=None: (F.col("pcid") == p) & (F.col("kcid") == k if k is not None else F.lit(True))
            cols = [F.max(F.when(at(p, k), F.col("logtheta") + F.lit(d))).alias(f"w_{k}") for p, k, d, _ in edges]
            marks = [F.max(F.when(at(p), F.lit(1))).alias(f"f_{p}") for p in sorted({e[0] for e in edges})]
            self._known[key] = snapshot(self.stats.filter(F.col("pcid").isin(nodes)).groupBy("tid").agg(*cols, *marks))
        return self._known[key]

    def features(self) -> DataFrame:
        return self.stats.select("pcid", "tid").distinct()


def examples_by_edge(examples: DataFrame, tree: Tree) -> DataFrame:
    """examples (did, topic) -> pcid, kcid, did for every tree edge above the topic."""
    edges = tree.edges(examples.sparkSession)
    return examples.join(F.broadcast(edges), "topic").select("pcid", "kcid", "did")


def term_counts(doc_terms: DataFrame, by_edge: DataFrame) -> DataFrame:
    """pcid, kcid, tid, cnt, docs: occurrences of a term in a child's examples and documents that hold it."""
    return doc_terms.join(by_edge, "did").groupBy("pcid", "kcid", "tid").agg(F.sum("freq").alias("cnt"), F.count("*").alias("docs"))


def feature_scores(doc_terms: DataFrame, by_edge: DataFrame, method: str) -> DataFrame:
    """pcid, tid, score under a published measure of how well a term tells a node's children apart."""
    lengths = doc_terms.groupBy("did").agg(F.sum("freq").alias("len"))
    rates = doc_terms.join(lengths, "did").withColumn("rate", F.col("freq") / F.col("len"))
    seen = rates.join(by_edge, "did").groupBy("pcid", "kcid", "tid").agg(F.count("*").alias("docs"), F.sum("rate").alias("s1"), F.sum(F.col("rate") ** 2).alias("s2"))
    sizes = by_edge.groupBy("pcid", "kcid").agg(F.count("*").alias("n"))
    if method == "df":
        return seen.groupBy("pcid", "tid").agg(F.sum("docs").cast("double").alias("score"))
    # every child counts for every term of its parent, seen or not
    full = seen.select("pcid", "tid").distinct().join(F.broadcast(sizes), "pcid").join(seen, ["pcid", "kcid", "tid"], "left").fillna(0, ["docs", "s1", "s2"])
    if method == "fisher":
        full = full.withColumn("mean", F.col("s1") / F.col("n")).withColumn("var", F.greatest(F.col("s2") / F.col("n") - (F.col("s1") / F.col("n")) ** 2, F.lit(0.0)))
        agg = full.groupBy("pcid", "tid").agg(F.count("*").alias("k"), F.sum("mean").alias("m"), F.sum(F.col("mean") ** 2).alias("m2"), F.sum("var").alias("v"))
        # sum over pairs of (a - b)^2 = k * sum a^2 - (sum a)^2
        between = F.greatest(F.col("k") * F.col("m2") - F.col("m") ** 2, F.lit(0.0))
        return agg.select("pcid", "tid", F.when(F.col("v") > 0, between / F.col("v")).otherwise(0.0).alias("score"))
    both = full.withColumn("all", F.sum("n").over(Window.partitionBy("pcid", "tid"))).withColumn("with", F.sum("docs").over(Window.partitionBy("pcid", "tid")))

    def cell(count, margin):
        expected = F.col("n") * margin / F.col("all")
        if method == "chi2":
            return F.when(expected > 0, (count - expected) ** 2 / expected).otherwise(0.0)
        return F.when((count > 0) & (expected > 0), count / F.col("all") * F.ln(count / expected)).otherwise(0.0)

    parts = cell(F.col("docs"), F.col("with")) + cell(F.col("n") - F.col("docs"), F.col("all") - F.col("with"))
    return both.groupBy("pcid", "tid").agg(F.sum(parts).alias("score"))


def select_features(doc_terms: DataFrame, by_edge: DataFrame, method: str = "all", k: int | None = None) -> DataFrame:
    """pcid, tid: the k terms with the best score at each internal node; ties by the smaller term."""
    if method not in SCORES:
        raise ValueError(method)
    if method == "all":
        return doc_terms.join(by_edge, "did").select("pcid", "tid").distinct()
    scored = feature_scores(doc_terms, by_edge, method)
    rank = F.row_number().over(Window.partitionBy("pcid").orderBy(F.desc("score"), "tid"))
    return scored.withColumn("r", rank).filter(F.col("r") <= k).select("pcid", "tid")


def fit(doc_terms: DataFrame, examples: DataFrame, tree: Tree, method: str = "all", k: int | None = None, vocab: str = "all", prior: str = "share") -> Model:
    """Add-one smoothed parameters of every internal node.

    W(p) = distinct terms below p (all, or its features), mass(c) = term occurrences below c;
    logdenom(c) = ln(W(p) + mass(c)), logtheta(c, t) = ln(1 + cnt(c, t)) - logdenom(c), kept where cnt > 0.
    """
    by_edge = examples_by_edge(examples, tree)
    counts = snapshot(term_counts(doc_terms, by_edge))
    features = None if method == "all" else select_features(doc_terms, by_edge, method, k)
    chosen = counts if features is None else counts.join(features, ["pcid", "tid"], "left_semi")
    base = counts if vocab == "all" else chosen
    mass = base.groupBy("pcid", "kcid").agg(F.sum("cnt").alias("mass"))
    # distinct terms per parent: counted from the (parent, term) pairs, so no row holds a node's whole vocabulary
    words = base.select("pcid", "tid").distinct().groupBy("pcid").agg(F.count("*").alias("w"))
    sizes = by_edge.groupBy("pcid", "kcid").agg(F.countDistinct("did").alias("n"))
    total = Window.partitionBy("pcid")
    ways = {"share": F.ln(F.col("n") / F.sum("n").over(total)), "uniform": -F.ln(F.count("*").over(total).cast("double")), "laplace": F.ln((F.col("n") + 1) / (F.sum("n").over(total) + F.count("*").over(total)))}
    denoms = sizes.join(mass, ["pcid", "kcid"]).join(words, "pcid").select("pcid", "kcid", F.ln((F.col("w") + F.col("mass")).cast("double")).alias("logdenom"), ways[prior].alias("logprior"))
    stats = chosen.join(small(denoms), ["pcid", "kcid"]).select("pcid", "kcid", "tid", (F.ln((1 + F.col("cnt")).cast("double")) - F.col("logdenom")).alias("logtheta"))
    return Model(tree, stats, denoms)


def theta_of(model: Model) -> DataFrame:
    """pcid, kcid, tid, theta for every feature and child, unseen ones from the default; for tests."""
    every = model.features().join(model.denoms, "pcid")
    return every.join(model.stats, ["pcid", "kcid", "tid"], "left").select("pcid", "kcid", "tid", F.exp(F.coalesce("logtheta", -F.col("logdenom"))).alias("theta"))


def pack(stats: DataFrame) -> DataFrame:
    """pcid, tid, recs: one record for each child that has the term."""
    return stats.groupBy("pcid", "tid").agg(F.sort_array(F.collect_list(F.struct("kcid", "logtheta"))).alias("recs"))


def generate_docs(model: Model, n: int, length: int, seed: int = 1) -> DataFrame:
    """did, topic, tid, freq: documents drawn from the model of the root's children, for recovery tests.

    A child is drawn by its prior, then `length` terms by theta, each by a range join of a uniform draw with
    the cumulated shares.
    """
    spark = model.stats.sparkSession
    upto = lambda part, by: F.sum(part).over(by.rowsBetween(Window.unboundedPreceding, 0))
    root = model.denoms.filter("pcid = 0")
    w = Window.orderBy("kcid")
    priors = root.select("kcid", upto(F.exp("logprior"), w).alias("hi"), (upto(F.exp("logprior"), w) - F.exp("logprior")).alias("lo"))
    theta = theta_of(model).filter("pcid = 0")
    total = Window.partitionBy("kcid")
    share = F.col("theta") / F.sum("theta").over(total)
    theta = theta.withColumn("share", share)
    wt = Window.partitionBy("kcid").orderBy("tid")
    ranges = theta.select("kcid", "tid", upto(F.col("share"), wt).alias("hi"), (upto(F.col("share"), wt) - F.col("share")).alias("lo"))
    docs = spark.range(n).select(F.col("id").alias("did"), F.rand(seed).alias("u"))
    top = docs.join(F.broadcast(priors), (F.col("u") >= F.col("lo")) & (F.col("u") < F.col("hi"))).select("did", "kcid")
    draws = top.select("did", "kcid", F.explode(F.sequence(F.lit(1), F.lit(length)))).select("did", "kcid", F.rand(seed + 1).alias("u"))
    hit = draws.join(ranges, (draws["kcid"] == ranges["kcid"]) & (F.col("u") >= F.col("lo")) & (F.col("u") < F.col("hi")))
    return hit.groupBy("did", draws["kcid"].alias("topic"), "tid").agg(F.count("*").alias("freq"))
