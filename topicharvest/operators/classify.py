"""Classification: bulk joins, record-at-a-time probes, posteriors, routing, relevance."""

from __future__ import annotations

import itertools
import json
import time
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..sources.tables import small, snapshot
from .taxonomy import ROOT, Tree
from .train import Model, pack

#: The least logarithm that is stored.
FLOOR = -745.0


#: Tree edges up to which sums are kept as columns, one for each child.
DENSE_EDGES = 160


def bulk_join(doc_terms: DataFrame, model: Model, nodes: list[int]) -> DataFrame:
    """The documents' terms beside a term's weights for all children of the nodes."""
    return doc_terms.join(small(model.packed(nodes)), "tid", "left")


def _dense(doc_terms: DataFrame, model: Model, nodes: list[int]) -> tuple[DataFrame, list[tuple]] | None:
    """did, m_<child>, len_<node> from one scan, one join and one aggregate; and the edges (pcid, kcid, logdenom, logprior).

    A term's weights for all children lie in one row, so a document's term meets them once. Documents without any
    feature have nulls. None where the nodes have more edges than DENSE_EDGES.
    """
    edges = model.edges(nodes)
    if len(edges) > DENSE_EDGES:
        return None
    joined = bulk_join(doc_terms, model, nodes)
    sums = [F.sum(F.col("freq") * F.col(f"w_{k}")).alias(f"m_{k}") for _, k, _, _ in edges]
    lengths = [F.sum(F.col("freq") * F.col(f"f_{p}")).alias(f"len_{p}") for p in sorted({e[0] for e in edges})]
    return joined.groupBy("did").agg(*sums, *lengths), edges


def _loglik(p: int, k: int, logdenom: float):
    """sum over matching terms of freq * (logtheta + logdenom), less logdenom times the number of feature occurrences."""
    return F.coalesce(F.col(f"m_{k}"), F.lit(0.0)) - F.coalesce(F.col(f"len_{p}"), F.lit(0)) * F.lit(logdenom)


def bulk_node(doc_terms: DataFrame, model: Model, node: int, keep_featureless: bool = True) -> DataFrame:
    """did, kcid, loglik at one node: a join of the documents' terms with the node's statistics."""
    dense = _dense(doc_terms, model, [node])
    if dense is not None:
        sums, edges = dense
        rows = sums if keep_featureless else sums.filter(F.col(f"len_{node}") > 0)
        every = F.array(*[F.struct(F.lit(k).cast("int").alias("kcid"), _loglik(node, k, d).alias("loglik")) for _, k, d, _ in edges])
        return rows.select("did", F.inline(every))
    out = _sparse(doc_terms, model, [node], keep_featureless)
    return out.select("did", "kcid", "loglik")


def single_pass(doc_terms: DataFrame, model: Model, nodes: list[int] | None = None) -> DataFrame:
    """did, pcid, kcid, loglik at all nodes from one scan of the terms."""
    nodes = model.tree.inner() if nodes is None else nodes
    dense = _dense(doc_terms, model, nodes)
    if dense is not None:
        sums, edges = dense
        every = F.array(*[F.struct(F.lit(p).cast("int").alias("pcid"), F.lit(k).cast("int").alias("kcid"), _loglik(p, k, d).alias("loglik")) for p, k, d, _ in edges])
        return sums.select("did", F.inline(every))
    return _sparse(doc_terms, model, nodes)


def _sparse(doc_terms: DataFrame, model: Model, nodes: list[int], keep_featureless: bool = True) -> DataFrame:
    """did, pcid, kcid, loglik for trees of many edges.

    The statistics of all nodes form one table; a row with kcid -1 and weight 1 for each feature makes the same join
    count the lengths. Documents without any feature of a node are completed at the end.
    """
    stats, denoms = model.stats.filter(F.col("pcid").isin(nodes)), model.denoms.filter(F.col("pcid").isin(nodes))
    weights = stats.join(F.broadcast(denoms), ["pcid", "kcid"]).select("pcid", "kcid", "tid", (F.col("logtheta") + F.col("logdenom")).alias("w"))
    lengths = stats.select("pcid", "tid").distinct().select("pcid", F.lit(-1).alias("kcid"), "tid", F.lit(1.0).alias("w"))
    sums = doc_terms.join(small(weights.unionByName(lengths)), "tid").groupBy("did", "pcid", "kcid").agg(F.sum(F.col("freq") * F.col("w")).alias("s"))
    # per document and node: the sums by child in one map, so completing needs no further shuffle of terms
    per = sums.groupBy("did").agg(F.map_from_entries(F.collect_list(F.struct(F.struct("pcid", "kcid").alias("k"), F.col("s").alias("v")))).alias("got"))
    if keep_featureless:
        per = doc_terms.select("did").distinct().join(per, "did", "left")
    every = per.join(F.broadcast(denoms.select("pcid", "kcid", "logdenom")))
    at = lambda k: F.coalesce(F.try_element_at("got", F.struct("pcid", k)), F.lit(0.0))
    return every.select("did", "pcid", "kcid", (at(F.col("kcid")) - at(F.lit(-1).alias("kcid")) * F.col("logdenom")).alias("loglik"))


def levelwise(doc_terms: DataFrame, model: Model, nodes: list[int]) -> DataFrame:
    """The same as `single_pass`, one scan of the terms a node."""
    out = None
    for c in nodes:
        one = bulk_node(doc_terms, model, c).select("did", F.lit(c).alias("pcid"), "kcid", "loglik")
        out = one if out is None else out.unionByName(one)
    return out


def conditional(loglik: DataFrame, model: Model, prior_mode: str = "bayes", keep: tuple[str, ...] = ()) -> DataFrame:
    """did, pcid, kcid, lp (and the columns of keep): log-probability of each child given its parent (and the document).

    bayes: the prior stands inside the normaliser, children sum to one. after_norm: likelihoods are normalised
    first and the prior added afterwards.
    """
    x = loglik.join(F.broadcast(model.denoms.select("pcid", "kcid", "logprior")), ["pcid", "kcid"])
    score = F.col("loglik") + F.col("logprior") if prior_mode == "bayes" else F.col("loglik")
    w = Window.partitionBy("did", "pcid")
    x = x.withColumn("x", score).withColumn("top", F.max("x").over(w)).withColumn("lse", F.col("top") + F.ln(F.sum(F.exp(F.col("x") - F.col("top"))).over(w)))
    lp = F.col("x") - F.col("lse") if prior_mode == "bayes" else F.col("x") - F.col("lse") + F.col("logprior")
    return x.select("did", "pcid", "kcid", lp.alias("lp"), *keep)


def chain(cond: DataFrame, tree: Tree) -> DataFrame:
    """did, kcid, log_prob: the sum of conditional terms along the path to the root; nodes with a path not wholly evaluated are absent."""
    spark = cond.sparkSession
    closure = tree.closure(spark).filter(F.col("anc") != ROOT)
    depth = closure.groupBy("desc").agg(F.count("*").alias("need"))
    paths = closure.join(F.broadcast(depth), "desc").select(F.col("anc").alias("kcid"), "desc", "need")
    summed = cond.join(F.broadcast(paths), "kcid").groupBy("did", "desc").agg(F.sum("lp").alias("log_prob"), F.count("*").alias("have"), F.first("need").alias("need"))
    return summed.filter("have = need").select("did", F.col("desc").alias("kcid"), "log_prob")


def bulk_tree(doc_terms: DataFrame, model: Model, scope: str = "all", strategy: str = "single_pass", prior_mode: str = "bayes") -> DataFrame:
    """did, kcid, log_prob of all nodes, or of those that relevance needs (scope path)."""
    nodes = model.tree.path_nodes() if scope == "path" else model.tree.inner()
    if strategy == "single_pass":
        dense = _dense(doc_terms, model, nodes)
        if dense is not None:
            return _in_row(*dense, model.tree, prior_mode)
    loglik = single_pass(doc_terms, model, nodes) if strategy == "single_pass" else levelwise(doc_terms, model, nodes)
    return chain(conditional(loglik, model, prior_mode), model.tree)


def _in_row(sums: DataFrame, edges: list[tuple], tree: Tree, prior_mode: str) -> DataFrame:
    """The posterior of every node from a document's row of sums: normalised and chained without a shuffle."""
    bayes, by = prior_mode == "bayes", {}
    for p, k, d, prior in edges:
        by.setdefault(p, []).append((k, _loglik(p, k, d) + (prior if bayes else 0.0), 0.0 if bayes else prior))
    x = sums.select("did", *[score.alias(f"x_{k}") for kids in by.values() for k, score, _ in kids])
    lse = {}
    for p, kids in by.items():
        cols = [F.col(f"x_{k}") for k, _, _ in kids]
        top = F.greatest(*cols) if len(cols) > 1 else cols[0]
        lse[p] = (top + F.ln(sum((F.exp(c - top) for c in cols[1:]), F.exp(cols[0] - top)))).alias(f"lse_{p}")
    x = x.select("*", *lse.values())
    lp = {k: F.col(f"x_{k}") - F.col(f"lse_{p}") + late for p, kids in by.items() for k, _, late in kids}
    paths = {k: [a for a in tree.ancestors(k) if a != ROOT] for k in lp}
    whole = {k: path for k, path in paths.items() if all(a in lp for a in path)}
    every = F.array(*[F.struct(F.lit(k).cast("int").alias("kcid"), sum((lp[a] for a in path[1:]), lp[path[0]]).alias("log_prob")) for k, path in whole.items()])
    return x.select("did", F.inline(every))


def pruned_tree(doc_terms: DataFrame, model: Model, min_log_prob: float = -20.0) -> DataFrame:
    """Level by level; documents leave subtrees whose log-probability is below the beam.

    Each node's result is a snapshot: the plan of a node would else hold those of all nodes before it more than once.
    """
    done, alive = None, doc_terms.select("did").distinct().withColumn("lp0", F.lit(0.0)).withColumn("node", F.lit(ROOT))
    for c in model.tree.inner():
        here = alive.filter(F.col("node") == c).select("did", "lp0")
        lik = bulk_node(doc_terms.join(here.select("did"), "did", "left_semi"), model, c).withColumn("pcid", F.lit(c))
        probs = snapshot(conditional(lik, model).join(here, "did").select("did", "kcid", (F.col("lp") + F.col("lp0")).alias("log_prob")))
        done = probs if done is None else done.unionByName(probs)
        alive = done.filter(F.col("log_prob") >= min_log_prob).select("did", F.col("log_prob").alias("lp0"), F.col("kcid").alias("node"))
    return done


def route_best_leaf(probs: DataFrame, tree: Tree) -> DataFrame:
    """did, kcid, log_prob of the most probable leaf; ties by the smaller id.

    A node never exceeds its parent, so the first leaf that a best-first search would pop is the best leaf.
    """
    best = probs.filter(F.col("kcid").isin(tree.leaves())).groupBy("did").agg(F.max_by(F.struct("kcid", "log_prob"), F.struct("log_prob", -F.col("kcid"))).alias("b"))
    return best.select("did", "b.kcid", "b.log_prob")


def route_greedy(probs: DataFrame, tree: Tree) -> DataFrame:
    """did, kcid, log_prob: the best child at each level, down to a leaf."""
    up = tree.parent
    edges = probs.sparkSession.createDataFrame([(p, k) for k, p in up.items()], "pcid int, kcid int")
    w = Window.partitionBy("did", "pcid").orderBy(F.desc("log_prob"), "kcid")
    best = probs.join(F.broadcast(edges), "kcid").withColumn("r", F.row_number().over(w)).filter("r = 1")
    kids = best.groupBy("did").agg(F.map_from_entries(F.collect_list(F.struct("pcid", F.struct("kcid", "log_prob")))).alias("next"))
    depth = max(len(tree.ancestors(k)) for k in up)
    start = F.struct(F.lit(ROOT).alias("kcid"), F.lit(0.0).alias("log_prob"))
    walk = F.aggregate(F.sequence(F.lit(1), F.lit(depth)), start, lambda at, _: F.coalesce(F.try_element_at("next", at["kcid"]), at))
    return kids.select("did", walk.alias("w")).select("did", "w.kcid", "w.log_prob")


def hard_gate(best_leaf: DataFrame, tree: Tree) -> DataFrame:
    """did, passes: whether the best leaf or a node above it is good."""
    under = [k for k in tree.parent if tree.good & set(tree.ancestors(k))]
    return best_leaf.select("did", F.col("kcid").isin(under).alias("passes"))


def relevance(probs: DataFrame, tree: Tree) -> DataFrame:
    """did, relevance, log_relevance: probability summed over good topics; 1 where the root is good."""
    if ROOT in tree.good:
        return probs.select("did").distinct().select("did", F.lit(1.0).alias("relevance"), F.lit(0.0).alias("log_relevance"))
    total = F.sum(F.when(F.col("kcid").isin(sorted(tree.good)), F.exp("log_prob")).otherwise(0.0))
    r = probs.groupBy("did").agg(F.least(total, F.lit(1.0)).alias("relevance"))
    return r.withColumn("log_relevance", F.when(F.col("relevance") > 0, F.greatest(F.ln("relevance"), F.lit(FLOOR))).otherwise(FLOOR))


def rescore(state: DataFrame, doc_terms: DataFrame, model: Model) -> DataFrame:
    """page_state with relevance and best class of visited pages under a new model or new marks."""
    probs = bulk_tree(doc_terms.join(state.filter("numtries > 0").select(F.col("oid").alias("did")), "did", "left_semi"), model)
    new = relevance(probs, model.tree).join(route_best_leaf(probs, model.tree).select("did", F.col("kcid").alias("new_kcid")), "did").select(F.col("did").alias("oid"), F.col("log_relevance").alias("new_lr"), "new_kcid")
    kept = [c for c in state.columns if c not in ("log_relevance", "kcid")]
    return state.join(new, "oid", "left").select(*kept, F.coalesce("new_lr", "log_relevance").alias("log_relevance"), F.coalesce("new_kcid", "kcid").alias("kcid"))


# -- record-at-a-time probes, the baselines --------------------------------------------------


#: Rows of statistics that a task holds at a time as its index: under 100 MB as Python objects.
INDEX_ROWS = 250_000
_PARTIAL = "did long, sums array<double>, probes long, probe_s double, compute_s double"


def _dealt(doc_terms: DataFrame, slices: int) -> DataFrame:
    """Terms with the numbers of their slice and the key that sorts them: one long, which Spark sorts without comparing rows."""
    key = F.coalesce("did", F.lit(-(2**63)))
    return doc_terms.select(F.pmod(F.xxhash64("tid"), F.lit(slices)).cast("int").alias("slice"), key.alias("key"), "did", "tid", F.col("freq").cast("long").alias("freq"), F.lit(None).cast("string").alias("recs"))


def dealt_terms(doc_terms: DataFrame, slices: int) -> DataFrame:
    """The documents' terms dealt to the slices of an index by term, documents side by side in each."""
    return _dealt(doc_terms, slices).repartitionById(slices, F.col("slice")).drop("slice").sortWithinPartitions("key")


def index_slices(model: Model, node: int) -> int:
    """Slices of a node's statistics, of INDEX_ROWS at most on average, as many for each core."""
    cores = model.stats.sparkSession.sparkContext.defaultParallelism
    return max(-(-model.stats.filter(F.col("pcid") == node).count() // (INDEX_ROWS * cores)), 1) * cores


def probe_sums(doc_terms: DataFrame, model: Model, node: int, packed: bool, slices: int) -> DataFrame:
    """did, sums (one a child), probes, probe_s, compute_s: parts of a document's sums, with the seconds of look-ups and of arithmetic.

    The statistics are an index in slices by term. A task gets a slice's statistics first and keeps them as a look-up
    table; then it takes the documents' terms of that slice and looks up one key at a time. So no process holds more
    than a slice, and nothing is collected. The seconds of a batch stand in its first row.

    A term's record comes to Python as JSON: Spark asks for an Arrow batch's size before each row, and with a list column
    that goes through all rows of the batch so far.
    """
    denoms = {k: d for _, k, d, _ in model.edges([node])}
    children = sorted(denoms)
    stats = model.stats.filter(F.col("pcid") == node)
    recs = pack(stats) if packed else stats.select("tid", F.array(F.struct("kcid", "logtheta")).alias("recs"))
    keyed = recs.select(F.pmod(F.xxhash64("tid"), F.lit(slices)).cast("int").alias("slice"), F.lit(None).cast("long").alias("key"), F.lit(None).cast("long").alias("did"), "tid", F.lit(None).cast("long").alias("freq"), F.to_json("recs").alias("recs"))
    both = keyed.unionByName(_dealt(doc_terms, slices)).repartitionById(slices, F.col("slice")).drop("slice").sortWithinPartitions(F.col("key").asc_nulls_first())

    width, default = len(children), np.array([-denoms[c] for c in children])
    place, unseen = {c: i for i, c in enumerate(children)}, (np.nan,) * len(children)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        index, looked, worked = {}, 0.0, 0.0
        for batch in batches:
            n_index, n = batch.column(0).null_count, batch.num_rows - batch.column(0).null_count
            begun = time.perf_counter()
            for t, recs in zip(batch.column(2)[:n_index].to_pylist(), map(json.loads, batch.column(4)[:n_index].to_pylist()), strict=True):
                if packed:
                    one = list(unseen)
                    for r in recs:
                        one[place[r["kcid"]]] = r["logtheta"]
                    index[t] = tuple(one)
                else:
                    index[recs[0]["kcid"], t] = recs[0]["logtheta"]
            if not n:
                looked += time.perf_counter() - begun
                continue
            key, did, tid, freq = (batch.column(i).slice(n_index) for i in range(4))
            terms = tid.to_pylist() if tid.null_count else tid.to_numpy().tolist()
            get = index.get
            found = [get(t, unseen) for t in terms] if packed else [get((c, t), np.nan) for t in terms for c in children]
            probed = time.perf_counter()
            logtheta = np.fromiter(itertools.chain.from_iterable(found) if packed else found, float, n * width).reshape(n, width)
            seen = ~np.isnan(logtheta)
            part = np.where(seen, logtheta, default) * (freq.fill_null(0).to_numpy() * seen.any(axis=1))[:, None]
            # documents lie side by side; one that comes again, in this batch or the next, only has one more part
            new = np.flatnonzero(np.diff(key.to_numpy()) | np.diff(did.is_null().to_numpy(zero_copy_only=False))) + 1
            starts = np.concatenate([[0], new])
            sums = pa.ListArray.from_arrays(pa.array(np.arange(len(starts) + 1) * width, pa.int32()), np.add.reduceat(part, starts).ravel())
            probes = np.diff(starts, append=n) * (1 if packed else width)
            looked, worked = looked + probed - begun, worked + time.perf_counter() - probed
            rest = [0.0] * (len(starts) - 1)
            yield pa.RecordBatch.from_arrays([did.take(pa.array(starts)), sums, pa.array(probes, pa.int64()), pa.array([looked, *rest]), pa.array([worked, *rest])], names=["did", "sums", "probes", "probe_s", "compute_s"])
            looked = worked = 0.0

    return both.mapInArrow(run, _PARTIAL)


def probe_totals(parts: DataFrame, model: Model, node: int) -> DataFrame:
    """did, kcid, loglik, probes, and probe_s, compute_s in the row of the first child: a document's parts summed."""
    children = sorted(k for _, k, _, _ in model.edges([node]))
    whole = parts.groupBy("did").agg(*[F.sum(F.col("sums")[i]).alias(f"s_{k}") for i, k in enumerate(children)], *[F.sum(c).alias(c) for c in ("probes", "probe_s", "compute_s")])
    clock = lambda c, i: (F.col(c) if i == 0 else F.lit(0.0)).alias(c)
    every = F.array(*[F.struct(F.lit(k).cast("int").alias("kcid"), F.col(f"s_{k}").alias("loglik"), F.col("probes"), clock("probe_s", i), clock("compute_s", i)) for i, k in enumerate(children)])
    return whole.select("did", F.inline(every))


def _probe(doc_terms: DataFrame, model: Model, node: int, packed: bool) -> DataFrame:
    """did, kcid, loglik, probes. One key at a time is looked up in the node's statistics."""
    parts = probe_sums(doc_terms, model, node, packed, index_slices(model, node))
    return probe_totals(parts, model, node).select("did", "kcid", "loglik", "probes")


def probe_narrow(doc_terms: DataFrame, model: Model, node: int) -> DataFrame:
    """One probe for each document, term and child."""
    return _probe(doc_terms, model, node, packed=False)


def probe_packed(doc_terms: DataFrame, model: Model, node: int) -> DataFrame:
    """One probe for each document and term: a term's record holds all children."""
    return _probe(doc_terms, model, node, packed=True)


def packed_dot(packed_docs: DataFrame, model: Model, node: int) -> DataFrame:
    """did, kcid, loglik from a map of terms and packed records by array functions alone, for wide nodes."""
    denoms = model.denoms.filter(F.col("pcid") == node).select("kcid", "logdenom")
    recs = pack(model.stats.filter(F.col("pcid") == node)).select("tid", "recs")
    terms = packed_docs.select("did", F.explode("terms").alias("tid", "freq")).join(small(recs), "tid")
    docs = terms.groupBy("did").agg(F.collect_list(F.struct("freq", "recs")).alias("hits"))
    every = docs.join(F.broadcast(denoms))
    one = lambda x: x["freq"] * F.coalesce(F.try_element_at(F.transform(F.filter(x["recs"], lambda r: r["kcid"] == F.col("kcid")), lambda r: r["logtheta"]), F.lit(1)), -F.col("logdenom"))
    return every.select("did", "kcid", F.aggregate("hits", F.lit(0.0), lambda a, x: a + one(x)).alias("loglik"))


# -- other document models ----------------------------------------------------------------------


def log_multinomial_coef(doc_terms: DataFrame) -> DataFrame:
    """did, coef = ln(n! / prod f!): the same for every class, so it cancels in the posterior. Logarithms are summed."""
    log_fact = lambda n: F.aggregate(F.sequence(F.lit(1).cast("long"), F.greatest(n, F.lit(1))), F.lit(0.0), lambda a, i: a + F.ln(i.cast("double")))
    per = doc_terms.groupBy("did").agg(F.sum("freq").alias("n"), F.sum(log_fact(F.col("freq"))).alias("f"))
    return per.select("did", (log_fact(F.col("n")) - F.col("f")).alias("coef"))


def gaussian_fit(vectors: DataFrame, var_floor: float = 1e-6) -> DataFrame:
    """vectors (did, topic, values) -> topic, dim, mean, var, logprior of independent normal components."""
    cells = vectors.select("topic", F.posexplode("values").alias("dim", "x")).groupBy("topic", "dim").agg(F.avg("x").alias("mean"), F.greatest(F.var_pop("x"), F.lit(var_floor)).alias("var"))
    sizes = vectors.groupBy("topic").agg(F.count("*").alias("n"))
    sizes = sizes.withColumn("logprior", F.ln(F.col("n") / F.sum("n").over(Window.partitionBy())))
    return cells.join(F.broadcast(sizes.select("topic", "logprior")), "topic")


def gaussian_bulk(vectors: DataFrame, params: DataFrame) -> DataFrame:
    """did, topic, score: log-prior plus log-likelihood."""
    cells = vectors.select("did", F.posexplode("values").alias("dim", "x"))
    term = -0.5 * F.ln(2 * np.pi * F.col("var")) - (F.col("x") - F.col("mean")) ** 2 / (2 * F.col("var"))
    return cells.join(F.broadcast(params), "dim").groupBy("did", "topic").agg((F.sum(term) + F.first("logprior")).alias("score"))
