"""N-gram Jaccard join by vertical partitioning of the global n-gram order.

N-grams (hashes) are ordered by how often their hash bucket occurs, rare ones first. Two sets that are similar
enough share a gram among the first few of each, so only the first grams are matched. A candidate pair's overlap is
then counted fragment by fragment of the global order and summed per pair.

Components need no list of all pairs: of a gram's documents a few serve as pivots, each compared with all others of
another component; links merge components and more pivots follow, until every document of another component has
been compared. Each pair that could link is compared or already joined, so no link is lost.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import bpe
from .common import chunks, forget, kept, ready, texts, tidy
from .components import components

#: Buckets of gram counts; every task holds their levels (a byte each).
BUCKET_BITS = 18
#: Fragments of the global gram order.
FRAGMENTS = 4
#: Pivots of a gram's list in the first round, and how many times more in each round after.
PIVOTS, MORE = 4, 8
#: Spokes of a hub that are compared in one place.
SPOKES = 256
#: Bits of the filter that picks texts of candidates to be read again.
FILTER_BITS = 1 << 24
#: Cells of a set's histogram; the sum of the lesser counts of two sets is never less than their overlap.
CELLS = 128
_A, _B = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xD6E8FEB86659FD93)


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(32))) * _B
    x = (x ^ (x >> np.uint64(29))) * _A
    return x ^ (x >> np.uint64(32))


def grams(values: list[str], k: int) -> tuple[np.ndarray, np.ndarray]:
    """Text number and hash of every k-word shingle; with fewer words the whole sequence is one."""
    w = bpe.Words(values, "white_lower")
    if not len(w.index):
        return np.zeros(0, np.int64), np.zeros(0, np.uint64)
    h = pd.util.hash_array(np.array(w.distinct, object), categorize=False)[w.index]
    b = w.bounds()
    n = np.diff(b)
    out, at = np.zeros(len(h), np.uint64), np.arange(len(h))
    room = b[1:][w.text] - at  # words from here to the text's end
    for j in range(k):
        i = np.flatnonzero(room > j)
        out[i] = out[i] * _A + _mix(h[i + j] + np.uint64(j + 1))
    first = at == b[:-1][w.text]
    keep = (room >= k) | first & (n[w.text] < k)
    return w.text[keep], _mix(out[keep] + np.minimum(n[w.text[keep]], k).astype(np.uint64))


def gram_counts(docs: DataFrame, k: int) -> np.ndarray:
    """How often the grams of each bucket occur in all texts."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(1 << BUCKET_BITS, np.int64)
        for batch in batches:
            values = batch.column(0).to_pylist()
            for lo, hi in chunks(values):
                _, h = grams(values[lo:hi], k)
                total += np.bincount((h >> np.uint64(64 - BUCKET_BITS)).astype(np.int64), minlength=len(total))
        at = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(at), pa.array(total[at])], names=["bucket", "n"])

    got = docs.select("text").mapInArrow(tidy(run), "bucket long, n long").groupBy("bucket").agg(F.sum("n").alias("n")).toPandas()
    out = np.zeros(1 << BUCKET_BITS, np.int64)
    out[got["bucket"].to_numpy(np.int64)] = got["n"].to_numpy(np.int64)
    return out


class Order:
    """The global order: a gram's token is its level (4 steps for each doubling of its bucket's count) and its hash."""

    def __init__(self, counts: np.ndarray) -> None:
        self.level = np.minimum(np.floor(4 * np.log2(np.maximum(counts, 1))), 126).astype(np.uint8)
        mass = np.bincount(self.level, weights=counts, minlength=128)
        ends = np.cumsum(mass)
        goals = ends[-1] * np.arange(1, FRAGMENTS) / FRAGMENTS
        lv = np.searchsorted(ends, goals)
        inside = (goals - (ends - mass)[lv]) / np.maximum(mass[lv], 1)
        #: where fragments of equal mass begin
        self.cuts = ((lv << 56) + (inside * float((1 << 56) - 1)).astype(np.int64)).astype(np.int64)

    def sets(self, values: list[str], k: int) -> tuple[np.ndarray, np.ndarray]:
        """Distinct tokens of the texts, in order within each text, and where each text's begin."""
        text, h = grams(values, k)
        token = ((self.level[(h >> np.uint64(64 - BUCKET_BITS)).astype(np.int64)].astype(np.int64)) << 56) | (h >> np.uint64(8)).astype(np.int64)
        by = np.argsort(token)
        by = by[np.argsort(text[by].astype(np.uint32), kind="stable")]
        text, token = text[by], token[by]
        new = np.ones(len(token), bool)
        new[1:] = (token[1:] != token[:-1]) | (text[1:] != text[:-1])
        text, token = text[new], token[new]
        return token, np.searchsorted(text, np.arange(len(values) + 1))


def keys(token: np.ndarray, bounds: np.ndarray) -> list[bytes]:
    """128 bits for each set; equal sets have equal keys."""
    if not len(token):
        return [b""] * (len(bounds) - 1)
    t = token.astype(np.uint64)
    parts = []
    for salt in (1, 2):
        total = np.concatenate([[np.uint64(0)], np.cumsum(_mix(t * np.uint64(2) + np.uint64(salt)), dtype=np.uint64)])
        parts.append(total[bounds[1:]] - total[bounds[:-1]])
    both = np.stack(parts, 1).astype(">u8").tobytes()
    return [both[16 * i : 16 * i + 16] for i in range(len(bounds) - 1)]


def classed(docs: DataFrame, k: int = 5, percent: int = 80) -> DataFrame:
    """`docs` (doc_id, text and any more columns) as doc_id, the more columns, n_shingles, key, component_id.

    See `join`. `key` names the document's set.
    """
    ready(docs.sparkSession)
    more = [c for c in docs.columns if c not in ("doc_id", "text")]
    source = texts(docs, *more)
    order = Order(gram_counts(source, k))
    types = dict(docs.select(*more).dtypes) if more else {}

    def described(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            values = batch.column(1).to_pylist()
            n, key, prefix, sizes, cells = [], [], [], [], []
            for lo, hi in chunks(values):
                token, b = order.sets(values[lo:hi], k)
                size = np.diff(b)
                # a partner shares at least ceil(percent * size) grams, so one of the first size - that + 1
                first = np.where(size > 0, size - (percent * size + 99) // 100 + 1, 0)
                at = np.repeat(b[:-1] - np.concatenate([[0], np.cumsum(first)[:-1]]), first) + np.arange(int(first.sum()))
                n.append(size)
                key += keys(token, b)
                prefix.append(token[at])
                sizes.append(first)
                cell = np.repeat(np.arange(hi - lo), size) * CELLS + (token & (CELLS - 1))
                cells.append(np.bincount(cell, minlength=(hi - lo) * CELLS).astype(np.int32))
            if not n:
                continue
            ends = np.concatenate([[0], np.cumsum(np.concatenate(sizes))])
            lists = pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(np.concatenate(prefix)))
            flat = np.concatenate(cells)
            histograms = pa.ListArray.from_arrays(pa.array(np.arange(0, len(flat) + 1, CELLS), pa.int32()), pa.array(flat))
            yield pa.RecordBatch.from_arrays([batch.column(0), *[batch.column(2 + i) for i in range(len(more))], pa.array(np.concatenate(n), pa.int64()), pa.array(key, pa.binary()), lists, histograms], names=["doc_id", *more, "n", "key", "prefix", "cells"])

    rows = kept(source.mapInArrow(tidy(described), ", ".join(["doc_id long", *[f"`{c}` {t}" for c, t in types.items()], "n long", "key binary", "prefix array<long>", "cells array<int>"])))
    sets = rows.filter("n > 0").groupBy("key").agg(F.first("n").alias("n"), F.first("prefix").alias("prefix"), F.first("cells").alias("cells"), F.min("doc_id").alias("least"))
    sets = kept(sets.withColumn("rid", F.monotonically_increasing_id()))
    slim = kept(rows.drop("prefix", "cells"))
    forget(rows)
    labels = _labels(source, sets, order, k, percent)
    named = kept(sets.select("rid", "key", "least").join(labels, "rid", "left").withColumn("root", F.coalesce("root", "rid")))
    forget(sets)
    least = named.groupBy("root").agg(F.min("least").alias("component_id"))
    by_key = named.join(least, "root").select("key", "component_id")
    out = slim.join(by_key, "key", "left")
    return out.select("doc_id", *more, F.col("n").alias("n_shingles"), "key", F.when(F.col("n") > 0, F.col("component_id")).otherwise(F.col("doc_id")).alias("component_id"))


def _labels(source: DataFrame, sets: DataFrame, order: Order, k: int, percent: int) -> DataFrame:
    """rid, root of every set that links to another."""
    spark = sets.sparkSession
    posts = sets.select("rid", F.col("n").cast("int").alias("n"), F.posexplode("prefix").alias("pos", "token"))
    lists = posts.groupBy("token").agg(F.count("*").cast("int").alias("size")).filter("size > 1")
    share = F.shiftrightunsigned(F.xxhash64("rid"), 11) / float(1 << 53)
    posts = kept(posts.join(lists, "token").select("token", "rid", "n", "pos", "size", share.alias("turn")))
    largest = posts.agg(F.max("size")).first()[0] or 0
    labels = spark.createDataFrame([], "rid long, root long")
    tried = None
    low, high = 0, PIVOTS
    while largest > low:
        labelled = posts.join(labels, "rid", "left").withColumn("root", F.coalesce("root", "rid"))
        left = labelled.filter(F.col("size") > low)
        pivots = left.filter((F.col("turn") * F.col("size") < high) & (F.col("turn") * F.col("size") >= low)).select("token", *[F.col(c).alias(f"p_{c}") for c in ("rid", "n", "pos", "turn", "root")])
        need = F.ceil(percent * (F.col("n") + F.col("p_n")) / (100 + percent))
        could = (100 * F.least("n", "p_n") >= percent * F.greatest("n", "p_n")) & (F.least(F.col("n") - F.col("pos"), F.col("p_n") - F.col("p_pos")) >= need)
        later = (F.col("p_turn") < F.col("turn")) | (F.col("p_turn") == F.col("turn")) & (F.col("p_rid") < F.col("rid"))
        cond = (left["token"] == pivots["token"]) & (F.col("p_root") != F.col("root")) & later & could
        # of a pair the pivot is the one of the lower turn, whichever gram they share
        pairs = left.join(pivots, cond).select(F.col("p_rid").alias("hub"), F.col("rid").alias("spoke"), F.col("n").cast("long").alias("n"), F.col("p_n").cast("long").alias("p_n")).dropDuplicates(["hub", "spoke"])
        if tried is not None:
            pairs = pairs.join(tried, ["hub", "spoke"], "left_anti")
        pairs = kept(_possible(pairs, sets, percent))
        if not pairs.isEmpty():
            links = kept(_verified(source, sets, pairs, order, k, percent))
            before, tried = tried, kept(pairs.select("hub", "spoke") if tried is None else tried.union(pairs.select("hub", "spoke")))
            forget(pairs, *([before] if before is not None else []))
            root = labels.select(F.col("rid"), "root")
            at = lambda df, c: df.join(root.select(F.col("rid").alias(c), F.col("root").alias(f"r{c}")), c, "left").withColumn(f"r{c}", F.coalesce(f"r{c}", c))
            merged = components(at(at(links, "hub"), "spoke").select(F.col("rhub").alias("a"), F.col("rspoke").alias("b")))
            ends = links.select(F.col("hub").alias("rid")).union(links.select("spoke")).union(labels.select("rid")).distinct()
            now = ends.join(labels, "rid", "left").withColumn("root", F.coalesce("root", "rid"))
            labels = kept(now.join(merged.select(F.col("node").alias("root"), F.col("root").alias("new")), "root", "left").select("rid", F.coalesce("new", "root").alias("root")))
            forget(links)
        low, high = high, high * MORE
    forget(posts)
    return labels


def _possible(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """The pairs whose histograms leave room for enough overlap."""
    for c in ("hub", "spoke"):
        pairs = pairs.join(sets.select(F.col("rid").alias(c), F.col("cells").alias(f"cells_{c}")), c)
    bound = F.aggregate(F.zip_with("cells_hub", "cells_spoke", lambda x, y: F.least(x, y)), F.lit(0), lambda x, y: x + y).cast("long")
    return pairs.filter(100 * bound >= percent * (F.col("n") + F.col("p_n") - bound)).drop("cells_hub", "cells_spoke")


def _verified(source: DataFrame, sets: DataFrame, pairs: DataFrame, order: Order, k: int, percent: int) -> DataFrame:
    """The pairs (hub, spoke) that link. Texts of their sets are read again, cut into fragments, and overlaps summed.

    A set's fragments are dealt by its key once; from there a copy goes to each of its hubs. A hub with many spokes
    stands in several places, so no task holds all of its spokes.
    """
    ids = pairs.select(F.col("hub").alias("rid")).union(pairs.select("spoke")).distinct()
    involved = kept(sets.join(ids, "rid").select("rid", "key", "least"))
    # a bitmap of fixed size picks the texts; what it lets through by chance is dropped by key
    bit = F.pmod(F.xxhash64("least"), F.lit(FILTER_BITS))
    maps = involved.select(bit.alias("bit")).groupBy(F.bitmap_bucket_number("bit").alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("bit")).alias("bits")).collect()
    bits = np.zeros(FILTER_BITS // 8 + 8192, np.uint8)
    for r in maps:
        part = np.frombuffer(r.bits, np.uint8)
        at = max(r.bucket - 1, 0) * 4096  # bit 0 alone has bucket 0; it shares place 0 with bit 1
        bits[at : at + len(part)] |= part

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            spot = np.asarray(batch.column(0))
            # bit b of a bucket counts from 1: place (b - 1)
            at = np.where(spot == 0, 0, spot - 1)
            hit = bits[at >> 3] >> (at & 7) & 1 > 0
            values = batch.column(1).filter(pa.array(hit)).to_pylist()
            for lo, hi in chunks(values):
                token, b = order.sets(values[lo:hi], k)
                key = keys(token, b)
                inner = np.stack([np.searchsorted(token[b[i] : b[i + 1]], order.cuts) + b[i] for i in range(hi - lo)]) if hi > lo else np.zeros((0, FRAGMENTS - 1), np.int64)
                edges = np.column_stack([b[:-1], inner, b[1:]])
                flat = np.append(edges[:, :-1].ravel(), b[-1])
                lists = pa.ListArray.from_arrays(pa.array(flat, pa.int32()), pa.array(token))
                yield pa.RecordBatch.from_arrays([pa.array([x for x in key for _ in range(FRAGMENTS)], pa.binary()), pa.array(np.tile(np.arange(FRAGMENTS), hi - lo), pa.int32()), lists], names=["key", "fragment", "tokens"])

    spotted = source.select(F.pmod(F.xxhash64("doc_id"), F.lit(FILTER_BITS)).alias("spot"), "text")
    parts = spotted.mapInArrow(tidy(cut), "key binary, fragment int, tokens array<long>").join(involved.select("key"), "key", "left_semi")
    parts = parts.groupBy("key", "fragment").agg(F.first("tokens").alias("tokens"))
    places = pairs.groupBy("hub").agg(F.ceil(F.count("*") / SPOKES).cast("int").alias("places"))
    place = F.pmod(F.xxhash64("spoke"), F.col("places")).cast("int").alias("place")
    legs = pairs.join(places, "hub").join(involved.select(F.col("rid").alias("spoke"), "key"), "spoke").select("key", "hub", "spoke", "n", "p_n", place)
    hubs = places.join(involved.select(F.col("rid").alias("hub"), "key"), "hub").select("key", "hub", "places")
    a = parts.join(hubs, "key").select("hub", "fragment", F.explode(F.sequence(F.lit(0), F.col("places") - 1)).alias("place"), F.col("tokens").alias("ta"))
    b = parts.join(legs, "key").select("hub", "fragment", "place", "spoke", "n", "p_n", F.col("tokens").alias("tb"))
    partial = a.join(b, ["hub", "fragment", "place"]).select("hub", "spoke", "n", "p_n", F.size(F.array_intersect("ta", "tb")).cast("long").alias("same"))
    overlap = partial.groupBy("hub", "spoke").agg(F.sum("same").alias("same"), F.first("n").alias("n"), F.first("p_n").alias("p_n"))
    return overlap.filter(100 * F.col("same") >= percent * (F.col("n") + F.col("p_n") - F.col("same"))).select("hub", "spoke")


def join(docs: DataFrame, k: int = 5, percent: int = 80) -> DataFrame:
    """doc_id, n_shingles (size of the set of k-word shingles), component_id (least doc_id reachable by links).

    Two documents link where 100 * intersection >= percent * union. One row per input row, repeated rows included.
    A text with fewer than k words is one shingle; a null, empty or blank text has none and links with nothing: its
    component is itself. Null ids take part, but name no component unless all its ids are null. Other columns are
    ignored; an empty table gives no rows.
    """
    return classed(docs.select("doc_id", "text"), k, percent).select("doc_id", "n_shingles", "component_id")


def keep_one(docs: DataFrame, k: int = 5, percent: int = 80) -> DataFrame:
    """One document of each component, that with the least id (then the least hash of id and text), with its columns."""
    marks = {"_h": F.xxhash64(F.col("doc_id").cast("long"), "text"), "_g": F.xxhash64("text", F.lit(7), F.col("doc_id").cast("long"))}
    rows = classed(docs.select("doc_id", "text").withColumns(marks), k, percent)
    # what has no component of others is one of its own: blank texts go by their row's marks
    group = F.when(F.col("n_shingles") > 0, F.struct(F.col("component_id").alias("c"), F.lit(None).cast("long").alias("h"), F.when(F.col("component_id").isNull(), F.col("key")).alias("k")))
    group = F.coalesce(group, F.struct(F.lit(None).cast("long").alias("c"), F.col("_h").alias("h"), F.lit(None).cast("binary").alias("k")))
    first = rows.groupBy(group.alias("g")).agg(F.min(F.struct(F.coalesce("doc_id", F.lit(1 << 62)).alias("i"), "_h", "_g")).alias("m")).select("m._h", "m._g").distinct()
    names = docs.columns
    plain = docs.toDF(*[f"c{i}" for i in range(len(names))])
    at = {x: F.col(f"c{i}") for i, x in enumerate(names)}
    marked = plain.withColumns({"_h": F.xxhash64(at["doc_id"].cast("long"), at["text"]), "_g": F.xxhash64(at["text"], F.lit(7), at["doc_id"].cast("long"))})
    return marked.join(first, ["_h", "_g"], "left_semi").dropDuplicates(["_h", "_g"]).select(*[F.col(f"c{i}").alias(x) for i, x in enumerate(names)])
