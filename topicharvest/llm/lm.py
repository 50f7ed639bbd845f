"""Language-model scores: a unigram base and a log-bilinear model trained by noise-contrastive estimation.

Outcomes of the model are the most frequent words, the end, and classes of all other words by their last two
characters; within a class a word has its smoothed share, so every word's probability is normalised. With two
words of context the normalisers of all contexts are matrix products, and a token's log-probability three
look-ups. The number of outcomes grows with the square root of the vocabulary, a quarter of them classes.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import bpe
from .common import chunks, crc_mod, kept, ready, texts

SHARE_HELD_OUT, HELD_OUT = 10, 0
#: Stands for the end of a text among words; no word holds a blank.
END = " "
#: Words whose counts every task holds (under 10 MB); rarer words' counts are joined.
HEAD = 65_536
#: Bounds of the number of outcomes: a task's tables hold their square three times.
LEAST_OUTCOMES, MOST_OUTCOMES = 1024, 4096
WIDTH, NOISE, BATCH, RATE, SEED = 16, 24, 1024, 0.2, 11
#: A small corpus is gone through again until this many tokens were learnt from, in at most so many rounds.
LEARNT, MOST_ROUNDS = 4_000_000, 16
ALPHA = 0.1
#: Rows of a parameter table that travel together from a task's model.
BLOCK = 64
MODEL_SQL = "block int, seen long, values array<double>"
MODEL = pa.schema([("block", pa.int32()), ("seen", pa.int64()), ("values", pa.list_(pa.float64()))])


def outcomes(distinct: int) -> int:
    """Outcomes for so many distinct tokens: a power of two about the square root, within the bounds."""
    return min(MOST_OUTCOMES, max(LEAST_OUTCOMES, 1 << (max(distinct, 1).bit_length() + 1) // 2))


def word_class(word: str, classes: int) -> int:
    return zlib.crc32(word[-2:].encode()) % classes


def class_of(word: str, classes: int) -> "F.Column":
    return (F.crc32(F.expr(f"substring({word}, -2, 2)").cast("binary")) % classes).cast("int")


def count_words(docs: DataFrame) -> DataFrame:
    """word, n: how often each token stands in the training texts, ends included."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            values = batch.column(0).to_pylist()
            for lo, hi in chunks(values):
                w = bpe.Words(values[lo:hi], "white_lower")
                n = np.bincount(w.index, minlength=len(w.distinct))
                yield pa.RecordBatch.from_arrays([pa.array([x.decode() for x in w.distinct] + [END], pa.string()), pa.array(np.append(n, hi - lo), pa.int64())], names=["word", "n"])

    training = texts(docs).filter(crc_mod(SHARE_HELD_OUT) != HELD_OUT).select("text")
    return training.mapInArrow(run, "word string, n long").groupBy("word").agg(F.sum("n").alias("n"))


class Table:
    """What all tasks know of the counts: totals, the frequent words, the classes of the others."""

    def __init__(self, counts: DataFrame) -> None:
        total, distinct = counts.agg(F.sum("n"), F.count("*")).first()
        self.total, self.distinct = total or 0, distinct
        # written first: each task's own top rows then meet in a task, not in the driver
        head = [(r.word, r.n) for r in kept(counts.orderBy(F.desc("n"), "word").limit(HEAD)).orderBy(F.desc("n"), "word").collect()]
        self.head = dict(head)
        size = outcomes(distinct)
        self.classes = classes = size // 4
        known = [w for w, _ in head if w != END][: size - classes - 1]
        #: word -> outcome: 0 the end (and what stands before a text), then classes, then words
        self.outcome = {w: 1 + classes + i for i, w in enumerate(known)} | {END: 0}
        by = {r.c: (r.n, r.v) for r in counts.groupBy(class_of("word", classes).alias("c")).agg(F.sum("n").alias("n"), F.count("*").alias("v")).collect()}
        self.class_n = np.array([by.get(c, (0, 0))[0] for c in range(classes)], np.int64)
        self.class_v = np.array([by.get(c, (0, 0))[1] for c in range(classes)], np.int64)
        for w in self.outcome:
            if w in self.head:
                c = word_class(w, classes)
                self.class_n[c] -= self.head[w]
                self.class_v[c] -= 1
        mass = np.full(size, 0.5)
        mass[1 : 1 + classes] += self.class_n
        for w, i in self.outcome.items():
            mass[i] += self.head.get(w, 0)
        self.share = mass / mass.sum()

    def places(self, words: list[str]) -> np.ndarray:
        get = self.outcome.get
        return np.fromiter((i if (i := get(x)) is not None else 1 + word_class(x, self.classes) for x in words), np.int64, len(words))


def contexts(words: bpe.Words, place: np.ndarray, n_texts: int) -> tuple[np.ndarray, ...]:
    """Outcome of every token with the two before it (0 before a text), and its text; a 0 ends each text."""
    bounds = words.bounds()
    ends = bounds[1:] + np.arange(n_texts)
    total = len(words.index) + n_texts
    out = np.zeros(total, np.int64)
    inner = np.ones(total, bool)
    inner[ends] = False
    out[inner] = place[words.index]
    text = np.repeat(np.arange(n_texts), np.diff(bounds) + 1)
    first = bounds[:-1] + np.arange(n_texts)
    one, two = np.roll(out, 1), np.roll(out, 2)
    one[first] = two[first] = 0
    second = first + 1
    second = second[second <= total - 1]
    two[second[text[second] == text[second - 1]]] = 0
    return out, one, two, text


class LogBilinear:
    """score(w | a, b) = (r_a C_1 + r_b C_2) . q_w + bias_w."""

    def __init__(self, share: np.ndarray) -> None:
        rng = np.random.default_rng(SEED)
        n = len(share)
        self.r = rng.normal(0, 0.3, (n, WIDTH)).astype(np.float32)
        self.q = rng.normal(0, 0.05, (n, WIDTH)).astype(np.float32)
        self.c1, self.c2 = np.eye(WIDTH, dtype=np.float32), 0.7 * np.eye(WIDTH, dtype=np.float32)
        self.bias = np.log(share).astype(np.float32)
        self.share, self.log_noise = share, np.log(NOISE * share).astype(np.float32)
        self.cumulated = np.cumsum(share)
        self.squares = [np.full_like(x, 1e-2) for x in self.parts()]
        self.rng = rng
        self.seen = 0

    def parts(self) -> list[np.ndarray]:
        return [self.r, self.q, self.c1, self.c2, self.bias]

    def step(self, w: np.ndarray, a: np.ndarray, b: np.ndarray) -> None:
        """One step up the noise-contrastive likelihood of a batch; its noise words are shared by the batch."""
        n = len(w)
        noise = np.minimum(np.searchsorted(self.cumulated, self.rng.random(NOISE)), len(self.share) - 1)
        ra, rb, qw, qn = self.r[a], self.r[b], self.q[w], self.q[noise]
        h = ra @ self.c1 + rb @ self.c2
        data = np.einsum("ij,ij->i", h, qw) + self.bias[w] - self.log_noise[w]
        fake = h @ qn.T + self.bias[noise] - self.log_noise[noise]
        gd = 1 / (1 + np.exp(np.clip(data, -30, 30)))
        gf = -1 / (1 + np.exp(np.clip(-fake, -30, 30)))
        dh = gd[:, None] * qw + gf @ qn
        dq = self._scatter(w, gd[:, None] * h)
        np.add.at(dq, noise, gf.T @ h)
        db = np.bincount(w, weights=gd, minlength=len(self.share))
        np.add.at(db, noise, gf.sum(0))
        dr = self._scatter(a, dh @ self.c1.T) + self._scatter(b, dh @ self.c2.T)
        for p, s, g in zip(self.parts(), self.squares, [dr, dq, ra.T @ dh, rb.T @ dh, db], strict=True):
            g = (g / n).astype(np.float32)
            s += g * g
            p += RATE * g / np.sqrt(s)
        self.seen += n

    def _scatter(self, at: np.ndarray, rows: np.ndarray) -> np.ndarray:
        order = np.argsort(at, kind="stable")
        first = np.flatnonzero(np.diff(at[order], prepend=-1))
        out = np.zeros((len(self.share), WIDTH), np.float32)
        out[at[order][first]] = np.add.reduceat(rows[order], first, axis=0)
        return out

    def flat(self) -> np.ndarray:
        return np.concatenate([x.ravel() for x in [*self.parts(), *self.squares]])

    def load(self, flat: np.ndarray) -> LogBilinear:
        at = 0
        for x in [*self.parts(), *self.squares]:
            x[...] = flat[at : at + x.size].reshape(x.shape)
            at += x.size
        return self

    def tables(self) -> tuple[np.ndarray, ...]:
        """Score parts of either context word for every outcome, and the log-normaliser of every context."""
        one = (self.r @ self.c1) @ self.q.T + self.bias
        two = (self.r @ self.c2) @ self.q.T
        top1, top2 = one.max(1, keepdims=True), two.max(1, keepdims=True)
        right = np.exp(two - top2, dtype=np.float64).T
        norm = np.empty_like(one)
        for i in range(0, len(one), 256):
            block = slice(i, i + 256)
            norm[block] = np.log(np.exp(one[block] - top1[block], dtype=np.float64) @ right) + top1[block] + top2.T
        return one, two, norm


def train(docs: DataFrame, table: Table) -> np.ndarray:
    """Parameters after passes over all training texts: each task climbs by itself, then all are averaged by tokens seen.

    The sums of squares that set the steps' sizes are averaged and carried on alike.
    """
    rounds = min(MOST_ROUNDS, -(-LEARNT // max(table.total, 1)))
    start = LogBilinear(table.share).flat()
    training = texts(docs).filter(crc_mod(SHARE_HELD_OUT) != HELD_OUT).select("text")
    blocks = -(-len(start) // (BLOCK * WIDTH))
    for i in range(rounds):

        def run(batches: Iterator[pa.RecordBatch], start=start, turn=i) -> Iterator[pa.RecordBatch]:
            model = LogBilinear(table.share).load(start)
            for batch in batches:
                values = batch.column(0).to_pylist()
                if not model.seen and values:  # noise that comes again in each round or task would be learnt as a fact
                    model.rng = np.random.default_rng([SEED, turn, zlib.crc32(values[0].encode())])
                for lo, hi in chunks(values):
                    w = bpe.Words(values[lo:hi], "white_lower")
                    out, a, b, _ = contexts(w, table.places([x.decode() for x in w.distinct]), hi - lo)
                    for i in range(0, len(out), BATCH):
                        model.step(out[i : i + BATCH], a[i : i + BATCH], b[i : i + BATCH])
            if model.seen:
                parts = np.array_split(model.flat().astype(np.float64), blocks)
                yield pa.RecordBatch.from_pydict({"block": list(range(blocks)), "seen": [model.seen] * blocks, "values": [x.tolist() for x in parts]}, MODEL)

        def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            total: dict[int, np.ndarray] = {}
            seen: dict[int, int] = {}
            for batch in batches:
                for i, n, x in zip(*[batch.column(c).to_pylist() for c in range(2)], batch.column(2), strict=True):
                    total[i] = total.get(i, 0) + n * x.values.to_numpy()
                    seen[i] = seen.get(i, 0) + n
            if total:
                yield pa.RecordBatch.from_pydict({"block": list(total), "seen": list(seen.values()), "values": [x.tolist() for x in total.values()]}, MODEL)

        # summed as they come in: no task holds the models of all others
        sums = [np.zeros_like(x, float) for x in np.array_split(start, blocks)]
        seen = np.zeros(blocks)
        for r in training.mapInArrow(run, MODEL_SQL).repartition("block").mapInArrow(add, MODEL_SQL).collect():
            sums[r.block] += r["values"]
            seen[r.block] += r.seen
        if seen.all():
            start = np.concatenate([x / n for x, n in zip(sums, seen, strict=True)]).astype(np.float32)
    return start


ROW = "uid long, doc_id long, held_out boolean, n_tokens long, n_known long, base_score double, score double, rare array<struct<word:string,n:int>>"


def score(docs: DataFrame) -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score for every document.

    One row per input row, null ids (held out or not by the hash of the empty text) and repeated rows included. A
    null text is an empty one: its end alone is scored. Without training texts every count is 0. Other columns
    are ignored; an empty table gives no rows. Frequent words are looked up, all rarer ones joined, so the sums are
    exact; only counts under HEAD words and the model's parameters go to all tasks.
    """
    ready(docs.sparkSession)
    counts = kept(count_words(docs))
    table = Table(counts)
    flat = train(docs, table)
    base_floor = table.total + ALPHA * (table.distinct + 1)
    class_floor = table.class_n + ALPHA * (table.class_v + 1)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        one, two, norm = LogBilinear(table.share).load(flat).tables()
        ln10 = np.log(10)
        for batch in batches:
            values = batch.column(3).to_pylist()
            cols = [[], [], [], [], []]
            for lo, hi in chunks(values):
                w = bpe.Words(values[lo:hi], "white_lower")
                names, n = [x.decode() for x in w.distinct], hi - lo
                place = table.places(names)
                out, a, b, text = contexts(w, place, n)
                model = np.bincount(text, weights=(one[a, out] + two[b, out] - norm[a, b]) / ln10, minlength=n)
                seen = np.fromiter((table.head.get(x, -1) for x in names), np.int64, len(names))
                common = seen >= 0
                base_of = np.where(common, np.log10((np.maximum(seen, 0) + ALPHA) / base_floor), 0)
                cls = np.clip(place - 1, 0, table.classes - 1)
                in_class = np.where(common & (place <= table.classes), np.log10((np.maximum(seen, 0) + ALPHA) / class_floor[cls]), 0)
                by = lambda x: np.bincount(w.text, weights=x[w.index], minlength=n)  # noqa: E731, B023
                end_n = table.head.get(END, 0)
                cols[0].append(np.diff(w.bounds()) + 1)
                cols[1].append(by(common.astype(float)).astype(np.int64) + (end_n > 0))
                cols[2].append(by(base_of) + np.log10((end_n + ALPHA) / base_floor))
                cols[3].append(model + by(in_class))
                rare = ~common[w.index]
                key, times = np.unique(w.text[rare] * max(len(names), 1) + w.index[rare], return_counts=True)
                per = np.searchsorted(key, np.arange(n + 1) * max(len(names), 1))
                strings = pa.array(names, pa.string()).take(pa.array(key % max(len(names), 1)))
                pairs = pa.StructArray.from_arrays([strings, pa.array(times, pa.int32())], names=["word", "n"])
                cols[4].append(pa.ListArray.from_arrays(pa.array(per, pa.int32()), pairs))
            if values:
                yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), batch.column(2), *[pa.array(np.concatenate(x)) for x in cols[:4]], pa.concat_arrays(cols[4])], names=["uid", "doc_id", "held_out", "n_tokens", "n_known", "base_score", "score", "rare"])

    rows = texts(docs).select(F.monotonically_increasing_id().alias("uid"), "doc_id", (crc_mod(SHARE_HELD_OUT) == HELD_OUT).alias("held_out"), "text")
    rows = kept(rows.mapInArrow(run, ROW))
    rare = rows.select("uid", F.explode("rare").alias("x")).select("uid", "x.word", "x.n")
    floor = F.element_at(F.lit([float(x) for x in class_floor]), class_of("word", table.classes) + 1)
    joined = rare.join(counts.withColumnRenamed("n", "c"), "word", "left")
    c = F.coalesce(F.col("c"), F.lit(0))
    sums = joined.groupBy("uid").agg(
        F.sum(F.when(c > 0, F.col("n")).otherwise(0)).alias("k"),
        F.sum(F.col("n") * F.log10((c + ALPHA) / base_floor)).alias("b"),
        F.sum(F.col("n") * F.log10((c + ALPHA) / floor)).alias("s"),
    )
    add = lambda x, y: (F.col(x) + F.coalesce(F.col(y), F.lit(0))).alias(x)
    return rows.drop("rare").join(sums, "uid", "left").select("doc_id", "held_out", "n_tokens", add("n_known", "k"), F.lit(table.total).cast("long").alias("train_tokens"), add("base_score", "b"), add("score", "s"))
