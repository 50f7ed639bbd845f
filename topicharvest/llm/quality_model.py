"""A quality classifier from positive and unlabelled documents, by the non-negative risk estimator.

Trusted positives are documents labelled good; all other text is unlabelled. The class prior comes from the data too:
in the region where a positive-against-unlabelled model is surest, only positives are left, so the ratio of
unlabelled to positive mass there is the prior. The risk  pi R_p+  +  max(0, R_u-  -  pi R_p-)  is then minimised for
a small network over text statistics, in numpy.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import bpe
from .common import chunks, crc_mod, kept, ready, texts

#: Rows that the model is fitted on at most, of either kind; the choice goes by a hash of the text.
SAMPLE = 20_000
HIDDEN, EPOCHS, BATCH, RATE, SEED = 24, 60, 512, 0.01, 7
SHARE_HELD_OUT, HELD_OUT = 4, 2
CUT = 0.7
SYMBOLS = "#*$%&|<>"
NAMES = ["words", "word_length", "symbols", "bangs", "capitals", "digits", "distinct", "stops", "top_word", "lines", "no_letters", "same_next", "long_words", "repeats"]


@lru_cache(1)
def capitals() -> np.ndarray:
    out = np.zeros(bpe.SEP + 1, bool)
    every = "".join(map(chr, range(0xD800)))
    for m in regex.finditer(r"\p{Lu}+", every):
        out[m.start() : m.end()] = True
    return out


def statistics(values: list[str]) -> np.ndarray:
    """A row of NAMES for each text; all 0 for an empty one."""
    out = [np.zeros((0, len(NAMES)))]
    for lo, hi in chunks(values):
        part = values[lo:hi]
        n = len(part)
        cp = bpe.points(part)
        of = np.repeat(np.arange(n), [len(x) + 1 for x in part])
        per = lambda mask: np.bincount(of[mask], minlength=n).astype(float)
        size = np.maximum(np.array([len(x) for x in part], float), 1)
        words = bpe.Words(part, "white")
        b = words.bounds()
        count = np.diff(b).astype(float)
        each = np.maximum(count, 1)
        key = words.text * max(len(words.distinct), 1) + words.index
        pair, times = np.unique(key, return_counts=True)
        owner = pair // max(len(words.distinct), 1)
        top = np.zeros(n)
        np.maximum.at(top, owner, times)
        same = (words.index[1:] == words.index[:-1]) & (words.text[1:] == words.text[:-1])
        # windows of two words that came before in the text
        two = key[:-1] * max(len(words.distinct), 1) + words.index[1:]
        inside = np.flatnonzero(words.text[1:] == words.text[:-1])
        _, first = np.unique(two[inside], return_index=True)
        again = np.ones(len(inside), bool)
        again[first] = False
        by_text = lambda w: np.bincount(words.text, weights=w, minlength=n)
        kinds = bpe.classes()[cp]
        out.append(
            np.column_stack(
                [
                    np.log1p(count),
                    by_text(words.chars) / each,
                    per(np.isin(cp, [ord(x) for x in SYMBOLS])) / size,
                    per(cp == ord("!")) / each,
                    per(capitals()[cp]) / size,
                    per(kinds == bpe.NUMBER) / size,
                    np.bincount(owner, minlength=n) / each,
                    per(np.isin(cp, [ord(x) for x in ".,;:?"])) / each,
                    top / each,
                    per(cp == 10) / each,
                    per((kinds == bpe.OTHER) | (kinds == bpe.NUMBER)) / size,
                    np.bincount(words.text[1:][same], minlength=n) / each,
                    by_text((words.chars > 20).astype(float)) / each,
                    np.bincount(words.text[inside[again]], minlength=n) / each,
                ]
            )
        )
    return np.concatenate(out)


class Network:
    """One hidden layer; `train` follows the gradient that it is given for each batch by Adam."""

    def __init__(self, width: int, seed: int = SEED) -> None:
        rng = np.random.default_rng(seed)
        self.p = [rng.normal(0, width**-0.5, (width, HIDDEN)), np.zeros(HIDDEN), rng.normal(0, HIDDEN**-0.5, HIDDEN), np.zeros(1)]
        self.m = [[np.zeros_like(x), np.zeros_like(x)] for x in self.p]
        self.t = 0

    def hidden(self, x: np.ndarray) -> np.ndarray:
        return np.tanh(x @ self.p[0] + self.p[1])

    def __call__(self, x: np.ndarray) -> np.ndarray:
        return self.hidden(x) @ self.p[2] + self.p[3]

    def step(self, x: np.ndarray, slope: np.ndarray, rate: float) -> None:
        h = self.hidden(x)
        back = np.outer(slope, self.p[2]) * (1 - h * h)
        self.t += 1
        for p, m, g in zip(self.p, self.m, [x.T @ back, back.sum(0), h.T @ slope, slope.sum(keepdims=True)], strict=True):
            g = g + 1e-4 * p
            m[0] += 0.1 * (g - m[0])
            m[1] += 0.001 * (g * g - m[1])
            p -= rate * (m[0] / (1 - 0.9**self.t)) / (np.sqrt(m[1] / (1 - 0.999**self.t)) + 1e-8)


def logistic(x: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(x, -40, 40)))


def batches(rng: np.random.Generator, p: np.ndarray, u: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    steps = max(1, max(len(p), len(u)) // BATCH)
    for i, j in zip(np.array_split(rng.permutation(max(len(p), len(u))), steps), np.array_split(rng.permutation(max(len(p), len(u))), steps), strict=True):
        yield p[i % len(p)], u[j % len(u)]


def first_model(p: np.ndarray, u: np.ndarray) -> Network:
    """A plain model of positives against unlabelled rows; its scores order the rows for the prior."""
    rng, net = np.random.default_rng(SEED), Network(p.shape[1])
    for _ in range(EPOCHS // 3):
        for a, b in batches(rng, p, u):
            x, y = np.concatenate([a, b]), np.concatenate([np.ones(len(a)), np.zeros(len(b))])
            weight = np.where(y > 0, 0.5 / len(a), 0.5 / len(b))
            net.step(x, (logistic(net(x)) - y) * weight, RATE)
    return net


def prior_from_tails(sp: np.ndarray, cuts: np.ndarray, tails: np.ndarray, n: int) -> float:
    """Share of positives: the least ratio of unlabelled mass (`tails` of `n` rows at or over each cut) to that of held-back positives' rising scores."""
    qp, qu = 1 - np.searchsorted(sp, cuts) / len(sp), tails / n
    slack = np.sqrt(np.log(200) / 2) * (1 / np.sqrt(len(sp)) + 1 / np.sqrt(n))
    best = np.argmin((qu + slack) / np.maximum(qp, 1e-9))
    return float(np.clip(qu[best] / qp[best], 0.05, 0.95))


def tail_counts(rows: DataFrame, net: Network, mean: np.ndarray, std: np.ndarray, cuts: np.ndarray) -> tuple[np.ndarray, int]:
    """How many rows the model scores at or over each (rising) cut, and how many rows there are: one sum over all of them."""

    def run(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(len(cuts) + 1, np.int64)
        for batch in it:
            s = np.asarray(batch.column(0).flatten()).reshape(batch.num_rows, len(NAMES))
            total += np.bincount(np.searchsorted(cuts, net((s - mean) / std), "right"), minlength=len(total))
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(len(total))), pa.array(total)], names=["bin", "n"])

    total = np.zeros(len(cuts) + 1, np.int64)
    for r in rows.select("stats").mapInArrow(run, "bin long, n long").groupBy("bin").agg(F.sum("n").alias("n")).collect():
        total[r.bin] = r.n
    return total[::-1].cumsum()[::-1][1:], int(total.sum())


def fit(p: np.ndarray, u: np.ndarray, counted) -> dict:
    """Network, scaling and prior from statistics of positives and of unlabelled texts.

    `counted(net, mean, std, cuts)` gives `tail_counts` of all unlabelled rows that the prior's model is not fitted
    on, which is every second one of p and u.
    """
    every = np.concatenate([p, u])
    mean, std = every.mean(0), every.std(0)
    std = np.where(std < 1e-9, 1, std)
    p, u = (p - mean) / std, (u - mean) / std
    prior, n = 0.5, 0
    if len(p) >= 20 and len(u) >= 20:
        net = first_model(p[::2], u[::2])
        sp = np.sort(net(p[1::2]))
        cuts = np.quantile(sp, np.linspace(0, 0.95, 96))
        tails, n = counted(net, mean, std, cuts)
        prior = prior_from_tails(sp, cuts, tails, n) if n else 0.5
    rng, net = np.random.default_rng(SEED), Network(p.shape[1])
    for epoch in range(EPOCHS):
        rate = RATE * 0.5 * (1 + np.cos(np.pi * epoch / EPOCHS))
        for a, b in batches(rng, p, u):
            x = np.concatenate([a, b])
            z = net(x)
            zp, zu = z[: len(a)], z[len(a) :]
            negative = np.logaddexp(0, zu).mean() - prior * np.logaddexp(0, zp).mean()
            if negative >= 0:
                slope = np.concatenate([(-prior * logistic(-zp) - prior * logistic(zp)) / len(a), logistic(zu) / len(b)])
            else:  # the estimate of the negatives' risk has gone below what it can be: step back from there
                slope = np.concatenate([prior * logistic(zp) / len(a), -logistic(zu) / len(b)])
            net.step(x, slope, rate)
    return {"net": net.p, "mean": mean, "std": std, "prior": prior, "counted": n}


def apply(model: dict | None, stats: np.ndarray) -> np.ndarray:
    if model is None:
        return np.full(len(stats), 0.5)
    net = Network(stats.shape[1])
    net.p = model["net"]
    return logistic(net((stats - model["mean"]) / model["std"]))


def train(stats: DataFrame, labels: DataFrame, sample: int = SAMPLE) -> dict | None:
    """Fit on up to `sample` trusted positives and `sample` unlabelled rows, none of them held out; the prior comes from all unlabelled rows.

    The sample goes by a hash of text and id. Rows past a hash that few more than `sample` rows are expected to stay
    under go in each task, so what reaches the driver doesn't grow with the number of tasks; repeated rows count once.
    """
    open_rows = stats.filter(crc_mod(SHARE_HELD_OUT) != HELD_OUT)
    good = labels.select(F.col("doc_id").cast("long").alias("doc_id"), "quality").groupBy("doc_id").agg(F.min("quality").alias("lo"), F.max("quality").alias("hi")).filter((F.col("lo") == 1) & (F.col("hi") == 1)).select("doc_id")

    def rows(df: DataFrame) -> tuple[np.ndarray, list[int]]:
        bound = int(-(2**63) + 2**64 * min(1.0, (1.25 * sample + 1000) / max(df.count(), 1)))
        few = df.filter(F.col("digest") < F.lit(min(bound, 2**63 - 1))).groupBy("digest").agg(F.first("stats").alias("stats"))
        got = few.orderBy("digest").limit(sample).select("digest", "stats").collect()
        return np.array([x[1] for x in got], float).reshape(len(got), len(NAMES)), [x[0] for x in got]

    (p, _), (u, digests) = rows(kept(open_rows.join(good, "doc_id", "left_semi").select("digest", "stats"))), rows(open_rows)
    if not len(p) or not len(u):
        return None
    fitted = stats.sparkSession.createDataFrame([(x,) for x in digests[::2]], "digest long")
    return fit(p, u, lambda *model: tail_counts(open_rows.join(F.broadcast(fitted), "digest", "left_anti"), *model))


def measured(docs: DataFrame) -> DataFrame:
    """doc_id, digest (a hash of text and id) and the text's statistics."""

    def run(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in it:
            s = statistics(batch.column(2).to_pylist()).astype(np.float64)
            lists = pa.ListArray.from_arrays(pa.array(np.arange(len(s) + 1) * len(NAMES), pa.int32()), pa.array(s.ravel()))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), lists], names=["doc_id", "digest", "stats"])

    return texts(docs).select("doc_id", F.xxhash64("text", "doc_id").alias("digest"), "text").mapInArrow(run, "doc_id long, digest long, stats array<double>")


def score(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """doc_id, held_out, score, predicted for every document.

    One row per input row, null ids and repeated rows included; a null text scores as an empty one. Labels that
    contradict each other are left out. Without a positive label every score is 0.5 (predicted 0). Only the text
    feeds a score. Other columns are ignored; an empty table gives no rows.
    """
    ready(docs.sparkSession)
    stats = kept(measured(docs))
    model = train(stats, labels)

    def run(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in it:
            flat = np.asarray(batch.column(2).flatten())
            s = apply(model, flat.reshape(batch.num_rows, len(NAMES)))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(s), pa.array((s >= CUT).astype(np.int32))], names=["doc_id", "held_out", "score", "predicted"])

    marked = stats.select("doc_id", (crc_mod(SHARE_HELD_OUT) == HELD_OUT).alias("held_out"), "stats")
    return marked.mapInArrow(run, "doc_id long, held_out boolean, score double, predicted int")


def keep_good(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """The documents that the model predicts to be good, with their own columns; all of them where no positive label gives a model."""
    ready(docs.sparkSession)
    model = train(kept(measured(docs)), labels)
    if model is None:
        return docs
    text = docs.schema.fieldNames().index("text")

    def run(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in it:
            values = ["" if x is None else x for x in batch.column(text).to_pylist()]
            yield batch.filter(pa.array(apply(model, statistics(values)) >= CUT))

    return docs.mapInArrow(run, docs.schema)
