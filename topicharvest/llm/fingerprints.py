"""Document fingerprints from closed syncmers.

A k-mer of characters is an anchor where the least of its inner s-mers (by hash) is the first or the last one. The
choice looks at nothing outside the k-mer, so an edit elsewhere moves no anchor. A fingerprint holds the anchors
with the smallest hashes and their places at two scales, whatever the text's length; two fingerprints match where
hashes agree at a common displacement, at the finer scale where either text is short.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import bpe
from .common import chunks, ready, texts

#: (k, s) of the coarser and the finer scale; texts of under SHORT characters are compared at the finer one.
SCALES, SHORT = ((16, 9), (5, 3)), 64
#: Anchors of either scale in a fingerprint.
SIZE = 64
#: Places may differ from the common displacement by so many characters, or this share of the text.
SLACK, SLACK_SHARE = 16, 0.02
#: Bytes of text that are sorted together, on average, as long as this takes no more than PARTS ranges: the driver holds one id of each.
PART_BYTES, PARTS = 16 << 20, 1 << 16
SCHEMA = "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double"


def _mixed(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(31))) * np.uint64(0x7FB5D329728EA185)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x81DADEF4BC2DD44D)
    return x ^ (x >> np.uint64(33))


def syncmers(cp: np.ndarray, k: int, s: int) -> tuple[np.ndarray, np.ndarray]:
    """Places and hashes of the closed syncmers of an array of code points; none spans a SEP."""
    n = len(cp) - k + 1
    if n <= 0:
        return np.zeros(0, np.int64), np.zeros(0, np.uint64)
    wide = cp.astype(np.uint64) + np.uint64(1)
    h = wide[: len(cp) - s + 1].copy()
    for j in range(1, s):
        h *= np.uint64(0x9E3779B97F4A7C15)
        h += wide[j : len(cp) - s + 1 + j]
    h = _mixed(h)
    w, low, span = k - s + 1, h, 1
    while span < w:
        step = min(span, w - span)
        low = np.minimum(low[: len(low) - step], low[step:])
        span += step
    low = low[:n]
    at = np.flatnonzero((h[:n] == low) | (h[w - 1 : w - 1 + n] == low))
    seps = np.flatnonzero(cp == bpe.SEP)
    after = np.append(seps, len(cp))[np.searchsorted(seps, at)]
    at = at[after >= at + k]
    return at, _mixed(h[at] * np.uint64(3) + h[at + w - 1])


Anchors = tuple[np.ndarray, np.ndarray]


def anchors(values: list[str], k: int, s: int) -> list[Anchors]:
    """Of each text: hashes (32 bits, distinct, rising) of its SIZE least anchors at a scale, and their first places."""
    out: list[Anchors] = []
    for lo, hi in chunks(values):
        part = values[lo:hi]
        cp = bpe.points(part)
        sizes = np.array([len(x) + 1 for x in part])
        starts = np.concatenate([[0], np.cumsum(sizes)[:-1]])
        at, h = syncmers(cp, k, s)
        text = np.searchsorted(starts, at, "right") - 1
        h = (h >> np.uint64(32)).astype(np.int64)
        key = (text << 32) | h
        by = np.argsort(key, kind="stable")
        key = key[by]
        first = np.ones(len(key), bool)
        first[1:] = key[1:] != key[:-1]
        by, text_of = by[first], text[by[first]]
        bounds = np.searchsorted(text_of, np.arange(hi - lo + 1))
        for i in range(hi - lo):
            pick = by[bounds[i] : min(bounds[i + 1], bounds[i] + SIZE)]
            out.append((h[pick], at[pick] - starts[i]))
    return out


def sketch(values: list[str]) -> list[tuple[Anchors, Anchors, int]]:
    """Of each text: its anchors at either scale and its length. A text too short for the finer scale is its own anchor there."""
    coarse, fine = (anchors(values, *scale) for scale in SCALES)
    out = []
    for value, a, b in zip(values, coarse, fine, strict=True):
        if value and not len(b[0]):
            b = np.array([int.from_bytes(hashlib.sha256(value.encode()).digest()[:4], "big")]), np.array([0])
        out.append((a, b, len(value)))
    return out


def written(mark: tuple[Anchors, Anchors, int]) -> str:
    """A fingerprint as text: length, then hash and place of each anchor of either scale, in hexadecimal."""
    return "-".join([f"{mark[2]:x}", *[".".join(f"{h:08x}{p:x}" for h, p in zip(x[0].tolist(), x[1].tolist(), strict=True)) for x in mark[:2]]])


def likeness(a: tuple[Anchors, Anchors, int], b: tuple[Anchors, Anchors, int]) -> float:
    """Share of the least anchors of both texts that both have at a common displacement; 1 for equal fingerprints."""
    if a[2] == b[2] and all(len(x[0]) == len(y[0]) and (x[0] == y[0]).all() and (x[1] == y[1]).all() for x, y in zip(a[:2], b[:2], strict=True)):
        return 1.0
    scale = 1 if min(a[2], b[2]) < SHORT else 0
    (ha, pa), (hb, pb) = a[scale], b[scale]
    every = np.concatenate([ha, hb])
    every.sort()
    twice = every[1:][every[1:] == every[:-1]]
    if not len(twice):
        return 0.0
    union = len(every) - len(twice)
    if len(ha) == SIZE or len(hb) == SIZE:  # a full sketch says nothing beyond its last hash
        last = min(x[-1] for x in (ha, hb) if len(x) == SIZE)
        twice = twice[twice <= last]
        union = int((every <= last).sum()) - len(twice)
    if not len(twice):
        return 0.0
    moved = pb[np.searchsorted(hb, twice)] - pa[np.searchsorted(ha, twice)]
    slack = max(SLACK, SLACK_SHARE * max(a[2], b[2]))
    return float((abs(moved - np.median(moved)) <= slack).sum() / union)


def edited(value: str, following: str) -> str:
    """The last quarter (rounded down) replaced by as much of the beginning of the next text."""
    n = len(value) // 4
    return value[: len(value) - n] + following[:n]


def fingerprints(docs: DataFrame) -> DataFrame:
    """Fingerprints of every whole text and of its edited text; see SCHEMA.

    One row per input row. The next document is the one with the next greater id, of equal ids the one with the
    next text; null ids come first, the last row's next is the first. A null text counts as empty. Other columns
    are ignored; an empty table gives no rows. One shuffle deals the rows by ranges of ids; the first row of
    each range is sent to the range before as well. A text shorter than the shortest k-mer is its own anchor; an
    empty text has no anchors. Rows of one id stay in one range, which is sorted with spill.
    """
    ready(docs.sparkSession)
    rows = texts(docs)
    total = rows.agg(F.sum(F.octet_length("text").cast("long"))).first()[0]
    if total is None:
        return docs.sparkSession.createDataFrame([], SCHEMA)
    ranges = rows.select("doc_id").repartitionByRange(min(PARTS, max(1, -(-total // PART_BYTES))), "doc_id")
    firsts = ranges.groupBy(F.spark_partition_id().alias("p")).agg(F.min("doc_id").alias("lo"), F.max(F.col("doc_id").isNull()).alias("nulls")).collect()
    lows = sorted((x.lo for x in firsts if not x.nulls and x.lo is not None))
    some_null = any(x.nulls for x in firsts)
    bounds = np.array(lows if some_null else lows[1:], np.int64)
    parts = len(bounds) + 1
    first_id = None if some_null else lows[0]

    @F.pandas_udf("int")
    def part_of(ids: pd.Series) -> pd.Series:
        known = ids.notna().to_numpy()
        p = np.zeros(len(ids), np.int32)
        p[known] = np.searchsorted(bounds, ids[known].to_numpy(np.int64), "right")
        return pd.Series(p)

    @F.pandas_udf("boolean")
    def opens(ids: pd.Series) -> pd.Series:
        known = ids.notna().to_numpy()
        out = np.zeros(len(ids), bool)
        out[known] = np.isin(ids[known].to_numpy(np.int64), bounds)
        return pd.Series(out)

    placed = rows.withColumns({"part": part_of("doc_id"), "opens": opens("doc_id")})
    home = F.struct(F.col("part").alias("part"), F.lit(False).alias("guest"))
    before = F.when(F.col("opens"), F.struct((F.col("part") - 1).alias("part"), F.lit(True).alias("guest")))
    wrap = F.when(F.col("doc_id").eqNullSafe(F.lit(first_id).cast("long")), F.struct(F.lit(parts - 1).alias("part"), F.lit(True).alias("guest")))
    dealt = placed.withColumn("to", F.explode(F.array_compact(F.array(home, before, wrap)))).select("to.part", "to.guest", "doc_id", "text")
    dealt = dealt.repartitionById(parts, "part").sortWithinPartitions("part", "guest", F.col("doc_id").asc_nulls_first(), "text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        wait: tuple | None = None  # part, id, text, mark of the row whose next one is still to come
        for batch in batches:
            part, guest, ids, values = (batch.column(i).to_pylist() for i in range(4))
            marks = sketch(values)
            pairs = []
            for p, g, i, v, m in zip(part, guest, ids, values, marks, strict=True):
                if wait and wait[0] == p:
                    pairs.append((wait, v, m))
                    wait = None
                if not g:
                    wait = p, i, v, m
            if not pairs:
                continue
            changed = [edited(w[2], v) for w, v, _ in pairs]
            new = sketch(changed)
            yield pa.RecordBatch.from_arrays(
                [
                    pa.array([w[1] for w, _, _ in pairs], pa.int64()),
                    pa.array([len(w[2]) for w, _, _ in pairs], pa.int64()),
                    pa.array([hashlib.sha256(x.encode()).hexdigest() for x in changed], pa.string()),
                    pa.array([written(w[3]) for w, _, _ in pairs], pa.string()),
                    pa.array([written(x) for x in new], pa.string()),
                    pa.array([likeness(w[3], x) for (w, _, _), x in zip(pairs, new, strict=True)], pa.float64()),
                    pa.array([likeness(w[3], m) for w, _, m in pairs], pa.float64()),
                ],
                names=["doc_id", "n_chars", "edited_sha256", "fingerprint", "edited_fingerprint", "near_edited", "near_next"],
            )

    return dealt.mapInArrow(run, SCHEMA)
