"""Token counts by byte-pair merging with a heap over a linked list, emitting no identifiers."""

from __future__ import annotations

import heapq
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import bpe
from .common import chunks, ready, texts

CACHE_WORDS = 700_000


class Counter:
    """Counts tokens of words: the initial symbols less the merges made.

    Pairs wait in a heap as rank * 2^32 + place, so the lowest rank goes first and the leftmost among equals.
    """

    def __init__(self, path: str) -> None:
        self.v = bpe.vocabulary(path)
        n = self.v.n
        self.rule = "plain" if self.v.suffix else "spaced"
        self.rank = {a * n + b: (r << 32) for (a, b), (r, _) in self.v.merges.items()}
        self.made = self.v.made.tolist()
        self.inner, self.final = self.v.inner.tolist(), self.v.final.tolist()
        self.cache: dict[bytes, int] = {}

    def word(self, word: bytes) -> int:
        n = len(word)
        if n == 1:
            return 1
        inner, rank, made, width = self.inner, self.rank.get, self.made, self.v.n
        sym = [inner[x] for x in word]
        sym[-1] = self.final[word[-1]]
        heap = []
        # what each place waits for; another value in the heap is out of date
        due = [-1] * n
        for i in range(n - 1):
            r = rank(sym[i] * width + sym[i + 1])
            if r is not None:
                due[i] = r | i
                heap.append(r | i)
        if not heap:
            return n
        heapq.heapify(heap)
        pop, push = heapq.heappop, heapq.heappush
        after, before, merges = list(range(1, n + 1)), list(range(-1, n - 1)), 0
        while heap:
            x = pop(heap)
            i = x & 0xFFFFFFFF
            if due[i] != x:
                continue
            j = after[i]
            k = after[j]
            merges += 1
            sym[i] = s = made[x >> 32]
            due[i] = due[j] = -1
            after[i] = k
            if k < n:
                before[k] = i
                r = rank(s * width + sym[k])
                if r is not None:
                    due[i] = r | i
                    push(heap, r | i)
            h = before[i]
            if h >= 0:
                r = rank(sym[h] * width + s)
                if r is None:
                    due[h] = -1
                else:
                    due[h] = r | h
                    push(heap, r | h)
        return n - merges

    def __call__(self, values: list[str]) -> np.ndarray:
        """Tokens of each text. Special strings inside a text count as one token each."""
        cache, out = self.cache, []
        for lo, hi in chunks(values):
            parts, owner, extra = [], [], np.zeros(hi - lo, np.int64)
            for i, x in enumerate(values[lo:hi]):
                pieces = [x]
                for special in self.v.special:
                    pieces = [y for z in pieces for y in z.split(special)]
                extra[i] = len(pieces) - 1
                parts += [bpe.lowered(y) for y in pieces] if self.rule == "plain" else pieces
                owner += [i] * len(pieces)
            words = bpe.Words(parts, self.rule)
            if len(cache) > CACHE_WORDS:
                cache.clear()
            n = np.empty(len(words.distinct), np.int64)
            for i, x in enumerate(words.distinct):
                c = cache.get(x)
                if c is None:
                    c = cache[x] = self.word(x)
                n[i] = c
            if len(words.index):
                extra += np.bincount(np.asarray(owner)[words.text], weights=n[words.index], minlength=hi - lo).astype(np.int64)
            out.append(extra)
        return np.concatenate(out) if out else np.zeros(0, np.int64)


def count_tokens(docs: DataFrame, tokenizer: str = "byte_bpe_50k.json", limit: int = 512) -> DataFrame:
    """Tokens of every whole text: doc_id, n_bytes (UTF-8), n_tokens, over_limit (more than `limit` tokens).

    One row per input row, repeated rows and null ids included; a null text counts as empty (0 bytes, 0 tokens,
    within the limit); other columns are ignored; an empty table gives no rows. No shuffle.
    """
    ready(docs.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        count = Counter(bpe.tokenizer_path(tokenizer))
        for batch in batches:
            n = count(batch.column(2).to_pylist())
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(n), pa.array(n > limit)], names=["doc_id", "n_bytes", "n_tokens", "over_limit"])

    return texts(docs).select("doc_id", F.octet_length("text").cast("long").alias("n_bytes"), "text").mapInArrow(run, "doc_id long, n_bytes long, n_tokens long, over_limit boolean")
