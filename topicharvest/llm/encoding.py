"""BPE encoding and decoding by speculation: greedy longest match, pairwise checks, exact merging of the rest."""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame

from . import bpe
from .common import chunks, ready, texts

#: Distinct words that a Python worker remembers at most; beyond it the memory starts afresh.
CACHE_WORDS = 150_000
SCHEMA = "doc_id long, n_tokens long, ids_text string, decoded string"
DIGEST_SCHEMA = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string"


class Encoder:
    """Encodes whole texts. `remember` turns the ids of a word into what is kept for it."""

    def __init__(self, path: str) -> None:
        self.v = bpe.vocabulary(path)
        self.rule = "plain" if self.v.suffix else "spaced"
        self.cache: dict[bytes, tuple[int, str, str]] = {}
        self.turned_down = 0

    def _parts(self, value: str) -> list[str]:
        """The text cut at special strings, which stay as parts of their own (odd places)."""
        if not any(x in value for x in self.v.special):
            return [value]
        return re.split("(" + "|".join(map(re.escape, self.v.special)) + ")", value)

    def _learn(self, words: list[bytes]) -> list[tuple[int, str, str]]:
        cache = self.cache
        if len(cache) > CACHE_WORDS:
            cache.clear()
        new = [x for x in words if x not in cache]
        got, down = self.v.speculate(new)
        self.turned_down += down
        names = self.v.names
        for x, ids in zip(new, got, strict=True):
            cache[x] = len(ids), " ".join(map(str, ids)), " ".join([names[i] for i in ids])
        return [cache[x] for x in words]

    def __call__(self, values: list[str]) -> Iterator[tuple[int, str, str]]:
        """Of each text: the number of tokens, ids joined by one blank, decoded text."""
        for lo, hi in chunks(values):
            parts, owner, special = [], [], []
            for i, x in enumerate(values[lo:hi]):
                for k, part in enumerate(self._parts(x)):
                    parts.append("" if k % 2 else bpe.lowered(part) if self.rule == "plain" else part)
                    special.append(part if k % 2 else "")
                    owner.append(i)
            words = bpe.Words(parts, self.rule)
            known = self._learn(words.distinct)
            index, bounds = words.index.tolist(), words.bounds().tolist()
            out = [[] for _ in range(hi - lo)]
            for p, i in enumerate(owner):
                if special[p]:
                    token = self.v.special[special[p]]
                    out[i].append((1, str(token), special[p]))
                else:
                    out[i] += [known[w] for w in index[bounds[p] : bounds[p + 1]]]
            for row in out:
                yield sum(x[0] for x in row), " ".join([x[1] for x in row]), " ".join([x[2] for x in row])


def _encoder(tokenizer: str) -> Encoder:
    return Encoder(bpe.tokenizer_path(tokenizer))


def encode(docs: DataFrame, tokenizer: str = "word_bpe_49k.json", digests: bool = False) -> DataFrame:
    """Encode every whole text and decode it again.

    One row per input row: doc_id, n_tokens, ids_text (decimal ids joined by one blank) and decoded, or the
    SHA-256 of both where `digests`. A null text counts as empty (0 tokens, empty strings), a null doc_id stays
    null, repeated rows stay, other columns are ignored, an empty table gives no rows. Strings of special tokens
    inside a text become those tokens. Decoding joins the names of the tokens by a blank, as the vocabulary
    file names no decoder. No shuffle; memory is bounded by a batch and a word cache of CACHE_WORDS.
    """
    ready(docs.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = _encoder(tokenizer)
        for batch in batches:
            rows = list(enc(batch.column(1).to_pylist())) if not digests else [(n, *(hashlib.sha256(x.encode()).hexdigest() for x in more)) for n, *more in enc(batch.column(1).to_pylist())]
            n, a, b = zip(*rows, strict=True) if rows else ((), (), ())
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(n, pa.int64()), pa.array(a, pa.string()), pa.array(b, pa.string())], names=DIGEST_NAMES if digests else NAMES)

    return texts(docs).mapInArrow(run, DIGEST_SCHEMA if digests else SCHEMA)


NAMES = ["doc_id", "n_tokens", "ids_text", "decoded"]
DIGEST_NAMES = ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"]
