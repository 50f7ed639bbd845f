"""Packing by lexical retrieval: BM25 neighbours of a seed document fill its window.

Texts are encoded once. From then on a document is its ids, two bytes each where the vocabulary allows, and the words
of the index are runs of ids between blanks.
"""

from __future__ import annotations

import re
import zlib
from collections.abc import Iterator
from functools import lru_cache
from itertools import compress, repeat

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import bpe
from .common import chunks, forget, give_back, kept, ready, texts, tidy

#: Tokens in a shard, on average: the index of one shard and its ids are what a task holds.
SHARD_TOKENS = 2_500_000
#: Neighbours asked for at a time.
NEIGHBOURS = 16
#: Words in more than this share of a shard's documents are kept as rows of weights, the others as postings.
COMMON = 0.05
#: Documents of a shard up to which the common words' share of all pairs' scores is worked out at once (4 bytes a pair).
PAIRS = 3_000
#: Frequent words whose weight every task knows (16 bytes each); the others' numbers of documents are joined.
TELLING = 1 << 18
#: Bits of a word's hash that give way to a document's place in a batch, and distinct words that a task counts at a time.
DOC_BITS, TALLY = 10, 1 << 20
#: Bits of a word's hash by which a table tells where to look for it.
TABLE_BITS = 19
#: Ranges of words that tasks write their counts by (a power of two), and counts that are summed at a time, on average.
RANGES, SUMMED = 1 << 12, 1 << 20
#: Marks of ids: blank, or a word begins with it.
BLANK, OPENS = 1, 2
#: Ids looked through for words at a time, on average.
STEP_IDS = 1 << 16
#: Code points encoded in one step, and distinct words whose ids a worker remembers.
STEP_CHARS, CACHE_WORDS = 4 << 20, 500_000
#: Words with shards of their own, and documents led by a joined word, up to which these are broadcast (24 bytes each).
BROADCAST_LEADS = 200_000
#: Numbers for shards of frequent words; two words may share one.
OWN_SHARDS = 1 << 30
K1, B = 1.2, 0.75
SCHEMA = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"


@lru_cache(4)
def id_type(path: str, end_id: int) -> np.dtype:
    """How an id is stored."""
    return np.dtype("<u2" if max(bpe.vocabulary(path).n, end_id + 1) <= 1 << 16 else "<u4")


class Tokens:
    """Encodes texts; remembers the ids of words it has met in one array."""

    def __init__(self, path: str, end_id: int) -> None:
        self.v, self.end_id = bpe.vocabulary(path), end_id
        self.rule = "plain" if self.v.suffix else "spaced"
        self.type = id_type(path, end_id)
        self._forget()

    def _forget(self) -> None:
        self.place: dict[bytes, int] = {}
        self.ids, self.first, self.size, self.met = np.zeros(1 << 16, self.type), *np.zeros((3, 1 << 12), np.int64)
        self.used = 0

    def _thin(self) -> None:
        """Of too many words those met in more than one step stay, if they are not most."""
        at = np.flatnonzero(self.met[: len(self.place)] > 1)
        if 2 * len(at) > CACHE_WORDS:
            return self._forget()
        names, size = list(compress(self.place, (self.met[: len(self.place)] > 1).tolist())), self.size[at]
        flat = self._flat(at)
        self._forget()
        self._store(names, flat, size)

    def _flat(self, at: np.ndarray) -> np.ndarray:
        """The ids of remembered words end to end."""
        size = self.size[at]
        ends = np.cumsum(size)
        return self.ids[np.repeat(self.first[at] - (ends - size), size) + np.arange(int(ends[-1]) if len(ends) else 0)]

    def _store(self, names: list[bytes], flat: np.ndarray, count: np.ndarray) -> None:
        n, new, upto = len(self.place), len(names), self.used + len(flat)
        if upto > len(self.ids):
            self.ids = np.concatenate([self.ids, np.zeros(max(upto, 2 * len(self.ids)) - len(self.ids), self.type)])
        if n + new > len(self.first):
            more = np.zeros(n + 2 * new, np.int64)
            self.first, self.size, self.met = (np.concatenate([x[:n], more]) for x in (self.first, self.size, self.met))
        self.ids[self.used : upto] = flat
        self.first[n : n + new] = self.used + np.cumsum(count) - count
        self.size[n : n + new] = count
        self.met[n : n + new] = 0
        self.place.update(zip(names, range(n, n + new)))
        self.used = upto

    def _words(self, values: list[str]) -> bpe.Words | bpe.SpacedBytes:
        return bpe.Words([bpe.lowered(x) for x in values], self.rule) if self.rule == "plain" else bpe.SpacedBytes([x.encode() for x in values])

    def _known(self, words: list[bytes]) -> np.ndarray:
        """Where each word's ids are remembered."""
        if len(self.place) > CACHE_WORDS:
            self._thin()
        at = np.fromiter(map(self.place.get, words, repeat(-1)), np.int64, len(words))
        new = np.flatnonzero(at < 0)
        if len(new):
            names = [words[i] for i in new.tolist()]
            at[new] = np.arange(len(self.place), len(self.place) + len(new))
            self._store(names, *self.v.merge_flat(names))
        self.met[at] += 1
        return at

    def __call__(self, values: list[str]) -> list[bytes]:
        """The ids of each text and the end id, little-endian."""
        out: list[bytes] = []
        end = np.array([self.end_id], self.type).tobytes()
        marked = re.compile("|".join(map(re.escape, self.v.special))) if self.v.special else None
        for lo, hi in chunks(values, STEP_CHARS):
            part = values[lo:hi]
            words = self._words(part)
            at = self._known(words.distinct)[words.index]
            flat = self._flat(at)
            bounds = np.concatenate([[0], np.cumsum(self.size[at])])[words.bounds()].tolist()
            for i, x in enumerate(part):
                if marked and marked.search(x):
                    out.append(self._with_special(x) + end)
                else:
                    out.append(flat[bounds[i] : bounds[i + 1]].tobytes() + end)
        return out

    def _with_special(self, value: str) -> bytes:
        out: list[int] = []
        for k, part in enumerate(re.split("(" + "|".join(map(re.escape, self.v.special)) + ")", value)):
            if k % 2:
                out.append(self.v.special[part])
            elif part:
                w = self._words([part])
                m = self.v.merge_batch(w.distinct)
                out += [y for i in w.index for y in m[i]]
        return np.array(out, self.type).tobytes()


@lru_cache(1)
def worker_tokens(path: str, end_id: int) -> Tokens:
    """One for all tasks of a worker, so that they share what it remembers."""
    return Tokens(path, end_id)


def _mixed(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(32))) * np.uint64(0xD6E8FEB86659FD93)
    x = (x ^ (x >> np.uint64(29))) * np.uint64(0x9E3779B97F4A7C15)
    return x ^ (x >> np.uint64(32))


@lru_cache(4)
def _kinds(path: str) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Of every id: whether it is blank, whether a word begins with it, and the hash of its text without blanks before it."""
    v = bpe.vocabulary(path)
    blank, opens, name = np.zeros(v.n, bool), np.zeros(v.n, bool), np.arange(v.n, dtype=np.uint64)
    back = {x: i for i, x in enumerate(v.letters)}
    for x, i in v.ids.items():
        raw = bytes(back[c] for c in x.removesuffix(v.suffix) if c in back)
        bare = raw.lstrip()
        blank[i], opens[i] = not bare, bare != raw
        if bare in v.inner_tokens:
            name[i] = v.inner_tokens[bare]
    if v.suffix:  # words end rather than begin with a mark
        opens[:] = False
    return blank, opens, _mixed(name + np.uint64(0x632BE59BD9B4E019))


@lru_cache(4)
def _finals(path: str) -> np.ndarray:
    """Whether a word ends with an id, in vocabularies that mark ends."""
    v = bpe.vocabulary(path)
    out = np.zeros(v.n, bool)
    for x, i in v.ids.items():
        out[i] = bool(v.suffix) and x.endswith(v.suffix)
    return out


def shed(path: str, end_id: int) -> np.dtype:
    """How an id is stored; lets go of what only encoding needs, a worker's words and vocabulary, which would lie idle."""
    _kinds(path), _finals(path)  # these need the vocabulary once
    kind = id_type(path, end_id)
    if worker_tokens.cache_info().currsize or bpe.vocabulary.cache_info().currsize:
        worker_tokens.cache_clear()
        bpe.vocabulary.cache_clear()
        give_back()
    return kind


@lru_cache(4)
def _marks(path: str) -> tuple[np.ndarray, np.ndarray]:
    """Of every id, by all values of its type: BLANK and OPENS as `_kinds` says; its hash, 0 where it is blank."""
    blank, opens, name = _kinds(path)
    room = max(1 << 16, len(blank))
    mark, hashes = np.zeros(room, np.uint8), np.zeros(room, np.uint64)
    mark[: len(blank)] = BLANK * blank + OPENS * (opens & ~blank)
    hashes[: len(blank)] = np.where(blank, np.uint64(0), name)
    return mark, hashes


def run_words(path: str, ids: np.ndarray, bounds: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Document and hash of every word of documents that lie end to end; the last id of each, the end, is no word.

    A word's hash is the sum of its ids' hashes, each times an odd number of its place in the word. Some documents are
    taken at a time, so that what is worked on stays in the processor's cache.
    """
    out: list[tuple[np.ndarray, np.ndarray]] = [(np.zeros(0, np.int64), np.zeros(0, np.uint64))]
    lo, n = 0, len(bounds) - 1
    while lo < n:
        hi = max(lo + 1, int(np.searchsorted(bounds, bounds[lo] + STEP_IDS, "right")) - 1)
        of, h = _run_words(path, ids[bounds[lo] : bounds[hi]], bounds[lo : hi + 1] - bounds[lo])
        out.append((of + lo, h))
        lo = hi
    of, h = zip(*out, strict=True)
    return np.concatenate(of), np.concatenate(h)


def _sums(values: np.ndarray, first: np.ndarray) -> np.ndarray:
    """Sums of runs that begin at `first`, as unsigned numbers that wrap."""
    upto = np.cumsum(values)
    ends = np.append(upto[first[1:] - 1], upto[-1:])
    ends[1:] -= ends[:-1].copy()
    if first[0]:
        ends[0] -= upto[first[0] - 1]
    return ends


def _run_words(path: str, ids: np.ndarray, bounds: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    mark, hashes = _marks(path)
    finals = _finals(path)
    at = ids.astype(np.intp)
    kind, name = mark.take(at, mode="clip"), hashes.take(at, mode="clip")
    kind[bounds[1:] - 1], name[bounds[1:] - 1] = BLANK, 0
    drop = kind == BLANK
    start = kind == OPENS
    start[1:] |= drop[:-1]
    if finals.any():  # the end id is BLANK, so what lies before a document does not matter
        start[1:] |= finals.take(at[:-1], mode="clip")
    start[bounds[:-1]] = True
    start &= ~drop
    first = np.flatnonzero(start)
    if not len(first):
        return np.zeros(0, np.int64), np.zeros(0, np.uint64)
    total, placed = _sums(name, first), _sums(name * np.arange(len(name), dtype=np.uint64), first)  # blanks behind a word add nothing
    h = (placed - first.astype(np.uint64) * total) * np.uint64(2) + np.uint64(0x9E3779B97F4A7C15) * total
    return np.repeat(np.arange(len(bounds) - 1), np.diff(np.searchsorted(first, bounds))), _mixed(h)


def laid(column: pa.Array, kind: np.dtype) -> tuple[np.ndarray, np.ndarray]:
    """The ids of a column of documents end to end, and where each begins."""
    values = column.to_pylist()
    size = np.fromiter(map(len, values), np.int64, len(values)) // kind.itemsize
    return np.frombuffer(b"".join(values), kind), np.concatenate([[0], np.cumsum(size)])


def ranked(words: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The places of words (hashes) by word, then place; and the number of each one's word among the distinct ones."""
    low = np.uint64((1 << max(len(words), 1).bit_length()) - 1)
    by = (np.sort(words & ~low | np.arange(len(words), dtype=np.uint64)) & low).astype(np.int64)
    high = words[by]
    new = high[1:] != high[:-1]
    if (new & ((high[1:] & ~low) == (high[:-1] & ~low))).any():  # the bits that gave way tell two words apart
        by = np.argsort(words, kind="stable")
        high = words[by]
        new = high[1:] != high[:-1]
    return by, np.concatenate([np.zeros(min(len(words), 1), np.int64), np.cumsum(new)])


class Index:
    """An inverted index of one shard with BM25 weights."""

    def __init__(self, of: np.ndarray, words: np.ndarray, n: int) -> None:
        """`of` and `words`: document and hash of every word; `n` documents."""
        self.n = n
        length = np.bincount(of, minlength=n).astype(float)
        by, number = ranked(words)
        n_words = int(number[-1]) + 1 if len(number) else 0
        doc = of[by]  # rising within a word
        first = np.flatnonzero((np.diff(number, prepend=-1) != 0) | (np.diff(doc, prepend=-1) != 0))
        word, doc, tf = number[first], doc[first], np.diff(np.append(first, len(doc)))
        df = np.bincount(word, minlength=n_words)
        keep = df[word] > 1  # no other document has the rest
        word, doc, tf = word[keep], doc[keep], tf[keep]
        idf = np.log1p((n - df + 0.5) / (df + 0.5))
        mean = max(length.mean(), 1.0) if n else 1.0
        weight = (idf[word] * tf * (K1 + 1) / (tf + K1 * (1 - B + B * length[doc] / mean))).astype(np.float32)
        by = np.argsort(doc.astype(np.uint16) if n <= 1 << 16 else doc, kind="stable")  # sixteen bits are sorted by radix
        self.words, self.of = word[by], np.concatenate([[0], np.cumsum(np.bincount(doc, minlength=n))])
        common = np.flatnonzero(df > max(2, COMMON * n))
        self.row = np.full(n_words, -1)
        self.row[common] = np.arange(len(common))
        self.rows = np.zeros((len(common), n), np.float32)
        often = self.row[word] >= 0
        self.rows[self.row[word[often]], doc[often]] = weight[often]
        word, self.doc, self.weight = word[~often], doc[~often], weight[~often]
        self.at = np.searchsorted(word, np.arange(n_words + 1))
        # one product of matrices where all pairs fit, instead of one of a matrix and a vector for each seed
        self.pairs = self._asked(np.arange(n)) @ self.rows if 0 < len(common) and n <= PAIRS else None

    def _asked(self, docs: np.ndarray) -> np.ndarray:
        """Which of the common words each of some documents has."""
        out = np.zeros((len(docs), len(self.rows)), np.float32)
        size = self.of[docs + 1] - self.of[docs]
        spots = np.repeat(self.of[docs] - (np.cumsum(size) - size), size) + np.arange(int(size.sum()))
        row = self.row[self.words[spots]]
        out[np.repeat(np.arange(len(docs)), size)[row >= 0], row[row >= 0]] = 1
        return out

    def neighbours(self, i: int, used: np.ndarray, k: int) -> np.ndarray:
        """Up to k unused documents that share words with i, the best by all words first; ties by place."""
        query = self.words[self.of[i] : self.of[i + 1]]
        if not len(query):
            return np.zeros(0, np.int64)
        rare = query[self.row[query] < 0]
        first, size = self.at[rare], self.at[rare + 1] - self.at[rare]
        spots = np.repeat(first - (np.cumsum(size) - size), size) + np.arange(int(size.sum()))
        score = np.bincount(self.doc[spots], weights=self.weight[spots], minlength=self.n)
        if len(self.rows):
            score = score + (self.pairs[i] if self.pairs is not None else (self._asked(np.array([i])) @ self.rows)[0])
        score[used] = 0
        found = np.flatnonzero(score)
        if len(found) > k:
            found = found[score[found] >= np.partition(score[found], len(found) - k)[len(found) - k]]
        return found[np.lexsort((found, -score[found]))[:k]]


def order(index: Index, sizes: np.ndarray, window: int) -> list[int]:
    """Documents in the order in which they fill windows: a seed, its unused neighbours, and so on.

    The document that a window's end cuts is the seed of the next one; where it has no neighbour left, the
    first unused document is.
    """
    used = np.zeros(len(sizes), bool)
    out: list[int] = []
    filled, nxt = 0, 0
    seed = -1
    while len(out) < len(sizes):
        if seed < 0:
            while used[nxt]:
                nxt += 1
            seed = nxt
            used[seed] = True
            out.append(seed)
            filled = (filled + int(sizes[seed])) % window
        room, last = window - filled, -1
        for j in index.neighbours(seed, used, NEIGHBOURS).tolist():
            used[j] = True
            out.append(j)
            last = j
            room -= int(sizes[j])
            filled = (filled + int(sizes[j])) % window
            if room <= 0:
                break
        seed = last
    return out


def cut(sizes: np.ndarray, window: int) -> tuple[np.ndarray, ...]:
    """Pieces of documents laid end to end: document, start, length, sequence, offset.

    Whole windows are cut as they come; what is left fills one sequence for each bit of its length, so every
    sequence is a window or a power of two and nothing is padded.
    """
    ends = np.cumsum(sizes)
    total = int(ends[-1]) if len(ends) else 0
    left = total % window
    powers = [1 << b for b in range(window.bit_length(), -1, -1) if left >> b & 1]
    borders = np.concatenate([np.arange(0, total - left + 1, window), total - left + np.cumsum(powers, dtype=np.int64)]).astype(np.int64)
    starts = np.unique(np.concatenate([borders[:-1], (ends - sizes)]))
    lengths = np.diff(np.append(starts, total))
    doc = np.searchsorted(ends, starts, "right")
    seq = np.searchsorted(borders, starts, "right") - 1
    return doc, starts - (ends - sizes)[doc], lengths, seq, starts - borders[seq]


def small(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The same rows in batches whose places fit DOC_BITS."""
    for batch in batches:
        for lo in range(0, batch.num_rows, 1 << DOC_BITS):
            yield batch.slice(lo, 1 << DOC_BITS)


def doc_words(path: str, ids: np.ndarray, bounds: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Document and word of every distinct word of a batch's documents, rising; a word is its hash without DOC_BITS."""
    of, h = run_words(path, ids, bounds)
    key = np.sort(of.astype(np.uint64) << np.uint64(64 - DOC_BITS) | h >> np.uint64(DOC_BITS))
    key = key[np.flatnonzero(np.diff(key, prepend=~key[:1]))]
    return (key >> np.uint64(64 - DOC_BITS)).astype(np.int64), (key & np.uint64((1 << 64 - DOC_BITS) - 1)).view(np.int64)


class Tally:
    """Counts words exactly; `taken` gives the counts so far and starts over."""

    def __init__(self) -> None:
        self.words, self.n, self.new, self.waiting = np.zeros(0, np.int64), np.zeros(0, np.int64), [], 0

    def add(self, words: np.ndarray) -> None:
        """Words of documents, distinct in each of them."""
        self.new.append(words)
        self.waiting += len(words)
        if self.waiting > TALLY:
            self._merge()

    def _merge(self) -> None:
        new = np.sort(np.concatenate([np.zeros(0, np.int64), *self.new]))
        first = np.flatnonzero(np.diff(new, prepend=-1))
        words = np.concatenate([self.words, new[first]])
        n = np.concatenate([self.n, np.diff(np.append(first, len(new)))])
        by = np.argsort(words, kind="stable")  # two rising runs
        words, n = words[by], n[by]
        first = np.flatnonzero(np.diff(words, prepend=-1))
        self.words, self.n = words[first], np.add.reduceat(n, first) if len(first) else n
        self.new, self.waiting = [], 0

    def taken(self) -> tuple[np.ndarray, np.ndarray]:
        self._merge()
        out = self.words, self.n
        self.__init__()
        return out


def summed(tallies: DataFrame) -> DataFrame:
    """word, n of words counted more than once in all; `tallies`: part (range of words), words, n (int64 each) and size of each range of a task."""
    total = tallies.agg(F.sum("size")).first()[0] or 0
    each = max(1, RANGES * SUMMED // max(total, 1))

    def run(table: pa.Table) -> pa.Table:
        words, n = (np.frombuffer(b"".join(table.column(x).to_pylist()), np.int64) for x in ("words", "n"))
        by = np.argsort(words)
        words, n = words[by], n[by]
        first = np.flatnonzero(np.diff(words, prepend=-1))
        words, n = words[first], np.add.reduceat(n, first)
        return pa.table({"word": words[n > 1], "n": n[n > 1]})

    return tallies.groupBy(F.floor(F.col("part") / each).alias("share")).applyInArrow(run, "word long, n long")


def weights(df: np.ndarray, n: int, shards: int) -> np.ndarray:
    """How much words in df of n documents tell: rare words more; those in more documents than a shard holds next to nothing."""
    return np.log1p(n / df) ** 3 * np.where(df * shards <= n, 1, 1e-6)


def telling(counts: DataFrame, n: int, shards: int) -> tuple[np.ndarray, np.ndarray, int]:
    """Words (rising) and weights of the most frequent words of `counts` (word, n: documents of n that have it, two or more).

    They are all words in at least as many documents as the third value says, the least power of two that leaves
    no more than TELLING.
    """
    powers = range(1, 62)
    left = counts.agg(*[F.count(F.when(F.col("n") >= 1 << k, 1)) for k in powers]).first()
    least = 1 << next((k for k, x in zip(powers, left, strict=True) if x <= TELLING), 62)
    got = counts.filter(F.col("n") >= least).toPandas().sort_values("word")
    return got["word"].to_numpy(np.int64), weights(got["n"].to_numpy(float), n, shards), least


class Known:
    """Words (rising) with a table of where those of each range begin, as a search through all of them costs more."""

    def __init__(self, words: np.ndarray) -> None:
        self.n, self.words = len(words), np.append(words, np.iinfo(np.int64).max)
        self.begin = np.searchsorted(words, np.arange(1 << TABLE_BITS) << (64 - DOC_BITS - TABLE_BITS)).astype(np.int32)

    def find(self, words: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The place of each word among those known, and whether it is one."""
        at = self.begin.take(words >> (64 - DOC_BITS - TABLE_BITS))
        todo = np.flatnonzero(self.words.take(at) < words)
        while len(todo):
            at[todo] += 1
            todo = todo[self.words.take(at[todo]) < words[todo]]
        return at, self.words.take(at) == words


def leads(of: np.ndarray, words: np.ndarray, n: int, known: Known, weight: np.ndarray, most: float = 0) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Of each of n texts the word by which it is dealt (0 without words), the least of its words by hash over weight, and that least.

    Two texts have the same one with the probability that their words, weighted, are the same. Words that are not known
    come last. Those that a weight of up to `most` could put first are the rivals: their places, and the hashes as drawn.
    """
    out, least = np.zeros(n, np.int64), np.zeros(n)
    if not len(words):
        return out, least, np.zeros(0, np.int64), np.zeros(0)
    at, hit = known.find(words)
    drawn = -np.log((_mixed(words.view(np.uint64)) >> np.uint64(11)).astype(float) / float(1 << 53) + 1e-18)
    turn = drawn / (np.where(hit, weight.take(at, mode="clip"), 1e-12) if known.n else 1e-12)
    first = np.flatnonzero(np.diff(of, prepend=-1))
    best = np.minimum.reduceat(turn, first)
    size = np.diff(np.append(first, len(of)))
    won = np.flatnonzero(turn == np.repeat(best, size))
    some, at = np.unique(of[won], return_index=True)  # at a tie the lesser word
    out[some], least[some] = words[won[at]], best
    rivals = np.flatnonzero(~hit & (drawn < most * np.repeat(best, size)))
    return out, least, rivals, drawn[rivals]


def pack(docs: DataFrame, tokenizer: str = "byte_bpe_50k.json", window: int = 2048, end_id: int = 1) -> DataFrame:
    """Pack all documents into sequences of at most `window` tokens; a row for each piece of a document.

    A document is its ids and then `end_id`; a null text counts as empty (the end id alone). Documents are dealt
    by a telling word (see `leads`) to shards of about SHARD_TOKENS, so that near copies meet however large the table
    is; a word with more text than that has several shards. In a shard a BM25 index gives each seed its unused
    neighbours (see `order`), and the line of documents is cut into sequences (see `cut`). Every id lies in
    exactly one piece. Repeated rows, null ids and ties each keep their own pieces; ties go by id and ids;
    other columns are ignored; an empty table gives no rows. How rare words are is counted over all documents,
    and every document is indexed.
    """
    ready(docs.sparkSession)
    led = encoded(texts(docs), tokenizer, end_id)

    def packed(table: pa.Table) -> pa.Table:
        shard = table.column("shard")[0].as_py()
        table = table.select(["doc_id", "ids"]).sort_by([("doc_id", "ascending"), ("ids", "ascending")])
        name = bpe.tokenizer_path(tokenizer)
        ids, bounds = laid(table.column("ids"), shed(name, end_id))
        sizes = np.diff(bounds)
        line = np.array(order(Index(*run_words(name, ids, bounds), len(sizes)), sizes, window), np.int64)
        doc, start, length, seq, offset = cut(sizes[line], window)
        doc = line[doc]
        wide = ids.astype("<u4").tobytes()
        at = (4 * (bounds[doc] + start)).tolist()
        crc = [zlib.crc32(wide[i:j]) for i, j in zip(at, (np.array(at, np.int64) + 4 * length).tolist(), strict=True)]
        return pa.table({"doc_id": table.column("doc_id").take(pa.array(doc)), "start": start, "length": length, "ids_crc32": pa.array(crc, pa.int64()), "doc_tokens": sizes[doc], "sequence_id": seq + (shard << 32), "offset": offset})

    def run(table: pa.Table) -> pa.Table:
        out = packed(table)
        give_back()
        return out

    return dealt(led).groupBy("shard").applyInArrow(run, SCHEMA)


def encoded(rows: DataFrame, tokenizer: str, end_id: int) -> DataFrame:
    """uid (a number for each row), doc_id, ids, size (ids of a row), lead (see `leads`) of rows (doc_id, text).

    Texts are encoded once; the same pass counts the documents of each word. A second one finds each row's lead among
    the frequent words, and its rivals, whose counts are joined.
    """

    def encode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        name = bpe.tokenizer_path(tokenizer)
        tokens, tally = worker_tokens(name, end_id), Tally()
        names = ["uid", "doc_id", "ids", "size", "part", "n"]

        def counted() -> Iterator[pa.RecordBatch]:
            words, n = tally.taken()
            part = words >> (64 - DOC_BITS - RANGES.bit_length() + 1)
            at = np.flatnonzero(np.diff(part, prepend=-1))
            ends, none = [*at[1:].tolist(), len(words)], pa.nulls(len(at), pa.int64())
            spans = list(zip(at.tolist(), ends, strict=True)) if len(at) else []
            rows = [pa.array([x[i:j].tobytes() for i, j in spans], pa.binary()) for x in (words, n)]
            yield pa.RecordBatch.from_arrays([none, none, rows[0], pa.array(np.diff([*at, len(words)]) if len(at) else at), pa.array(part[at]), rows[1]], names=names)

        for batch in small(batches):
            column = pa.array(tokens(batch.column(2).to_pylist()), pa.binary())
            ids, bounds = laid(column, tokens.type)
            tally.add(doc_words(name, ids, bounds)[1])
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), column, pa.array(np.diff(bounds)), pa.nulls(batch.num_rows, pa.int64()), pa.nulls(batch.num_rows, pa.binary())], names=names)
            if len(tally.words) > TALLY:
                yield from counted()
        yield from counted()

    numbered = rows.select(F.monotonically_increasing_id().alias("uid"), "doc_id", "text")
    both = kept(numbered.mapInArrow(tidy(encode), "uid long, doc_id long, ids binary, size long, part long, n binary"))
    coded = both.filter("uid is not null")
    n, total = coded.agg(F.count("*"), F.sum("size")).first()
    shards = max(1, -(-(total or 0) // SHARD_TOKENS))
    counts = kept(summed(both.filter("uid is null").select("part", F.col("ids").alias("words"), "n", "size")))
    known, weight, least = telling(counts, n, shards)
    most = float(weights(np.array([2.0]), n, shards)[0]) if least > 2 else 0.0

    def lead(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        name = bpe.tokenizer_path(tokenizer)
        kind, table = shed(name, end_id), Known(known)
        for batch in small(batches):
            ids, bounds = laid(batch.column(2), kind)
            of, words = doc_words(name, ids, bounds)
            first, turn, rivals, drawn = leads(of, words, batch.num_rows, table, weight, most)
            at = pa.array(np.searchsorted(of[rivals], np.arange(batch.num_rows + 1)), pa.int32())
            yield pa.RecordBatch.from_arrays([*batch.columns[:4], pa.array(first), pa.array(turn), pa.ListArray.from_arrays(at, pa.array(words[rivals])), pa.ListArray.from_arrays(at, pa.array(drawn))], names=["uid", "doc_id", "ids", "size", "lead", "turn", "word", "drawn"])

    schema = "uid long, doc_id long, ids binary, size long, lead long, turn double, word array<long>, drawn array<double>"
    led = kept(coded.select("uid", "doc_id", "ids", "size").mapInArrow(tidy(lead), schema))
    forget(both)
    if least > 2:
        weight_of = F.pow(F.log1p(n / F.col("n")), F.lit(3)) * F.when(F.col("n") * shards <= n, 1.0).otherwise(1e-6)
        rival = led.select("uid", "turn", F.inline(F.arrays_zip("word", "drawn"))).join(counts.filter(F.col("n") < least), "word")
        rival = rival.withColumn("better", F.col("drawn") / weight_of).filter("better < turn")
        won = kept(rival.groupBy("uid").agg(F.min(F.struct("better", "word")).alias("x")).select("uid", F.col("x.word").alias("word")))
        won = F.broadcast(won) if won.count() <= BROADCAST_LEADS else won
        led = led.drop("word").join(won, "uid", "left").withColumn("lead", F.coalesce("word", "lead"))
    forget(counts)
    return led.select("uid", "doc_id", "ids", "size", "lead")


def dealt(led: DataFrame) -> DataFrame:
    """doc_id, ids, shard. A word with more tokens than half a shard, fewer than two such for each shard, has shards of its own.

    Within these a row's place goes by its number, so repeated rows don't pile up in one.
    """
    size = led.groupBy("lead").agg(F.sum("size").alias("size"))
    total = size.agg(F.sum("size")).first()[0] or 0
    shards = max(1, -(-total // SHARD_TOKENS))
    parts = F.ceil(F.col("size") / SHARD_TOKENS).cast("long").alias("parts")
    own = kept(size.filter(2 * F.col("size") > SHARD_TOKENS).select("lead", parts))
    joined = led.join(F.broadcast(own) if own.count() <= BROADCAST_LEADS else own, "lead", "left")
    place = F.pmod(F.xxhash64("lead", F.pmod(F.xxhash64("uid"), F.col("parts"))), F.lit(OWN_SHARDS)) + shards
    return joined.select("doc_id", "ids", F.when(F.col("parts").isNull(), F.pmod(F.xxhash64("lead"), F.lit(shards))).otherwise(place).alias("shard"))
