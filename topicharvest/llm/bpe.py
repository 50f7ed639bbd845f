"""Byte-pair encoding in numpy: splitting texts into words, and three ways to merge a word.

Texts are cut a batch at a time as arrays of code points; equal words are found by Arrow's dictionary
encoding, so each distinct word of a batch is merged once.

* `count_by_heap`: a heap of adjacent pairs over a linked list, counting merges only;
* `Vocabulary.speculate`: greedy longest match, checked pair by pair, exact merging where a check fails;
* `Vocabulary.merge_flat`: exact merging of many words in step, one merge a word and round.
"""

from __future__ import annotations

import heapq
import json
import unicodedata
from functools import lru_cache

import numpy as np
import pyarrow as pa
import regex

LETTER, NUMBER, SPACE, WHITE, OTHER, STOP = 1, 2, 3, 4, 0, 5
#: Stands between two texts of a batch.
SEP = 0x110000
NONE = np.iinfo(np.int32).max


@lru_cache(1)
def classes() -> np.ndarray:
    """The class of every code point."""
    out = np.zeros(SEP + 1, np.uint8)
    for lo, hi in ((0, 0xD800), (0xE000, SEP)):
        every = "".join(map(chr, range(lo, hi)))
        for kind, pattern in ((LETTER, r"\p{L}+"), (NUMBER, r"\p{N}+"), (WHITE, r"\s+")):
            for m in regex.finditer(pattern, every):
                out[lo + m.start() : lo + m.end()] = kind
    out[0x20] = SPACE
    out[SEP] = STOP
    return out


def points(values: list[str]) -> np.ndarray:
    """Code points of the texts, each followed by SEP."""
    cp = np.frombuffer("\0".join([*values, ""]).encode("utf-32-le"), np.uint32).copy()
    if values:
        cp[np.cumsum([len(x) + 1 for x in values]) - 1] = SEP
    return cp


def _contractions(cp: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Of apostrophes that begin a word, those that open 's 't 'm 'd 're 've 'll, and their lengths."""
    one, two = cp[np.minimum(at + 1, len(cp) - 1)], cp[np.minimum(at + 2, len(cp) - 1)]
    short = np.isin(one, [ord(x) for x in "stmd"])
    long = ((one == ord("r")) | (one == ord("v"))) & (two == ord("e")) | (one == ord("l")) & (two == ord("l"))
    n = np.where(short, 2, np.where(long, 3, 0))
    return at[n > 0], n[n > 0]


def _close_contractions(cp: np.ndarray, kind: np.ndarray, start: np.ndarray) -> None:
    at = np.flatnonzero((cp == 0x27) & start)
    if len(at):
        at, n = _contractions(cp, at)
        start[at + 1] = False
        after = at + n
        start[after[kind[after] == LETTER]] = True


def starts_spaced(cp: np.ndarray) -> np.ndarray:
    """Where words begin under the byte-level rule: one blank joins the word behind it."""
    c = classes()[cp]
    kind = np.where(c == SPACE, WHITE, c)
    start = np.ones(len(cp), bool)
    start[1:] = kind[1:] != kind[:-1]
    b = 1 + np.flatnonzero((kind[1:] <= NUMBER) & (kind[:-1] == WHITE))
    start[b - 1] = True
    start[b] = c[b - 1] != SPACE
    _close_contractions(cp, kind, start)
    return start


def starts_plain(cp: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Where words begin when white space is dropped and digits stand alone; and the classes."""
    c = classes()[cp]
    kind = np.where(c == SPACE, WHITE, c)
    start = np.ones(len(cp), bool)
    start[1:] = (kind[1:] != kind[:-1]) | (kind[1:] == NUMBER)
    _close_contractions(cp, kind, start)
    return start, kind


def white_starts(cp: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Runs of other characters than blank and U+0009 to U+000D; and which characters are such."""
    gap = (cp == 0x20) | ((cp >= 9) & (cp <= 13))
    kind = np.where(cp == SEP, 2, gap)
    start = np.ones(len(cp), bool)
    start[1:] = kind[1:] != kind[:-1]
    return start, kind


class Words:
    """Words of a batch of texts: `index` into `distinct` for each word, `text` it lies in."""

    def __init__(self, values: list[str], rule: str) -> None:
        cp = points(values)
        if rule == "spaced":
            start, drop = starts_spaced(cp), cp == SEP
        elif rule == "plain":
            start, kind = starts_plain(cp)
            drop = kind >= WHITE
        else:
            start, kind = white_starts(cp)
            drop = kind > 0
        width = 1 + (cp >= 0x80).astype(np.int8) + (cp >= 0x800) + (cp >= 0x10000)
        width[cp == SEP] = 0
        ends = np.cumsum(width, dtype=np.int64)
        at = np.flatnonzero(start)
        first = ends[at] - width[at]
        last = np.append(first[1:], ends[-1] if len(ends) else 0)
        keep = ~drop[at]
        data = "".join(values).encode()
        if rule == "white_lower":  # A to Z alone; no other byte of UTF-8 is touched
            data = data.lower()
        # words that are kept need not touch: a gap becomes a word of its own and is left out again
        array = pa.Array.from_buffers(pa.large_binary(), len(at), [None, pa.py_buffer(np.append(first, last[-1:])), pa.py_buffer(data)])
        if not keep.all():
            array = array.filter(pa.array(keep))
        coded = array.dictionary_encode()
        self.distinct: list[bytes] = coded.dictionary.to_numpy(zero_copy_only=False).tolist()
        self.index = np.asarray(coded.indices, dtype=np.int64)
        seps = np.cumsum(cp == SEP)
        self.text = seps[at[keep]]
        self.chars = np.diff(np.append(at, len(cp)))[keep]
        self.n_texts = len(values)

    def bounds(self) -> np.ndarray:
        """First word of each text, and the number of words."""
        return np.searchsorted(self.text, np.arange(self.n_texts + 1))


@lru_cache(1)
def byte_kinds() -> np.ndarray:
    """The class of every byte below 0x80, with blanks as white space; 0xFF stands between texts."""
    out = np.zeros(256, np.uint8)
    out[:0x80] = classes()[:0x80]
    out[0x20], out[0xFF] = WHITE, STOP
    return out


class SpacedBytes:
    """Words of a batch of UTF-8 texts under the byte-level rule, as `Words` finds them, from bytes."""

    def __init__(self, values: list[bytes]) -> None:
        data = b"\xff".join([*values, b""])  # no UTF-8 has that byte
        raw = np.frombuffer(data, np.uint8)
        kind = byte_kinds().take(raw)
        lead = np.flatnonzero(raw >= 0xC0)
        lead = lead[raw[lead] < 0xFF]
        if len(lead):
            size = 2 + (raw[lead] >= 0xE0) + (raw[lead] >= 0xF0)
            cp = raw[lead].astype(np.int32) & (0x7F >> size)
            more = [(np.flatnonzero(size > k), k) for k in (1, 2, 3)]
            for i, k in more:
                cp[i] = cp[i] << 6 | raw[lead[i] + k] & 0x3F
            c = classes()[cp]
            kind[lead] = c
            for i, k in more:
                kind[lead[i] + k] = c[i]
        start = np.ones(len(raw), bool)
        start[1:] = kind[1:] != kind[:-1]
        b = 1 + np.flatnonzero((kind[1:] <= NUMBER) & (kind[:-1] == WHITE))
        last = b - 1
        while (inside := raw[last] & 0xC0 == 0x80).any():
            last = last - inside
        start[last] = True
        start[b] = raw[b - 1] != 0x20
        _close_contractions(raw, kind, start)
        at = np.flatnonzero(start)
        keep = kind[at] != STOP
        array = pa.Array.from_buffers(pa.large_binary(), len(at), [None, pa.py_buffer(np.append(at, len(raw))), pa.py_buffer(data)])
        coded = array.filter(pa.array(keep)).dictionary_encode()
        self.distinct: list[bytes] = coded.dictionary.to_numpy(zero_copy_only=False).tolist()
        self.index = np.asarray(coded.indices, dtype=np.int64)
        self._bounds = np.searchsorted(at[keep], np.cumsum([0, *(len(x) + 1 for x in values)]))

    def bounds(self) -> np.ndarray:
        """First word of each text, and the number of words."""
        return self._bounds


def byte_letters() -> list[str]:
    """The printable stand-in of each byte: printable Latin-1 stays, the others follow from U+0100 on."""
    keep = {*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)}
    other = iter(range(0x100, 0x200))
    return [chr(b) if b in keep else chr(next(other)) for b in range(256)]


class Vocabulary:
    """A vocabulary file with its merges, as arrays for vectorised look-ups."""

    def __init__(self, path: str) -> None:
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        model = spec["model"]
        self.ids: dict[str, int] = model["vocab"]
        self.suffix = model["end_of_word_suffix"] or ""
        self.special = {x["content"]: x["id"] for x in spec["added_tokens"]}
        self.names = {i: x for x, i in self.ids.items()} | {i: x for x, i in self.special.items()}
        letters = byte_letters()
        self.letters = letters
        self.inner = np.array([self.ids[x] for x in letters], np.int32)
        self.final = np.array([self.ids[x + self.suffix] for x in letters], np.int32) if self.suffix else self.inner
        pairs = [(a, b) if isinstance(x, list) else tuple(x.split(" ")) for x in model["merges"] for a, b in [x if isinstance(x, list) else x.split(" ")]]
        left = np.array([self.ids[a] for a, _ in pairs], np.int64)
        right = np.array([self.ids[b] for _, b in pairs], np.int64)
        made = np.array([self.ids[a + b] for a, b in pairs], np.int32)
        self.n = max(self.names) + 1
        #: pair -> (rank, made), for the heap
        self.merges = {(int(a), int(b)): (r, int(m)) for r, (a, b, m) in enumerate(zip(left, right, made, strict=True))}
        self.made = made
        self._hash_pairs(left, right)
        #: ranks of pairs of bytes inside a word
        self.first_ranks = self.ranks(np.repeat(self.inner, 256), np.tile(self.inner, 256)).reshape(256, 256)
        #: token -> how it came about
        self.split = np.full((self.n, 2), -1, np.int32)
        self.rank_of = np.full(self.n, -1, np.int64)
        for r in range(len(made) - 1, -1, -1):
            self.split[made[r]] = left[r], right[r]
            self.rank_of[made[r]] = r
        self.inner_tokens = {}
        self.final_tokens = {}
        back = {x: i for i, x in enumerate(letters)}
        for x, i in self.ids.items():
            ends = bool(self.suffix) and x.endswith(self.suffix)
            raw = x[: -len(self.suffix)] if ends else x
            if raw and all(y in back for y in raw):
                (self.final_tokens if ends else self.inner_tokens)[bytes(back[y] for y in raw)] = i
        if not self.suffix:
            self.final_tokens = self.inner_tokens
        self.longest = max(map(len, [*self.inner_tokens, *self.final_tokens]))

    def _hash_pairs(self, left: np.ndarray, right: np.ndarray) -> None:
        bits = 21
        self._mask, self._key, self._rank = (1 << bits) - 1, np.full(1 << bits, -1, np.int64), np.full(1 << bits, NONE, np.int32)
        key = left * self.n + right
        slot = self._slot(key)
        todo = np.arange(len(key))
        while len(todo):
            s = slot[todo]
            free = self._key[s] < 0
            first = np.zeros(len(todo), bool)
            first[np.unique(s, return_index=True)[1]] = True
            put = free & first
            self._key[s[put]] = key[todo[put]]
            self._rank[s[put]] = todo[put]
            todo = todo[~put]
            slot[todo] = (slot[todo] + 1) & self._mask

    def _slot(self, key: np.ndarray) -> np.ndarray:
        x = key.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)
        return (x >> np.uint64(40)).astype(np.int64) & self._mask

    def ranks(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """Rank of the merge of each pair, NONE where there is none."""
        shape = a.shape
        key = (a.astype(np.int64) * self.n + b).ravel()
        s = self._slot(key)
        got = self._key[s]
        out = np.where(got == key, self._rank[s], NONE)
        todo = np.flatnonzero((got != key) & (got >= 0))
        while len(todo):
            s[todo] = (s[todo] + 1) & self._mask
            got = self._key[s[todo]]
            hit = got == key[todo]
            out[todo[hit]] = self._rank[s[todo[hit]]]
            todo = todo[~hit & (got >= 0)]
        return out.reshape(shape)

    def symbols(self, word: bytes) -> np.ndarray:
        out = self.inner[np.frombuffer(word, np.uint8)]
        if self.suffix:
            out[-1] = self.final[word[-1]]
        return out

    def merge_flat(self, words: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """Token ids of all words end to end, and how many each word has; words of one length are merged in step."""
        if not words:
            return np.zeros(0, np.int32), np.zeros(0, np.int64)
        size = np.fromiter(map(len, words), np.int64, len(words))
        count = np.zeros(len(words), np.int64)
        by = np.argsort(size, kind="stable")
        pieces: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []
        cuts = np.flatnonzero(np.diff(size[by], prepend=-1))
        for lo, hi in zip(cuts.tolist(), [*cuts[1:].tolist(), len(by)], strict=True):
            n = int(size[by[lo]])
            for i in range(lo, hi, 16384):
                which = by[i : min(hi, i + 16384)]
                if n > 64:
                    for w in which.tolist():
                        one = np.array([merge_by_heap(self, words[w])], np.int32)
                        count[w] = one.shape[1]
                        pieces.append((np.array([w]), one, count[w : w + 1].copy()))
                    continue
                raw = np.frombuffer(b"".join([words[w] for w in which.tolist()]), np.uint8).reshape(len(which), n)
                raw = raw.T
                sym = self.inner[raw]
                rank = self.first_ranks[raw[:-1], raw[1:]]
                if self.suffix and n:
                    sym[-1] = self.final[raw[-1]]
                    rank[n - 2 :] = self.ranks(sym[n - 2 : -1], sym[n - 1 :])
                merged, left = self._in_step(sym, rank)
                count[which] = left
                pieces.append((which, merged, left))
        first = np.cumsum(count) - count
        flat = np.zeros(int(count.sum()), np.int32)
        for which, merged, left in pieces:
            cols = np.arange(merged.shape[1])
            mask = cols < left[:, None]
            flat[(first[which][:, None] + cols)[mask]] = merged[mask]
        return flat, count

    def merge_batch(self, words: list[bytes]) -> list[tuple[int, ...]]:
        """Token ids of each word."""
        flat, count = self.merge_flat(words)
        ids, ends = flat.tolist(), np.cumsum(count).tolist()
        return [tuple(ids[i:j]) for i, j in zip([0, *ends[:-1]], ends)]

    def _in_step(self, sym: np.ndarray, rank: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Columns of symbols, and the ranks of their pairs, merged, one merge a word and round.

        The ids of each word, left-aligned in rows, and how many each has.
        """
        n, words = sym.shape
        done, left = np.zeros((words, n), np.int32), np.zeros(words, np.int64)
        which = np.arange(words)
        while len(which):
            width = len(sym)
            low = rank.min(0) if width > 1 else np.full(len(which), NONE, np.int32)
            live = low < NONE
            if not live.all():
                gone, stay = np.flatnonzero(~live), np.flatnonzero(live)
                done[which[gone], :width] = sym[:, gone].T
                left[which[gone]] = width
                which, low, sym, rank = which[stay], low[stay], sym[:, stay], rank[:, stay]
                if not len(which):
                    break
            spot = np.zeros(len(which), np.int8)
            for j in range(width - 2, 0, -1):
                np.copyto(spot, j, where=rank[j] == low)
            spot[rank[0] == low] = 0
            best, every = spot.astype(np.intp), np.arange(len(which))
            sym[best, every] = self.made[low]
            behind = spot < np.arange(width, dtype=np.int8)[:, None]
            sym = np.where(behind[:-1], sym[1:], sym[:-1])
            rank = np.where(behind[1:-1], rank[1:], rank[:-1])
            l = np.flatnonzero(best > 0)
            rank[best[l] - 1, l] = self.ranks(sym[best[l] - 1, l], sym[best[l], l])
            r = np.flatnonzero(best < width - 2)
            rank[best[r], r] = self.ranks(sym[best[r], r], sym[best[r] + 1, r])
        return done, left

    # -- speculate and verify ---------------------------------------------------------------

    def propose(self, word: bytes) -> list[int]:
        """Greedy longest match."""
        out, i, n, inner, longest = [], 0, len(word), self.inner_tokens, self.longest
        while i < n:
            if n - i <= longest and (x := self.final_tokens.get(word[i:])) is not None:
                out.append(x)
                break
            j = min(n if not self.suffix else n - 1, i + longest)
            while (x := inner.get(word[i:j])) is None:
                j -= 1
            out.append(x)
            i = j
        return out

    def stand(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """Whether tokens a and b stay side by side when their joined text is merged, for arrays of pairs.

        Merges inside a happen below a's own rank, those inside b below b's. Walking down the pieces that touch
        the border, the later made first, a merge across it must not be due before both touching pieces grow.
        """
        a, b = a.copy(), b.copy()
        ok = np.ones(len(a), bool)
        due_a, due_b = np.full(len(a), NONE, np.int64), np.full(len(a), NONE, np.int64)
        live = np.arange(len(a))
        while len(live):
            x, y = a[live], b[live]
            cross = self.ranks(x, y).astype(np.int64)
            # x is replaced by its parent at due_a, y at due_b; at equal rank the left one goes first
            bad = (cross < NONE) & (cross < due_a[live]) & (cross <= due_b[live])
            ok[live[bad]] = False
            live = live[~bad]
            x, y = a[live], b[live]
            ra, rb = self.rank_of[x], self.rank_of[y]
            more = (ra >= 0) | (rb >= 0)
            live, x, y, ra, rb = live[more], x[more], y[more], ra[more], rb[more]
            down_a = ra > rb
            i, j = live[down_a], live[~down_a]
            due_a[i] = ra[down_a]
            a[i] = self.split[x[down_a], 1]
            due_b[j] = rb[~down_a]
            b[j] = self.split[y[~down_a], 0]
        return ok

    def sound(self, ids: np.ndarray) -> np.ndarray:
        """Whether a token's own text merges into that token."""
        if not hasattr(self, "_sound"):
            self._sound = np.zeros(self.n, bool)
            for tokens in ([self.inner_tokens] if not self.suffix else [self.final_tokens]):
                words = list(tokens)
                for x, got in zip(words, self.merge_batch(words), strict=True):
                    self._sound[tokens[x]] = got == (tokens[x],)
            if self.suffix:
                for x, i in self.inner_tokens.items():
                    got = merge_symbols(self, [int(self.inner[c]) for c in x])
                    self._sound[i] = got == [i]
        return self._sound[ids]

    def speculate(self, words: list[bytes]) -> tuple[list[tuple[int, ...]], int]:
        """Token ids of each word; and how many words the check turned down."""
        guess = [self.propose(x) for x in words]
        n = np.fromiter(map(len, guess), np.int64, len(guess))
        flat = np.fromiter((y for x in guess for y in x), np.int32, int(n.sum()))
        word = np.repeat(np.arange(len(words)), n)
        good = np.ones(len(words), bool)
        good[word[~self.sound(flat)]] = False
        pair = np.flatnonzero(word[1:] == word[:-1])
        key = flat[pair].astype(np.int64) * self.n + flat[pair + 1]
        distinct, back = np.unique(key, return_inverse=True)
        ok = self.stand((distinct // self.n).astype(np.int32), (distinct % self.n).astype(np.int32))[back]
        good[word[pair[~ok]]] = False
        bad = np.flatnonzero(~good)
        out = [tuple(x) for x in guess]
        for i, ids in zip(bad.tolist(), self.merge_batch([words[i] for i in bad]), strict=True):
            out[i] = ids
        return out, len(bad)


def merge_symbols(v: Vocabulary, sym: list[int]) -> list[int]:
    """Exact merging of a list of symbols by a heap over a linked list; for long words and tests."""
    n = len(sym)
    sym, nxt, prv = list(sym), list(range(1, n + 1)), list(range(-1, n - 1))
    get = v.merges.get
    heap = [(x[0], i, sym[i], sym[i + 1]) for i in range(n - 1) if (x := get((sym[i], sym[i + 1])))]
    heapq.heapify(heap)
    while heap:
        _, i, a, b = heapq.heappop(heap)
        j = nxt[i]
        if sym[i] != a or j >= n or sym[j] != b:
            continue
        sym[i], sym[j] = get((a, b))[1], -1
        nxt[i] = k = nxt[j]
        if k < n:
            prv[k] = i
            if x := get((sym[i], sym[k])):
                heapq.heappush(heap, (x[0], i, sym[i], sym[k]))
        h = prv[i]
        if h >= 0 and (x := get((sym[h], sym[i]))):
            heapq.heappush(heap, (x[0], h, sym[h], sym[i]))
    return [x for x in sym if x >= 0]


def merge_by_heap(v: Vocabulary, word: bytes) -> list[int]:
    return merge_symbols(v, v.symbols(word).tolist())


def lowered(text: str) -> str:
    """NFC, then each code point's lower case by itself (so no rule for a final sigma)."""
    if not text.isascii():
        text = unicodedata.normalize("NFC", text)
        if "Σ" in text:
            return "".join(map(str.lower, text))
    return text.lower()


@lru_cache(4)
def vocabulary(path: str) -> Vocabulary:
    return Vocabulary(path)


def tokenizer_path(name: str) -> str:
    """Where a public vocabulary file lies; resolved on the worker that needs it."""
    from topicharvest import _tokenizer_assets

    return _tokenizer_assets.path(name)
