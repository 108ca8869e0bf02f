"""Substring dedup against earlier documents with FM-indexes (operator 9).

Every word is removed that lies in a window of `window` words whose sequence also starts in a
document of a smaller id. A shard (see `_windows`) indexes its distinct contents: suffixes sorted by
their first words, the words before them as a wavelet matrix of packed bits with block counts,
and the least document of every run of suffixes by a table of range minima. The contents of the
documents are then streamed against it. Backward search takes all their places a word at a time
and gives the matching statistics: for each place, the words of the longest match that ends there
and also occurs in an earlier document. Where they reach the threshold `window`, that interval is
reported, with the least document in which it occurs.

Null text: no words. Null ids count as larger than all others. Rows with equal ids do not remove
each other's words. Texts with fewer words than `window` are kept whole. Empty table: empty
result. Extra columns are ignored.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from ._text import covered, words
from ._windows import NULL_ID, Contents, Spec, applied, named, ragged, repeats

WINDOW = 13
_U = np.uint64


class WaveletMatrix:
    """Rank over a sequence of symbols: one row of packed bits for each bit of a symbol."""

    def __init__(self, symbols: np.ndarray):
        self.levels = max(1, int(symbols.max(initial=0)).bit_length())
        self.bits, self.ones, self.zeros = [], [], []
        for level in range(self.levels - 1, -1, -1):
            bit = (symbols >> level) & 1
            packed = np.packbits(bit.astype(np.uint8), bitorder="little")
            packed = np.concatenate([packed, np.zeros(-len(packed) % 8 + 8, np.uint8)]).view(np.uint64)
            self.bits.append(packed)
            self.ones.append(np.concatenate([[0], np.cumsum(np.bitwise_count(packed).astype(np.int64))]))
            self.zeros.append(int(len(bit) - bit.sum()))
            symbols = np.concatenate([symbols[bit == 0], symbols[bit == 1]])

    def move(self, symbol: np.ndarray, place: np.ndarray) -> np.ndarray:
        """Where the rank of each symbol before each place stands after the last level."""
        for k, level in enumerate(range(self.levels - 1, -1, -1)):
            word = place >> 6
            ones = self.ones[k][word] + np.bitwise_count(self.bits[k][word] & ((_U(1) << (place & 63).astype(np.uint64)) - _U(1)))
            place = np.where((symbol >> level) & 1, self.zeros[k] + ones, place - ones)
        return place


class FMIndex:
    """Index of contents that stand one after the other; a match never crosses them. Suffixes
    are sorted by `depth` words, which serves patterns of fewer words. `owner` is the least
    document of each content."""

    def __init__(self, text: np.ndarray, size: np.ndarray, depth: int, owner: np.ndarray | None = None):
        self.alphabet, dense = np.unique(text, return_inverse=True)
        # symbol 0 ends a content
        symbols = np.zeros(len(text) + len(size), np.int64)
        symbols[np.arange(len(text)) + np.repeat(np.arange(len(size)), size)] = dense + 1
        n, rank, h = len(symbols), symbols, 1
        while h < depth:
            ahead = np.concatenate([rank[h:], np.full(min(h, n), -1)])[:n]
            pair = rank * (int(rank.max(initial=0)) + 2) + ahead + 1
            rank = np.unique(pair, return_inverse=True)[1]
            h *= 2
        suffix = np.argsort(rank, kind="stable")
        self.length = n
        self.before = WaveletMatrix(symbols[suffix - 1])
        self.first = np.concatenate([[0], np.cumsum(np.bincount(symbols, minlength=len(self.alphabet) + 1))])
        every = np.arange(len(self.alphabet) + 1)
        self.zero = self.before.move(every, np.zeros(len(every), np.int64))
        owner = np.zeros(len(size), np.int64) if owner is None else owner
        self.minima = [np.repeat(owner, size + 1)[suffix]]  # of 1, 2, 4 .. suffixes from each on
        while 2 << (len(self.minima) - 1) <= n:
            half = 1 << (len(self.minima) - 1)
            self.minima.append(np.minimum(self.minima[-1][:-half], self.minima[-1][half:]))

    def extend(self, symbol: np.ndarray, lo: np.ndarray, hi: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The intervals of symbol + pattern, from those of the patterns."""
        base = self.first[symbol] - self.zero[symbol]
        return base + self.before.move(symbol, lo), base + self.before.move(symbol, hi)

    def least(self, lo: np.ndarray, hi: np.ndarray) -> np.ndarray:
        """The least document of each interval that is not empty."""
        out = np.zeros(len(lo), np.int64)
        level = np.frexp((hi - lo).astype(float))[1] - 1
        for k in np.unique(level).tolist():
            own = level == k
            out[own] = np.minimum(self.minima[k][lo[own]], self.minima[k][hi[own] - (1 << k)])
        return out

    def matching_statistics(self, pattern: np.ndarray, room: np.ndarray, below: np.ndarray, limit: int) -> tuple[np.ndarray, np.ndarray]:
        """For each place of the streamed pattern: words of the longest match that ends there,
        `limit` at most, and the least document in which it occurs. A match has `room` words at
        most and must occur in a document under `below`. All places go back a word at a time."""
        at = np.minimum(np.searchsorted(self.alphabet, pattern), max(0, len(self.alphabet) - 1))
        symbol = np.where(self.alphabet[at] == pattern, at + 1, 0) if len(self.alphabet) else np.zeros(len(pattern), np.int64)
        length, least = np.zeros(len(pattern), np.int64), np.full(len(pattern), NULL_ID)
        live, lo, hi = np.arange(len(pattern)), np.zeros(len(pattern), np.int64), np.full(len(pattern), self.length)
        for k in range(limit):
            own = (room[live] > k) & (symbol[live - k] > 0)
            live, lo, hi = live[own], lo[own], hi[own]
            lo, hi = self.extend(symbol[live - k], lo, hi)
            own = np.flatnonzero(lo < hi)
            low = self.least(lo[own], hi[own])
            under = low < below[live[own]]
            own, low = own[under], low[under]
            live, lo, hi = live[own], lo[own], hi[own]
            length[live], least[live] = k + 1, low
            if not len(live):
                break
        return length, least


def _find(c: Contents, spec: Spec):
    index = FMIndex(c.text, c.size, spec.size + 1, c.least)
    which = np.repeat(np.arange(len(c.size)), c.size)
    place = ragged(np.zeros(len(c.size), np.int64), c.size)
    length, floor = index.matching_statistics(c.text, place + 1, c.most[which], spec.size)
    hit = np.flatnonzero(length >= spec.size)
    which, end, floor = which[hit], place[hit] + 1, floor[hit]
    # intervals that follow each other and have one floor are one
    new = np.ones(len(hit), bool)
    new[1:] = (which[1:] != which[:-1]) | (end[1:] != end[:-1] + 1) | (floor[1:] != floor[:-1])
    first = np.flatnonzero(new)
    last = np.append(first[1:], len(hit))[: len(first)] - 1
    return which[first], end[first] - spec.size, end[last], floor[first]


def spec(window: int = WINDOW) -> Spec:
    return Spec(window, max(1, window * 2 // 5), 1, True, True)


def remove_earlier(docs: DataFrame, window: int = WINDOW, id_col: str = "doc_id", text_col: str = "text", with_text: bool = True) -> DataFrame:
    """doc_id, n_words, n_removed, kept_sha256 and, if asked for, the kept words, joined by one space."""
    own = named(docs, id_col, text_col)

    def result(block, ids, marked):
        w, rows, kept = words(block), [], []
        n = np.diff(w.first)
        for i in range(len(n)):
            start, stop = marked(i)
            raw = block.text(i).split()
            gone = covered(int(n[i]), start, stop) if len(start) else None
            rows.append((len(raw), 0 if gone is None else int(gone.sum())))
            kept.append(b" ".join(raw if gone is None else [raw[k] for k in np.flatnonzero(~gone).tolist()]))
        digest = [hashlib.sha256(x).hexdigest() for x in kept]
        numbers = np.array(rows, np.int64).reshape(-1, 2)
        out = [ids, *[pa.array(numbers[:, k].copy()) for k in range(2)], pa.array(digest, pa.string())]
        return pa.RecordBatch.from_arrays(out + [pa.array(kept, pa.binary()).cast(pa.string())] * with_text, ["doc_id", "n_words", "n_removed", "kept_sha256", "kept"][: len(out) + with_text])

    schema = "doc_id long, n_words long, n_removed long, kept_sha256 string" + ", kept string" * with_text
    return applied(own, repeats(own, spec(window), _find), result, schema)
