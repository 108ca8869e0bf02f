"""Vectorised words and hashes over Arrow text batches.

A *block* is a run of rows whose texts have about `BLOCK_BYTES` bytes together (one text at
least, however long), as one array of UTF-8 bytes with row offsets. Words are maximal runs of
bytes other than the six ASCII white-space bytes, so they never cross rows. Null texts are
empty. Hashes have 64 bits and are the same in every process.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

BLOCK_BYTES = 1 << 20

_SPACE = np.zeros(256, bool)
_SPACE[[0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D]] = True
_WORD_BYTE = ~_SPACE
_LETTER = _WORD_BYTE.copy()
_LETTER[[b for b in range(128) if not chr(b).isalnum()]] = False
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_U = np.uint64
_BASE = 0x9E3779B97F4A7C15 | 1
_INVERSE = pow(_BASE, -1, 1 << 64)


def mix(x: np.ndarray) -> np.ndarray:
    """Bijective finaliser: every input bit reaches every output bit."""
    x = x ^ (x >> _U(30))
    x = x * _U(0xBF58476D1CE4E5B9)
    x ^= x >> _U(27)
    x *= _U(0x94D049BB133111EB)
    x ^= x >> _U(31)
    return x


_BYTE_CODE = mix(np.arange(1, 257, dtype=np.uint64) * _U(0xD1342543DE82EF95))
_powers: dict[int, np.ndarray] = {}


def powers(base: int, n: int) -> np.ndarray:
    """The first n powers of an odd base modulo 2**64 (kept and grown by doubling)."""
    have = _powers.get(base)
    if have is None or len(have) < n:
        size = 1 << max(10, int(n - 1).bit_length())
        have = np.ones(size, np.uint64)
        with np.errstate(over="ignore"):
            np.multiply.accumulate(np.concatenate([[_U(1)], np.full(size - 1, base, np.uint64)]), out=have)
        _powers[base] = have
    return have[:n]


def rolling(codes: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """Hash of codes[start:end] for each pair: a difference of prefix sums, moved to power 0."""
    total = np.zeros(len(codes) + 1, np.uint64)
    np.cumsum(codes * powers(_BASE, len(codes)), out=total[1:])
    return mix((total[ends] - total[starts]) * powers(_INVERSE, len(codes) + 1)[starts] + (ends - starts).astype(np.uint64))


def grams(codes: np.ndarray, n: int) -> np.ndarray:
    """Hash of every n consecutive codes (of the whole array; mask those that cross rows)."""
    if len(codes) < n:
        return np.zeros(0, np.uint64)
    if n > 8:
        i = np.arange(len(codes) - n + 1)
        return rolling(codes, i, i + n)
    out = np.zeros(len(codes) - n + 1, np.uint64)
    for k in range(n):
        out = out * _U(_BASE) + codes[k : k + len(out)]
    return mix(out)


@dataclass
class Block:
    lo: int  #: first row in the Arrow batch
    hi: int
    data: np.ndarray  #: uint8
    off: np.ndarray  #: int64, hi - lo + 1

    def text(self, i: int) -> bytes:
        return self.data[self.off[i] : self.off[i + 1]].tobytes()


@dataclass
class Words:
    start: np.ndarray  #: byte positions in the block
    end: np.ndarray
    row: np.ndarray  #: row of each word, from 0 in the block
    first: np.ndarray  #: index of each row's first word, and one more
    code: np.ndarray  #: 64-bit hash of each word

    def windows(self, n: int) -> np.ndarray:
        """Indices of the words at which n consecutive words of one row start."""
        if len(self.row) < n:
            return np.zeros(0, np.int64)
        return np.flatnonzero(self.row[: len(self.row) - n + 1] == self.row[n - 1 :])


def column(batch: pa.RecordBatch, name: str) -> pa.Array:
    """A text column with nulls made empty, with 64-bit offsets."""
    found = batch.column(batch.schema.get_field_index(name))
    return pc.fill_null(found.cast(pa.large_string()), "")


def blocks(texts: pa.Array, limit: int = BLOCK_BYTES) -> Iterator[Block]:
    n = len(texts)
    if not n:
        return
    bufs = texts.buffers()
    off = np.frombuffer(bufs[1], np.int64)[texts.offset : texts.offset + n + 1]
    data = np.frombuffer(bufs[2], np.uint8) if bufs[2] is not None else np.zeros(0, np.uint8)
    lo = 0
    while lo < n:
        hi = max(lo + 1, int(np.searchsorted(off, off[lo] + limit, "right")) - 1)
        hi = min(hi, n)
        yield Block(lo, hi, data[off[lo] : off[hi]], off[lo : hi + 1] - off[lo])
        lo = hi


def words(block: Block, lower: bool = False, letters: bool = False) -> Words:
    """Words of a block; with `lower`, A-Z count as a-z; with `letters`, words are runs of
    ASCII letters, digits and other scripts' bytes, so punctuation is left out."""
    data, off = (_LOWER[block.data] if lower else block.data), block.off
    inside = (_LETTER if letters else _WORD_BYTE)[data]
    edge = off[1:-1]
    before = np.empty(len(inside), bool)
    before[:1] = False
    before[1:] = inside[:-1]
    before[edge[edge < len(inside)]] = False
    start = np.flatnonzero(inside & ~before)
    after = np.empty(len(inside), bool)
    after[-1:] = False
    after[:-1] = inside[1:]
    after[edge[edge > 0] - 1] = False
    end = np.flatnonzero(inside & ~after) + 1
    first = np.searchsorted(start, off)
    row = np.repeat(np.arange(len(off) - 1), np.diff(first))
    return Words(start, end, row, first, rolling(_BYTE_CODE[data], start, end))


def byte_codes(data: np.ndarray) -> np.ndarray:
    return _BYTE_CODE[data]


def covered(n: int, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """Which of n places lie in one of the half-open intervals at least."""
    step = np.bincount(starts, minlength=n + 1)[: n + 1].astype(np.int64)
    step -= np.bincount(ends, minlength=n + 1)[: n + 1]
    return np.cumsum(step)[:n] > 0


def repeated(keys: np.ndarray) -> np.ndarray:
    """Whether each key occurs twice or more among all of them."""
    if not len(keys):
        return np.zeros(0, bool)
    order = np.argsort(keys)
    ranked = keys[order]
    same = ranked[1:] == ranked[:-1]
    out = np.zeros(len(keys), bool)
    out[order[1:][same]] = True
    out[order[:-1][same]] = True
    return out


def sums(values: np.ndarray, first: np.ndarray) -> np.ndarray:
    """Sum of values[first[i]:first[i+1]] for each i."""
    total = np.concatenate([np.zeros(1, values.dtype if values.dtype != bool else np.int64), np.cumsum(values)])
    return total[first[1:]] - total[first[:-1]]
