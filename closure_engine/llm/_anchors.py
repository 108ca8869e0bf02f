"""Content-chosen anchors of windows: equal windows have equal anchors.

A window is `size` consecutive codes of one row. It holds size - gram + 1 grams; its anchor is
the one of least order value, the first of equals. Equal windows choose the same gram at the
same place, so duplicates meet under the hash of their anchor. Consecutive windows share
anchors: an *entry* is an anchor with the run of windows that chose it.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np

from ._text import mix

_U = np.uint64
#: A text has fewer codes than 2**32 (Spark's strings end at 2 GB). Ranks that tie in their other
#: 32 bits are told apart by place, which is the same in equal windows.
_PLACE_BITS = _U(32)


@dataclass
class Entries:
    row: np.ndarray
    lo: np.ndarray  #: first window's start, in codes of the block
    hi: np.ndarray  #: last window's start
    at: np.ndarray  #: start of the anchor
    key: np.ndarray  #: hash of the anchor

    def take(self, which: np.ndarray) -> Entries:
        return Entries(*(x[which] for x in (self.row, self.lo, self.hi, self.at, self.key)))


def sliding_least(values: np.ndarray, width: int) -> np.ndarray:
    """Least of every `width` consecutive values, from block-wise running minima."""
    n = len(values)
    if n < width:
        return values[:0]
    padded = np.full(-(-n // width) * width, np.iinfo(np.uint64).max, np.uint64)
    padded[:n] = values
    table = padded.reshape(-1, width)
    ahead = np.minimum.accumulate(table, axis=1).ravel()
    behind = np.minimum.accumulate(table[:, ::-1], axis=1)[:, ::-1].ravel()
    return np.minimum(behind[: n - width + 1], ahead[width - 1 : n])


def entries(keys: np.ndarray, row: np.ndarray, size: int, gram: int, order: np.ndarray | None = None) -> Entries:
    """`keys`: hash of the gram at each code; `row`: each code's row. `order` may rank grams
    (less is chosen first); by default a mix of the key does."""
    width = size - gram + 1
    if len(row) < size:
        z = np.zeros(0, np.int64)
        return Entries(z, z, z, z, keys[:0])
    rank = mix(keys ^ _U(0xC2B2AE3D27D4EB4F)) if order is None else order
    place = np.arange(len(keys), dtype=np.uint64)
    least = sliding_least((rank >> _PLACE_BITS << _PLACE_BITS) | place, width)
    start = np.flatnonzero(row[: len(least)] == row[size - 1 :])
    chosen = (least[start] & _U((1 << 32) - 1)).astype(np.int64)
    if not len(start):
        z = np.zeros(0, np.int64)
        return Entries(z, z, z, z, keys[:0])
    new = np.flatnonzero(np.concatenate([[True], (chosen[1:] != chosen[:-1]) | (np.diff(start) != 1)]))
    last = np.append(new[1:], len(start)) - 1
    return Entries(row[start[new]], start[new], start[last], chosen[new], keys[chosen[new]])
