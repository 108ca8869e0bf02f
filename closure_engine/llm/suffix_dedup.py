"""Exact substring removal with an enhanced suffix array (operator 6).

Every byte that lies in a repeated string of `least` bytes is removed, all occurrences
included. Repeats are found in shards of content that may repeat (see `_windows`). A shard
sorts the suffixes of its distinct contents, takes the common prefix of neighbours, and scans these
lengths with a stack: that walks the tree of common-prefix intervals. An interval whose suffixes
have different bytes before them cannot be extended to the left, so it is a maximal repeat, and
all its occurrences are reported, not just neighbours. Equal suffixes are one leaf of the tree with
their number; a leaf that opens a content of several occurrences is a maximal repeat by itself.

Null text: empty. Matches never cross documents; they may overlap. Documents of fewer bytes
than `least` are kept whole. Rows that repeat are occurrences of each other, whatever their
ids. Empty table: empty result. Extra columns are ignored.
"""

from __future__ import annotations

import hashlib
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from ._text import covered
from ._windows import Contents, Spec, applied, named, ragged, repeats

LEAST = 200


@dataclass
class SuffixArray:
    """Suffixes of several contents (never beyond their own content) that have `least` bytes."""

    at: np.ndarray  #: places of the suffixes in the text, sorted
    lcp: np.ndarray  #: common prefix with the suffix before
    before: np.ndarray  #: byte before each suffix; a number of its own, below 0, where a content starts


def suffix_array(text: np.ndarray, size: np.ndarray, least: int) -> SuffixArray:
    size = size.astype(np.int64)
    start = np.cumsum(size) - size
    many = np.maximum(size - least + 1, 0)
    at = ragged(start, many)
    if not len(at):
        return SuffixArray(at, at, at)
    ends = np.repeat(start + size, many)
    before = np.where(at > np.repeat(start, many), text[np.maximum(at - 1, 0)].astype(np.int64), -1 - at)
    width = -(-int(size.max()) // 8) * 8
    table = np.lib.stride_tricks.sliding_window_view(np.concatenate([text, np.zeros(width, np.uint8)]), width)[at]
    length = ends - at
    table[np.arange(width) >= length[:, None]] = 0
    order = _sorted(table)
    table, at, length, before = table[order], at[order], length[order], before[order]
    words = table.view(">u8")
    differ = words[1:] != words[:-1]
    word = np.where(differ.any(axis=1), differ.argmax(axis=1), width // 8)
    lcp = word * 8
    part = np.flatnonzero(word < width // 8)
    a, z = words[1:][part, word[part]].astype(np.uint64), words[:-1][part, word[part]].astype(np.uint64)
    bytes_ = (a ^ z).astype(">u8").view(np.uint8).reshape(-1, 8)
    lcp[part] += (bytes_ != 0).argmax(axis=1)
    lcp = np.minimum(lcp, np.minimum(length[1:], length[:-1]))
    return SuffixArray(at, np.concatenate([[0], lcp]), before)


def _sorted(table: np.ndarray) -> np.ndarray:
    """Order of the rows as byte strings. Rows are ranked by eight bytes at a time, and only rows
    that still tie are looked at again."""
    words = table.view(">u8")
    order = np.argsort(words[:, 0].astype(np.uint64), kind="stable")
    group = np.zeros(len(order), np.int64)  # of each place in order: where its ties start
    value = words[order, 0]
    new = np.concatenate([[True], value[1:] != value[:-1]])
    group = np.maximum.accumulate(np.where(new, np.arange(len(order)), 0))
    for k in range(1, words.shape[1]):
        size = np.diff(np.append(np.flatnonzero(new), len(order)))
        tied = np.repeat(size > 1, size)
        where = np.flatnonzero(tied)
        if not len(where):
            break
        value = words[order[where], k].astype(np.uint64)
        again = np.lexsort((value, group[where]))
        order[where] = order[where][again]
        value, owner = value[again], group[where]
        fresh = np.concatenate([[True], (value[1:] != value[:-1]) | (owner[1:] != owner[:-1])])
        new[where] |= fresh
        group = np.maximum.accumulate(np.where(new, np.arange(len(order)), 0))
    return order


def maximal_repeats(sa: SuffixArray, least: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(first, last, length): intervals of two or more sorted suffixes that are maximal repeats."""
    n = len(sa.at)
    if n < 2:
        z = np.zeros(0, np.int64)
        return z, z, z
    start = np.flatnonzero(sa.lcp < least)  # runs of suffixes that share `least` bytes
    stop = np.append(start[1:], n)
    low, high = np.minimum.reduceat(sa.before, start), np.maximum.reduceat(sa.before, start)
    alive = (stop - start > 1) & (low != high)
    start, stop = start[alive], stop[alive]
    pair = stop - start == 2
    first, last, length = [start[pair]], [stop[pair] - 1], [sa.lcp[start[pair] + 1]]
    more: list[tuple[int, int, int]] = []
    for a, z in zip(start[~pair].tolist(), stop[~pair].tolist(), strict=True):
        same = sa.lcp[a + 1 : z]
        if (same == same[0]).all():  # one interval
            more.append((a, z - 1, int(same[0])))
            continue
        stack = [(0, a)]
        for k, h in enumerate([*same.tolist(), 0], a + 1):
            left = k - 1
            while stack and stack[-1][0] > h:
                height, left = stack.pop()
                if height >= least:
                    more.append((left, k - 1, height))
            if not stack or stack[-1][0] < h:
                stack.append((h, left))
    if more:
        a, z, h = np.array(more, np.int64).T
        # left-extension diversity: how often the byte before changes, by prefix sums
        change = np.concatenate([[0], np.cumsum(sa.before[1:] != sa.before[:-1])])
        keep = change[z] > change[a]
        first.append(a[keep])
        last.append(z[keep])
        length.append(h[keep])
    return np.concatenate(first), np.concatenate(last), np.concatenate(length)


def _find(c: Contents, spec: Spec):
    sa = suffix_array(c.text, c.size, spec.size)
    first, last, length = maximal_repeats(sa, spec.size)
    start = np.cumsum(c.size) - c.size
    leaf = np.flatnonzero((sa.before < 0) & (c.many[np.searchsorted(start, sa.at, "right") - 1] > 1))
    whole = c.size[np.searchsorted(start, sa.at[leaf])]
    many = last - first + 1
    at, length = np.concatenate([sa.at[ragged(first, many)], sa.at[leaf]]), np.concatenate([np.repeat(length, many), whole])
    gone = covered(len(c.text), at, at + length)
    opens = np.zeros(len(gone) + 1, bool)
    opens[start] = opens[-1] = True
    edge = np.diff(gone.astype(np.int8), prepend=0, append=0)
    inner = gone & np.concatenate([[False], gone[:-1]]) & opens[:-1]  # a run that goes on in the next content
    a, z = np.flatnonzero((edge[:-1] == 1) | inner), np.flatnonzero((edge == -1) | np.append(inner, False))
    which = np.searchsorted(start, a, "right") - 1
    return which, a - start[which], z - start[which], None


def spec(least: int = LEAST) -> Spec:
    return Spec(least, max(1, least // 2), 8, False, False)


def remove_repeats(docs: DataFrame, least: int = LEAST, id_col: str = "doc_id", text_col: str = "text", with_text: bool = True) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256 and, if asked for, the kept bytes."""
    own = named(docs, id_col, text_col)

    def result(block, ids, marked):
        rows, kept = [], []
        for i in range(block.hi - block.lo):
            raw = block.data[block.off[i] : block.off[i + 1]]
            start, stop = marked(i)
            if len(start):
                gone = covered(len(raw), start, stop)
                kept.append(raw[~gone].tobytes())
                rows.append((len(raw), int(gone.sum()), int(gone[0]) + int((gone[1:] & ~gone[:-1]).sum())))
            else:
                kept.append(raw.tobytes())
                rows.append((len(raw), 0, 0))
        digest = [hashlib.sha256(x).hexdigest() for x in kept]
        numbers = np.array(rows, np.int64).reshape(-1, 3)
        out = [ids, *[pa.array(numbers[:, k].copy()) for k in range(3)], pa.array(digest, pa.string())]
        return pa.RecordBatch.from_arrays(out + [pa.array(kept, pa.binary())] * with_text, ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", "kept"][: len(out) + with_text])

    schema = "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string" + ", kept binary" * with_text
    return applied(own, repeats(own, spec(least), _find), result, schema)
