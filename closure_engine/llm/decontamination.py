"""Benchmark decontamination: n-gram seeds, then Smith-Waterman alignment (operator 3).

The test items are few beside the corpus: they are taken in blocks of at most `block_words`
words, each of which is sent to the executors and met by every document in one pass. Every
n-gram of an item is a seed, however many documents hold it, so an edited copy of an item that
leaked often is found too. The words around a seed are aligned with the item unless too few of
them occur in it: an alignment has at most as many equal words, so none is lost by that.

An alignment gives `MATCH` for an equal word and takes `MISS` for another word or a gap; its
score over that of the whole item is the similarity. Words are runs of letters and digits,
without case. A document whose similarity with an item reaches `threshold` is contaminated.

Null or empty texts have no words and no hits; items without words are never met. Items that
tie are all reported, in order of similarity and item. Repeated rows are judged one by one, and
repeated items count once each. Empty tables: no hits. Extra columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from ._text import Block, blocks, column, grams, words

SEED_WORDS = 4
MATCH, MISS = 2, 1
THRESHOLD = 0.45
BLOCK_WORDS = 1_000_000
_FILTER_BITS = 21


@dataclass
class Items:
    ids: list[int]
    codes: list[np.ndarray]  #: word hashes of each item
    gram: np.ndarray  #: sorted distinct hashes of the items' n-grams
    size: np.ndarray  #: words in each
    place: np.ndarray  #: rows (index in gram, item, offset), sorted by the first
    first: np.ndarray  #: where each gram's rows start
    hint: np.ndarray  #: which low bits occur

    def found(self, codes: np.ndarray, row: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(word index, gram index) of every occurrence in the given words."""
        at, which = [], []
        for n in np.unique(self.size).tolist():
            if len(codes) < n:
                continue
            g = grams(codes, n)
            i = np.flatnonzero(self.hint[(g & np.uint64((1 << _FILTER_BITS) - 1)).astype(np.int64)] & (row[: len(g)] == row[n - 1 :]))
            k = np.minimum(np.searchsorted(self.gram, g[i]), len(self.gram) - 1)
            hit = (self.gram[k] == g[i]) & (self.size[k] == n)
            at.append(i[hit])
            which.append(k[hit])
        if not at:
            return np.zeros(0, np.int64), np.zeros(0, np.int64)
        return np.concatenate(at), np.concatenate(which)


def index(ids: list[int], texts: list[str | None], n: int = SEED_WORDS) -> Items:
    codes, gram, size, place = [], [], [], []
    for k, text in enumerate(texts):
        raw = np.frombuffer((text or "").encode(), np.uint8)
        own = words(Block(0, 1, raw, np.array([0, len(raw)])), lower=True, letters=True).code
        codes.append(own)
        m = min(n, len(own))
        if m:
            g = grams(own, m)
            gram.append(g)
            size.append(np.full(len(g), m))
            place.append(np.column_stack([np.full(len(g), k), np.arange(len(g))]))
    if not gram:
        return Items(ids, codes, np.zeros(0, np.uint64), np.zeros(0, np.int64), np.zeros((0, 3), np.int64), np.zeros(1, np.int64), np.zeros(1 << _FILTER_BITS, bool))
    flat, sizes, places = np.concatenate(gram), np.concatenate(size), np.concatenate(place)
    distinct, start, back = np.unique(flat, return_index=True, return_inverse=True)
    rows = np.column_stack([back, places])
    rows = rows[np.argsort(back, kind="stable")]
    hint = np.zeros(1 << _FILTER_BITS, bool)
    hint[(distinct & np.uint64((1 << _FILTER_BITS) - 1)).astype(np.int64)] = True
    return Items(ids, codes, distinct, sizes[start], rows, np.searchsorted(rows[:, 0], np.arange(len(distinct) + 1)), hint)


def align(item: np.ndarray, windows: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Smith-Waterman of one item with many windows (rows; 0 is padding): the best score of each
    and the word of the window at which it ends. A row of the table at a time, all windows at
    once; gaps along a row are a running maximum."""
    n, width = windows.shape
    slope = np.arange(width + 1, dtype=np.int32) * MISS
    above = np.zeros((n, width + 1), np.int32)
    best, end = np.zeros(n, np.int32), np.zeros(n, np.int64)
    for word in item:
        here = np.zeros_like(above)
        here[:, 1:] = np.maximum(above[:, :-1] + np.where(windows == word, MATCH, -MISS), above[:, 1:] - MISS)
        np.maximum(here, 0, out=here)
        here += slope
        np.maximum.accumulate(here, axis=1, out=here)
        here -= slope
        top = here.argmax(axis=1)
        score = here[np.arange(n), top]
        better = score > best
        best[better], end[better] = score[better], top[better]
        above = here
    return best, end


def _windows(own: Items, at: np.ndarray, which: np.ndarray, row: np.ndarray) -> Iterator[np.ndarray]:
    """Rows (document, item, first word, last word + 1) around hits that lie on near diagonals."""
    count = np.diff(own.first)[which]
    start = np.repeat(own.first[which], count) + np.arange(count.sum()) - np.repeat(np.cumsum(count) - count, count)
    item, offset, at = own.place[start, 1], own.place[start, 2], np.repeat(at, count)
    size = np.array([len(c) for c in own.codes])[item]
    diagonal = at - offset
    order = np.lexsort((diagonal, item, row[at]))
    item, diagonal, size, doc = item[order], diagonal[order], size[order], row[at][order]
    if not len(item):
        return np.zeros((0, 4), np.int64)
    new = np.concatenate([[True], (item[1:] != item[:-1]) | (doc[1:] != doc[:-1]) | (diagonal[1:] - diagonal[:-1] > size[1:])])
    first = np.flatnonzero(new)
    last = np.concatenate([first[1:], [len(new)]]) - 1
    slack = 4 + size[first] // 4
    return np.column_stack([doc[first], item[first], diagonal[first] - slack, diagonal[last] + size[first] + slack])


def hits(docs: DataFrame, benchmark: DataFrame, threshold: float = THRESHOLD, block_words: int = BLOCK_WORDS, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text: str = "text", n: int = SEED_WORDS) -> DataFrame:
    """doc_id, item_id, similarity, first_word, last_word (of letters and digits, from 0, end
    exclusive) for every place of a document that aligns with an item at `threshold` or more."""
    spark = docs.sparkSession
    own = docs.select(F.col(id_col).cast("long").alias("_id"), F.col(text_col).alias("_text"))
    schema = "doc_id long, item_id long, similarity double, first_word long, last_word long"
    out, held, total = spark.createDataFrame([], schema), [], 0

    def one(part):
        shared = spark.sparkContext.broadcast(index([r[0] for r in part], [r[1] for r in part], n))
        return own.mapInArrow(lambda batches: _search(batches, shared.value, threshold), schema)

    for r in benchmark.select(F.col(item_col).cast("long").alias("i"), F.col(item_text).alias("t")).orderBy("i", "t").toLocalIterator():
        held.append((r.i, r.t))
        total += len((r.t or "").split())
        if total >= block_words:
            out, held, total = out.unionByName(one(held)), [], 0
    return out.unionByName(one(held)) if held else out


def _search(batches, own: Items, threshold: float):
    for b in batches:
        ids = b.column(0)
        for block in blocks(column(b, "_text")):
            w = words(block, lower=True, letters=True)
            at, which = own.found(w.code, w.row)
            places = _windows(own, at, which, w.row)
            if not len(places):
                continue
            lo = np.maximum(places[:, 2], w.first[places[:, 0]])
            hi = np.minimum(places[:, 3], w.first[places[:, 0] + 1])
            rows = []
            for item in np.unique(places[:, 1]).tolist():
                mine = np.flatnonzero(places[:, 1] == item)
                mine = mine[np.argsort(hi[mine] - lo[mine], kind="stable")]
                step = max(1, 4_000_000 // int((hi - lo)[mine].max() + 1))
                for k in range(0, len(mine), step):
                    part = mine[k : k + step]
                    width = int((hi - lo)[part].max())
                    spot = lo[part, None] + np.arange(width)
                    inside = spot < hi[part, None]
                    windows = np.where(inside, w.code[np.minimum(spot, len(w.code) - 1)], np.uint64(0))
                    able = np.isin(windows, own.codes[item]).sum(axis=1) / len(own.codes[item]) >= threshold
                    part, windows = part[able], windows[able]
                    if not len(part):
                        continue
                    best, end = align(own.codes[item], windows)
                    share = best / (MATCH * len(own.codes[item]))
                    for p, s, e in zip(part[share >= threshold], share[share >= threshold], end[share >= threshold], strict=True):
                        doc = int(places[p, 0])
                        stop = int(lo[p] + e - w.first[doc])
                        rows.append((ids[block.lo + doc].as_py(), own.ids[item], float(s), max(int(lo[p] - w.first[doc]), stop - 2 * len(own.codes[item])), stop))
            if rows:
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), (pa.int64(), pa.int64(), pa.float64(), pa.int64(), pa.int64()), strict=True)], ["doc_id", "item_id", "similarity", "first_word", "last_word"])


def contaminated(docs: DataFrame, benchmark: DataFrame, **options) -> DataFrame:
    """doc_id, n_items, best_item, similarity of every contaminated document."""
    best = hits(docs, benchmark, **options).groupBy("doc_id", "item_id").agg(F.max("similarity").alias("similarity"))
    top = F.max_by("item_id", F.struct("similarity", -F.col("item_id")))
    return best.groupBy("doc_id").agg(F.count(F.lit(1)).alias("n_items"), top.alias("best_item"), F.max("similarity").alias("similarity"), F.array_join(F.sort_array(F.collect_list("item_id")), ",").alias("items"))


def clean(docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", **options) -> DataFrame:
    """`docs` without contaminated documents; rows with a null id stay."""
    bad = contaminated(docs, benchmark, id_col=id_col, **options).select(F.col("doc_id").alias("_bad"))
    return docs.join(bad, docs[id_col].cast("long") == F.col("_bad"), "left_anti")
