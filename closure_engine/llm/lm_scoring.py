"""Cross-entropy difference with two matched n-gram models (operator 4).

A target model is counted over trusted documents and a background model over all documents.
Both share one vocabulary (every word of the corpus, and one unknown word), one smoothing and one
list of bigrams (every one of the corpus), so their losses differ by the counts alone. A
document's score is the mean over its words of target loss minus background loss, in nats: low
scores are like the target.

The models are never in one place, so nothing in them is cut off, however large they are:

1. The texts are taken in chunks. Each chunk sends its distinct words and bigrams with their
   counts, packed by range of their hashes. Trusted documents send theirs in a pass of their own.
2. A range adds up all counts of its words and bigrams, and answers each chunk with the sums of
   what it sent, in the same order.
3. A second pass over the texts sends each chunk's words as places in those lists to where its
   answers are, and the losses are computed there.

What is sent grows with the input, and no task holds more than its range or a chunk. Words and
bigrams are known by 64-bit hashes. A chunk is known by a hash of its rows, so `docs` must give the
same rows in the same order when it is read twice, as stored tables do; else an error is raised
and `docs` should be written first.

With c for counts, N words and V different ones: unigram_b(w) = (c_b(w) + 1) / (N_b + V + 1), and
unigram_t(w) = (c_t(w) + m unigram_b(w)) / (N_t + m) with m = `prior` sqrt(V + 1). After a word v,
p(w|v) = (c(v,w) + `prior` unigram(w)) / (c(v) + `prior`); c(v) includes the ends of documents. The
first word of a document has its unigram.

Null or empty text: no words, and losses 0. Repeated rows are counted and scored one by one.
Without trusted documents there is no target: both losses are the background's and every
difference is 0. Empty table: empty result. Extra columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from ._text import blocks, column, grams, mix, words
from ._windows import join, pack, unpack
from ._work import materialise, shards
from .quality_rules import of_trusted, trusted_ids

#: Weight of the unigram in the bigram estimate, in counts.
PRIOR = 8.0
#: Words from which on a chunk is sent.
CHUNK = 1 << 19
_U = np.uint64


class Chunk:
    """Words of some documents: distinct words and bigrams, and each word's place among them."""

    def __init__(self, parts: list):
        ids, code, size, pair, opens = ([x[k] for x in parts] for k in range(5))
        self.ids = pa.concat_arrays(ids)
        self.size, opens = np.concatenate(size), np.concatenate(opens)
        code, pair = np.concatenate(code), np.concatenate(pair)
        #: of a word that opens a document, no bigram
        self.word, self.at, n_word = np.unique(code, return_inverse=True, return_counts=True)
        self.pair, at, n_pair = np.unique(pair, return_inverse=True, return_counts=True)
        self.pair_at = np.full(len(code), -1)
        self.pair_at[~opens] = at
        self.counts = n_word, n_pair
        own = self.ids.fill_null(-1).to_numpy(zero_copy_only=False)
        self.name = int(mix(np.array([_total(code), _total(self.size), _total(own.view(np.uint64)), len(own)], np.uint64)).sum(dtype=np.uint64).view(np.int64))


def _total(x: np.ndarray) -> int:
    """A hash of numbers in their order."""
    return int(mix(x.astype(np.uint64) ^ mix(np.arange(1, len(x) + 1, dtype=np.uint64))).sum(dtype=np.uint64))


def _chunks(batches, most: int):
    parts, held = [], 0
    for b in batches:
        for block in blocks(column(b, "_text")):
            w = words(block, lower=True)
            opens = np.zeros(len(w.row), bool)
            opens[w.first[:-1][np.diff(w.first) > 0]] = True
            at = w.windows(2)
            parts.append((b.column(0).slice(block.lo, block.hi - block.lo), w.code, np.diff(w.first), grams(w.code, 2)[at], opens))
            held += len(w.code) + block.hi - block.lo
            if held >= most:
                yield Chunk(parts)
                parts, held = [], 0
    if parts:
        yield Chunk(parts)


def _split(keys: np.ndarray, count: int) -> np.ndarray:
    """Where each of `count` equal ranges of all hashes starts in the sorted keys."""
    return np.append(np.searchsorted(keys, np.array([(r << 64) // count for r in range(count)], np.uint64)), len(keys))


_BACKGROUND, _TARGET, _ASKED = range(3)  #: what a chunk's counts are for
_SENT = "r int, name long, use int, blob binary"


def _sent(docs: DataFrame, use: int, count: int, chunk: int) -> DataFrame:
    """Counts of each chunk by range. Counts that are asked for only are 0."""

    def work(batches):
        for c in _chunks(batches, chunk):
            one, two = _split(c.word, count), _split(c.pair, count)
            n = [np.zeros_like(x) if use == _ASKED else x for x in c.counts]
            out = []
            for r in np.flatnonzero(np.diff(one) + np.diff(two)).tolist():
                a, b = slice(one[r], one[r + 1]), slice(two[r], two[r + 1])
                out.append((r, pack(np.diff(c.word[a], prepend=_U(0)), n[0][a], np.diff(c.pair[b], prepend=_U(0)), n[1][b])))
            if out:
                yield pa.RecordBatch.from_arrays([pa.array([r for r, _ in out], pa.int32()), pa.array([c.name] * len(out), pa.int64()), pa.array([use] * len(out), pa.int32()), pa.array([x for _, x in out], pa.binary())], ["r", "name", "use", "blob"])

    return docs.mapInArrow(work, _SENT)


def _summed(parts: list) -> tuple[np.ndarray, np.ndarray]:
    """Distinct keys of (key, count, use) and their two sums, background and target."""
    key, n, use = join(parts) if parts else (np.zeros(0, np.uint64), np.zeros(0, np.int64), np.zeros(0, np.int64))
    order = np.argsort(key, kind="stable")
    key = key[order]
    first = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]])) if len(key) else np.zeros(0, np.int64)
    out = np.zeros((len(first), 2), np.int64)
    for k in range(2):
        out[:, k] = np.add.reduceat(np.where(use[order] == k, n[order], 0), first) if len(first) else 0
    return key[first], out


def _answers(sent: DataFrame, count: int) -> DataFrame:
    """What ranges add up: for each chunk that is scored its sums, and in a row without name the
    totals (words of either model and different words)."""

    def work(batches):
        asks, word, pair = [], [], []
        for b in batches:
            for r, name, use, raw in zip(*(b.column(i).to_pylist() for i in range(4)), strict=True):
                gaps, n, gaps2, n2 = unpack(raw)
                own = np.cumsum(gaps), np.cumsum(gaps2)
                k = _TARGET if use == _TARGET else _BACKGROUND
                word.append([own[0], n, np.full(len(n), k)])
                pair.append([own[1], n2, np.full(len(n2), k)])
                if use != _TARGET and name is not None:
                    asks.append((r, name, *own))
        if not word:
            return
        (word, n), (pair, n2) = _summed(word), _summed(pair)
        yield pa.RecordBatch.from_arrays([pa.array([0], pa.int32()), pa.array([None], pa.int64()), pa.array([pack(np.append(n.sum(axis=0), (n[:, 0] > 0).sum()))], pa.binary())], ["r", "name", "blob"])
        for r, name, a, b in asks:
            x, y = n[np.searchsorted(word, a)], n2[np.searchsorted(pair, b)]
            yield pa.RecordBatch.from_arrays([pa.array([r], pa.int32()), pa.array([name]), pa.array([pack(x[:, 0].copy(), x[:, 1].copy(), y[:, 0].copy(), y[:, 1].copy())], pa.binary())], ["r", "name", "blob"])

    return sent.repartitionById(count, F.col("r")).mapInArrow(work, "r int, name long, blob binary")


def losses(at: np.ndarray, pair_at: np.ndarray, word: np.ndarray, pair: np.ndarray, total: np.ndarray, different: int, prior: float = PRIOR) -> np.ndarray:
    """-log p of each word under each model (column 0: background). `at` and `pair_at` are the
    words' places in the counts `word` and `pair`; -1 for the first word of a document."""
    low = (word[:, 0] + 1) / (total[0] + different + 1)
    mass = prior * np.sqrt(different + 1)
    unigram = np.column_stack([low, (word[:, 1] + mass * low) / (total[1] + mass)])
    p = unigram[at]
    then = np.flatnonzero(pair_at >= 0)
    p[then] = (pair[pair_at[then]] + prior * p[then]) / (word[at[then - 1]] + prior)
    if not total[1]:
        p[:, 1] = p[:, 0]
    return -np.log(p)


def _scored(docs: DataFrame, answers: DataFrame, total: np.ndarray, different: int, count: int, chunk: int, prior: float) -> DataFrame:
    def send(batches):
        for c in _chunks(batches, chunk):
            blob = pack(c.size, c.at.astype(np.uint32), (c.pair_at + 1).astype(np.uint32), np.array([len(c.word), len(c.pair)]), c.ids.fill_null(0).to_numpy(zero_copy_only=False), c.ids.is_null().to_numpy(zero_copy_only=False).astype(np.uint8))
            yield pa.RecordBatch.from_arrays([pa.array([-1], pa.int32()), pa.array([c.name]), pa.array([blob], pa.binary())], ["r", "name", "blob"])

    def work(batches):
        known: dict[int, dict[int, bytes]] = {}
        for b in batches:
            for r, name, raw in zip(*(b.column(i).to_pylist() for i in range(3)), strict=True):
                if r >= 0:  # answers come first
                    known.setdefault(name, {})[r] = raw
                    continue
                size, at, pair_at, expected, ids, null = unpack(raw)
                own = [unpack(x) for _, x in sorted(known.get(name, {}).items())]
                one, one_t, two, two_t = join(own) if own else [np.zeros(0, np.int64)] * 4
                if [len(one), len(two)] != expected.tolist():
                    raise RuntimeError("documents came in other chunks when read again; write them to a table first")
                found = losses(at.astype(np.int64), pair_at.astype(np.int64) - 1, np.column_stack([one, one_t]), np.column_stack([two, two_t]), total, different, prior)
                row = np.repeat(np.arange(len(size)), size)
                background, target = (np.bincount(row, weights=found[:, k], minlength=len(size)) / np.maximum(size, 1) for k in range(2))
                yield pa.RecordBatch.from_arrays([pa.array(ids, mask=null.astype(bool)), *map(pa.array, (size, target, background, target - background))], ["doc_id", "n_words", "target_loss", "background_loss", "difference"])

    both = answers.where("name is not null").unionByName(docs.mapInArrow(send, "r int, name long, blob binary"))
    dealt = both.withColumn("part", F.pmod(F.xxhash64("name"), F.lit(count)).cast("int")).repartitionById(count, F.col("part"))
    ordered = dealt.sortWithinPartitions(F.col("r") < 0).select("r", "name", "blob")
    return ordered.mapInArrow(work, "doc_id long, n_words long, target_loss double, background_loss double, difference double")


def difference(docs: DataFrame, targets: DataFrame, corpus: DataFrame | None = None, prior: float = PRIOR, id_col: str = "doc_id", text_col: str = "text", chunk: int = CHUNK) -> DataFrame:
    """doc_id, n_words, target_loss, background_loss (both per word) and their difference for every
    row of `docs`. `targets` holds the trusted ids `i`. The models are counted over `corpus`
    (with the same columns), or over `docs` themselves."""
    named = lambda df: df.select(F.col(id_col).cast("long").alias("_id"), F.col(text_col).alias("_text"))
    count, own = shards(docs.sparkSession), named(docs)
    counted = own if corpus is None else named(corpus)
    sent = _sent(of_trusted(counted, targets), _TARGET, count, chunk)
    sent = sent.unionByName(_sent(own, _BACKGROUND if corpus is None else _ASKED, count, chunk))
    if corpus is not None:
        sent = sent.unionByName(_sent(counted, _BACKGROUND, count, chunk).withColumn("name", F.lit(None).cast("long")))
    answers = materialise(_answers(sent, count), "answers")
    totals = [unpack(r.blob)[0] for r in answers.where("name is null").select("blob").toLocalIterator()]  # one for each range
    total = np.sum(totals, axis=0) if totals else np.zeros(3, np.int64)
    return _scored(own, answers, total[:2], int(total[2]), count, chunk, prior)


def score_corpus(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """Counts and scores all documents, with the trusted ones (quality 1) as target."""
    return difference(docs, trusted_ids(labels))
