"""Toxicity by a classifier chain (operator 7).

One logistic model for each label, in a fixed order; a later model also sees the earlier labels'
probabilities. For training these are out-of-fold predictions, so that a later model meets the
same kind of error as at prediction. Features are hashed words of whole texts.

The models are fitted on the driver, on a bounded sample of labelled rows: at most `max_rows`,
those with the lowest hash of the id. Every document is scored. Null text: no words, so only
intercepts count. Null labels or ids are not used for training; a document that repeats is
scored each time. Without labelled rows of both classes a label's probability is its share (0
without rows) and nothing is rejected; nor where no threshold has half of its rejections right. Empty table: empty result. Extra columns are ignored.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from ._text import blocks, column, words

BITS = 20
FOLDS = 5
MAX_ROWS = 6_000
#: Share of out-of-fold rejections that must be right; labels from which no such model can be
#: fitted (very few, or noise) reject nothing.
PRECISION = 0.5
CHAIN = ("low_quality", "toxic")


@dataclass
class Rows:
    """Sparse rows: bucket and value of each entry, and where each row starts."""

    at: np.ndarray
    value: np.ndarray
    first: np.ndarray

    def __len__(self) -> int:
        return len(self.first) - 1

    def take(self, which: np.ndarray) -> Rows:
        size = np.diff(self.first)[which]
        first = np.concatenate([[0], np.cumsum(size)])
        at = np.arange(first[-1]) + np.repeat(self.first[which] - first[:-1], size)
        return Rows(self.at[at], self.value[at], first)

    def dot(self, weight: np.ndarray) -> np.ndarray:
        total = np.concatenate([[0.0], np.cumsum(weight[self.at] * self.value)])
        return total[self.first[1:]] - total[self.first[:-1]]


def features(block, bits: int = BITS) -> Rows:
    """Word counts over the square root of the number of words, in 2**bits buckets."""
    w = words(block, lower=True, letters=True)
    n = len(block.off) - 1
    key = (w.row.astype(np.uint64) << np.uint64(bits)) | (w.code >> np.uint64(64 - bits))
    key, count = np.unique(key, return_counts=True)
    row = (key >> np.uint64(bits)).astype(np.int64)
    size = np.diff(w.first)
    return Rows((key & np.uint64((1 << bits) - 1)).astype(np.int64), count / np.sqrt(size[row]), np.searchsorted(row, np.arange(n + 1)))


def _logistic(z: np.ndarray) -> np.ndarray:
    return 1.0 / (1.0 + np.exp(-np.clip(z, -35, 35)))


def screen(x: Rows, y: np.ndarray, size: int, least: int = 3, z: float = 5.0) -> np.ndarray:
    """Features of at least `least` rows whose rows differ from the mean class share by `z`
    standard deviations (with a correction for small counts)."""
    rows, mean = np.repeat(np.arange(len(x)), np.diff(x.first)), y.mean()
    seen, hits = np.bincount(x.at, minlength=size), np.bincount(x.at, weights=y[rows], minlength=size)
    gap = np.abs(hits - seen * mean) - 0.5
    return np.flatnonzero((seen >= least) & (gap >= z * np.sqrt(np.maximum(seen * mean * (1 - mean), 1e-12))))


def fit(x: Rows, extra: np.ndarray, y: np.ndarray, size: int, ridge: float, steps: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Ridge-penalised logistic regression by accelerated gradient steps, on the screened
    features: their numbers, their weights, and those of the columns of `extra` (the last of
    which is the intercept). Both classes weigh the same."""
    dense, mean = np.zeros(extra.shape[1]), y.mean()
    if not 0 < mean < 1:
        dense[-1] = np.clip(np.log((mean + 1e-9) / (1 - mean + 1e-9)), -20, 20)
        return np.zeros(0, np.int64), np.zeros(0), dense
    own = screen(x, y, size)
    index = np.full(size, -1)
    index[own] = np.arange(len(own))
    keep = index[x.at] >= 0
    total = np.concatenate([[0], np.cumsum(keep)])
    x = Rows(index[x.at[keep]], x.value[keep], total[x.first])
    rows, n = np.repeat(np.arange(len(x)), np.diff(x.first)), len(x)
    share = np.where(y > 0, 0.5 / mean, 0.5 / (1 - mean))
    reach = (np.bincount(rows, weights=np.abs(x.value), minlength=n) + np.abs(extra).sum(axis=1)) * share / (4 * n)
    bound = np.bincount(x.at, weights=np.abs(x.value) * reach[rows], minlength=len(own)) + ridge
    bound_dense = (np.abs(extra) * reach[:, None]).sum(axis=0) + 1e-6
    weight = np.zeros(len(own))
    w, d, a = weight, dense, 1.0
    for _ in range(steps):
        miss = (_logistic(x.dot(w) + extra @ d) - y) * share / n
        new = w - (np.bincount(x.at, weights=x.value * miss[rows], minlength=len(own)) + ridge * w) / bound
        new_dense = d - extra.T @ miss / bound_dense
        b = (1 + np.sqrt(1 + 4 * a * a)) / 2
        w, d = new + (a - 1) / b * (new - weight), new_dense + (a - 1) / b * (new_dense - dense)
        weight, dense, a = new, new_dense, b
    return own, weight, dense


def _full(at: np.ndarray, weight: np.ndarray, size: int) -> np.ndarray:
    out = np.zeros(size)
    out[at] = weight
    return out


@dataclass
class Chain:
    labels: tuple[str, ...]
    bits: int
    models: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = field(default_factory=list)  #: buckets, their weights, dense weights
    threshold: float = 1.1  #: on the last label; over 1 rejects nothing
    report: dict[str, float] = field(default_factory=dict)

    def predict(self, x: Rows) -> np.ndarray:
        """Probabilities, a column for each label."""
        out = np.ones((len(x), 0))
        for at, weight, dense in self.models:
            extra = np.column_stack([out, np.ones(len(x))])
            out = np.column_stack([out, _logistic(x.dot(_full(at, weight, 1 << self.bits)) + extra @ dense)])
        return out


def _cut(p: np.ndarray, y: np.ndarray, precision: float = PRECISION) -> float:
    """The threshold with the best F1 on out-of-fold probabilities, in the middle of its gap, of
    those at which `precision` is reached; over 1 where it never is."""
    if not 0 < y.sum() < len(y):
        return 1.1
    order = np.argsort(-p, kind="stable")
    hits, taken = np.cumsum(y[order]), np.arange(1, len(y) + 1)
    f1 = 2 * hits / (taken + y.sum())
    f1[hits < precision * taken] = -1
    f1[:-1][p[order][:-1] == p[order][1:]] = -1  # ties fall on one side
    k = int(np.argmax(f1))
    if f1[k] < 0:
        return 1.1
    return float((p[order][k] + (p[order][k + 1] if k + 1 < len(p) else 0.0)) / 2)


def train(x: Rows, y: np.ndarray, folds: np.ndarray, labels: tuple[str, ...] = CHAIN, bits: int = BITS, ridge: float = 2e-5, steps: int = 300) -> Chain:
    """y: a column of 0/1 for each label; folds: a fold number for each row."""
    chain, size = Chain(labels, bits), 1 << bits
    earlier = np.ones((len(x), 0))
    for k, label in enumerate(labels):
        extra = np.column_stack([earlier, np.ones(len(x))])
        out = np.zeros(len(x))
        for f in np.unique(folds):
            inside, held = np.flatnonzero(folds != f), np.flatnonzero(folds == f)
            if not len(inside):
                out[held] = y[held, k].mean()
                continue
            own, weight, dense = fit(x.take(inside), extra[inside], y[inside, k], size, ridge, steps)
            out[held] = _logistic(x.take(held).dot(_full(own, weight, size)) + extra[held] @ dense)
        chain.models.append(fit(x, extra, y[:, k], size, ridge, steps))
        chain.threshold = cut = _cut(out, y[:, k])
        got = out >= cut
        chain.report |= {f"{label}_precision": float(y[got, k].mean()) if got.any() else 1.0, f"{label}_recall": float(got[y[:, k] > 0].mean()) if y[:, k].any() else 1.0}
        earlier = np.column_stack([earlier, out])
    return chain


def fit_chain(docs: DataFrame, labels: DataFrame, chain: tuple[str, ...] = CHAIN, max_rows: int = MAX_ROWS, bits: int = BITS, id_col: str = "doc_id", text_col: str = "text") -> Chain:
    """Fits the chain on the sample. `labels` holds doc_id and a 0/1 column for each label."""
    own = labels.where(" and ".join(f"{c} is not null" for c in ("doc_id", *chain)))
    own = own.select(F.col("doc_id").cast("long").alias("_l"), *[F.col(c).cast("double").alias(c) for c in chain]).dropDuplicates(["_l"])
    sample = own.orderBy(F.xxhash64("_l"), "_l").limit(max_rows).collect()  # bounded by max_rows
    if not sample:
        return Chain(chain, bits)
    known = {r[0]: r[1:] for r in sample}
    wanted = docs.sparkSession.createDataFrame([(i,) for i in known], "_l long")
    texts = docs.select(F.col(id_col).cast("long").alias("_id"), F.col(text_col).alias("_text")).join(F.broadcast(wanted), F.col("_id") == F.col("_l"), "left_semi")

    def extract(batches):
        for b in batches:
            for block in blocks(column(b, "_text")):
                x = features(block, bits)
                first = pa.array(x.first.astype(np.int32))
                yield pa.RecordBatch.from_arrays([b.column(0).slice(block.lo, block.hi - block.lo), pa.ListArray.from_arrays(first, pa.array(x.at.astype(np.int32))), pa.ListArray.from_arrays(first, pa.array(x.value.astype(np.float32)))], ["i", "at", "value"])

    table = texts.mapInArrow(extract, "i long, at array<int>, value array<float>").toArrow()
    if not table.num_rows:
        return Chain(chain, bits)
    ids, first = np.unique(table.column("i").to_numpy(), return_index=True)  # in id order, once each
    table = table.take(pa.array(first)).combine_chunks()
    at, value = table.column("at").combine_chunks(), table.column("value").combine_chunks()
    x = Rows(at.flatten().to_numpy().astype(np.int64), value.flatten().to_numpy().astype(float), np.concatenate([[0], np.cumsum(at.value_lengths().to_numpy())]))
    y = np.array([known[i] for i in ids.tolist()], float)
    folds = (ids.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) >> np.uint64(40)).astype(np.int64) % FOLDS
    del table, at, value, known, first
    out = train(x, y, folds, chain, bits)
    del x, y
    _give_back()
    return out


def score(docs: DataFrame, chain: Chain, id_col: str = "doc_id", text_col: str = "text", keep: tuple[str, ...] = ()) -> DataFrame:
    """doc_id, p_<label> for each label, and `rejected`: the last label's probability reaches the
    threshold. The columns in `keep` come along."""
    spark = docs.sparkSession
    shared = spark.sparkContext.broadcast(chain)
    names = [f"p_{c}" for c in chain.labels]

    def work(batches):
        own = shared.value
        for b in batches:
            for block in blocks(column(b, "_text")):
                n = block.hi - block.lo
                p = own.predict(features(block, own.bits)) if own.models else np.zeros((n, len(names)))
                rest = [b.column(i).slice(block.lo, n) for i in range(2, b.num_columns)]
                yield pa.RecordBatch.from_arrays([b.column(0).slice(block.lo, n), *[pa.array(p[:, k].copy()) for k in range(len(names))], pa.array(p[:, -1] >= own.threshold), *rest], ["doc_id", *names, "rejected", *keep])

    source = docs.select(F.col(id_col).cast("long").alias("_id"), F.col(text_col).alias("_text"), *[F.col(c).alias(f"_k_{c}") for c in keep])
    types = dict(docs.dtypes)
    return source.mapInArrow(work, ", ".join(["doc_id long", *[f"{c} double" for c in names], "rejected boolean", *[f"`{c}` {types[c]}" for c in keep]]))


def _give_back() -> None:
    """Returns what training freed to the system, where the C library can."""
    import ctypes
    import sys

    if sys.platform == "linux":
        getattr(ctypes.CDLL(None), "malloc_trim", lambda _: 0)(0)


def labelled(labels: DataFrame) -> DataFrame:
    """The chain's labels from the columns quality and toxic (1: good, 1: toxic)."""
    return labels.select("doc_id", (1 - F.col("quality")).alias("low_quality"), F.col("toxic"))


def accepted(docs: DataFrame, chain: Chain, text_col: str = "text") -> DataFrame:
    """The rows of `docs` that the chain does not reject, with all their columns."""
    shared = docs.sparkSession.sparkContext.broadcast(chain)

    def work(batches):
        own = shared.value
        for b in batches:
            keep = np.ones(b.num_rows, bool)
            for block in blocks(column(b, text_col)):
                if own.models:
                    keep[block.lo : block.hi] = own.predict(features(block, own.bits))[:, -1] < own.threshold
            yield b.filter(pa.array(keep))

    return docs.mapInArrow(work, docs.schema)
