"""Quality rules with a hashed n-gram log-likelihood ratio (operator 10).

Rules count word characters, symbols, repeated lines and repeated 3-word windows of each whole
text. The method compares two multinomials over hashed word 1- and 2-grams, one counted over
trusted target documents and one over the whole raw corpus; a document's score is the sum of
log ratios over its n-grams divided by their number, and one fixed threshold decides on every
document alike.

Null text: no words, so it fails the rules. Empty table: empty result. A text without words has
score 0. Repeated rows (equal ids too) are counted and judged one by one. Without any trusted
document the ratio is undefined and every document that passes the rules is kept. Extra columns
are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from ._text import blocks, column, covered, grams, mix, repeated, sums, words
from ._work import materialise, scratch

BUCKETS = 16_384
#: Share of the trusted documents that may fall below the threshold.
TRUSTED_LOSS = 0.002

_CONTINUES = np.zeros(256, bool)
_CONTINUES[0x80:0xC0] = True
_SYMBOL = np.zeros(256, bool)
_SYMBOL[list(b"#*$%&|<>")] = True


def _features(w, buckets: int) -> tuple[np.ndarray, np.ndarray]:
    """Buckets of all word 1- and 2-grams, and the row of each."""
    at = w.windows(2)
    one, two = w.code, grams(w.code, 2)[at]
    return np.concatenate([one, two]) % np.uint64(buckets), np.concatenate([w.row, w.row[at]])


def corpus_counts(docs: DataFrame, trusted: DataFrame, buckets: int = BUCKETS, id_col: str = "doc_id", text_col: str = "text") -> np.ndarray:
    """Array (3, buckets): n-gram counts of all documents, and of the trusted ones in two
    halves. Each task sums its own documents first, so that it sends a row for each bucket at
    most. Texts are shuffled once, to meet the trusted ids."""

    def count(batches, own):
        total = np.zeros((3, buckets), np.int64)
        for b in batches:
            part = half(b.column(0).to_numpy(zero_copy_only=False)) if own else None
            for block in blocks(column(b, "_text")):
                f, row = _features(words(block, lower=True), buckets)
                f = f.astype(np.int64)
                if not own:
                    total[0] += np.bincount(f, minlength=buckets)
                    continue
                for k in range(2):
                    total[1 + k] += np.bincount(f[part[block.lo : block.hi][row] == k], minlength=buckets)
        at = np.flatnonzero(total.any(axis=0))
        yield pa.RecordBatch.from_arrays([pa.array(at), *[pa.array(x[at]) for x in total]], ["bucket", "raw", "trusted0", "trusted1"])

    schema = "bucket long, raw long, trusted0 long, trusted1 long"
    source = docs.select(F.col(id_col).cast("long").alias("_id"), F.col(text_col).alias("_text"))
    rows = source.mapInArrow(lambda b: count(b, False), schema).unionByName(of_trusted(source, trusted).mapInArrow(lambda b: count(b, True), schema))
    out = np.zeros((3, buckets), np.int64)
    for r in rows.groupBy("bucket").agg(*[F.sum(c).alias(c) for c in ("raw", "trusted0", "trusted1")]).collect():  # bounded by `buckets`
        out[:, r.bucket] = r.raw, r.trusted0, r.trusted1
    return out


def half(ids: np.ndarray) -> np.ndarray:
    """0 or 1 for each id, by hash."""
    return (mix(np.asarray(ids).astype(np.int64).astype(np.uint64)) >> np.uint64(63)).astype(np.int64)


def log_ratios(counts: np.ndarray) -> np.ndarray:
    """Array (3, buckets) of log(p_target / p_raw): with all trusted documents, without those of
    half 0, and without those of half 1. The raw counts, scaled to one count a bucket plus a
    tenth of the target, smooth the target."""
    raw = (counts[0] + 1.0) / (counts[0].sum() + counts.shape[1])
    out = []
    for target in (counts[1] + counts[2], counts[2], counts[1]):
        mass = counts.shape[1] + 0.1 * target.sum()
        out.append(np.log((target + mass * raw) / (target.sum() + mass)) - np.log(raw))
    return np.array(out)


def quality_metrics(docs: DataFrame, ratios: np.ndarray, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Rule counts, `base_failed` and the length-normalised `score` of every document, and
    its score under the ratios counted without its own half (`held_out`; for trusted ones)."""
    buckets, shared = ratios.shape[1], docs.sparkSession.sparkContext.broadcast(ratios)

    def measure(batches):
        weight = shared.value
        for b in batches:
            ids = b.column(0).fill_null(-1).to_numpy(zero_copy_only=False)
            part = 1 + half(ids)
            for block in blocks(column(b, "_text")):
                w, n = words(block, lower=False), block.hi - block.lo
                low = words(block, lower=True)
                n_words = np.diff(w.first)
                chars = np.concatenate([[0], np.cumsum(~_CONTINUES[block.data])])
                word_chars = sums(chars[w.end] - chars[w.start], w.first)
                symbols = sums(_SYMBOL[block.data].astype(np.int64), block.off)
                at = w.windows(3)
                twice = at[repeated(mix(grams(w.code, 3)[at] + w.row[at].astype(np.uint64)))]
                repeats = sums(covered(len(w.row), twice, twice + 3).astype(np.int64), w.first)
                lines = np.zeros(n, np.int64)
                for i in range(n):
                    own = [x for x in block.text(i).split(b"\n") if x.strip()]
                    lines[i] = len(own) - len(set(own))
                f, row = _features(low, buckets)
                size = np.bincount(row, minlength=n)
                f, own = f.astype(np.int64), part[block.lo : block.hi]
                score, held = (np.bincount(row, weights=x, minlength=n) / np.maximum(size, 1) for x in (weight[0][f], weight[own[row], f]))
                failed = (n_words < 50) | (100 * repeats > 50 * n_words)
                yield pa.RecordBatch.from_arrays(
                    [b.column(0).slice(block.lo, n), *(pa.array(x.astype(np.int64)) for x in (n_words, word_chars, symbols, lines, repeats)), pa.array(failed), pa.array(score), pa.array(held)],
                    ["doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "score", "held_out"],
                )

    return docs.select(F.col(id_col).cast("long").alias("_id"), F.col(text_col).alias("_text")).mapInArrow(
        measure, "doc_id long, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, base_failed boolean, score double, held_out double"
    )


def trusted_ids(labels: DataFrame) -> DataFrame:
    """Ids `i` of all trusted documents."""
    return labels.where((F.col("quality") == 1) & F.col("doc_id").isNotNull()).select(F.col("doc_id").cast("long").alias("i")).distinct()


def of_trusted(rows: DataFrame, trusted: DataFrame) -> DataFrame:
    """The rows whose `_id` is among the ids `i`, met by hash at any size. Null ids are left out
    before the shuffle."""
    return rows.where(F.col("_id").isNotNull()).join(trusted.hint("shuffle_hash"), F.col("_id") == F.col("i"), "left_semi")


def quantile(values: DataFrame, share: float) -> float | None:
    """The exact quantile of the one column, between neighbours in proportion; None without
    rows. Only the lowest `share` of the rows is gathered in a task."""
    n = values.count()
    if not n:
        return None
    place = share * (n - 1)
    name, low = values.columns[0], int(place)
    last = [r[0] for r in values.orderBy(name).limit(min(low + 2, n)).orderBy(F.desc(name)).limit(2).collect()][::-1]
    if low + 1 == n:  # the greatest
        return last[-1]
    return last[0] + (place - low) * (last[-1] - last[0])


def quality_verdicts(docs: DataFrame, labels: DataFrame, buckets: int = BUCKETS, loss: float = TRUSTED_LOSS) -> DataFrame:
    """Every document with its rule counts, score and verdict `kept`. The threshold is the
    `loss` quantile of the held-out scores of all trusted documents that pass the rules, so it
    holds alike for documents that no label names."""
    with scratch(docs.sparkSession):
        trusted = materialise(trusted_ids(labels), "trusted")
        scored = materialise(quality_metrics(docs, log_ratios(corpus_counts(docs, trusted, buckets))), "quality", lasting=True)
        held = of_trusted(scored.where("not base_failed").select(F.col("doc_id").alias("_id"), "held_out"), trusted).select("held_out")
        cut = quantile(held, loss)
    verdict = F.lit(True) if cut is None else F.col("score") >= F.lit(cut)
    return scored.withColumn("threshold", F.lit(cut).cast("double")).withColumn("kept", ~F.col("base_failed") & verdict).drop("held_out")
