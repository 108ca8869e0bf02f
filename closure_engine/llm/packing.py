"""Packing by power-of-two decomposition (operator 5).

Each document's ids (with an end id) are cut into as many pieces of the largest length as fit
and then into one piece for each set bit of the rest, longest first. A piece is a sequence of
its own and equal lengths form a bucket, so no sequence crosses documents and none is padded.
`batches` then draws batches of a fixed number of tokens, each from one bucket.

Null or empty text: the end id alone. Empty table: empty result. Repeated rows are packed one
by one. Extra columns are ignored.
"""

from __future__ import annotations

import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from ._text import blocks, column
from ._tokens import encoder, public_path

END = 1
LONGEST = 2048


def cut(sizes: np.ndarray, longest: int = LONGEST) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Row, start and length of every piece, in order, for documents of the given sizes."""
    top = longest.bit_length() - 1
    whole = sizes >> top
    bits = (sizes[:, None] >> np.arange(top - 1, -1, -1)) & 1
    count = np.column_stack([whole, bits])
    lengths = 1 << np.arange(top, -1, -1)
    row = np.repeat(np.arange(len(sizes)), count.sum(axis=1))
    length = np.repeat(np.tile(lengths, len(sizes)), count.ravel())
    total = np.cumsum(length) - length
    before = np.concatenate([[0], np.cumsum(sizes)])[:-1]
    return row, total - before[row], length


def pack(docs: DataFrame, tokenizer_path: str | None = None, kind: str = "dropped", end: int = END, longest: int = LONGEST, id_col: str = "doc_id", text_col: str = "text", with_ids: bool = True, specials_as_text: bool = False) -> DataFrame:
    """One row for each piece: doc_id, start, length, bucket (log2 of the length), ids_crc32,
    doc_tokens, sequence_id, offset and, if asked for, the ids themselves.

    `sequence_id` is unique and its remainder by 64 is the bucket."""
    if longest < 1 or longest & (longest - 1):
        raise ValueError("longest must be a power of two")
    path = tokenizer_path or public_path("word_bpe_49k.json")

    def work(batches):
        tok = encoder(path, kind, specials_as_text)
        for b in batches:
            for block in blocks(column(b, "_text")):
                n = block.hi - block.lo
                ids, size = tok.ids(block)
                full = np.full(len(ids) + n, end, np.uint32)
                ends = np.cumsum(size + 1) - 1
                keep = np.ones(len(full), bool)
                keep[ends] = False
                full[keep] = ids
                row, start, length = cut(size + 1, longest)
                at = np.concatenate([[0], np.cumsum(length)])
                raw = full.astype("<u4", copy=False).tobytes()
                crc = np.fromiter((zlib.crc32(raw[4 * a : 4 * z]) for a, z in zip(at[:-1].tolist(), at[1:].tolist(), strict=True)), np.int64, len(row))
                out = [b.column(0).take(pa.array(row + block.lo)), *map(pa.array, (start, length, crc, (size + 1)[row], np.log2(length).astype(np.int64)))]
                if with_ids:
                    out.append(pa.ListArray.from_arrays(pa.array(at.astype(np.int32)), pa.array(full.astype(np.int32))))
                yield pa.RecordBatch.from_arrays(out, ["doc_id", "start", "length", "ids_crc32", "doc_tokens", "bucket", "ids"][: len(out)])

    schema = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, bucket long" + ", ids array<int>" * with_ids
    pieces = docs.select(F.col(id_col).cast("long").alias("_id"), F.col(text_col).alias("_text")).mapInArrow(work, schema)
    return pieces.withColumn("sequence_id", F.monotonically_increasing_id() * 64 + F.col("bucket")).withColumn("offset", F.lit(0).cast("long"))


def batches(packed: DataFrame, tokens: int = 1 << 19, seed: int = 0) -> DataFrame:
    """One row for each batch: bucket, batch, n_sequences, and the sequences' `sequence_id`s and
    `ids`. A batch has sequences of one length, `tokens` of them in all (the last ones of a
    partition fewer), in an order drawn by `seed`. Sequences are dealt by hash to partitions, so
    a bucket that holds most of them is in all partitions."""
    spark = packed.sparkSession
    n = int(spark.conf.get("spark.sql.shuffle.partitions"))
    drawn = packed.select("sequence_id", "bucket", "ids", F.xxhash64("sequence_id", F.lit(seed)).alias("drawn"))
    dealt = drawn.repartition(n, "drawn").sortWithinPartitions("bucket", "drawn", "sequence_id")

    def work(rows):
        from pyspark import TaskContext

        part, made, own, held = TaskContext.get().partitionId(), 0, [], None

        def out():
            nonlocal made
            made += 1
            return pa.RecordBatch.from_pydict({"bucket": [held], "batch": [part << 40 | made - 1], "n_sequences": [len(own)], "sequence_ids": pa.array([[i for i, _ in own]], pa.list_(pa.int64())), "ids": pa.array([[x for _, x in own]], pa.list_(pa.list_(pa.int32())))})

        for b in rows:
            for i, bucket, ids in zip(*(b.column(k).to_pylist() for k in range(3)), strict=True):
                if own and (bucket != held or len(own) << held >= tokens):
                    yield out()
                    own = []
                own.append((i, ids))
                held = bucket
        if own:
            yield out()

    return dealt.select("sequence_id", "bucket", "ids").mapInArrow(work, "bucket long, batch long, n_sequences long, sequence_ids array<long>, ids array<array<int>>")
