"""Token ids in seekable zstandard files (operator 8).

File format: one independent zstandard frame for each document, with the frame's own content
checksum; then a skippable frame with the document ids; then the trailing seek table, a
skippable frame in the layout of the public seekable format: for each frame its compressed
size, decompressed size and the low 32 bits of the XXH64 of its content, then the number of
frames, a descriptor byte and a magic number. Ids are little-endian, 16 bits wide where the
vocabulary allows, else 32. A reader fetches the tail, then only the frames it wants.

Documents are in ascending id order within and over files. Null text: the end id alone. Rows
with a null id are first. Repeated rows are kept one by one, ordered by text where ids tie.
Empty table: no files. Extra columns are ignored. A task writes under a name of its own and
renames at the end, so a task that runs twice leaves one whole file.
"""

from __future__ import annotations

import os
import struct
import zlib
from urllib.parse import unquote, urlparse

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window, functions as F

from ._text import blocks, column
from ._tokens import encoder, public_path
from ._work import materialise, new_path

END = 2
#: Fixed values of the public seekable format.
SKIPPABLE = 0x184D2A5E
IDS_FRAME = 0x184D2A51
SEEKABLE_MAGIC = 0x8F92EAB1
CHECKSUM_FLAG = 0x80
#: Width of a token, number of frames and number of those without an id (the first) precede the ids.
_HEAD = struct.Struct("<BQQ")


def _files(url: str):
    """(file system, path): local or shared mounts by `file:`, others by Arrow."""
    from pyarrow import fs

    if urlparse(url).scheme in ("", "file"):
        return fs.LocalFileSystem(), unquote(urlparse(url).path)
    return fs.FileSystem.from_uri(url)


class Writer:
    """Writes one file; add(doc_id, ids) in ascending order, then close()."""

    def __init__(self, url: str, wide: bool, level: int = 1):
        import zstandard

        self.url, self.part = url, f"{url}.{os.urandom(8).hex()}.part"
        self.fs, path = _files(self.part)
        self.fs.create_dir(path.rsplit("/", 1)[0], recursive=True)
        self.out = self.fs.open_output_stream(path)
        self.pack = zstandard.ZstdCompressor(level=level, write_checksum=True, write_content_size=True).compress
        self.kind = "<u4" if wide else "<u2"
        self.docs: list[int] = []
        self.nulls = 0  # they come first
        self.entries: list[tuple[int, int, int]] = []

    def add(self, doc_id: int | None, ids: np.ndarray) -> None:
        import xxhash

        raw = ids.astype(self.kind, copy=False).tobytes()
        frame = self.pack(raw)
        self.out.write(frame)
        self.nulls += doc_id is None
        self.docs.append(-(1 << 63) if doc_id is None else doc_id)
        self.entries.append((len(frame), len(raw), xxhash.xxh64_intdigest(raw) & 0xFFFFFFFF))

    def close(self) -> None:
        ids = _HEAD.pack(4 if self.kind == "<u4" else 2, len(self.docs), self.nulls) + np.array(self.docs, "<i8").tobytes()
        table = np.array(self.entries, "<u4").tobytes() + struct.pack("<IBI", len(self.entries), CHECKSUM_FLAG, SEEKABLE_MAGIC)
        self.out.write(struct.pack("<II", IDS_FRAME, len(ids)) + ids + struct.pack("<II", SKIPPABLE, len(table)) + table)
        self.out.close()
        self.fs.move(_files(self.part)[1], _files(self.url)[1])


class Reader:
    """Reads the tail of one file; then read(i) fetches and checks only frame i."""

    def __init__(self, url: str):
        import zstandard

        fs, path = _files(url)
        self.unpack = zstandard.ZstdDecompressor().decompress
        self.file = fs.open_input_file(path)
        size = self.file.size()
        n, flags, magic = struct.unpack("<IBI", self._at(size - 9, 9))
        if magic != SEEKABLE_MAGIC or not flags & CHECKSUM_FLAG:
            raise ValueError(f"{url} has no seek table")
        self.entries = np.frombuffer(self._at(size - 9 - 12 * n, 12 * n), "<u4").reshape(n, 3).astype(np.int64)
        self.start = np.concatenate([[0], np.cumsum(self.entries[:, 0])])
        head = self._at(int(self.start[-1]), 8 + _HEAD.size + 8 * n)
        magic, _ = struct.unpack_from("<II", head)
        width, frames, self.nulls = _HEAD.unpack_from(head, 8)
        if magic != IDS_FRAME or frames != n:
            raise ValueError(f"{url} has no document ids")
        self.kind = "<u4" if width == 4 else "<u2"
        self.docs = np.frombuffer(head, "<i8", n, 8 + _HEAD.size)

    def _at(self, start: int, size: int) -> bytes:
        self.file.seek(start)
        return self.file.read(size)

    def find(self, doc_id: int) -> np.ndarray:
        own = self.docs[self.nulls :]
        return self.nulls + np.arange(np.searchsorted(own, doc_id), np.searchsorted(own, doc_id, "right"))

    def read(self, i: int) -> np.ndarray:
        return self.decode(i, self._at(int(self.start[i]), int(self.entries[i, 0])))

    def decode(self, i: int, frame: bytes) -> np.ndarray:
        import xxhash

        raw = self.unpack(frame, max_output_size=int(self.entries[i, 1]))
        if xxhash.xxh64_intdigest(raw) & 0xFFFFFFFF != self.entries[i, 2]:
            raise ValueError(f"frame {i} is damaged")
        return np.frombuffer(raw, self.kind)

    def __enter__(self):
        return self

    def __exit__(self, *_):
        self.file.close()


def write_tokens(docs: DataFrame, folder: str, tokenizer_path: str | None = None, kind: str = "spaced", end: int = END, files: int | None = None, id_col: str = "doc_id", text_col: str = "text", specials_as_text: bool = False) -> DataFrame:
    """Writes the files and returns their manifest: file_no, path, n_docs, n_tokens, start
    (ids in the files before)."""
    spark = docs.sparkSession
    path = tokenizer_path or public_path("byte_bpe_50k.json")
    files = files or int(spark.conf.get("spark.sql.shuffle.partitions"))

    def work(batches):
        from pyspark import TaskContext

        number, out, docs_, total = TaskContext.get().partitionId(), None, 0, 0
        tok = encoder(path, kind, specials_as_text)
        wide = tok.tokenizer.get_vocab_size() > 65_536
        url = f"{folder}/tokens-{number:06d}.zst"
        for b in batches:
            for block in blocks(column(b, "_text")):
                n = block.hi - block.lo
                ids, size = tok.ids(block)
                at = np.concatenate([[0], np.cumsum(size)])
                out = out or Writer(url, wide)
                full = np.insert(ids, at[1:], end).astype(out.kind)
                for i, doc in enumerate(b.column(0).slice(block.lo, n).to_pylist()):
                    out.add(doc, full[at[i] + i : at[i + 1] + i + 1])
                docs_, total = docs_ + n, total + len(ids) + n
        if out:
            out.close()
            yield pa.RecordBatch.from_pydict({"file_no": [number], "path": [url], "n_docs": [docs_], "n_tokens": [total]})

    own = docs.select(F.col(id_col).cast("long").alias("_id"), F.col(text_col).alias("_text"))
    ranged = own.repartitionByRange(files, F.col("_id").asc_nulls_first()).sortWithinPartitions(F.col("_id").asc_nulls_first(), "_text")
    manifest = materialise(ranged.mapInArrow(work, "file_no long, path string, n_docs long, n_tokens long"), "manifest")
    before = Window.orderBy("file_no").rowsBetween(Window.unboundedPreceding, -1)  # a row for each file
    return manifest.withColumn("start", F.coalesce(F.sum("n_tokens").over(before), F.lit(0)))


def read_tokens(manifest: DataFrame) -> DataFrame:
    """Reads every file of a manifest back: doc_id, start, n_tokens, ids_crc32."""

    def work(batches):
        for b in batches:
            for url, before in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                with Reader(url) as r:
                    crc, size, step = [], [], 4096
                    for lo in range(0, len(r.docs), step):
                        hi = min(lo + step, len(r.docs))
                        run = r._at(int(r.start[lo]), int(r.start[hi] - r.start[lo]))
                        for i in range(lo, hi):
                            ids = r.decode(i, run[r.start[i] - r.start[lo] : r.start[i + 1] - r.start[lo]])
                            crc.append(zlib.crc32(ids.astype("<u4").tobytes()))
                            size.append(len(ids))
                    n = np.array(size, np.int64)
                    docs = pa.array(r.docs, mask=np.arange(len(r.docs)) < r.nulls)
                    yield pa.RecordBatch.from_arrays([docs, pa.array(before + np.cumsum(n) - n), pa.array(n), pa.array(crc, pa.int64())], ["doc_id", "start", "n_tokens", "ids_crc32"])

    spread = manifest.select("path", "start", "file_no").repartition(int(manifest.sparkSession.conf.get("spark.sql.shuffle.partitions")), "file_no").select("path", "start")
    return spread.mapInArrow(work, "doc_id long, start long, n_tokens long, ids_crc32 long")


def fetch(manifest: DataFrame, ids: DataFrame) -> DataFrame:
    """The token ids of the documents in `ids` (doc_id): only their frames are decompressed."""
    wanted = ids.select(F.col("doc_id").cast("long").alias("w")).distinct()

    def work(batches):
        for b in batches:
            for url, docs in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                with Reader(url) as r:
                    for doc in docs:
                        for i in r.find(doc):
                            yield pa.RecordBatch.from_arrays([pa.array([doc]), pa.array([r.read(i).astype(np.int64)])], ["doc_id", "ids"])

    def bounds(batches):
        for b in batches:
            for url in b.column(0).to_pylist():
                with Reader(url) as r:
                    yield pa.RecordBatch.from_pydict({"path": [url], "lo": [int(r.docs[0])], "hi": [int(r.docs[-1])]})

    ranges = manifest.select("path").mapInArrow(bounds, "path string, lo long, hi long")
    return wanted.join(ranges, F.col("w").between(F.col("lo"), F.col("hi"))).groupBy("path").agg(F.sort_array(F.collect_list("w")).alias("w")).mapInArrow(work, "doc_id long, ids array<long>")


def round_trip(docs: DataFrame, **options) -> DataFrame:
    """Writes `docs` to a new folder of the shared work folder and reads the files back."""
    folder = new_path(docs.sparkSession, "tokens")
    return read_tokens(write_tokens(docs, folder, **options))


def open_folder(spark: SparkSession, paths: list[str]) -> DataFrame:
    """A manifest for existing files, given in order (their number is the driver's business)."""
    found = []
    total = 0
    for k, p in enumerate(paths):
        with Reader(p) as r:
            n = int(r.entries[:, 1].sum()) // (4 if r.kind == "<u4" else 2)
            found.append((k, p, len(r.docs), n, total))
            total += n
    return spark.createDataFrame(found, "file_no long, path string, n_docs long, n_tokens long, start long")
