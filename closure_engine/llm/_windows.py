"""Which windows of a corpus are repeated, by anchors: the part that operators 6 and 9 share.

1. Every task cuts its texts into entries (see `_anchors`) and knows each by its anchor's key and
   a hash of all its windows' content. Distinct ones are sent, packed by key range.
2. A range asks for every key that may hold a repeat: one with two entries or more (with
   `smaller`, of two ids or more).
3. A second pass over the texts sends the content of what was asked for. The set asked for is a
   bitmap of bounded size; a wrong hit only sends more. A task sends equal contents once, with the
   places at which they occur. The windows of an entry whose key has very many contents are sent
   in small pieces instead, each under the hash of what all its windows share, so that a common
   line or passage does not gather its surroundings in one task.
4. In a shard, the operator's own index over the distinct contents finds the repeats, and each
   occurrence of a content gets its marks.

So every mark comes from the index, but for one case: of more than `OCCURRENCES` equal contents in
one task, those beyond are marked at once, since the others stand for them; a group of copies that
holds a third of all rows sends no more than that from each task.

Marks are intervals of codes of one row, packed by document range. The last step sends each
range its marks and then its texts. Rows are known by a hash of id and text, so rows with equal
ids stay apart. With `smaller`, a window is marked where it also occurs in a row of a smaller
id (null ids come last); else where it also occurs anywhere else. Contents are told apart by 128
bits of hash: their key's and their own.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from ._anchors import entries
from ._text import Block, blocks, byte_codes, column, mix, rolling, words
from ._work import materialise, scratch, shards

_U = np.uint64
HELD = 1 << 20
#: Contents of one key from which on its entries are sent in pieces.
MANY = 48
#: Equal contents that a task sends with their places.
OCCURRENCES = 8
#: Windows that a shard's index takes at a time (more only where one key has more).
SLICE = 150_000
MOST_BITS = 30
NULL_ID = np.iinfo(np.int64).max


@dataclass(frozen=True)
class Spec:
    size: int  #: codes in a window
    gram: int  #: codes in an anchor
    piece: int  #: windows in a piece
    smaller: bool
    words: bool


@dataclass
class Sequence:
    """A block's codes: their hashes, content, rows, and where each row starts."""

    code: np.ndarray
    content: np.ndarray
    row: np.ndarray
    first: np.ndarray


def sequence(block: Block, spec: Spec) -> Sequence:
    if spec.words:
        w = words(block)
        return Sequence(w.code, w.code, w.row, w.first)
    return Sequence(byte_codes(block.data), block.data, np.repeat(np.arange(len(block.off) - 1), np.diff(block.off)), block.off)


# ---- packing


def pack(*columns: np.ndarray) -> bytes:
    """Columns of equal or different lengths: a header, then zstandard-packed byte planes."""
    import zstandard

    squeeze = zstandard.ZstdCompressor(level=1).compress
    out = [len(columns).to_bytes(1, "little")]
    for c in columns:
        raw = squeeze(np.ascontiguousarray(c.view(np.uint8).reshape(-1, c.itemsize).T).tobytes()) if len(c) else b""
        out.append(c.dtype.str[1:].encode().ljust(4) + len(c).to_bytes(8, "little") + len(raw).to_bytes(8, "little"))
        out.append(raw)
    return b"".join(out)


def unpack(raw: bytes) -> list[np.ndarray]:
    import zstandard

    at, out = 1, []
    for _ in range(raw[0]):
        kind, n, size = np.dtype(raw[at : at + 4].decode().strip()), int.from_bytes(raw[at + 4 : at + 12], "little"), int.from_bytes(raw[at + 12 : at + 20], "little")
        at += 20
        planes = np.frombuffer(zstandard.decompress(raw[at : at + size]), np.uint8).reshape(kind.itemsize, n) if n else np.zeros((kind.itemsize, 0), np.uint8)
        out.append(np.ascontiguousarray(planes.T).view(kind).ravel())
        at += size
    return out


def join(parts: list[list[np.ndarray]]) -> list[np.ndarray]:
    return [np.concatenate(x) for x in zip(*parts, strict=True)]


def ragged(start: np.ndarray, size: np.ndarray) -> np.ndarray:
    """start[0], start[0]+1, ... (size[0] of them), start[1], ..."""
    total = np.cumsum(size)
    return np.arange(total[-1] if len(total) else 0) + np.repeat(start - (total - size), size)


def _rows(kind: int, found: list[tuple[int, bytes]]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array([kind] * len(found), pa.int32()), pa.array([int(r) for r, _ in found], pa.int32()), pa.array([x for _, x in found], pa.binary())], ["kind", "r", "blob"])


MARKS, ENTRIES, ASKED, MANY_KEYS = range(4)
_SCHEMA = "kind int, r int, blob binary"


def _marks(uid: np.ndarray, start: np.ndarray, stop: np.ndarray, count: int) -> Iterator[pa.RecordBatch]:
    """Marks packed by document range: of the signed hash, as `applied` deals the texts."""
    if len(uid):
        part = uid.view(np.int64) % np.int64(count)
        order = np.lexsort((start, uid, part))
        uid, start, stop, part = uid[order], start[order], stop[order], part[order]
        at = np.searchsorted(part, np.arange(count + 1))
        yield _rows(MARKS, [(r, pack(uid[at[r] : at[r + 1]], start[at[r] : at[r + 1]].astype(np.int64), (stop - start)[at[r] : at[r + 1]].astype(np.int64))) for r in np.flatnonzero(np.diff(at)).tolist()])


def _grouped(*columns: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(order, first, group): rows sorted by all columns, where those that are equal in all but
    the last column start, and the group of each."""
    order = np.lexsort(columns[::-1])
    new = np.ones(len(order), bool)
    new[1:] = False
    for c in columns[:-1]:
        new[1:] |= c[order][1:] != c[order][:-1]
    return order, np.flatnonzero(new), np.cumsum(new) - 1


# ---- step 1 and 2


def _entries(docs: DataFrame, spec: Spec, count: int) -> DataFrame:
    def flush(parts):
        key, content, ident = join(parts)
        order, first, _ = _grouped(key, content, ident)
        ident, last = ident[order], np.append(first[1:], len(order)) - 1
        several = ident[last] > ident[first] if spec.smaller else last > first
        key, content, ident = key[order][first], content[order][first], ident[first]
        edge = np.append(np.searchsorted(key, np.array([(r << 40) // count for r in range(count)], np.uint64)), len(key))
        found = []
        for r in np.flatnonzero(np.diff(edge)).tolist():
            own = slice(edge[r], edge[r + 1])
            found.append((r, pack(np.diff(key[own], prepend=_U(0)), (content[own] >> _U(32)).astype(np.uint32), ident[own] if spec.smaller else ident[:0], several[own].astype(np.uint8))))
        if found:
            yield _rows(ENTRIES, found)

    def work(batches):
        parts, held = [], 0
        for b in batches:
            _, ident = _names(b)
            for block in blocks(column(b, "_text")):
                e, content, _ = cut(sequence(block, spec), spec)
                parts.append([e.key >> _U(24), content, ident[e.row + block.lo]])
                held += len(content)
                if held > HELD:
                    yield from flush(parts)
                    parts, held = [], 0
        if held:
            yield from flush(parts)

    return docs.mapInArrow(work, _SCHEMA)


def cut(s: Sequence, spec: Spec):
    n = len(s.code)
    at = np.arange(max(0, n - spec.gram + 1))
    keys = rolling(s.code, at, at + spec.gram)
    e = entries(keys, s.row, spec.size, spec.gram)
    content = mix(rolling(s.code, e.lo, e.hi + spec.size) + (e.at - e.lo).astype(np.uint64)) if len(e.lo) else keys[:0]
    return e, content, at


def _names(b: pa.RecordBatch) -> tuple[np.ndarray, np.ndarray]:
    """Hash of each row, and its id with nulls last."""
    uid = b.column(1).to_numpy(zero_copy_only=False).astype(np.int64).astype(np.uint64)
    return uid, b.column(0).fill_null(NULL_ID).to_numpy(zero_copy_only=False)


def _meet(sent: DataFrame, spec: Spec, count: int) -> DataFrame:
    """What ranges find: hashes of the keys to ask for, and of those with very many contents."""

    def work(batches):
        parts = []
        for b in batches:
            for raw in b.column(2).to_pylist():
                gaps, content, ident, several = unpack(raw)
                parts.append([np.cumsum(gaps), content, ident, several.astype(bool)])
        if not parts:
            return
        key, content, ident, several = join(parts)
        order = np.lexsort((content, key))
        key, content, several = key[order], content[order], several[order]
        start = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]]))
        size = np.diff(np.append(start, len(key)))
        several = np.bitwise_or.reduceat(several, start)
        if spec.smaller:
            ident = ident[order]
            several |= np.minimum.reduceat(ident, start) < np.maximum.reduceat(ident, start)
        else:
            several |= size > 1
        new = np.concatenate([[True], (key[1:] != key[:-1]) | (content[1:] != content[:-1])])
        contents = np.add.reduceat(new.astype(np.int64), start)
        if several.any():
            yield _rows(ASKED, [(0, mix(key[start][several]).tobytes())])
        if (several & (contents > MANY)).any():
            yield _rows(MANY_KEYS, [(0, mix(key[start][several & (contents > MANY)]).tobytes())])

    return sent.repartitionById(count, F.col("r")).mapInArrow(work, _SCHEMA)


def bitmap(rows: DataFrame, most: int = MOST_BITS) -> tuple[np.ndarray, int]:
    """A bitmap of the 64-bit hashes in `blob`, by their leading bits; 2**most bits at most."""
    n = rows.agg(F.coalesce(F.sum(F.octet_length("blob")), F.lit(0)).alias("n")).first().n
    bits = min(most, max(12, int(n).bit_length()))  # 8 to 16 places for each hash
    slices = 64
    width = (1 << bits) // slices

    def spread(batches):
        for b in batches:
            for raw in b.column(0).to_pylist():
                place = np.unique(np.frombuffer(raw, np.uint64) >> _U(64 - bits)).astype(np.int64)
                at = np.searchsorted(place, np.arange(slices + 1) * width)
                own = np.flatnonzero(np.diff(at)).tolist()
                yield pa.RecordBatch.from_arrays([pa.array(own, pa.int32()), pa.array([(place[at[k] : at[k + 1]] - k * width).tobytes() for k in own], pa.binary())], ["slice", "blob"])

    def gather(batches):
        own: dict[int, np.ndarray] = {}
        for b in batches:
            for k, raw in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                own.setdefault(k, np.zeros(width, bool))[np.frombuffer(raw, np.int64)] = True
        for k, bits_ in own.items():
            yield pa.RecordBatch.from_arrays([pa.array([k], pa.int32()), pa.array([np.packbits(bits_).tobytes()], pa.binary())], ["slice", "blob"])

    out = np.zeros((1 << bits) // 8, np.uint8)
    for r in rows.select("blob").mapInArrow(spread, "slice int, blob binary").repartition(slices, "slice").mapInArrow(gather, "slice int, blob binary").collect():  # 2**bits / 8 bytes
        out[r.slice * width // 8 : r.slice * width // 8 + len(r.blob)] = np.frombuffer(r.blob, np.uint8)
    return out, bits


def has(table: tuple[np.ndarray, int], hashes: np.ndarray) -> np.ndarray:
    place = (hashes >> _U(64 - table[1])).astype(np.int64)
    return (table[0][place >> 3] >> (7 - (place & 7)).astype(np.uint8) & 1).astype(bool)


# ---- step 3 and 4


def pieces(e, spec: Spec):
    """Each entry as its pieces: index of the entry, first and last window, and what all windows
    of a whole piece share (start and stop)."""
    step = spec.piece
    low, high = (e.at - e.hi) // step, (e.at - e.lo) // step
    which = np.repeat(np.arange(len(e.lo)), high - low + 1)
    p = ragged(low, high - low + 1)
    at = e.at[which]
    lo, hi = np.maximum(e.lo[which], at - (p + 1) * step + 1), np.minimum(e.hi[which], at - p * step)
    return which, lo, hi, at - p * step, at - (p + 1) * step + 1 + spec.size, p


def _coded(text: np.ndarray, spec: Spec) -> tuple[np.ndarray, np.ndarray]:
    """Word hashes as places in a list of different ones, sent as differences; bytes as they are."""
    if not spec.words:
        return text[:0], text
    known, place = np.unique(text, return_inverse=True)
    return np.diff(known, prepend=_U(0)), place.astype(np.uint32)


def _contents(docs: DataFrame, spec: Spec, count: int, wanted, many) -> DataFrame:
    shared = docs.sparkSession.sparkContext.broadcast((wanted, many))

    def flush(parts, texts):
        key, content, ident, uid, lo, cnt, start = join(parts)
        text = np.concatenate(texts)
        order, first, group = _grouped(key, content, ident)
        key, content, ident, uid, lo, cnt, start = (x[order] for x in (key, content, ident, uid, lo, cnt, start))
        rest = np.arange(len(key)) - first[group] >= OCCURRENCES
        if spec.smaller:
            rest &= ident > ident[first][group]
        yield from _marks(uid[rest], lo[rest], lo[rest] + cnt[rest] + spec.size - 1, count)
        many = np.bincount(group[~rest], minlength=len(first))
        ident, uid, lo = ident[~rest], uid[~rest], lo[~rest]
        at = np.cumsum(many) - many
        key, content, cnt, start = key[first], content[first], cnt[first], start[first]
        part = (key % _U(count)).astype(np.int64)
        own = np.argsort(part, kind="stable")
        edge = np.searchsorted(part[own], np.arange(count + 1))
        found = []
        for r in np.flatnonzero(np.diff(edge)).tolist():
            g = own[edge[r] : edge[r + 1]]
            o = ragged(at[g], many[g])
            names, one, index = np.unique(uid[o], return_index=True, return_inverse=True)
            own_text = text[ragged(start[g], cnt[g] + spec.size - 1)]
            found.append((r, pack(key[g], content[g], cnt[g].astype(np.uint16), many[g].astype(np.uint32), *_coded(own_text, spec), names, ident[o][one], index.astype(np.uint32), lo[o].astype(np.uint32))))
        yield _rows(ENTRIES, found)

    def work(batches):
        parts, texts, held = [], [], 0
        for b in batches:
            uid, ident = _names(b)
            for block in blocks(column(b, "_text")):
                s = sequence(block, spec)
                e, content, _ = cut(s, spec)
                short = e.key >> _U(24)
                e, content, short = (lambda w: (e.take(w), content[w], short[w]))(np.flatnonzero(has(shared.value[0], mix(short))))
                if not len(short):
                    continue
                cold = ~has(shared.value[1], mix(short))
                rest = e.take(np.flatnonzero(~cold))
                e, content = e.take(np.flatnonzero(cold)), content[cold]
                which, lo, hi, a, z, p = pieces(rest, spec)
                row = np.concatenate([e.row, rest.row[which]])
                key = np.concatenate([e.key, mix(rolling(s.code, a, z) + p.astype(np.uint64))]) if len(which) else e.key
                content = np.concatenate([content, mix(rolling(s.code, lo, hi + spec.size) + (lo - a).astype(np.uint64))]) if len(which) else content
                lo, hi = np.concatenate([e.lo, lo]), np.concatenate([e.hi, hi])
                size = hi - lo + spec.size
                own = row + block.lo
                parts.append([key, content, ident[own], uid[own], lo - s.first[row], hi - lo + 1, held + np.cumsum(size) - size])
                texts.append(s.content[ragged(lo, size)])
                held += int(size.sum())
                if held > 16 * HELD // s.content.itemsize:
                    yield from flush(parts, texts)
                    parts, texts, held = [], [], 0
        if parts:
            yield from flush(parts, texts)

    return docs.mapInArrow(work, _SCHEMA)


@dataclass
class Contents:
    """Distinct contents, one after the other, as a shard's index takes them."""

    text: np.ndarray
    size: np.ndarray
    least: np.ndarray  #: least id of the occurrences
    most: np.ndarray  #: greatest
    many: np.ndarray  #: occurrences


def _search(sent: DataFrame, spec: Spec, count: int, find: Callable) -> DataFrame:
    def work(batches):
        heads, texts, places, base = [], [], [], 0
        for b in batches:
            for kind, r, raw in zip(*(b.column(i).to_pylist() for i in range(3)), strict=True):
                if kind == MARKS:
                    yield _rows(MARKS, [(r, raw)])
                    continue
                key, content, cnt, many, known, text, names, idents, index, lo = unpack(raw)
                text = np.cumsum(known)[text] if spec.words else text
                cnt, size = cnt.astype(np.int64), cnt.astype(np.int64) + spec.size - 1
                heads.append([key, content, cnt, base + np.cumsum(size) - size, many.astype(np.int64)])
                places.append([names[index], idents[index], lo])
                texts.append(text)
                base += len(text)
        if not heads:
            return
        (key, content, cnt, start, many), (uid, ident, lo), text = join(heads), join(places), np.concatenate(texts)
        at = np.cumsum(many) - many
        order, first, group = _grouped(key, content, at)
        places = ragged(at[order], many[order])  # of all equal contents together
        many = np.add.reduceat(many[order], first)
        at = np.cumsum(many) - many
        uid, ident, lo = uid[places], ident[places], lo[places].astype(np.int64)
        key, cnt, start = key[order][first], cnt[order][first], start[order][first]
        least, most = np.minimum.reduceat(ident, at), np.maximum.reduceat(ident, at)
        opens = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]]))
        if spec.smaller:
            able = np.minimum.reduceat(least, opens) < np.maximum.reduceat(most, opens)
        else:
            able = np.add.reduceat(many, opens) > 1
        own = np.flatnonzero(np.repeat(able, np.diff(np.append(opens, len(key)))))  # others were wrong hits
        key, cnt, start, least, most, many, at = (x[own] for x in (key, cnt, start, least, most, many, at))
        k, total = 0, np.cumsum(cnt)
        while k < len(key):
            end = int(np.searchsorted(total, (total[k - 1] if k else 0) + SLICE, "right"))
            end = max(end, k + 1)
            end = k + int(np.searchsorted(key[k:], key[end - 1], "right"))  # whole keys
            s = slice(k, end)
            size = cnt[s] + spec.size - 1
            which, a, z, floor = find(Contents(text[ragged(start[s], size)], size, least[s], most[s], many[s]), spec)
            which, k = which + k, end
            if not len(which):
                continue
            step = np.searchsorted(np.cumsum(many[which]), np.arange(HELD, int(many[which].sum()) + HELD, HELD))
            for i, j in zip([0, *(step[:-1] + 1).tolist()], (step + 1).tolist(), strict=True):
                w = which[i:j]
                n = many[w]
                o = ragged(at[w], n)
                hit = slice(None) if floor is None else ident[o] > np.repeat(floor[i:j], n)
                yield from _marks(uid[o][hit], (lo[o] + np.repeat(a[i:j], n))[hit], (lo[o] + np.repeat(z[i:j], n))[hit], count)

    return sent.repartitionById(count, F.col("r")).mapInArrow(work, _SCHEMA)


def named(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    own = docs.select(F.col(id_col).cast("long").alias("_id"), F.coalesce(F.col(text_col), F.lit("")).alias("_text"))
    return own.select("_id", F.xxhash64("_id", "_text").alias("_uid"), "_text")


def repeats(docs: DataFrame, spec: Spec, find: Callable) -> DataFrame:
    """All marks of `docs` (see `named`). `find(contents, spec)` gives (content, start, stop, floor)
    of their repeated parts; a part is marked in the occurrences whose id is over `floor`, or in
    all of them where that is None."""
    count = shards(docs.sparkSession)
    with scratch(docs.sparkSession):
        met = materialise(_meet(_entries(docs, spec, count), spec, count), "met")
        wanted, many = (bitmap(met.where(F.col("kind") == k)) for k in (ASKED, MANY_KEYS))
    return _search(_contents(docs, spec, count, wanted, many), spec, count, find).where(F.col("kind") == MARKS)


def applied(docs: DataFrame, marks: DataFrame, result: Callable, schema: str) -> DataFrame:
    """`result(block, ids, marked)` for every block of texts, where marked(i) gives the marks of row i."""
    count = shards(docs.sparkSession)
    texts = docs.select(F.lit(1).alias("kind"), F.pmod(F.col("_uid"), F.lit(count)).cast("int").alias("r"), F.lit(None).cast("binary").alias("blob"), "_id", "_uid", "_text")
    both = marks.select("kind", F.col("r"), "blob", F.lit(None).cast("long").alias("_id"), F.lit(None).cast("long").alias("_uid"), F.lit(None).cast("string").alias("_text")).unionByName(texts)

    def work(batches):
        parts, table = [], None
        for b in batches:
            kind = b.column(0).to_numpy(zero_copy_only=False)
            n = int((kind == MARKS).sum())  # marks come first
            parts += [unpack(x) for x in b.column(2).slice(0, n).to_pylist()]
            b = b.slice(n)
            if not b.num_rows:
                continue
            if table is None:
                uid, start, size = join(parts) if parts else (np.zeros(0, np.uint64), np.zeros(0, np.int64), np.zeros(0, np.int64))
                order = np.argsort(uid, kind="stable")
                table, parts = (uid[order], start[order], size[order]), []
            name = b.column(4).to_numpy(zero_copy_only=False).astype(np.int64).astype(np.uint64)
            lo, hi = np.searchsorted(table[0], name, "left"), np.searchsorted(table[0], name, "right")
            for block in blocks(column(b, "_text")):
                def marked(i, k=block.lo):
                    own = slice(lo[k + i], hi[k + i])
                    return table[1][own], table[1][own] + table[2][own]

                yield result(block, b.column(3).slice(block.lo, block.hi - block.lo), marked)

    return both.repartitionById(count, F.col("r")).sortWithinPartitions("kind").select("kind", "r", "blob", "_id", "_uid", "_text").mapInArrow(work, schema)
