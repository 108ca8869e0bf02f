"""Token ids of whole texts with a public tokenizer file, with a cache of text pieces.

Both tokenizers used here split a text at ASCII white space before anything else looks at it,
so a text's ids are the ids of its pieces one after the other, and a piece that came before
need not be encoded again. A text with other white space or separators, where that does not
hold, is encoded whole. So is a text with the string of an added token (such as an end-of-text
mark), which has that token's id, as the library gives it; with `specials_as_text` these strings
are ordinary text. The tests compare with encoding every text whole.
"""

from __future__ import annotations

import os
import re
from itertools import repeat

import numpy as np

from ._text import _LOWER, Block, byte_codes, rolling, words

#: Characters beyond ASCII white space that the tokenizers' own patterns may treat
#: as white space, in UTF-8.
_ODD_SPACE = re.compile(rb"[\x1c-\x1f]|\xc2[\x85\xa0]|\xe1\x9a\x80|\xe1\xa0\x8e|\xe2\x80[\x80-\x8f\xa8\xa9\xaf]|\xe2\x81[\x9f\xa0]|\xe3\x80\x80|\xef\xbb\xbf")
_LEADS = np.zeros(256, bool)
_LEADS[[0x1C, 0x1D, 0x1E, 0x1F, 0xC2, 0xE1, 0xE2, 0xE3, 0xEF]] = True
_STOP = np.zeros(256, bool)
_STOP[list(b".,;:!?")] = True
_PLAIN = np.zeros(256, bool)
_PLAIN[[b for b in range(128) if chr(b).isalnum()]] = True
CACHE_PIECES = 400_000
#: Longer pieces are not kept.
CACHE_BYTES = 64


def pieces(block: Block, spaced: bool) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(row, start, stop) of a block's pieces in order: its words, with one space before them
    where `spaced`; then what else there is of white space, the last character apart unless it
    is a space or the text's end. Rows with other white space are one piece. One stop behind an
    ASCII letter or digit is a piece of its own, as it is for both patterns."""
    w = words(block)
    row, start, stop = w.row, w.start, w.end
    if spaced:
        lead = (start > block.off[row]) & (block.data[np.maximum(start - 1, 0)] == 0x20)
        # gaps: before each word from the one before it (or the row's start), and at each row's end
        opens = np.ones(len(row), bool)
        opens[1:] = row[1:] != row[:-1]
        before = np.where(opens, block.off[row], np.roll(stop, 1)) if len(row) else start
        size = start - before - lead
        last = block.off[:-1].copy()
        full = np.diff(w.first) > 0
        last[full] = stop[w.first[1:][full] - 1]
        tail = np.flatnonzero(block.off[1:] > last)
        split = (size > 1) & ~lead
        a, b, c = np.flatnonzero(lead & (size > 0)), np.flatnonzero(split), np.flatnonzero((size > 0) & ~lead)
        row = np.concatenate([row, row[a], row[b], row[c], tail])
        start, stop = (
            np.concatenate([start - lead, before[a], before[b], start[c] - 1, last[tail]]),
            np.concatenate([stop, (start - 1)[a], (start - 1)[b], start[c], block.off[1:][tail]]),
        )
        order = np.argsort(start, kind="stable")
        row, start, stop = row[order], start[order], stop[order]
    if _LEADS[block.data].any():
        odd = np.array([_ODD_SPACE.search(block.text(i)) is not None for i in range(len(block.off) - 1)], bool)
        if odd.any():
            keep, whole = ~odd[row], np.flatnonzero(odd)
            row, start, stop = np.concatenate([row[keep], whole]), np.concatenate([start[keep], block.off[whole]]), np.concatenate([stop[keep], block.off[whole + 1]])
            order = np.argsort(row, kind="stable")
            row, start, stop = row[order], start[order], stop[order]
    stops = (stop - start > 1) & _STOP[block.data[np.maximum(stop - 1, 0)]] & _PLAIN[block.data[np.maximum(stop - 2, 0)]] if len(row) else np.zeros(0, bool)
    at = np.repeat(np.arange(len(row)), 1 + stops)
    second = np.zeros(len(at), bool)
    second[np.cumsum(1 + stops)[stops] - 1] = True
    return row[at], np.where(second, stop[at] - 1, start[at]), np.where(stops[at] & ~second, stop[at] - 1, stop[at])


class Encoder:
    """ids(block) gives an int32 array of all ids of a block and the number of ids of each row."""

    def __init__(self, path: str, kind: str, specials_as_text: bool = False, cache: int = CACHE_PIECES):
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")  # tasks are the parallel units
        from tokenizers import Tokenizer

        self.tokenizer, self.spaced, self.most = Tokenizer.from_file(path), kind == "spaced", cache
        self.tokenizer.encode_special_tokens = specials_as_text
        added = [] if specials_as_text else [re.escape(t.content.encode()) for t in self.tokenizer.get_added_tokens_decoder().values()]
        self.added = re.compile(b"|".join(added), re.IGNORECASE) if added else None
        self.joint, self.glue = ("\n", "\n") if self.spaced else ("\x01", " \x01 ")
        (self.glue_id,) = self.tokenizer.encode(self.glue, add_special_tokens=False).ids
        self.clear()

    def clear(self) -> None:
        self.at: dict[int, int] = {}  # by hash of the piece
        self.start, self.size = np.zeros(1 << 12, np.int64), np.zeros(1 << 12, np.int64)
        self.ids_, self.used = np.zeros(1 << 14, np.int32), 0
        self.known = 0

    def _encoded(self, pieces: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all pieces and the number of each. Pieces go through the tokenizer joined by
        a separator that has one id; those in which it could hide go alone."""
        sizes, runs = np.zeros(len(pieces), np.int64), []
        joint = self.joint
        plain = [i for i, p in enumerate(pieces) if joint not in p and len(p) <= CACHE_BYTES and p[-1:] > " "]
        alone = [] if len(plain) == len(pieces) else sorted(set(range(len(pieces))) - set(plain))
        step = 256
        texts = [self.glue + self.glue.join([pieces[i] for i in plain[k : k + step]]) + self.glue for k in range(0, len(plain), step)]
        for e in self.tokenizer.encode_batch(texts, add_special_tokens=False):
            runs.append(np.array(e.ids, np.int32))
        flat = np.concatenate(runs) if runs else np.zeros(0, np.int32)
        marks = flat == self.glue_id
        at = np.flatnonzero(marks)
        gap = np.diff(at) - 1
        if runs:
            last = np.cumsum([len(x) for x in runs]) - 1  # a text's closing mark opens no piece
            gap = gap[~np.isin(at[:-1], last)]
        if len(gap) != len(plain) or (gap <= 0).any():
            plain, alone, flat = [], list(range(len(pieces))), flat[:0]
        else:
            sizes[plain] = gap
            flat = flat[~marks]
        if not alone:
            return flat, sizes
        own = [e.ids for e in self.tokenizer.encode_batch([pieces[i] for i in alone], add_special_tokens=False)]
        sizes[alone] = [len(x) for x in own]
        out = np.zeros(int(sizes.sum()), np.int32)
        is_plain = np.zeros(len(pieces), bool)
        is_plain[plain] = True
        where = np.repeat(is_plain, sizes)
        out[where] = flat
        out[~where] = [i for x in own for i in x]
        return out, sizes

    def _add(self, hashes: list[int], pieces: list[str]) -> None:
        flat, sizes = self._encoded(pieces)
        n = self.known
        while n + len(pieces) > len(self.start):
            self.start, self.size = np.resize(self.start, 2 * len(self.start)), np.resize(self.size, 2 * len(self.size))
        while self.used + len(flat) > len(self.ids_):
            self.ids_ = np.resize(self.ids_, 2 * len(self.ids_))
        self.ids_[self.used : self.used + len(flat)] = flat
        self.start[n : n + len(pieces)] = self.used + np.cumsum(sizes) - sizes
        self.size[n : n + len(pieces)] = sizes
        self.used, self.known = self.used + len(flat), n + len(pieces)
        self.at.update(zip(hashes, range(n, n + len(pieces)), strict=True))

    def ids(self, block: Block) -> tuple[np.ndarray, np.ndarray]:
        if self.added is None or not self.added.search(block.data.tobytes()):
            return self._ids(block)
        texts = [block.text(i) for i in range(len(block.off) - 1)]
        whole = [i for i, t in enumerate(texts) if self.added.search(t)]
        own = {i: e.ids for i, e in zip(whole, self.tokenizer.encode_batch([texts[i].decode() for i in whole], add_special_tokens=False), strict=True)}
        rest = [b"" if i in own else t for i, t in enumerate(texts)]
        out, size = self._ids(Block(block.lo, block.hi, np.frombuffer(b"".join(rest), np.uint8), np.concatenate([[0], np.cumsum([len(t) for t in rest])]).astype(np.int64)))
        parts = np.split(out, np.cumsum(size)[:-1])
        for i, x in own.items():
            parts[i], size[i] = np.array(x, np.int32), len(x)
        return np.concatenate(parts), size

    def _ids(self, block: Block) -> tuple[np.ndarray, np.ndarray]:
        if not self.spaced:  # this kind has no case
            block = Block(block.lo, block.hi, _LOWER[block.data], block.off)
        row, start, stop = pieces(block, self.spaced)
        hashes, first, back = np.unique(rolling(byte_codes(block.data), start, stop), return_index=True, return_inverse=True)
        if self.known > self.most or self.used > 8 * self.most:
            self.clear()
        names = hashes.tolist()
        index = np.fromiter(map(self.at.get, names, repeat(-1)), np.int64, len(names))
        missing = np.flatnonzero(index < 0)
        if len(missing):
            raw, long = block.data.tobytes(), []
            new = [raw[a:z].decode() for a, z in zip(start[first[missing]].tolist(), stop[first[missing]].tolist(), strict=True)]
            index[missing] = self.known + np.arange(len(missing))
            own = hashes[missing].tolist()
            self._add(own, new)
            long = [h for h, p in zip(own, new, strict=True) if len(p) > CACHE_BYTES]
            for h in long:  # would hold memory and hardly come again
                del self.at[h]
        index = index[back]
        size = self.size[index]
        total = np.concatenate([[0], np.cumsum(size)])
        out = self.ids_[np.arange(total[-1]) + np.repeat(self.start[index] - total[:-1], size)] if total[-1] else np.zeros(0, np.int32)
        edge = np.searchsorted(row, np.arange(len(block.off)))
        return out, total[edge[1:]] - total[edge[:-1]]


_encoders: dict[tuple, Encoder] = {}


def encoder(path: str, kind: str, specials_as_text: bool = False) -> Encoder:
    """One for each Python worker, so that the cache serves all its tasks."""
    key = path, kind, specials_as_text
    if key not in _encoders:
        _encoders[key] = Encoder(*key)
    return _encoders[key]


def public_path(name: str) -> str:
    from closure_engine import _tokenizer_assets

    return _tokenizer_assets.path(name)
