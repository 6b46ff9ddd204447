"""Token ids of whole text columns, equal to the tokenizers library's and several times faster.

The byte-level pre-tokeniser's cuts are found with numpy on code points, each distinct piece goes to
the library once, and a bounded table keeps its ids. Texts that hold a character beyond U+024F, where
character classes may differ between Unicode versions, or one of the vocabulary's added tokens go to the
library whole.
"""

from __future__ import annotations

import unicodedata
from collections.abc import Iterator
from itertools import chain

import numpy as np
from tokenizers import Tokenizer

from .textvec import KEPT, mix64, slices, span_hashes

_PLAIN = 0x250
_SPACE, _LETTER, _NUMBER, _OTHER = 0, 1, 2, 3
_CLASS = np.full(_PLAIN, _OTHER, np.uint8)
for _c in range(_PLAIN):
    _k = unicodedata.category(chr(_c))[0]
    _CLASS[_c] = _LETTER if _k == "L" else _NUMBER if _k == "N" else _OTHER
_CLASS[[9, 10, 11, 12, 13, 0x20, 0x85, 0xA0]] = _SPACE
_CHAR = mix64(np.arange(_PLAIN, dtype=np.uint64) + np.uint64(7919))
#: Endings that the pre-tokeniser cuts off behind an apostrophe.
ENDINGS = ("s", "t", "re", "ve", "m", "ll", "d")
#: Pieces that a worker keeps, about 100 bytes each: a text of the corpus brings some new ones, and one met again
#: after the table was emptied costs the library's time once more.
_TABLE_PIECES = 600_000
_LONG_PIECE = 48


class PieceTable:
    """Ids of pieces by hash; emptied when it has _TABLE_PIECES of them, so memory is bounded."""

    def __init__(self, path: str):
        self.tk = Tokenizer.from_file(path)
        self.added = [t.content.encode() for t in self.tk.get_added_tokens_decoder().values() if t.content]
        self.line_end = self.plain(["\n"])[0][0]
        self.clear()

    def clear(self) -> None:
        self.index: dict[int, int] = {}
        self.first, self.count = np.zeros(1024, np.int64), np.zeros(1024, np.int64)
        self.pool, self.used = np.zeros(4096, np.uint32), 0

    def plain(self, texts: list[str]) -> list[list[int]]:
        return [e.ids for e in self.tk.encode_batch_fast(texts, add_special_tokens=False)]

    def split_ids(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Ids of pieces and how many each has. Joined by line ends they are still the same pieces,
        so one call of the library serves thousands; those that are blank go alone."""
        joined = self.tk.encode_batch_fast(["\n" + "\n".join(texts)], add_special_tokens=False)[0]
        ids = np.array(joined.ids, np.uint32)
        cut = np.flatnonzero(ids == self.line_end)
        if len(cut) == len(texts):
            return ids[ids != self.line_end], np.diff(np.append(cut, len(ids))) - 1
        alone = self.plain(texts)
        return np.array(list(chain.from_iterable(alone)), np.uint32), np.array([len(x) for x in alone], np.int64)

    def add(self, keys: list[int], texts: list[str]) -> np.ndarray:
        blank = [i for i, x in enumerate(texts) if not x.strip()]
        order = [i for i, x in enumerate(texts) if x.strip()] + blank
        solid = len(order) - len(blank)
        parts = [self.split_ids([texts[i] for i in order[:solid]])] if solid else []
        if blank:
            alone = self.plain([texts[i] for i in blank])
            parts.append((np.array(list(chain.from_iterable(alone)), np.uint32), np.array([len(x) for x in alone], np.int64)))
        ids, count = (np.concatenate([p[j] for p in parts]) for j in (0, 1))
        k, m = len(self.index), len(order)
        self.first = np.concatenate((self.first[:k], self.used + np.cumsum(count) - count))
        self.count = np.concatenate((self.count[:k], count))
        if self.used + len(ids) > len(self.pool):
            self.pool = np.concatenate((self.pool, np.zeros(max(len(self.pool), len(ids)), np.uint32)))
        self.pool[self.used : self.used + len(ids)] = ids
        self.used += len(ids)
        self.index.update(zip([keys[i] for i in order], range(k, k + m), strict=True))
        out = np.empty(m, np.int64)
        out[order] = np.arange(k, k + m)
        return out

    def encode(self, cps: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Ids of plain code points cut at ``at`` into rows, and where each row's ids begin."""
        starts = pieces(cps, at)
        if not len(starts):
            return np.empty(0, np.uint32), np.zeros(len(at), np.int64)
        ends = np.append(starts[1:], len(cps))
        keys = span_hashes(_CHAR[cps], starts, ends)
        unique, where, back = np.unique(keys, return_index=True, return_inverse=True)
        if len(self.index) + len(unique) > _TABLE_PIECES and self.index:
            self.clear()
        get = self.index.get
        slot = np.fromiter((get(k, -1) for k in unique.tolist()), np.int64, len(unique))
        miss = np.flatnonzero(slot < 0)
        if len(miss):
            text = cps.astype("<u4").tobytes().decode("utf-32-le")
            a, b = starts[where[miss]].tolist(), ends[where[miss]].tolist()
            slot[miss] = self.add(unique[miss].tolist(), [text[i:j] for i, j in zip(a, b, strict=True)])
        pick = slot[back]
        length = self.count[pick]
        run = np.concatenate(([0], np.cumsum(length)))
        ids = self.pool[np.repeat(self.first[pick] - run[:-1], length) + np.arange(run[-1])]
        return ids, run[np.searchsorted(starts, at)]


def pieces(cps: np.ndarray, at: np.ndarray) -> np.ndarray:
    """Where the pre-tokeniser begins a piece, over rows that begin and end at ``at``."""
    n = len(cps)
    if not n:
        return np.empty(0, np.int64)
    kind = _CLASS[cps]
    edge = np.zeros(n + 1, bool)
    edge[at] = True
    edge[0] = edge[n] = True
    space = kind == _SPACE
    was = np.empty(n, np.uint8)
    was[0], was[1:] = 9, kind[:-1]
    was_blank = np.empty(n, bool)
    was_blank[0], was_blank[1:] = False, cps[:-1] == 0x20
    to_word = np.empty(n, bool)
    to_word[-1], to_word[:-1] = False, ~space[1:]
    to_word &= ~edge[1:]
    after_space = was == _SPACE
    start = edge[:n] | (~space & np.where(after_space, ~was_blank, was != kind)) | (space & (~after_space | to_word))
    marks = np.flatnonzero(cps == 0x27)
    if len(marks):
        for i in marks.tolist():
            if not start[i]:
                continue
            end = int(at[np.searchsorted(at, i, "right")]) if i < at[-1] else n
            tail = "".join(map(chr, cps[i + 1 : min(i + 3, end)].tolist()))
            for e in ENDINGS:
                if tail.startswith(e):
                    start[i + 1] = False if i + 1 < n and not edge[i + 1] else start[i + 1]
                    stop = i + 1 + len(e)
                    if stop < end and not (space[stop] and not start[stop]):
                        start[stop] = True
                    break
    return np.flatnonzero(start)


_tables: dict[str, PieceTable] = KEPT.setdefault("tokens", {})


def table(path: str) -> PieceTable:
    if path not in _tables:
        _tables[path] = PieceTable(path)
    return _tables[path]


def _holding(data: np.ndarray, offsets: np.ndarray, added: list[bytes]) -> np.ndarray:
    """Rows whose bytes hold one of the added tokens."""
    raw, rows = data.tobytes(), set()
    for token in added:
        i = raw.find(token)
        while i >= 0:
            r = int(np.searchsorted(offsets, i, "right")) - 1
            rows.add(r)
            i = raw.find(token, int(offsets[r + 1]))  # one that crosses into the next row costs that row a plain pass
    return np.array(sorted(rows), np.int64)


def encode_column(col, path: str) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """(first row, row after the last, ids, where each row's ids begin), slice by slice."""
    t = table(path)
    for lo, hi, data, offsets in slices(col):
        if not len(data):
            yield lo, hi, np.empty(0, np.uint32), np.zeros(hi - lo + 1, np.int64)
            continue
        cps = np.frombuffer(data.tobytes().decode("utf-8").encode("utf-32-le"), np.uint32)
        lead = np.concatenate(([0], np.cumsum((data & 0xC0) != 0x80)))
        at = lead[offsets]
        rare = np.flatnonzero(cps >= _PLAIN)
        odd = np.union1d(np.searchsorted(at, rare, "right") - 1, _holding(data, offsets, t.added))
        if not len(odd):
            yield lo, hi, *t.encode(cps, at)
            continue
        keep = np.ones(len(cps), bool)
        for r in odd.tolist():
            keep[at[r] : at[r + 1]] = False
        sizes = np.diff(at)
        sizes[odd] = 0
        ids, begin = t.encode(cps[keep], np.concatenate(([0], np.cumsum(sizes))))
        rows = [ids[a:b] for a, b in zip(begin[:-1], begin[1:], strict=True)]
        raw = data.tobytes()
        whole = t.plain([raw[offsets[r] : offsets[r + 1]].decode("utf-8") for r in odd.tolist()])
        for r, x in zip(odd.tolist(), whole, strict=True):
            rows[r] = np.array(x, np.uint32)
        yield lo, hi, np.concatenate(rows), np.concatenate(([0], np.cumsum([len(x) for x in rows])))
