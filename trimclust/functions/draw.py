"""Random numbers that depend on ids, step and seed alone: the same in every partitioning, after every
retry and in other engines."""

from __future__ import annotations

import hashlib
import math

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F


def _text(*parts) -> Column:
    return F.concat_ws("|", *(p.cast("string") if isinstance(p, Column) else F.lit(str(p)) for p in parts))


def unit(*parts) -> Column:
    """A number strictly between 0 and 1."""
    return (F.conv(F.substring(F.md5(_text(*parts)), 1, 8), 16, 10).cast("double") + 0.5) / 4294967296.0


def normal(*parts) -> Column:
    """A standard normal number by the polar form of two uniform ones."""
    return F.sqrt(-2.0 * F.log(unit(*parts, "r"))) * F.cos(2.0 * math.pi * unit(*parts, "a"))


def unit_value(*parts) -> float:
    """The same number as ``unit`` in Python."""
    return (int(hashlib.md5("|".join(map(str, parts)).encode()).hexdigest()[:8], 16) + 0.5) / 4294967296.0


def unit_values(ids, *rest) -> np.ndarray:
    """``unit_value(id, *rest)`` of many ids."""
    return Draws(ids).units(*rest)


#: Ids from which md5 is computed for all of them at once, and ids of a part that stays in the cache.
MANY, CHUNK = 2048, 16384
#: Fixed values of md5: what each round adds, how far it turns, and the start.
_ADD = [int(abs(math.sin(i + 1)) * 4294967296) for i in range(64)]
_TURN = [t for four in ((7, 12, 17, 22), (5, 9, 14, 20), (4, 11, 16, 23), (6, 10, 15, 21)) for t in four * 4]
_LEFT, _RIGHT = ([np.array(t, np.uint32) for t in ts] for ts in (_TURN, [32 - t for t in _TURN]))
_START = (0x67452301, 0xEFCDAB89, 0x98BADCFE, 0x10325476)


def _word_of(i: int) -> int:
    """The word of the message that round ``i`` takes."""
    return (i, (5 * i + 1) % 16, (3 * i + 5) % 16, 7 * i % 16)[i // 16]


def _first_words(words: list, fixed: list[int], n: int) -> np.ndarray:
    """The first four bytes of md5, as the little-endian word, of ``n`` messages of one block; word i is
    ``words[i]`` (varying, or None) plus ``fixed[i]``."""
    a, b, c, d = (np.full(n, v, np.uint32) for v in _START)
    f, g = np.empty(n, np.uint32), np.empty(n, np.uint32)
    for i in range(61):  # the last three rounds leave the first word alone
        kind, w = i // 16, _word_of(i)
        if kind == 0:
            np.bitwise_xor(c, d, out=f)
            np.bitwise_and(f, b, out=f)
            np.bitwise_xor(f, d, out=f)
        elif kind == 1:
            np.bitwise_xor(b, c, out=f)
            np.bitwise_and(f, d, out=f)
            np.bitwise_xor(f, c, out=f)
        elif kind == 2:
            np.bitwise_xor(b, c, out=f)
            np.bitwise_xor(f, d, out=f)
        else:
            np.invert(d, out=f)
            np.bitwise_or(f, b, out=f)
            np.bitwise_xor(f, c, out=f)
        np.add(f, a, out=f)
        np.add(f, np.uint32((_ADD[i] + fixed[w]) & 0xFFFFFFFF), out=f)
        if words[w] is not None:
            np.add(f, words[w], out=f)
        np.left_shift(f, _LEFT[i], out=g)
        np.right_shift(f, _RIGHT[i], out=f)
        np.bitwise_or(f, g, out=f)
        np.add(f, b, out=a)
        a, b, c, d = d, a, b, c
    # after 61 rounds the new value lies in b; three more make it the first word
    return b + np.uint32(_START[0])


class Draws:
    """Draws of the same ids at many steps: what the ids add to the messages is made once."""

    def __init__(self, ids):
        self.ids = np.asarray(ids, np.int64)
        self.groups: list[tuple[np.ndarray, int, list[np.ndarray]]] = []
        if len(self.ids) >= MANY:
            text = self.ids.astype("S20")
            size = np.char.str_len(text)
            raw = text.view(np.uint8).reshape(len(text), 20)
            for n in np.unique(size).tolist():
                rows = np.flatnonzero(size == n)
                words = np.ascontiguousarray(raw[rows]).view("<u4")
                self.groups.append((rows, n, [np.ascontiguousarray(words[:, j]) for j in range(-(-n // 4))]))

    def units(self, *rest) -> np.ndarray:
        """``unit_value(id, *rest)`` of each id."""
        tail = "|".join(("", *map(str, rest))).encode()
        if len(self.ids) < MANY or 20 + len(tail) > 55:
            md5 = hashlib.md5
            body = b"".join([md5(b"%d%b" % (i, tail)).digest()[:4] for i in self.ids.tolist()])
            return (np.frombuffer(body, ">u4").astype(float) + 0.5) / 4294967296.0
        out = np.empty(len(self.ids), np.uint32)
        for rows, n, words in self.groups:
            block = bytes(n) + tail + b"\x80"
            block += bytes(56 - len(block)) + (8 * (n + len(tail))).to_bytes(8, "little")
            fixed = np.frombuffer(block, "<u4").tolist()
            for i in range(0, len(rows), CHUNK):
                part = [w[i : i + CHUNK] for w in words]
                out[rows[i : i + CHUNK]] = _first_words(part + [None] * (16 - len(part)), fixed, len(rows[i : i + CHUNK]))
        return (out.byteswap().astype(float) + 0.5) / 4294967296.0


def unit_sql(*parts: str) -> str:
    """The same number in SQL of other engines; parts are SQL expressions."""
    joined = " || '|' || ".join(f"CAST({p} AS VARCHAR)" for p in parts)
    return f"((CAST('0x' || substr(md5({joined}), 1, 8) AS BIGINT) + 0.5) / 4294967296.0)"
