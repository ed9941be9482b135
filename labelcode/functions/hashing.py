"""One portable hash: the first 32 bits of md5, so that any engine draws the same numbers."""

from __future__ import annotations

import hashlib
import math

import numpy as np
import pyarrow as pa
from pyspark.sql import Column
from pyspark.sql import functions as F

SPAN = float(1 << 32)


def draw(*parts: Column | str | int) -> Column:
    """An integer in 0 .. 2^32 - 1 from parts joined by ':'. Strings are literals, columns are columns."""
    cols = [F.lit(str(p)) if isinstance(p, (str, int)) else p.cast("string") for p in parts]
    return F.conv(F.substring(F.md5(F.concat_ws(":", *cols)), 1, 8), 16, 10).cast("bigint")


def unit(*parts: Column | str | int) -> Column:
    return draw(*parts) / SPAN


def draw_local(*parts: str | int) -> int:
    """``draw`` of plain values, outside the engine."""
    return int(hashlib.md5(":".join(map(str, parts)).encode()).hexdigest()[:8], 16)


#: Of md5: additive constants, rotations by round, first state, and rows hashed at a time (their words stay in the cache).
_ADD = [int(abs(math.sin(i + 1)) * 2**32) for i in range(64)]
_ADDED = [np.uint32(x) for x in _ADD]
_LEFT = [np.uint32(s) for four in ((7, 12, 17, 22), (5, 9, 14, 20), (4, 11, 16, 23), (6, 10, 15, 21)) for s in four * 4]
_RIGHT = [np.uint32(32 - s) for s in _LEFT]
_START, _ROWS = (0x67452301, 0xEFCDAB89, 0x98BADCFE, 0x10325476), 32768


def _first_word(m: list, n: int) -> np.ndarray:
    """The first 32 bits of md5 of n messages of one block; a word of ``m`` is an array, or a number where all messages have the same."""
    a, b, c, d = (np.full(n, s, np.uint32) for s in _START)
    f, t = np.empty(n, np.uint32), np.empty(n, np.uint32)
    for i in range(61):  # the other three rounds do not touch the first word
        if i < 16:
            g = i
            np.bitwise_xor(c, d, out=f)
            f &= b
            f ^= d
        elif i < 32:
            g = (5 * i + 1) % 16
            np.bitwise_xor(b, c, out=f)
            f &= d
            f ^= c
        elif i < 48:
            g = (3 * i + 5) % 16
            np.bitwise_xor(b, c, out=f)
            f ^= d
        else:
            g = 7 * i % 16
            np.invert(d, out=f)
            f |= b
            f ^= c
        a += f
        if isinstance(m[g], int):
            a += np.uint32((m[g] + _ADD[i]) & 0xFFFFFFFF)
        else:
            a += m[g]
            a += _ADDED[i]
        np.right_shift(a, _RIGHT[i], out=t)
        a <<= _LEFT[i]
        a |= t
        a += b
        a, b, c, d = d, a, b, c
    b += np.uint32(_START[0])
    return b.byteswap()


def draws_local(start: str, ids: pa.Array, ends: list[str]) -> np.ndarray:
    """(ids, ends): ``draw`` of start, id and end, for string ids; hashed column-wise, messages over one block of md5 by the library."""
    ids = ids.cast(pa.string())
    head, tails = f"{start}:".encode(), [f":{e}".encode() for e in ends]
    offsets = np.frombuffer(ids.buffers()[1], np.int32)[ids.offset : ids.offset + len(ids) + 1].astype(np.int64)
    data = np.frombuffer(ids.buffers()[2] or b"", np.uint8)
    out, sizes = np.empty((len(ids), len(ends)), np.uint32), np.diff(offsets)
    for size in np.unique(sizes).tolist():
        rows = np.flatnonzero(sizes == size)
        for at in range(0, len(rows), _ROWS):
            own = rows[at : at + _ROWS]
            text = data[offsets[own][:, None] + np.arange(size)]
            if len(head) + size + max(map(len, tails), default=0) > 55:
                starts = [head + x.tobytes() for x in text]
                out[own] = np.frombuffer(b"".join([hashlib.md5(x + e).digest() for x in starts for e in tails]), ">u4")[::4].reshape(len(own), len(tails))
                continue
            block = np.zeros((len(own), 64), np.uint8)
            block[:, : len(head)] = np.frombuffer(head, np.uint8)
            block[:, len(head) : len(head) + size] = text
            varied = range(len(head) // 4, -(-(len(head) + size) // 4))
            words = {j: np.ascontiguousarray(block[:, 4 * j : 4 * j + 4]).view("<u4")[:, 0] for j in varied}
            for e, tail in enumerate(tails):
                whole = bytearray(64)
                whole[: len(head)] = head
                stop = len(head) + size + len(tail)
                whole[len(head) + size : stop + 1] = tail + b"\x80"
                whole[56:] = (8 * stop).to_bytes(8, "little")
                same = np.frombuffer(whole, "<u4").tolist()
                out[own, e] = _first_word([words[j] | np.uint32(same[j]) if j in words else same[j] for j in range(16)], len(own))
    return out
