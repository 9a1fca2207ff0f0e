"""The head of MD5 digests of many short strings at once: what draw_key() gives in SQL, by arrays over a batch of rows."""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa

_TURNS = ((7, 12, 17, 22), (5, 9, 14, 20), (4, 11, 16, 23), (6, 10, 15, 21))
_ADD = [np.uint32(int(abs(math.sin(i + 1)) * 2**32)) for i in range(64)]
_START = [np.uint32(x) for x in (0x67452301, 0xEFCDAB89, 0x98BADCFE, 0x10325476)]
#: Bytes of a message of one block, and messages at once (their words stay in the processor's cache).
ONE_BLOCK, CHUNK = 55, 8192


def _first_word(m: np.ndarray) -> np.ndarray:
    """First 32 bits of the digests, as a number, of messages in one padded block each; m: 16 words by message."""
    a, b, c, d = (np.full(m.shape[1], x) for x in _START)
    t, f = np.empty_like(a), np.empty_like(a)
    for i in range(61):  # the last three of the 64 steps change the other words alone
        if i < 16:
            k = i
            np.bitwise_xor(c, d, out=f)
            f &= b
            f ^= d
        elif i < 32:
            k = (5 * i + 1) % 16
            np.bitwise_xor(b, c, out=f)
            f &= d
            f ^= c
        elif i < 48:
            k = (3 * i + 5) % 16
            np.bitwise_xor(b, c, out=f)
            f ^= d
        else:
            k = 7 * i % 16
            np.invert(d, out=f)
            f |= b
            f ^= c
        f += a
        f += _ADD[i]
        f += m[k]
        turn = _TURNS[i // 16][i % 4]
        np.right_shift(f, np.uint32(32 - turn), out=t)
        f <<= np.uint32(turn)
        f |= t
        f += b
        a, b, c, d, f = d, f, b, c, a
    return (b + _START[0]).byteswap()


def heads(ids: pa.Array, tails: list[bytes]):
    """For each tail the first eight hex digits, as numbers, of the md5 of every id with that tail; (tail number, row numbers, heads) by parts.

    Ids are strings without nulls; messages longer than a block are left out: ``longer`` says which.
    """
    ids = ids.cast(pa.string())
    off = np.frombuffer(ids.buffers()[1], np.int32)[ids.offset : ids.offset + len(ids) + 1]
    data = np.frombuffer(ids.buffers()[2] or b"", np.uint8)
    size = np.diff(off)
    for n in np.unique(size):
        rows = np.flatnonzero(size == n)
        for at in range(0, len(rows), CHUNK):
            own = rows[at : at + CHUNK]
            block = np.zeros((len(own), 64), np.uint8)
            block[:, : min(n, 64)] = data[off[own][:, None] + np.arange(min(n, 64))]
            for k, tail in enumerate(tails):
                end = n + len(tail)
                if end > ONE_BLOCK:
                    continue
                block[:, n:] = 0
                block[:, n:end] = np.frombuffer(tail, np.uint8)
                block[:, end] = 0x80
                block[:, 56:58] = 8 * end & 0xFF, 8 * end >> 8
                yield k, own, _first_word(np.ascontiguousarray(block.view("<u4").T))


def longer(ids: pa.Array, tail: bytes) -> np.ndarray:
    """Rows whose message with the tail does not fit a block."""
    off = np.frombuffer(ids.cast(pa.string()).buffers()[1], np.int32)[ids.offset : ids.offset + len(ids) + 1]
    return np.flatnonzero(np.diff(off) + len(tail) > ONE_BLOCK)
