"""Vectorised words, word hashes and k-word hashes straight from Arrow string buffers.

A word is a maximal run of bytes that are not ASCII white space; UTF-8 never uses those bytes
inside a longer character, so byte runs and code-point runs agree.  Hashes are polynomial in the
odd base ``_R`` modulo 2**64, taken from prefix sums, then finalised with a 64-bit mixer, so the
cost is a few array passes a byte and no Python object per word.

Edge cases: a null or empty text has no words; a text without white space is one word of any length.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa

SPACE = np.zeros(256, bool)
SPACE[[0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D]] = True
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32

_R = 0x9E3779B97F4A7C15 | 1
_RINV = pow(_R, -1, 1 << 64)
#: A second base, for hashes that are independent of the first.
_S = 0xC2B2AE3D27D4EB4F | 1
_SINV = pow(_S, -1, 1 << 64)
_Q = 0xD1B54A32D192ED03 | 1
_QINV = pow(_Q, -1, 1 << 64)
#: Bytes hashed at a time.
CHUNK = 1 << 17

_tables: dict[int, np.ndarray] = {}


def _powers(base: int, n: int) -> np.ndarray:
    have = _tables.get(base)
    if have is None or len(have) < n:
        size = max(n, CHUNK + 1, 0 if have is None else 2 * len(have))
        have = np.full(size, base, np.uint64)
        have[0] = 1
        _tables[base] = have = np.multiply.accumulate(have)
    return have


def mix(h: np.ndarray) -> np.ndarray:
    h = h ^ (h >> np.uint64(31))
    h *= np.uint64(0xBF58476D1CE4E5B9)
    h ^= h >> np.uint64(29)
    h *= np.uint64(0x94D049BB133111EB)
    h ^= h >> np.uint64(32)
    return h


@dataclass
class Words:
    """Words of consecutive texts: ``bounds[i]:bounds[i+1]`` are those of text ``i``."""

    h: np.ndarray  # uint64
    start: np.ndarray  # byte offsets into data
    end: np.ndarray
    bounds: np.ndarray  # int64, one more than texts
    data: np.ndarray  # uint8
    offsets: np.ndarray  # byte offsets of the texts in data

    @property
    def counts(self) -> np.ndarray:
        return np.diff(self.bounds)

    def doc(self) -> np.ndarray:
        return np.repeat(np.arange(len(self.bounds) - 1), self.counts)


def buffers(arr: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Byte data and int64 offsets of a string array; nulls become empty."""
    if isinstance(arr, pa.ChunkedArray):
        arr = arr.combine_chunks()
    if arr.null_count:
        arr = arr.fill_null("" if not pa.types.is_binary(arr.type) else b"")
    wide = pa.types.is_large_string(arr.type) or pa.types.is_large_binary(arr.type)
    _, off, data = arr.buffers()
    off = np.frombuffer(off, np.int64 if wide else np.int32, len(arr) + 1, arr.offset * (8 if wide else 4)).astype(np.int64) if len(arr) else np.zeros(1, np.int64)
    data = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    return data[off[0] : off[-1]], off - off[0]


def slices(arr: pa.Array, limit: int = 1 << 20) -> Iterator[tuple[int, int]]:
    """Ranges of texts of about ``limit`` bytes each (one longer text stands alone)."""
    _, off = buffers(arr)
    i, n = 0, len(arr)
    while i < n:
        j = int(np.searchsorted(off, off[i] + limit, "right")) - 1
        j = min(n, max(i + 1, j))
        yield i, j
        i = j


def word_spans(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    solid = ~SPACE[data]
    n = len(data)
    if not n:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    first = solid.copy()
    first[1:] &= ~solid[:-1]
    last = solid.copy()
    last[:-1] &= ~solid[1:]
    cut = offsets[:-1][(offsets[:-1] < n) & (np.diff(offsets) > 0)]
    first[cut] = solid[cut]
    before = cut[cut > 0] - 1
    last[before] = solid[before]
    return np.flatnonzero(first), np.flatnonzero(last) + 1


def span_hash(data: np.ndarray, start: np.ndarray, end: np.ndarray, second: bool = False) -> np.ndarray:
    """Hashes of byte spans that are sorted and do not overlap; ``second`` takes another base."""
    base, inverse = (_S, _SINV) if second else (_R, _RINV)
    out = np.empty(len(start), np.uint64)
    i = 0
    while i < len(start):
        j = max(i + 1, int(np.searchsorted(end, start[i] + CHUNK, "right")))
        lo, hi = int(start[i]), int(end[j - 1])
        x = data[lo:hi].astype(np.uint64)
        x += np.uint64(1)
        x *= _powers(base, hi - lo)[: hi - lo]
        p = np.zeros(hi - lo + 1, np.uint64)
        np.cumsum(x, out=p[1:])
        s, e = start[i:j] - lo, end[i:j] - lo
        out[i:j] = (p[e] - p[s]) * _powers(inverse, hi - lo)[s]
        i = j
    out += (end - start).astype(np.uint64) * np.uint64(0x632BE59BD9B4E019)
    return mix(out)


def words(arr: pa.Array, lower: bool = False) -> Words:
    data, off = buffers(arr)
    if lower:
        data = LOWER[data]
    s, e = word_spans(data, off)
    return Words(span_hash(data, s, e), s, e, np.searchsorted(s, off).astype(np.int64), data, off)


def word_numbers(w: Words) -> np.ndarray:
    """A number for each word, equal for words of equal bytes and for no others."""
    size = w.end - w.start
    at = np.concatenate([[0], np.cumsum(size)])
    kind, width = (pa.large_binary(), np.int64) if at[-1] >= 1 << 31 else (pa.binary(), np.int32)
    keep = np.zeros(len(w.data) + 1, np.int8)
    np.add.at(keep, w.start, 1)
    np.add.at(keep, w.end, -1)
    solid = w.data[np.cumsum(keep[:-1]).astype(bool)]
    arr = pa.Array.from_buffers(kind, len(size), [None, pa.py_buffer(at.astype(width)), pa.py_buffer(np.ascontiguousarray(solid))])
    return arr.dictionary_encode().indices.to_numpy(zero_copy_only=False).astype(np.uint64)


def run_numbers(numbers: np.ndarray, length: int) -> np.ndarray:
    """A number for each run of ``length`` values, equal for equal runs and for no others: numbers of runs twice as long from pairs of shorter ones."""
    have, out = 1, numbers
    while have < length and len(out):
        step = min(have, length - have)
        out = np.unique((out[:-step] << np.uint64(32)) | out[step:], return_inverse=True)[1].astype(np.uint64) if len(out) > step else out[:0]
        have += step
    return out


def gram_hash(h: np.ndarray, start: np.ndarray, length) -> np.ndarray:
    """Order-keeping hashes of ``h[start : start + length]`` (``length`` one number or one for each)."""
    if not len(start):
        return np.zeros(0, np.uint64)
    out = np.empty(len(start), np.uint64)
    length = np.broadcast_to(np.asarray(length, np.int64), start.shape)
    end = start + length
    step = 1 << 16
    for i in range(0, len(start), step):
        s, e = start[i : i + step], end[i : i + step]
        lo, hi = int(s.min()), int(e.max())
        x = h[lo:hi] * _powers(_Q, hi - lo)[: hi - lo]
        p = np.zeros(hi - lo + 1, np.uint64)
        np.cumsum(x, out=p[1:])
        out[i : i + step] = (p[e - lo] - p[s - lo]) * _powers(_QINV, hi - lo)[s - lo]
    out += length.astype(np.uint64) * np.uint64(0x8CB92BA72F3D8DD7)
    return mix(out)


def starts(bounds: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Positions where a k-word window fits inside its text, and the number for each text."""
    n = np.maximum(np.diff(bounds) - k + 1, 0)
    total = int(n.sum())
    return np.repeat(bounds[:-1] - np.concatenate([[0], np.cumsum(n)[:-1]]), n) + np.arange(total), n


def code_points(data: np.ndarray) -> np.ndarray:
    """True where a byte begins a character."""
    return (data & 0xC0) != 0x80
