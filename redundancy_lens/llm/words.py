"""Vectorised word tables over UTF-8 buffers: word bounds, 64-bit word hashes and n-gram hashes.

Words are maximal runs of bytes other than space and the five ASCII controls from tab to carriage return.
All hashing is done on numpy arrays for a slice of documents at a time, so memory follows the
slice (about a megabyte of text, or one longer document) and not the Arrow batch.  Words that are told apart by
hashes have equal ones with a chance of 2**-64 a pair; :func:`distinct` compares bytes.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash

BLANK = np.zeros(256, dtype=bool)
BLANK[[0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D]] = True

#: Bytes of text hashed in one go.
SLICE = 1 << 20

_U = np.uint64
_MASK = (1 << 64) - 1


def mix(x: np.ndarray) -> np.ndarray:
    """Bijective 64-bit finaliser (shift and multiply rounds)."""
    x = x ^ (x >> _U(30))
    x = x * _U(0xBF58476D1CE4E5B9)
    x = x ^ (x >> _U(27))
    x = x * _U(0x94D049BB133111EB)
    return x ^ (x >> _U(31))


def seeded(n: int, seed: int) -> np.ndarray:
    """``n`` fixed pseudo-random 64-bit numbers."""
    return mix(np.arange(1, n + 1, dtype=_U) * _U(0x9E3779B97F4A7C15) + _U(seed * 0x632BE59BD9B4E019 & _MASK))


#: Ranges of more bytes than this are hashed by the library, one by one.
LONG = 128

_TAILS = np.array([(1 << 8 * i) - 1 for i in range(9)], dtype=_U)


class Bytes:
    """Groups of eight bytes read anywhere in a buffer, as little-endian integers."""

    def __init__(self, data: np.ndarray) -> None:
        padded = np.zeros(len(data) + 8, dtype=np.uint8)
        padded[: len(data)] = data
        self.view = np.ndarray((len(data) + 1,), dtype="<u8", buffer=padded, strides=(1,))

    def at(self, places: np.ndarray, left: np.ndarray) -> np.ndarray:
        """Eight bytes from each place, those beyond ``left`` as zeros."""
        return self.view[places] & _TAILS[np.minimum(left, 8)]


def hash_ranges(data: np.ndarray, starts: np.ndarray, ends: np.ndarray, stream: int = 0) -> np.ndarray:
    """64-bit hash of each byte range; streams are independent.

    Eight bytes at a time go through a bijective finaliser, so ranges of one length up to eight bytes never collide and
    no structure of a text (repeats, complements) survives from one step to the next.
    """
    size = ends - starts
    seed = _U((2 * stream + 1) * 0xD1342543DE82EF95 & _MASK)
    if not len(starts):
        return np.empty(0, dtype=_U)
    read = Bytes(data)
    out = mix(size.astype(_U) * _U(0x9E3779B97F4A7C15) + seed ^ read.at(starts, size))
    rest, done = np.flatnonzero((size > 8) & (size <= LONG)), 8
    while len(rest):
        left = size[rest] - done
        out[rest] = mix(out[rest] ^ read.at(starts[rest] + done, left))
        rest, done = rest[left > 8], done + 8
    for i in np.flatnonzero(size > LONG).tolist():
        out[i] = xxhash.xxh3_64_intdigest(data[int(starts[i]) : int(ends[i])].tobytes(), seed=stream + 1)
    return out


def same_bytes(data: np.ndarray, starts: np.ndarray, size: np.ndarray, others: np.ndarray) -> bool:
    """Whether each range holds the bytes of the range of the same size that starts at ``others``."""
    rest, done = np.flatnonzero(starts != others), 0
    if not len(rest):
        return True
    read = Bytes(data)
    while len(rest):
        left = size[rest] - done
        if (read.at(starts[rest] + done, left) != read.at(others[rest] + done, left)).any():
            return False
        rest, done = rest[left > 8], done + 8
    return True


def distinct(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(index of the first range of each kind, kind of each range): ranges are of a kind only if their bytes are equal.

    Hashes group the ranges and a comparison of the bytes proves it; should it fail, the ranges are grouped by their bytes.
    """
    _, first, kind = np.unique(hash_ranges(data, starts, ends), return_index=True, return_inverse=True)
    size, head = ends - starts, first[kind]
    if (size == size[head]).all() and same_bytes(data, starts, size, starts[head]):
        return first, kind
    raw, names = data.tobytes(), {}
    kind = np.array([names.setdefault(raw[a:b], len(names)) for a, b in zip(starts.tolist(), ends.tolist(), strict=True)], dtype=np.int64)
    return np.unique(kind, return_index=True)[1], kind


def ngram(h: np.ndarray, k: int, seed: int = 1) -> np.ndarray:
    """Hash of every run of ``k`` consecutive values; the result is ``k - 1`` shorter (empty if there are fewer than ``k``)."""
    if len(h) < k:
        return np.empty(0, dtype=_U)
    q = int(seeded(seed + 1, 77)[seed]) | 1
    acc, acc_len, cur, cur_len, rest = None, 0, h, 1, k
    while rest:
        if rest & 1:
            if acc is None:
                acc, acc_len = cur, cur_len
            else:
                m = len(cur) - acc_len
                acc = cur[:m] * _U(pow(q, acc_len, 1 << 64)) + acc[cur_len : cur_len + m]
                acc_len += cur_len
        rest >>= 1
        if rest:
            cur = cur[:-cur_len] * _U(pow(q, cur_len, 1 << 64)) + cur[cur_len:]
            cur_len *= 2
    return mix(acc[: len(h) - k + 1])


@dataclass
class Slice:
    """Words of some whole documents. ``doc`` holds each word's row in the slice, ``first`` each row's first word (and the end)."""

    lo: int
    rows: int
    data: np.ndarray
    offsets: np.ndarray
    starts: np.ndarray
    ends: np.ndarray
    doc: np.ndarray
    first: np.ndarray

    def hashes(self, stream: int = 0, data: np.ndarray | None = None) -> np.ndarray:
        return hash_ranges(self.data if data is None else data, self.starts, self.ends, stream)

    def whole(self, k: int) -> np.ndarray:
        """For each n-gram position, whether its ``k`` words are of one document."""
        n = len(self.doc) - k + 1
        return self.doc[:n] == self.doc[k - 1 :] if n > 0 else np.zeros(0, dtype=bool)


def utf8(column: pa.Array | pa.ChunkedArray) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and 64-bit offsets of a string column; null is the empty text."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if isinstance(column, pa.ChunkedArray):
        column = pa.concat_arrays(column.chunks)
    if column.null_count:
        column = column.fill_null("")
    wide = pa.types.is_large_string(column.type)
    n, start = len(column), column.offset
    if not n:
        return np.empty(0, np.uint8), np.zeros(1, np.int64)
    _, off, raw = column.buffers()
    offsets = np.frombuffer(off, dtype=np.int64 if wide else np.int32)[start : start + n + 1].astype(np.int64)
    data = np.frombuffer(raw, dtype=np.uint8) if raw is not None else np.empty(0, np.uint8)
    return data[offsets[0] : offsets[-1]], offsets - offsets[0]


def slices(column: pa.Array, target: int = SLICE) -> Iterator[Slice]:
    """Word tables of successive groups of whole documents of about ``target`` bytes."""
    data, offsets = utf8(column)
    n, lo = len(offsets) - 1, 0
    while lo < n:
        hi = max(lo + 1, int(np.searchsorted(offsets, offsets[lo] + target, side="right")) - 1)
        hi = min(hi, n)
        yield word_table(data[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo], lo)
        lo = hi


def word_table(data: np.ndarray, offsets: np.ndarray, lo: int = 0) -> Slice:
    rows = len(offsets) - 1
    if len(data):
        blank = BLANK[data]
        edge = np.zeros(len(data) + 1, dtype=bool)
        edge[offsets] = True
        before = np.empty(len(data), dtype=bool)
        before[0] = True
        before[1:] = blank[:-1]
        after = np.empty(len(data), dtype=bool)
        after[-1] = True
        after[:-1] = blank[1:]
        starts = np.flatnonzero(~blank & (before | edge[:-1]))
        ends = np.flatnonzero(~blank & (after | edge[1:])) + 1
    else:
        starts = ends = np.zeros(0, dtype=np.int64)
    first = np.searchsorted(starts, offsets)
    doc = np.repeat(np.arange(rows), np.diff(first))
    return Slice(lo, rows, data, offsets, starts, ends, doc, first)


def repeated_in_doc(doc: np.ndarray, h: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Two flags for each (document, hash): it occurs again anywhere in its document; it occurred earlier there."""
    n = len(h)
    twice, later = np.zeros(n, dtype=bool), np.zeros(n, dtype=bool)
    if n > 1:
        order = np.lexsort((h, doc))
        same = (doc[order[1:]] == doc[order[:-1]]) & (h[order[1:]] == h[order[:-1]])
        later[order[1:][same]] = True
        twice[order[1:][same]] = True
        twice[order[:-1][same]] = True
    return twice, later


def cover(marks: np.ndarray, length: int, total: int) -> np.ndarray:
    """Positions inside a run of ``length`` that starts at any marked position."""
    delta = np.zeros(total + 1, dtype=np.int32)
    at = np.flatnonzero(marks)
    np.add.at(delta, at, 1)
    np.add.at(delta, np.minimum(at + length, total), -1)
    return np.cumsum(delta[:-1]) > 0
