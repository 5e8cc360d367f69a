"""Vectorised word scanning over Arrow text columns.

A column is read as one byte buffer; words are maximal runs of bytes outside a separator class, so they never need a
Python string each.  All functions treat null as empty text.
"""

from __future__ import annotations

import ctypes

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

U64 = np.uint64
_STEP = 1 << 20
#: ASCII white space, the separator class of ``[^\x20\x09-\x0D]+``.
SPACES = bytes([32, *range(9, 14)])


def release() -> None:
    """Gives freed memory back to the system, so that idle Python workers stay small."""
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if trim is not None:
        trim(0)


def _stream(seed: int, n: int) -> np.ndarray:
    """n fixed odd 64-bit constants (splitmix sequence)."""
    with np.errstate(over="ignore"):
        return mix(np.arange(1, n + 1, dtype=U64) * U64(0x9E3779B97F4A7C15) + U64(seed)) | U64(1)


def mix(x: np.ndarray) -> np.ndarray:
    """Bijective 64-bit finaliser."""
    with np.errstate(over="ignore"):
        x = (x ^ (x >> U64(30))) * U64(0xBF58476D1CE4E5B9)
        x = (x ^ (x >> U64(27))) * U64(0x94D049BB133111EB)
        return x ^ (x >> U64(31))


_COEF = _stream(17, 256)
_FAR = U64(0xD6E8FEB86659FD93)


def table(separators: bytes = SPACES, lower: bool = False) -> np.ndarray:
    """256-entry byte map; separators become 0x20, other bytes keep their value (A-Z lowered on request)."""
    out = np.arange(256, dtype=np.uint8)
    if lower:
        out[65:91] += 32
    out[list(separators)] = 32
    return out


PLAIN, FOLDED = table(), table(lower=True)


def buffer_of(column) -> tuple[np.ndarray, np.ndarray]:
    """(bytes, offsets) of a string column; offsets has one entry more than rows."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks() if column.num_chunks != 1 else column.chunk(0)
    arr = column.cast(pa.large_binary())
    if arr.null_count:
        arr = arr.fill_null(b"")
    n = len(arr)
    if n == 0:
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    offs = np.frombuffer(arr.buffers()[1], np.int64)[arr.offset : arr.offset + n + 1]
    raw = arr.buffers()[2]
    data = np.frombuffer(raw, np.uint8) if raw is not None and raw.size else np.zeros(0, np.uint8)
    return data[offs[0] : offs[-1]], offs - offs[0]


def row_slices(column, most: int = 1 << 20):
    """(first row, rows) of consecutive pieces of about `most` text bytes, one row at least each."""
    size = pc.fill_null(pc.binary_length(column), 0).to_numpy(zero_copy_only=False) if len(column) else np.zeros(0, np.int64)
    piece = np.cumsum(size, dtype=np.int64) // most
    at = np.flatnonzero(np.r_[True, piece[1:] != piece[:-1]]) if len(size) else []
    yield from zip(at, np.diff(np.r_[at, len(size)]))


class Words:
    """Word boundaries of a text column: ``starts``/``ends`` (bytes), ``ptr`` (first word of each row), ``hash``."""

    def __init__(self, column, mapping: np.ndarray = PLAIN, hashed: bool = True):
        self.data, self.offs = buffer_of(column)
        cut = np.zeros(len(self.data) + 1, bool)
        cut[self.offs] = True
        starts, ends, hashes = [], [], []
        a, end = 0, len(self.data)
        while a < end:
            b = min(a + _STEP, end)
            while b < end and not (cut[b] or mapping[self.data[b]] == 32):  # a piece ends between words
                near = slice(b, min(b + 4096, end))
                hit = np.flatnonzero(cut[near] | (mapping[self.data[near]] == 32))
                b = b + int(hit[0]) if len(hit) else near.stop
            s, e, h = _scan(mapping[self.data[a:b]], cut[a:b], hashed)
            starts.append(s + a)
            ends.append(e + a)
            hashes.append(h)
            a = b
        empty = np.zeros(0, np.int64)
        self.starts = np.concatenate(starts) if starts else empty
        self.ends = np.concatenate(ends) if ends else empty
        self.hash = np.concatenate(hashes) if hashes and hashed else np.zeros(0, U64)
        self.ptr = np.searchsorted(self.starts, self.offs).astype(np.int64)
        self.rows = len(self.offs) - 1

    def counts(self) -> np.ndarray:
        return np.diff(self.ptr)

    def doc_of_word(self) -> np.ndarray:
        return np.repeat(np.arange(self.rows, dtype=np.int64), self.counts())


def _scan(data: np.ndarray, cut: np.ndarray, hashed: bool):
    gap = data == 32
    before = np.empty(len(gap), bool)
    before[0] = True
    before[1:] = gap[:-1]
    starts = np.flatnonzero(~gap & (before | cut))
    after = np.empty(len(gap), bool)
    after[-1] = True
    after[:-1] = gap[1:] | cut[1:]
    ends = np.flatnonzero(~gap & after) + 1
    if not hashed or not len(starts):
        return starts, ends, np.zeros(0, U64)
    edge = np.r_[0, starts, len(data)]
    at = np.arange(len(data), dtype=np.int32) - np.repeat(edge[:-1], np.diff(edge)).astype(np.int32)
    with np.errstate(over="ignore"):
        value = _COEF[at & 255]
        if (far := at >> 8).any():
            value = value + far.astype(U64) * _FAR
        value = value * (data.astype(U64) + U64(1))
        value[gap] = 0
        return starts, ends, mix(np.add.reduceat(value, starts))


_POLY = (U64(0x9FB21C651E98DF25), U64(0xC2B2AE3D27D4EB4F), U64(0xA24BAED4963EE407))


def grams(words: np.ndarray, k: int, which: int = 0) -> np.ndarray:
    """Hash of every run of k consecutive entries (len - k + 1 values, row borders ignored)."""
    if len(words) < k:
        return np.zeros(0, U64)
    n, base = len(words) - k + 1, _POLY[which]
    with np.errstate(over="ignore"):
        block, size, power = (mix(words ^ base) if which else words), 1, base
        out, have = None, 0
        while k:
            if k & 1:
                m = n + k * size - size  # runs that this and the remaining bits still need
                out = block if out is None else out[:m] * power + block[have : have + m]
                have += size
            k >>= 1
            if k:
                block = block[:-size] * power + block[size:]
                power, size = power * power, size * 2
        return mix(out[:n])


def inside(ptr: np.ndarray, k: int, total: int) -> np.ndarray:
    """Which of the total - k + 1 runs of k words stay within one row."""
    if total < k:
        return np.zeros(0, bool)
    ok = np.ones(total, bool)
    for b in range(1, k):  # the last k-1 words of each row start no run
        last = ptr[1:] - b
        ok[last[(last >= ptr[:-1]) & (last >= 0)]] = False
    return ok[: total - k + 1]


def pack(sorted_values: np.ndarray, bits: int = 64) -> bytes:
    """Ascending unsigned integers as byte planes of their differences, which block compressors shrink well."""
    kind = U64 if bits == 64 else np.uint32
    v = np.ascontiguousarray(sorted_values, kind)
    if not len(v):
        return b""
    d = np.empty_like(v)
    d[0] = v[0]
    d[1:] = v[1:] - v[:-1]
    return d.view(np.uint8).reshape(len(v), -1).T.tobytes()


def unpack(blob: bytes, bits: int = 64) -> np.ndarray:
    kind, width = (U64, 8) if bits == 64 else (np.uint32, 4)
    if not blob:
        return np.zeros(0, kind)
    planes = np.frombuffer(blob, np.uint8).reshape(width, -1).T
    with np.errstate(over="ignore"):
        return np.cumsum(np.ascontiguousarray(planes).view(kind).ravel(), dtype=kind)


def planes(values: np.ndarray) -> bytes:
    v = np.ascontiguousarray(values)
    return v.view(np.uint8).reshape(len(v), -1).T.tobytes() if len(v) else b""


def unplanes(blob: bytes, kind) -> np.ndarray:
    width = np.dtype(kind).itemsize
    return np.ascontiguousarray(np.frombuffer(blob, np.uint8).reshape(width, -1).T).view(kind).ravel() if blob else np.zeros(0, kind)
