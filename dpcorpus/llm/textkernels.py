"""Vectorised kernels over UTF-8 text in Arrow buffers: words, hashes, sorted-set codecs.

Words are hashed by SipHash (one round a lane of eight bytes, three at the end), so texts cannot be
written that collide by their structure, as they can for polynomial hashes modulo 2**64. A hash is a
function of content and key: the key is part of what a job sends out, so every executor and every
retry agrees.
"""

from __future__ import annotations

import contextlib
import ctypes
import hashlib
import secrets
from collections.abc import Iterator

import numpy as np
import pyarrow as pa

U64 = np.uint64
STEP = U64(0xD1342543DE82EF95)
BLANK = np.zeros(256, bool)
BLANK[[0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D]] = True
LOWERED = np.arange(256, dtype=np.uint8)
LOWERED[65:91] += 32
Key = tuple[int, int]
#: For hashes that never leave a task, and for tests.
FIXED_KEY: Key = (0x243F6A8885A308D3, 0x13198A2E03707344)
#: Fixed values of SipHash: the four words that the key is mixed with.
SIP_START = (0x736F6D6570736575, 0x646F72616E646F6D, 0x6C7967656E657261, 0x7465646279746573)
#: Keeps the first n bytes of a little-endian lane.
LANE_MASK = np.array([(1 << 8 * n) - 1 for n in range(9)], U64)
#: Longer strings are hashed one by one by a library.
LANE_BYTES = 64
#: Strings hashed at once, so that their state stays in the cache.
SLICE = 1 << 14
#: Bytes of text that are hashed at once.
STRIDE = 1 << 21


def new_key() -> Key:
    return secrets.randbits(64), secrets.randbits(64)


def lanes(data: np.ndarray) -> np.ndarray:
    """The eight bytes from each place on, and from the end, as a little-endian number; zeros follow the data."""
    wide = np.zeros(len(data) + 8, np.uint8)
    wide[: len(data)] = data
    return np.ndarray(len(data) + 1, "<u8", wide, strides=(1,))


def _sip_round(v: list[np.ndarray]) -> None:
    def turned(x: np.ndarray, n: int) -> np.ndarray:
        return (x << U64(n)) | (x >> U64(64 - n))

    v[0] = v[0] + v[1]
    v[2] = v[2] + v[3]
    v[1] = turned(v[1], 13) ^ v[0]
    v[3] = turned(v[3], 16) ^ v[2]
    v[0] = turned(v[0], 32) + v[3]
    v[2] = v[2] + v[1]
    v[1] = turned(v[1], 17) ^ v[2]
    v[3] = turned(v[3], 21) ^ v[0]
    v[2] = turned(v[2], 32)


def _sip(view: np.ndarray, starts: np.ndarray, sizes: np.ndarray, key: Key) -> np.ndarray:
    state = [np.full(len(starts), x ^ key[i & 1], U64) for i, x in enumerate(SIP_START)]
    count, at, size, v = sizes // 8 + 1, starts, sizes, state
    rows = np.arange(len(starts))
    for j in range(int(count.max())):
        if j:
            rows = np.flatnonzero(count > j)
            at, size, v = starts[rows] + 8 * j, sizes[rows], [x[rows] for x in state]
        lane = view[at] & LANE_MASK[np.clip(size - 8 * j, 0, 8)]
        lane[size < 8 * j + 8] |= (size[size < 8 * j + 8].astype(U64) & U64(255)) << U64(56)
        v[3] = v[3] ^ lane
        _sip_round(v)
        v[0] = v[0] ^ lane
        if j:
            for x, new in zip(state, v, strict=True):
                x[rows] = new
        else:
            state = v
    state[2] = state[2] ^ U64(255)
    for _ in range(3):
        _sip_round(state)
    return state[0] ^ state[1] ^ state[2] ^ state[3]


def span_hashes(data: np.ndarray, starts: np.ndarray, ends: np.ndarray, key: Key = FIXED_KEY) -> np.ndarray:
    """64-bit hash of each string of bytes from a start to its end."""
    out, sizes, view = np.zeros(len(starts), U64), ends - starts, lanes(data)
    for a in range(0, len(starts), SLICE):
        out[a : a + SLICE] = _sip(view, starts[a : a + SLICE], np.minimum(sizes[a : a + SLICE], LANE_BYTES), key)
    secret = b"".join(k.to_bytes(8, "little") for k in key)
    for i in np.flatnonzero(sizes > LANE_BYTES).tolist():
        out[i] = int.from_bytes(hashlib.blake2b(data[starts[i] : ends[i]].tobytes(), digest_size=8, key=secret).digest(), "little")
    return out


def same_spans(data: np.ndarray, a: np.ndarray, sizes: np.ndarray, other: np.ndarray, b: np.ndarray, other_sizes: np.ndarray) -> bool:
    """Whether each string of ``data`` equals its partner in ``other``, byte by byte."""
    if not np.array_equal(sizes, other_sizes):
        return False
    x, y, rows = lanes(data), lanes(other), np.arange(len(a))
    for j in range(0, min(int(sizes.max(initial=0)), LANE_BYTES), 8):
        if j:
            rows = np.flatnonzero(sizes > j)
        if (((x[a[rows] + j] ^ y[b[rows] + j]) & LANE_MASK[np.minimum(sizes[rows] - j, 8)]) != 0).any():
            return False
    return all(np.array_equal(data[a[i] : a[i] + sizes[i]], other[b[i] : b[i] + sizes[i]]) for i in np.flatnonzero(sizes > LANE_BYTES).tolist())


def mix(x: np.ndarray) -> np.ndarray:
    """Finalizer that spreads each bit of a 64-bit value over all others."""
    x = x ^ (x >> U64(30))
    x *= U64(0xBF58476D1CE4E5B9)
    x ^= x >> U64(27)
    x *= U64(0x94D049BB133111EB)
    x ^= x >> U64(31)
    return x


def trim() -> None:
    """Hands memory that is free back to the system at a task's end, as workers live on between stages."""
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):  # only some C libraries have it
        ctypes.CDLL(None).malloc_trim(0)


def buffers(column: pa.Array | pa.ChunkedArray) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and offsets of a string column; nulls are empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    column = column.fill_null("").cast(pa.large_string())
    offsets = np.frombuffer(column.buffers()[1], np.int64)[column.offset : column.offset + len(column) + 1] if len(column) else np.zeros(1, np.int64)
    data = np.frombuffer(column.buffers()[2], np.uint8) if column.buffers()[2] is not None else np.zeros(0, np.uint8)
    return data[offsets[0] : offsets[-1]], offsets - offsets[0]


def blocks(offsets: np.ndarray, limit: int = 1 << 21) -> Iterator[tuple[int, int]]:
    """Ranges of rows with at most ``limit`` bytes together; a longer text comes alone."""
    n, a = len(offsets) - 1, 0
    while a < n:
        b = max(a + 1, int(np.searchsorted(offsets, offsets[a] + limit, "right")) - 1)
        yield a, b
        a = b


def text_blocks(column: pa.Array, limit: int = 1 << 21) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """(first row, end row, bytes, offsets) for each block of a string column."""
    data, offsets = buffers(column)
    for a, b in blocks(offsets, limit):
        yield a, b, data[offsets[a] : offsets[b]], offsets[a : b + 1] - offsets[a]


def word_spans(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts and ends of the runs without white space, and each row's first word."""
    inside = ~BLANK[data]
    edge = np.zeros(len(data) + 1, bool)
    edge[offsets] = True
    start, end = inside.copy(), inside.copy()
    start[1:] &= ~inside[:-1] | edge[1:-1]
    end[:-1] &= ~inside[1:] | edge[1:-1]
    starts, ends = np.flatnonzero(start), np.flatnonzero(end) + 1
    return starts, ends, np.searchsorted(starts, offsets)


def word_strides(data: np.ndarray, limit: int = STRIDE) -> Iterator[tuple[int, int]]:
    """Ranges of about ``limit`` bytes that no word crosses; only a longer word makes one longer."""
    a, n = 0, len(data)
    while a < n:
        b = min(n, a + limit)
        if b < n:
            gaps = np.flatnonzero(BLANK[data[a + 1 : b + 1]])
            if len(gaps):
                b = a + 1 + int(gaps[-1])
            else:
                while b < n and not len(gaps := np.flatnonzero(BLANK[data[b : b + limit]])):
                    b = min(n, b + limit)
                b = b + int(gaps[0]) if b < n else n
        yield a, b
        a = b


def word_table(data: np.ndarray, offsets: np.ndarray, lower: bool = True, key: Key = FIXED_KEY) -> tuple[np.ndarray, ...]:
    """Each word's 64-bit hash, its bytes and its last byte, and each row's first word; long texts are worked off in strides."""
    found, first = [], np.zeros(len(offsets), np.int64)
    for a, b in word_strides(data):
        part = LOWERED[data[a:b]] if lower else data[a:b]
        starts, ends, _ = word_spans(part, np.clip(offsets - a, 0, b - a))
        found.append((span_hashes(part, starts, ends, key), (ends - starts).astype(np.int32), part[ends - 1]))
        first += np.searchsorted(starts + a, offsets)
    hashes, sizes, last = [np.concatenate(x) for x in zip(*found, strict=True)] if found else (np.zeros(0, U64), np.zeros(0, np.int32), np.zeros(0, np.uint8))
    return hashes, sizes, last, first


def word_hashes(data: np.ndarray, offsets: np.ndarray, lower: bool = True, key: Key = FIXED_KEY) -> tuple[np.ndarray, np.ndarray]:
    """64-bit hash of each word and each row's first word."""
    hashes, _, _, first = word_table(data, offsets, lower, key)
    return hashes, first


def combine(hashes: np.ndarray, k: int) -> np.ndarray:
    """Hash of each ``k`` neighbouring values, from their hashes."""
    n = len(hashes) - k + 1
    if n <= 0:
        return np.zeros(0, U64)
    out, factor = np.zeros(n, U64), U64(1)
    with np.errstate(over="ignore"):
        for i in range(k):
            out += hashes[i : i + n] * factor
            factor = U64((int(factor) * int(STEP)) % 2**64)
    return mix(out + U64(k))


def pack_sorted(values: np.ndarray) -> bytes:
    """Ascending 64-bit values as differences, byte plane by byte plane, compressed."""
    gaps = np.diff(values, prepend=U64(0))
    return pa.compress(np.ascontiguousarray(gaps.view(np.uint8).reshape(-1, 8).T).tobytes(), codec="zstd", asbytes=True)


def unpack_sorted(data: bytes, n: int) -> np.ndarray:
    planes = np.frombuffer(pa.decompress(data, decompressed_size=8 * n, codec="zstd", asbytes=True), np.uint8)
    return np.cumsum(np.ascontiguousarray(planes.reshape(8, n).T).reshape(-1).view(U64), dtype=U64)


def pack_counts(values: np.ndarray) -> bytes:
    """Small counts, byte plane by byte plane, compressed."""
    x = np.ascontiguousarray(values.astype(np.uint32))
    return pa.compress(np.ascontiguousarray(x.view(np.uint8).reshape(-1, 4).T).tobytes(), codec="zstd", asbytes=True)


def unpack_counts(data: bytes, n: int) -> np.ndarray:
    planes = np.frombuffer(pa.decompress(data, decompressed_size=4 * n, codec="zstd", asbytes=True), np.uint8)
    return np.ascontiguousarray(planes.reshape(4, n).T).reshape(-1).view(np.uint32)


def unique_counts(values: np.ndarray, counts: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Distinct values in order and the sum of their counts (of ones without counts)."""
    if counts is None:
        values = np.sort(values)
        order = None
    else:
        order = np.argsort(values)
        values = values[order]
    if not len(values):
        return values, np.zeros(0, np.int64)
    heads = np.flatnonzero(np.concatenate(([True], values[1:] != values[:-1])))
    if order is None:
        return values[heads], np.diff(np.append(heads, len(values)))
    return values[heads], np.add.reduceat(counts[order].astype(np.int64), heads)
