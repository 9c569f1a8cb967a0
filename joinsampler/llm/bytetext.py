"""Arrow text columns as byte arrays: words, spans and their polynomial hashes, without a Python object for each word."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

#: Bytes of text that one step of the array code handles (a longer document is handled alone).
SLICE = 2 << 20
U = np.uint64
#: Odd multipliers of the two rolling hashes, and the two multipliers of the finaliser.
BASES = (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F)
SPACE = np.zeros(256, bool)
SPACE[[0x20, *range(0x09, 0x0E)]] = True


def text_slices(column: pa.Array) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """(first row, rows, bytes, offsets) for runs of rows of about ``SLICE`` bytes; a null text has no bytes."""
    n = len(column)
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    large = pa.types.is_large_string(column.type)
    off = np.frombuffer(column.buffers()[1], np.int64 if large else np.int32)[column.offset : column.offset + n + 1].astype(np.int64) if n else np.zeros(1, np.int64)
    data = np.frombuffer(column.buffers()[2], np.uint8) if n and column.buffers()[2] else np.zeros(0, np.uint8)
    at = 0
    while at < n:
        to = max(at + 1, int(np.searchsorted(off, off[at] + SLICE, "right")) - 1)
        yield at, to - at, data[off[at] : off[to]], off[at : to + 1] - off[at]
        at = to


def mix64(h: np.ndarray) -> np.ndarray:
    h = h ^ (h >> U(33))
    h = h * U(0xFF51AFD7ED558CCD)
    h ^= h >> U(33)
    h *= U(0xC4CEB9FE1A85EC53)
    return h ^ (h >> U(33))


_POWERS: dict[int, tuple[np.ndarray, np.ndarray]] = {}


def powers(base: int, n: int) -> tuple[np.ndarray, np.ndarray]:
    """base**i and base**-i modulo 2**64 for i below n at least."""
    if base not in _POWERS or len(_POWERS[base][0]) < n:
        size = max(1 << 16, 1 << (n - 1).bit_length())
        pair = []
        for b in (base, pow(base, -1, 1 << 64)):
            p = np.ones(1, U)
            while len(p) < size:
                p = np.concatenate([p, p * U(pow(b, len(p), 1 << 64))])
            pair.append(p)
        _POWERS[base] = (pair[0], pair[1])
    return _POWERS[base]


def span_hashes(values: np.ndarray, starts: np.ndarray, ends: np.ndarray, base: int, block: int = 1 << 18) -> np.ndarray:
    """Rabin-Karp hashes of ``values[start:end]``, from differences of one running sum; starts ascend."""
    out = np.empty(len(starts), U)
    at = 0
    while at < len(starts):
        low = int(starts[at])
        to = max(at + 1, int(np.searchsorted(starts, low + block)))
        high = int(ends[at:to].max())
        p, inv = powers(base, high - low + 1)
        total = np.zeros(high - low + 1, U)
        np.cumsum((values[low:high].astype(U) + U(1)) * p[: high - low], out=total[1:])
        s, e = starts[at:to] - low, ends[at:to] - low
        out[at:to] = (total[e] - total[s]) * inv[s]
        at = to
    return mix64(out)


def find_words(buf: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(start, end, text number) of every word between ASCII white space; texts do not run into each other."""
    if not len(buf):
        none = np.zeros(0, np.int64)
        return none, none, none
    inside = ~SPACE[buf]
    first, last = inside.copy(), inside.copy()
    first[1:] &= ~inside[:-1]
    last[:-1] &= ~inside[1:]
    cut = off[1:-1][(off[1:-1] > 0) & (off[1:-1] < len(buf))]
    first[cut] = inside[cut]
    last[cut - 1] = inside[cut - 1]
    starts = np.flatnonzero(first)
    return starts, np.flatnonzero(last) + 1, np.searchsorted(off, starts, "right") - 1


def planes(a: np.ndarray) -> bytes:
    """The bytes of an array, all lowest bytes first: small numbers leave planes of zeros that compress away."""
    return np.ascontiguousarray(a.view(np.uint8).reshape(-1, a.itemsize).T).tobytes()


def unplanes(raw: bytes | memoryview, dtype, n: int) -> np.ndarray:
    size = np.dtype(dtype).itemsize
    return np.ascontiguousarray(np.frombuffer(raw, np.uint8, n * size).reshape(size, n).T).reshape(-1).view(dtype)


def pack(*arrays: np.ndarray) -> bytes:
    return b"".join(np.array([len(a)], np.int64).tobytes() + planes(a) for a in arrays)


def unpack(raw: bytes, *dtypes) -> list[np.ndarray]:
    out, at = [], 0
    for d in dtypes:
        n = int(np.frombuffer(raw, np.int64, 1, at)[0])
        size = n * np.dtype(d).itemsize
        out.append(unplanes(memoryview(raw)[at + 8 : at + 8 + size], d, n))
        at += 8 + size
    return out


def runs(change: np.ndarray) -> np.ndarray:
    """First positions of runs, where ``change[i]`` says that element i+1 differs from element i."""
    return np.concatenate([[0], np.flatnonzero(change) + 1])
