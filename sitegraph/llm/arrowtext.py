"""Vectorised text primitives over Arrow string buffers.

All functions work on the UTF-8 bytes of a slice of rows (``data`` uint8, ``offs`` int64 with
one more entry than rows); a null row is an empty text. A slice holds at most ``max_bytes``
unless a single text is longer, so memory follows the longest text, never the table.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

U = np.uint64
_rng = np.random.default_rng(20240611)
#: One random odd word per byte value, and the base of the polynomial word hash.
BYTE_WORD = _rng.integers(1, 2**63, 256, dtype=np.uint64) * U(2) + U(1)
BASE = U(0x9E3779B97F4A7C15)
INV_BASE = U(pow(int(BASE), -1, 1 << 64))
#: A-Z to a-z, every other byte unchanged.
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32
#: The six ASCII separators (space, tab, line feed, vertical tab, form feed, carriage return).
IS_SEP = np.zeros(256, bool)
IS_SEP[[32, 9, 10, 11, 12, 13]] = True

_pow = {"n": 0, "up": np.empty(0, np.uint64), "down": np.empty(0, np.uint64)}


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """BASE**i and BASE**-i for i < n (mod 2**64); grown when a longer slice needs it."""
    if _pow["n"] < n:
        size = max(n, 1 << 20)
        with np.errstate(over="ignore"):
            for key, b in (("up", BASE), ("down", INV_BASE)):
                p = np.full(size, b, np.uint64)
                p[0] = U(1)
                _pow[key] = np.multiply.accumulate(p)
        _pow["n"] = size
    return _pow["up"], _pow["down"]


def mix(h: np.ndarray, seed: int = 0) -> np.ndarray:
    """Finalising permutation of 64-bit words (public-domain avalanche constants)."""
    with np.errstate(over="ignore"):
        h = h + U((0x9E3779B97F4A7C15 * (seed + 1)) & 0xFFFFFFFFFFFFFFFF)
        h = (h ^ (h >> U(30))) * U(0xBF58476D1CE4E5B9)
        h = (h ^ (h >> U(27))) * U(0x94D049BB133111EB)
        return h ^ (h >> U(31))


def buffers(arr: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """UTF-8 bytes and offsets of a string array; nulls get length 0."""
    if isinstance(arr, pa.ChunkedArray):
        arr = arr.combine_chunks()
    if arr.null_count:
        arr = arr.fill_null("")
    kind = np.int64 if pa.types.is_large_string(arr.type) else np.int32
    n = len(arr)
    _, off, dat = arr.buffers()
    if n == 0 or off is None:
        return np.empty(0, np.uint8), np.zeros(n + 1, np.int64)
    o = np.frombuffer(off, kind, n + 1, arr.offset * np.dtype(kind).itemsize).astype(np.int64)
    d = np.frombuffer(dat, np.uint8) if dat is not None else np.empty(0, np.uint8)
    return d[o[0] : o[-1]], o - o[0]


def slices(arr: pa.Array, max_bytes: int = 1 << 19) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """Cut an array into (first row, end row, data, offs) pieces of about ``max_bytes``."""
    data, offs = buffers(arr)
    n, i = len(offs) - 1, 0
    while i < n:
        j = int(np.searchsorted(offs, offs[i] + max_bytes, "right")) - 1
        j = min(n, max(i + 1, j))
        yield i, j, data[offs[i] : offs[j]], offs[i : j + 1] - offs[i]
        i = j


def spans(keep: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Maximal runs of True within a text: starts, ends (exclusive), and runs per text."""
    n = len(keep)
    if n == 0:
        z = np.empty(0, np.int64)
        return z, z, np.zeros(len(offs) - 1, np.int64)
    edge = np.zeros(n + 1, bool)
    edge[offs] = True
    first = keep.copy()
    first[1:] &= ~keep[:-1] | edge[1:n]
    last = keep.copy()
    last[:-1] &= ~keep[1:] | edge[1:n]
    s, e = np.flatnonzero(first), np.flatnonzero(last) + 1
    return s, e, np.diff(np.searchsorted(s, offs))


def span_hashes(data: np.ndarray, s: np.ndarray, e: np.ndarray, lower: bool = True) -> np.ndarray:
    """64-bit hash of data[s:e] for every span (ASCII lower case if asked)."""
    n = len(data)
    if len(s) == 0:
        return np.empty(0, np.uint64)
    up, down = _powers(n + 1)
    with np.errstate(over="ignore"):
        c = np.zeros(n + 1, np.uint64)
        np.cumsum(BYTE_WORD[LOWER[data] if lower else data] * up[:n], out=c[1:])
        return mix((c[e] - c[s]) * down[s] + (e - s).astype(np.uint64))


def words(data: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """White-space words: hashes, starts, ends, words per text."""
    s, e, n = spans(~IS_SEP[data], offs)
    return span_hashes(data, s, e), s, e, n


def shingle_hashes(wh: np.ndarray, per: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of runs of ``k`` words, with repeats, and their number per text.

    A text of 1..k-1 words has one shingle, its whole sequence; no words, none."""
    first = np.concatenate(([0], np.cumsum(per)))
    out_n = np.where(per >= k, per - k + 1, (per > 0).astype(np.int64))
    total = int(out_n.sum())
    owner = np.repeat(np.arange(len(per)), out_n)
    start = first[:-1][owner] + (np.arange(total) - (np.cumsum(out_n) - out_n)[owner])
    h = np.zeros(total, np.uint64)
    left = first[1:][owner] - start
    with np.errstate(over="ignore"):
        for j in range(k):
            ok = left > j
            if ok.all():
                h = mix(h + wh[start + j], j + 1)
            else:
                h[ok] = mix(h[ok] + wh[start[ok] + j], j + 1)
    return h, out_n


def code_points(text: str) -> np.ndarray:
    return np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32)
