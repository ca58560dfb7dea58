"""Whole texts as flat byte arrays: words, fingerprints and shingles with numpy.

An Arrow batch of texts is one byte buffer with offsets, so lower-casing,
word splitting and hashing are passes over that buffer, not over Python strings.
"""

from __future__ import annotations

import contextlib
import ctypes

import numpy as np
import pyarrow as pa
import xxhash

CHUNK_BYTES = 1 << 20
#: The separators of words, space and \t..\r.
SEPARATORS = (0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D)

_U = np.uint64


MIXERS = np.random.Generator(np.random.PCG64(20240607)).integers(1, 2**63, 64, dtype=np.uint64) * _U(2) + _U(1)
#: Masks of the first k bytes of a little-endian number.
_FIRST = np.array([(1 << (8 * k)) - 1 for k in range(9)], np.uint64)
LONG_SLICE = 64


def flat(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(bytes, offsets) of a string or binary array; null is empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if column.null_count:
        column = column.fill_null("" if pa.types.is_string(column.type) or pa.types.is_large_string(column.type) else b"")
    wide = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    _, offs, data = column.buffers()
    offsets = np.frombuffer(offs, np.int64 if wide else np.int32)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    buf = np.frombuffer(data, np.uint8) if data is not None else np.empty(0, np.uint8)
    return buf[offsets[0] : offsets[-1]], offsets - offsets[0]


def pieces(offsets: np.ndarray, limit: int = CHUNK_BYTES):
    """Row ranges of at most `limit` bytes (a longer row stands alone)."""
    lo, n = 0, len(offsets) - 1
    while lo < n:
        hi = max(lo + 1, int(np.searchsorted(offsets, offsets[lo] + limit, "right")) - 1)
        yield lo, min(hi, n)
        lo = min(hi, n)


_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_IS_SEPARATOR = np.zeros(256, bool)
_IS_SEPARATOR[list(SEPARATORS)] = True


def lower(buf: np.ndarray) -> np.ndarray:
    return _LOWER[buf]


def words(buf: np.ndarray, offsets: np.ndarray):
    """(start, end, row) of every word; words never cross rows."""
    if not len(buf):
        z = np.empty(0, np.int64)
        return z, z, z
    sep = _IS_SEPARATOR[buf]
    edge = np.zeros(len(buf) + 1, bool)
    edge[offsets] = True
    start = ~sep
    start[1:] &= sep[:-1] | edge[1:-1]
    end = ~sep
    end[:-1] &= sep[1:] | edge[1:-1]
    s, e = np.flatnonzero(start), np.flatnonzero(end) + 1
    return s, e, np.searchsorted(offsets, s, "right") - 1


def mixed(x: np.ndarray) -> np.ndarray:
    """A bijective 64-bit finaliser."""
    x = x ^ (x >> _U(33))
    x *= _U(0xFF51AFD7ED558CCD)
    x ^= x >> _U(33)
    x *= _U(0xC4CEB9FE1A85EC53)
    x ^= x >> _U(33)
    return x


def eights(buf: np.ndarray) -> np.ndarray:
    """The eight bytes from each place on as one number; zeros stand behind the end."""
    padded = np.zeros(len(buf) + 8, np.uint8)
    padded[: len(buf)] = buf
    return np.ndarray((len(buf) + 1,), "<u8", padded, strides=(1,))


def slice_prints(buf: np.ndarray, start: np.ndarray, end: np.ndarray, seed: int = 0) -> np.ndarray:
    """64-bit hashes of buf[start:end], of the bytes alone.

    Eight bytes at a time are mixed into a state by a function that is not linear in them; slices of at
    most seven bytes never share a hash. Slices over LONG_SLICE bytes go through xxHash.
    """
    size = end - start
    here = eights(buf)
    first = here[start] & _FIRST[np.minimum(size, 8)]
    state = mixed(np.where(size < 8, first | size.astype(np.uint64) << _U(56), first * MIXERS[seed] + size.astype(np.uint64)) ^ MIXERS[seed + 2])
    at = np.flatnonzero((size > 8) & (size <= LONG_SLICE))
    k = 8
    while len(at):
        block = here[start[at] + k] & _FIRST[np.minimum(size[at] - k, 8)]
        state[at] = mixed(state[at] * MIXERS[seed + 4] + block)
        k += 8
        at = at[size[at] > k]
    for i in np.flatnonzero(size > LONG_SLICE):
        state[i] = xxhash.xxh3_64_intdigest(buf[start[i] : end[i]].tobytes(), seed + 1)
    return state


def window_prints(buf: np.ndarray, width: int) -> np.ndarray:
    """64-bit hashes of buf[i:i+width] for every i; width is 8 at least. Doubles the hashed length from 8 bytes on, mixing each time."""
    if len(buf) < width:
        return np.empty(0, np.uint64)
    h = eights(buf)[: len(buf) - 7] * MIXERS[6]
    h ^= h >> _U(32)
    span = 8
    while span < width:
        step = min(span, width - span)
        both = h[: len(h) - step] * MIXERS[7]
        both += h[step:]
        both ^= both >> _U(29)
        h, span = both, span + step
    return mixed(h)


def shingles(buf: np.ndarray, offsets: np.ndarray, width: int = 5) -> list[np.ndarray]:
    """For each row the sorted distinct fingerprints of its `width`-word shingles.

    A row of fewer words has its whole word sequence as one; without words it has none.
    """
    n = len(offsets) - 1
    low = lower(buf)
    s, e, row = words(low, offsets)
    if not len(s):
        return [np.empty(0, np.uint64)] * n
    h = slice_prints(low, s, e)
    first = np.searchsorted(row, np.arange(n + 1))
    m = max(0, len(h) - width + 1)
    grams = np.zeros(m, np.uint64)
    for k in range(width):
        grams += h[k : k + m] * MIXERS[k]
    grams = mixed(grams)
    out = []
    for r in range(n):
        a, b = first[r], first[r + 1]
        if b - a >= width:
            out.append(np.unique(grams[a : b - width + 1]))
        elif b > a:
            part = h[a:b]
            out.append(mixed(np.array([np.append(part * MIXERS[8 : 8 + b - a], MIXERS[40 + b - a]).sum()], np.uint64)))
        else:
            out.append(np.empty(0, np.uint64))
    return out


def give_back() -> None:
    """Return freed memory to the system: workers outlive their tasks, and what one stage left would count in the next."""
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):  # other C libraries have no such call
        ctypes.CDLL("libc.so.6").malloc_trim(0)
