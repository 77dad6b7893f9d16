"""Vectorised text kernels shared by the training-data operators.

Arrow string columns arrive as one byte buffer plus offsets, so tokenising and
hashing run as a few numpy passes over that buffer; no Python string is made.
Hashes are polynomials modulo 2**64 over a fixed table of random 64-bit values,
read off prefix sums, and finished with an avalanche mix. They depend on the
bytes alone: any partitioning of the input gives the same values.
"""

from __future__ import annotations

import numpy as np

U64 = np.uint64
_STEP = 0x9E3779B185EBCA87  # odd, so it has an inverse modulo 2**64


class _Local(dict):
    """A cache that is empty in every process it is sent to."""

    def __reduce__(self):
        return (_Local, ())


_POWERS = _Local()

SPACE, WORD, MARK = 0, 1, 2
#: Bytes of white space; every other ASCII byte that is no letter, digit or
#: underscore is a mark of its own; all bytes from 0x80 belong to words.
BYTE_CLASS = np.full(256, MARK, np.uint8)
BYTE_CLASS[[9, 10, 11, 12, 13, 32]] = SPACE
for _c in b"abcdefghijklmnopqrstuvwxyzABCDEFGHIJKLMNOPQRSTUVWXYZ0123456789_":
    BYTE_CLASS[_c] = WORD
BYTE_CLASS[128:] = WORD


def mix64(x: np.ndarray) -> np.ndarray:
    """Avalanche finaliser (splitmix64); a bijection on 64-bit words."""
    x = x.astype(U64, copy=True)
    with np.errstate(over="ignore"):
        x ^= x >> U64(30)
        x *= U64(0xBF58476D1CE4E5B9)
        x ^= x >> U64(27)
        x *= U64(0x94D049BB133111EB)
        x ^= x >> U64(31)
    return x


RANDOM_BYTE = mix64(np.arange(1, 257, dtype=U64) * U64(0x9E3779B97F4A7C15))


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """The first n powers of the step and of its inverse, grown on demand."""
    have = _POWERS.get("up")
    if have is None or len(have) < n:
        size = max(1 << 16, 1 << (int(n) - 1).bit_length())
        for name, step in (("up", _STEP), ("down", pow(_STEP, -1, 1 << 64))):
            p = np.full(size, step, U64)
            p[0] = 1
            with np.errstate(over="ignore"):
                _POWERS[name] = np.multiply.accumulate(p)
    return _POWERS["up"][:n], _POWERS["down"][:n]


def prefix_hash(values: np.ndarray) -> np.ndarray:
    """Prefix sums H with H[j] - H[i] = hash of values[i:j] shifted by i steps."""
    out = np.zeros(len(values) + 1, U64)
    with np.errstate(over="ignore"):
        np.cumsum(values * powers(len(values))[0], out=out[1:])
    return out


def range_hash(prefix: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """Mixed hash of each range [start, end)."""
    down = powers(len(prefix))[1]
    with np.errstate(over="ignore"):
        return mix64((prefix[end] - prefix[start]) * down[start])


def string_column(column) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Bytes, offsets (rows + 1) and null flags of an Arrow string array."""
    import pyarrow as pa

    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type):
        width = np.int64
    else:
        width = np.int32
    n = len(column)
    null = np.zeros(n, bool) if column.null_count == 0 else np.asarray(column.is_null())
    if n == 0:
        return np.zeros(0, np.uint8), np.zeros(1, np.int64), null
    _, offsets, data = column.buffers()
    offs = np.frombuffer(offsets, width)[column.offset : column.offset + n + 1].astype(np.int64)
    buf = np.zeros(0, np.uint8) if data is None else np.frombuffer(data, np.uint8)
    return buf[offs[0] : offs[-1]], offs - offs[0], null


def slices(offs: np.ndarray, limit: int = 1 << 20):
    """Row ranges holding about ``limit`` bytes each; a longer text stands alone."""
    lo, n = 0, len(offs) - 1
    while lo < n:
        hi = int(np.searchsorted(offs, offs[lo] + limit, "right")) - 1
        hi = min(n, max(hi, lo + 1))
        yield lo, hi
        lo = hi


def tokens(buf: np.ndarray, offs: np.ndarray, marks: bool) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Start, end and row of every token. ``marks``: each mark is a token too."""
    n = len(buf)
    if n == 0:
        z = np.zeros(0, np.int64)
        return z, z, z
    cls = BYTE_CLASS[buf]
    word = cls == WORD
    before = np.empty(n, bool)
    before[0], before[1:] = False, word[:-1]
    before[offs[:-1][offs[:-1] < n]] = False
    after = np.empty(n, bool)
    after[-1], after[:-1] = False, word[1:]
    after[offs[1:] - 1] = False
    first, last = word & ~before, word & ~after
    if marks:
        mark = cls == MARK
        first |= mark
        last |= mark
    start, end = np.flatnonzero(first), np.flatnonzero(last) + 1
    return start, end, np.searchsorted(offs, start, "right") - 1


def spaced(buf: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Start, end and row of every run of bytes without white space."""
    n = len(buf)
    if n == 0:
        z = np.zeros(0, np.int64)
        return z, z, z
    ink = BYTE_CLASS[buf] != SPACE
    before = np.empty(n, bool)
    before[0], before[1:] = False, ink[:-1]
    before[offs[:-1][offs[:-1] < n]] = False
    after = np.empty(n, bool)
    after[-1], after[:-1] = False, ink[1:]
    after[offs[1:] - 1] = False
    start, end = np.flatnonzero(ink & ~before), np.flatnonzero(ink & ~after) + 1
    return start, end, np.searchsorted(offs, start, "right") - 1


def token_hash(buf: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    return range_hash(prefix_hash(RANDOM_BYTE[buf]), start, end)


def segment_sum(values: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """Sum of values[start:end] for each segment; 0 where it is empty."""
    if len(values) == 0 or len(start) == 0:
        return np.zeros(len(start), values.dtype)
    end = np.maximum(start, end)
    at = np.stack([np.minimum(start, len(values)), np.minimum(end, len(values))], 1).ravel()
    padded = np.append(values, values.dtype.type(0))
    out = np.add.reduceat(padded, at)[::2]
    return np.where(end > start, out, 0).astype(values.dtype)


def run_starts(sorted_keys: np.ndarray) -> np.ndarray:
    """Index of the first element of each run of equal keys."""
    if len(sorted_keys) == 0:
        return np.zeros(0, np.int64)
    return np.flatnonzero(np.concatenate([[True], sorted_keys[1:] != sorted_keys[:-1]]))
