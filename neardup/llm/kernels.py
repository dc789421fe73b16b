"""Vectorised byte kernels shared by the Arrow-side operators.

Everything here works on a *chunk*: the UTF-8 bytes of a few documents laid end to
end, with document offsets. Chunks hold about ``CHUNK_BYTES`` bytes (a longer document
is a chunk of its own), so the temporaries stay a small multiple of that whatever the
Arrow batch holds.
"""

from __future__ import annotations

import ctypes
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa

CHUNK_BYTES = 1 << 19
KEPT_POWERS = 1 << 20

#: ASCII lower-casing, A-Z only.
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32

#: Bytes that separate words: space and 0x09-0x0D.
IS_SPACE = np.zeros(256, dtype=bool)
IS_SPACE[[0x20, *range(0x09, 0x0E)]] = True

_ODD = np.uint64(0x9E3779B97F4A7C15)
_MIX1 = np.uint64(0xBF58476D1CE4E5B9)
_MIX2 = np.uint64(0x94D049BB133111EB)
_BASE = 0xD6E8FEB86659FD93  # odd, so it has an inverse modulo 2**64
_BASE_INVERSE = pow(_BASE, -1, 1 << 64)
_powers: list[np.ndarray] = [np.ones(1, np.uint64), np.ones(1, np.uint64)]


def release() -> None:
    """Gives memory that a task no longer needs back to the system; workers outlive their tasks."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (OSError, AttributeError):  # another C library
        pass


def trimmed(run: Callable) -> Callable:
    """``run`` over a partition's batches, which frees its memory at the end."""

    def wrapped(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        try:
            yield from run(batches)
        finally:
            release()

    return wrapped


def trimmed_group(run: Callable) -> Callable:
    """``run`` over a group's tables, which frees its memory after it; takes as many tables as ``run``."""

    def one(a: pa.Table) -> pa.Table:
        out = run(a)
        release()
        return out

    def two(a: pa.Table, b: pa.Table) -> pa.Table:
        out = run(a, b)
        release()
        return out

    return two if run.__code__.co_argcount == 2 else one


def mix(x: np.ndarray) -> np.ndarray:
    """A fixed bijection on 64-bit words whose output bits all depend on all input bits."""
    x = x ^ (x >> np.uint64(30))
    x *= _MIX1
    x ^= x >> np.uint64(27)
    x *= _MIX2
    x ^= x >> np.uint64(31)
    return x


_rng = np.random.default_rng(20240611)
#: A random word for each byte value; makes short strings spread before mixing.
BYTE_WORD = _rng.integers(1, 1 << 63, 256, dtype=np.uint64) | np.uint64(1)


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """The first n powers of the hash base and of its inverse; tables up to KEPT_POWERS stay between calls."""
    if len(_powers[0]) >= n:
        return _powers[0][:n], _powers[1][:n]
    size = min(KEPT_POWERS, 1 << int(n - 1).bit_length()) if n <= KEPT_POWERS else n
    made = []
    for base in (_BASE, _BASE_INVERSE):
        p = np.full(size, np.uint64(base))
        p[0] = 1
        made.append(np.multiply.accumulate(p))
    if size <= KEPT_POWERS:
        _powers[:] = made
    return made[0][:n], made[1][:n]


def distinct(x: np.ndarray) -> np.ndarray:
    """Distinct values, ascending, by sorting (the library's hashing is several times slower on words)."""
    x = np.sort(x)
    return x[np.concatenate(([True], x[1:] != x[:-1]))] if len(x) else x


def numbered(x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distinct values, ascending, and the place of each value among them (int32)."""
    order = np.argsort(x)
    x = x[order]
    fresh = np.concatenate(([True], x[1:] != x[:-1]))[: len(x)]
    back = np.empty(len(x), np.int32)
    back[order] = np.cumsum(fresh) - 1
    return x[fresh], back


def prefix_hash(data: np.ndarray) -> np.ndarray:
    """Running polynomial hash modulo 2**64, with a leading 0 (length n + 1)."""
    out = np.zeros(len(data) + 1, np.uint64)
    np.cumsum(BYTE_WORD[data] * powers(len(data))[0], out=out[1:])
    return out


def span_hash(prefix: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """64-bit hash of each span of the bytes behind ``prefix``; equal bytes, equal hash."""
    inverse = powers(len(prefix))[1]
    h = (prefix[end] - prefix[start]) * inverse[start]
    h += (end - start).astype(np.uint64) * _ODD
    return mix(h)


def chunks(column: pa.Array) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """Yields (first row, end row, bytes, offsets of length rows + 1); a null text is empty."""
    column = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    if pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type):
        kind = np.int64
    else:
        kind = np.int32
    n = len(column)
    if n == 0:
        return
    if column.null_count:
        column = column.fill_null("" if pa.types.is_string(column.type) or pa.types.is_large_string(column.type) else b"")
    _, offsets, data = column.buffers()
    offsets = np.frombuffer(offsets, kind)[column.offset : column.offset + n + 1].astype(np.int64)
    whole = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    row = 0
    while row < n:
        end = int(np.searchsorted(offsets, offsets[row] + CHUNK_BYTES, "right")) - 1
        end = min(max(end, row + 1), n)
        yield row, end, whole[offsets[row] : offsets[end]], offsets[row : end + 1] - offsets[row]
        row = end


def words(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Start and end of each word, and how many words each document has."""
    solid = ~IS_SPACE[data]
    edge = np.zeros(len(data) + 1, bool)  # a document's end is a word's end too
    edge[offsets] = True
    begin = solid.copy()
    begin[1:] &= ~solid[:-1] | edge[1:-1]
    stop = solid.copy()
    stop[:-1] &= ~solid[1:] | edge[1:-1]
    start, end = np.flatnonzero(begin), np.flatnonzero(stop) + 1
    return start, end, np.diff(np.searchsorted(start, offsets))
