"""Texts of an Arrow column as one array of bytes, and vectorised hashing over it."""

from __future__ import annotations

import contextlib
import ctypes
import re
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa

_BASE = 0x9E3779B97F4A7C15
_SALT, _SALT2 = (np.random.default_rng(42).integers(0, 1 << 63, 512, dtype=np.uint64) * np.uint64(2) + np.uint64(1)).reshape(2, 256)
SPACE = np.zeros(256, bool)
SPACE[[0x20, *range(0x09, 0x0E)]] = True


def flat(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(bytes, offsets) of a string or binary column; null cells are empty."""
    wide = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    if not len(column):
        return np.empty(0, np.uint8), np.zeros(1, np.int64)
    _, where, data = column.buffers()
    ends = np.frombuffer(where, np.int64 if wide else np.int32)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    if column.null_count:  # a null cell may cover bytes
        texts = [x or b"" for x in column.cast(pa.large_binary() if wide else pa.binary()).to_pylist()]
        ends = np.concatenate([[0], np.cumsum([len(t) for t in texts])]).astype(np.int64)
        return np.frombuffer(b"".join(texts), np.uint8), ends
    body = np.frombuffer(data, np.uint8)[ends[0] : ends[-1]] if data is not None else np.empty(0, np.uint8)
    return body, ends - ends[0]


def slices(column: pa.Array, limit: int) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """(first row, bytes, offsets) of stretches of rows of about ``limit`` bytes, one row at least."""
    body, ends = flat(column)
    row, rows = 0, len(ends) - 1
    while row < rows:
        stop = max(row + 1, int(np.searchsorted(ends, ends[row] + limit, "right")) - 1)
        yield row, body[ends[row] : ends[stop]], ends[row : stop + 1] - ends[row]
        row = stop


@lru_cache(maxsize=2)
def _powers(size: int) -> tuple[np.ndarray, np.ndarray]:
    up, down = np.full(size, _BASE, np.uint64), np.full(size, pow(_BASE, -1, 1 << 64), np.uint64)
    up[0] = down[0] = 1
    return np.multiply.accumulate(up), np.multiply.accumulate(down)


def powers(size: int) -> tuple[np.ndarray, np.ndarray]:
    return _powers(1 << max(16, int(size).bit_length()))


def prefix_sums(body: np.ndarray, second: bool = False) -> np.ndarray:
    """sums[i]: polynomial hash (mod 2^64) of the first i bytes; ``second``: with other byte values."""
    sums = np.zeros(len(body) + 1, np.uint64)
    np.cumsum((_SALT2 if second else _SALT)[body] * powers(len(body))[0][: len(body)], out=sums[1:])
    return sums


def mix(h: np.ndarray) -> np.ndarray:
    h = (h ^ (h >> np.uint64(31))) * np.uint64(0xBF58476D1CE4E5B9)
    h = (h ^ (h >> np.uint64(29))) * np.uint64(0x94D049BB133111EB)
    return h ^ (h >> np.uint64(32))


def hashes(sums: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """64-bit hashes of the byte ranges; equal ranges have equal hashes wherever they lie."""
    return mix((sums[ends] - sums[starts]) * powers(len(sums))[1][starts])


_GAP = re.compile(rb"[\x20\x09-\x0D]")


def word_lists(text: bytes, limit: int = 1 << 18) -> Iterator[list[bytes]]:
    """All words of a text, lower-cased (A-Z), in lists from about ``limit`` bytes each."""
    at = 0
    while at < len(text):
        gap = _GAP.search(text, at + limit)
        end = gap.start() if gap else len(text)
        if words := text[at:end].lower().split():
            yield words
        at = end


def distinct(keys: np.ndarray) -> np.ndarray:
    """The distinct keys, sorted (faster on millions of keys than a hash table)."""
    ordered = np.sort(keys)
    return ordered[np.append(True, ordered[1:] != ordered[:-1])] if len(ordered) else ordered


def spread(keys: np.ndarray, values: np.ndarray) -> np.ndarray:
    """For each key its value, from the values of the distinct keys in their order.

    One sort and no search: looking random keys up in a long array misses the cache each time.
    """
    if not len(keys):
        return values[:0]
    order = np.argsort(keys)
    ordered = keys[order]
    group = np.cumsum(np.append(False, ordered[1:] != ordered[:-1]))
    out = np.empty(len(keys), values.dtype)
    out[order] = values[group]
    return out


def release() -> None:
    """Give memory that a task has freed back to the system; workers live on between tasks."""
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):
        ctypes.CDLL(None).malloc_trim(0)


def word_bounds(body: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Starts and ends of the words (runs of bytes other than ASCII white space) of all rows."""
    inner = ~SPACE[body]
    cut = np.zeros(len(body) + 1, bool)
    cut[offsets] = True
    starts = inner.copy()
    starts[1:] &= ~inner[:-1] | cut[1:-1]
    ends = inner.copy()
    ends[:-1] &= ~inner[1:] | cut[1:-1]
    return np.flatnonzero(starts), np.flatnonzero(ends) + 1
