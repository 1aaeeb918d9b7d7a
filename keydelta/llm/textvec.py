"""Words of many texts as numpy arrays: positions and 64-bit hashes without a Python loop over words."""

from __future__ import annotations

import ctypes
from dataclasses import dataclass
from functools import lru_cache

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

_BASE = 0x9E3779B97F4A7C15 | 1
_INVERSE = pow(_BASE, -1, 1 << 64)


def mix64(x: np.ndarray) -> np.ndarray:
    """Finaliser of a 64-bit hash (public splitmix constants), elementwise."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


_VALUE = mix64(np.arange(1, 257, dtype=np.uint64) * np.uint64(_BASE))


SLICE_BYTES = 1 << 20


def _make_powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    up, down = np.full(n, _BASE, np.uint64), np.full(n, _INVERSE, np.uint64)
    up[0] = down[0] = 1
    return np.cumprod(up), np.cumprod(down)


@lru_cache(1)
def _kept_powers() -> tuple[np.ndarray, np.ndarray]:
    return _make_powers(2 * SLICE_BYTES)


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of the hash base and its inverse up to n: kept for slices of usual size, made anew for longer texts."""
    return _kept_powers() if n < 2 * SLICE_BYTES else _make_powers(n + 1)


def slices(batch, column: int | None = None, most: int = SLICE_BYTES):
    """Parts of an Arrow batch (or string array) of at most so many bytes of text, or of one row: what bounds a task's memory."""
    texts = batch if column is None else batch.column(column)
    size = np.asarray(pc.fill_null(pc.binary_length(texts), 0), np.int64)
    ends = np.cumsum(size)
    at, n = 0, len(size)
    while at < n:
        before = int(ends[at - 1]) if at else 0
        stop = max(at + 1, int(np.searchsorted(ends, before + most, side="right")))
        stop = min(stop, at + 512)
        yield batch.slice(at, stop - at)
        at = stop


_BYTES = np.arange(256)
#: Bytes that part words in the contracts: space and \t \n \v \f \r.
GAPS = (_BYTES == 32) | ((_BYTES >= 9) & (_BYTES <= 13))
#: Everything but ASCII letters, digits and bytes of other characters.
MARKS = ~((_BYTES >= 128) | ((_BYTES >= 48) & (_BYTES < 58)) | ((_BYTES >= 65) & (_BYTES < 91)) | ((_BYTES >= 97) & (_BYTES < 123)))
LOWER = np.where((_BYTES >= 65) & (_BYTES < 91), _BYTES + 32, _BYTES).astype(np.uint8)


@dataclass
class Words:
    """Words in order of texts: ``hash`` of each, and ``first``, where each text's words begin (one more at the end)."""

    hash: np.ndarray
    first: np.ndarray
    prefix: np.ndarray | None = None


def words_of(texts: pa.Array, gaps: np.ndarray = GAPS, prefix: int = 0) -> Words:
    """Lower-cased (A-Z) words of each text of an Arrow string array; null has none.

    prefix: also hash the first so many bytes of each word.
    """
    data = [(t or "").encode("utf-8", "surrogatepass") for t in texts.to_pylist()]
    sizes = np.array([len(d) + 1 for d in data], np.int64)
    raw = LOWER[np.frombuffer(b"\n".join([*data, b""]) if data else b"", np.uint8)]
    gap = gaps[raw]
    gap[np.cumsum(sizes) - 1] = True  # the joint ends a word whatever it is
    inside = ~gap
    edge = np.flatnonzero(np.diff(np.concatenate([[False], inside, [False]]).astype(np.int8)))
    start, stop = edge[::2], edge[1::2]
    up, down = powers(len(raw))
    sums = np.concatenate([np.zeros(1, np.uint64), np.cumsum(_VALUE[raw] * up[: len(raw)])])

    def hashed(a: np.ndarray, b: np.ndarray) -> np.ndarray:
        return mix64((sums[b] - sums[a]) * down[a] + (b - a).astype(np.uint64))

    first = np.concatenate([[0], np.searchsorted(start, np.cumsum(sizes))]).astype(np.int64)
    return Words(hashed(start, stop), first, hashed(start, np.minimum(stop, start + prefix)) if prefix else None)


def tidy(run):
    """A task function that gives memory back when its task ends: worker processes live on and hold what they once took."""

    def inner(batches):
        try:
            yield from run(batches)
        finally:
            give_back()

    return inner


def give_back() -> None:
    """Return freed memory of this process to the system."""
    _kept_powers.cache_clear()
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL("libc.so.6").malloc_trim(0)
    except (OSError, AttributeError):  # another C library
        pass
