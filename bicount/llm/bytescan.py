"""Vectorised scans over the UTF-8 bytes of a batch of texts.

Texts stay in Arrow's flat byte buffer; words, hashes and per-text sums are NumPy
passes over it, so no Python object is made per word. Batches are cut into chunks of
whole texts so that working memory follows the chunk, not the batch.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

CHUNK_BYTES = 1 << 20
_BASE = 0x9E3779B97F4A7C15
_BASE_INV = pow(_BASE, -1, 1 << 64)

#: Word separators of every contract: space and the bytes from tab to carriage return.
IS_SPACE = np.zeros(256, dtype=bool)
IS_SPACE[[0x20, *range(0x09, 0x0E)]] = True
LOWER = np.arange(256, dtype=np.uint8)
LOWER[ord("A") : ord("Z") + 1] += 32

_powers: list[np.ndarray] = []


def flat_bytes(column: pa.Array | pa.ChunkedArray) -> tuple[np.ndarray, np.ndarray]:
    """(bytes, offsets) of a string column; nulls are empty texts."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if column.null_count:
        column = column.fill_null("")
    column = column.cast(pa.large_binary())
    _, offsets, data = column.buffers()
    off = np.frombuffer(offsets, dtype=np.int64, count=len(column) + 1 + column.offset)[column.offset :]
    if data is None or off[-1] == off[0]:
        return np.zeros(0, np.uint8), np.zeros(len(column) + 1, np.int64)
    return np.frombuffer(data, dtype=np.uint8)[off[0] : off[-1]], off - off[0]


def chunked(data: np.ndarray, off: np.ndarray, size: int = CHUNK_BYTES) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """Cut into (first, last+1, bytes, offsets) of whole texts of about ``size`` bytes."""
    i, n = 0, len(off) - 1
    while i < n:
        j = max(i + 1, int(np.searchsorted(off, off[i] + size, side="right")) - 1)
        yield i, j, data[off[i] : off[j]], off[i : j + 1] - off[i]
        i = j


def spans(member: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Maximal runs where ``member`` is non-zero and constant, never across texts.

    Returns starts, ends and the number of runs of each text.
    """
    n = len(member)
    if not n:
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(len(off) - 1, np.int64)
    edge = np.empty(n + 1, dtype=bool)
    edge[0] = edge[n] = True
    np.not_equal(member[1:], member[:-1], out=edge[1:n])
    edge[off] = True
    cut = np.flatnonzero(edge)
    run = member[cut[:-1]] != 0
    starts, ends = cut[:-1][run], cut[1:][run]
    return starts, ends, np.diff(np.searchsorted(starts, off))


def words(data: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    return spans(~IS_SPACE[data], off)


def _power(n: int) -> tuple[np.ndarray, np.ndarray]:
    if not _powers or len(_powers[0]) < n:
        n = max(n, CHUNK_BYTES + 1)
        _powers[:] = []
        for base in (_BASE, _BASE_INV):
            p = np.full(n, base, dtype=np.uint64)
            p[0] = 1
            _powers.append(np.cumprod(p))
    return _powers[0], _powers[1]


def mix(h: np.ndarray) -> np.ndarray:
    """Finaliser that spreads 64-bit values evenly."""
    h = h ^ (h >> np.uint64(30))
    h = h * np.uint64(0xBF58476D1CE4E5B9)
    h ^= h >> np.uint64(27)
    h *= np.uint64(0x94D049BB133111EB)
    return h ^ (h >> np.uint64(31))


def prefix_hash(data: np.ndarray) -> np.ndarray:
    """Running polynomial over bytes or code points."""
    up, _ = _power(len(data) + 1)
    out = np.zeros(len(data) + 1, dtype=np.uint64)
    terms = data.astype(np.uint64)
    terms += np.uint64(1)
    terms *= up[: len(data)]
    np.cumsum(terms, out=out[1:])
    return out


def span_hash(data: np.ndarray, starts: np.ndarray, ends: np.ndarray, prefix: np.ndarray | None = None) -> np.ndarray:
    """64-bit hashes of byte ranges; equal bytes give equal hashes wherever they stand."""
    if not len(data):
        return np.zeros(0, np.uint64)
    prefix = prefix_hash(data) if prefix is None else prefix
    _, down = _power(len(data) + 1)
    return mix((prefix[ends] - prefix[starts]) * down[starts] + (ends - starts).astype(np.uint64))


def owner(counts: np.ndarray) -> np.ndarray:
    """Index of the text that each item belongs to, for items listed text by text."""
    return np.repeat(np.arange(len(counts)), counts)


def total(values: np.ndarray, own: np.ndarray, n: int) -> np.ndarray:
    """Per-text sums, added in reading order so that they do not depend on batching."""
    return np.bincount(own, weights=values, minlength=n)


def count_where(flag: np.ndarray, off: np.ndarray) -> np.ndarray:
    """Number of set bytes of each text."""
    at = np.concatenate([[0], np.cumsum(flag, dtype=np.int64)])
    return at[off[1:]] - at[off[:-1]]


def keyed(own: np.ndarray, h: np.ndarray) -> np.ndarray:
    """One 64-bit key for (text, hash)."""
    return mix(h + own.astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93))
