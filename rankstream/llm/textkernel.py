"""Vectorised text primitives over Arrow string batches.

Texts are handled as UTF-8 bytes straight from Arrow buffers, in slices of a
few megabytes, so that memory stays bounded whatever a batch holds. Word bytes
are ASCII letters and digits and every byte of a non-ASCII character; ASCII
A-Z are lower-cased. All hashes depend on content alone, so they agree
between tasks, executors and runs.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

U = np.uint64
SLICE_BYTES = 1 << 21
_BYTES = np.arange(256)
LOWER = np.where((_BYTES >= 65) & (_BYTES <= 90), _BYTES + 32, _BYTES).astype(np.uint8)
WORD = ((_BYTES >= 48) & (_BYTES <= 57)) | ((_BYTES >= 65) & (_BYTES <= 90)) | ((_BYTES >= 97) & (_BYTES <= 122)) | (_BYTES >= 128)
SPACE = (_BYTES == 32) | ((_BYTES >= 9) & (_BYTES <= 13))
_BASE = 0x9E3779B97F4A7C15 | 1
_TABLE = np.random.default_rng(20240607).integers(0, 2**63, 256, dtype=np.int64).astype(U) | U(1)
_POWERS = {"p": np.ones(1, U), "i": np.ones(1, U)}


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective scrambling of 64-bit words (splitmix finaliser)."""
    x = (x ^ (x >> U(30))) * U(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> U(27))) * U(0x94D049BB133111EB)
    return x ^ (x >> U(31))


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    if len(_POWERS["p"]) <= n:
        size = max(1 << 16, 1 << int(n + 1).bit_length())
        inverse = pow(_BASE, -1, 1 << 64)
        for key, base in (("p", _BASE), ("i", inverse)):
            steps = np.full(size, base, U)
            steps[0] = 1
            _POWERS[key] = np.multiply.accumulate(steps)
    return _POWERS["p"], _POWERS["i"]


def slices(column: pa.Array, limit: int = SLICE_BYTES) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """Yield (first row, bytes, offsets) for runs of whole rows of about ``limit`` bytes; null is empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    column = column.cast(pa.large_string()).fill_null("")
    n = len(column)
    if not n:
        return
    _, offs, data = column.buffers()
    offsets = np.frombuffer(offs, np.int64, n + 1 + column.offset)[column.offset :]
    raw = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    at = 0
    while at < n:
        to = max(at + 1, int(np.searchsorted(offsets, offsets[at] + limit, "right")) - 1)
        to = min(to, n)
        yield at, raw[offsets[at] : offsets[to]], (offsets[at : to + 1] - offsets[at]).astype(np.int64)
        at = to


def runs(member: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Starts and ends of maximal runs of True that do not cross a row's end."""
    n = len(member)
    if not n:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    start, end = member.copy(), member.copy()
    start[1:] &= ~member[:-1]
    end[:-1] &= ~member[1:]
    first = offsets[:-1][offsets[:-1] < offsets[1:]]
    start[first] = member[first]
    last = offsets[1:][offsets[:-1] < offsets[1:]] - 1
    end[last] = member[last]
    return np.flatnonzero(start), np.flatnonzero(end) + 1


def prefix_sums(data: np.ndarray) -> np.ndarray:
    p, _ = _powers(len(data))
    out = np.zeros(len(data) + 1, U)
    np.cumsum(_TABLE[data] * p[: len(data)], out=out[1:])
    return out


def span_hash(sums: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """Hash of bytes [start, end), the same wherever the bytes stand."""
    _, inverse = _powers(len(sums))
    return mix((sums[end] - sums[start]) * inverse[start] + (end - start).astype(U))


def words(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(hash of each word, first word of each row and after the last)."""
    low = LOWER[data]
    start, end = runs(WORD[low], offsets)
    return span_hash(prefix_sums(low), start, end), np.searchsorted(start, offsets)


def shingles(hashes: np.ndarray, first: np.ndarray, width: int = 5) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of ``width`` words in a row; a shorter row of words is one shingle, an empty one has none."""
    count = np.diff(first)
    per = np.where(count >= width, count - width + 1, np.minimum(count, 1))
    begins = np.zeros(len(count) + 1, np.int64)
    np.cumsum(per, out=begins[1:])
    if not begins[-1]:
        return np.zeros(0, U), begins
    row = np.repeat(np.arange(len(count)), per)
    at = np.arange(begins[-1]) - begins[row] + first[row]
    padded = np.concatenate([hashes, np.zeros(width, U)])
    out = np.zeros(len(at), U)
    stop = first[row + 1]
    whole = bool((count[row] >= width).all())
    for j in range(width):
        part = padded[at + j]
        if not whole:
            part = np.where(at + j < stop, part, U(0))
        out = out * U(0xD6E8FEB86659FD93) + part
    return mix(out), begins


def unique_by_row(values: np.ndarray, begins: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Distinct values of each row, their counts, and where each row begins."""
    n = len(begins) - 1
    row = np.repeat(np.arange(n), np.diff(begins))
    order = np.lexsort((values, row)) if n > 1 else np.argsort(values, kind="stable")
    v, r = values[order], row[order]
    new = np.ones(len(v), bool)
    new[1:] = (v[1:] != v[:-1]) | (r[1:] != r[:-1])
    at = np.flatnonzero(new)
    counts = np.diff(np.append(at, len(v)))
    out = np.zeros(n + 1, np.int64)
    np.cumsum(np.bincount(r[at], minlength=n), out=out[1:])
    return v[at], counts, out
