"""Vectorised views of text columns inside Arrow functions.

Everything here works on the concatenated UTF-8 bytes of a slice of rows, so that hashing and tokenising cost a few numpy
passes instead of a Python call a word. ``slices`` bounds how many bytes are viewed at once.
"""

from __future__ import annotations

import ctypes
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

SLICE_BYTES = 1 << 19

#: ASCII letters to lower case; other bytes stay.
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32
#: Bytes that belong to words: ASCII letters and digits, and every byte of a non-ASCII character.
WORD = np.zeros(256, bool)
WORD[48:58] = WORD[65:91] = WORD[97:123] = WORD[128:] = True

_BASE = np.uint64(0x9E3779B97F4A7C15 | 1)
_BYTE = np.random.default_rng(20240229).integers(1, 2**63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_powers: list[np.ndarray] = []


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective scrambling of 64-bit values (xor-shift and multiply rounds)."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x = x ^ (x >> np.uint64(27))
    x = x * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def seeded(seed: int) -> np.uint64:
    return mix(np.array([seed], dtype=np.uint64) + np.uint64(0x632BE59BD9B4E019))[0]


def _power_tables(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers 0..n of the base and of its inverse modulo 2**64."""
    if not _powers or len(_powers[0]) <= n:
        size = max(n + 1, SLICE_BYTES + 1)
        inverse = np.uint64(pow(int(_BASE), -1, 2**64))
        _powers[:] = []
        for base in (_BASE, inverse):
            table = np.full(size, base, dtype=np.uint64)
            table[0] = 1
            _powers.append(np.cumprod(table, dtype=np.uint64))
    return _powers[0], _powers[1]


def buffers(column: pa.Array | pa.ChunkedArray) -> tuple[np.ndarray, np.ndarray]:
    """Bytes of all rows, and offsets of each row in them; nulls are empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    column = pc.fill_null(column.cast(pa.large_string()), "")
    _, ends, data = column.buffers()
    offsets = np.frombuffer(ends, np.int64, count=len(column) + 1, offset=8 * column.offset)
    if data is None or not len(column):
        return np.zeros(0, np.uint8), np.zeros(len(column) + 1, np.int64)
    return np.frombuffer(data, np.uint8)[offsets[0] : offsets[-1]], offsets - offsets[0]


def slices(batches: Iterator[pa.RecordBatch], column: str, limit: int = SLICE_BYTES) -> Iterator[pa.RecordBatch]:
    """Rows in order, in runs of at most ``limit`` bytes of text; a longer text comes alone."""
    for batch in batches:
        if not batch.num_rows:
            continue
        sizes = np.cumsum(pc.fill_null(pc.binary_length(batch.column(column)), 0).to_numpy(zero_copy_only=False))
        begin = 0
        while begin < batch.num_rows:
            before = sizes[begin - 1] if begin else 0
            end = max(begin + 1, int(np.searchsorted(sizes, before + limit, side="right")))
            yield batch.slice(begin, end - begin)
            begin = end
    release_memory()


@dataclass
class Piece:
    """Bytes of several whole rows, or a window of one long row; base is where a row's bytes begin in its text."""

    rows: np.ndarray
    data: np.ndarray
    offsets: np.ndarray
    base: np.ndarray
    last: bool = True

    def column(self) -> pa.Array:
        """The pieces as strings; windows begin and end between characters."""
        return pa.Array.from_buffers(pa.large_string(), len(self.rows), [None, pa.py_buffer(self.offsets.astype(np.int64)), pa.py_buffer(np.ascontiguousarray(self.data))])


def pieces(column: pa.Array, limit: int = SLICE_BYTES, overlap: int = 0) -> Iterator[Piece]:
    """The texts of a slice in bounded pieces: together if they are small, else windows that share ``overlap`` bytes or a few more.

    What is computed for a window stays in bounds, however long its text is.
    """
    data, offsets = buffers(column)
    if len(data) <= 2 * limit:
        yield Piece(np.arange(len(column)), data, offsets, np.zeros(len(column), np.int64))
        return
    for row, (a, b) in enumerate(zip(offsets[:-1].tolist(), offsets[1:].tolist())):
        begin = a
        while True:
            end = min(b, begin + limit + overlap)
            while end < b and data[end] & 0xC0 == 0x80:
                end += 1
            yield Piece(np.array([row]), data[begin:end], np.array([0, end - begin]), np.array([begin - a]), end == b)
            if end == b:
                break
            begin = end - overlap
            while data[begin] & 0xC0 == 0x80:
                begin -= 1


def release_memory() -> None:
    """What a task has freed goes back to the system: a worker lives on for other tasks, beside the heap of its executor."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL("libc.so.6").malloc_trim(0)
    except (OSError, AttributeError):  # another C library
        pass


def code_points(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Code points of all rows in lower case, and offsets of each row in them; nulls are empty."""
    lowered = pc.utf8_lower(pc.fill_null(column.cast(pa.large_string()), ""))
    data, offsets = buffers(lowered)
    if not len(data) or data.max() < 128:
        return data.astype(np.uint32), offsets
    places = np.zeros(len(data) + 1, np.int64)
    np.cumsum((data & 0xC0) != 0x80, out=places[1:])
    return np.frombuffer(data.tobytes().decode("utf-8", "replace").encode("utf-32-le"), np.uint32), places[offsets]


def prefix_hash(data: np.ndarray) -> np.ndarray:
    """Prefix sums of a polynomial hash; ``range_hash`` reads ranges from it."""
    up, _ = _power_tables(len(data))
    out = np.zeros(len(data) + 1, np.uint64)
    np.cumsum(_BYTE[data] * up[: len(data)], dtype=np.uint64, out=out[1:])
    return out


def inverse_powers(n: int) -> np.ndarray:
    """Factors that move the hash of a range that begins at a place to the origin."""
    return _power_tables(n)[1]


def range_hash(prefix: np.ndarray, begin: np.ndarray, end: np.ndarray) -> np.ndarray:
    """64-bit hash of each byte range; equal bytes have equal hashes wherever they stand."""
    _, down = _power_tables(len(prefix))
    return mix((prefix[end] - prefix[begin]) * down[begin] + (end - begin).astype(np.uint64))


def words(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Begin and end of each word, and the row it stands in."""
    inside = np.zeros(len(data) + 2, bool)
    inside[1:-1] = WORD[data]
    starts, ends = inside[1:-1] & ~inside[:-2], inside[1:-1] & ~inside[2:]
    cuts = offsets[1:-1]
    cuts = cuts[(cuts > 0) & (cuts < len(data))]
    starts[cuts] |= inside[1:-1][cuts]
    ends[cuts - 1] |= inside[1:-1][cuts - 1]
    begin, end = np.flatnonzero(starts), np.flatnonzero(ends) + 1
    return begin, end, np.searchsorted(offsets, begin, side="right") - 1


def word_hashes(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Hash of each word (ASCII case is ignored), and its row. Long texts are read in runs that end between words."""
    data, offsets = buffers(column)
    hashes, rows = [np.zeros(0, np.uint64)], [np.zeros(0, np.int64)]
    begin, n = 0, len(data)
    while begin < n:
        end = min(n, begin + 2 * SLICE_BYTES)
        if end < n:
            gaps = np.flatnonzero(~WORD[data[begin:end]])
            if len(gaps):
                end = begin + int(gaps[-1]) + 1
            else:  # a word longer than a run stays whole
                while end < n and WORD[data[end]]:
                    end += 1
        part = LOWER[data[begin:end]]
        first, last = (int(np.searchsorted(offsets, x, side)) for x, side in ((begin, "right"), (end, "left")))
        inner = np.unique(np.concatenate([[0], offsets[first:last] - begin, [end - begin]]))
        a, b, _ = words(part, inner)
        hashes.append(range_hash(prefix_hash(part), a, b))
        rows.append(np.searchsorted(offsets, a + begin, side="right") - 1)
        begin = end
    return np.concatenate(hashes), np.concatenate(rows)


def shingle_hashes(column: pa.Array, width: int = 5) -> tuple[np.ndarray, np.ndarray]:
    """Hash of each run of ``width`` words in a row, and the row; a row of fewer words has one shingle of all its words."""
    hashes, row = word_hashes(column)
    n = len(hashes)
    if not n:
        return hashes, row
    total = np.zeros(n, np.uint64)
    first = np.searchsorted(row, row, side="left")
    last = np.searchsorted(row, row, side="right")
    size = np.minimum(last - first, width)
    for j in range(width):
        ahead = np.zeros(n, np.uint64)
        ahead[: n - j] = hashes[j:]
        total += np.where(j < size, ahead * (seeded(j) | np.uint64(1)), np.uint64(0))
    keep = np.arange(n) + size <= last
    return mix(total[keep] + size[keep].astype(np.uint64)), row[keep]
