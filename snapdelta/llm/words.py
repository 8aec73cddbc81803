"""Vectorised word hashing over whole Arrow string columns.

Words are runs of bytes other than space and 0x09-0x0D, which is safe in UTF-8.  Word
hashes come from prefix sums of a polynomial over all bytes of a block, so there is no
loop over words; every step is a numpy pass.  Blocks hold whole texts and about
BLOCK_BYTES bytes, which bounds memory by the longest text.
"""

from __future__ import annotations

import ctypes
import functools
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa

BLOCK_BYTES = 1 << 18
_U = np.uint64
_BASE = 0x9E3779B97F4A7C15
_MASK = (1 << 64) - 1
_BASE_INVERSE = pow(_BASE, -1, 1 << 64)


def mix64(x: np.ndarray, seed: int = 0) -> np.ndarray:
    """A bijective 64-bit finaliser (xor-shift and multiply steps)."""
    x = x + _U((0x9E3779B97F4A7C15 * (2 * seed + 1)) & _MASK)
    x = (x ^ (x >> _U(30))) * _U(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> _U(27))) * _U(0x94D049BB133111EB)
    return x ^ (x >> _U(31))


_SEPARATOR = np.zeros(256, dtype=bool)
_SEPARATOR[[9, 10, 11, 12, 13, 32]] = True
_VALUE = mix64(np.arange(256, dtype=np.uint64), 7)
_VALUE_LOWER = _VALUE.copy()
_VALUE_LOWER[65:91] = _VALUE[97:123]
_POWERS: list[np.ndarray] = [np.ones(1, dtype=np.uint64), np.ones(1, dtype=np.uint64)]


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    if len(_POWERS[0]) < n:
        size = max(n, BLOCK_BYTES + (BLOCK_BYTES >> 2))
        for i, base in enumerate((_BASE, _BASE_INVERSE)):
            steps = np.full(size, base, dtype=np.uint64)
            steps[0] = 1
            _POWERS[i] = np.cumprod(steps, dtype=np.uint64)
    return _POWERS[0], _POWERS[1]


def release() -> None:
    """Give memory that is free in this process back to the system; a worker lives on between tasks."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (AttributeError, OSError):
        pass  # another C library: nothing to give back by hand


def releasing(run: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """The same batch function, which releases memory when its part of the data is done."""

    @functools.wraps(run)
    def call(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        try:
            yield from run(batches)
        finally:
            release()

    return call


@dataclass
class Block:
    """Words of some whole texts: byte spans, hashes, and the first word of every text."""

    first_row: int
    data: np.ndarray
    starts: np.ndarray
    ends: np.ndarray
    hashes: np.ndarray
    word_at: np.ndarray  # len(texts) + 1

    def windows(self, k: int) -> tuple[np.ndarray, np.ndarray]:
        """First words of all k-word windows inside one text, and their texts."""
        counts = np.diff(self.word_at)
        per = np.maximum(counts - k + 1, 0)
        row = np.repeat(np.arange(len(counts)), per)
        first = np.arange(int(per.sum())) - np.repeat(np.cumsum(per) - per, per) + np.repeat(self.word_at[:-1], per)
        return first, row


def window_hashes(hashes: np.ndarray, first: np.ndarray, k: int) -> np.ndarray:
    """Order-sensitive 64-bit hashes of the k words from each first word."""
    total = np.zeros(len(first), dtype=np.uint64)
    for j in range(k):
        total += hashes[first + j] * _U((_BASE * (2 * j + 3) | 1) & _MASK)
    return mix64(total, k)


def long_window_hashes(hashes: np.ndarray, first: np.ndarray, k: int) -> np.ndarray:
    """As :func:`window_hashes` for long windows, by prefix sums over the words."""
    up, down = _powers(len(hashes) + 1)
    sums = np.concatenate([np.zeros(1, dtype=np.uint64), np.cumsum(hashes * up[: len(hashes)])])
    return mix64((sums[first + k] - sums[first]) * down[first], k)


def blocks(column: pa.Array | pa.ChunkedArray, lower: bool = False, size: int = BLOCK_BYTES) -> Iterator[Block]:
    """Cut a string column into blocks of whole texts and hash their words; nulls are empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    column = column.cast(pa.large_string())
    if column.null_count:
        column = column.fill_null("")
    n = len(column)
    if not n:
        return
    offsets = np.frombuffer(column.buffers()[1], dtype=np.int64)[column.offset : column.offset + n + 1]
    raw = column.buffers()[2]
    data = np.frombuffer(raw, dtype=np.uint8) if raw else np.zeros(0, dtype=np.uint8)
    value = _VALUE_LOWER if lower else _VALUE
    row = 0
    while row < n:
        end = int(np.searchsorted(offsets, offsets[row] + size, side="right")) - 1
        end = min(n, max(end, row + 1))
        at = offsets[row : end + 1] - offsets[row]
        part = data[offsets[row] : offsets[end]]
        yield _block(row, part, at, value)
        row = end


def hash_spans(data: np.ndarray, starts: np.ndarray, ends: np.ndarray, lower: bool = False) -> np.ndarray:
    """Hashes of byte spans of ``data``; a span has the hash that the same word has in a block."""
    if not len(starts):
        return np.zeros(0, dtype=np.uint64)
    up, down = _powers(len(data) + 1)
    sums = np.cumsum((_VALUE_LOWER if lower else _VALUE)[data] * up[: len(data)])
    before = np.where(starts > 0, sums[np.maximum(starts, 1) - 1], _U(0))
    return mix64((sums[ends - 1] - before) * down[starts] + (ends - starts).astype(np.uint64) * _U(0xD6E8FEB86659FD93))


def _block(row: int, part: np.ndarray, at: np.ndarray, value: np.ndarray) -> Block:
    size = len(part)
    word = ~_SEPARATOR[part]
    edge = np.zeros(size + 1, dtype=bool)
    edge[at] = True
    begins = word.copy()
    begins[1:] &= ~word[:-1] | edge[1:size]
    closes = word.copy()
    closes[:-1] &= ~word[1:] | edge[1:size]
    starts, ends = np.flatnonzero(begins), np.flatnonzero(closes) + 1
    hashes = hash_spans(part, starts, ends, value is _VALUE_LOWER)
    return Block(row, part, starts, ends, hashes, np.searchsorted(starts, at, side="left"))


def shingle_sets(block: Block, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Distinct shingle hashes of every text, sorted inside a text, and text offsets into them.

    A text with 1 to k - 1 words has its whole word sequence as its only shingle.
    """
    counts = np.diff(block.word_at)
    first, row = block.windows(k)
    values = window_hashes(block.hashes, first, k)
    for m in range(1, k):
        few = np.flatnonzero(counts == m)
        if len(few):
            values = np.concatenate([values, window_hashes(block.hashes, block.word_at[few], m)])
            row = np.concatenate([row, few])
    order = np.lexsort((values, row))
    values, row = values[order], row[order]
    if len(values):
        fresh = np.concatenate([[True], (values[1:] != values[:-1]) | (row[1:] != row[:-1])])
        values, row = values[fresh], row[fresh]
    return values, np.searchsorted(row, np.arange(len(counts) + 1))
