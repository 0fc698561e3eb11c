"""Arrow batches of texts as flat numpy arrays: words, hashes and document bounds without a Python loop.

A word is a maximal run of bytes other than space and 0x09-0x0D. Null texts count as empty ones.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass
from functools import lru_cache

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame

CHUNK_BYTES = 4 << 20
_FACTOR = np.uint64(0x9E3779B97F4A7C15 | 1)
_INVERSE = np.uint64(pow(int(_FACTOR), -1, 1 << 64))
_BYTE_VALUES = np.random.default_rng(20240229).integers(1, 1 << 62, 256, dtype=np.int64).astype(np.uint64)


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective scrambling of 64-bit values (the splitmix finaliser)."""
    x = x.astype(np.uint64, copy=True)
    x ^= x >> np.uint64(30)
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


def powers(n: int, base: np.uint64) -> np.ndarray:
    out = np.full(n, base, dtype=np.uint64)
    if n:
        out[0] = 1
        np.multiply.accumulate(out, out=out)
    return out


@dataclass
class TextBlock:
    """Bytes of several texts in one array; text i is ``data[bounds[i]:bounds[i + 1]]``."""

    data: np.ndarray
    bounds: np.ndarray
    null: np.ndarray

    def __len__(self) -> int:
        return len(self.bounds) - 1


def text_block(column: pa.Array) -> TextBlock:
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    null = column.is_null().to_numpy(zero_copy_only=False)
    if not pa.types.is_large_binary(column.type):
        column = column.cast(pa.large_binary())
    if null.any():
        column = column.fill_null(b"")
    bounds = np.frombuffer(column.buffers()[1], dtype=np.int64)[column.offset : column.offset + len(column) + 1]
    raw = column.buffers()[2]
    data = np.frombuffer(raw, dtype=np.uint8)[bounds[0] : bounds[-1]] if raw is not None and len(column) else np.zeros(0, np.uint8)
    return TextBlock(data, bounds - bounds[0] if len(bounds) else np.zeros(1, np.int64), null)


@dataclass
class WordBlock:
    """Words of several texts: word w is ``data[start[w]:end[w]]``; text i has words ``first[i]:first[i + 1]``."""

    text: TextBlock
    start: np.ndarray
    end: np.ndarray
    first: np.ndarray

    @property
    def counts(self) -> np.ndarray:
        return np.diff(self.first)

    @property
    def doc(self) -> np.ndarray:
        return np.repeat(np.arange(len(self.text)), self.counts)


def words_of(block: TextBlock) -> WordBlock:
    data, bounds = block.data, block.bounds
    n = len(data)
    inside = np.zeros(n + 2, dtype=bool)
    inside[1:-1] = (data != 32) & ((data < 9) | (data > 13))
    begins = inside[1:-1] & ~inside[:-2]
    ends = inside[1:-1] & ~inside[2:]
    cut = np.unique(bounds[1:-1])
    cut = cut[(cut > 0) & (cut < n)]
    begins[cut] |= inside[cut + 1]
    ends[cut - 1] |= inside[cut]
    start, end = np.flatnonzero(begins), np.flatnonzero(ends) + 1
    return WordBlock(block, start, end, np.searchsorted(start, bounds).astype(np.int64))


_SEGMENT = 1 << 20


@lru_cache(maxsize=1)
def _segment_powers() -> tuple[np.ndarray, np.ndarray]:
    return powers(_SEGMENT + 1, _FACTOR), powers(_SEGMENT + 1, _INVERSE)


def word_hashes(words: WordBlock, lower: bool = False) -> np.ndarray:
    """A 64-bit hash of each word's bytes, by prefix sums of a polynomial; ``lower`` folds A-Z.

    Words are in rising order; the sums are made for a segment of the bytes at a time.
    """
    data, out = words.text.data, np.empty(len(words.start), dtype=np.uint64)
    values = _BYTE_VALUES
    if lower:
        values = values.copy()
        values[65:91] = values[97:123]
    cuts = np.searchsorted(words.start, np.arange(0, len(data) + _SEGMENT // 2, _SEGMENT // 2))
    for a, b in zip(cuts.tolist(), cuts[1:].tolist()):
        if a == b:
            continue
        low = int(words.start[a])
        size = int(words.end[b - 1]) - low
        up, down = _segment_powers() if size <= _SEGMENT else (powers(size + 1, _FACTOR), powers(size + 1, _INVERSE))
        sums = np.zeros(size + 1, dtype=np.uint64)
        np.cumsum(values[data[low : low + size]] * up[:size], out=sums[1:])
        start, end = words.start[a:b] - low, words.end[a:b] - low
        out[a:b] = mix((sums[end] - sums[start]) * down[start] + (end - start).astype(np.uint64))
    return out


def window_hashes(h: np.ndarray, k: int, salt: int = 0) -> np.ndarray:
    """Hash of each run of k successive words (the last k - 1 entries are missing)."""
    n = len(h) - k + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    out = np.full(n, np.uint64(salt + 1), dtype=np.uint64)
    for i in range(k):
        out = mix(out * _FACTOR + h[i : i + n])
    return out


def run_hashes(h: np.ndarray, k: int) -> np.ndarray:
    """Hash of each run of k successive words by prefix sums of a polynomial: its cost doesn't grow with k."""
    if len(h) < k:
        return np.zeros(0, np.uint64)
    up, down = _segment_powers() if len(h) <= _SEGMENT else (powers(len(h) + 1, _FACTOR), powers(len(h) + 1, _INVERSE))
    sums = np.zeros(len(h) + 1, dtype=np.uint64)
    np.cumsum(h * up[: len(h)], out=sums[1:])
    return mix((sums[k:] - sums[:-k]) * down[: len(h) - k + 1] + np.uint64(k))


def packed_rising(values: np.ndarray) -> bytes:
    """Rising numbers from 0 on as differences of two bytes each, or of four where one needs them."""
    steps = np.diff(values, prepend=0)
    width = 2 if not len(steps) or int(steps.max()) < 1 << 16 else 4
    return bytes([width]) + steps.astype(f"<u{width}").tobytes()


def unpacked_rising(raw: bytes) -> np.ndarray:
    return np.cumsum(np.frombuffer(raw, f"<u{raw[0]}", offset=1).astype(np.int64))


def chunks(batch: pa.RecordBatch, column: str = "text", limit: int = CHUNK_BYTES) -> Iterator[pa.RecordBatch]:
    """Cut a batch into runs of rows with about ``limit`` bytes in ``column``; one row may be larger."""
    if not batch.num_rows:
        return
    sizes = pc.fill_null(pc.binary_length(batch.column(column)), 0).to_numpy(zero_copy_only=False)
    group = np.cumsum(sizes, dtype=np.int64) // limit
    cuts = [0, *(np.flatnonzero(np.diff(group)) + 1).tolist(), batch.num_rows]
    for a, b in zip(cuts, cuts[1:]):
        yield batch.slice(a, b - a)


def map_chunks(df: DataFrame, each: Callable[[pa.RecordBatch], pa.RecordBatch | None], schema: str, column: str = "text", limit: int = CHUNK_BYTES) -> DataFrame:
    """Apply ``each`` to bounded runs of rows, on the executors."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in chunks(batch, column, limit):
                out = each(part)
                if out is not None and out.num_rows:
                    yield out

    return df.mapInArrow(run, schema)


def run_sums(values: np.ndarray, bounds: np.ndarray) -> np.ndarray:
    """Sum of ``values[bounds[i]:bounds[i + 1]]`` for each i; empty runs give 0."""
    total = np.zeros(len(values) + 1, dtype=np.int64)
    np.cumsum(values, out=total[1:])
    return total[bounds[1:]] - total[bounds[:-1]]


def cover(starts: np.ndarray, ends: np.ndarray, n: int) -> np.ndarray:
    """Which of n places lie in one of the half-open spans."""
    edge = np.zeros(n + 1, dtype=np.int32)
    np.add.at(edge, starts, 1)
    np.subtract.at(edge, ends, 1)
    return np.cumsum(edge[:-1]) > 0
