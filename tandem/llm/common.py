"""Shared pieces of the training-data operators: table access, lineage cuts,
and vectorised word / shingle hashing over Arrow string columns."""

from __future__ import annotations

import contextlib
import ctypes
import functools
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Words are runs of bytes outside these separators: space and 0x09-0x0D.
SEPARATORS = bytes([0x20, *range(0x09, 0x0E)])
WORD_PATTERN = r"[^\x20\x09-\x0D]+"

_U64 = np.uint64
_BLOCK = 1 << 20
_P = 0x9E3779B97F4A7C15
_P_INV = pow(_P, -1, 1 << 64)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def released(run: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]):
    """`run` for mapInArrow, whose task gives the memory that it has freed back to
    the system when it ends: Python workers serve many tasks and stages."""

    @functools.wraps(run)
    def task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        try:
            yield from run(batches)
        finally:
            pa.default_memory_pool().release_unused()
            with contextlib.suppress(OSError, AttributeError):  # not every C library has it
                ctypes.CDLL(None).malloc_trim(0)

    return task


def held_out(doc_id: Column) -> Column:
    """Rows that no model may learn from: crc32 of the id as text, mod 3, is 1."""
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 3 == 1, F.lit(False))


# --------------------------------------------------------------------------
# Hashing. All arithmetic is modulo 2**64 on purpose.


def mix64(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser (multiply, shift, xor)."""
    x = x ^ (x >> _U64(30))
    x = x * _U64(0xBF58476D1CE4E5B9)
    x = x ^ (x >> _U64(27))
    x = x * _U64(0x94D049BB133111EB)
    return x ^ (x >> _U64(31))


def _powers(base: int, n: int) -> np.ndarray:
    out = np.empty(n, _U64)
    out[0] = 1
    filled, step = 1, base
    while filled < n:
        take = min(filled, n - filled)
        np.multiply(out[:take], _U64(step), out=out[filled : filled + take])
        filled += take
        step = step * step % (1 << 64)
    return out


class WordHasher:
    """64-bit hashes of the words of UTF-8 texts, A-Z lower-cased.

    A word's hash is a polynomial over a random value per byte, taken from a
    prefix sum, so a whole block of text costs a few array passes."""

    def __init__(self):
        rng = np.random.default_rng(20240229)
        values = rng.integers(0, 1 << 63, 256, dtype=np.int64).astype(_U64) * _U64(2) + _U64(1)
        values[65:91] = values[97:123]
        self.values = values
        self.is_sep = np.zeros(256, bool)
        self.is_sep[list(SEPARATORS)] = True
        self.up = self.down = np.ones(1, _U64)

    def _grow(self, n: int) -> None:
        if len(self.up) < n:
            self.up, self.down = _powers(_P, n), _powers(_P_INV, n)

    def _block(self, buf: np.ndarray, cuts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        n = len(buf)
        self._grow(n + 1)
        word = ~self.is_sep[buf]
        start = word.copy()
        start[1:] &= ~word[:-1]
        end = word.copy()
        end[:-1] &= ~word[1:]
        cuts = cuts[(cuts > 0) & (cuts < n)]
        start[cuts] = word[cuts]
        end[cuts - 1] = word[cuts - 1]
        s, e = np.flatnonzero(start), np.flatnonzero(end) + 1
        total = np.empty(n + 1, _U64)
        total[0] = 0
        np.cumsum(self.values[buf] * self.up[:n], out=total[1:])
        return mix64((total[e] - total[s]) * self.down[s]), s

    def __call__(self, buf: np.ndarray, cuts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Hashes and start bytes of the words of `buf`; no word crosses a cut."""
        n, at, hashes, starts = len(buf), 0, [], []
        while at < n:
            stop = min(n, at + _BLOCK)
            while stop < n:
                seps = np.flatnonzero(self.is_sep[buf[at:stop]])
                if len(seps):
                    stop = at + int(seps[-1]) + 1
                    break
                stop = min(n, stop + _BLOCK)
            h, s = self._block(buf[at:stop], cuts[(cuts >= at) & (cuts < stop)] - at)
            hashes.append(h)
            starts.append(s + at)
            at = stop
        if not hashes:
            return np.empty(0, _U64), np.empty(0, np.int64)
        return np.concatenate(hashes), np.concatenate(starts)


_SHINGLE = np.array([0x8CB92BA72F3D8DD7, 0xA24BAED4963EE407, 0xD6E8FEB86659FD93, 0xCF1BBCDCBFA53E0B, 0xFF51AFD7ED558CCD], _U64)


def text_slices(column: pa.Array, limit: int = _BLOCK) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """Cuts an Arrow string column into (first row, end row, bytes, row offsets)
    of about `limit` bytes; a longer text makes a slice of its own."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    column = column.fill_null("")
    if not pa.types.is_large_string(column.type):
        column = column.cast(pa.large_string())
    n = len(column)
    if not n:
        return
    _, offsets, data = column.buffers()
    offsets = np.frombuffer(offsets, np.int64)[column.offset : column.offset + n + 1]
    data = np.frombuffer(data, np.uint8) if data is not None and data.size else np.empty(0, np.uint8)
    i = 0
    while i < n:
        j = int(np.searchsorted(offsets, offsets[i] + limit, "right")) - 1
        j = min(n, max(j, i + 1))
        yield i, j, data[offsets[i] : offsets[j]], offsets[i : j + 1] - offsets[i]
        i = j


def shingle_sets(hasher: WordHasher, buf: np.ndarray, offsets: np.ndarray, width: int = 5) -> list[np.ndarray]:
    """Sorted distinct shingle hashes of each row. A text of fewer words than
    `width` has its whole sequence as its one shingle; no words, no shingles."""
    words, starts = hasher(buf, offsets)
    first = np.searchsorted(starts, offsets)
    return [word_shingles(words[a:b], width) for a, b in zip(first[:-1], first[1:], strict=True)]


def word_shingles(words: np.ndarray, width: int = 5) -> np.ndarray:
    n = len(words)
    if n == 0:
        return words
    if n < width:
        short = np.array([n], _U64)
        for k in range(n):
            short = short * _SHINGLE[:1] + words[k : k + 1] * _SHINGLE[k % 5 : k % 5 + 1]
        return mix64(short)
    out = words[: n - width + 1] * _SHINGLE[0]
    for k in range(1, width):
        out = out + words[k : n - width + 1 + k] * (_SHINGLE[k % 5] + _U64(2 * (k // 5)))
    return np.unique(mix64(out))
