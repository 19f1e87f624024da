"""Vectorised word, shingle and line hashing over Arrow string batches.

Texts are scanned as UTF-8 bytes. Every separator set in use is ASCII, so a byte scan and a
code-point scan give the same words. A word is identified by a 64-bit polynomial hash of its
folded bytes (prefix sums modulo 2**64), finished by a bijective mixer; two different words
share a hash with probability 2**-64.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import types as T

U = np.uint64
CHUNK_BYTES = 1 << 19


def mix(x: np.ndarray) -> np.ndarray:
    """Bijective 64-bit finaliser (shift, xor, odd multiply)."""
    x = x.astype(U, copy=True)
    x ^= x >> U(30)
    x *= U(0xBF58476D1CE4E5B9)
    x ^= x >> U(27)
    x *= U(0x94D049BB133111EB)
    x ^= x >> U(31)
    return x


def stream(n: int, seed: int) -> np.ndarray:
    """``n`` fixed pseudo-random 64-bit numbers."""
    with np.errstate(over="ignore"):
        return mix(np.arange(1, n + 1, dtype=U) * U(0x9E3779B97F4A7C15) + U(seed))


def byte_set(*ranges: tuple[int, int]) -> np.ndarray:
    table = np.zeros(256, dtype=bool)
    for low, high in ranges:
        table[low : high + 1] = True
    return table


#: Separators of words `[^\x20\x09-\x0D]+`.
BLANKS = byte_set((0x20, 0x20), (0x09, 0x0D))
#: Separators of words `[^\x00-\x2F\x3A-\x60\x7B-\x7F]+`.
MARKS = byte_set((0x00, 0x2F), (0x3A, 0x60), (0x7B, 0x7F))
NEWLINES = byte_set((0x0A, 0x0A))
FOLD = np.arange(256, dtype=np.uint8)
FOLD[65:91] += 32
MARKS_FOLDED = MARKS.copy()
MARKS_FOLDED[65:91] = False  # A-Z count as words once folded

#: Byte values of hashes that fold ASCII case, and of hashes that do not.
FOLDED_VALUES = stream(256, 7)[FOLD]
PLAIN_VALUES = stream(256, 7)
_RADIX = U(0xD1342543DE82EF95)
_RADIX_INV = U(pow(int(_RADIX), -1, 1 << 64))
_powers = np.ones(1, dtype=U)
_inverse = np.ones(1, dtype=U)


def _tables(n: int) -> tuple[np.ndarray, np.ndarray]:
    global _powers, _inverse
    if len(_powers) < n:
        size = max(n, CHUNK_BYTES + 1)
        with np.errstate(over="ignore"):
            _powers = np.concatenate([[U(1)], np.cumprod(np.full(size - 1, _RADIX, dtype=U))])
            _inverse = np.concatenate([[U(1)], np.cumprod(np.full(size - 1, _RADIX_INV, dtype=U))])
    return _powers, _inverse


def string_buffers(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and offsets of a string column; a null is an empty text."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if column.null_count:
        column = column.fill_null("")
    wide = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    _, offsets, data = column.buffers()
    if len(column) == 0:
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    off = np.frombuffer(offsets, dtype=np.int64 if wide else np.int32)[column.offset : column.offset + len(column) + 1]
    return (np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)), off.astype(np.int64)


def chunks(column: pa.Array, limit: int = CHUNK_BYTES) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """Runs of rows with at most ``limit`` bytes (one row may exceed it): first row, end row,
    their bytes, offsets from zero."""
    data, off = string_buffers(column)
    low, n = 0, len(off) - 1
    while low < n:
        high = max(low + 1, int(np.searchsorted(off, off[low] + limit, side="right")) - 1)
        yield low, high, data[off[low] : off[high]], off[low : high + 1] - off[low]
        low = high


class Spans:
    """Maximal runs of non-separator bytes: owning row, byte span, hash."""

    __slots__ = ("row", "start", "end", "hash", "counts", "first")

    def __init__(self, row, start, end, hashed, counts):
        self.row, self.start, self.end, self.hash, self.counts = row, start, end, hashed, counts
        self.first = np.concatenate([[0], np.cumsum(counts)])


def hash_spans(data: np.ndarray, start: np.ndarray, end: np.ndarray, values: np.ndarray = FOLDED_VALUES) -> np.ndarray:
    """Folded hash of each byte span; another table of byte values gives an independent hash."""
    n = len(data)
    power, inverse = _tables(n + 1)
    with np.errstate(over="ignore"):
        prefix = np.zeros(n + 1, dtype=U)
        np.cumsum(values[data] * power[:n], out=prefix[1:])
        return mix((prefix[end] - prefix[start]) * inverse[start] + (end - start).astype(U) * U(0xA0761D6478BD642F))


def words(data: np.ndarray, off: np.ndarray, separators: np.ndarray = BLANKS) -> Spans:
    n, rows = len(data), len(off) - 1
    inside = ~separators[data]
    cut = np.zeros(n + 1, dtype=bool)
    cut[off] = True
    before = np.zeros(n, dtype=bool)
    before[1:] = inside[:-1]
    after = np.zeros(n, dtype=bool)
    after[:-1] = inside[1:]
    start = np.flatnonzero(inside & (~before | cut[:n]))
    end = np.flatnonzero(inside & (~after | cut[1:])) + 1
    row = np.searchsorted(off, start, side="right") - 1
    return Spans(row, start, end, hash_spans(data, start, end), np.bincount(row, minlength=rows).astype(np.int64))


_LANES = stream(16, 99) | U(1)


def shingles(found: Spans, width: int) -> tuple[np.ndarray, np.ndarray]:
    """Row and hash of every run of ``width`` words; a row with fewer words (but one at least)
    has the whole sequence as its only shingle. Ordered by row."""
    h, row = found.hash, found.row
    with np.errstate(over="ignore"):
        if len(h) >= width:
            value = np.zeros(len(h) - width + 1, dtype=U)
            for j in range(width):
                value += h[j : len(h) - width + 1 + j] * _LANES[j]
            whole = row[: len(h) - width + 1] == row[width - 1 :]
            out_row, out = row[: len(h) - width + 1][whole], mix(value[whole] + U(width))
        else:
            out_row, out = np.zeros(0, dtype=np.int64), np.zeros(0, dtype=U)
        extra_row, extra = [], []
        for m in range(1, width):
            short = np.flatnonzero(found.counts == m)
            if len(short):
                at, value = found.first[short], np.zeros(len(short), dtype=U)
                for j in range(m):
                    value += h[at + j] * _LANES[j]
                extra_row.append(short)
                extra.append(mix(value + U(m)))
    if extra_row:
        out_row, out = np.concatenate([out_row, *extra_row]), np.concatenate([out, *extra])
        order = np.argsort(out_row, kind="stable")
        out_row, out = out_row[order], out[order]
    return out_row, out


SLICE_ROWS = 1000
_caches: list = []


def worker_cache(fn):
    """``lru_cache`` of two entries that a worker drops when it turns to another operator."""
    cached = lru_cache(maxsize=2)(fn)
    _caches.append(cached)
    return cached


def clear_caches() -> None:
    for cached in _caches:
        cached.cache_clear()


def map_arrow(df, fn: Callable[[pa.RecordBatch], pa.RecordBatch | None], schema):
    """``mapInArrow`` for a function of one batch, given at most ``SLICE_ROWS`` rows at a time, so
    that what it lays out stays small beside the batch that Spark sends."""

    def run(batches):
        clear_caches()
        for batch in batches:
            for low in range(0, batch.num_rows, SLICE_ROWS):
                out = fn(batch.slice(low, SLICE_ROWS))
                if out is not None and out.num_rows:
                    yield out
            pa.default_memory_pool().release_unused()

    return df.mapInArrow(run, schema)


def fresh_name(columns: list[str], base: str) -> str:
    """A column name that none of ``columns`` has, in any case: ``base``, underscores added as needed."""
    taken = {c.lower() for c in columns}
    while base.lower() in taken:
        base += "_"
    return base


def with_field(df, name: str, kind: T.DataType) -> T.StructType:
    """Schema of ``df`` with one more column."""
    return T.StructType([*df.schema.fields, T.StructField(name, kind)])

