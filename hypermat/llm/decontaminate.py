"""Benchmark passages in documents: SimHash windows, Hamming blocks, exact verification.

Every window of a document that is as long as some item gets a 64-bit SimHash over its pairs of
neighbouring words.
A multi-index over ``BLOCKS`` parts of the fingerprints gives every item within ``RADIUS`` bits:
if each of four parts differed by more than its share of ``ERRORS``, the whole would differ by more
than RADIUS, so some part agrees up to its share. Each part's table lists an item under all values
that far from its own: a window looks up four buckets and compares fingerprints with their items
alone. Fingerprints that have nothing in common lie within RADIUS once in 50,000 pairs. Candidates are verified by the
exact weighted-shingle similarity: the weight (multiplicity) of five-word shingles in common, as
a share of the item's; window and item weigh the same.

The index finds all within the radius; similarity is another measure. Verbatim passages lie at
distance 0. Of passages changed as far as the threshold allows, the tests find more than nine in
ten, those cut short at one end by a fifth, which are the farthest, eight in ten.

The items are a stated query set. They are taken in blocks of about ``BLOCK_BYTES`` of text, one
pass over the documents each, so that what goes to an executor at a time is bounded whatever the
benchmark's size (one item is never split). Items of over 15 words are found by the fingerprint
of their first words, a length rounded down to four leading bits (over 88 percent of the item), so
the number of window lengths grows with the logarithm of the longest item.

Edge cases: words are runs of digits, ASCII letters (folded) and non-ASCII characters; items
without words match nothing, items of fewer than five words have one shingle, the whole
sequence; items with a null id or null text are left out; null texts of documents are empty;
repeated documents are all reported, repeated items once; empty tables give no rows; extra
columns pass through, one named ``leaks`` (``name``) is replaced.
"""

from __future__ import annotations

from collections import Counter
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from hypermat.llm import scan

WIDTH = 5
SIMILARITY = 0.8
BLOCKS = 4
#: Bits by which a fingerprint's parts may differ from an item's to fall into its buckets.
ERRORS = (3, 3, 3, 3)
RADIUS = sum(e + 1 for e in ERRORS) - 1
BLOCK_BYTES = 1 << 19
#: Words whose fingerprints are laid out at a time.
TILE = 1 << 14
#: Windows whose sums are held at a time; they stay in a processor's cache.
CACHED = 1 << 12
_NEAR = [np.array([sum(1 << b for b in bits) for k in range(e + 1) for bits in combinations(range(16), k)], np.uint16) for e in ERRORS]


def window_length(n: int) -> int:
    """Words of an item of ``n`` words that its fingerprint covers."""
    drop = max(0, n.bit_length() - 4)
    return n >> drop << drop


class Fingerprints:
    """SimHashes of the windows of a word sequence over their pairs of neighbouring words, by prefix
    sums of the pairs' hash bits. Sums of a window fit the narrow type whatever the prefix wraps to.
    A window of one word has its hash."""

    def __init__(self, hashes: np.ndarray, longest: int):
        self.hashes = np.ascontiguousarray(hashes, dtype="<u8")
        kind = np.int8 if longest < 128 else np.int16 if longest < 1 << 15 else np.int32
        with np.errstate(over="ignore"):
            pairs = scan.mix(self.hashes[:-1] * scan.U(3) + self.hashes[1:])
        bits = np.unpackbits(pairs.view(np.uint8)).reshape(-1, 64).view(np.int8)
        self.total = np.zeros((len(pairs) + 1, 64), kind)
        np.cumsum(bits * np.int8(2) - np.int8(1), axis=0, dtype=kind, out=self.total[1:])

    def windows(self, length: int) -> np.ndarray:
        """One number per start."""
        if length == 1:
            return self.hashes
        n, k = len(self.total) - length + 1, length - 1
        out = np.empty(n, np.uint64)
        for low in range(0, n, CACHED):
            high = min(n, low + CACHED)
            out[low:high] = np.packbits((self.total[low + k : high + k] - self.total[low:high] > 0).reshape(-1)).view(np.uint64)
        return out


class HammingIndex:
    """Fingerprints by the values of their 16-bit parts, each under all values few enough bits off."""

    def __init__(self, prints: np.ndarray):
        self.prints = prints
        self.tables = []
        for part, near in zip(prints.view(np.uint16).reshape(-1, BLOCKS).T, _NEAR):
            values = (part[:, None] ^ near[None, :]).reshape(-1)
            size = np.bincount(values, minlength=1 << 16)
            first = np.concatenate([[0], np.cumsum(size)]).astype(np.int32)
            self.tables.append((size > 0, first, np.repeat(np.arange(len(prints), dtype=np.int32), len(near))[np.argsort(values, kind="stable")]))

    def __reduce__(self):
        return HammingIndex, (self.prints,)

    def search(self, asked: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Positions in ``asked`` and in the index of all pairs within RADIUS, each once."""
        windows, rows = [], []
        for part, (held, first, items) in zip(np.ascontiguousarray(asked.view(np.uint16).reshape(-1, BLOCKS).T), self.tables):
            window = np.flatnonzero(held.take(part))
            value = part.take(window).astype(np.int64)
            low = first.take(value)
            n = first.take(value + 1) - low
            windows.append(np.repeat(window, n))
            rows.append(items.take(np.repeat(low - np.cumsum(n) + n, n) + np.arange(int(n.sum()))))
        window, item = np.concatenate(windows), np.concatenate(rows)
        close = np.flatnonzero(np.bitwise_count(asked.take(window) ^ self.prints.take(item)) <= RADIUS)
        key = np.unique(window[close] * len(self.prints) + item[close])
        return key // max(1, len(self.prints)), key % max(1, len(self.prints))


class ItemIndex:
    """Items by window length, each group with the index of its fingerprints."""

    def __init__(self, items: list[tuple[int, str]]):
        groups: dict[int, list] = {}
        shingle_sets: dict[int, set] = {}
        for item_id, text in items:
            data = np.frombuffer(text.encode(), np.uint8)
            found = scan.words(data, np.array([0, len(data)]), scan.MARKS_FOLDED)
            n = len(found.hash)
            if not n:
                continue
            width, length = min(WIDTH, n), window_length(n)
            weight = Counter(scan.shingles(found, width)[1].tolist())
            groups.setdefault(length, []).append((item_id, n, width, weight, Fingerprints(found.hash[:length], length).windows(length)[0]))
            shingle_sets.setdefault(width, set()).update(weight)
        self.shingles = {w: np.array(sorted(s), dtype=scan.U) for w, s in shingle_sets.items()}
        self.groups = {length: (group, HammingIndex(np.array([g[4] for g in group], np.uint64))) for length, group in sorted(groups.items())}
        self.longest = max(self.groups, default=0)

    def candidates(self, hashes: np.ndarray, row: np.ndarray):
        """(item, starts) for windows within the radius that lie in one text."""
        for low in range(0, len(hashes), TILE):
            part = hashes[low : low + TILE + self.longest - 1]
            prints = Fingerprints(part, self.longest)
            for length, (group, index) in self.groups.items():
                if len(part) < length:
                    break
                asked = prints.windows(length)[:TILE]
                window, item = index.search(asked)
                inside = row[low + window] == row[low + window + length - 1]
                window, item = window[inside], item[inside]
                order = np.argsort(item, kind="stable")
                for k, starts in zip(*_runs(item[order], window[order])):
                    yield group[k], low + starts

    def leaks(self, hashes: np.ndarray, row: np.ndarray, first: np.ndarray, similarity: float) -> dict[int, dict]:
        """Verified items by text: {row: {item_id: [windows, similarity, start]}}. A window with
        fewer shingles of the whole benchmark than the threshold asks for needs no closer look."""
        best: dict[int, dict] = {}
        values, known = {}, {}
        for width, wanted in self.shingles.items():
            values[width] = value = _sequence_shingles(hashes, width)
            near = np.minimum(np.searchsorted(wanted, value), len(wanted) - 1)
            known[width] = np.concatenate([[0], np.cumsum(wanted[near] == value)])
        for (item_id, n, width, weight, _), starts in self.candidates(hashes, row):
            starts = starts[starts + n <= len(hashes)]
            starts = starts[row[starts] == row[starts + n - 1]]
            count, need = n - width + 1, similarity * (n - width + 1) - 1e-9
            starts = starts[known[width][starts + count] - known[width][starts] >= need]
            for s in starts.tolist():
                mine = Counter(values[width][s : s + count].tolist())
                both = sum(min(c, mine[x]) for x, c in weight.items())
                if both >= need:
                    r = int(row[s])
                    old = best.setdefault(r, {}).setdefault(item_id, [0, 0.0, 0])
                    old[0] += 1
                    if both / count > old[1]:
                        old[1:] = [both / count, s - int(first[r])]
        return best


def _runs(keys: np.ndarray, values: np.ndarray):
    """Distinct keys of a sorted array, and the values of each."""
    distinct, at = np.unique(keys, return_index=True)
    return distinct.tolist(), np.split(values, at[1:])


def _sequence_shingles(hashes: np.ndarray, width: int) -> np.ndarray:
    one = scan.Spans(np.zeros(len(hashes), np.int64), None, None, hashes, np.array([len(hashes)]))
    return scan.shingles(one, width)[1]


_LEAKS = pa.list_(pa.struct([("item_id", pa.int64()), ("windows", pa.int64()), ("similarity", pa.float64()), ("start", pa.int64())]))


_LEAKS_SQL = T.ArrayType(T.StructType([T.StructField("item_id", T.LongType()), T.StructField("windows", T.LongType()), T.StructField("similarity", T.DoubleType()), T.StructField("start", T.LongType())]))


def _scan_block(docs: DataFrame, index: ItemIndex, similarity: float, name: str) -> DataFrame:
    names = docs.columns
    at_text = names.index("text")
    shared = docs.sparkSession.sparkContext.broadcast(index)

    def fn(batch):
        out = [[] for _ in range(batch.num_rows)]
        for low, _, data, off in scan.chunks(batch.column(at_text)):
            found = scan.words(data, off, scan.MARKS_FOLDED)
            for r, items in shared.value.leaks(found.hash, found.row, found.first, similarity).items():
                out[low + r] = [{"item_id": k, "windows": v[0], "similarity": v[1], "start": v[2]} for k, v in sorted(items.items())]
        return pa.RecordBatch.from_arrays([*batch.columns, pa.array(out, _LEAKS)], names=[*names, name])

    return scan.map_arrow(docs, fn, scan.with_field(docs, name, _LEAKS_SQL))


def find_leaks(docs: DataFrame, benchmark: DataFrame, similarity: float = SIMILARITY, name: str = "leaks") -> DataFrame:
    """Documents plus ``name``: array of (item_id, windows, similarity, start)."""
    docs = docs.drop(name)
    items = benchmark.select(F.col("item_id").cast("long").alias("item_id"), "text").where("item_id is not null and text is not null").distinct()
    total = items.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    blocks = max(1, -(-total // BLOCK_BYTES))
    before = scan.fresh_name(docs.columns, f"{name}_before")
    out = None
    for b in range(blocks):
        part = items if blocks == 1 else items.where(F.pmod(F.xxhash64("item_id", "text"), F.lit(blocks)) == b)
        index = ItemIndex(sorted((r["item_id"], r["text"]) for r in part.collect()))
        found = _scan_block(docs if out is None else out.withColumnRenamed(name, before), index, similarity, name)
        out = found if out is None else found.withColumn(name, F.concat(before, name)).drop(before)
    return out


def decontaminate(docs: DataFrame, benchmark: DataFrame, similarity: float = SIMILARITY) -> DataFrame:
    """Documents without any leak; all their columns stay."""
    name = scan.fresh_name(docs.columns, "leaks")
    return find_leaks(docs, benchmark, similarity, name).where(F.size(name) == 0).drop(name)


def op3_benchmark_leaks(spark, sf_dir):
    """(doc_id, item_id, windows, similarity, start) of every document that holds a benchmark
    item; documents without one give no row."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    found = find_leaks(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))
    return found.select("doc_id", F.explode("leaks").alias("x")).select("doc_id", "x.item_id", "x.windows", "x.similarity", "x.start")
