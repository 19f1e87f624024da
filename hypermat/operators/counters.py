"""Counters of the plain kernels over block pairs, replayed from the order of products.

What a heap does depends on the order of its items alone. So products are ranked in whole-array
operations, a slice of lines at a time, and the heap is replayed on ranks: the same insertions, pops and
order tests as in the kernels, without keys, values or results. Each heap of each block pair is a task of its own."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hypermat.kernels.blocks import Compressed
from hypermat.matrix import SparseMatrix
from hypermat.operators.blocked import _STATS, _height
from hypermat.operators.formats import split2d
from hypermat.operators.product import _check
from hypermat.operators.tiles import _held, _slices

#: Heaps that a kernel runs: by rows, by columns, or one for each column.
HEAPS = {"outer_dcc": ("rows",), "outer_both": ("rows", "cols"), "column_heap": ("lists",), "column_spa_dcc": ("lists",), "column_spa_csc": ("lists",)}
#: Heaps of fewer items are replayed step by step.
SHORT = 32
#: Products that are ranked at once.
SLICE = 1_000_000


def heap_comparisons(heap: list, after) -> int:
    """Order tests of a heap that starts from ``heap``, in any order, as ``heapq`` makes them. For each number
    in ``after`` the least item is replaced by it, or removed where it is negative. Items differ."""
    count, n = 0, len(heap)
    for start in range(n // 2 - 1, -1, -1):
        item, pos, child = heap[start], start, 2 * start + 1
        while child < n - 1:
            x, y = heap[child], heap[child + 1]
            count += 1
            if y < x:
                child, x = child + 1, y
            heap[pos] = x
            pos = child
            child = 2 * pos + 1
        if child < n:
            heap[pos] = heap[child]
            pos = child
        while pos > start:
            up = (pos - 1) >> 1
            x = heap[up]
            count += 1
            if x < item:
                break
            heap[pos] = x
            pos = up
        heap[pos] = item
    return count + (_short if n < SHORT else _long)(heap, after)


def _short(heap: list, after) -> int:
    """Steps of a small heap, one by one: down along the lesser children to the end, then up to its place."""
    count, end = 0, len(heap) - 1
    for item in after:
        if item < 0:
            item = heap.pop()
            end -= 1
            if end < 0:
                continue
        pos, child = 0, 1
        while child < end:
            x, y = heap[child], heap[child + 1]
            if y < x:
                child, x = child + 1, y
            heap[pos] = x
            pos = child
            child = 2 * pos + 1
        count += (pos + 1).bit_length() - 1
        if child == end:
            heap[pos] = heap[child]
            pos = child
        while pos:
            up = (pos - 1) >> 1
            x = heap[up]
            count += 1
            if x < item:
                break
            heap[pos] = x
            pos = up
        heap[pos] = item
    return count


def _long(heap: list, after) -> int:
    """The same count without the way to the end and back. An item that ends at depth d has taken
    L tests down, L the depth of the end (one less if the last step has a single child), L - d up, and one more
    unless it is at the root. ``way`` holds the first two, less d, for the end that each position leads to."""
    n = len(heap)
    depth = lambda at: (at + 1).bit_length() - 1
    way = [0] * n
    for at in range(n - 1, -1, -1):
        child = 2 * at + 1
        if child >= n:
            way[at] = 2 * depth(at)
        elif child == n - 1:
            way[at] = 2 * depth(child) - 1
        else:
            way[at] = way[child] if heap[child] < heap[child + 1] else way[child + 1]
    count, end = 0, n - 1
    for item in after:
        if item < 0:
            item = heap.pop()
            way.pop()
            end -= 1
            if end < 0:
                continue
            up = end >> 1  # parent of the place that is gone
            way[up] = 2 * depth(up) + (1 if 2 * up + 1 == end else 0)
            while up:
                up = (up - 1) >> 1
                child = 2 * up + 1
                way[up] = way[child] if heap[child] < heap[child + 1] else way[child + 1]
        count += way[0]
        pos, child = 0, 1
        while child < end:
            x, y = heap[child], heap[child + 1]
            if y < x:
                if item < y:
                    break
                heap[pos] = y
                pos = child + 1
            else:
                if item < x:
                    break
                heap[pos] = x
                pos = child
            child = 2 * pos + 1
        else:
            if child == end and heap[child] < item:
                heap[pos] = heap[child]
                pos = child
        heap[pos] = item
        if pos:
            count += 2 - (pos + 1).bit_length()
            if pos == end and pos & 1:
                pos >>= 1  # a single child leaves its parent's way as it is
            while pos:
                pos = (pos - 1) >> 1
                child = 2 * pos + 1
                way[pos] = way[child] if heap[child] < heap[child + 1] else way[child + 1]
    return count


def _numbers(after: np.ndarray, low: int = 0, high: int | None = None):
    high = len(after) if high is None else high
    for at in range(low, high, SLICE):
        yield from after[at : min(high, at + SLICE)].tolist()


def probes(block: Compressed, lines: np.ndarray) -> np.ndarray:
    """Steps that ``block.find`` takes for each line."""
    ids, aux = block.ids, np.asarray(block.aux)
    c = lines // block.chunk
    low, high = aux[c], np.where(c + 1 < len(aux), aux[np.minimum(c + 1, len(aux) - 1)], len(ids))
    steps = np.zeros(len(lines), np.int64)
    live = np.flatnonzero(low < high)
    while len(live):
        steps[live] += 1
        mid = (low[live] + high[live]) // 2
        less = ids[mid] < lines[live]
        low[live[less]], high[live[~less]] = mid[less] + 1, mid[~less]
        live = live[low[live] < high[live]]
    return steps


def _placed(common: np.ndarray, k: np.ndarray, other: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Ordinals of ``k`` among ``common``, and ``other``, less what is not there."""
    at = np.searchsorted(common, k).astype(np.int32)
    there = common[np.minimum(at, len(common) - 1)] == k if len(common) else np.zeros(len(k), bool)
    return (at, other) if there.all() else (at[there], other[there])


class _Ranked:
    """Products of entries (major, k) with lines (k, minor), ranked by major, minor and k. ``after`` is the rank
    that follows each rank within its entry, negative at the end; ``first`` and ``last`` are an entry's ranks."""

    def __init__(self, given: list, most: int = SLICE):
        """``given``: major and k of the entries, k and minor of the lines; it is emptied, to hold no array twice."""
        major, major_k, minor_k, minor = given
        given.clear()
        common = np.intersect1d(major_k, minor_k)
        self.lines = len(common)
        k, major = _placed(common, major_k, major)
        del major_k
        order = np.lexsort((k, major))
        self.major, self.k = major[order], k[order]
        del major, k, order
        line, minor = _placed(common, minor_k, minor)
        del minor_k
        minor = minor[np.lexsort((minor, line))]
        size = np.bincount(line, minlength=self.lines)
        start = np.cumsum(size) - size
        del line
        self.products = int(size[self.k].sum())
        kind = np.int32 if self.products < 1 << 31 else np.int64
        if len(minor):
            minor = _held(minor)[1].astype(kind)
        width = int(minor.max()) + 1 if len(minor) else 1
        each = size.astype(kind)[self.k]
        self.after = np.full(self.products, -1, kind)
        self.first, self.last = np.zeros(len(self.k), kind), np.zeros(len(self.k), kind)
        self.results = base = 0
        for low, high in _slices(self.major, each, most, len(self.k)) if len(self.k) else ():
            n = each[low:high]
            ends = np.cumsum(n, dtype=np.int64)
            made = minor[np.repeat(start[self.k[low:high]] - ends + n, n) + np.arange(ends[-1])]
            key = np.repeat(_held(self.major[low:high])[1], n) * width + made
            order = np.argsort(key, kind="stable")
            key = key[order]
            self.results += 1 + int(np.count_nonzero(key[1:] != key[:-1]))
            rank = np.empty(len(order), kind)
            rank[order] = np.arange(base, base + len(order))
            self.first[low:high], self.last[low:high] = rank[ends - n], rank[ends - 1]
            self.after[rank[:-1]] = rank[1:]
            self.after[self.last[low:high]] = -1
            base += len(order)

    def one_heap(self) -> int:
        """Order tests of one heap with a cursor for each k, which goes on from entry to entry."""
        order = np.argsort(self.k, kind="stable")
        same = self.k[order[1:]] == self.k[order[:-1]]
        self.after[self.last[order[:-1][same]]] = self.first[order[1:][same]]
        heap = self.first[order[np.append(True, ~same)]].tolist() if len(order) else []
        del order, same, self.major, self.k, self.first, self.last
        return heap_comparisons(heap, _numbers(self.after))

    def heap_of_each(self) -> tuple[int, int]:
        """Order tests, and most items, of a heap for each major line with a cursor for each of its entries."""
        count, widest = 0, 0
        edges = np.append(np.flatnonzero(np.append(True, self.major[1:] != self.major[:-1])), len(self.major)) if len(self.major) else np.zeros(1, np.int64)
        most = np.maximum.reduceat(self.last, edges[:-1]) + 1 if len(edges) > 1 else []
        begin = 0
        for low, high, stop in zip(edges.tolist(), edges[1:].tolist(), np.asarray(most).tolist()):
            count += heap_comparisons(self.first[low:high].tolist(), _numbers(self.after, begin, stop))
            widest, begin = max(widest, high - low), stop
        return count, widest


def _replayed(heap: str, kernels, sides, extents) -> list[tuple[str, int, dict]]:
    """(kernel, results, counters) that one heap of one block pair tells. ``sides``: rows and columns of A, of B;
    a list is emptied."""
    (ra, ca, rb, cb), (m, k, n) = sides, extents
    if isinstance(sides, list):
        sides.clear()
    found = []
    if heap != "lists":
        given = [ra, ca, rb, cb] if heap == "rows" else [cb, rb, ca, ra]
        del ra, ca, rb, cb
        ranked = _Ranked(given)
        made, lines = ranked.products, ranked.lines
        said = {"products": made, "inserts": made, "pops": made, "comparisons": ranked.one_heap(), "visited": lines, "peak_state": lines}
        return [(x, ranked.results if heap == "rows" else 0, said) for x in kernels if heap in HEAPS[x]]
    ids = np.unique(ca).astype(np.int64)
    block = Compressed(ids, np.zeros(len(ids) + 1, np.int64), ids[:0], ids[:0], k)
    asked, times = np.unique(rb, return_counts=True)
    steps, columns = int((probes(block, asked.astype(np.int64)) * times).sum()), len(np.unique(cb))
    given = [cb, rb, ca, ra]
    del ra, ca, rb, cb
    ranked = _Ranked(given)
    made = ranked.products
    for x in kernels:
        if x == "column_heap":
            tests, widest = ranked.heap_of_each()
            found.append((x, ranked.results, {"products": made, "inserts": made, "pops": made, "comparisons": tests, "probes": steps, "visited": columns, "peak_state": widest}))
        elif x == "column_spa_dcc":
            found.append((x, ranked.results, {"products": made, "probes": steps, "visited": columns, "initialised": 2 * m, "peak_state": 2 * m}))
        elif x == "column_spa_csc":
            found.append((x, ranked.results, {"products": made, "visited": n, "initialised": 2 * m, "peak_state": 2 * m}))
    return found


def _apart(spark, n: int) -> list[int]:
    """Numbers that hash partitioning sends to partitions 0 to n - 1, in this order."""
    rows = spark.range(40 * n + 400).select("id", F.pmod(F.hash("id"), F.lit(n)).alias("part")).groupBy("part").agg(F.min("id").alias("id")).collect()
    found = {r["part"]: r["id"] for r in rows}
    return [found.get(part, part) for part in range(n)]


def block_counters(a: SparseMatrix, b: SparseMatrix, q: int, kernels: tuple[str, ...]) -> DataFrame:
    """The rows of ``blocked.block_times`` with ``counted``, but for seconds, which are null: counters of
    every kernel over every block pair, none left out."""
    _check(a, b)
    unknown = [x for x in kernels if x not in HEAPS]
    if unknown:
        raise ValueError(f"no counters are replayed for {unknown}")
    spark = a.df.sparkSession
    m, k, n = a.nrows, a.ncols, b.ncols
    base = lambda block, extent: F.ceil(F.col(block) * F.lit(max(1, extent)) / q).cast("bigint")
    kind = "int" if max(m, k, n) < 1 << 31 else "bigint"

    def cells(x: SparseMatrix, names):
        i, j = names
        placed = split2d(x, q)
        return placed.select(F.col("bi").alias(i), F.col("bj").alias(j), (F.col("row") - base("bi", x.nrows)).cast(kind).alias("r"), (F.col("col") - base("bj", x.ncols)).cast(kind).alias("c"))

    left, right = cells(a, ("bi", "bk")), cells(b, ("bk", "bj"))
    pairs = sorted(tuple(r) for r in left.select("bi", "bk").distinct().join(right.select("bk", "bj").distinct(), "bk").select("bi", "bk", "bj").collect())
    heaps = [h for h in ("rows", "cols", "lists") if any(h in HEAPS[x] for x in kernels)]
    # Heaps of a pair are tasks of their own as long as tasks are no more than the shuffle partitions.
    apart = len(pairs) * len(heaps) <= int(spark.conf.get("spark.sql.shuffle.partitions"))
    units = [(*pair, h) for h in ([[h] for h in heaps] if apart else [heaps]) for pair in pairs]
    keys = _apart(spark, max(1, len(units)))
    table = spark.createDataFrame([(*u[:3], key) for u, key in zip(units, keys)], "bi int, bk int, bj int, unit bigint")
    named = {key: u for u, key in zip(units, keys)}

    def run(batches):
        held = _units(batches)
        for unit in sorted(held):
            bi, bk, bj, mine = named[unit]
            extents = tuple(_height(max(1, x), q, at)[1] for x, at in ((m, bi), (k, bk), (n, bj)))
            pieces = held.pop(unit)
            sides = [np.concatenate(pieces.pop(0)) for _ in range(4)]
            found = [x for h in mine for x in _replayed(h, kernels, sides if h == mine[-1] else tuple(sides), extents)]
            lines = [(name, q * q, bi, bk, bj, results, *(float(said.get(f, 0)) for f in _STATS)) for name, results, said in found]
            yield pa.RecordBatch.from_arrays([pa.array([x[i] for x in lines], t) for i, t in enumerate(_KINDS)], names=_NAMES)

    both = [side.join(F.broadcast(table), on).select("unit", F.lit(at).cast("tinyint").alias("side"), "r", "c") for at, (side, on) in enumerate(((left, ["bi", "bk"]), (right, ["bk", "bj"])))]
    dealt = both[0].unionByName(both[1]).repartition(max(1, len(units)), "unit")
    sql = "kernel string, p bigint, bi int, bk int, bj int, results bigint, " + ", ".join(f"{f} double" for f in _STATS)
    found = dealt.mapInArrow(run, sql).groupBy("kernel", "p", "bi", "bk", "bj")
    sums = [(F.max(f) if f == "peak_state" else F.sum(f)).alias(f) for f in _STATS if f not in ("seconds", "transposing")]
    never = [F.lit(None).cast("double").alias(f) for f in ("seconds", "transposing")]
    return found.agg(F.sum("results").alias("results"), *sums).select("kernel", "p", "bi", "bk", "bj", "results", *[never.pop(0) if f in ("seconds", "transposing") else f for f in _STATS])


def _units(batches) -> dict[int, list[list]]:
    """Pieces of rows and columns of A, of B, for each unit of a partition; it has one unit as a rule."""
    held = {}
    for batch in batches:
        unit, side, r, c = (batch.column(i).to_numpy(zero_copy_only=False) for i in range(4))
        for u in np.unique(unit).tolist():
            pieces = held.setdefault(u, [[], [], [], []])
            for at in (0, 1):
                mine = np.flatnonzero((unit == u) & (side == at))
                pieces[2 * at].append(r[mine])
                pieces[2 * at + 1].append(c[mine])
    return held


_NAMES = ["kernel", "p", "bi", "bk", "bj", "results", *_STATS]
_KINDS = [pa.string(), pa.int64(), pa.int32(), pa.int32(), pa.int32(), pa.int64(), *[pa.float64()] * len(_STATS)]
