"""Column kernel: a small heap merges the columns of A that one column of B names."""

from __future__ import annotations

import heapq

import numpy as np

from hypermat.functions.semiring import Semiring
from hypermat.kernels.blocks import Compressed, KernelStats, Timer, arrays
from hypermat.kernels.outer import Counted


def merge_lists(lists, s: Semiring, stats: KernelStats | None = None, counted: bool = False):
    """Merge (rows, values, factor) lists sorted by row into one list without repeated rows; each
    value is times(value, factor). The heap holds one item per live list. Rows and values are
    Python lists, as is the result."""
    stats = stats or KernelStats()
    times, plus = s.scalar
    heap = [(rows[0], n, 0) for n, (rows, _, _) in enumerate(lists) if rows]
    if counted:
        heap = [Counted(x, stats) for x in heap]
    heapq.heapify(heap)
    stats.inserts += len(heap)
    stats.peak_state = max(stats.peak_state, len(heap))
    out_rows, out_values, last, done = [], [], None, 0
    while heap:
        row, n, at = heap[0].key if counted else heap[0]
        rows, values, factor = lists[n]
        product = times(values[at], factor)
        done += 1
        if row == last:
            out_values[-1] = plus(out_values[-1], product)
        else:
            out_rows.append(row)
            out_values.append(product)
            last = row
        at += 1
        if at < len(rows):
            item = (rows[at], n, at)
            heapq.heapreplace(heap, Counted(item, stats) if counted else item)
            stats.inserts += 1
        else:
            heapq.heappop(heap)
    stats.products, stats.pops = stats.products + done, stats.pops + done
    return out_rows, out_values, stats


def merge(a: Compressed, b: Compressed, s: Semiring, counted: bool = False):
    """Rows, columns, values and counters of A B, both by columns; sorted by column."""
    stats = KernelStats()
    (_, edge, a_rows, a_values, _), (names, b_edge, b_rows, b_values, _) = a.lists, b.lists
    rows, cols, values = [], [], []
    with Timer(stats):
        high = 0
        for j, stop in zip(names, b_edge[1:]):
            low, high = high, stop
            lists = []
            for t in range(low, high):
                i = a.find(b_rows[t], stats)
                if i >= 0:
                    lists.append((a_rows[edge[i] : edge[i + 1]], a_values[edge[i] : edge[i + 1]], b_values[t]))
            if lists:
                r, v, _ = merge_lists(lists, s, stats, counted)
                rows += r
                values += v
                cols += [j] * len(r)
        stats.visited = len(names)
    return *arrays(rows, cols, values, a.num.dtype), stats


def as_lists(rows: np.ndarray, values: np.ndarray, factor):
    """One list for :func:`merge_lists`."""
    return rows.tolist(), values.tolist(), factor
