"""Kernels with a dense accumulator: values, occupied flags and the list of touched rows. They go
entry by entry, as the heap kernels do, so that the times of both compare."""

from __future__ import annotations

import heapq

import numpy as np

from hypermat.functions.semiring import Semiring
from hypermat.kernels.blocks import Compressed, KernelStats, Timer, arrays


def columns(a: Compressed, b: Compressed, s: Semiring, m: int, form: str = "dcc", ordered: bool = False):
    """Rows, columns, values and counters of A B, both by columns.

    form dcc walks B's non-empty columns, csc every column of the block through plain pointers.
    ``ordered`` keeps the touched rows in a heap instead of sorting them at the end."""
    stats = KernelStats()
    times, plus = s.scalar
    (_, a_edge, a_rows, a_values, _), (names, b_edge, b_rows, b_values, _) = a.lists, b.lists
    plain = form == "csc"
    if plain:
        a_edge, b_edge, names = a.pointers().tolist(), b.pointers().tolist(), range(b.extent)
    rows, cols, values = [], [], []
    with Timer(stats):
        held, used = [0] * m, bytearray(m)
        stats.initialised, high = 2 * m, 0
        for j, stop in zip(names, b_edge[1:]):
            low, high = high, stop
            touched = []
            for t in range(low, high):
                i, factor = b_rows[t], b_values[t]
                if not plain:
                    i = a.find(i, stats)
                    if i < 0:
                        continue
                for u in range(a_edge[i], a_edge[i + 1]):
                    r, product = a_rows[u], times(a_values[u], factor)
                    if used[r]:
                        held[r] = plus(held[r], product)
                    else:
                        used[r] = 1
                        held[r] = product
                        if ordered:
                            heapq.heappush(touched, r)
                        else:
                            touched.append(r)
                stats.products += a_edge[i + 1] - a_edge[i]
            if touched:
                if ordered:
                    stats.inserts, stats.pops = stats.inserts + len(touched), stats.pops + len(touched)
                    touched = [heapq.heappop(touched) for _ in range(len(touched))]
                else:
                    touched.sort()
                stats.peak_state = max(stats.peak_state, len(touched))
                for r in touched:
                    rows.append(r)
                    cols.append(j)
                    values.append(held[r])
                    used[r] = 0
        stats.visited = len(b_edge) - 1
        stats.peak_state = 2 * m + (stats.peak_state if ordered else 0)
    return *arrays(rows, cols, values, a.num.dtype), stats
