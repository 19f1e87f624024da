"""Outer-product kernel: one heap merges the products of all matching inner indices."""

from __future__ import annotations

import heapq

import numpy as np

from hypermat.functions.semiring import Semiring
from hypermat.kernels.blocks import Compressed, KernelStats, Timer, arrays


class Counted:
    """Heap item that counts order tests."""

    __slots__ = ("key", "stats")

    def __init__(self, key, stats):
        self.key, self.stats = key, stats

    def __lt__(self, other):
        self.stats.comparisons += 1
        return self.key < other.key


def intersection(a: Compressed, b: Compressed) -> np.ndarray:
    """(k, size_a, size_b, start_a, start_b) of inner indices in both; starts are positions in the
    entry arrays."""
    return np.stack(matches(a, b), axis=1)


def matches(a: Compressed, b: Compressed):
    """The columns of :func:`intersection`: the shorter id list is searched for in the longer."""
    if len(a.ids) <= len(b.ids):
        at_b = np.searchsorted(b.ids, a.ids)
        held = at_b < len(b.ids)
        held[held] = b.ids[at_b[held]] == a.ids[held]
        at_a, at_b = np.flatnonzero(held), at_b[held]
    else:
        at_a = np.searchsorted(a.ids, b.ids)
        held = at_a < len(a.ids)
        held[held] = a.ids[at_a[held]] == b.ids[held]
        at_a, at_b = at_a[held], np.flatnonzero(held)
    start_a, start_b = a.cp[at_a], b.cp[at_b]
    return a.ids[at_a], a.cp[at_a + 1] - start_a, b.cp[at_b + 1] - start_b, start_a, start_b


def merge(a: Compressed, b: Compressed, s: Semiring, order: str = "row", counted: bool = False):
    """Rows, columns, values and counters of A B; ``a`` by columns, ``b`` by rows. The result is
    sorted by row (or column); equal positions come off the heap one after the other. One cursor
    per matching inner index walks the products of its column and row in key order."""
    stats = KernelStats()
    times, plus = s.scalar
    by_row = order == "row"
    (ids_a, cp_a, ir_a, num_a, _), (ids_b, cp_b, ir_b, num_b, _) = a.lists, b.lists
    # The side whose index varies slowest in the wanted order is the slow one.
    slow_at, slow_values, fast_at, fast_values = (ir_a, num_a, ir_b, num_b) if by_row else (ir_b, num_b, ir_a, num_a)
    with Timer(stats):
        start_a, end_a, start_b, end_b, x, y = [], [], [], [], 0, 0
        while x < len(ids_a) and y < len(ids_b):
            if ids_a[x] < ids_b[y]:
                x += 1
            elif ids_a[x] > ids_b[y]:
                y += 1
            else:
                start_a.append(cp_a[x])
                end_a.append(cp_a[x + 1])
                start_b.append(cp_b[y])
                end_b.append(cp_b[y + 1])
                x, y = x + 1, y + 1
        start_s, end_s, start_f, end_f = (start_a, end_a, start_b, end_b) if by_row else (start_b, end_b, start_a, end_a)
        heap = [(slow_at[x], fast_at[y], n, x, y) for n, (x, y) in enumerate(zip(start_s, start_f))]
        if counted:
            heap = [Counted(x, stats) for x in heap]
        heapq.heapify(heap)
        stats.visited = stats.inserts = stats.peak_state = len(heap)
        major, minor, values, last, done = [], [], [], None, 0
        while heap:
            p, q, n, x, y = heap[0].key if counted else heap[0]
            product = times(slow_values[x], fast_values[y]) if by_row else times(fast_values[y], slow_values[x])
            done += 1
            if last == (p, q):
                values[-1] = plus(values[-1], product)
            else:
                last = (p, q)
                major.append(p)
                minor.append(q)
                values.append(product)
            y += 1
            if y == end_f[n]:
                x, y = x + 1, start_f[n]
            if x < end_s[n]:
                item = (slow_at[x], fast_at[y], n, x, y)
                heapq.heapreplace(heap, Counted(item, stats) if counted else item)
                stats.inserts += 1
            else:
                heapq.heappop(heap)
        stats.products = stats.pops = done
    return *arrays(*((major, minor) if by_row else (minor, major)), values, a.num.dtype), stats
