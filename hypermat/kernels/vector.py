"""Kernels in whole-array operations: the production outer kernel, and dense baselines."""

from __future__ import annotations

import numpy as np

from hypermat.functions.semiring import Semiring
from hypermat.kernels.blocks import Compressed, KernelStats, Timer
from hypermat.kernels.outer import matches

BUDGET = 4_000_000


def _reduce(major: np.ndarray, minor: np.ndarray, values: np.ndarray, s: Semiring):
    """Sort by (major, minor) and add up equal positions; one sort key where it fits 63 bits."""
    if len(major) < 2:
        return major, minor, values
    width = int(minor.max()) + 1
    if (int(major.max()) + 1) * width < 1 << 62:
        key = major * width + minor
        order = np.argsort(key, kind="stable")
        key = key[order]
        fresh = key[1:] != key[:-1]
    else:
        order = np.lexsort((minor, major))
        x, y = major[order], minor[order]
        fresh = (x[1:] != x[:-1]) | (y[1:] != y[:-1])
    first = np.concatenate([[0], np.flatnonzero(fresh) + 1])
    at = order[first]
    return major[at], minor[at], s.np_plus.reduceat(values[order], first)


def expand(a: Compressed, b: Compressed, s: Semiring, order: str = "row", budget: int = BUDGET):
    """Outer product by expansion: at most about ``budget`` products at a time are laid out,
    sorted and summed, so memory is the budget plus the result. ``a`` by columns, ``b`` by rows."""
    stats = KernelStats()
    parts = []
    with Timer(stats):
        _, size_a, size_b, start_a, start_b = matches(a, b)
        sizes = size_a * size_b
        stats.visited = len(sizes)
        total = np.cumsum(sizes)
        low = 0
        while low < len(sizes):
            before = total[low] - sizes[low]
            high = max(low + 1, int(np.searchsorted(total, before + budget, side="right")))
            n = sizes[low:high]
            count = int(total[high - 1] - before)
            step = np.arange(count) - np.repeat(total[low:high] - n - before, n)
            width = np.repeat(size_b[low:high], n)
            x = step // width
            at_a = np.repeat(start_a[low:high], n) + x
            at_b = np.repeat(start_b[low:high], n) + step - x * width
            rows, cols, values = a.ir[at_a], b.ir[at_b], s.np_times(a.num[at_a], b.num[at_b])
            stats.products += count
            stats.peak_state = max(stats.peak_state, count)
            parts.append(_reduce(rows, cols, values, s) if order == "row" else _reduce(cols, rows, values, s))
            low = high
        if len(parts) == 1:
            major, minor, values = parts[0]
        elif parts:
            major, minor, values = _reduce(*(np.concatenate(x) for x in zip(*parts)), s)
        else:
            major, minor, values = np.zeros(0, np.int64), np.zeros(0, np.int64), a.num[:0]
    return (major, minor, values, stats) if order == "row" else (minor, major, values, stats)


def accumulate(a: Compressed, b: Compressed, s: Semiring, m: int, n: int, budget: int = BUDGET):
    """Column product with a dense accumulator for as many columns at a time as fit ``budget`` cells:
    products are added where they fall, without a sort. ``a`` by columns, ``b`` by rows; columns of
    the result in ascending order. Pays where results are dense."""
    stats = KernelStats()
    parts = []
    with Timer(stats):
        b_col, b_at = b.ir, np.repeat(np.arange(len(b.ids)), np.diff(b.cp))
        at_a = np.full(len(b.ids), -1)
        if len(a.ids):
            near = np.minimum(np.searchsorted(a.ids, b.ids), len(a.ids) - 1)
            at_a = np.where(a.ids[near] == b.ids, near, -1)
        live = np.flatnonzero(at_a[b_at] >= 0)
        live = live[np.argsort(b_col[live], kind="stable")]
        names = np.unique(b_col[live])
        width = max(1, budget // max(1, m))
        for low in range(0, len(names), width):
            mine = names[low : low + width]
            held, used = np.zeros(m * len(mine), a.num.dtype), np.zeros(m * len(mine), bool)
            stats.initialised += 2 * len(held)
            chosen = live[np.searchsorted(b_col[live], mine[0]) : np.searchsorted(b_col[live], mine[-1], side="right")]
            step = max(1, budget // max(1, int(np.diff(a.cp).max())))
            for x in range(0, len(chosen), step):
                entry = chosen[x : x + step]
                line = at_a[b_at[entry]]
                size = a.cp[line + 1] - a.cp[line]
                at = np.repeat(a.cp[line] - np.cumsum(size) + size, size) + np.arange(int(size.sum()))
                cell = np.repeat(np.searchsorted(mine, b_col[entry]) * m, size) + a.ir[at]
                product = s.np_times(a.num[at], np.repeat(b.num[entry], size)).astype(held.dtype, copy=False)
                stats.products += len(at)
                if s.np_plus is not np.add:
                    # First product of a cell, and the cells that were empty, start from it.
                    fresh = ~used[cell]
                    held[cell[fresh]] = product[fresh]
                used[cell] = True
                s.np_plus.at(held, cell, product)
            found = np.flatnonzero(used)
            parts.append((found % m, mine[found // m], held[found]))
        stats.visited, stats.peak_state = len(names), 2 * m * min(width, len(names))
        empty = (np.zeros(0, np.int64), np.zeros(0, np.int64), a.num[:0])
        out = tuple(np.concatenate(x) for x in zip(empty, *parts))
    return *out, stats


def _matmul(left: np.ndarray, right: np.ndarray) -> np.ndarray:
    """Product of dense arrays; integers in double precision, which is much faster, where no sum can
    leave the range in which that is exact."""
    if left.dtype.kind == right.dtype.kind == "i" and left.size and right.size:
        most = lambda x: max(abs(int(x.min())), abs(int(x.max())))
        if most(left) * most(right) * left.shape[1] < 1 << 53:
            return (left.astype(float) @ right.astype(float)).astype(np.result_type(left, right))
    return left @ right


def dense(a: Compressed, b: Compressed, s: Semiring, m: int, n: int):
    """Dense product over a ring; ``a`` by columns, ``b`` by rows. Stored positions are kept apart
    from values, so a position is in the result if some product falls on it, whatever its factors
    and the sum."""
    if not s.ring:
        raise ValueError("a dense product needs a ring")
    stats = KernelStats()
    with Timer(stats):
        k = max(a.extent, b.extent)
        at_a, at_b = (a.ir, np.repeat(a.ids, np.diff(a.cp))), (np.repeat(b.ids, np.diff(b.cp)), b.ir)
        left, right = np.zeros((m, k), a.num.dtype), np.zeros((k, n), b.num.dtype)
        left[at_a], right[at_b] = a.num, b.num
        held_a, held_b = np.zeros((m, k), np.float32), np.zeros((k, n), np.float32)
        held_a[at_a], held_b[at_b] = 1, 1
        total = _matmul(left, right)
        rows, cols = np.nonzero(held_a @ held_b > 0)
        stats.products, stats.peak_state = m * k * n, 2 * (m * k + k * n) + m * n
    return rows.astype(np.int64), cols.astype(np.int64), total[rows, cols], stats


def scan_positions(a: Compressed, b: Compressed, s: Semiring, m: int, k: int):
    """Every position (i, j) of A is tested; stored ones meet the row j of B. ``a`` by columns,
    ``b`` by rows."""
    stats = KernelStats()
    cells: dict[tuple[int, int], object] = {}
    with Timer(stats):
        for j in range(k):
            found_a, found_b = a.find(j), b.find(j)
            ids, values = a.line(found_a) if found_a >= 0 else (np.zeros(0, np.int64), a.num[:0])
            stored = dict(zip(ids.tolist(), values))
            for i in range(m):
                stats.probes += 1
                if i in stored and found_b >= 0:
                    for col, v in zip(*b.line(found_b)):
                        stats.products += 1
                        p = s.np_times(stored[i], v)
                        cells[i, int(col)] = s.np_plus(cells[i, int(col)], p) if (i, int(col)) in cells else p
        order = sorted(cells)
    return np.array([x for x, _ in order], np.int64), np.array([y for _, y in order], np.int64), np.array([cells[x] for x in order]), stats
