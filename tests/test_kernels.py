"""Block kernels: literal examples, equivalence with a dictionary product, counters, traps."""

import math

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from hypermat.functions import semiring as S
from hypermat.kernels import column, outer, spa, vector
from hypermat.kernels.blocks import Compressed, KernelStats, from_pointers
from hypermat.operators import blocked

A9 = [(5, 0, 0.1), (7, 0, 0.2), (3, 6, 0.3), (1, 7, 0.4)]
B9 = [(0, 2, 1.1), (0, 8, 1.2), (3, 4, 1.3), (6, 2, 1.4), (6, 4, 1.5), (6, 5, 1.6), (8, 8, 1.7)]


def by_columns(entries, n):
    e = np.array([(r, c) for r, c, _ in entries], np.int64).reshape(-1, 2)
    return Compressed.of(e[:, 1], e[:, 0], np.array([v for *_, v in entries]), n)


def by_rows(entries, n):
    e = np.array([(r, c) for r, c, _ in entries], np.int64).reshape(-1, 2)
    return Compressed.of(e[:, 0], e[:, 1], np.array([v for *_, v in entries]), n)


def dictionary(a, b, s):
    out = {}
    for i, k, x in a:
        for k2, j, y in b:
            if k == k2:
                p = s.np_times(np.int64(x), np.int64(y))
                out[i, j] = s.np_plus(out[i, j], p) if (i, j) in out else p
    return {k: int(v) for k, v in out.items()}


def every_kernel(a, b, s, m, k, n):
    ac, br, bc = by_columns(a, k), by_rows(b, k), by_columns(b, n)
    yield "outer row", outer.merge(ac, br, s, "row")
    yield "outer col", outer.merge(ac, br, s, "col")
    yield "column", column.merge(ac, bc, s)
    yield "spa dcc", spa.columns(ac, bc, s, m)
    yield "spa csc", spa.columns(ac, bc, s, m, "csc")
    yield "spa ordered", spa.columns(ac, bc, s, m, ordered=True)
    yield "vector", vector.expand(ac, br, s)
    yield "vector small budget", vector.expand(ac, br, s, "col", budget=3)
    yield "scan", vector.scan_positions(ac, br, s, m, k)
    if s.np_plus is np.add or s.idempotent:
        yield "accumulate", vector.accumulate(ac, br, s, m, n)
        yield "accumulate small budget", vector.accumulate(ac, br, s, m, n, budget=7)
    if s.ring:
        yield "dense", vector.dense(ac, br, s, m, n)


def test_storage_literals():
    a = by_columns(A9, 9)
    assert a.pointers().tolist() == [0, 2, 2, 2, 2, 2, 2, 3, 4, 4]
    assert np.diff(a.pointers()).tolist() == [2, 0, 0, 0, 0, 0, 1, 1, 0]
    assert (a.ids.tolist(), a.cp.tolist(), a.ir.tolist(), a.num.tolist()) == ([0, 6, 7], [0, 2, 3, 4], [5, 7, 3, 1], [0.1, 0.2, 0.3, 0.4])
    assert (a.chunk, a.aux.tolist()) == (4, [0, 1, 3, 3])
    assert (a.get(7, 3), a.get(7, 1), a.get(0, 7)) == (0, 0.4, 0.2)
    assert a.find(2) == -1 and a.line(a.find(6))[0].tolist() == [3]
    b = by_rows(B9, 9)
    assert (b.ids.tolist(), b.cp.tolist(), b.chunk, b.aux.tolist()) == ([0, 3, 6, 8], [0, 2, 3, 6, 7], 3, [0, 1, 2, 4])
    again = from_pointers(a.pointers(), a.ir, a.num)
    assert again.ids.tolist() == a.ids.tolist() and again.cp.tolist() == a.cp.tolist()


def test_intersection_literal():
    assert outer.intersection(by_columns(A9, 9), by_rows(B9, 9)).tolist() == [[0, 2, 2, 0, 0], [6, 1, 3, 2, 3]]


def test_second_example():
    """Every kernel on the four by four pair; the heap of the first column, and what refills it."""
    from hypermat.catalogue import FOUR

    a, b = FOUR
    want = {(0, 2): 4, (1, 0): 9, (1, 1): 17, (1, 3): 4, (2, 0): 42, (2, 2): 12, (3, 0): 15, (3, 1): 25, (3, 2): 20, (3, 3): 5}
    for name, (rows, cols, values, stats) in every_kernel(a, b, S.PLUS_TIMES, 4, 4, 4):
        assert dict(zip(zip(rows.tolist(), cols.tolist()), values.tolist())) == want, name
    ac, bc = by_columns(a, 4), by_columns(b, 4)
    pushed = []

    class Seen(column.Counted):
        __slots__ = ()

        def __init__(self, key, stats):
            super().__init__(key, stats)
            pushed.append(key)

    inner, factors = bc.line(bc.find(0))
    lists = [column.as_lists(*ac.line(ac.find(i)), f) for i, f in zip(inner.tolist(), factors.tolist())]
    plain, column.Counted = column.Counted, Seen
    try:
        rows, values, _ = column.merge_lists(lists, S.PLUS_TIMES, counted=True)
    finally:
        column.Counted = plain
    item = lambda key: (key[0], lists[key[1]][1][key[2]] * lists[key[1]][2])
    assert sorted(map(item, pushed[:2])) == [(1, 9), (2, 42)] and item(pushed[2]) == (3, 15)
    assert (rows, values) == ([1, 2, 3], [9, 42, 15])
    assert [column.merge(ac, by_columns([x for x in b if x[1] == j], 4), S.PLUS_TIMES)[3].products for j in range(4)] == [3, 4, 3, 2]


@pytest.mark.parametrize("s", [S.PLUS_TIMES, S.MIN_PLUS, S.MAX_PLUS, S.MAX_MIN, S.PLUS_PAIR, S.PLUS_FIRST, S.PLUS_SECOND, S.MIN_FIRST], ids=lambda s: s.name)
def test_kernels_agree(s):
    rng = np.random.default_rng(5)
    for _ in range(25):
        m, k, n = rng.integers(1, 14, 3).tolist()
        draw = lambda r, c: [(int(x) // c, int(x) % c, int(rng.integers(-3, 4))) for x in np.unique(rng.integers(0, r * c, rng.integers(0, r * c + 1)))]  # noqa: E731, B023
        a, b = draw(m, k), draw(k, n)
        want = dictionary(a, b, s)
        for name, (rows, cols, values, stats) in every_kernel(a, b, s, m, k, n):
            assert dict(zip(zip(rows.tolist(), cols.tolist()), np.asarray(values).tolist())) == want, name


def test_orders_and_counters():
    rng = np.random.default_rng(1)
    keys = np.unique(rng.integers(0, 60 * 60, 400))
    e = [(int(x) // 60, int(x) % 60, 1) for x in keys]
    a, br, bc = by_columns(e, 60), by_rows(e, 60), by_columns(e, 60)
    table = outer.intersection(a, br)
    flops, ni = int((table[:, 1] * table[:, 2]).sum()), len(table)
    rows, cols, _, st_ = outer.merge(a, br, S.PLUS_TIMES, "row", counted=True)
    assert list(zip(rows, cols)) == sorted(zip(rows, cols))
    assert st_.products == st_.inserts == st_.pops == flops and st_.peak_state <= ni
    assert st_.comparisons <= 3 * (flops * math.ceil(math.log2(ni + 1)) + ni)
    rows, cols, _, st_ = outer.merge(a, br, S.PLUS_TIMES, "col")
    assert list(zip(cols, rows)) == sorted(zip(cols, rows))
    rows, cols, _, st_ = column.merge(a, bc, S.PLUS_TIMES, counted=True)
    assert st_.products == flops and st_.peak_state <= np.diff(bc.cp).max() and st_.visited == len(bc.ids)
    plain = spa.columns(a, bc, S.PLUS_TIMES, 60, "csc")[3]
    assert plain.visited == 60 and plain.initialised == 120 and plain.products == flops
    both = blocked.run_kernel("outer_both", a, br, S.PLUS_TIMES, 60, 60, 60)[3]
    assert both.products == both.inserts == 2 * flops and both.peak_state <= ni


def test_lookups_stay_within_their_bound():
    rng = np.random.default_rng(4)
    for lines in (np.unique(rng.integers(0, 4000, 300)), np.arange(700, 900), np.arange(0, 4000, 13)):
        m, stats = by_columns([(0, int(x), 1) for x in lines], 4000), KernelStats()
        for x in lines.tolist():
            assert m.find(x, stats) >= 0
        held = np.bincount(lines // m.chunk)
        assert stats.probes <= sum(int(c) * (1 + int(math.log2(c))) for c in held if c)
        assert m.chunk == -(-4001 // len(lines)) and held.max() <= m.chunk
    assert stats.probes < 1.5 * len(lines)  # spread evenly: about one step a lookup


def test_traps():
    empty = by_columns([], 5)
    assert empty.chunk == 6 and empty.aux.tolist() == [0, 0] and empty.find(4) == -1
    assert len(outer.merge(empty, by_rows(B9, 9), S.PLUS_TIMES)[0]) == 0
    kept = vector.expand(by_columns([(0, 0, 1), (0, 1, 1)], 2), by_rows([(0, 0, 1), (1, 0, -1)], 2), S.PLUS_TIMES)
    assert kept[2].tolist() == [0]  # a computed zero stays
    last = by_columns([(0, 8, 1)], 9)
    assert last.find(8) == 0 and last.find(7) == -1
    permutation = by_columns([(i, (i * 3) % 7, 1) for i in range(7)], 7)
    assert column.merge(permutation, permutation, S.PLUS_TIMES)[3].peak_state == 1


@settings(max_examples=60, deadline=None)
@given(st.sets(st.integers(0, 199), max_size=60), st.integers(1, 40))
def test_lookup_finds_what_is_stored(lines, extra):
    n = 199 + extra
    m = by_columns([(x % 5, x, x + 1) for x in sorted(lines)], n)
    stats = KernelStats()
    for j in range(n):
        at = m.find(j, stats)
        assert (at >= 0) == (j in lines)
        if at >= 0:
            assert m.ids[at] == j
    assert m.words()["csc"] == n + 1 + 2 * len(lines)


def test_replayed_heaps_make_the_order_tests_of_heapq(monkeypatch):
    import heapq

    from hypermat.kernels.blocks import KernelStats
    from hypermat.kernels.outer import Counted
    from hypermat.operators import counters

    rng = np.random.default_rng(5)
    for n in (1, 2, 7, 33, 64, 70):
        start, stats, after = rng.permutation(n).astype(float).tolist(), KernelStats(), []
        heap = [Counted(x, stats) for x in start]
        heapq.heapify(heap)
        while heap:
            if rng.random() < 0.1:
                heapq.heappop(heap)
                after.append(-1)
            else:
                after.append(heap[0].key + rng.random() * rng.choice([0.1, 10, 1000]) + 1e-9)
                heapq.heapreplace(heap, Counted(after[-1], stats))
        for short in (0, 1000):
            monkeypatch.setattr(counters, "SHORT", short)
            assert counters.heap_comparisons(list(start), list(after)) == stats.comparisons
