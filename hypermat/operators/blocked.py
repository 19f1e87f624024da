"""Products over a q x q grid of blocks with a sequential kernel per block pair."""

from __future__ import annotations

import math
import time

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hypermat.functions.semiring import Semiring
from hypermat.kernels import column, outer, spa, vector
from hypermat.kernels.blocks import Compressed, KernelStats
from hypermat.matrix import SparseMatrix
from hypermat.operators.formats import split2d
from hypermat.operators.product import _arrow, _check, merge_sum
from hypermat.scratch import cut

KERNELS = ("outer_both", "outer_dcc", "column_heap", "column_spa_dcc", "column_spa_csc", "row_spa_csr", "ordered_spa", "vector", "accumulate", "dense", "scan_positions", "auto")
#: Kernels that take B by rows.
ROW_FORM = ("outer_both", "outer_dcc", "vector", "accumulate", "dense", "scan_positions", "auto")
#: Seconds per unit of the whole-array kernels, as ``planner.calibrate`` measures them: a product
#: times the binary logarithm of their number sorted, a cell of an accumulator set and searched, a
#: product added to it, a call.
UNITS = {"sorted": 6e-9, "cell": 3e-9, "added": 3e-8, "sort_call": 6e-5, "cell_call": 1e-4}


def cheaper_kernel(products: int, cells: int, s: Semiring, units: dict[str, float] = UNITS) -> str:
    """vector or accumulate for one block pair, by its exact products and result cells."""
    if cells > vector.BUDGET or not (s.idempotent or s.np_plus is np.add):
        return "vector"
    sort = units["sort_call"] + units["sorted"] * products * max(1.0, math.log2(max(1, products)))
    return "vector" if sort <= units["cell_call"] + units["cell"] * cells + units["added"] * products else "accumulate"


def run_kernel(name: str, a: Compressed, b: Compressed, s: Semiring, m: int, n: int, k: int, counted: bool = False):
    """One block product. ``a`` by columns; ``b`` by rows for the kernels in ROW_FORM, by columns
    for the others. Returns rows, columns, values, counters. ``outer_both`` runs the outer kernel
    once per output order, and its counters hold both runs."""
    if name == "auto":
        _, size_a, size_b, _, _ = outer.matches(a, b)
        name = cheaper_kernel(int((size_a * size_b).sum()), m * n, s)
    if name == "outer_dcc":
        return outer.merge(a, b, s, "row", counted)
    if name == "outer_both":
        first, second = outer.merge(a, b, s, "col", counted)[3], outer.merge(a, b, s, "row", counted)
        for f, x in first.as_dict().items():
            setattr(second[3], f, max(x, getattr(second[3], f)) if f == "peak_state" else x + getattr(second[3], f))
        return second
    if name == "vector":
        return vector.expand(a, b, s)
    if name == "accumulate":
        return vector.accumulate(a, b, s, m, n)
    if name == "dense":
        return vector.dense(a, b, s, m, n)
    if name == "scan_positions":
        return vector.scan_positions(a, b, s, m, k)
    if name == "column_heap":
        return column.merge(a, b, s, counted)
    if name == "row_spa_csr":
        rows, cols, values, stats = spa.columns(b.turned(k), a.turned(m), s, n, "csc")
        return cols, rows, values, stats
    return spa.columns(a, b, s, m, "csc" if name == "column_spa_csc" else "dcc", ordered=name == "ordered_spa")


def block_rows(m: SparseMatrix, q: int, left: bool) -> DataFrame:
    """One row per block that holds something: coordinates and entry arrays, rebased."""
    n, k = max(1, m.nrows), max(1, m.ncols)
    base = lambda b, extent: F.ceil(F.col(b) * F.lit(extent) / q).cast("bigint")
    cells = split2d(m, q).select("bi", "bj", (F.col("row") - base("bi", n)).alias("r"), (F.col("col") - base("bj", k)).alias("c"), "val")
    lists = cells.groupBy("bi", "bj").agg(F.collect_list("r").alias("r"), F.collect_list("c").alias("c"), F.collect_list("val").alias("v"))
    return lists.select("bi", F.col("bj").alias("bk"), F.col("r").alias("ar"), F.col("c").alias("ac"), F.col("v").alias("av")) if left else lists.select(F.col("bi").alias("bk"), "bj", F.col("r").alias("br"), F.col("c").alias("bc"), F.col("v").alias("bv"))


def _height(extent: int, q: int, b: int) -> tuple[int, int]:
    """First index and length of block b."""
    low, high = -(-b * extent // q), -(-(b + 1) * extent // q)
    return low, high - low


def _pairs(a: SparseMatrix, b: SparseMatrix, q: int, only: int | None) -> DataFrame:
    left, right = block_rows(a, q, True), block_rows(b, q, False)
    if only is not None:
        left, right = left.where(F.col("bk") == only), right.where(F.col("bk") == only)
    return left.join(right, "bk").select("bi", "bk", "bj", "ar", "ac", "av", "br", "bc", "bv")


class _Blocks:
    """Blocks that a worker has built, since a block meets many others; small ones only, few of them."""

    def __init__(self, entries: int = 4096, most: int = 512):
        self.entries, self.most, self.held = entries, most, {}

    def get(self, key, size: int, build):
        found = self.held.get(key)
        if found is None:
            found = build()
            if size <= self.entries:
                if len(self.held) >= self.most:
                    self.held.clear()
                self.held[key] = found
        return found


def _each_pair(batches, m: int, k: int, n: int, q: int):
    """Coordinates, extents, offsets, both blocks by columns, and a function that turns B with the
    seconds that took, for every pair of some batches."""
    known = _Blocks()

    def turn(block: Compressed, extent: int) -> tuple[Compressed, float]:
        began = time.perf_counter()
        return block.turned(extent), time.perf_counter() - began

    for batch in batches:
        lists = [batch.column(i) for i in range(3, 9)]
        edges = [x.offsets.to_numpy() for x in lists]
        flat = [x.values.to_numpy(zero_copy_only=False) for x in lists]
        for at, place in enumerate(zip(*(batch.column(i).to_numpy().tolist() for i in range(3)))):
            bi, bk, bj = place
            part = lambda i: flat[i][edges[i][at] : edges[i][at + 1]]  # noqa: E731, B023
            (low_m, size_m), (_, size_k), (low_n, size_n) = _height(m, q, bi), _height(k, q, bk), _height(n, q, bj)
            left = known.get(("a", bi, bk), len(part(0)), lambda: Compressed.of(part(1), part(0), part(2), size_k))  # noqa: B023
            right = known.get(("b", bk, bj), len(part(3)), lambda: Compressed.of(part(4), part(3), part(5), size_n))  # noqa: B023
            turned = lambda: known.get(("turned", bk, bj), right.nnz, lambda: turn(right, size_k))  # noqa: E731, B023
            yield place, (size_m, size_k, size_n), (low_m, low_n), left, right, turned


def _multiplied(name: str, left: Compressed, right: Compressed, turned, s: Semiring, extents, counted: bool):
    """One kernel on one pair; B is turned for the kernels that want its rows, apart from their time."""
    m, k, n = extents
    operand, seconds = turned() if name in ROW_FORM else (right, 0.0)
    rows, cols, values, stats = run_kernel(name, left, operand, s, m, n, k, counted)
    stats.transposing = seconds
    return rows, cols, values, stats


_STATS = list(KernelStats().as_dict())


def block_products(a: SparseMatrix, b: SparseMatrix, q: int, kernel: str, s: Semiring, counted: bool = False, only: int | None = None) -> DataFrame:
    """(bi, bk, bj, row, col, val, stats): results of all block pairs; only pairs of blocks that
    hold something exist. The counters come once per pair, on a row without a position."""
    if kernel not in KERNELS:
        raise ValueError(f"unknown kernel {kernel}")
    _check(a, b)
    kind = _arrow(a.df.schema["val"].dataType)
    m, k, n = a.nrows, a.ncols, b.ncols

    def run(batches):
        for place, extents, (low_m, low_n), left, right, turned in _each_pair(batches, m, k, n, q):
            rows, cols, values, stats = _multiplied(kernel, left, right, turned, s, extents, counted)
            c = len(rows)
            blank, found = pa.array([None], pa.int64()), stats.as_dict()
            counters = pa.StructArray.from_arrays([pa.array([None] * c + [found[f]], pa.float64()) for f in _STATS], _STATS)
            yield pa.RecordBatch.from_arrays(
                [*(pa.array([v] * (c + 1), pa.int32()) for v in place), pa.concat_arrays([pa.array(rows + low_m, pa.int64()), blank]), pa.concat_arrays([pa.array(cols + low_n, pa.int64()), blank]), pa.concat_arrays([pa.array(values).cast(kind), pa.array([None], kind)]), counters],
                names=["bi", "bk", "bj", "row", "col", "val", "stats"],
            )

    shape = ", ".join(f"{f}: double" for f in _STATS)
    return _pairs(a, b, q, only).mapInArrow(run, f"bi int, bk int, bj int, row bigint, col bigint, val {s.kind}, stats struct<{shape}>")


def blocked(a: SparseMatrix, b: SparseMatrix, q: int, kernel: str = "auto", semiring: Semiring | None = None) -> SparseMatrix:
    """C = A B with a kernel per block pair; partial blocks are added by position. The inner index has
    ``q`` ranges; the ranges of rows and columns are as many as memory asks for (``tiles``), so that
    no block grows with the matrices."""
    from hypermat.operators.tiles import tiled

    if kernel not in KERNELS:
        raise ValueError(f"unknown kernel {kernel}")
    return tiled(a, b, q, kernel, semiring)


def blocked_staged(a: SparseMatrix, b: SparseMatrix, q: int, kernel: str = "auto", semiring: Semiring | None = None) -> SparseMatrix:
    """One inner block index at a time, added to a written running sum: less live state, q rounds."""
    s = semiring or a.semiring
    total = None
    for bk in range(q):
        part = block_products(a, b, q, kernel, s, only=bk).where("row is not null").select("row", "col", "val")
        total = cut(merge_sum(part if total is None else total.unionByName(part), s), "staged")
    return SparseMatrix(total, a.nrows, b.ncols, s)


def block_times(a: SparseMatrix, b: SparseMatrix, q: int, kernels: str | tuple[str, ...], semiring: Semiring | None = None, counted: bool = False) -> DataFrame:
    """(kernel, p, bi, bk, bj, results, counters...): one row per kernel and block pair; ``seconds``
    are the kernel's, additions of blocks are not in them. Every pair is run by every kernel, on the
    same operands, one kernel after the other. Pairs of small blocks take long for their bytes, so
    they are dealt out over all shuffle partitions."""
    _check(a, b)
    s, names = semiring or a.semiring, (kernels,) if isinstance(kernels, str) else tuple(kernels)
    m, k, n = a.nrows, a.ncols, b.ncols

    def run(batches):
        for place, extents, _, left, right, turned in _each_pair(batches, m, k, n, q):
            found = [_multiplied(name, left, right, turned, s, extents, counted) for name in names]
            lines = [(name, q * q, *place, len(x[0]), *x[3].as_dict().values()) for name, x in zip(names, found)]
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*lines), _TIMES.types)], schema=_TIMES)

    sql = "kernel string, p bigint, bi int, bk int, bj int, results bigint, " + ", ".join(f"{f} double" for f in _STATS)
    parts = int(a.df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return _pairs(a, b, q, None).repartition(parts, "bi", "bj").mapInArrow(run, sql)


_TIMES = pa.schema([("kernel", pa.string()), ("p", pa.int64()), ("bi", pa.int32()), ("bk", pa.int32()), ("bj", pa.int32()), ("results", pa.int64()), *((f, pa.float64()) for f in _STATS)])
