"""Baseline products, kept for comparison. Some visit positions or columns that hold nothing, on
purpose; they say so, and refuse sizes at which that would be hopeless."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hypermat.functions.semiring import Semiring
from hypermat.matrix import SparseMatrix
from hypermat.operators.blocked import blocked
from hypermat.operators.product import _check, mirrored

SCAN_POSITIONS = 4_000_000
DENSE_INNER = 4096


def _summed(met: DataFrame, s: Semiring) -> DataFrame:
    """Sums by position of rows (row, col, a_val, b_val) in which either side may be absent. What was
    visited for nothing is taken out by its count, after the sums: a filter on absent values before
    them would let the optimizer turn the walk into an inner join and skip it."""
    held = F.col("a_val").isNotNull() & F.col("b_val").isNotNull()
    value = F.when(held, s.times(F.col("a_val"), F.col("b_val"))).cast(s.kind)
    sums = met.select("row", "col", value.alias("val"), held.cast("int").alias("held")).groupBy("row", "col").agg(s.plus(F.col("val")).cast(s.kind).alias("val"), F.sum("held").alias("held"))
    return sums.where("held > 0").select("row", "col", "val")


def _by_inner(m: SparseMatrix, axis: str) -> DataFrame:
    """(k, row, a_val) of a left operand, or (k, col, b_val) of a right one."""
    if axis == "col":
        return m.df.select(F.col("col").alias("k"), "row", F.col("val").alias("a_val"))
    return m.df.select(F.col("row").alias("k"), "col", F.col("val").alias("b_val"))


def outer_naive(a: SparseMatrix, b: SparseMatrix, semiring: Semiring | None = None) -> SparseMatrix:
    """All inner indices, held or not, each a rank-one matrix; then their sum."""
    _check(a, b)
    s = semiring or a.semiring
    every = a.df.sparkSession.range(a.ncols).select(F.col("id").alias("k"))
    met = every.join(_by_inner(a, "col"), "k", "left").join(_by_inner(b, "row"), "k", "left")
    return SparseMatrix(_summed(met, s), a.nrows, b.ncols, s)


def column_spa(a: SparseMatrix, b: SparseMatrix, semiring: Semiring | None = None) -> SparseMatrix:
    """Incumbent column kernel: every column of B is visited, empty or not."""
    _check(a, b)
    s = semiring or a.semiring
    every = a.df.sparkSession.range(b.ncols).select(F.col("id").alias("col"))
    met = every.join(_by_inner(b, "row"), "col", "left").join(_by_inner(a, "col"), "k", "left")
    return SparseMatrix(_summed(met, s), a.nrows, b.ncols, s)


def row_spa(a: SparseMatrix, b: SparseMatrix, semiring: Semiring | None = None) -> SparseMatrix:
    return mirrored(column_spa, a, b, semiring)


def scan_positions(a: SparseMatrix, b: SparseMatrix, semiring: Semiring | None = None) -> SparseMatrix:
    """Tests each position of A, stored or not."""
    _check(a, b)
    if a.nrows * a.ncols > SCAN_POSITIONS:
        raise ValueError(f"{a.nrows * a.ncols} positions; at most {SCAN_POSITIONS} are scanned")
    s = semiring or a.semiring
    spark = a.df.sparkSession
    positions = spark.range(a.nrows * a.ncols).select(F.floor(F.col("id") / a.ncols).alias("row"), (F.col("id") % a.ncols).alias("k"))
    met = positions.join(_by_inner(a, "col"), ["row", "k"], "left").join(_by_inner(b, "row"), "k", "left")
    return SparseMatrix(_summed(met, s), a.nrows, b.ncols, s)


def heavy_light(a: SparseMatrix, b: SparseMatrix, threshold: int, semiring: Semiring | None = None) -> SparseMatrix:
    """Inner indices with at least ``threshold`` products go through dense block products, the rest
    are expanded product by product; both parts of a tile of the result are added in one task, so
    neither is shuffled. Rings only."""
    from hypermat.operators.tiles import tiled

    s = semiring or a.semiring
    if not s.ring:
        raise ValueError("needs a ring")
    return tiled(a, b, 1, "dense", s, light_under=threshold)


def dense(a: SparseMatrix, b: SparseMatrix, semiring: Semiring | None = None) -> SparseMatrix:
    """Dense product of every block pair."""
    q = max(1, -(-max(a.nrows, a.ncols, b.ncols) // DENSE_INNER))
    return blocked(a, b, q, "dense", semiring)


def ordered_spa(a: SparseMatrix, b: SparseMatrix, q: int = 1, semiring: Semiring | None = None) -> SparseMatrix:
    return blocked(a, b, q, "ordered_spa", semiring)


def tensor(df: DataFrame, modes: list[str], value: str) -> DataFrame:
    """(at, val): entries of a sparse tensor with their mode indices as an array."""
    return df.select(F.array(*[F.col(m).cast("bigint") for m in modes]).alias("at"), F.col(value).alias("val"))


def tensor_contract(x: DataFrame, y: DataFrame, mode_x: int, mode_y: int) -> DataFrame:
    """(at, val): contraction over one mode of each, other modes in order. Indices travel as
    arrays, which is what such a toolkit pays for its generality."""
    drop = lambda at, m: F.filter(F.transform(at, lambda v, i: F.when(i != m, v)), lambda v: v.isNotNull())
    left = x.select(F.element_at("at", mode_x + 1).alias("k"), drop(F.col("at"), mode_x).alias("p"), F.col("val").alias("a_val"))
    right = y.select(F.element_at("at", mode_y + 1).alias("k"), drop(F.col("at"), mode_y).alias("q"), F.col("val").alias("b_val"))
    joined = left.join(right, "k").select(F.concat("p", "q").alias("at"), (F.col("a_val") * F.col("b_val")).alias("val"))
    return joined.groupBy("at").agg(F.sum("val").alias("val"))


def tensor_product(a: SparseMatrix, b: SparseMatrix) -> SparseMatrix:
    c = tensor_contract(tensor(a.df, ["row", "col"], "val"), tensor(b.df, ["row", "col"], "val"), 1, 0)
    return SparseMatrix(c.select(F.element_at("at", 1).alias("row"), F.element_at("at", 2).alias("col"), "val"), a.nrows, b.ncols, a.semiring)


def adjacency_list(m: SparseMatrix) -> DataFrame:
    """(src, dst): neighbours of each vertex as one array."""
    return m.df.groupBy(F.col("row").alias("src")).agg(F.sort_array(F.collect_set("col")).alias("dst"))

