"""All block products of a q x q grid as one relational plan: the methods side by side in generated
code, without an interpreter on either side.

A block product (bi, bk, bj) is A[bi, bk] times B[bk, bj]; its result is summed by itself, block
additions are left out. ``outer`` matches inner indices, so its work does not depend on the grid.
``columns`` walks every column of every block of B once for each of the q blocks of A that meet it,
n q q visits in all, empty or not, which is what plain column pointers cost."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hypermat.functions.semiring import Semiring
from hypermat.matrix import SparseMatrix
from hypermat.operators.product import _check

METHODS = ("outer_dcc", "column_heap", "column_spa_csc")


def _block(index: str, n: int, q: int):
    return F.floor(F.col(index) * q / F.lit(max(1, n))).cast("int")


def _operands(a: SparseMatrix, b: SparseMatrix, q: int) -> tuple[DataFrame, DataFrame]:
    left = a.df.select(_block("row", a.nrows, q).alias("bi"), "row", F.col("col").alias("k"), F.col("val").alias("a_val"))
    right = b.df.select(_block("row", b.nrows, q).alias("bk"), F.col("row").alias("k"), "col", F.col("val").alias("b_val"))
    return left, right


def outer(a: SparseMatrix, b: SparseMatrix, q: int, semiring: Semiring | None = None) -> DataFrame:
    """(bi, bk, row, col, val, products): inner indices are matched, products summed per block
    product before and after the shuffle. A result's column gives its bj."""
    _check(a, b)
    s = semiring or a.semiring
    left, right = _operands(a, b, q)
    value = s.times(F.col("a_val"), F.col("b_val")).cast(s.kind)
    cells = left.join(right, "k").select("bi", "bk", "row", "col", value.alias("val"))
    return cells.groupBy("bi", "bk", "row", "col").agg(s.plus(F.col("val")).alias("val"), F.count("*").alias("products"))


def merged_columns(a: SparseMatrix, b: SparseMatrix, q: int, semiring: Semiring | None = None) -> DataFrame:
    """The same by non-empty columns of B: all products of an output column are brought together
    and sorted by row before they are summed, as a merge of the columns of A does."""
    _check(a, b)
    s = semiring or a.semiring
    left, right = _operands(a, b, q)
    value = s.times(F.col("a_val"), F.col("b_val")).cast(s.kind)
    cells = right.join(left, "k").select("bi", "bk", "row", "col", value.alias("val"))
    ordered = cells.repartition("bi", "bk", "col").sortWithinPartitions("bi", "bk", "col", "row")
    return ordered.groupBy("bi", "bk", "col", "row").agg(s.plus(F.col("val")).alias("val"), F.count("*").alias("products")).select("bi", "bk", "row", "col", "val", "products")


def columns(a: SparseMatrix, b: SparseMatrix, q: int, semiring: Semiring | None = None) -> DataFrame:
    """(bi, bk, row, col, val, products): every column of B's blocks is visited for every bi and adds
    up its products by row; a visit without a product leaves a row with 0 products and no position,
    which :func:`results` takes out after the sums."""
    _check(a, b)
    s = semiring or a.semiring
    left, right = _operands(a, b, q)
    n = max(1, b.ncols)
    walk = a.df.sparkSession.range(q * q * n).select(F.floor(F.col("id") / (q * n)).cast("int").alias("bi"), (F.floor(F.col("id") / n) % q).cast("int").alias("bk"), (F.col("id") % n).alias("col"))
    listed = walk.join(right, ["bk", "col"], "left")
    met = listed.join(left, ["bi", "k"], "left")
    held = F.col("a_val").isNotNull() & F.col("b_val").isNotNull()
    value = F.when(held, s.times(F.col("a_val"), F.col("b_val"))).cast(s.kind)
    return met.select("bi", "bk", "row", "col", value.alias("val"), held.cast("int").alias("held")).groupBy("bi", "bk", "row", "col").agg(s.plus(F.col("val")).alias("val"), F.sum("held").alias("products"))


def results(found: DataFrame) -> DataFrame:
    """Block results without the visits that made none."""
    return found.where("products > 0")


def run(a: SparseMatrix, b: SparseMatrix, q: int, method: str, semiring: Semiring | None = None) -> DataFrame:
    methods = {"outer_dcc": outer, "column_heap": merged_columns, "column_spa_csc": columns}
    if method not in methods:
        raise ValueError(f"unknown method {method}")
    return methods[method](a, b, q, semiring)
