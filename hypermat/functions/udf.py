"""Kernels and semirings as user-defined functions."""

from __future__ import annotations

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.functions import PandasUDFType, pandas_udf, udtf

from hypermat.functions.semiring import Semiring
from hypermat.kernels import vector
from hypermat.kernels.blocks import Compressed
from hypermat.matrix import SparseMatrix
from hypermat.operators.blocked import block_products
from hypermat.operators.product import _arrow, merge_sum


def block_kernel(name: str, s: Semiring):
    """A function of two matrices and a grid that runs one named kernel on every block pair."""
    return lambda a, b, q: block_products(a, b, q, name, s)


def semiring_agg(fn, kind: str):
    """Grouped aggregate from a function of a pandas Series, for additions that no built-in
    aggregate expresses."""

    return pandas_udf(fn, kind, PandasUDFType.GROUPED_AGG)


#: Rows of one group of :func:`grouped_sum`, about.
GROUP_ROWS = 200_000


def grouped_sum(cells: DataFrame, fn, kind: str) -> DataFrame:
    """Merge-sum with a Python addition over all values of a position. Positions are dealt into groups
    of about ``GROUP_ROWS`` rows by a hash, so a group holds many positions."""
    parts = max(1, -(-cells.count() // GROUP_ROWS))

    def reduce(pdf: pd.DataFrame) -> pd.DataFrame:
        return pdf.groupby(["row", "col"], sort=False)["val"].agg(fn).reset_index()

    return cells.select("row", "col", "val").groupBy(F.pmod(F.xxhash64("row", "col"), F.lit(parts))).applyInPandas(reduce, f"row bigint, col bigint, val {kind}")


def cogrouped_product(a: SparseMatrix, b: SparseMatrix, strips: int, semiring: Semiring | None = None) -> SparseMatrix:
    """C = A B by cogrouped kernels: a strip of A's columns meets the same strip of B's rows in one
    task, where the whole-array outer kernel multiplies them. A task holds one strip of each."""
    s, m, k_extent, n = semiring or a.semiring, a.nrows, a.ncols, b.ncols
    strip = lambda c: F.pmod(F.xxhash64(c), F.lit(strips)).cast("int").alias("strip")
    kind = _arrow(a.df.schema["val"].dataType)

    def multiply(left: pa.Table, right: pa.Table) -> pa.Table:
        row, col, val = (left.column(c).to_numpy() for c in ("row", "col", "val"))
        k, j, w = (right.column(c).to_numpy() for c in ("row", "col", "val"))
        rows, cols, values, _ = vector.expand(Compressed.of(col, row, val, k_extent), Compressed.of(k, j, w, k_extent), s)
        return pa.table({"row": pa.array(rows, pa.int64()), "col": pa.array(cols, pa.int64()), "val": pa.array(values).cast(kind)})

    left, right = a.df.select("row", "col", "val", strip("col")), b.df.select("row", "col", "val", strip("row"))
    parts = left.groupBy("strip").cogroup(right.groupBy("strip")).applyInArrow(multiply, f"row bigint, col bigint, val {s.kind}")
    return SparseMatrix(merge_sum(parts, s), m, n, s)


@udtf(returnType="row bigint, col bigint, val bigint")
class ExplodeLine:
    """Entries of one compressed line, (jc, rows, values), as triplets."""

    def eval(self, jc: int, rows: list, values: list):
        for i, v in zip(rows, values):
            yield i, jc, v


def register(spark, m: SparseMatrix, name: str) -> str:
    """Temporary view ``mat_<name>`` of a matrix, and the table function ``explode_line``."""
    view = f"mat_{name}"
    m.df.createOrReplaceTempView(view)
    spark.udtf.register("explode_line", ExplodeLine)
    return view


_SQL = {
    "plus_times": "sum({a} * {b})", "min_plus": "min({a} + {b})", "max_plus": "max({a} + {b})", "max_min": "max(least({a}, {b}))",
    "or_and": "bool_or({a} and {b})", "plus_pair": "count(*)", "plus_first": "sum({a})", "plus_second": "sum({b})", "min_first": "min({a})",
}


def product_text(a: str, b: str, s: Semiring) -> str:
    """SQL text of the product of two registered views."""
    cell = _SQL[s.name].format(a="x.val", b="y.val")
    return f"SELECT x.row, y.col, {cell} AS val FROM {a} x JOIN {b} y ON x.col = y.row GROUP BY x.row, y.col"


def explode_lines(dcc: DataFrame) -> DataFrame:
    """Triplets of compressed columns (jc, ..., entries)."""
    return dcc.select("jc", F.inline("entries")).select(F.col("ir").alias("row"), F.col("jc").alias("col"), F.col("num").alias("val"))
