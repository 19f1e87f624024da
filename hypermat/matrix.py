"""Sparse matrices as DataFrames of (row, col, val) triplets.

A matrix never has a row for an absent entry, so nothing in it depends on its dimensions.
Stored values that happen to equal the semiring's zero are kept; ``drop_zeros`` removes them.
"""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from hypermat.functions.semiring import PLUS_TIMES, Semiring


@dataclass(frozen=True)
class SparseMatrix:
    df: DataFrame
    nrows: int
    ncols: int
    semiring: Semiring = PLUS_TIMES

    @property
    def shape(self) -> tuple[int, int]:
        return self.nrows, self.ncols

    def with_df(self, df: DataFrame, nrows: int | None = None, ncols: int | None = None) -> SparseMatrix:
        return replace(self, df=df.select("row", "col", "val"), nrows=self.nrows if nrows is None else nrows, ncols=self.ncols if ncols is None else ncols)

    def transpose(self) -> SparseMatrix:
        """A rename; sort or bucket afterwards for the other layout."""
        return replace(self, df=self.df.select(F.col("col").alias("row"), F.col("row").alias("col"), "val"), nrows=self.ncols, ncols=self.nrows)

    def validate(self) -> SparseMatrix:
        """One pass: null or out-of-range indices, null values, repeated positions."""
        bad = F.col("row").isNull() | F.col("col").isNull() | F.col("val").isNull()
        bad = bad | (F.col("row") < 0) | (F.col("row") >= self.nrows) | (F.col("col") < 0) | (F.col("col") >= self.ncols)
        found = self.df.groupBy("row", "col").agg(F.count("*").alias("n"), F.max(F.coalesce(bad, F.lit(True)).cast("int")).alias("bad"))
        seen = found.agg(F.max("bad").alias("bad"), F.max("n").alias("n")).first()
        if seen["bad"]:
            raise ValueError("an index or value is null, or an index is out of range")
        if (seen["n"] or 0) > 1:
            raise ValueError("a position occurs twice; build with combine=True")
        return self

    def sorted(self, order: str = "row") -> SparseMatrix:
        keys = ("row", "col") if order == "row" else ("col", "row")
        return replace(self, df=self.df.orderBy(*keys))


def from_triplets(df: DataFrame, row, col, val, nrows: int, ncols: int, semiring: Semiring = PLUS_TIMES, combine: bool = True, lenient: bool = False) -> SparseMatrix:
    """Matrix from any DataFrame; ``combine`` adds up repeated positions, partially before the
    shuffle. An index or value that does not convert raises; ``lenient`` leaves its row out."""
    as_column = lambda c: c if isinstance(c, Column) else F.col(c)
    if lenient:
        cells = df.select(as_column(row).try_cast("bigint").alias("row"), as_column(col).try_cast("bigint").alias("col"), as_column(val).try_cast(semiring.kind).alias("val"))
        cells = cells.where("row is not null and col is not null and val is not null")
    else:
        cells = df.select(as_column(row).cast("bigint").alias("row"), as_column(col).cast("bigint").alias("col"), as_column(val).alias("val"))
    if combine:
        cells = cells.groupBy("row", "col").agg(semiring.plus(F.col("val")).alias("val"))
    return SparseMatrix(cells.withColumn("val", F.col("val").cast(semiring.kind)), nrows, ncols, semiring)


def literal(spark, entries, nrows: int, ncols: int, semiring: Semiring = PLUS_TIMES) -> SparseMatrix:
    """A small matrix written out in code."""
    rows = [(int(i), int(j), v) for i, j, v in entries]
    return SparseMatrix(spark.createDataFrame(rows, f"row bigint, col bigint, val {semiring.kind}"), nrows, ncols, semiring)
