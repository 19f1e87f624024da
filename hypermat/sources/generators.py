"""Generated matrices: every entry is arithmetic on ``spark.range``, so any size is made in
parallel and any task can be made again."""

from __future__ import annotations

from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F

from hypermat.matrix import SparseMatrix, from_triplets

_PRIME = 2147483647


def scramble(x: Column, seed: int = 0) -> Column:
    """Multiplicative congruential hash below 2**31 - 1; the same number in any SQL engine."""
    return ((x + seed * 7919 + 1) * 48271) % _PRIME


def spread(x: Column, seed: int = 0) -> Column:
    """Like :func:`scramble` with a squaring step, so that numbers in a row are not in step."""
    y = scramble(x, seed)
    return (((y * y) % _PRIME + seed * 104729 + 1) * 69621) % _PRIME


def identity(spark: SparkSession, n: int) -> SparseMatrix:
    return SparseMatrix(spark.range(n).select(F.col("id").alias("row"), F.col("id").alias("col"), F.lit(1).cast("bigint").alias("val")), n, n)


def band(spark: SparkSession, n: int, width: int) -> SparseMatrix:
    cells = spark.range(n).select(F.col("id").alias("row"), F.explode(F.sequence(F.col("id") - width, F.col("id") + width)).alias("col")).where(f"col between 0 and {n - 1}")
    return SparseMatrix(cells.select("row", "col", (F.lit(width + 1) - F.abs(F.col("row") - F.col("col"))).cast("bigint").alias("val")), n, n)


def uniform_random(spark: SparkSession, n: int, per_column: int = 7, seed: int = 1) -> SparseMatrix:
    """About ``per_column`` entries per column, rows by hash."""
    cells = spark.range(n * per_column).select(spread(F.col("id"), seed).alias("h"), F.col("id"))
    return from_triplets(cells, F.col("h") % n, F.floor(F.col("id") / per_column), (F.col("h") % 9 + 1).cast("bigint"), n, n)


def kronecker(spark: SparkSession, scale: int, degree: int = 8, seed: int = 1) -> SparseMatrix:
    """Scale-free graph of 2**scale vertices: each edge picks one quadrant per level, with the
    probabilities 57, 19, 19 and 5 percent."""
    n = 1 << scale
    edges = spark.range(n * degree).select(F.col("id"))
    row, col = F.lit(0).cast("bigint"), F.lit(0).cast("bigint")
    for level in range(scale):
        h = spread(F.col("id"), seed + 13 * level) % 100
        row = row * 2 + F.when(h >= 76, 1).otherwise(0)
        col = col * 2 + F.when((h >= 57) & (h < 76) | (h >= 95), 1).otherwise(0)
    return from_triplets(edges, row, col, F.lit(1).cast("bigint"), n, n)


def mesh3d(spark: SparkSession, nx: int, ny: int, nz: int, vertices: DataFrame | None = None) -> SparseMatrix:
    """7-point stencil on an nx x ny x nz box, vertices numbered x fastest; ``vertices`` (id) may name
    those whose rows are wanted."""
    n = nx * ny * nz
    v = (spark.range(n) if vertices is None else vertices).select(F.col("id"), (F.col("id") % nx).alias("x"), (F.floor(F.col("id") / nx) % ny).alias("y"), F.floor(F.col("id") / (nx * ny)).alias("z"))
    move = lambda ok, step: F.when(ok, F.col("id") + step)
    steps = F.array(F.col("id"), move(F.col("x") > 0, -1), move(F.col("x") < nx - 1, 1), move(F.col("y") > 0, -nx), move(F.col("y") < ny - 1, nx), move(F.col("z") > 0, -nx * ny), move(F.col("z") < nz - 1, nx * ny))
    cells = v.select(F.col("id").alias("row"), F.explode(steps).alias("col")).where("col is not null")
    return SparseMatrix(cells.select("row", "col", F.when(F.col("row") == F.col("col"), 6).otherwise(-1).cast("bigint").alias("val")), n, n)


def permutation(spark: SparkSession, n: int) -> SparseMatrix:
    """One entry per row and column: column = rank of md5(row)."""
    from hypermat.sources import tables

    placed = tables.permutation(spark.range(n).withColumnRenamed("id", "k"), "k")
    return SparseMatrix(placed.select(F.col("k").alias("row"), F.col("place").alias("col"), F.lit(1).cast("bigint").alias("val")), n, n)
