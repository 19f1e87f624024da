"""Relational products: joins on the inner index and merge-sums on the position.

The plans never hold the products: join output goes straight into partial aggregation, and only
partial sums are shuffled. Join strategies are Spark's; hints pin one where a variant asks for it.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hypermat.functions.semiring import SEMIRINGS, Semiring
from hypermat.matrix import SparseMatrix
from hypermat.scratch import cut

#: Most bytes that a forced broadcast may have, by the optimizer's estimate.
BROADCAST_BYTES = 64 << 20
#: Products of one tile of a salted inner index.
TILE_PRODUCTS = 4_000_000
#: Lines are cut at multiples of 2**SEGMENT_BITS of their minor index, so no array is longer.
SEGMENT_BITS = 16


def plan_bytes(df: DataFrame) -> int:
    """The optimizer's size estimate of a plan."""
    return int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))


def _check(a: SparseMatrix, b: SparseMatrix) -> None:
    if a.ncols != b.nrows:
        raise ValueError(f"inner dimensions differ: {a.ncols} and {b.nrows}")


def merge_sum(cells: DataFrame, semiring: Semiring) -> DataFrame:
    """Add up equal positions: map-side partial sums, one shuffle of distinct positions."""
    return cells.groupBy("row", "col").agg(semiring.plus(F.col("val")).cast(semiring.kind).alias("val"))


def product_rows(a: DataFrame, b: DataFrame, semiring: Semiring, strategy: str = "auto", extra: tuple[str, ...] = ()) -> DataFrame:
    """Unsummed products (row, col, val) of two triplet frames, with the ``extra`` key columns
    joined as well. strategy: auto, broadcast, merge or hash."""
    left = a.select("row", F.col("col").alias("k"), F.col("val").alias("a_val"), *extra)
    right = b.select(F.col("row").alias("k"), "col", F.col("val").alias("b_val"), *extra)
    if strategy == "broadcast":
        if plan_bytes(right) <= BROADCAST_BYTES:
            right = F.broadcast(right)
    elif strategy == "merge":
        right = right.hint("merge")
    elif strategy == "hash":
        right = right.hint("shuffle_hash")
    elif strategy != "auto":
        raise ValueError(f"unknown strategy {strategy}")
    joined = left.join(right, ["k", *extra])
    return joined.select("row", "col", semiring.times(F.col("a_val"), F.col("b_val")).cast(semiring.kind).alias("val"))


def product(a: SparseMatrix, b: SparseMatrix, semiring: Semiring | None = None, strategy: str = "auto") -> SparseMatrix:
    """C = A B: join on the inner index, then merge-sum."""
    _check(a, b)
    s = semiring or a.semiring
    return SparseMatrix(merge_sum(product_rows(a.df, b.df, s, strategy), s), a.nrows, b.ncols, s)


def sorted_sum(cells: DataFrame, semiring: Semiring, order: str = "row") -> DataFrame:
    """Merge-sum by sorting instead of hashing: ranges of positions are sorted, and neighbours that are
    equal are added up in one pass over Arrow batches, whatever the number of positions. The result
    comes as sorted runs. Needs the semiring's numpy addition."""
    import numpy as np
    import pyarrow as pa

    plus, keys = semiring.np_plus, ["row", "col"] if order == "row" else ["col", "row"]
    kind = _arrow(cells.schema["val"].dataType)

    def add(batches):
        held = None  # the last position of the batches so far: its sum may go on
        for batch in batches:
            if not batch.num_rows:
                continue
            row, col, val = (batch.column(batch.schema.get_field_index(c)).to_numpy(zero_copy_only=False) for c in ("row", "col", "val"))
            if held is not None:
                row, col, val = np.append(held[0], row), np.append(held[1], col), np.append(held[2], val)
            first = np.flatnonzero(np.append(True, (row[1:] != row[:-1]) | (col[1:] != col[:-1])))
            row, col, val = row[first], col[first], plus.reduceat(val, first)
            held = row[-1:], col[-1:], val[-1:]
            yield pa.RecordBatch.from_arrays([pa.array(row[:-1]), pa.array(col[:-1]), pa.array(val[:-1]).cast(kind)], names=["row", "col", "val"])
        if held is not None:
            yield pa.RecordBatch.from_arrays([pa.array(held[0]), pa.array(held[1]), pa.array(held[2]).cast(kind)], names=["row", "col", "val"])

    ranged = cells.select("row", "col", "val").repartitionByRange(*keys).sortWithinPartitions(*keys)
    return ranged.mapInArrow(add, f"row bigint, col bigint, val {semiring.kind}")


def sorted_product(a: SparseMatrix, b: SparseMatrix, semiring: Semiring | None = None, order: str = "row") -> SparseMatrix:
    """C = A B with products added up by :func:`sorted_sum`."""
    _check(a, b)
    s = semiring or a.semiring
    return SparseMatrix(sorted_sum(product_rows(a.df, b.df, s), s, order), a.nrows, b.ncols, s)


def intersect(a: SparseMatrix, b: SparseMatrix, starts: bool = False) -> DataFrame:
    """Inner indices on both sides with the sizes of A's column and B's row; with ``starts`` also
    the positions where they begin in the entry arrays (exclusive prefix sums of the sizes)."""
    left = a.df.groupBy(F.col("col").alias("k")).agg(F.count("*").alias("size_a"))
    right = b.df.groupBy(F.col("row").alias("k")).agg(F.count("*").alias("size_b"))
    if starts:
        left, right = exclusive_offsets(left, "k", "size_a", "start_a"), exclusive_offsets(right, "k", "size_b", "start_b")
    return left.join(right, "k").select("k", "size_a", "size_b", *(("start_a", "start_b") if starts else ()))


def exclusive_offsets(df: DataFrame, order: str | list[str], size: str, name: str) -> DataFrame:
    """``df`` plus the exclusive running sum of ``size`` over ``order``, without a one-task window:
    ranges are summed apart, their totals (one per partition) give the offsets."""
    from pyspark.sql import Window

    spark = df.sparkSession
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    order = [order] if isinstance(order, str) else order
    ranged = cut(df.repartitionByRange(parts, *order).withColumn("__part", F.spark_partition_id()), "offsets")
    inner = Window.partitionBy("__part").orderBy(*order).rowsBetween(Window.unboundedPreceding, -1)
    totals = sorted((r["__part"], r["n"]) for r in ranged.groupBy("__part").agg(F.sum(size).alias("n")).collect())
    offset, at = [], 0
    for part, n in totals:
        offset.append((part, at))
        at += n
    table = spark.createDataFrame(offset or [(0, 0)], "__part int, __offset bigint")
    summed = ranged.withColumn("__in", F.coalesce(F.sum(size).over(inner), F.lit(0)))
    return summed.join(F.broadcast(table), "__part").withColumn(name, (F.col("__in") + F.col("__offset")).cast("bigint")).drop("__part", "__in", "__offset")


def trim(a: SparseMatrix, b: SparseMatrix) -> tuple[SparseMatrix, SparseMatrix]:
    """Both operands less the entries whose inner index the other lacks (semi-joins)."""
    ka = b.df.select(F.col("row").alias("col")).distinct()
    kb = a.df.select(F.col("col").alias("row")).distinct()
    return a.with_df(a.df.join(ka, "col", "left_semi")), b.with_df(b.df.join(kb, "row", "left_semi"))


def unused_inner(a: SparseMatrix, b: SparseMatrix) -> DataFrame:
    """Inner indices of A that B lacks, with their sizes."""
    sizes = a.df.groupBy(F.col("col").alias("k")).agg(F.count("*").alias("size_a"))
    return sizes.join(b.df.select(F.col("row").alias("k")).distinct(), "k", "left_anti")


def outer(a: SparseMatrix, b: SparseMatrix, semiring: Semiring | None = None, order: str = "row", trimmed: bool = False) -> SparseMatrix:
    """Outer-product form with its result clustered and sorted by ``order``: each partition is one
    run of the row (or column) form."""
    if trimmed:
        a, b = trim(a, b)
    c = product(a, b, semiring, "merge")
    keys = ("row", "col") if order == "row" else ("col", "row")
    return c.with_df(c.df.repartitionByRange(*keys).sortWithinPartitions(*keys))


def outer_both(a: SparseMatrix, b: SparseMatrix, semiring: Semiring | None = None) -> tuple[SparseMatrix, SparseMatrix]:
    """Row form and column form of C. The product is formed once and written; both layouts are
    sorts of that table."""
    c = product(a, b, semiring, "merge")
    kept = cut(c.df, "product")
    by = lambda *keys: c.with_df(kept.repartitionByRange(*keys).sortWithinPartitions(*keys))
    return by("row", "col"), by("col", "row")


def outer_dcc(a: SparseMatrix, b: SparseMatrix, semiring: Semiring | None = None, b_rows: DataFrame | None = None) -> SparseMatrix:
    """Outer product from column forms alone: B is re-sorted by row once into a table that later
    products may pass in again as ``b_rows``."""
    _check(a, b)
    s = semiring or a.semiring
    rows = transposed_rows(b) if b_rows is None else b_rows
    left = a.df.select(F.col("col").alias("k"), "row", F.col("val").alias("a_val"))
    joined = left.join(rows.hint("merge"), "k").select("row", F.explode("entries").alias("e"), "a_val").select("row", F.col("e.col").alias("col"), "a_val", F.col("e.val").alias("b_val"))
    cells = joined.select("row", "col", s.times(F.col("a_val"), F.col("b_val")).cast(s.kind).alias("val"))
    return SparseMatrix(merge_sum(cells, s), a.nrows, b.ncols, s)


def segments(m: SparseMatrix, major: str, minor: str, key: str, names: tuple[str, str]) -> DataFrame:
    """(key, seg, entries): the entries of each non-empty line, sorted, in segments of equal high
    digits of the minor index. A segment has at most 2**SEGMENT_BITS entries however long the line."""
    item = F.struct(F.col(minor).alias(names[0]), F.col("val").alias(names[1]))
    return m.df.groupBy(F.col(major).alias(key), F.shiftright(minor, SEGMENT_BITS).alias("seg")).agg(F.sort_array(F.collect_list(item)).alias("entries"))


def transposed_rows(b: SparseMatrix) -> DataFrame:
    """(k, seg, entries): B by rows, entries sorted by column, written once."""
    return cut(segments(b, "row", "col", "k", ("col", "val")), "transposed")


def column_form(m: SparseMatrix) -> DataFrame:
    """(jc, seg, entries): non-empty columns, entries sorted by row."""
    return segments(m, "col", "row", "jc", ("ir", "num"))


def attach_columns(b: SparseMatrix, a_columns: DataFrame) -> DataFrame:
    """Each entry of B with the segments of the column of A that its row names; entries without one
    are gone."""
    return b.df.select(F.col("row").alias("jc"), F.col("col").alias("out_col"), F.col("val").alias("b_val")).join(a_columns, "jc").select("out_col", "seg", "jc", "b_val", "entries")


def column_spa(a: SparseMatrix, b: SparseMatrix, semiring: Semiring | None = None) -> SparseMatrix:
    """Column by column with hashed accumulation: A's columns are fetched whole per entry of B,
    unnested and summed by position."""
    _check(a, b)
    s = semiring or a.semiring
    cells = attach_columns(b, column_form(a)).select("out_col", "b_val", F.explode("entries").alias("e"))
    cells = cells.select(F.col("e.ir").alias("row"), F.col("out_col").alias("col"), F.col("e.num").alias("a_val"), "b_val")
    return SparseMatrix(merge_sum(cells.select("row", "col", s.times(F.col("a_val"), F.col("b_val")).cast(s.kind).alias("val")), s), a.nrows, b.ncols, s)


def column_heap(a: SparseMatrix, b: SparseMatrix, semiring: Semiring | None = None) -> SparseMatrix:
    """Column by column with ordered merging by the heap kernel. The lists of one output column and
    one slice of rows meet in one task, to which entries travel, not copies of lists; slices are
    disjoint, so a heavy column is merged in several of them (``tiles``)."""
    from hypermat.operators.tiles import tiled

    return tiled(a, b, 1, "column_heap", semiring)


def _arrow(kind):
    from pyspark.sql.pandas.types import to_arrow_type

    return to_arrow_type(kind)


def mirrored(method, a: SparseMatrix, b: SparseMatrix, semiring: Semiring | None = None) -> SparseMatrix:
    """Row dialect of a column method, by (AB)' = B'A'. Operands change sides, so a semiring that
    does not commute gets its multiplication turned round."""
    from dataclasses import replace

    s = semiring or a.semiring
    turned = s if s.commutative else replace(s, times=lambda x, y: s.times(y, x), np_times=lambda x, y: s.np_times(y, x))
    return method(b.transpose(), a.transpose(), turned).transpose()


def row_heap(a: SparseMatrix, b: SparseMatrix, semiring: Semiring | None = None) -> SparseMatrix:
    return mirrored(column_heap, a, b, semiring)


def row_spa(a: SparseMatrix, b: SparseMatrix, semiring: Semiring | None = None) -> SparseMatrix:
    return mirrored(column_spa, a, b, semiring)


def salted_product(a: SparseMatrix, b: SparseMatrix, semiring: Semiring | None = None, tile_products: int = TILE_PRODUCTS) -> SparseMatrix:
    """Product with heavy inner indices cut into pieces of at most about ``tile_products`` products: A's part
    of such an index is dealt by salted rows, B's by salted columns, and every pair of pieces meets once.
    Few bytes can make many products, so sizes, not bytes, decide. Pieces stay within tiles of the
    result (``tiles``), so sums are not shuffled. Semirings that are given by SQL alone, and values of
    another type than the semiring's, are joined in Spark."""
    _check(a, b)
    s = semiring or a.semiring
    kinds = {m.df.schema["val"].dataType.simpleString() for m in (a, b)}
    if SEMIRINGS.get(s.name) is s and kinds == {s.kind} and s.kind in ("bigint", "double", "boolean"):
        from hypermat.operators.tiles import salted

        return salted(a, b, s, tile_products)
    return _salted_join(a, b, s, tile_products)


def _salted_join(a: SparseMatrix, b: SparseMatrix, s: Semiring, tile_products: int) -> SparseMatrix:
    """A heavy index of A in g_a pieces, of B in g_b, joined in pairs; sums are shuffled."""
    heavy = intersect(a, b).where(F.col("size_a") * F.col("size_b") > tile_products)
    side = F.sqrt(F.col("size_a") * F.col("size_b") / F.lit(float(tile_products)))
    grid = heavy.select("k", F.greatest(F.lit(1), F.least(F.col("size_a"), F.ceil(side * F.sqrt(F.col("size_a") / F.col("size_b"))))).cast("int").alias("ga"), F.greatest(F.lit(1), F.least(F.col("size_b"), F.ceil(side * F.sqrt(F.col("size_b") / F.col("size_a"))))).cast("int").alias("gb"))
    grid = cut(grid, "tiles")
    one = F.lit(1)
    left = a.df.join(grid.withColumnRenamed("k", "col"), "col", "left").withColumn("ga", F.coalesce("ga", one)).withColumn("gb", F.coalesce("gb", one))
    left = left.select("row", "col", "val", F.pmod(F.xxhash64("row"), "ga").cast("int").alias("ta"), F.explode(F.sequence(F.lit(0), F.col("gb") - 1)).alias("tb"))
    right = b.df.join(grid.withColumnRenamed("k", "row"), "row", "left").withColumn("ga", F.coalesce("ga", one)).withColumn("gb", F.coalesce("gb", one))
    right = right.select("row", "col", "val", F.explode(F.sequence(F.lit(0), F.col("ga") - 1)).alias("ta"), F.pmod(F.xxhash64("col"), "gb").cast("int").alias("tb"))
    return SparseMatrix(merge_sum(product_rows(left, right, s, "merge", ("ta", "tb")), s), a.nrows, b.ncols, s)


def masked_product(a: SparseMatrix, b: SparseMatrix, mask: SparseMatrix, semiring: Semiring | None = None, complement: bool = False) -> SparseMatrix:
    """C restricted to the mask's pattern. Rows (and, for the pattern itself, columns) outside the
    mask go before the join. Products are added up per task before they are shuffled: the mask meets
    the sums, not the products, unless it is small enough to be broadcast to them."""
    s = semiring or a.semiring
    pattern = mask.df.select("row", "col").distinct()
    left, right = a.df, b.df
    if not complement:
        left, right = left.join(pattern.select("row").distinct(), "row", "left_semi"), right.join(pattern.select("col").distinct(), "col", "left_semi")
    cells, how = product_rows(left, right, s), "left_anti" if complement else "left_semi"
    if plan_bytes(pattern) <= BROADCAST_BYTES:
        return SparseMatrix(merge_sum(cells.join(F.broadcast(pattern), ["row", "col"], how), s), a.nrows, b.ncols, s)
    return SparseMatrix(merge_sum(cells, s).join(pattern, ["row", "col"], how), a.nrows, b.ncols, s)


def chain(matrices: list[SparseMatrix], semiring: Semiring | None = None) -> SparseMatrix:
    """Product of several matrices; neighbours with the fewest products are multiplied first.
    Operands and intermediate results are written once; a product changes the costs of its two
    neighbours only."""
    from hypermat.plans.measures import flops

    rest = [m.with_df(cut(m.df, "chain")) if len(matrices) > 2 else m for m in matrices]
    cost = [flops(x, y) for x, y in zip(rest, rest[1:])] if len(rest) > 2 else [0] * (len(rest) - 1)
    while len(rest) > 1:
        i = cost.index(min(cost))
        c = product(rest[i], rest[i + 1], semiring)
        if len(rest) > 2:
            c = c.with_df(cut(c.df, "chain"))
        rest[i : i + 2], cost[i : i + 1] = [c], []
        if len(rest) > 2:
            for j in (i - 1, i):
                if 0 <= j < len(cost):
                    cost[j] = flops(rest[j], rest[j + 1])
    return rest[0]


def spmv(a: SparseMatrix, x: DataFrame, semiring: Semiring | None = None) -> DataFrame:
    """(row, val): A times a vector (k, val). The vector is broadcast only if it is small."""
    s = semiring or a.semiring
    vector = x.select("k", F.col("val").alias("b_val"))
    if plan_bytes(vector) <= BROADCAST_BYTES:
        vector = F.broadcast(vector)
    cells = a.df.select("row", F.col("col").alias("k"), F.col("val").alias("a_val")).join(vector, "k")
    return cells.select("row", s.times(F.col("a_val"), F.col("b_val")).alias("val")).groupBy("row").agg(s.plus(F.col("val")).alias("val"))


def block_valued(m: SparseMatrix, size: int) -> DataFrame:
    """(row, col, val): square submatrices of ``size`` as row-major arrays of double."""
    cell = (F.col("row") % size * size + F.col("col") % size).cast("int")
    placed = m.df.select(F.floor(F.col("row") / size).cast("bigint").alias("row"), F.floor(F.col("col") / size).cast("bigint").alias("col"), cell.alias("at"), F.col("val").cast("double").alias("v"))
    listed = placed.groupBy("row", "col").agg(F.map_from_entries(F.collect_list(F.struct("at", "v"))).alias("m"))
    dense = F.transform(F.sequence(F.lit(0), F.lit(size * size - 1)), lambda i: F.coalesce(F.element_at("m", i), F.lit(0.0)))
    return listed.select("row", "col", dense.alias("val"))


def multiply_block_values(a: DataFrame, b: DataFrame, size: int) -> DataFrame:
    """Product of matrices whose entries are size x size blocks: times is the block product, plus
    adds blocks cell by cell. Blocks that add up meet in one task (``tiles``)."""
    from hypermat.operators.tiles import block_values

    return block_values(a, b, size)
