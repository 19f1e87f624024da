"""Operators around the products: element-wise sums, masks, slices, reductions, rankings."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from hypermat.functions.semiring import Semiring
from hypermat.matrix import SparseMatrix
from hypermat.operators.formats import split2d
from hypermat.operators.product import merge_sum
from hypermat.scratch import cut


def add(*matrices: SparseMatrix, semiring: Semiring | None = None) -> SparseMatrix:
    """Sum of matrices of one shape: union, then merge-sum."""
    first = matrices[0]
    if any(m.shape != first.shape for m in matrices):
        raise ValueError("shapes differ")
    cells = first.df
    for m in matrices[1:]:
        cells = cells.unionByName(m.df)
    s = semiring or first.semiring
    return SparseMatrix(merge_sum(cells, s), first.nrows, first.ncols, s)


def ewise_add(a: SparseMatrix, b: SparseMatrix, combine=lambda x, y: x + y) -> SparseMatrix:
    """Full outer join by position; an absent side counts as the semiring's zero."""
    joined = a.df.withColumnRenamed("val", "x").join(b.df.withColumnRenamed("val", "y"), ["row", "col"], "full_outer")
    zero = a.semiring.zero_column()
    return a.with_df(joined.select("row", "col", combine(F.coalesce("x", zero), F.coalesce("y", zero)).alias("val")))


def difference(a: SparseMatrix, b: SparseMatrix) -> SparseMatrix:
    return ewise_add(a, b, lambda x, y: x - y)


def ewise_mult(a: SparseMatrix, b: SparseMatrix, semiring: Semiring | None = None) -> SparseMatrix:
    s = semiring or a.semiring
    joined = a.df.withColumnRenamed("val", "x").join(b.df.withColumnRenamed("val", "y"), ["row", "col"])
    return a.with_df(joined.select("row", "col", s.times(F.col("x"), F.col("y")).alias("val")))


def extract(m: SparseMatrix, rows=None, cols=None) -> SparseMatrix:
    """Submatrix by (low, high) ranges, inclusive, or by a one-column DataFrame of indices.
    Indices stay as they are; ranges reach the scan."""
    df = m.df
    for name, want in (("row", rows), ("col", cols)):
        if isinstance(want, tuple):
            df = df.where(F.col(name).between(*want))
        elif want is not None:
            df = df.join(want.select(F.col(want.columns[0]).alias(name)).distinct(), name, "left_semi")
    return m.with_df(df)


def prune(m: SparseMatrix, keep: Column) -> SparseMatrix:
    return m.with_df(m.df.where(keep))


def drop_zeros(m: SparseMatrix) -> SparseMatrix:
    return m.with_df(m.df.where(F.col("val") != m.semiring.zero_column()))


def mask(m: SparseMatrix, pattern: SparseMatrix, complement: bool = False) -> SparseMatrix:
    return m.with_df(m.df.join(pattern.df.select("row", "col").distinct(), ["row", "col"], "left_anti" if complement else "left_semi"))


def diagonal(m: SparseMatrix) -> SparseMatrix:
    return m.with_df(m.df.where("row = col"))


def triangle(m: SparseMatrix, side: str = "upper") -> SparseMatrix:
    return m.with_df(m.df.where("row < col" if side == "upper" else "row > col"))


def apply(m: SparseMatrix, fn) -> SparseMatrix:
    return m.with_df(m.df.withColumn("val", fn(F.col("val"))))


def scale(m: SparseMatrix, left: DataFrame | None = None, right: DataFrame | None = None) -> SparseMatrix:
    """Diagonal products: rows times ``left`` (k, val), columns times ``right``; lines without a
    factor go, as a product with a diagonal matrix has it."""
    df = m.df
    for name, factor in (("row", left), ("col", right)):
        if factor is not None:
            df = df.join(factor.select(F.col("k").alias(name), F.col("val").alias("__f")), name).select("row", "col", (F.col("val") * F.col("__f")).alias("val"))
    return m.with_df(df)


def reduce_axis(m: SparseMatrix, axis: str, semiring: Semiring | None = None) -> DataFrame:
    """(k, val): entries added up per row or column."""
    s = semiring or m.semiring
    return m.df.groupBy(F.col(axis).alias("k")).agg(s.plus(F.col("val")).alias("val"))


def reduce_all(m: SparseMatrix, semiring: Semiring | None = None):
    return m.df.agg((semiring or m.semiring).plus(F.col("val")).alias("val")).first()["val"]


def reduce_sets(m: SparseMatrix) -> DataFrame:
    """Row sums, column sums and the total in one pass: (row, col, val) with nulls for what is
    summed over."""
    return m.df.groupingSets([["row"], ["col"], []], "row", "col").agg(F.sum("val").alias("val")).select("row", "col", "val")


def block_cube(m: SparseMatrix, q: int) -> DataFrame:
    """(bi, bj, level, nnz, total) over all groupings of the block grid."""
    return split2d(m, q).cube("bi", "bj").agg(F.grouping_id().cast("bigint").alias("level"), F.count("*").alias("nnz"), F.sum("val").alias("total"))


def pivot_grid(m: SparseMatrix, q: int) -> DataFrame:
    """Entries per block, block columns side by side."""
    return split2d(m, q).groupBy("bi").pivot("bj", list(range(q))).agg(F.count(F.lit(1))).orderBy("bi")


def norms(m: SparseMatrix) -> DataFrame:
    """One row: sum of squares, trace, largest absolute value."""
    trace = F.sum(F.when(F.col("row") == F.col("col"), F.col("val")))
    return m.df.agg(F.sum(F.col("val") * F.col("val")).alias("squares"), F.coalesce(trace, F.lit(0)).alias("trace"), F.max(F.abs("val")).alias("largest"))


def top_entries(m: SparseMatrix, k: int) -> DataFrame:
    return m.df.orderBy(F.desc("val"), "row", "col").limit(k)


def row_topk(m: SparseMatrix, k: int) -> DataFrame:
    """(row, col, val, rank): the k largest entries per row; ties by column."""
    w = Window.partitionBy("row").orderBy(F.desc("val"), "col")
    return m.df.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k)


def sample(m: SparseMatrix, fraction: float, seed: int = 1) -> SparseMatrix:
    """Entries by a hash of their position: the same ones in every run."""
    return m.with_df(m.df.where(F.pmod(F.xxhash64("row", "col", F.lit(seed)), F.lit(1 << 30)) < int(fraction * (1 << 30))))


def pattern_union(a: SparseMatrix, b: SparseMatrix) -> DataFrame:
    return a.df.select("row", "col").union(b.df.select("row", "col")).distinct()


def pattern_intersect(a: SparseMatrix, b: SparseMatrix) -> DataFrame:
    return a.df.select("row", "col").intersect(b.df.select("row", "col"))


def pattern_except(a: SparseMatrix, b: SparseMatrix) -> DataFrame:
    return a.df.select("row", "col").exceptAll(b.df.select("row", "col"))


def same_bag(a: SparseMatrix, b: SparseMatrix) -> bool:
    """Whether two matrices hold the same triplets, repeated ones as often."""
    x, y = a.df.select("row", "col", "val"), b.df.select("row", "col", "val")
    return x.exceptAll(y).limit(1).count() == 0 and y.exceptAll(x).limit(1).count() == 0


def rank_inner(a: SparseMatrix, b: SparseMatrix, k: int) -> DataFrame:
    """The k inner indices with the most products."""
    from hypermat.operators.product import intersect

    return intersect(a, b).withColumn("products", F.col("size_a") * F.col("size_b")).orderBy(F.desc("products"), "k").limit(k)


def range_join(points: DataFrame, value: str, bounds: DataFrame) -> DataFrame:
    """Each point with the (low, high) interval that holds it; ``bounds`` is a small table of
    disjoint intervals, checked by the size of its plan."""
    from hypermat.operators.product import BROADCAST_BYTES, plan_bytes

    side = F.broadcast(bounds) if plan_bytes(bounds) <= BROADCAST_BYTES else bounds
    return points.join(side, (F.col(value) >= F.col("low")) & (F.col(value) < F.col("high")))


def interval_edges(events: DataFrame, minutes: int, tiles: bool | None = None) -> DataFrame:
    """(user_id, other, n): pairs of different users with events at most ``minutes`` apart. Events
    meet through time buckets of that length: each side looks into its own and the next one. Where
    that makes many more pairs than copies of events for all pairs of user groups (``tiles``), events go to
    those instead, and the pairs of two groups are counted in one task, without a shuffle of pairs."""
    micros = F.unix_micros(F.col("ts").cast("timestamp"))
    step = minutes * 60_000_000
    e = events.where("ts is not null").select("event_id", "user_id", micros.alias("t")).withColumn("b", F.floor(F.col("t") / step))
    if tiles is None:
        sizes = cut(e.groupBy("b").agg(F.count("*").cast("double").alias("n")), "bucket-sizes")
        after = sizes.select((F.col("b") - 1).alias("b"), F.col("n").alias("next"))
        seen = sizes.join(after, "b", "left").agg(F.sum("n").alias("n"), F.sum(F.col("n") * (F.col("n") + F.coalesce("next", F.lit(0.0)))).alias("pairs")).first()
        groups = max(8, -(-int(seen["n"] or 0) // EVENTS))
        tiles = (seen["pairs"] or 0) > 4 * 2 * groups * (seen["n"] or 0)
    else:
        groups = 8
    if tiles:
        return _interval_tiles(e, step, groups)
    left = e.select(F.explode(F.array(F.col("b"), F.col("b") + 1)).alias("b"), F.col("event_id").alias("e1"), F.col("user_id").alias("user_id"), F.col("t").alias("t1"))
    right = e.select("b", F.col("event_id").alias("e2"), F.col("user_id").alias("other"), F.col("t").alias("t2"))
    near = left.join(right, "b").where((F.col("user_id") != F.col("other")) & (F.col("t2") - F.col("t1")).between(0, step) & ((F.col("t1") < F.col("t2")) | (F.col("e1") < F.col("e2"))))
    return near.groupBy("user_id", "other").agg(F.count("*").alias("n"))


#: Events of one user group of a tile, and cells and pairs that a tile has laid out at a time.
EVENTS = 200_000
CELLS = 2_000_000


def _interval_tiles(e: DataFrame, step: int, groups: int) -> DataFrame:
    """Counts of :func:`interval_edges` by pairs of user groups."""
    import numpy as np
    import pyarrow as pa

    from hypermat.operators.tiles import each_tile

    group = F.pmod(F.xxhash64("user_id"), F.lit(groups))
    known = e.where("user_id is not null").select("t", F.coalesce("event_id", F.lit(0)).cast("bigint").alias("e"), F.col("event_id").isNotNull().alias("named"), F.col("user_id").cast("bigint").alias("u"), group.alias("g"))
    all_groups = F.explode(F.sequence(F.lit(0), F.lit(groups - 1))).alias("h")
    dealt = known.select("*", all_groups)
    sides = [dealt.select((x * groups + y).alias("tile"), F.lit(n).alias("side"), "t", "e", "named", "u") for n, (x, y) in enumerate(((F.col("g"), F.col("h")), (F.col("h"), F.col("g"))))]

    def counts(held):
        a, b = ([np.concatenate([h[i][h[0] == side] for h in held]) for i in range(1, 5)] for side in (0, 1))
        if not len(a[0]) or not len(b[0]):
            return
        order = np.argsort(b[0], kind="stable")
        t2, e2, named2, u2 = (x[order] for x in b)
        others, v = np.unique(u2, return_inverse=True)
        order = np.lexsort((a[0], a[3]))
        t1, e1, named1, u1 = (x[order] for x in a)
        users, u = np.unique(u1, return_inverse=True)
        most = max(1, CELLS // len(others))
        for top in range(0, len(users), most):
            low, high = np.searchsorted(u, [top, top + most])
            first, last = np.searchsorted(t2, t1[low:high], "left"), np.searchsorted(t2, t1[low:high] + step, "right")
            total = np.cumsum(last - first)
            cells = np.zeros(min(most, len(users) - top) * len(others), np.int64)
            x = 0
            while x < len(total):
                before = total[x] - (last[x] - first[x])
                y = max(x + 1, int(np.searchsorted(total, before + CELLS, side="right")))
                n = last[x:y] - first[x:y]
                one = np.repeat(np.arange(low + x, low + y), n)
                two = np.arange(int(n.sum())) + np.repeat(first[x:y] - np.cumsum(n) + n, n)
                fits = (u1[one] != u2[two]) & ((t1[one] < t2[two]) | ((e1[one] < e2[two]) & named1[one] & named2[two]))
                np.add.at(cells, (u[one[fits]] - top) * len(others) + v[two[fits]], 1)
                x = y
            found = np.flatnonzero(cells)
            yield users[top + found // len(others)], others[found % len(others)], cells[found]

    def run(batches):
        for held in each_tile(batches):
            for user, other, n in counts(held):
                yield pa.RecordBatch.from_arrays([pa.array(user), pa.array(other), pa.array(n)], names=["user_id", "other", "n"])

    parts = int(e.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return sides[0].unionByName(sides[1]).repartition(parts, "tile").sortWithinPartitions("tile").mapInArrow(run, "user_id bigint, other bigint, n bigint")


def asof_edges(events: DataFrame, left_type: str, right_type: str) -> DataFrame:
    """(event_id, prior_id): for each event of one type the same user's last event of another type
    at or before it. Both kinds are read once; one sort per user."""
    w = Window.partitionBy("user_id").orderBy("ts", F.col("event_type") == left_type, "event_id").rowsBetween(Window.unboundedPreceding, 0)
    both = events.where(F.col("event_type").isin(left_type, right_type))
    last = F.last(F.when(F.col("event_type") == right_type, F.col("event_id")), ignorenulls=True).over(w)
    return both.select("event_id", "event_type", last.alias("prior_id")).where((F.col("event_type") == left_type) & F.col("prior_id").isNotNull()).select("event_id", "prior_id")


def session_edges(events: DataFrame, minutes: int = 30) -> DataFrame:
    """(user_id, sessions, longest): sessions split by gaps over ``minutes``."""
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    gap = F.unix_micros(F.col("ts").cast("timestamp")) - F.unix_micros(F.lag("ts").over(w).cast("timestamp"))
    starts = events.where("ts is not null").withColumn("new", F.coalesce((gap > minutes * 60_000_000).cast("int"), F.lit(1)))
    numbered = starts.withColumn("session", F.sum("new").over(w.rowsBetween(Window.unboundedPreceding, 0)))
    return numbered.groupBy("user_id", "session").agg(F.count("*").alias("n")).groupBy("user_id").agg(F.count("*").alias("sessions"), F.max("n").alias("longest"))


def recent_counts(events: DataFrame, minutes: int = 10) -> DataFrame:
    """(event_id, n): the same user's events in the ``minutes`` up to each event (range frame)."""
    w = Window.partitionBy("user_id").orderBy("s").rangeBetween(-minutes * 60, 0)
    return events.where("ts is not null").withColumn("s", F.unix_seconds(F.col("ts").cast("timestamp"))).select("event_id", F.count("*").over(w).alias("n"))
