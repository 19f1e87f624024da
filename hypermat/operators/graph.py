"""Applications on top of the product. Rounds write their result; one aggregate decides whether
another round is needed."""

from __future__ import annotations

import itertools
from dataclasses import replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hypermat.functions.semiring import MIN_PLUS, OR_AND, PLUS_PAIR, PLUS_TIMES_DOUBLE
from hypermat.matrix import SparseMatrix
from hypermat.operators.algebra import add, diagonal
from hypermat.operators.product import masked_product, product, spmv
from hypermat.scratch import cut


def _written(m: SparseMatrix) -> SparseMatrix:
    return m.with_df(cut(m.df, "round"))


def shortest_paths(edges: SparseMatrix, hops: int) -> SparseMatrix:
    """Least cost over at most ``hops`` edges, zero to oneself left out. min-plus. Each round extends
    only the entries that the round before made or lowered: any other entry was extended before."""
    e = _written(replace(edges, semiring=MIN_PLUS))
    d, lowered = e, e
    for _ in range(hops - 1):
        longer = product(lowered, e, MIN_PLUS).df.withColumnRenamed("val", "new")
        better = longer.join(d.df, ["row", "col"], "left").where("val is null or new < val")
        lowered = _written(e.with_df(better.select("row", "col", F.col("new").alias("val"))))
        if lowered.df.limit(1).count() == 0:
            return d
        d = _written(add(d, lowered, semiring=MIN_PLUS))
    return d


def reachability(edges: SparseMatrix) -> SparseMatrix:
    """Transitive closure of the pattern. or-and. Each round multiplies the entries that are new
    with all, from both sides, so path lengths double; it ends when no entry is new."""
    pattern = SparseMatrix(edges.df.select("row", "col", F.lit(True).alias("val")).distinct(), edges.nrows, edges.ncols, OR_AND)
    known = fresh = _written(pattern)
    while True:
        made = add(product(fresh, known, OR_AND), product(known, fresh, OR_AND), semiring=OR_AND)
        fresh = _written(made.with_df(made.df.join(known.df.select("row", "col"), ["row", "col"], "left_anti")))
        if fresh.df.limit(1).count() == 0:
            return known
        known = _written(known.with_df(known.df.unionByName(fresh.df)))


def simple_graph(edges: SparseMatrix) -> SparseMatrix:
    """Undirected pattern without loops: (low, high) pairs, value 1."""
    pairs = edges.df.where("row <> col").select(F.least("row", "col").alias("row"), F.greatest("row", "col").alias("col")).distinct()
    return SparseMatrix(pairs.withColumn("val", F.lit(1).cast("bigint")), edges.nrows, edges.ncols)


def triangles(edges: SparseMatrix) -> DataFrame:
    """(row, col, val): triangles on each undirected edge that close it from below; the sum of val
    is the number of triangles. The mask goes into the product."""
    low = _written(simple_graph(edges))
    return masked_product(low, low, low, PLUS_PAIR).df


def cycles(edges: SparseMatrix, length: int) -> DataFrame:
    """(row, val): closed walks of ``length`` from each vertex."""
    power = edges
    for _ in range(length - 1):
        power = product(power, edges)
    return diagonal(power).df.select("row", "val")


def maximal_matching(edges: SparseMatrix) -> SparseMatrix:
    """A maximal set of edges without common rows or columns: rows propose to their least-ranked
    free column, columns accept one proposal; ranks are hashes, so chains are short. The least
    ranked free edge is always accepted, so rounds end when no free edge is left."""
    free = _written(edges)
    chosen = None
    for n in itertools.count():
        rank = lambda seed: F.xxhash64("row", "col", F.lit(seed))
        proposed = free.df.groupBy("row").agg(F.min_by("col", rank(n)).alias("col"))
        accepted = cut(proposed.groupBy("col").agg(F.min_by("row", rank(n + 1000)).alias("row")).select("row", "col"), "matched")
        if accepted.limit(1).count() == 0:
            break
        chosen = accepted if chosen is None else chosen.unionByName(accepted)
        left = free.df.join(accepted.select("row"), "row", "left_anti").join(accepted.select("col"), "col", "left_anti")
        free = _written(free.with_df(left))
    empty = edges.df.select("row", "col").limit(0)
    return edges.with_df((chosen if chosen is not None else empty).withColumn("val", F.lit(1).cast("bigint")))


def recognise(terminals: DataFrame, unary: dict[str, str], binary: list[tuple[str, str, str]], key: str, at: str, symbol: str) -> DataFrame:
    """(key, nonterminal, start, end): spans of each sequence that a grammar derives. ``unary``
    maps a terminal to a nonterminal, ``binary`` holds (head, left, right). Each round joins the new
    spans with all that they touch, an or-and product per rule and side, keyed by the sequence; it
    ends when no span is new."""
    spark = terminals.sparkSession
    lift = spark.createDataFrame(list(unary.items()), "symbol string, nt string")
    rules = spark.createDataFrame(binary, "head string, l string, r string")
    first = terminals.select(F.col(key).alias("k"), F.col(at).cast("bigint").alias("s"), F.col(symbol).alias("symbol")).join(F.broadcast(lift), "symbol")
    known = fresh = cut(first.select("k", "nt", "s", (F.col("s") + 1).alias("e")).distinct(), "spans")

    def joined(lefts: DataFrame, rights: DataFrame) -> DataFrame:
        left = lefts.select("k", F.col("nt").alias("l"), "s", F.col("e").alias("m"))
        right = rights.select("k", F.col("nt").alias("r"), F.col("s").alias("m"), "e")
        return left.join(right, ["k", "m"]).join(F.broadcast(rules), ["l", "r"]).select("k", F.col("head").alias("nt"), "s", "e")

    while True:
        made = joined(fresh, known).unionByName(joined(known, fresh)).distinct()
        fresh = cut(made.join(known, ["k", "nt", "s", "e"], "left_anti"), "spans")
        if fresh.limit(1).count() == 0:
            return known.select(F.col("k").alias(key), F.col("nt").alias("nonterminal"), F.col("s").alias("start"), F.col("e").alias("end"))
        known = cut(known.unionByName(fresh), "spans")


def coloured_intersection(members: DataFrame, colour: str, token: str) -> DataFrame:
    """(a, b, shared): pairs of different colours that have tokens in common. plus-pair product of
    the colour x token pattern with its transpose, below the diagonal only."""
    pattern = members.select(F.col(colour).alias("c"), F.col(token).alias("t")).distinct()
    left, right = pattern.select(F.col("c").alias("a"), "t"), pattern.select(F.col("c").alias("b"), "t")
    return left.join(right, "t").where("a < b").groupBy("a", "b").agg(F.count("*").alias("shared"))


def power_iteration(m: SparseMatrix, rounds: int | None = None, damping: float = 0.85, tolerance: float = 1e-9) -> DataFrame:
    """(k, val): stationary weights of the walk that leaves each row of a square matrix by its
    entries' shares, and a row without entries to anywhere. Rounds go on until the weights move by
    at most ``tolerance`` in sum, or for ``rounds``."""
    n = m.nrows
    out = m.df.groupBy("row").agg(F.sum("val").alias("out"))
    walk = SparseMatrix(m.df.join(out, "row").select(F.col("col").alias("row"), F.col("row").alias("col"), (F.col("val") / F.col("out")).cast("double").alias("val")), n, n, PLUS_TIMES_DOUBLE)
    walk = _written(walk)
    leaves = cut(out.select(F.col("row").alias("k")), "leaves")
    every = m.df.sparkSession.range(n).select(F.col("id").alias("k"))
    x = every.withColumn("val", F.lit(1.0 / n))
    for done in itertools.count(1):
        stuck = x.join(leaves, "k", "left_anti").agg(F.coalesce(F.sum("val"), F.lit(0.0))).first()[0]
        moved = spmv(walk, x).withColumnRenamed("row", "k").withColumnRenamed("val", "w")
        now = every.join(moved, "k", "left").select("k", (F.lit((1 - damping + damping * stuck) / n) + damping * F.coalesce("w", F.lit(0.0))).alias("val"))
        now = cut(now, "power")
        change = now.withColumnRenamed("val", "new").join(x, "k").agg(F.sum(F.abs(F.col("new") - F.col("val")))).first()[0]
        x = now
        if done == rounds or (rounds is None and (change or 0.0) <= tolerance):
            return x
