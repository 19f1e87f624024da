"""Cost, space and structure measures, as aggregates over triplets."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from hypermat.matrix import SparseMatrix
from hypermat.operators.formats import split2d
from hypermat.operators.product import intersect
from hypermat.scratch import cut


def degree(m: SparseMatrix, axis: str = "col") -> DataFrame:
    """(k, n): entries per column or row."""
    return m.df.groupBy(F.col(axis).alias("k")).agg(F.count("*").alias("n"))


def matrix_stats(m: SparseMatrix, approximate: bool = False) -> DataFrame:
    """One row: nnz, nzr, nzc and the hypersparsity predicates (strict: fewer entries than rows or
    columns). ``approximate`` sketches the distinct counts, for planning at scale."""
    distinct = F.approx_count_distinct if approximate else F.count_distinct
    found = m.df.agg(F.count("*").alias("nnz"), distinct("row").alias("nzr"), distinct("col").alias("nzc"))
    return found.select("nnz", "nzr", "nzc", F.lit(m.nrows).cast("bigint").alias("nrows"), F.lit(m.ncols).cast("bigint").alias("ncols"), (F.col("nnz") < m.ncols).alias("col_hypersparse"), (F.col("nnz") < m.nrows).alias("row_hypersparse"))


def pair_stats(a: SparseMatrix, b: SparseMatrix) -> DataFrame:
    """One row: matching inner indices, products and the largest single inner index."""
    sizes = intersect(a, b).withColumn("f", (F.col("size_a") * F.col("size_b")).cast("decimal(38,0)"))
    return sizes.agg(F.count("*").alias("ni"), F.coalesce(F.sum("f"), F.lit(0)).cast("bigint").alias("flops"), F.coalesce(F.max("f"), F.lit(0)).cast("bigint").alias("heaviest"))


def flops(a: SparseMatrix, b: SparseMatrix) -> int:
    """Products of A B; additions are this less nnz(C)."""
    return int(pair_stats(a, b).first()["flops"])


def flops_by_column(a: SparseMatrix, b: SparseMatrix) -> DataFrame:
    """(col, flops): products per output column."""
    sizes = degree(a, "col").withColumnRenamed("k", "row")
    return b.df.join(sizes, "row").groupBy("col").agg(F.sum("n").alias("flops"))


def column_heap_bound(a: SparseMatrix, b: SparseMatrix) -> float:
    """Sum over output columns of products times lg of the column's heap, plus the columns."""
    joined = flops_by_column(a, b).join(degree(b, "col").withColumnRenamed("k", "col"), "col")
    return float(joined.agg(F.coalesce(F.sum(F.col("flops") * F.log2("n")) + F.count("*"), F.lit(0.0))).first()[0])


def compression(a: SparseMatrix, b: SparseMatrix, c: SparseMatrix) -> float:
    return flops(a, b) / max(1, c.df.count())


def block_stats(m: SparseMatrix, q: int) -> DataFrame:
    """(bi, bj, nnz, nzr, nzc) of the blocks that hold something."""
    return split2d(m, q).groupBy("bi", "bj").agg(F.count("*").alias("nnz"), F.count_distinct("row").alias("nzr"), F.count_distinct("col").alias("nzc"))


def hypersparsity(m: SparseMatrix, grids: list[int]) -> DataFrame:
    """(p, blocks, hypersparse, held_columns): per grid, blocks present, those with fewer entries
    than columns, and non-empty block columns. All grids in one scan."""
    cells = m.df.select("row", "col", F.explode(F.array(*[F.lit(q).cast("bigint") for q in grids])).alias("q"))
    placed = cells.select("q", F.floor(F.col("row") * F.col("q") / m.nrows).alias("bi"), F.floor(F.col("col") * F.col("q") / m.ncols).alias("bj"), "col")
    lines = placed.groupBy("q", "bi", "bj", "col").agg(F.count("*").alias("n"))
    blocks = lines.groupBy("q", "bi", "bj").agg(F.sum("n").alias("nnz"), F.count("*").alias("nzc"))
    return blocks.groupBy("q").agg(F.count("*").alias("blocks"), F.sum((F.col("nnz") * F.col("q") < m.ncols).cast("bigint")).alias("hypersparse"), F.sum("nzc").alias("held_columns")).select((F.col("q") * F.col("q")).alias("p"), "blocks", "hypersparse", "held_columns")


def storage_words(nnz: int, nzc: int, nzr: int, n: int) -> dict[str, int]:
    """Words of each storage form of one matrix."""
    chunk = -(-(n + 1) // nzc) if nzc else n + 1
    aux = -(-n // chunk) + 1
    return {"csc": n + 1 + 2 * nnz, "csc_csr": 2 * (n + 1) + 4 * nnz, "dcc": 2 * nnz + 2 * nzc + 1 + aux, "both": 4 * nnz + 3 * nzc + 3 * nzr, "dcc_rounded": 2 * nnz + 3 * nzc}


def storage_by_format(m: SparseMatrix, grids: list[int]) -> DataFrame:
    """(p, pointer_words, dcc_words): plain pointers of all blocks, n q + q * q of them, against
    the doubly compressed form's 2 nnz + 3 per held block column."""
    nnz = F.lit(m.df.count()).cast("bigint")
    grown = hypersparsity(m, grids)
    q = F.sqrt("p").cast("bigint")
    return grown.select("p", (q * m.ncols + F.col("p")).alias("pointer_words"), (2 * nnz + 3 * F.col("held_columns")).alias("dcc_words"))


def efficiency(n: int, nnz: int, products: int, p: int) -> float:
    """Parallel efficiency of the plain-pointer column kernel, no other overheads."""
    return (n + nnz + products) / (n * math.sqrt(p) + nnz + products)


def efficiency_full(n: int, nnz: int, nnz_b: int, m: int, products: int, p: int) -> float:
    """The same with the kernel's whole cost, products + nnz(B) + n + m."""
    return (products + nnz_b + n + m) / (products + nnz_b + (n + m) * math.sqrt(p))


def wall_p(n: int, nnz: int, products: int) -> int:
    """Least square p with n sqrt(p) >= max(products, nnz)."""
    return math.ceil(max(products, nnz) / n) ** 2


def incumbent_optimal(n: int, nnz_b: int, products: int, c: float = 1.0) -> bool:
    return products >= c * nnz_b and products >= c * n


def cost_model(stats: dict) -> dict[str, float]:
    """Closed-form costs by kernel from n, m, nnz_b, nzc_a, nzr_b, nzc_b, ni, flops, column_bound."""
    lg = lambda x: math.log2(x) if x > 1 else 0.0
    s = stats
    return {
        "column_spa_csc": s["flops"] + s["nnz_b"] + s["n"] + s["m"],
        "row_spa_csr": s["flops"] + s["nnz_b"] + s["n"] + s["m"],
        "scan_positions": s["flops"] + s["n"] * s["m"],
        "heavy_light": s["nnz_b"] ** 0.7 * s["n"] ** 1.2 + float(s["n"]) ** 2,
        "outer_both": s["nzc_a"] + s["nzr_b"] + s["flops"] * lg(s["ni"]),
        "outer_dcc": s["nzc_a"] + s["nnz_b"] * lg(s["nnz_b"]) + s["flops"] * lg(s["ni"]),
        "column_heap": s["column_bound"] + s["nzc_b"],
        "column_spa_dcc": s["m"] + s["flops"],
    }


def guaranteed_cost(stats: dict) -> float:
    """What the chooser never exceeds: the lesser of the one-format outer kernel and the dense
    accumulator."""
    lg = lambda x: math.log2(x) if x > 1 else 0.0
    return min(stats["nzc_a"] + stats["nnz_b"] * lg(stats["nnz_b"]) + stats["flops"] * lg(stats["ni"]), stats["flops"] + stats["n"])


def product_stats(a: SparseMatrix, b: SparseMatrix) -> dict:
    """Everything the cost model and the planner ask for. Line sizes of A's columns and B's rows are
    written once, and each operand is read once more at most."""
    da, db = cut(degree(a, "col"), "sizes"), cut(degree(b, "row"), "sizes")
    line = lambda d: d.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("nnz"), F.count("*").alias("held"), F.coalesce(F.max("n"), F.lit(0)).alias("most")).first()
    sa, sb = line(da), line(db)
    f = (F.col("x") * F.col("y")).cast("decimal(38,0)")
    pair = da.withColumnRenamed("n", "x").join(db.withColumnRenamed("n", "y"), "k").agg(F.count("*").alias("ni"), F.coalesce(F.sum(f), F.lit(0)).cast("bigint").alias("flops"), F.coalesce(F.max(f), F.lit(0)).cast("bigint").alias("heaviest")).first()
    columns = b.df.join(da.withColumnRenamed("k", "row"), "row", "left").groupBy("col").agg(F.sum("n").alias("f"), F.count("*").alias("d"))
    work = F.when(F.col("f").isNotNull(), F.col("f") * F.log2("d") + 1)
    cols = columns.agg(F.count("*").alias("nzc"), F.coalesce(F.max("d"), F.lit(0)).alias("widest"), F.coalesce(F.sum(work), F.lit(0.0)).alias("bound")).first()
    return {
        "m": a.nrows, "k": a.ncols, "n": b.ncols, "nnz_a": sa["nnz"], "nnz_b": sb["nnz"], "nzc_a": sa["held"], "nzr_b": sb["held"], "nzc_b": cols["nzc"], "longest_a": sa["most"], "longest_b": sb["most"],
        "ni": pair["ni"], "flops": pair["flops"], "heaviest": pair["heaviest"], "column_bound": float(cols["bound"]), "widest_column": cols["widest"],
    }


def tallest_result(a: SparseMatrix, b: SparseMatrix) -> int:
    """Most entries of a column of A B."""
    from hypermat.operators.product import product

    c = product(a, b).df.groupBy("col").agg(F.count("*").alias("n"))
    return int(c.agg(F.coalesce(F.max("n"), F.lit(0))).first()[0])


def workspace_words(stats: dict) -> dict[str, int]:
    """Auxiliary memory of each kernel in words, besides operands and result: the outer kernel's heap
    has an item per matching inner index, the column heap one per entry of the widest column of B,
    an accumulator a value and a flag per row, the ordered one also a heap of the tallest column of
    the result (``tallest_result``)."""
    return {"outer": stats["ni"], "column_heap": stats["widest_column"], "column_spa": 2 * stats["m"], "ordered_spa": 2 * stats["m"] + stats["tallest_result"]}


def imbalance(a: SparseMatrix, b: SparseMatrix, q: int) -> DataFrame:
    """(class, pairs, flops): block products by how many of their factors are diagonal blocks
    (both, one, none)."""
    left = split2d(a, q).groupBy("bi", F.col("bj").alias("bk"), F.col("col").alias("k")).agg(F.count("*").alias("x"))
    right = split2d(b, q).groupBy(F.col("bi").alias("bk"), "bj", F.col("row").alias("k")).agg(F.count("*").alias("y"))
    pairs = left.join(right, ["bk", "k"]).groupBy("bi", "bk", "bj").agg(F.sum(F.col("x") * F.col("y")).alias("f"))
    kind = F.when((F.col("bi") == F.col("bk")) & (F.col("bk") == F.col("bj")), "both").when((F.col("bi") == F.col("bk")) | (F.col("bk") == F.col("bj")), "one").otherwise("none")
    return pairs.groupBy(kind.alias("class")).agg(F.count("*").alias("pairs"), F.sum("f").alias("flops"), F.max("f").alias("largest"))


def flatness(times: DataFrame) -> DataFrame:
    """times (workload, kernel, p, secs) plus the ratio to the smallest p of its curve."""
    w = Window.partitionBy("workload", "kernel").orderBy("p")
    return times.withColumn("flatness", F.col("secs") / F.first("secs").over(w))


def crossover(times: DataFrame, incumbent: str = "column_spa_csc") -> DataFrame:
    """(workload, kernel, p, speedup) against the incumbent at the same p, and the least p from
    which the kernel wins."""
    base = times.where(F.col("kernel") == incumbent).select("workload", "p", F.col("secs").alias("base"))
    joined = times.join(base, ["workload", "p"]).withColumn("speedup", F.col("base") / F.col("secs"))
    wins = joined.where("speedup > 1").groupBy("workload", "kernel").agg(F.min("p").alias("wins_from"))
    return joined.join(wins, ["workload", "kernel"], "left").select("workload", "kernel", "p", "speedup", "wins_from")


def degree_summary(m: SparseMatrix, axis: str = "col") -> DataFrame:
    """One row on the line sizes: lines, of these with one entry and with ten or more (filtered
    aggregates), sketched median, mean, deviation and skewness."""
    n = F.col("n")
    return degree(m, axis).agg(
        F.count("*").alias("lines"), F.count_if(n == 1).alias("single"), F.count_if(n >= 10).alias("long"), F.percentile_approx("n", 0.5, 10_000).cast("bigint").alias("median"), F.avg("n").alias("mean"), F.stddev_samp("n").alias("deviation"), F.skewness("n").alias("skew"), F.histogram_numeric("n", F.lit(8)).alias("histogram")
    )


def lookup_cost(m: SparseMatrix) -> DataFrame:
    """(lines, chunks, fullest, lookups, bound): looking up every non-empty column of a doubly
    compressed matrix. A chunk with c non-empty columns is searched in halves, at most
    floor(lg c) + 1 steps a lookup; one step where columns are spread evenly over the chunks."""
    from hypermat.operators.formats import chunk_stats, chunking

    n = F.col("lines")
    return chunk_stats(m, chunking(m)["chunk"]).agg(F.sum(n).alias("lookups"), F.count("*").alias("chunks"), F.max(n).alias("fullest"), F.sum(n * (1 + F.floor(F.log2(n.cast("double"))))).cast("bigint").alias("bound"))


def degree_percentiles(m: SparseMatrix, probabilities: list[float], axis: str = "col") -> DataFrame:
    return degree(m, axis).agg(F.percentile("n", F.array(*[F.lit(p) for p in probabilities])).alias("percentiles"))


def plan_metrics(df: DataFrame) -> dict[str, int]:
    """Runs ``df`` and adds up what Spark counted in its final plan: exchanges, bytes and records
    shuffled, bytes spilled."""
    execution = df._jdf.queryExecution()
    execution.executedPlan().execute().count()
    totals = {"exchanges": 0, "shuffle_bytes": 0, "shuffle_records": 0, "spilled_bytes": 0}

    def walk(node):
        name = node.nodeName()
        if name == "AdaptiveSparkPlan":
            return walk(node.executedPlan())
        if "QueryStage" in node.getClass().getSimpleName():
            return walk(node.plan())
        totals["exchanges"] += name == "Exchange"
        metrics = node.metrics()
        for key, total in (("shuffleBytesWritten", "shuffle_bytes"), ("shuffleRecordsWritten", "shuffle_records"), ("spillSize", "spilled_bytes")):
            if metrics.contains(key):
                totals[total] += int(metrics.apply(key).value())
        for i in range(node.children().size()):
            walk(node.children().apply(i))

    walk(execution.executedPlan())
    return totals
