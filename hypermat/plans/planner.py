"""Choice of plan, grid and kernel from measured sparsity."""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import functions as F

from hypermat.functions.semiring import PLUS_TIMES, Semiring
from hypermat.matrix import SparseMatrix
from hypermat.operators import product as relational
from hypermat.plans.measures import block_stats, cost_model, product_stats
from hypermat.scratch import shuffles_dropped

#: Methods that the chooser picks from.
CHOICES = ("outer_dcc", "column_heap", "column_spa_dcc")
#: Whole-array kernels that carry the chosen methods out: the outer product sorts its products, the
#: dense accumulator adds them where they fall, and a merge of columns is the sort by column.
PRODUCTION = {"outer_dcc": "vector", "column_heap": "vector", "column_spa_dcc": "accumulate"}
#: Mean entries per column of B's blocks above which columns are merged one by one.
COLUMN_FROM = 2.0
#: Share of a result column's positions that products fall on from which an accumulator pays.
DENSE_FROM = 0.5
BLOCK_BYTES = 16 << 20
PAIR_PRODUCTS = 50_000_000
#: Compression (products per result entry) from which blocks pay for their replication.
BLOCKED_FROM = 8.0


def choose_grid(stats: dict, block_bytes: int = BLOCK_BYTES, pair_products: int = PAIR_PRODUCTS) -> int:
    """Smallest power of two q whose mean block fits the byte budget, whose mean block product stays
    under the product target, and whose longest line, cut into q, fits a block."""
    q, most = 1, max(stats["m"], stats["k"], stats["n"])
    longest = max(stats.get("longest_a", 0), stats.get("longest_b", 0))
    while q < most and (24 * max(stats["nnz_a"], stats["nnz_b"]) / (q * q) > block_bytes or 24 * longest / q > block_bytes or stats["flops"] / q**3 > pair_products):
        q *= 2
    return q


def fitting_grid(a: SparseMatrix, b: SparseMatrix, stats: dict, block_bytes: int = BLOCK_BYTES) -> int:
    """``choose_grid`` refined by the real blocks: doubled until the fullest block fits. A skewed
    matrix has blocks far over the mean."""
    q = choose_grid(stats, block_bytes)
    while q < max(a.nrows, a.ncols, b.ncols):
        fullest = max(block_stats(x, q).agg(F.coalesce(F.max("nnz"), F.lit(0))).first()[0] for x in (a, b))
        if 24 * fullest <= block_bytes:
            break
        q *= 2
    return q


def mean_block(stats: dict, q: int) -> dict:
    """The statistics of a mean block pair of a q x q grid."""
    p = q * q
    return {
        "n": stats["n"] / q, "m": stats["m"] / q, "nnz_b": stats["nnz_b"] / p, "flops": stats["flops"] / q**3,
        "nzc_a": min(stats["nzc_a"] / q, stats["nnz_a"] / p), "nzr_b": min(stats["nzr_b"] / q, stats["nnz_b"] / p), "nzc_b": min(stats["nzc_b"] / q, stats["nnz_b"] / p),
        "ni": min(stats["ni"] / q, stats["nnz_a"] / p, stats["nnz_b"] / p), "column_bound": stats["column_bound"] / q**3,
    }


def choose_kernel(stats: dict, q: int = 1) -> str:
    """Method for a mean block pair, by its sparsity: a dense accumulator while products fall on a
    good part of each result column; merging columns while B's blocks have more than ``COLUMN_FROM``
    entries a column (degree 8: below p = 16); the outer product from there on, where most columns
    of a block have an entry or none and a walk over them finds little."""
    mean = mean_block(stats, q)
    if mean["flops"] >= DENSE_FROM * mean["m"] * max(1.0, mean["nzc_b"]):
        return "column_spa_dcc"
    return "column_heap" if mean["nnz_b"] > COLUMN_FROM * mean["n"] else "outer_dcc"


def estimated_costs(stats: dict, q: int = 1) -> dict[str, float]:
    """Closed-form costs of a mean block pair; the sort of B is shared by the q products that use it."""
    mean = mean_block(stats, q)
    cost = cost_model(mean)
    lg = math.log2(mean["nnz_b"]) if mean["nnz_b"] > 1 else 0.0
    cost["outer_dcc"] -= mean["nnz_b"] * lg * (1 - 1 / q)
    return cost


def calibrate(seed: int = 1) -> dict[str, float]:
    """Seconds per unit of the whole-array kernels on this machine (``blocked.UNITS``): least squares
    over products of random blocks of several sizes and densities."""
    from hypermat.kernels import vector
    from hypermat.kernels.blocks import Compressed

    rng = np.random.default_rng(seed)
    sort, cell = [], []
    for n, per in ((64, 1), (256, 2), (256, 16), (512, 8), (512, 64), (1024, 4), (1024, 32), (2048, 8)):
        r, c = np.divmod(np.unique(rng.integers(0, n * n, n * per)), n)
        a, b = Compressed.of(c, r, np.ones(len(r), np.int64), n), Compressed.of(r, c, np.ones(len(r), np.int64), n)
        best = lambda run: min((run()[3] for _ in range(3)), key=lambda x: x.seconds)
        x, y = best(lambda: vector.expand(a, b, PLUS_TIMES)), best(lambda: vector.accumulate(a, b, PLUS_TIMES, n, n))  # noqa: B023
        sort.append((1.0, x.products * max(1.0, math.log2(max(1, x.products))), x.seconds))
        cell.append((1.0, n * n, y.products, y.seconds))

    def units(rows):
        m = np.array(rows)
        weight = 1 / m[:, -1:]
        return np.maximum(np.linalg.lstsq(m[:, :-1] * weight, (m[:, -1:] * weight)[:, 0], rcond=None)[0], 1e-12)

    s, c = units(sort), units(cell)
    return {"sorted": float(s[1]), "cell": float(c[1]), "added": float(c[2]), "sort_call": float(s[0]), "cell_call": float(c[0])}


def choose_plan(a: SparseMatrix, b: SparseMatrix, stats: dict) -> str:
    """broadcast, salted, blocked or relational. ``b`` may be an estimate's frame: its plan's size
    decides on the broadcast."""
    if relational.plan_bytes(b.df) <= 10 << 20:
        return "broadcast"
    results = min(stats["flops"], stats["m"] * stats["n"])
    if results and stats["flops"] / results >= BLOCKED_FROM:
        return "blocked"
    return "salted" if stats["heaviest"] > relational.TILE_PRODUCTS else "relational"


def multiply(a: SparseMatrix, b: SparseMatrix, semiring: Semiring | None = None, q: int | str = "auto", kernel: str = "auto", plan: str = "auto") -> SparseMatrix:
    """C = A B by the plan that the statistics favour; q, kernel or ``plan`` force one. The kernel
    "auto" of the blocked plan is chosen for each pair from its exact products and cells."""
    s = semiring or a.semiring
    with shuffles_dropped(a.df.sparkSession):
        stats = product_stats(a, b)
    if plan == "auto":
        plan = "blocked" if q != "auto" or kernel != "auto" else choose_plan(a, b, stats)
    if plan == "blocked":
        from hypermat.operators.blocked import blocked

        return blocked(a, b, fitting_grid(a, b, stats) if q == "auto" else int(q), kernel, s)
    if plan == "salted":
        return relational.salted_product(a, b, s)
    return relational.product(a, b, s, "broadcast" if plan == "broadcast" else "auto")


def explain(a: SparseMatrix, b: SparseMatrix, grids: list[int] = (1, 2, 4, 8, 16, 32)) -> list[dict]:
    """What the chooser would take at each grid, with the statistics behind it."""
    stats = product_stats(a, b)
    plan = choose_plan(a, b, stats)
    return [{"q": q, "p": q * q, "kernel": choose_kernel(stats, q), "runs": PRODUCTION[choose_kernel(stats, q)], "plan": plan, "flops": stats["flops"]} for q in grids]
