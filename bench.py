"""Headline queries, timed one by one; prints one JSON line."""

from __future__ import annotations

import json
import os
import time

from pyspark.sql import SparkSession

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")


def session() -> SparkSession:
    return (
        SparkSession.builder.master(f"local[{CPUS}]")
        .appName("hypermat-bench")
        .config("spark.sql.shuffle.partitions", str(2 * int(CPUS)))
        .config("spark.driver.memory", os.environ.get("BENCH_MEMORY", "16g"))
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .getOrCreate()
    )


HEADLINE = [
    "random_product", "outer_row_major", "outer_dcc", "column_heap", "column_spa_dcc", "blocked_q4", "auto_product", "base_column_spa", "salted_product",
    "scalefree_square", "scalefree_permuted", "mesh_square_relabel", "masked_product", "chain_product", "triangles", "shortest_hops", "coloured_intersection", "hypersparsity_by_grid",
]


def run_query(fn, spark) -> float:
    began = time.perf_counter()
    fn(spark, SF_DIR).write.format("noop").mode("overwrite").save()
    return time.perf_counter() - began


def generated(n: int) -> dict:
    """Pairs of factors as (rows, cols): the four families of the experiments."""
    import numpy as np

    rng = np.random.default_rng(7)
    unique = lambda r, c: divmod(np.unique(r * n + c), n)
    uniform = [unique(rng.integers(0, n, 7 * n), rng.integers(0, n, 7 * n)) for _ in range(2)]
    levels = n.bit_length() - 1
    scalefree = []
    for _ in range(2):
        h = rng.integers(0, 100, (levels, 8 * n))
        bits = 1 << np.arange(levels)[:, None]
        scalefree.append(unique(((h >= 76) * bits).sum(axis=0), ((((h >= 57) & (h < 76)) | (h >= 95)) * bits).sum(axis=0)))
    side = round(n ** (1 / 3))
    v = np.arange(side**3)
    x, y, z = v % side, v // side % side, v // side**2
    near = [(v, v)] + [(v[ok], v[ok] + step) for ok, step in ((x > 0, -1), (x < side - 1, 1), (y > 0, -side), (y < side - 1, side), (z > 0, -side * side), (z < side - 1, side * side))]
    place = rng.permutation(n)
    mesh = unique(place[np.concatenate([r for r, _ in near])], place[np.concatenate([c for _, c in near])])
    return {"random": uniform, "scalefree": scalefree, "scalefree_permuted": (scalefree[0], (np.arange(n), rng.permutation(n))), "mesh": (mesh, mesh)}


KERNELS = ("column_spa_csc", "column_spa_dcc", "column_heap", "outer_dcc")


def kernel_sweep(n: int, first, second, grids=(1, 4, 8, 16, 32)) -> dict:
    """Kernel seconds by p for one pair of factors, over all block pairs of each grid. Every kernel
    goes entry by entry in plain Python on lists, with the library's heap, so an interpreter's cost
    falls on all alike. Turning B's blocks, once each, is in ``outer_dcc``; additions of blocks and
    the making of operands are in none. speedup is ``column_spa_csc`` over ``outer_dcc`` at that p."""
    import time as clock

    import numpy as np

    from hypermat.functions.semiring import PLUS_TIMES
    from hypermat.kernels.blocks import Compressed
    from hypermat.operators.blocked import run_kernel

    out = {}
    for q in grids:
        size = -(-n // q)

        def split(m):
            rows, cols = m
            key = rows // size * q + cols // size
            order = np.argsort(key, kind="stable")
            edge = np.searchsorted(key[order], np.arange(q * q + 1))
            cut = lambda x, i: (x[order[edge[i] : edge[i + 1]]] % size).astype(np.int64)
            held = {(i // q, i % q): (cut(rows, i), cut(cols, i)) for i in range(q * q) if edge[i] < edge[i + 1]}
            return {at: Compressed.of(c, r, np.ones(len(r)), size) for at, (r, c) in held.items()}

        left, right = split(first), split(second)
        seconds = dict.fromkeys(KERNELS, 0.0)
        rows = {}
        for at, block in right.items():
            began = clock.perf_counter()
            rows[at] = block.turned(size)
            seconds["outer_dcc"] += clock.perf_counter() - began
        for block in (*left.values(), *right.values(), *rows.values()):
            block.lists  # operands as lists, before any kernel is timed
        for (i, k), a in left.items():
            for j in range(q):
                if (k, j) in right:
                    for name in KERNELS:
                        seconds[name] += run_kernel(name, a, (rows if name.startswith("outer") else right)[k, j], PLUS_TIMES, size, size, size)[3].seconds
        out[str(q * q)] = {x: round(t, 3) for x, t in seconds.items()} | {"speedup": round(seconds["column_spa_csc"] / max(1e-9, seconds["outer_dcc"]), 2)}
    return out


def grid_sweep(spark, scale: int, grids=(1, 8, 32)) -> dict:
    """Seconds of all block products of each grid as one relational plan in generated code: the outer
    product and the walk over all columns of all blocks."""
    from hypermat import workloads
    from hypermat.operators import grid

    out = {}
    for family, kind in (("scalefree", "kronecker"), ("permuted", "kronecker_permuted"), ("random", "uniform"), ("mesh", "box")):
        a, b = workloads.operands(spark, SF_DIR, kind, scale)
        for q in grids:
            took = {}
            for method in grid.METHODS:
                began = time.perf_counter()
                grid.results(grid.run(a, b, q, method)).write.format("noop").mode("overwrite").save()
                took[method] = round(time.perf_counter() - began, 3)
            out.setdefault(family, {})[str(q * q)] = took | {"speedup": round(took["column_spa_csc"] / took["outer_dcc"], 2)}
    return out


def tensor_ratio(spark, runs: int = 3) -> float:
    """Seconds of the tensor contraction over those of the product, customer x order x part."""
    from hypermat import catalogue

    every = catalogue.queries()
    least = lambda name: min(run_query(every[name], spark) for _ in range(runs))
    return round(least("base_tensor") / least("outer_row_major"), 2)


def main() -> None:
    from hypermat import catalogue

    spark = session()
    spark.sparkContext.setLogLevel("ERROR")
    every = catalogue.queries()
    run_query(every["triplets_order_part"], spark)  # starts executors and compiles the scan
    secs = {}
    for name in HEADLINE:
        try:
            secs[name] = round(run_query(every[name], spark), 3)
        except Exception as error:  # a failing query is reported, the others still count
            secs[name] = None
            print(f"{name}: {str(error)[:200]}", flush=True, file=__import__("sys").stderr)
    n = int(os.environ.get("BENCH_KERNEL_N", 1 << 12))
    sweep = {name: kernel_sweep(n, *pair) for name, pair in generated(n).items()}
    relational = grid_sweep(spark, int(os.environ.get("BENCH_GRID_SCALE", 14)))
    print(json.dumps({"metric": "headline queries", "value": round(sum(x for x in secs.values() if x), 3), "unit": "sec", "queries": secs, "sf": SF_DIR.rsplit("sf", 1)[-1], "kernel_sweep": sweep, "grid_sweep": relational, "tensor_over_product": tensor_ratio(spark)}))


if __name__ == "__main__":
    main()
