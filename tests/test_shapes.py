"""Figures and shapes that the experiments report, on the tables at sf0.01."""

import pytest
from conftest import SF
from pyspark.sql import functions as F

from hypermat import workloads
from hypermat.functions import semiring as S
from hypermat.operators import blocked, formats
from hypermat.operators import product as P
from hypermat.plans import measures
from hypermat.scratch import cut
from hypermat.sources import tables

SMALL = SF.replace("sf0.001", "sf0.01")


@pytest.fixture(scope="module")
def mesh(spark):
    m = workloads.mesh_relabelled(spark, SMALL)
    return m.with_df(cut(m.df, "mesh"))


def test_products_of_the_order_tables(spark):
    op, ps, co = tables.order_part(spark, SMALL), tables.part_supplier(spark, SMALL), tables.customer_order(spark, SMALL)
    for a, b, ni, flops in ((co, op, 14_743, 59_945), (op, ps, 2_000, 1_593_067), (op.transpose(), op, 14_743, 298_423), (op, op.transpose(), 2_000, 1_854_785)):
        found = measures.pair_stats(a, b).first()
        assert (found["ni"], found["flops"]) == (ni, flops)
    assert P.product(op.transpose(), op).df.count() == 233_458


def test_mesh_hypersparsity_and_imbalance(spark, mesh):
    assert measures.flops(mesh, mesh) == 85_320 and P.product(mesh, mesh).df.count() == 43_160
    found = {r["p"]: (r["blocks"], r["hypersparse"], r["held_columns"]) for r in measures.hypersparsity(mesh, [1, 2, 4, 8, 16, 32]).collect()}
    assert found == {1: (1, 0, 2000), 4: (4, 0, 3942), 16: (16, 0, 6731), 64: (64, 56, 9178), 256: (256, 240, 10_920), 1024: (1024, 992, 11_897)}
    mean = {r["class"]: round(r["flops"] / r["pairs"], 1) for r in measures.imbalance(mesh, mesh, 8).collect()}
    assert mean == {"both": 862.5, "one": 271.7, "none": 122.4}


def test_plain_columns_are_walked_by_dimension_and_compressed_ones_by_content(spark, mesh):
    n = mesh.nrows
    walked = {}
    for q in (1, 4, 8):
        for kernel in ("column_spa_csc", "column_spa_dcc", "vector"):
            row = blocked.block_times(mesh, mesh, q, kernel).agg(F.sum("visited").alias("v"), F.sum("products").alias("p"), F.count("*").alias("pairs")).first()
            walked[kernel, q] = row["v"]
            assert row["p"] == 85_320
            if kernel == "column_spa_csc":
                assert row["v"] == row["pairs"] * n / q  # n q for a full grid
    assert walked["column_spa_csc", 8] == n * 64  # q cubed block products of n / q columns
    assert walked["column_spa_dcc", 8] < walked["column_spa_csc", 8]


def test_diagonal_blocks_stay_dense_enough_under_relabelling(spark, mesh):
    dense = measures.block_stats(mesh, 16).where(F.col("nnz") >= mesh.ncols / 16)
    assert dense.where("bi = bj").count() == dense.count() == 16


def test_storage_of_plain_blocks_grows_with_the_grid(spark, mesh):
    words = {r["p"]: (r["pointer_words"], r["dcc_words"]) for r in measures.storage_by_format(mesh, [1, 32]).collect()}
    assert words[1][0] == 2001 and words[1024][0] == 65_024
    assert words[1024][1] < words[1][1] * 2


def test_outer_counters_respect_the_bound(spark, mesh):
    rows = blocked.block_times(mesh, mesh, 4, "outer_dcc", S.PLUS_TIMES, counted=True).collect()
    assert all(r["inserts"] == r["pops"] == r["products"] for r in rows)


def test_kernel_counters_scale_as_reported(spark):
    """Over the grids the plain column kernel walks and sets n q times as much per block row, the outer
    kernel's counters follow the entries; at p = 1024 the first is far over the second."""
    found = {(r["kernel"], r["p"]): r for r in workloads.sweep(spark, SMALL, "uniform", (1, 4, 32), ("column_spa_csc", "outer_dcc"), scale=9).collect()}
    work = lambda kernel, p: found[kernel, p]["products"] + found[kernel, p]["visited"] + found[kernel, p]["initialised"]
    assert found["column_spa_csc", 1024]["products"] == found["column_spa_csc", 1]["products"] == found["outer_dcc", 1024]["products"]
    assert work("column_spa_csc", 1024) > 5 * work("outer_dcc", 1024) and work("column_spa_csc", 1) < 2 * work("outer_dcc", 1)
    assert work("outer_dcc", 1024) < 2 * work("outer_dcc", 1)


def test_relabelling_keeps_the_matrix(spark):
    m = tables.mesh(spark, SF)
    places = cut(tables.permutation(spark.range(m.nrows).withColumnRenamed("id", "k"), "k"), "places")
    back = formats.relabel(formats.relabel(m, places), formats.inverse(places))
    assert back.df.exceptAll(m.df).count() == 0 and m.df.exceptAll(back.df).count() == 0


def test_replayed_counters_are_those_of_the_kernels(spark):
    """Every counter of every kernel, over whole blocks and a grid with empty blocks; no heap holds keys or runs as a
    kernel, and none of the blocks is gathered in a row."""
    from hypermat.operators import counters

    for workload, scale, grids in (("uniform", 5, (1, 3)), ("kronecker_permuted", 5, (1, 4))):
        a, b = workloads.operands(spark, SF, workload, scale)
        for q in grids:
            found = counters.block_counters(a, b, q, workloads.KERNELS)
            assert "collect_list" not in found._jdf.queryExecution().optimizedPlan().toString()
            wanted = blocked.block_times(a, b, q, workloads.KERNELS, S.PLUS_TIMES, counted=True)
            rows = lambda df: sorted(tuple(r) for r in df.drop("seconds", "transposing").collect())
            assert rows(found) == rows(wanted)
