"""Every query of the library's own catalogue against its SQL at sf0.001."""

import pytest
from conftest import SF, same_rows

from hypermat import catalogue

@pytest.mark.parametrize("name", sorted(catalogue.oracle_sql()))
def test_query_equals_sql(spark, duck, name):
    found = catalogue.queries()[name](spark, SF).toPandas()
    same_rows(found, duck.sql(catalogue.oracle_sql()[name]).df())


def test_flagship_and_entry(spark):
    import __spark_entry__ as entry

    assert entry.entry(spark).count() > 0
    assert set(entry.oracle_sql()) <= set(entry.queries())
    assert set(catalogue.queries()) <= set(entry.queries())


def test_chooser_trace_has_every_grid(spark):
    rows = catalogue.chooser_trace(spark, SF).collect()
    assert {r["p"] for r in rows} == {1, 4, 16, 64, 256, 1024}


def test_cost_model_and_workspace(spark):
    assert {r["kernel"] for r in catalogue.cost_model_by_kernel(spark, SF).collect()} >= {"outer_dcc", "column_heap", "column_spa_dcc", "column_spa_csc"}
    assert catalogue.kernel_workspace(spark, SF).count() == 4


def test_maximal_matching_is_valid_and_maximal(spark):
    from hypermat.sources import tables

    edges = {(r["row"], r["col"]) for r in tables.order_part(spark, SF).df.collect()}
    chosen = {(r["row"], r["col"]) for r in catalogue.maximal_matching(spark, SF).collect()}
    rows, cols = {r for r, _ in chosen}, {c for _, c in chosen}
    assert chosen <= edges and len(rows) == len(chosen) == len(cols)
    assert all(r in rows or c in cols for r, c in edges)


def test_worked_example_nine(spark):
    found = {(r["row"], r["col"]) for r in catalogue.worked_example_nine(spark, SF).collect()}
    assert found == {(3, 2), (3, 4), (3, 5), (5, 2), (5, 8), (7, 2), (7, 8)}


@pytest.mark.parametrize("name, table", [("triplets_mesh", "part"), ("worked_example_four", "lineitem"), ("worked_example_nine", "lineitem")])
def test_examples_and_mesh_read_their_table(spark, name, table, monkeypatch):
    from hypermat.sources import tables

    asked = []
    load = tables.load
    monkeypatch.setattr(tables, "load", lambda spark, folder, name: asked.append(name) or load(spark, folder, name).limit(1000))
    found = catalogue.queries()[name](spark, SF)
    assert found.count() > 0 and set(asked) == {table} and "Range (" not in found._jdf.queryExecution().toString()


def test_block_valued_product_of_all_embeddings(spark):
    from hypermat.sources import tables

    blocks = {r["vec_id"] // 4 for r in tables.load(spark, SF, "embeddings").select("vec_id").collect()}
    found = {(r["row"], r["col"]) for r in catalogue.queries()["block_valued_product"](spark, SF).collect()}
    assert len(blocks) > 16 and {a for a, _ in found} == blocks == {b for _, b in found}


def test_product_variants_meet_the_whole_table(spark):
    from hypermat.sources import tables

    orders = {r["row"] for r in tables.order_part(spark, SF).df.select("row").distinct().collect()}
    assert {r["row"] for r in catalogue.queries()["blocked_q4"](spark, SF).select("row").distinct().collect()} == orders
