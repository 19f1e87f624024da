"""Invariants, plan shapes, planner, generators, files, streams."""

import math

import pytest
from conftest import SF
from pyspark.sql import functions as F

from hypermat import catalogue, workloads
from hypermat.functions import semiring as S
from hypermat.functions import udf
from hypermat.matrix import from_triplets, literal
from hypermat.operators import algebra, baselines, blocked, formats, graph, grid
from hypermat.operators import product as P
from hypermat.plans import measures, planner
from hypermat.sources import files
from hypermat.sources import generators as gen
from hypermat.sources import tables
from hypermat.streaming import edges as stream


def plan(df):
    return df._jdf.queryExecution().toString()


def cells(m):
    return {(r["row"], r["col"]): r["val"] for r in m.df.collect()}


def test_relational_plans_stay_native(spark):
    op = tables.order_part(spark, SF)
    text = plan(P.product(op.transpose(), op).df)
    assert "partial_sum" in text and "Python" not in text and "Arrow" not in text and "CartesianProduct" not in text and "Range (" not in text
    h = plan(tables.order_part_month(spark, SF).df)
    assert "PushedFilters: [IsNotNull(o_orderdate)" in h and "ReadSchema" in h


def test_flops_do_not_depend_on_the_grid(spark):
    m = workloads.mesh_relabelled(spark, SF)
    m = m.with_df(P.cut(m.df, "t"))
    whole = measures.flops(m, m)
    for q in (1, 3, 4):
        per_block = blocked.block_times(m, m, q, "vector").agg(F.sum("products")).first()[0]
        assert int(per_block) == whole
    assert measures.block_stats(m, 4).agg(F.sum("nnz")).first()[0] == m.df.count()
    assert measures.flops_by_column(m, m).agg(F.sum("flops")).first()[0] == whole


def test_algebraic_identities(spark):
    a = gen.uniform_random(spark, 40, 3, 1)
    b = gen.uniform_random(spark, 40, 2, 2)
    ab = cells(P.product(a, b))
    assert cells(P.product(a, gen.identity(spark, 40))) == cells(a)
    assert cells(P.product(b.transpose(), a.transpose()).transpose()) == ab
    assert cells(a.transpose().transpose()) == cells(a)
    sums = {r["k"]: r["val"] for r in algebra.reduce_axis(a, "col").collect()}
    rows = {r["k"]: r["val"] for r in algebra.reduce_axis(b, "row").collect()}
    assert sum(ab.values()) == sum(sums[k] * rows.get(k, 0) for k in sums)
    assert algebra.same_bag(P.product(a, b), blocked.blocked(a, b, 3, "outer_both"))


def test_values_may_cancel_and_stay(spark):
    a = literal(spark, [(0, 0, 1), (0, 1, 1)], 1, 2)
    b = literal(spark, [(0, 0, 1), (1, 0, -1)], 2, 1)
    c = P.product(a, b)
    assert cells(c) == {(0, 0): 0} and cells(algebra.drop_zeros(c)) == {}
    assert cells(blocked.blocked(a, b, 2)) == {(0, 0): 0}


def test_empty_intersection_keeps_the_schema(spark):
    a, b = literal(spark, [(0, 0, 1)], 2, 3), literal(spark, [(2, 1, 1)], 3, 2)
    for c in (P.product(a, b), P.outer(a, b), P.column_heap(a, b), blocked.blocked(a, b, 2), P.salted_product(a, b)):
        assert c.df.columns == ["row", "col", "val"] and c.df.count() == 0


def test_non_commutative_semiring_keeps_operand_order(spark):
    a, b = literal(spark, [(0, 0, 7)], 1, 1, S.PLUS_FIRST), literal(spark, [(0, 0, 3)], 1, 1, S.PLUS_FIRST)
    for method in (P.product, P.column_spa, P.row_spa, P.column_heap, P.row_heap, P.outer_dcc):
        assert cells(method(a, b, S.PLUS_FIRST)) == {(0, 0): 7}
        assert cells(method(a, b, S.PLUS_SECOND)) == {(0, 0): 3}


def test_validation(spark):
    with pytest.raises(ValueError):
        literal(spark, [(0, 5, 1)], 2, 3).validate()
    twice = from_triplets(spark.createDataFrame([(0, 0, 1), (0, 0, 2)], "r bigint, c bigint, v bigint"), "r", "c", "v", 1, 1, combine=False)
    with pytest.raises(ValueError):
        twice.validate()
    with pytest.raises(ValueError):
        P.product(literal(spark, [(0, 0, 1)], 1, 1), literal(spark, [(0, 0, 1)], 2, 1))
    with pytest.raises(ValueError):
        baselines.scan_positions(gen.identity(spark, 5000), gen.identity(spark, 5000))


def test_huge_universe_costs_nothing(spark):
    a = literal(spark, [((1 << 40) - 1, 5, 2), (3, (1 << 40) - 2, 4)], 1 << 40, 1 << 40)
    b = literal(spark, [(5, 9, 3), ((1 << 40) - 2, 1, 5)], 1 << 40, 1 << 40)
    want = {((1 << 40) - 1, 9): 6, (3, 1): 20}
    assert cells(P.product(a, b)) == want and cells(P.outer_dcc(a, b)) == want
    assert formats.to_dcc(a).count() == 2


def test_salting_tiles_a_heavy_index(spark):
    heavy = spark.range(300).select(F.col("id").alias("row"), F.lit(0).cast("bigint").alias("col"), (F.col("id") % 5).alias("val"))
    a = from_triplets(heavy, "row", "col", "val", 300, 1, combine=False)
    assert algebra.same_bag(P.salted_product(a, a.transpose(), tile_products=1000), P.product(a, a.transpose()))


def test_salted_sums_are_not_shuffled_and_tiles_with_many_products_are_cut(spark):
    from hypermat.operators import tiles

    m = gen.uniform_random(spark, 256, 20, 1)
    a = m.with_df(m.df.unionByName(spark.range(200).selectExpr("id as row", "300L as col", "1L as val")), ncols=301)
    want = P.product(a, a.transpose())
    found = P.salted_product(a, a.transpose(), tile_products=50)
    plan = found.df._jdf.queryExecution().optimizedPlan().toString()
    assert "Aggregate" not in plan and algebra.same_bag(found, want)
    cells, _ = tiles._salted_tiles(a, a.transpose(), 1 << 20, 10_000)
    assert cells.select("tile").distinct().count() >= 8
    for most, entries in ((10_000, 1 << 20), (2_000, 2_000)):
        assert algebra.same_bag(tiles.salted(a, a.transpose(), tile_products=50, entries=entries, most=most), want)


def test_salted_product_of_sums_beyond_64_bits_raises(spark):
    a = literal(spark, [(0, 0, 1 << 62), (0, 1, 1 << 62)], 1, 2)
    b = literal(spark, [(0, 0, 1), (1, 0, 1)], 2, 1)
    with pytest.raises(Exception):
        P.salted_product(a, b).df.collect()
    assert cells(P.salted_product(a, b, S.MIN_PLUS)) == {(0, 0): (1 << 62) + 1}


def test_salted_product_of_a_semiring_given_by_sql(spark):
    ring = S.user_semiring("max_times", "a_val * b_val", "max(val)", 0, 1, commutative=True)
    a = literal(spark, [(0, 0, 2), (0, 1, 3), (1, 1, 5)], 2, 2)
    assert algebra.same_bag(P.salted_product(a, a.transpose(), ring, tile_products=1), P.product(a, a.transpose(), ring))


def test_closed_forms_and_wall():
    assert measures.wall_p(2**23, 2**26, 2**27) == 256
    assert math.isclose(measures.efficiency(100, 200, 300, 4), 600 / 700)
    assert measures.storage_words(4, 3, 4, 9)["csc"] == 18
    # degree 8: blocks turn hypersparse beyond p = 64
    assert [8 / math.sqrt(p) < 1 for p in (16, 64, 256)] == [False, False, True]


def family(degree: int, b_degree: int | None = None) -> dict:
    """Statistics of two matrices of 2**23 rows with so many entries a column."""
    n, d = 1 << 23, degree if b_degree is None else b_degree
    return {"m": n, "k": n, "n": n, "nnz_a": degree * n, "nnz_b": d * n, "nzc_a": n, "nzr_b": n, "nzc_b": n, "ni": n, "flops": degree * d * n, "column_bound": degree * d * n * max(1.0, math.log2(d)), "longest_a": 100, "longest_b": 100}


def test_chooser_follows_the_reported_crossovers():
    """Degree 8: columns below p = 16, the outer product from there; degree 7: columns at small p, the
    outer product beyond 64; a permutation: always the outer product."""
    trace = lambda s: {q * q: planner.choose_kernel(s, q) for q in (1, 2, 4, 8, 16, 32)}
    assert trace(family(8)) == {1: "column_heap", 4: "column_heap", 16: "outer_dcc", 64: "outer_dcc", 256: "outer_dcc", 1024: "outer_dcc"}
    random = trace(family(7))
    assert random[1] == random[4] == "column_heap" and {random[p] for p in (64, 256, 1024)} == {"outer_dcc"}
    assert set(trace(family(8, 1)).values()) == {"outer_dcc"}
    full = {"m": 100, "k": 100, "n": 100, "nnz_a": 3000, "nnz_b": 3000, "nzc_a": 100, "nzr_b": 100, "nzc_b": 100, "ni": 100, "flops": 90_000, "column_bound": 5e5}
    assert planner.choose_kernel(full, 1) == "column_spa_dcc"


def test_grid_has_no_limit_and_heeds_skew():
    s = family(8)
    assert planner.choose_grid(s | {"nnz_a": 1 << 50, "nnz_b": 1 << 50, "m": 1 << 44, "k": 1 << 44, "n": 1 << 44, "flops": 1 << 52}) > 1024
    assert planner.choose_grid(s | {"longest_a": 1 << 23}) >= 8 and planner.choose_grid(s) > 1


def test_fullest_block_decides_the_grid(spark):
    heavy = spark.range(4000).select((F.col("id") % 50).alias("row"), F.floor(F.col("id") / 50).alias("col"), F.lit(1).cast("bigint").alias("val"))
    m = from_triplets(heavy, "row", "col", "val", 1600, 1600, combine=False)  # all in one corner
    stats = measures.product_stats(m, m)
    q = planner.fitting_grid(m, m, stats, 24 * 500)
    assert q > planner.choose_grid(stats, 24 * 500)
    assert measures.block_stats(m, q).agg(F.max("nnz")).first()[0] <= 500


def test_calibration_tells_sorting_from_accumulating():
    units = planner.calibrate()
    assert set(units) == set(blocked.UNITS) and all(v > 0 for v in units.values())
    for u in (units, blocked.UNITS):
        assert blocked.cheaper_kernel(10, 4_000_000, S.PLUS_TIMES, u) == "vector"
        assert blocked.cheaper_kernel(20_000_000, 10_000, S.PLUS_TIMES, u) == "accumulate"
    odd = S.user_semiring("odd", "a_val * b_val", "sum(val)", 0, 1, np_plus=lambda a, b: a)
    assert blocked.cheaper_kernel(20_000_000, 10_000, odd) == "vector"


def test_every_plan_of_the_planner_gives_the_same_product(spark):
    a, b = gen.uniform_random(spark, 60, 4, 1), gen.uniform_random(spark, 60, 3, 2)
    want = cells(P.product(a, b))
    for plan_name in ("broadcast", "salted", "blocked", "relational"):
        assert cells(planner.multiply(a, b, plan=plan_name)) == want, plan_name
    assert cells(P.sorted_product(a, b, order="col")) == want == cells(udf.cogrouped_product(a, b, 3))


def test_baselines_walk_what_is_empty(spark):
    """Left joins from the range of all columns (inner indices, positions) stay in the optimized plan."""
    a = literal(spark, [(0, 1, 2), (3, 4, 5)], 50, 60)
    b = literal(spark, [(1, 7, 3), (4, 9, 1)], 60, 70)
    for method in (baselines.column_spa, baselines.row_spa, baselines.outer_naive, baselines.scan_positions):
        text = method(a, b).df._jdf.queryExecution().optimizedPlan().toString()
        assert "Range (" in text and text.count("LeftOuter") == 2 and "Inner" not in text, method
        assert cells(method(a, b)) == {(0, 7): 6, (3, 9): 5}
    walked = grid.columns(a, b, 2)
    assert walked.where("products = 0").count() == 2 * 2 * 70 - 2
    assert grid.results(walked).count() == 2


def test_masked_products_shuffle_sums(spark):
    a = gen.uniform_random(spark, 80, 4, 1)
    mask = gen.uniform_random(spark, 80, 2, 3)
    full, want = cells(P.product(a, a)), set(cells(mask))
    assert cells(P.masked_product(a, a, mask)) == {k: v for k, v in full.items() if k in want}
    assert cells(P.masked_product(a, a, mask, complement=True)) == {k: v for k, v in full.items() if k not in want}


def test_graph_rounds_have_no_limit(spark):
    """Chains longer than any number of rounds that was ever fixed."""
    n = 70
    chain = literal(spark, [(i, i + 1, 1) for i in range(n)], n + 1, n + 1)
    assert graph.reachability(chain).df.count() == n * (n + 1) // 2
    paths = graph.shortest_paths(chain, 5)
    assert cells(paths) == {(i, j): j - i for i in range(n) for j in range(i + 1, min(n, i + 5) + 1)}
    turns = spark.range(100).select(F.lit(1).alias("k"), F.col("id").alias("at"), F.lit("x").alias("s"))
    found = graph.recognise(turns, {"x": "X"}, [("S", "X", "S"), ("S", "X", "X")], "k", "at", "s")
    assert found.where("nonterminal = 'S'").agg(F.max(F.col("end") - F.col("start"))).first()[0] == 100


def test_power_iteration_settles_and_keeps_the_whole(spark):
    m = literal(spark, [(0, 1, 1.0), (1, 0, 1.0), (1, 2, 1.0), (3, 0, 2.0)], 5, 5, S.PLUS_TIMES_DOUBLE)
    found = {r["k"]: r["val"] for r in graph.power_iteration(m).collect()}
    assert math.isclose(sum(found.values()), 1.0, rel_tol=1e-9)
    out = {0: {1: 1.0}, 1: {0: 0.5, 2: 0.5}, 3: {0: 1.0}}
    for k in range(5):  # a fixed point, with the weight of vertices without edges spread
        stuck = sum(found[i] for i in range(5) if i not in out)
        assert math.isclose(found[k], 0.15 / 5 + 0.85 * (stuck / 5 + sum(found[i] * w.get(k, 0) for i, w in out.items())), abs_tol=1e-8)


def test_long_lines_are_cut_into_segments(spark, monkeypatch):
    monkeypatch.setattr(P, "SEGMENT_BITS", 3)
    a = literal(spark, [(i, 0, i + 1) for i in range(40)] + [(5, 2, 7)], 64, 3)
    lists = P.column_form(a)
    assert lists.agg(F.max(F.size("entries"))).first()[0] == 8 and lists.count() == 6
    placed = formats.to_dcc(a).collect()
    assert {(r["jc"], r["ordinal"]) for r in placed} == {(0, 0), (2, 1)} and sorted(r["cp"] for r in placed) == [0, 8, 16, 24, 32, 40]
    b = literal(spark, [(0, 1, 2), (2, 1, 1), (2, 0, 3)], 3, 2)
    want = cells(P.product(a, b))
    assert cells(P.column_heap(a, b)) == cells(P.outer_dcc(a, b)) == cells(P.column_spa(a, b)) == want
    back = formats.entries_of(formats.to_csr(a), "line")
    assert {(r["line"], r["ir"]): r["num"] for r in back.collect()} == cells(a)


def test_lenient_triplets(spark):
    raw = spark.createDataFrame([("1", "2", "3"), ("x", "2", "3"), ("1", "2", None), ("1", "2", "4")], "r string, c string, v string")
    assert cells(from_triplets(raw, "r", "c", "v", 5, 5, lenient=True)) == {(1, 2): 7}


def test_scratch_asks_for_a_shared_folder_on_a_cluster():
    from types import SimpleNamespace

    from hypermat import scratch

    conf = SimpleNamespace(get=lambda *_: None)
    with pytest.raises(ValueError):
        scratch.shared_root(SimpleNamespace(sparkContext=SimpleNamespace(getConf=lambda: conf, master="spark://host:7077"), conf=conf))


def test_generators(spark):
    k = gen.kronecker(spark, 6, 4)
    assert k.validate().df.count() > 50
    assert measures.degree(k, "row").agg(F.max("n")).first()[0] > 3 * measures.degree(k, "row").agg(F.avg("n")).first()[0]
    p = gen.permutation(spark, 50).validate()
    assert p.df.select("row").distinct().count() == p.df.select("col").distinct().count() == 50
    assert gen.band(spark, 10, 1).df.count() == 28
    assert gen.mesh3d(spark, 5, 5, 8).df.count() == 200 + 2 * (4 * 40 + 4 * 40 + 7 * 25)


def test_files_round_trip(spark, tmp_path):
    m = gen.uniform_random(spark, 30, 3)
    want = cells(m)
    files.save(m, f"file://{tmp_path}/p")
    assert cells(files.open_saved(spark, f"file://{tmp_path}/p", 30, 30)) == want
    files.save(m, f"file://{tmp_path}/o", "row", form="orc")
    assert cells(files.open_saved(spark, f"file://{tmp_path}/o", 30, 30, form="orc")) == want
    files.write_coordinate_text(m, f"file://{tmp_path}/t")
    assert cells(files.read_coordinate_text(spark, f"file://{tmp_path}/t")) == want
    (tmp_path / "one.mtx").write_text("% made by hand\n3 4 2\n1 1 5\n3 4 2\n")
    single = files.read_coordinate_text(spark, f"file://{tmp_path}/one.mtx")
    assert single.shape == (3, 4) and cells(single) == {(0, 0): 5, (2, 3): 2}
    m.df.write.csv(f"file://{tmp_path}/c")
    assert cells(files.read_triplets(spark, f"file://{tmp_path}/c", "csv", 30, 30)) == want
    (tmp_path / "j").mkdir()
    (tmp_path / "j" / "x.json").write_text('{"row":1,"col":2,"val":3}\nbroken\n')
    assert cells(files.read_triplets(spark, f"file://{tmp_path}/j", "json", 5, 5, mode="PERMISSIVE")) == {(1, 2): 3}
    files.save_stats(m, f"file://{tmp_path}/s")
    assert files.load_stats(spark, f"file://{tmp_path}/s")["nnz"] == len(want)
    files.save_blocks(m, f"file://{tmp_path}/b", 3)
    assert spark.read.parquet(f"file://{tmp_path}/b").count() <= 9


def test_udf_surface(spark):
    m = gen.uniform_random(spark, 12, 2)
    summed = udf.grouped_sum(m.df.unionByName(m.df), lambda s: int(s.sum()), "bigint")
    assert {(r["row"], r["col"]): r["val"] for r in summed.collect()} == {k: 2 * v for k, v in cells(m).items()}
    udf.register(spark, m, "t")
    assert spark.sql("SELECT * FROM explode_line(4, array(1L, 2L), array(5L, 6L))").count() == 2
    assert udf.block_kernel("vector", S.PLUS_TIMES)(m, m, 2).where("row is not null").count() > 0


def test_stream_state_equals_batch_and_late_rows_are_counted(spark, tmp_path):
    events = tables.load(spark, SF, "events")
    cut = [r["ts"] for r in events.approxQuantile and events.selectExpr("percentile_approx(unix_micros(cast(ts as timestamp)), array(0.5)) as q").selectExpr("timestamp_micros(q[0]) as ts").collect()][0]
    path = f"file://{tmp_path}/events"
    first, second = events.where(F.col("ts").cast("timestamp") <= F.lit(cut)), events.where(F.col("ts").cast("timestamp") > F.lit(cut))
    first.coalesce(1).write.parquet(path)
    late = first.limit(5).withColumn("event_id", F.col("event_id") + 10_000_000).withColumn("ts", F.expr("ts - interval 20 days"))
    second.unionByName(late).coalesce(1).write.mode("append").parquet(path)
    source = stream.keyed(stream.edges(spark, path))
    b = literal(spark, [(i, i % 3, 1) for i in range(100)], 100, 3)
    entries = source.select(F.col("user_id").alias("row"), F.col("k").alias("col"), F.lit(1).cast("bigint").alias("val"), "ts")
    sink = stream.Upsert(f"file://{tmp_path}/sum")
    parts = entries.select("row", "col", "val")
    query = parts.writeStream.foreachBatch(sink).trigger(availableNow=True).option("checkpointLocation", f"file://{tmp_path}/c").start()
    query.awaitTermination()
    kept = {(r["row"], r["col"]): r["val"] for r in sink.latest(spark, 0).collect()}
    keyed = stream.keyed(events.unionByName(late))
    want = {(r["user_id"], r["k"]): r["count"] for r in keyed.groupBy("user_id", "k").count().collect()}
    assert kept == want
    run = stream.run_to_memory(stream.delta_product(entries, b), "t_delta")
    assert sum(r["val"] for r in run.collect()) == keyed.where("k < 100").count()
    assert stream.run_to_memory(stream.dedup(source).groupBy("event_type").count(), "t_dedup").count() > 0
    assert stream.run_to_memory(stream.window_adjacency(source, "1 hour", "15 minutes"), "t_slide").count() > 0
    assert stream.run_to_memory(stream.window_adjacency(source, "", gap="30 minutes"), "t_session").count() > 0


def test_update_by_delta(spark):
    a, d, b = gen.uniform_random(spark, 20, 2, 1), gen.uniform_random(spark, 20, 1, 5), gen.uniform_random(spark, 20, 2, 3)
    whole = P.product(algebra.add(a, d), b)
    assert algebra.same_bag(stream.batch_delta(a, d, b, P.product(a, b)), whole)


def test_mesh_is_a_box_at_every_part_count(spark, tmp_path):
    from hypermat.sources import tables

    assert [tables.mesh_box(n) for n in (200, 2000, 20000)] == [(5, 5, 8), (10, 10, 20), (20, 25, 40)]
    assert all(max(b) <= 2 * min(b) and n <= b[0] * b[1] * b[2] <= 1.6 * n for n in range(3, 3000) for b in [tables.mesh_box(n)])
    spark.range(211).select(F.col("id").alias("p_partkey")).write.parquet(f"{tmp_path}/part.parquet")
    m = tables.mesh(spark, str(tmp_path))
    found = {(r["row"], r["col"]) for r in m.df.collect()}
    x, y, _ = tables.mesh_box(211)
    place = lambda i: (i % x, i // x % y, i // (x * y))
    assert m.nrows == m.ncols == 211
    assert found == {(a, b) for a in range(211) for b in range(211) if sum(abs(s - t) for s, t in zip(place(a), place(b))) <= 1}


def test_blocks_do_not_grow_with_the_matrices(spark):
    """Tiles of 200 entries and slices of 500 products give the whole product; no block is gathered
    into one row, and sums are not shuffled."""
    from hypermat.operators import tiles

    op, ps = tables.order_part(spark, SF), tables.part_supplier(spark, SF)
    for kernel in ("vector", "column_heap", "column_spa_csc", "dense"):
        assert algebra.same_bag(tiles.tiled(op, ps, 2, kernel, entries=200, products=500), P.product(op, ps)), kernel
    for c in (blocked.blocked(op, ps, 1), P.column_heap(op, ps), P.row_heap(op, ps)):
        assert "collect_list" not in plan(c.df) and "HashAggregate" not in plan(c.df)


def test_lines_longer_than_a_tile_are_cut(spark):
    from hypermat.operators import tiles

    wide = spark.range(500).select(F.lit(0).cast("bigint").alias("row"), F.col("id").alias("col"), (F.col("id") % 5 - 2).alias("val"))
    a = from_triplets(wide, "row", "col", "val", 1, 500, combine=False)
    assert cells(tiles.tiled(a, a.transpose(), entries=40)) == {(0, 0): sum((i % 5 - 2) ** 2 for i in range(500))}


def test_stream_results_stay_off_the_driver(spark):
    """What a stream gives is read from files; the memory sink holds it on the driver."""
    found = catalogue.queries()["stream_tumbling"](spark, SF)
    assert "MemoryPlan" not in plan(found) and "parquet" in plan(found).lower() and found.count() > 0


def test_stream_pairs_meet_in_buckets(spark):
    """The join of two streams has time in its key."""
    events = stream.keyed(spark.readStream.schema(tables.load(spark, SF, "events").schema).option("pathGlobFilter", "events.parquet").parquet(SF).withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", "10 minutes"))
    entries = events.select(F.col("user_id").alias("row"), F.col("k").alias("col"), F.lit(1).cast("bigint").alias("val"), "ts")
    turned = entries.select(F.col("col").alias("row"), F.col("row").alias("col"), "val", "ts")
    assert "bucket" in stream.pair_product(entries, turned, "5 minutes")._jdf.queryExecution().analyzed().toString()


def test_embedding_products_do_not_shuffle_their_sums(spark):
    for name in ("embedding_sparse_product", "block_valued_product"):
        assert "HashAggregate" not in plan(catalogue.queries()[name](spark, SF)), name


def test_interval_edges_by_user_groups(spark):
    """Counted by pairs of user groups: the same rows, ties in time and events without an id included."""
    events = tables.load(spark, SF, "events")
    odd = events.limit(40).withColumn("ts", F.lit("2024-01-05 00:00:00").cast("timestamp_ntz"))
    odd = odd.withColumn("event_id", F.when(F.col("event_id") % 5 > 0, F.col("event_id"))).withColumn("user_id", F.when(F.col("user_id") % 7 > 0, F.col("user_id")))
    both = events.unionByName(odd)
    by_tiles, by_join = (algebra.interval_edges(both, 60, tiles=x) for x in (True, False))
    assert by_join.count() > 0 and by_tiles.exceptAll(by_join).count() == 0 and by_join.exceptAll(by_tiles).count() == 0
    assert "HashAggregate" not in plan(by_tiles) and "Join" not in plan(by_tiles)


@pytest.mark.parametrize("name", ["salted_product", "base_heavy_light", "blocked_q1", "chosen_grid", "blocked_q4", "blocked_q8", "blocked_auto", "blocked_vector", "blocked_accumulate", "blocked_column_heap", "column_heap", "row_heap", "blocked_outer_dcc", "base_ordered_spa", "blocked_column_spa_dcc", "blocked_column_spa_csc", "blocked_row_spa_csr", "blocked_outer_both"])
def test_entries_are_shuffled_once_however_many_tiles_they_meet(spark, name, monkeypatch):
    """Tiles are pairs of packed ranges: what is shuffled are the ranges, not copies for each tile."""
    from hypermat.operators import tiles

    monkeypatch.setattr(tiles, "ENTRIES", 2_500)
    found = catalogue.queries()[name](spark, SF)._jdf.queryExecution()
    text = found.executedPlan().toString()
    assert "CartesianProduct" in text and "Generate" not in text and found.optimizedPlan().toString().count("Join") == 1


def test_packed_entries_come_back(spark):
    import numpy as np

    from hypermat.operators import tiles

    low, high = -(1 << 63), (1 << 63) - 1
    for x in (np.array([low, high, 0]), np.array([low, -5, high]), np.arange(300) * 7, np.zeros(0, np.int64), np.array([True, False]), np.array([0.5, -1e300]), np.array([1 << 70, None], object)):
        (back,) = tiles._unpack(tiles._pack([x]))
        assert back.dtype == x.dtype and back.tolist() == x.tolist()
    m = gen.uniform_random(spark, 256, 20, 1)
    want = sorted(map(tuple, m.df.select("row", "col", "val").collect()))
    for left, salts in ((True, None), (False, np.array([1, 3, 1, 2]))):
        rows = tiles._ranges(m, left, 4, 2, salts).collect()
        cells = [tuple(e) for r in rows for e in zip(*(c.tolist() for c in tiles._unpack(r["entries"])))]
        assert len(rows) > 4 and sorted((x, k, v) if left else (k, x, v) for k, x, v in cells) == want


def test_heavy_and_light_products_meet_in_a_task(spark):
    """Neither part is shuffled, whichever inner indices are heavy; positions whose sum is zero stay."""
    m = gen.uniform_random(spark, 128, 6, 3)
    a = m.with_df(m.df.withColumn("val", F.col("val") * F.when(F.col("col") % 3 == 0, 0).otherwise(F.col("row") % 5 - 2)))
    for threshold in (0, 30, 40, 10_000):
        found = baselines.heavy_light(a, a.transpose(), threshold)
        assert "HashAggregate" not in plan(found.df) and algebra.same_bag(found, P.product(a, a.transpose())), threshold
