"""Query catalogue: every method, variant, baseline, measure and workload over the given tables,
with the SQL that states the same rows where SQL can."""

from __future__ import annotations

import math

from pyspark.sql import functions as F
from pyspark.sql import types as T

from hypermat import oracles as O
from hypermat import workloads
from hypermat.functions import semiring as S
from hypermat.functions import udf
from hypermat.matrix import SparseMatrix, from_triplets
from hypermat.operators import algebra, baselines, blocked, formats, graph, grid, tiles
from hypermat.operators import product as P
from hypermat.plans import measures, planner
from hypermat.scratch import cut
from hypermat.sources import tables as tab
from hypermat.streaming import edges as stream

_QUERIES, _SQL = {}, {}


def _query(sql: str | None = None):
    def add(fn):
        _QUERIES[fn.__name__] = fn
        if sql:
            _SQL[fn.__name__] = sql
        return fn

    return add


def _register(name: str, fn, sql: str | None = None):
    fn.__name__ = name
    return _query(sql)(fn)


def flagship(spark, d):
    """Parts bought together: transpose of order x part times itself."""
    op = tab.order_part(spark, d)
    return P.product(op.transpose(), op).df


# --- storage forms -------------------------------------------------------------------------

_BUILDERS = {
    "triplets_order_part": ("OP", tab.order_part), "triplets_part_supplier": ("PS", tab.part_supplier), "triplets_customer_order": ("CO", tab.customer_order),
    "triplets_supplier_nation": ("SN", tab.supplier_nation), "triplets_nation_region": ("NR", tab.nation_region), "triplets_order_month": ("H", tab.order_part_month),
    "triplets_user_next": ("UU", tab.user_next), "triplets_user_key": ("UK", tab.user_key), "triplets_doc_token": ("DW", tab.doc_token), "triplets_item_token": ("BW", tab.item_token),
    "triplets_page_path": ("PL", tab.page_path), "triplets_mesh": ("MESH", tab.mesh), "triplets_mesh_relabelled": ("MESHP", workloads.mesh_relabelled), "triplets_quality": ("QL", tab.quality_diagonal),
}
for _name, (_key, _build) in _BUILDERS.items():
    _register(_name, lambda spark, d, build=_build: build(spark, d).df, O.cells(_key))


def _pointer_sql(axis: str, extent: str) -> str:
    return f"WITH s AS ({O.sizes('H', axis)}), e AS (SELECT range AS line FROM range({extent} + 1)) SELECT line, coalesce(sum(n) OVER (ORDER BY line ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS ptr FROM e LEFT JOIN s ON e.line = s.k"


_PARTS, _ORDERS = "(SELECT max(p_partkey) + 1 FROM part)", "(SELECT max(o_orderkey) + 1 FROM orders)"


@_query(_pointer_sql("col", _PARTS))
def csc_pointers(spark, d):
    return formats.pointers(tab.order_part_month(spark, d), "col")


@_query(_pointer_sql("row", _ORDERS))
def csr_pointers(spark, d):
    return formats.pointers(tab.order_part_month(spark, d), "row")


@_query(f"SELECT range AS line, coalesce(n, 0)::BIGINT AS n FROM range({_PARTS}) LEFT JOIN ({O.sizes('H', 'col')}) ON range = k")
def pointer_differences(spark, d):
    return formats.pointer_diff(formats.pointers(tab.order_part_month(spark, d), "col"))


_LINES = "SELECT k AS jc, row_number() OVER (ORDER BY k) - 1 AS ordinal, coalesce(sum(n) OVER (ORDER BY k ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS cp, n AS size FROM ({s})"


def _lines(df):
    return df.groupBy("jc", "ordinal").agg(F.min("cp").alias("cp"), F.sum(F.size("entries")).cast("bigint").alias("size"))


@_query(_LINES.format(s=O.sizes("H", "col")))
def dcc_columns(spark, d):
    return _lines(formats.to_dcc(tab.order_part_month(spark, d)))


@_query(_LINES.format(s=O.sizes("H", "row")))
def dcr_rows(spark, d):
    return _lines(formats.to_dcr(tab.order_part_month(spark, d)))


@_query("SELECT jc, ordinal, cp FROM (" + _LINES.format(s=O.sizes("H", "col")) + ")")
def dcc_from_pointers(spark, d):
    return formats.csc_to_dcc(formats.pointers(tab.order_part_month(spark, d), "col"))


@_query(O.cells("H"))
def dcc_round_trip(spark, d):
    return udf.explode_lines(formats.to_dcc(tab.order_part_month(spark, d)))


@_query(O.cells("H"))
def csc_entries(spark, d):
    found = formats.entries_of(formats.to_csc(tab.order_part_month(spark, d)), "line")
    return found.select(F.col("ir").alias("row"), F.col("line").alias("col"), F.col("num").alias("val"))


@_query(O.cells("H"))
def csr_entries(spark, d):
    found = formats.entries_of(formats.to_csr(tab.order_part_month(spark, d)), "line")
    return found.select(F.col("line").alias("row"), F.col("ir").alias("col"), F.col("num").alias("val"))


@_query(f"SELECT 'csc' AS form, * FROM ({_pointer_sql('col', _PARTS)}) UNION ALL SELECT 'csr', * FROM ({_pointer_sql('row', _ORDERS)})")
def both_plain_pointers(spark, d):
    """Columns and rows of a matrix at once in plain form: twice the storage."""
    m = tab.order_part_month(spark, d)
    m = m.with_df(cut(m.df, "month"))
    named = lambda axis, form: formats.pointers(m, axis).select(F.lit(form).alias("form"), "line", "ptr")
    return named("col", "csc").unionByName(named("row", "csr"))


@_query(f"WITH c AS ({O.product('CO', 'OP')}) " + _LINES.format(s='SELECT "row" AS k, count(*)::BIGINT AS n FROM c GROUP BY 1'))
def assembled_rows(spark, d):
    """Row form of a product, put together from its sorted runs."""
    c = P.outer(tab.customer_order(spark, d), tab.order_part(spark, d))
    return _lines(formats.assemble(c.df))


@_query(O.cells("OP"))
def merged_grid(spark, d):
    m = tab.order_part(spark, d)
    m = m.with_df(cut(m.df, "op"))
    return formats.merge2d(blocked.block_rows(m, 5, True), m, 5).df


@_query(f"SELECT \"row\" AS src, count(*)::BIGINT AS degree, string_agg(col::VARCHAR, ',' ORDER BY col) AS neighbours FROM ({O.matrix('UU')}) GROUP BY 1")
def adjacency_lists(spark, d):
    lists = baselines.adjacency_list(tab.user_next(spark, d))
    return lists.select("src", F.size("dst").cast("bigint").alias("degree"), F.array_join(F.col("dst").cast("array<string>"), ",").alias("neighbours"))


_CHUNK = f"SELECT ceil(({_PARTS} + 1)::DOUBLE / count(*))::BIGINT FROM h"


@_query(f"WITH h AS ({O.sizes('H', 'col')}), o AS (SELECT k, row_number() OVER (ORDER BY k) - 1 AS ordinal FROM h), c AS (SELECT ({_CHUNK}) AS chunk), e AS (SELECT range AS chunk FROM range((SELECT ceil({_PARTS}::DOUBLE / chunk)::BIGINT + 1 FROM c))) SELECT e.chunk, coalesce((SELECT min(ordinal) FROM o WHERE k >= e.chunk * (SELECT chunk FROM c)), (SELECT count(*) FROM h))::BIGINT AS first FROM e")
def dcc_chunk_index(spark, d):
    m = tab.order_part_month(spark, d)
    m = m.with_df(cut(m.df, "month"))
    return formats.aux_index(formats.to_dcc(m), m.ncols, formats.chunking(m)["chunk"])


@_query(f"WITH h AS ({O.sizes('H', 'col')}) SELECT (k // ({_CHUNK}))::BIGINT AS chunk, count(*)::BIGINT AS lines, sum(n)::BIGINT AS nnz FROM h GROUP BY 1")
def chunk_statistics(spark, d):
    m = tab.order_part_month(spark, d)
    m = m.with_df(cut(m.df, "month"))
    return formats.chunk_stats(m, formats.chunking(m)["chunk"])


@_query(f"WITH h AS ({O.sizes('H', 'col')}), c AS (SELECT k // ({_CHUNK}) AS chunk, count(*) AS lines FROM h GROUP BY 1) SELECT sum(lines)::BIGINT AS lookups, count(*)::BIGINT AS chunks, max(lines)::BIGINT AS fullest, sum(lines * (1 + floor(log2(lines::DOUBLE))))::BIGINT AS bound FROM c")
def lookup_bound(spark, d):
    m = tab.order_part_month(spark, d)
    return measures.lookup_cost(m.with_df(cut(m.df, "month")))


@_query(f'WITH p AS (SELECT p_partkey % 7 AS "row", p_partkey AS col FROM part) SELECT p."row", p.col, coalesce(val, 0)::BIGINT AS val FROM p LEFT JOIN ({O.matrix("OP")}) m ON p."row" = m."row" AND p.col = m.col')
def element_lookup(spark, d):
    asked = tab.load(spark, d, "part").select((F.col("p_partkey") % 7).alias("row"), F.col("p_partkey").alias("col"))
    return formats.get_many(tab.order_part(spark, d), asked)


@_query(f"{O.cells('OP')} WHERE col = 17")
def column_lookup(spark, d):
    return formats.column(tab.order_part(spark, d), 17)


@_query(f'{O.cells("OP")} WHERE "row" = 33')
def row_lookup(spark, d):
    return formats.row(tab.order_part(spark, d), 33)


# --- products ------------------------------------------------------------------------------

@_query(f"SELECT a.k, a.n AS size_a, b.n AS size_b FROM ({O.sizes('OP', 'col')}) a JOIN ({O.sizes('PS', 'row')}) b ON a.k = b.k")
def inner_intersection(spark, d):
    return P.intersect(tab.order_part(spark, d), tab.part_supplier(spark, d))


@_query(f"WITH a AS (SELECT k, n, coalesce(sum(n) OVER (ORDER BY k ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS s FROM ({O.sizes('H', 'col')})), b AS (SELECT k, n, coalesce(sum(n) OVER (ORDER BY k ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS s FROM ({O.sizes('PS', 'row')})) SELECT a.k, a.n AS size_a, b.n AS size_b, a.s AS start_a, b.s AS start_b FROM a JOIN b ON a.k = b.k")
def inner_intersection_starts(spark, d):
    return P.intersect(tab.order_part_month(spark, d), tab.part_supplier(spark, d), starts=True)


_COOP = O.product("CO", "OP")
_OPPS = O.product("OP", "PS")


def _co_op(method):
    return lambda spark, d: method(tab.customer_order(spark, d), tab.order_part(spark, d)).df


def _op_ps(method):
    return lambda spark, d: method(tab.order_part(spark, d), tab.part_supplier(spark, d)).df


for _name, _method in {
    "outer_row_major": lambda a, b: P.outer(a, b, order="row"), "outer_col_major": lambda a, b: P.outer(a, b, order="col"), "outer_trimmed": lambda a, b: P.outer(a, b, trimmed=True),
    "outer_dual": lambda a, b: P.outer_both(a, b)[0], "outer_dual_columns": lambda a, b: P.outer_both(a, b)[1], "outer_dcc": P.outer_dcc, "column_spa_dcc": P.column_spa, "row_spa": P.row_spa,
    "product_broadcast": lambda a, b: P.product(a, b, strategy="broadcast"), "product_merge": lambda a, b: P.product(a, b, strategy="merge"), "product_hash": lambda a, b: P.product(a, b, strategy="hash"),
    "auto_product": planner.multiply, "auto_blocked": lambda a, b: planner.multiply(a, b, plan="blocked"), "auto_salted": lambda a, b: planner.multiply(a, b, plan="salted"), "sorted_merge_sum": P.sorted_product, "cogrouped_kernel": lambda a, b: udf.cogrouped_product(a, b, 8), "base_column_spa": baselines.column_spa, "base_row_spa": baselines.row_spa, "base_outer_naive": baselines.outer_naive, "base_tensor": baselines.tensor_product,
}.items():
    _register(_name, _co_op(_method), _COOP)

for _name, _method in {
    "column_heap": P.column_heap, "row_heap": P.row_heap, "salted_product": lambda a, b: P.salted_product(a, b, tile_products=50),
    "blocked_q1": lambda a, b: blocked.blocked(a, b, 1), "blocked_q2": lambda a, b: blocked.blocked(a, b, 2), "blocked_q4": lambda a, b: blocked.blocked(a, b, 4), "blocked_q8": lambda a, b: blocked.blocked(a, b, 8),
    "blocked_outer_both": lambda a, b: blocked.blocked(a, b, 4, "outer_both"), "blocked_outer_dcc": lambda a, b: blocked.blocked(a, b, 4, "outer_dcc"), "blocked_column_heap": lambda a, b: blocked.blocked(a, b, 4, "column_heap"),
    "blocked_column_spa_dcc": lambda a, b: blocked.blocked(a, b, 4, "column_spa_dcc"), "blocked_column_spa_csc": lambda a, b: blocked.blocked(a, b, 4, "column_spa_csc"), "blocked_row_spa_csr": lambda a, b: blocked.blocked(a, b, 4, "row_spa_csr"),
    "blocked_auto": lambda a, b: blocked.blocked(a, b, 4, "auto"), "blocked_vector": lambda a, b: blocked.blocked(a, b, 4, "vector"), "blocked_accumulate": lambda a, b: blocked.blocked(a, b, 16, "accumulate"), "blocked_staged": lambda a, b: blocked.blocked_staged(a, b, 3), "base_ordered_spa": lambda a, b: baselines.ordered_spa(a, b, 2),
    "base_heavy_light": lambda a, b: baselines.heavy_light(a, b, 60), "chosen_grid": lambda a, b: planner.multiply(a, b, q=4),
}.items():
    _register(_name, _op_ps(_method), _OPPS)


@_query(O.product("SN", "NR"))
def base_scan_positions(spark, d):
    return baselines.scan_positions(tab.supplier_nation(spark, d), tab.nation_region(spark, d)).df


@_query(O.product("SN", "NR"))
def base_dense(spark, d):
    return baselines.dense(tab.supplier_nation(spark, d), tab.nation_region(spark, d)).df


def _uu(s, d, semiring):
    m = tab.user_next(s, d)
    m = m.with_df(cut(m.df, "users"))
    return P.product(m, m, semiring).df


for _name, _ring, _cell in (
    ("semiring_min_plus", S.MIN_PLUS, "min(a.val + b.val)"), ("semiring_max_plus", S.MAX_PLUS, "max(a.val + b.val)"), ("semiring_max_min", S.MAX_MIN, "max(least(a.val, b.val))"),
    ("semiring_plus_pair", S.PLUS_PAIR, "count(*)"), ("semiring_plus_first", S.PLUS_FIRST, "sum(a.val)"), ("semiring_plus_second", S.PLUS_SECOND, "sum(b.val)"), ("semiring_min_first", S.MIN_FIRST, "min(a.val)"),
    ("semiring_user", S.user_semiring("max_times", "a_val * b_val", "max(val)", 0, 1, commutative=True), "max(a.val * b.val)"),
):
    _register(_name, lambda s, d, ring=_ring: _uu(s, d, ring), O.product("UU", "UU", _cell))


@_query(f'SELECT DISTINCT a."row", b.col, true AS val FROM ({O.matrix("UK")}) a JOIN ({O.matrix("UK\'")}) b ON a.col = b."row"')
def semiring_or_and(spark, d):
    m = tab.user_key(spark, d)
    m = SparseMatrix(m.df.withColumn("val", F.lit(True)), m.nrows, m.ncols, S.OR_AND)
    return P.product(m, m.transpose(), S.OR_AND).df


@_query(_OPPS)
def sql_product(spark, d):
    a, b = udf.register(spark, tab.order_part(spark, d), "op"), udf.register(spark, tab.part_supplier(spark, d), "ps")
    return spark.sql(udf.product_text(a, b, S.PLUS_TIMES))


_EMB = "SELECT vec_id AS \"row\", pos - 1 AS col, round(v::DOUBLE * 1000)::BIGINT AS val FROM (SELECT vec_id, generate_subscripts(embedding, 1) AS pos, unnest(embedding) AS v FROM embeddings)"


def _block_sums(e):
    left = P.block_valued(e, 4)
    right = P.block_valued(e.transpose(), 4)
    c = P.multiply_block_values(left, right, 4)
    return c.select("row", "col", F.round(F.aggregate("val", F.lit(0.0), lambda x, y: x + y)).cast("bigint").alias("val"))


@_query(f'WITH e AS (SELECT "row" // 4 AS "row", col, sum(val) AS val FROM ({_EMB}) GROUP BY ALL) SELECT a."row", b."row" AS col, sum(a.val * b.val)::BIGINT AS val FROM e a JOIN e b ON a.col = b.col GROUP BY 1, 2')
def block_valued_product(spark, d):
    """All embeddings against themselves in 4 x 4 block entries; a block's cells are summed so that
    the result is one integer per block."""
    return _block_sums(tab.embedding_entries(spark, d))


@_query(f'SELECT a."row", b."row" AS col, sum(a.val * b.val)::BIGINT AS val FROM ({_EMB}) a JOIN ({_EMB}) b ON a.col = b.col WHERE abs(a.val) > 250 AND abs(b.val) > 250 GROUP BY 1, 2')
def embedding_sparse_product(spark, d):
    e = algebra.prune(tab.embedding_entries(spark, d), F.abs("val") > 250)
    return tiles.tiled(e, e.transpose()).df


def _block_products_sql(q):
    n = lambda table, column: f"(SELECT max({column}) + 1 FROM {table})"
    bi, bk = f'(a."row" * {q} // {n("customer", "c_custkey")})::INT', f'(a.col * {q} // {n("orders", "o_orderkey")})::INT'
    return f'SELECT {bi} AS bi, {bk} AS bk, a."row", b.col, sum(a.val * b.val)::BIGINT AS val, count(*)::BIGINT AS products FROM ({O.matrix("CO")}) a JOIN ({O.matrix("OP")}) b ON a.col = b."row" GROUP BY ALL'


for _method in grid.METHODS:
    _register(f"grid_{_method}", lambda s, d, m=_method: grid.results(grid.run(tab.customer_order(s, d), tab.order_part(s, d), 4, m)), _block_products_sql(4))


# --- measures ------------------------------------------------------------------------------

def _stats_sql(key, rows, cols):
    return f'SELECT count(*)::BIGINT AS nnz, count(DISTINCT "row")::BIGINT AS nzr, count(DISTINCT col)::BIGINT AS nzc, {rows}::BIGINT AS nrows, {cols}::BIGINT AS ncols, count(*) < {cols} AS col_hypersparse, count(*) < {rows} AS row_hypersparse FROM ({O.matrix(key)})'


@_query(_stats_sql("H", _ORDERS, _PARTS))
def matrix_stats(spark, d):
    return measures.matrix_stats(tab.order_part_month(spark, d))


_PAIR = f"(SELECT a.k, a.n AS x, b.n AS y FROM ({{a}}) a JOIN ({{b}}) b ON a.k = b.k)"


@_query(f"SELECT count(*)::BIGINT AS ni, sum(x * y)::BIGINT AS flops, max(x * y)::BIGINT AS heaviest FROM {_PAIR.format(a=O.sizes('DW', 'col'), b=O.sizes('DW', 'col'))}")
def pair_statistics(spark, d):
    dw = tab.doc_token(spark, d)
    dw = dw.with_df(cut(dw.df, "dw"))
    return measures.pair_stats(dw, dw.transpose())


@_query(f'SELECT b.col, sum(n)::BIGINT AS flops FROM ({O.matrix("PS")}) b JOIN ({O.sizes("H", "col")}) s ON b."row" = s.k GROUP BY 1')
def flops_per_column(spark, d):
    return measures.flops_by_column(tab.order_part_month(spark, d), tab.part_supplier(spark, d))


def _grid_sql(key: str, n: str) -> str:
    return f'(SELECT q, count(*)::BIGINT AS blocks, sum((nnz * q < {n})::BIGINT)::BIGINT AS hypersparse, sum(nzc)::BIGINT AS held FROM (SELECT q, bi, bj, sum(n) AS nnz, count(*) AS nzc FROM (SELECT q, "row" * q // {n} AS bi, col * q // {n} AS bj, col, count(*) AS n FROM ({O.matrix(key)}), (SELECT unnest([1, 2, 4, 8, 16, 32]) AS q) GROUP BY ALL) GROUP BY ALL) GROUP BY q)'


_GRIDS = [1, 2, 4, 8, 16, 32]
_NPART = "(SELECT count(*) FROM part)"


def _mesh(spark, d):
    m = workloads.mesh_relabelled(spark, d)
    return m.with_df(cut(m.df, "mesh"))


@_query(f"SELECT (q * q)::BIGINT AS p, blocks, hypersparse, held AS held_columns FROM {_grid_sql('MESHP', _NPART)}")
def hypersparsity_by_grid(spark, d):
    return measures.hypersparsity(_mesh(spark, d), _GRIDS)


@_query(f"SELECT (q * q)::BIGINT AS p, (q * {_NPART} + q * q)::BIGINT AS pointer_words, (2 * (SELECT count(*) FROM ({O.matrix('MESHP')})) + 3 * held)::BIGINT AS dcc_words FROM {_grid_sql('MESHP', _NPART)}")
def storage_by_grid(spark, d):
    return measures.storage_by_format(_mesh(spark, d), _GRIDS)


def _long_rows(spark, rows, names):
    return spark.createDataFrame(rows, names)


@_query(f"WITH s AS (SELECT count(*) AS nnz, count(DISTINCT col) AS nzc, count(DISTINCT \"row\") AS nzr, {_PARTS} AS n FROM ({O.matrix('H')})), c AS (SELECT *, ceil((n + 1)::DOUBLE / nzc)::BIGINT AS chunk FROM s) SELECT unnest(['csc', 'csc_csr', 'dcc', 'both', 'dcc_rounded']) AS form, unnest([n + 1 + 2 * nnz, 2 * (n + 1) + 4 * nnz, 2 * nnz + 2 * nzc + 1 + ceil(n::DOUBLE / chunk)::BIGINT + 1, 4 * nnz + 3 * nzc + 3 * nzr, 2 * nnz + 3 * nzc])::BIGINT AS words FROM c")
def storage_by_format(spark, d):
    m = tab.order_part_month(spark, d)
    x = measures.matrix_stats(m).first()
    return _long_rows(spark, sorted(measures.storage_words(x["nnz"], x["nzc"], x["nzr"], m.ncols).items()), "form string, words bigint")


_UNION = f"(SELECT n, nnz, sum(x * y)::BIGINT AS f FROM (SELECT {_NPART} AS n, (SELECT count(*) FROM ({O.matrix('MESH')})) AS nnz), {_PAIR.format(a=O.sizes('MESH', 'col'), b=O.sizes('MESH', 'row'))} GROUP BY ALL)"


@_query(f"SELECT (q * q)::BIGINT AS p, round((n + nnz + f)::DOUBLE / (n * q + nnz + f), 9) AS efficiency, round((f + nnz + 2 * n)::DOUBLE / (f + nnz + 2 * n * q), 9) AS efficiency_full FROM {_UNION}, (SELECT unnest([1, 2, 4, 8, 16, 32]) AS q)")
def efficiency_by_grid(spark, d):
    m = _mesh(spark, d)
    n, nnz, f = m.nrows, m.df.count(), measures.flops(m, m)
    return _long_rows(spark, [(q * q, round(measures.efficiency(n, nnz, f, q * q), 9), round(measures.efficiency_full(n, nnz, nnz, n, f, q * q), 9)) for q in _GRIDS], "p bigint, efficiency double, efficiency_full double")


@_query(f"SELECT power(ceil(greatest(f, nnz)::DOUBLE / n), 2)::BIGINT AS wall_p, f >= nnz AND f >= n AS incumbent_optimal FROM {_UNION}")
def scaling_wall(spark, d):
    m = _mesh(spark, d)
    n, nnz, f = m.nrows, m.df.count(), measures.flops(m, m)
    return _long_rows(spark, [(measures.wall_p(n, nnz, f), measures.incumbent_optimal(n, nnz, f))], "wall_p bigint, incumbent_optimal boolean")


_CLASS = f"SELECT class, count(*)::BIGINT AS pairs, sum(f)::BIGINT AS flops, max(f)::BIGINT AS largest FROM (SELECT CASE WHEN bi = bk AND bk = bj THEN 'both' WHEN bi = bk OR bk = bj THEN 'one' ELSE 'none' END AS class, sum(x * y) AS f FROM (SELECT \"row\" * 8 // {_NPART} AS bi, col * 8 // {_NPART} AS bk, col AS k, count(*) AS x FROM ({O.matrix('MESHP')}) GROUP BY ALL) JOIN (SELECT \"row\" AS k2, col * 8 // {_NPART} AS bj, count(*) AS y FROM ({O.matrix('MESHP')}) GROUP BY ALL) ON k = k2 GROUP BY bi, bk, bj) GROUP BY class"


@_query(_CLASS)
def imbalance_by_class(spark, d):
    m = _mesh(spark, d)
    return measures.imbalance(m, m, 8)


@_query(f"WITH c AS (SELECT b.col, sum(n) AS f, count(*) AS d FROM ({O.matrix('PS')}) b LEFT JOIN ({O.sizes('H', 'col')}) s ON b.\"row\" = s.k GROUP BY 1) SELECT floor(sum(f * log2(d)) + count(*))::BIGINT AS bound FROM c WHERE f IS NOT NULL")
def column_heap_bound(spark, d):
    bound = measures.column_heap_bound(tab.order_part_month(spark, d), tab.part_supplier(spark, d))
    return _long_rows(spark, [(int(bound),)], "bound bigint")


def _product_stats_sql(a, b, m, k, n):
    return f"""a AS ({O.matrix(a)}), b AS ({O.matrix(b)}), da AS (SELECT col AS k, count(*) AS x FROM a GROUP BY 1), db AS (SELECT "row" AS k, count(*) AS y FROM b GROUP BY 1),
cb AS (SELECT b.col, sum(x) AS f, count(*) AS d FROM b LEFT JOIN da ON b."row" = da.k GROUP BY 1),
s AS (SELECT {m} AS m, {n} AS n, (SELECT count(*) FROM b) AS nnz_b, (SELECT count(*) FROM da) AS nzc_a, (SELECT count(*) FROM db) AS nzr_b, (SELECT count(*) FROM cb) AS nzc_b, (SELECT max(d) FROM cb) AS widest,
  (SELECT sum(f * log2(d) + 1) FROM cb WHERE f IS NOT NULL) AS bound, (SELECT count(*) FROM da JOIN db USING (k)) AS ni, (SELECT sum(x * y) FROM da JOIN db USING (k)) AS flops)"""


_SUPPLIERS = "(SELECT max(s_suppkey) + 1 FROM supplier)"


@_query(f"WITH {_product_stats_sql('H', 'PS', _ORDERS, _PARTS, _SUPPLIERS)} SELECT unnest(['column_heap', 'column_spa_csc', 'column_spa_dcc', 'heavy_light', 'outer_both', 'outer_dcc', 'row_spa_csr', 'scan_positions']) AS kernel, unnest([round(bound + nzc_b), flops + nnz_b + n + m, m + flops, round(power(nnz_b, 0.7) * power(n, 1.2) + n::DOUBLE * n), round(nzc_a + nzr_b + flops * log2(ni)), round(nzc_a + nnz_b * log2(nnz_b) + flops * log2(ni)), flops + nnz_b + n + m, flops + n * m]::DOUBLE[])::BIGINT AS cost FROM s")
def cost_model_by_kernel(spark, d):
    stats = measures.product_stats(tab.order_part_month(spark, d), tab.part_supplier(spark, d))
    return _long_rows(spark, [(k, round(v)) for k, v in sorted(measures.cost_model(stats).items())], "kernel string, cost bigint")


@_query(f"WITH {_product_stats_sql('H', 'PS', _ORDERS, _PARTS, _SUPPLIERS)}, t AS (SELECT max(n) AS tallest FROM (SELECT col, count(*) AS n FROM ({O.product('H', 'PS')}) GROUP BY 1)) SELECT unnest(['outer', 'column_heap', 'column_spa', 'ordered_spa']) AS kernel, unnest([ni, widest, 2 * m, 2 * m + tallest])::BIGINT AS words FROM s, t")
def kernel_workspace(spark, d):
    a, b = tab.order_part_month(spark, d), tab.part_supplier(spark, d)
    a, b = a.with_df(cut(a.df, "month")), b.with_df(cut(b.df, "ps"))
    stats = measures.product_stats(a, b) | {"tallest_result": measures.tallest_result(a, b)}
    return _long_rows(spark, sorted(measures.workspace_words(stats).items()), "kernel string, words bigint")


@_query(f"WITH f AS (SELECT sum(x * y) AS flops FROM {_PAIR.format(a=O.sizes('OP', 'col'), b=O.sizes('PS', 'row'))}), c AS (SELECT count(*) AS results FROM ({_OPPS})) SELECT flops::BIGINT AS flops, results::BIGINT AS results, round(flops::DOUBLE / results, 6) AS compression FROM f, c")
def compression(spark, d):
    a, b = tab.order_part(spark, d), tab.part_supplier(spark, d)
    a, b = a.with_df(cut(a.df, "op")), b.with_df(cut(b.df, "ps"))
    n, made = measures.flops(a, b), P.product(a, b).df.count()
    return _long_rows(spark, [(n, made, round(n / max(1, made), 6))], "flops bigint, results bigint, compression double")


@_query(f"SELECT count(*)::BIGINT AS lines, count(*) FILTER (WHERE n = 1)::BIGINT AS single, count(*) FILTER (WHERE n >= 10)::BIGINT AS long, round(avg(n), 6) AS mean, round(stddev_samp(n), 6) AS deviation FROM ({O.sizes('OP', 'col')})")
def degree_summary(spark, d):
    return measures.degree_summary(tab.order_part(spark, d)).select("lines", "single", "long", F.round("mean", 6).alias("mean"), F.round("deviation", 6).alias("deviation"))


@_query()
def plan_metrics(spark, d):
    """Exchanges, bytes shuffled and spilled of the flagship product, as Spark counts them."""
    found = measures.plan_metrics(flagship(spark, d))
    return _long_rows(spark, sorted(found.items()), "metric string, value bigint")


_SCALE = 10
_KRONECKER = O.kronecker(_SCALE)
_FAMILIES = {
    "scalefree": ("kronecker", _KRONECKER, _KRONECKER, 1 << _SCALE),
    "permuted": ("kronecker_permuted", _KRONECKER, O.permutation(1 << _SCALE), 1 << _SCALE),
    "random": ("uniform", O.uniform_random(1 << _SCALE, 7, 1), O.uniform_random(1 << _SCALE, 7, 2), 1 << _SCALE),
    "mesh": ("box", O.box(1 << _SCALE, tab.mesh_box(1 << _SCALE)), O.box(1 << _SCALE, tab.mesh_box(1 << _SCALE)), math.prod(tab.mesh_box(1 << _SCALE))),
}
for _name, (_kind, _a, _b, _n) in _FAMILIES.items():
    _register(
        f"sweep_{_name}",
        lambda s, d, kind=_kind: workloads.sweep(s, d, kind, scale=_SCALE).select("kernel", "p", "pairs", "results", "products", "visited", "initialised"),
        O.sweep(_a, _b, _n, _n, _n, workloads.GRIDS, workloads.KERNELS),
    )


@_query()
def kernel_counters(spark, d):
    return workloads.sweep(spark, d, "mesh", grids=(1, 4), counted=True).drop("secs", "spread", "transpose_secs")


@_query()
def block_times(spark, d):
    """Kernel seconds of the four families at p = 1, 16 and 256; the bench goes to 1024."""
    out = None
    for kind, *_ in _FAMILIES.values():
        part = workloads.sweep(spark, d, kind, (1, 4, 16), scale=_SCALE - 1)
        out = part if out is None else out.unionByName(part)
    return out


@_query()
def crossover(spark, d):
    return measures.crossover(cut(workloads.timed(block_times(spark, d)), "times"))


@_query()
def flatness(spark, d):
    return measures.flatness(cut(workloads.timed(block_times(spark, d)), "times")).select("workload", "kernel", "p", "flatness")


@_query()
def chooser_trace(spark, d):
    rows = [x for w in ("scalefree", "permuted", "random", "mesh") for x in workloads.choices(spark, d, w)]
    return _long_rows(spark, [(x["workload"], x["p"], x["kernel"], x["runs"], x["plan"], int(x["flops"])) for x in rows], "workload string, p bigint, kernel string, runs string, plan string, flops bigint")


# --- workloads -----------------------------------------------------------------------------

@_query(O.product("PL", "PL'"))
def scalefree_square(spark, d):
    a, b = workloads.operands(spark, d, "scalefree")
    return P.product(a, b).df


@_query(f"WITH p AS (SELECT token_id AS k, row_number() OVER (ORDER BY md5(token_id::VARCHAR)) - 1 AS place FROM {O._DICT}) SELECT m.\"row\", p.place AS col, m.val FROM ({O.matrix('DW')}) m JOIN p ON m.col = p.k")
def scalefree_permuted(spark, d):
    """Document x token times a permutation of the tokens."""
    dw = tab.doc_token(spark, d)
    dw = dw.with_df(cut(dw.df, "dw"))
    places = tab.permutation(spark.range(dw.ncols).withColumnRenamed("id", "k"), "k")
    perm = SparseMatrix(places.select(F.col("k").alias("row"), F.col("place").alias("col"), F.lit(1).cast("bigint").alias("val")), dw.ncols, dw.ncols)
    return P.product(dw, perm).df


@_query(O.product("PS", "SN"))
def permuted_supplier_nation(spark, d):
    return P.product(tab.part_supplier(spark, d), tab.supplier_nation(spark, d)).df


@_query(O.product("OP'", "OP"))
def random_product(spark, d):
    return flagship(spark, d)


@_query(O.product("MESHP", "MESHP"))
def mesh_square_relabel(spark, d):
    m = _mesh(spark, d)
    return blocked.blocked(m, m, 4).df


@_query(f'WITH c AS ({O.product("MESH", "MESH")}), p AS (SELECT * FROM {O._PLACES}) SELECT p.place AS "row", q.place AS col, c.val FROM c JOIN p ON c."row" = p.k JOIN p q ON c.col = q.k')
def relabel_identity(spark, d):
    """The relabelled factors' product equals the relabelled product."""
    m = _mesh(spark, d)
    return P.product(m, m).df


@_query(O.product("MESH", "MESH"))
def relabel_undone(spark, d):
    m = tab.mesh(spark, d)
    places = cut(tab.permutation(spark.range(m.nrows).withColumnRenamed("id", "k"), "k"), "places")
    r = formats.relabel(m, places)
    return formats.relabel(P.product(r, r), formats.inverse(places)).df


FOUR = (
    [(2, 0, 6), (1, 1, 3), (3, 1, 5), (0, 2, 1), (3, 2, 5), (1, 3, 4), (3, 3, 5)],
    [(0, 0, 7), (1, 0, 3), (1, 1, 3), (3, 1, 2), (0, 2, 2), (2, 2, 4), (3, 3, 1)],
)  # Fixed values: the second worked example.
#: Stored positions of the worked examples, left and right factor.
_NINE_AT = ([(5, 0), (7, 0), (3, 6), (1, 7)], [(0, 2), (0, 8), (3, 4), (6, 2), (6, 4), (6, 5), (8, 8)])
_FOUR_AT = tuple([(i, j) for i, j, _ in cells] for cells in FOUR)


def _folded_sql(n, row, col, places, value):
    at = ", ".join(str(p) for p in places)
    return f'(SELECT {row} % {n} AS "row", {col} % {n} AS col, {value} AS val FROM lineitem WHERE ({row} % {n}, {col} % {n}) IN ({at}) GROUP BY 1, 2)'


def _example_sql(n, places, value):
    a, b = _folded_sql(n, "l_orderkey", "l_partkey", places[0], value), _folded_sql(n, "l_partkey", "l_suppkey", places[1], value)
    return f'SELECT a."row", b.col, sum(a.val * b.val) AS val FROM {a} a JOIN {b} b ON a.col = b."row" GROUP BY 1, 2'


def _example(spark, d, n, places, semiring, value):
    """The factors of a worked example: order x part and part x supplier quantities folded to n x n, at
    the example's stored positions."""
    items = tab.load(spark, d, "lineitem")
    out = []
    for row, col, at in (("l_orderkey", "l_partkey", places[0]), ("l_partkey", "l_suppkey", places[1])):
        i, j = F.col(row) % n, F.col(col) % n
        m = from_triplets(items.where((i * n + j).isin([x * n + y for x, y in at])), i, j, F.col("l_quantity").cast("bigint"), n, n)
        out.append(SparseMatrix(m.df.withColumn("val", value(F.col("val"))), n, n, semiring))
    return out


@_query(_example_sql(9, _NINE_AT, "sum(l_quantity::BIGINT)::DOUBLE / 10"))
def worked_example_nine(spark, d):
    a, b = _example(spark, d, 9, _NINE_AT, S.PLUS_TIMES_DOUBLE, lambda v: v.cast("double") / 10)
    return P.product(a, b).df


@_query(f"SELECT \"row\", col, val::BIGINT AS val FROM ({_example_sql(4, _FOUR_AT, 'sum(l_quantity::BIGINT)')})")
def worked_example_four(spark, d):
    a, b = _example(spark, d, 4, _FOUR_AT, S.PLUS_TIMES, lambda v: v)
    return P.column_heap(a, b).df


# --- applications --------------------------------------------------------------------------

def _minutes(spark, d):
    events = tab.load(spark, d, "events")
    n = tab.extent(events, "user_id")
    return from_triplets(tab.next_users(events), "user_id", "next_user", "minutes", n, n, S.MIN_PLUS)


@_query(f'WITH e AS ({O.matrix("UM")}), d2 AS (SELECT a."row", b.col, min(a.val + b.val) AS val FROM e a JOIN e b ON a.col = b."row" GROUP BY ALL), u AS (SELECT * FROM e UNION ALL SELECT * FROM d2), d AS (SELECT "row", col, min(val) AS val FROM u GROUP BY ALL), d3 AS (SELECT a."row", b.col, min(a.val + b.val) AS val FROM d a JOIN e b ON a.col = b."row" GROUP BY ALL) SELECT "row", col, min(val)::BIGINT AS val FROM (SELECT * FROM d UNION ALL SELECT * FROM d3) GROUP BY ALL')
def shortest_hops(spark, d):
    return graph.shortest_paths(_minutes(spark, d), 3).df


def _purchase_graph(spark, d):
    events = tab.load(spark, d, "events").where("event_type = 'purchase'")
    n = tab.extent(tab.load(spark, d, "events"), "user_id")
    linked = tab.next_users(events).where("minutes < 30")
    return from_triplets(linked, "user_id", "next_user", F.lit(1).cast("bigint"), n, n)


_PURCHASE = "(SELECT DISTINCT user_id AS a, nxt AS b FROM (SELECT user_id, lead(user_id) OVER w AS nxt, floor((epoch_us(lead(ts) OVER w) - epoch_us(ts)) / 60000000)::BIGINT AS minutes FROM events WHERE ts IS NOT NULL AND event_type = 'purchase' WINDOW w AS (ORDER BY ts, event_id)) WHERE nxt IS NOT NULL AND minutes < 30)"


@_query(f'WITH RECURSIVE e AS (SELECT * FROM {_PURCHASE}), r(a, b) AS (SELECT a, b FROM e UNION SELECT r.a, e.b FROM r JOIN e ON r.b = e.a) SELECT a AS "row", b AS col, true AS val FROM r')
def reachability(spark, d):
    return graph.reachability(_purchase_graph(spark, d)).df


_SIMPLE = f'(SELECT DISTINCT least("row", col) AS a, greatest("row", col) AS b FROM ({O.matrix("UU")}) WHERE "row" <> col)'


@_query(f"WITH e AS (SELECT * FROM {_SIMPLE}) SELECT x.a AS \"row\", y.b AS col, count(*)::BIGINT AS val FROM e x JOIN e y ON x.b = y.a JOIN e z ON z.a = x.a AND z.b = y.b GROUP BY 1, 2")
def triangles(spark, d):
    return graph.triangles(tab.user_next(spark, d))


@_query(f'WITH e AS ({O.matrix("UU")}) SELECT x."row", sum(x.val * y.val * z.val)::BIGINT AS val FROM e x JOIN e y ON x.col = y."row" JOIN e z ON y.col = z."row" AND z.col = x."row" GROUP BY 1')
def closed_walks(spark, d):
    m = tab.user_next(spark, d)
    return graph.cycles(m.with_df(cut(m.df, "users")), 3)


@_query()
def maximal_matching(spark, d):
    return graph.maximal_matching(tab.order_part(spark, d)).df


@_query("WITH RECURSIVE c AS (SELECT DISTINCT conv_id, turn, role FROM conversations), s(conv_id, a, b) AS (SELECT DISTINCT x.conv_id, x.turn, x.turn + 2 FROM c x JOIN c y ON x.conv_id = y.conv_id AND y.turn = x.turn + 1 WHERE x.role = 'user' AND y.role = 'assistant' UNION SELECT s.conv_id, s.a, t.b FROM s JOIN (SELECT DISTINCT x.conv_id, x.turn AS a, x.turn + 2 AS b FROM c x JOIN c y ON x.conv_id = y.conv_id AND y.turn = x.turn + 1 WHERE x.role = 'user' AND y.role = 'assistant') t ON s.conv_id = t.conv_id AND s.b = t.a) SELECT conv_id, a AS start, b AS \"end\" FROM s")
def role_grammar(spark, d):
    """Runs of user-assistant exchanges: D -> U A | D D."""
    turns = tab.load(spark, d, "conversations").select("conv_id", "turn", "role").distinct()
    found = graph.recognise(turns, {"user": "U", "assistant": "A"}, [("D", "U", "A"), ("D", "D", "D")], "conv_id", "turn", "role")
    return found.where("nonterminal = 'D'").select("conv_id", "start", "end")


_SRC = f"(SELECT DISTINCT source AS c, token AS t FROM (SELECT source, unnest(regexp_split_to_array(lower(text), '[^a-zà-ÿ0-9]+')) AS token FROM documents) WHERE token <> '')"


@_query(f"SELECT x.c AS a, y.c AS b, count(*)::BIGINT AS shared FROM {_SRC} x JOIN {_SRC} y ON x.t = y.t AND x.c < y.c GROUP BY 1, 2")
def coloured_intersection(spark, d):
    docs = tab.load(spark, d, "documents")
    return graph.coloured_intersection(tab.tokens(docs, "source"), "source", "token")


@_query(O.product("BW", "DW'", "count(*)"))
def benchmark_overlap(spark, d):
    """Distinct tokens that a benchmark item and a document share."""
    docs, items = tab.tokens(tab.load(spark, d, "documents"), "doc_id"), tab.tokens(tab.load(spark, d, "benchmark"), "item_id")
    return items.join(docs, "token").groupBy(F.col("item_id").alias("row"), F.col("doc_id").alias("col")).agg(F.count("*").alias("val"))


@_query(f'SELECT m."row", sum(m.val)::BIGINT AS val FROM ({O.matrix("PL")}) m GROUP BY 1')
def power_step(spark, d):
    pl = tab.page_path(spark, d)
    return P.spmv(pl, spark.range(pl.ncols).select(F.col("id").alias("k"), F.lit(1).cast("bigint").alias("val")))


def _power_sql(rounds: int) -> str:
    steps = [f'm AS ({O.product("PL", "PL\'")}), n AS (SELECT max(page_id) + 1 AS n FROM pages), o AS (SELECT "row" AS k, sum(val)::DOUBLE AS out FROM m GROUP BY 1), w AS (SELECT m."row" AS k, m.col AS i, val / out AS p FROM m JOIN o ON m."row" = o.k), x0 AS (SELECT range AS k, 1.0::DOUBLE / (SELECT n FROM n) AS val FROM range((SELECT n FROM n)))']
    for r in range(1, rounds + 1):
        last = f"x{r - 1}"
        steps.append(f"x{r} AS (SELECT {last}.k, (0.15 + 0.85 * (SELECT coalesce(sum(val), 0) FROM {last} ANTI JOIN o USING (k))) / (SELECT n FROM n) + 0.85 * coalesce(t.val, 0) AS val FROM {last} LEFT JOIN (SELECT w.i AS k, sum(p * y.val) AS val FROM w JOIN {last} y ON w.k = y.k GROUP BY 1) t USING (k))")
    return f"WITH {', '.join(steps)} SELECT k, round(val, 9) AS val FROM x{rounds}"


@_query(_power_sql(5))
def power_iteration(spark, d):
    """Five rounds of the walk over pages that share links; pages without links leave to anywhere."""
    pl = tab.page_path(spark, d)
    m = P.product(pl, pl.transpose())
    return graph.power_iteration(m.with_df(cut(m.df, "links")), 5).select("k", F.round("val", 9).alias("val"))


@_query(f'WITH ab AS ({O.product("CO", "OP")}) SELECT ab."row", b.col, sum(ab.val * b.val)::BIGINT AS val FROM ab JOIN ({O.matrix("PS")}) b ON ab.col = b."row" GROUP BY ALL')
def chain_product(spark, d):
    return P.chain([tab.customer_order(spark, d), tab.order_part(spark, d), tab.part_supplier(spark, d)]).df


# --- surrounding operators -----------------------------------------------------------------

@_query(f'SELECT c.* FROM ({O.product("UU", "UU")}) c SEMI JOIN (SELECT "row", col FROM ({O.matrix("UU")}) WHERE val > 1) m ON c."row" = m."row" AND c.col = m.col')
def masked_product(spark, d):
    m = tab.user_next(spark, d)
    m = m.with_df(cut(m.df, "users"))
    return P.masked_product(m, m, algebra.prune(m, F.col("val") > 1)).df


@_query(f'SELECT c.* FROM ({O.product("UU", "UU")}) c ANTI JOIN ({O.matrix("UU")}) m ON c."row" = m."row" AND c.col = m.col')
def masked_complement(spark, d):
    m = tab.user_next(spark, d)
    m = m.with_df(cut(m.df, "users"))
    return P.masked_product(m, m, m, complement=True).df


_TWO = f'(SELECT "row", col, val FROM ({O.matrix("OP")}) UNION ALL SELECT "row", col, {{sign}}val FROM ({O.matrix("H")}))'


@_query(f'SELECT "row", col, sum(val)::BIGINT AS val FROM {_TWO.format(sign="")} GROUP BY 1, 2')
def matrix_sum(spark, d):
    return algebra.add(tab.order_part(spark, d), tab.order_part_month(spark, d)).df


@_query(f'SELECT "row", col, sum(val)::BIGINT AS val FROM {_TWO.format(sign="-")} GROUP BY 1, 2 HAVING sum(val) <> 0')
def matrix_difference(spark, d):
    return algebra.drop_zeros(algebra.difference(tab.order_part(spark, d), tab.order_part_month(spark, d))).df


@_query(f'SELECT a."row", a.col, (a.val * b.val)::BIGINT AS val FROM ({O.matrix("OP")}) a JOIN ({O.matrix("H")}) b ON a."row" = b."row" AND a.col = b.col')
def elementwise_product(spark, d):
    return algebra.ewise_mult(tab.order_part(spark, d), tab.order_part_month(spark, d)).df


@_query(f'{O.cells("OP")} WHERE "row" BETWEEN 100 AND 900 AND col BETWEEN 5 AND 150')
def submatrix(spark, d):
    return algebra.extract(tab.order_part(spark, d), (100, 900), (5, 150)).df


@_query(f'{O.cells("OP")} WHERE "row" IN (SELECT o_orderkey FROM orders WHERE o_orderpriority LIKE \'1%\')')
def submatrix_by_list(spark, d):
    return algebra.extract(tab.order_part(spark, d), rows=tab.load(spark, d, "orders").where("o_orderpriority like '1%'").select("o_orderkey")).df


@_query(f'SELECT m."row", m.col, (m.val * (p_size + 1))::BIGINT AS val FROM ({O.matrix("OP")}) m JOIN part ON m.col = p_partkey')
def diagonal_scale(spark, d):
    sizes = tab.load(spark, d, "part").select(F.col("p_partkey").alias("k"), (F.col("p_size") + 1).cast("bigint").alias("val"))
    return algebra.scale(tab.order_part(spark, d), right=sizes).df


@_query(f'SELECT m."row", m.col, m.val FROM ({O.matrix("UU")}) m WHERE m."row" < m.col')
def upper_triangle(spark, d):
    return algebra.triangle(tab.user_next(spark, d)).df


@_query(f'SELECT "row", col, val, rank FROM (SELECT *, row_number() OVER (PARTITION BY "row" ORDER BY val DESC, col) AS rank FROM ({O.matrix("UU")})) WHERE rank <= 5')
def row_topk(spark, d):
    return algebra.row_topk(tab.user_next(spark, d), 5).withColumn("rank", F.col("rank").cast("bigint"))


@_query(f'SELECT * FROM ({O.matrix("PS")}) ORDER BY val DESC, "row", col LIMIT 25')
def top_entries(spark, d):
    return algebra.top_entries(tab.part_supplier(spark, d), 25)


@_query(f'SELECT "row", col, sum(val)::BIGINT AS val FROM ({O.matrix("UK")}) GROUP BY GROUPING SETS (("row"), (col), ())')
def reductions_grouping_sets(spark, d):
    return algebra.reduce_sets(tab.user_key(spark, d))


@_query(f'SELECT bi, bj, grouping_id(bi, bj)::BIGINT AS level, count(*)::BIGINT AS nnz, sum(val)::BIGINT AS total FROM (SELECT ("row" * 4 // {_NPART})::INT AS bi, (col * 4 // {_NPART})::INT AS bj, val FROM ({O.matrix("MESHP")})) GROUP BY CUBE (bi, bj)')
def block_cube(spark, d):
    return algebra.block_cube(_mesh(spark, d), 4)


@_query(f"SELECT quantile_cont(n, 0.5) AS p50, quantile_cont(n, 0.9) AS p90, max(n)::DOUBLE AS p100 FROM ({O.sizes('OP', 'col')})")
def degree_percentiles(spark, d):
    found = measures.degree_percentiles(tab.order_part(spark, d), [0.5, 0.9, 1.0])
    return found.select(*[F.get("percentiles", i).alias(n) for i, n in enumerate(("p50", "p90", "p100"))])


@_query(f'SELECT sum(val * val)::BIGINT AS squares, coalesce(sum(val) FILTER (WHERE "row" = col), 0)::BIGINT AS trace, max(abs(val))::BIGINT AS largest FROM ({O.matrix("UU")})')
def norms(spark, d):
    return algebra.norms(tab.user_next(spark, d))


@_query("SELECT a.user_id, b.user_id AS other, count(*)::BIGINT AS n FROM events a JOIN events b ON a.user_id <> b.user_id AND epoch_us(b.ts) - epoch_us(a.ts) BETWEEN 0 AND 300000000 AND (a.ts < b.ts OR a.event_id < b.event_id) GROUP BY 1, 2")
def interval_edges(spark, d):
    return algebra.interval_edges(tab.load(spark, d, "events"), 5)


@_query("SELECT event_id, prior_id FROM (SELECT event_id, event_type, last_value(CASE WHEN event_type = 'view' THEN event_id END IGNORE NULLS) OVER (PARTITION BY user_id ORDER BY ts, event_type = 'purchase', event_id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS prior_id FROM events WHERE event_type IN ('purchase', 'view')) WHERE event_type = 'purchase' AND prior_id IS NOT NULL")
def asof_edges(spark, d):
    return algebra.asof_edges(tab.load(spark, d, "events"), "purchase", "view")


@_query("WITH g AS (SELECT user_id, ts, event_id, coalesce((epoch_us(ts) - lag(epoch_us(ts)) OVER w > 1800000000)::INT, 1) AS new FROM events WHERE ts IS NOT NULL WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)), s AS (SELECT user_id, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS session FROM g), c AS (SELECT user_id, session, count(*) AS n FROM s GROUP BY ALL) SELECT user_id, count(*)::BIGINT AS sessions, max(n)::BIGINT AS longest FROM c GROUP BY 1")
def session_edges(spark, d):
    return algebra.session_edges(tab.load(spark, d, "events"))


@_query("SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) // 1000000 RANGE BETWEEN 36000 PRECEDING AND CURRENT ROW)::BIGINT AS n FROM events WHERE ts IS NOT NULL")
def recent_counts(spark, d):
    return algebra.recent_counts(tab.load(spark, d, "events"), 600)


@_query(f'SELECT k, size_a * size_b AS products, size_a, size_b FROM (SELECT a.k, a.n AS size_a, b.n AS size_b FROM ({O.sizes("OP", "row")}) a JOIN ({O.sizes("OP", "row")}) b ON a.k = b.k) ORDER BY products DESC, k LIMIT 20')
def heaviest_inner(spark, d):
    op = tab.order_part(spark, d)
    op = op.with_df(cut(op.df, "op"))
    return algebra.rank_inner(op.transpose(), op, 20)


@_query(f'SELECT "row", col FROM ({O.matrix("OP")}) EXCEPT SELECT "row", col FROM ({O.matrix("H")})')
def pattern_except(spark, d):
    return algebra.pattern_except(tab.order_part(spark, d), tab.order_part_month(spark, d))


@_query(f'SELECT "row", col FROM ({O.matrix("H")}) UNION SELECT "row", col FROM ({O.matrix("OP")}) WHERE val > 40')
def pattern_union(spark, d):
    return algebra.pattern_union(tab.order_part_month(spark, d), algebra.prune(tab.order_part(spark, d), F.col("val") > 40))


@_query(f'SELECT "row", col FROM ({O.matrix("H")}) INTERSECT SELECT "row", col FROM ({O.matrix("OP")}) WHERE val > 40')
def pattern_intersect(spark, d):
    return algebra.pattern_intersect(tab.order_part_month(spark, d), algebra.prune(tab.order_part(spark, d), F.col("val") > 40))


@_query(f'SELECT "row", (max(val) - min(val))::BIGINT AS val FROM ({O.matrix("UU")}) GROUP BY 1')
def user_aggregate(spark, d):
    """An addition that no semiring here has, as a grouped pandas aggregate: the range of each row."""
    spread = udf.semiring_agg(lambda v: int(v.max() - v.min()), "bigint")
    return tab.user_next(spark, d).df.groupBy("row").agg(spread("val").alias("val"))


@_query(f'SELECT bi, {", ".join(f"count(*) FILTER (WHERE bj = {j})::BIGINT AS b{j}" for j in range(4))} FROM (SELECT ("row" * 4 // {_NPART})::INT AS bi, (col * 4 // {_NPART})::INT AS bj FROM ({O.matrix("MESHP")})) GROUP BY bi')
def pivot_grid(spark, d):
    found = algebra.pivot_grid(_mesh(spark, d), 4)
    return found.select("bi", *[F.coalesce(F.col(str(j)), F.lit(0)).alias(f"b{j}") for j in range(4)])


@_query(f'SELECT CASE WHEN val < 10 THEN 0 WHEN val < 30 THEN 10 ELSE 30 END::BIGINT AS low, count(*)::BIGINT AS n FROM ({O.matrix("PS")}) GROUP BY 1')
def value_bands(spark, d):
    bounds = spark.createDataFrame([(-(1 << 63), 10), (10, 30), (30, (1 << 63) - 1)], "low bigint, high bigint")
    return algebra.range_join(tab.part_supplier(spark, d).df, "val", bounds).groupBy(F.greatest("low", F.lit(0)).alias("low")).agg(F.count("*").alias("n"))


@_query(f'SELECT a.k, a.n AS size_a FROM ({O.sizes("PS", "col")}) a ANTI JOIN (SELECT \"row\" AS k FROM ({O.matrix("SN")}) WHERE col < 5) b ON a.k = b.k')
def unused_inner(spark, d):
    """Suppliers of parts whose nation is outside the first five."""
    sn = algebra.extract(tab.supplier_nation(spark, d), cols=(0, 4))
    return P.unused_inner(tab.part_supplier(spark, d), sn)


@_query(f'SELECT a."row", b.col, sum(a.val * b.val)::BIGINT AS val FROM ({O.matrix("UU")}) a JOIN ({O.matrix("UU")}) b ON a.col = b."row" WHERE a."row" <> a.col AND b."row" <> b.col GROUP BY 1, 2 HAVING sum(a.val * b.val) >= 3')
def pruned_product(spark, d):
    m = algebra.prune(tab.user_next(spark, d), F.col("row") != F.col("col"))
    m = m.with_df(cut(m.df, "users"))
    return algebra.prune(P.product(m, m), F.col("val") >= 3).df


@_query(O.product("UK'", "UK"))
def dual_layouts(spark, d):
    """A matrix kept in both layouts: each side of the product reads the one sorted for it."""
    columns, rows = formats.dual(tab.user_key(spark, d))
    return P.product(columns.transpose(), rows).df


# --- streams -------------------------------------------------------------------------------

def _stream_source(spark, d):
    """The events table as a stream: a glob of one file."""
    schema = tab.load(spark, d, "events").schema
    raw = spark.readStream.schema(schema).option("pathGlobFilter", "events.parquet").parquet(d)
    return stream.keyed(raw.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", stream.LATENESS))


@_query("SELECT time_bucket(INTERVAL '1 hour', ts) AS start, user_id AS \"row\", json_extract_string(props, '$.k')::BIGINT AS col, count(*)::BIGINT AS val FROM events WHERE json_extract_string(props, '$.k') IS NOT NULL GROUP BY 1, 2, 3")
def stream_tumbling(spark, d):
    found = stream.run_to_memory(stream.window_adjacency(_stream_source(spark, d), "1 hour"), "hm_tumbling")
    return found.select(F.col("start").cast(T.TimestampNTZType()).alias("start"), "row", "col", "val")


def _groups(spark):
    return SparseMatrix(spark.range(100).select(F.col("id").alias("row"), (F.col("id") % 5).alias("col"), F.lit(1).cast("bigint").alias("val")), 100, 5)


_GROUPS = "SELECT user_id AS \"row\", json_extract_string(props, '$.k')::BIGINT % 5 AS col, count(*)::BIGINT AS val FROM events WHERE json_extract_string(props, '$.k')::BIGINT < 100 GROUP BY 1, 2"


@_query(_GROUPS)
def stream_delta_product(spark, d):
    """user x key entries arrive; key x group is static."""
    entries = _stream_source(spark, d).select(F.col("user_id").alias("row"), F.col("k").alias("col"), F.lit(1).cast("bigint").alias("val"), "ts")
    return stream.run_to_memory(stream.delta_product(entries, _groups(spark)), "hm_delta").select("row", "col", "val")


@_query(_GROUPS)
def stream_state_product(spark, d):
    entries = _stream_source(spark, d).select(F.col("user_id").alias("row"), F.col("k").alias("col"), F.lit(1).cast("bigint").alias("val"))
    found = stream.run_to_memory(stream.running_product(entries, _groups(spark)), "hm_state", "update")
    return found.groupBy("row", "col").agg(F.max("val").alias("val"))


@_query("SELECT count(*)::BIGINT AS pairs FROM (SELECT *, json_extract_string(props, '$.k')::BIGINT AS k FROM events) a JOIN (SELECT *, json_extract_string(props, '$.k')::BIGINT AS k FROM events) b ON a.k = b.k AND abs(epoch_us(a.ts) - epoch_us(b.ts)) <= 300000000")
def stream_pair_product(spark, d):
    """Entries of two streams with one inner index, at most five minutes apart."""
    left = _stream_source(spark, d).select(F.col("user_id").alias("row"), F.col("k").alias("col"), F.lit(1).cast("bigint").alias("val"), "ts")
    right = _stream_source(spark, d).select(F.col("k").alias("row"), F.col("user_id").alias("col"), F.lit(1).cast("bigint").alias("val"), "ts")
    found = stream.run_to_memory(stream.pair_product(left, right, "5 minutes"), "hm_pairs", "append")
    return found.agg(F.sum("val").cast("bigint").alias("pairs"))


def queries():
    return dict(_QUERIES)


def oracle_sql():
    return dict(_SQL)
