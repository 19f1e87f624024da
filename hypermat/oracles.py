"""SQL texts that state the same results over the registered tables."""

from __future__ import annotations

_TOKENS = "(SELECT {key}, unnest(regexp_split_to_array(lower(text), '[^a-zà-ÿ0-9]+')) AS token FROM {table})"
_DICT = f"(SELECT token, dense_rank() OVER (ORDER BY token) - 1 AS token_id FROM (SELECT DISTINCT token FROM {_TOKENS.format(key='doc_id', table='documents')} WHERE token <> ''))"
_LINKS = "(SELECT page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS path FROM pages)"
_NEXT = "(SELECT user_id, lead(user_id) OVER w AS nxt, floor((epoch_us(lead(ts) OVER w) - epoch_us(ts)) / 60000000)::BIGINT AS minutes FROM events WHERE ts IS NOT NULL WINDOW w AS (ORDER BY ts, event_id))"
_MESH_DIMS = "(SELECT n, x AS nx, y AS ny, z AS nz FROM (SELECT n, x, y, greatest(y, (n + x * y - 1) // (x * y)) AS z FROM (SELECT count(*)::BIGINT AS n FROM part), range(1, 400) a(x), range(1, 800) b(y) WHERE x <= y AND y <= 2 * x AND x <= round(cbrt(n)) + 1) WHERE z <= 2 * x AND x * y * z >= n ORDER BY x * y * z, x, y LIMIT 1)"
_MESH = f"""SELECT a AS "row", b AS col, CASE WHEN a = b THEN 6 ELSE -1 END::BIGINT AS val FROM (
  SELECT id AS a, unnest([id, CASE WHEN x > 0 THEN id - 1 END, CASE WHEN x < nx - 1 THEN id + 1 END, CASE WHEN y > 0 THEN id - nx END, CASE WHEN y < ny - 1 THEN id + nx END, CASE WHEN z > 0 THEN id - nx * ny END, CASE WHEN z < nz - 1 THEN id + nx * ny END]) AS b
  FROM (SELECT id, id % nx AS x, (id // nx) % ny AS y, id // (nx * ny) AS z, nx, ny, nz FROM {_MESH_DIMS}, range((SELECT count(*) FROM part)) r(id))) WHERE b < (SELECT count(*) FROM part)"""
_PLACES = "(SELECT k, row_number() OVER (ORDER BY md5(k::VARCHAR)) - 1 AS place FROM (SELECT range AS k FROM range((SELECT count(*) FROM part))))"

MATRICES = {
    "OP": 'SELECT l_orderkey AS "row", l_partkey AS col, sum(l_quantity::BIGINT)::BIGINT AS val FROM lineitem GROUP BY ALL',
    "PS": 'SELECT l_partkey AS "row", l_suppkey AS col, sum(l_quantity::BIGINT)::BIGINT AS val FROM lineitem GROUP BY ALL',
    "CO": 'SELECT o_custkey AS "row", o_orderkey AS col, count(*)::BIGINT AS val FROM orders GROUP BY ALL',
    "SN": 'SELECT s_suppkey AS "row", s_nationkey::BIGINT AS col, count(*)::BIGINT AS val FROM supplier GROUP BY ALL',
    "NR": 'SELECT n_nationkey::BIGINT AS "row", n_regionkey::BIGINT AS col, count(*)::BIGINT AS val FROM nation GROUP BY ALL',
    "H": "SELECT l_orderkey AS \"row\", l_partkey AS col, sum(l_quantity::BIGINT)::BIGINT AS val FROM lineitem JOIN orders ON l_orderkey = o_orderkey WHERE o_orderdate >= TIMESTAMP '1998-01-01' AND o_orderdate < TIMESTAMP '1998-02-01' GROUP BY ALL",
    "UU": f'SELECT user_id AS "row", nxt AS col, count(*)::BIGINT AS val FROM {_NEXT} WHERE nxt IS NOT NULL GROUP BY ALL',
    "UM": f'SELECT user_id AS "row", nxt AS col, min(minutes)::BIGINT AS val FROM {_NEXT} WHERE nxt IS NOT NULL GROUP BY ALL',
    "UK": "SELECT user_id AS \"row\", json_extract_string(props, '$.k')::BIGINT AS col, count(*)::BIGINT AS val FROM events WHERE json_extract_string(props, '$.k') IS NOT NULL GROUP BY ALL",
    "DW": f'SELECT doc_id AS "row", token_id AS col, count(*)::BIGINT AS val FROM {_TOKENS.format(key="doc_id", table="documents")} JOIN {_DICT} USING (token) GROUP BY ALL',
    "BW": f'SELECT item_id AS "row", token_id AS col, count(*)::BIGINT AS val FROM {_TOKENS.format(key="item_id", table="benchmark")} JOIN {_DICT} USING (token) GROUP BY ALL',
    "PL": f'SELECT page_id AS "row", dense_rank() OVER (ORDER BY path) - 1 AS col, n AS val FROM (SELECT page_id, path, count(*)::BIGINT AS n FROM {_LINKS} GROUP BY ALL)',
    "MESH": _MESH,
    "MESHP": f'SELECT p.place AS "row", q.place AS col, m.val FROM ({_MESH}) m JOIN {_PLACES} p ON m."row" = p.k JOIN {_PLACES} q ON m.col = q.k',
    "QL": 'SELECT doc_id AS "row", doc_id AS col, max(quality)::BIGINT AS val FROM labels WHERE quality IS NOT NULL GROUP BY doc_id',
}


def matrix(name: str) -> str:
    if name.endswith("'"):
        return f'SELECT col AS "row", "row" AS col, val FROM ({matrix(name[:-1])})'
    return MATRICES[name]


def cells(name: str) -> str:
    return f'SELECT "row", col, val FROM ({matrix(name)})'


def product(a: str, b: str, cell: str = "sum(a.val * b.val)", kind: str = "BIGINT") -> str:
    return f'SELECT a."row", b.col, ({cell})::{kind} AS val FROM ({matrix(a)}) a JOIN ({matrix(b)}) b ON a.col = b."row" GROUP BY a."row", b.col'


def sizes(name: str, axis: str) -> str:
    column = '"row"' if axis == "row" else axis
    return f"SELECT {column} AS k, count(*)::BIGINT AS n FROM ({matrix(name)}) GROUP BY 1"


def kronecker(scale: int, degree: int = 8, seed: int = 1) -> str:
    """The generator's scale-free graph, by the same arithmetic."""
    def spread(seed):
        y = f"(((id + {seed * 7919 + 1}) * 48271) % 2147483647)"
        return f"(((({y} * {y}) % 2147483647 + {seed * 104729 + 1}) * 69621) % 2147483647) % 100"

    levels = [(spread(seed + 13 * level), 1 << (scale - 1 - level)) for level in range(scale)]
    row = " + ".join(f"CASE WHEN {h} >= 76 THEN {bit} ELSE 0 END" for h, bit in levels)
    col = " + ".join(f"CASE WHEN {h} BETWEEN 57 AND 75 OR {h} >= 95 THEN {bit} ELSE 0 END" for h, bit in levels)
    return f'SELECT "row", col, count(*)::BIGINT AS val FROM (SELECT ({row})::BIGINT AS "row", ({col})::BIGINT AS col FROM (SELECT range::BIGINT AS id FROM range({degree << scale}))) GROUP BY ALL'


def uniform_random(n: int, per_column: int = 7, seed: int = 1) -> str:
    y = f"(((range + {seed * 7919 + 1}) * 48271) % 2147483647)"
    h = f"(((({y} * {y}) % 2147483647 + {seed * 104729 + 1}) * 69621) % 2147483647)"
    return f'SELECT (h % {n})::BIGINT AS "row", id // {per_column} AS col, sum(h % 9 + 1)::BIGINT AS val FROM (SELECT range::BIGINT AS id, {h} AS h FROM range({n * per_column})) GROUP BY ALL'


def permutation(n: int) -> str:
    return f'SELECT range::BIGINT AS "row", row_number() OVER (ORDER BY md5(range::VARCHAR)) - 1 AS col, 1::BIGINT AS val FROM range({n})'


def box(n: int, sides: tuple[int, int, int]) -> str:
    """The relabelled mesh of a box."""
    x, y, z = sides
    steps = f"[id, CASE WHEN id % {x} > 0 THEN id - 1 END, CASE WHEN id % {x} < {x - 1} THEN id + 1 END, CASE WHEN id // {x} % {y} > 0 THEN id - {x} END, CASE WHEN id // {x} % {y} < {y - 1} THEN id + {x} END, CASE WHEN id >= {x * y} THEN id - {x * y} END, CASE WHEN id < {x * y * (z - 1)} THEN id + {x * y} END]"
    places = f"({permutation(x * y * z)})"
    return f'SELECT p.col AS "row", q.col AS col, CASE WHEN m.a = m.b THEN 6 ELSE -1 END::BIGINT AS val FROM (SELECT id AS a, unnest({steps}) AS b FROM (SELECT range::BIGINT AS id FROM range({x * y * z}))) m JOIN {places} p ON m.a = p."row" JOIN {places} q ON m.b = q."row" WHERE m.b IS NOT NULL'


def sweep(a: str, b: str, m: int, k: int, n: int, grids, kernels) -> str:
    """Counters of all block products of some grids: pairs, results, products, columns walked and
    accumulator words set, from the definitions."""
    block = lambda index, extent: f"({index} * q // {extent})"
    wide = f"(((bj + 1) * {n} + q - 1) // q - (bj * {n} + q - 1) // q)"
    tall = f"(((bi + 1) * {m} + q - 1) // q - (bi * {m} + q - 1) // q)"
    twice = "('outer_both')"
    return f"""
WITH g AS (SELECT unnest({list(grids)})::BIGINT AS q), a AS (SELECT "row" AS i, col AS k FROM ({a})), b AS (SELECT "row" AS k, col AS j FROM ({b})),
ab AS (SELECT q, {block("i", m)} AS bi, {block("k", k)} AS bk, k, count(*) AS x FROM a, g GROUP BY ALL), bb AS (SELECT q, {block("k", k)} AS bk, {block("j", n)} AS bj, k, count(*) AS y FROM b, g GROUP BY ALL),
bc AS (SELECT q, bk, bj, count(*) AS nzc FROM (SELECT DISTINCT q, {block("k", k)} AS bk, {block("j", n)} AS bj, j FROM b, g) GROUP BY ALL),
pairs AS (SELECT q, bi, bk, bj, nzc, {wide} AS wide, {tall} AS tall FROM (SELECT DISTINCT q, bi, bk FROM ab) l JOIN bc r USING (q, bk)),
met AS (SELECT q, bi, bk, bj, count(*) AS ni, sum(x * y) AS f FROM ab JOIN bb USING (q, bk, k) GROUP BY ALL),
res AS (SELECT q, bi, bk, bj, count(*) AS results FROM (SELECT DISTINCT q, {block("i", m)} AS bi, {block("a.k", k)} AS bk, {block("j", n)} AS bj, i, j FROM a JOIN b ON a.k = b.k, g) GROUP BY ALL),
every AS (SELECT p.*, coalesce(ni, 0) AS ni, coalesce(f, 0) AS f, coalesce(results, 0) AS results FROM pairs p LEFT JOIN met USING (q, bi, bk, bj) LEFT JOIN res USING (q, bi, bk, bj))
SELECT kernel, (q * q)::BIGINT AS p, count(*)::BIGINT AS pairs, sum(results)::BIGINT AS results, sum(CASE WHEN kernel IN {twice} THEN 2 * f ELSE f END)::BIGINT AS products,
  sum(CASE kernel WHEN 'column_spa_csc' THEN wide WHEN 'outer_dcc' THEN ni WHEN 'outer_both' THEN 2 * ni ELSE nzc END)::BIGINT AS visited,
  sum(CASE WHEN kernel IN ('column_spa_csc', 'column_spa_dcc') THEN 2 * tall ELSE 0 END)::BIGINT AS initialised
FROM every, (SELECT unnest({list(kernels)}) AS kernel) GROUP BY kernel, q"""
