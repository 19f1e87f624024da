"""Products by tiles of the result: whatever adds up to an entry of the result meets in one task, so
products and partial sums are neither stored nor shuffled.

A tile is a range of rows of A and a range of columns of B. Each range is packed into one row of
small integers and shuffled once, to a partition of its own; the tasks are the pairs of partitions
(a Cartesian product), and each reads its two ranges from there. So the disk holds every entry
once, however many tiles it meets, and a pair without a block of inner indices in common is left
before it is unpacked. Within a tile the rows of A are cut into slices by their exact number of
products, and each slice is multiplied, added up and handed out by itself. Memory is bounded by
the entries of a tile and the products of a slice, whatever the size of the matrices.

Products whose entries are blocks still travel as triplets to every tile that they meet."""

from __future__ import annotations

import pickle

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hypermat.functions.semiring import Semiring
from hypermat.kernels.blocks import Compressed
from hypermat.kernels.vector import _reduce
from hypermat.matrix import SparseMatrix
from hypermat.operators.product import _arrow, _check, intersect, merge_sum
from hypermat.scratch import cut, shuffles_dropped

#: Most entries that a range of rows of A, or of columns of B, has in one tile.
ENTRIES = 1_200_000
#: Products that a tile has on average where ranges can still be halved: few entries can make many.
TILE_PRODUCTS = 4_000_000
#: Most products of a slice, and most rows; the dense kernel, whose cells grow with all three
#: extents, gets fewer rows, and lines of B by lines times entries.
SLICE = 500_000
SLICE_ROWS = 2048
DENSE_ROWS = 64
DENSE_CELLS = 4_000_000
#: Products of a tile above which its rows and columns are salted over several tasks.
SALT_PRODUCTS = 16_000_000
#: Kernels that visit every column of a block, empty or not.
WALKERS = ("column_spa_csc",)
#: Entries that are packed together before the shuffle, and bits of the masks by which ranges are
#: known to have a block of inner indices in common.
PACKED = 400_000
MASK_BITS = 256
#: Seed by which the rows and columns of a range are salted.
RANGE_SEED = 0xC2B2AE3D27D4EB4F
#: Finest ranges that entries are counted by; also the most ranges of a side.
RANGES = 4096


def _bin(index: str, extent: int, bins: int):
    return F.greatest(F.lit(0), F.least(F.lit(bins - 1), F.floor(F.col(index) / F.lit(max(1, extent)) * bins))).cast("int")


def _sizes(df: DataFrame, index: str, extent: int) -> np.ndarray:
    """Entries in equal ranges of an index, as many as a power of two."""
    bins = 1
    while bins < min(RANGES, extent):
        bins *= 2
    sizes = np.zeros(bins, np.int64)
    for r in df.groupBy(_bin(index, extent, bins).alias("b")).agg(F.count("*").alias("n")).collect():
        sizes[r["b"]] = r["n"]
    return sizes


def _fullest(sizes: np.ndarray, q: int) -> int:
    return int(sizes.reshape(q, -1).sum(1).max())


def _grid(a: SparseMatrix, b: SparseMatrix, entries: int) -> tuple[int, int, int]:
    """Ranges of rows of A and of columns of B, halved until the fullest has at most ``entries`` entries
    and a tile ``TILE_PRODUCTS`` products on average; and the parts that tiles are cut into by the
    inner index, which are more than one where a single line is longer than ``entries``."""
    from hypermat.plans.measures import flops

    sides = [_sizes(a.df, "row", a.nrows), _sizes(b.df, "col", b.ncols)]
    q = [1, 1]
    for i, sizes in enumerate(sides):
        while q[i] < len(sizes) and _fullest(sizes, q[i]) > entries:
            q[i] *= 2
    made = flops(a, b) or 0
    while made > TILE_PRODUCTS * q[0] * q[1]:
        open_sides = [i for i in (0, 1) if q[i] < len(sides[i])]
        if not open_sides:
            break
        q[max(open_sides, key=lambda i: _fullest(sides[i], q[i]))] *= 2
    return q[0], q[1], max(1, *(-(-_fullest(x, n) // entries) for x, n in zip(sides, q)))


def _tiles(a: SparseMatrix, b: SparseMatrix, entries: int):
    """(tile, side, k, x, val) of both sides, and the number of inner ranges that a tile is cut by."""
    qm, qn, groups = _grid(a, b, entries)
    qk = groups * max(1, -(-256 // groups))
    left = a.df.select(_bin("row", a.nrows, qm).alias("ti"), _bin("col", a.ncols, qk).alias("bk"), F.col("col").alias("k"), F.col("row").alias("x"), "val")
    right = b.df.select(_bin("col", b.ncols, qn).alias("tj"), _bin("row", b.nrows, qk).alias("bk"), F.col("row").alias("k"), F.col("col").alias("x"), "val")
    blocks = cut(left.select("ti", "bk").distinct().join(right.select("tj", "bk").distinct(), "bk"), "tile-blocks")
    tile = ((F.col("ti").cast("bigint") * qn + F.col("tj")) * groups + F.floor(F.col("bk") * groups / F.lit(qk))).alias("tile")
    cells = [side.join(blocks, on).select(tile, F.lit(n).alias("side"), "k", "x", "val") for n, (side, on) in enumerate(((left, ["ti", "bk"]), (right, ["tj", "bk"])))]
    return cells[0].unionByName(cells[1]), groups


def _column(column) -> np.ndarray:
    """A column as an array; lists of one length as its rows."""
    if pa.types.is_list(column.type):
        return column.flatten().to_numpy(zero_copy_only=False).reshape(len(column), -1)
    return column.to_numpy(zero_copy_only=False)


def each_tile(batches):
    """The columns after the first, in pieces, of the rows that share the first; such rows come one
    after the other. Pieces are copied, so that none keeps its whole batch."""
    tile, held = None, []
    for batch in batches:
        if not batch.num_rows:
            continue
        columns = [_column(batch.column(i)) for i in range(batch.num_columns)]
        edges = np.flatnonzero(np.append(True, columns[0][1:] != columns[0][:-1]))
        for low, high in zip(edges, np.append(edges[1:], batch.num_rows)):
            if columns[0][low] != tile:
                if held:
                    yield held
                tile, held = columns[0][low], []
            held.append([c[low:high].copy() for c in columns[1:]])
    if held:
        yield held


def _parts(held: list, side: int):
    """k, x and val of one side of a tile."""
    k, x, v = (np.concatenate([h[i][h[0] == side] for h in held]) for i in (1, 2, 3))
    return k, x, v


def _pack(columns) -> bytes:
    """Arrays of one length in few bytes: integers by their differences where they ascend, or from the
    least of them, in the narrowest type that holds them."""
    out = []
    for x in columns:
        if x.dtype.kind not in "iu" or not len(x):
            out.append(("object", 0, x.tolist()) if x.dtype.kind == "O" else (x.dtype.str, 0, x.tobytes()))
            continue
        low, wide = int(x.min()), x.astype(np.int64).view(np.uint64)
        rising = bool((x[1:] >= x[:-1]).all())
        step = np.diff(wide, prepend=wide[:1]) if rising else wide - np.int64(low).view(np.uint64)
        out.append(("rising" if rising else "above", low, step.astype(np.min_scalar_type(int(step.max())))))
    return pickle.dumps(out, protocol=5)


def _unpack(blob: bytes) -> list[np.ndarray]:
    out = []
    for kind, low, x in pickle.loads(blob):
        if kind in ("rising", "above"):
            wide = x.astype(np.uint64)
            out.append(((np.cumsum(wide, dtype=np.uint64) if kind == "rising" else wide) + np.int64(low).view(np.uint64)).view(np.int64))
        elif kind == "object":
            array = np.empty(len(x), object)
            array[:] = x
            out.append(array)
        else:
            out.append(np.frombuffer(x, kind))
    return out


def _range_of(x: np.ndarray, extent: int, bins: int) -> np.ndarray:
    """As :func:`_bin`."""
    return np.clip(np.floor(x / max(1, extent) * bins), 0, bins - 1).astype(np.int64)


def _ranges(m: SparseMatrix, left: bool, q: int, groups: int, salts: np.ndarray | None = None) -> DataFrame:
    """(part, grp, m0..m3, entries): a row for each range of rows of a left operand, or of columns of a right
    one, and each group of inner indices, in a partition of its own. Entries are packed, by row and
    inner index on the left, by inner index and column on the right; columns of ``m`` after val go with
    them. The masks tell which blocks of inner indices are held. A range with salts is that many rows."""
    salts = np.ones(q, np.int64) if salts is None else salts
    first, parts = np.cumsum(salts) - salts, int(salts.sum()) * groups
    names = ["row", "col"] if left else ["col", "row"]
    extent, inner = (m.nrows, m.ncols) if left else (m.ncols, m.nrows)
    blocks = groups * max(1, -(-MASK_BITS // groups))
    each = blocks // groups

    def ordered(k, x):
        return np.lexsort((k, x) if left else (x, k))

    def pack(batches):
        def packed(held):
            x, k, *values = (np.concatenate(c) for c in zip(*held))
            t = _range_of(x, extent, q)
            part = (first[t] + _piece(x, salts[t], RANGE_SEED)) * groups + _range_of(k, inner, blocks) // each
            order = np.argsort(part, kind="stable")
            bounds = np.flatnonzero(np.append(True, part[order][1:] != part[order][:-1]))
            found, blobs = [], []
            for mine in np.split(order, bounds[1:]):
                mine = mine[ordered(k[mine], x[mine])]
                found.append(int(part[mine[0]]))
                blobs.append(_pack([c[mine] for c in (k, x, *values)]))
            return pa.RecordBatch.from_arrays([pa.array(found, pa.int32()), pa.array(blobs, pa.binary())], names=["part", "entries"])

        held, n = [], 0
        for batch in batches:
            if batch.num_rows:
                held.append([_column(batch.column(i)).copy() for i in range(batch.num_columns)])
                n += batch.num_rows
            if n >= PACKED:
                yield packed(held)
                held, n = [], 0
        if held:
            yield packed(held)

    def merge(batches):
        part, held = None, []
        for batch in batches:
            for at in range(batch.num_rows):
                part = batch.column(0)[at].as_py()
                held.append(_unpack(batch.column(1)[at].as_py()))
        if not held:
            return
        columns = [np.concatenate(c) for c in zip(*held)]
        held = None
        order = ordered(columns[0], columns[1])
        columns = [c[order] for c in columns]
        bits = np.zeros(MASK_BITS, bool)
        bits[np.unique(_range_of(columns[0], inner, blocks)) % each] = True
        masks = np.packbits(bits).view(np.int64)
        yield pa.RecordBatch.from_arrays([pa.array([part], pa.int32()), pa.array([part % groups], pa.int32()), *(pa.array([int(w)], pa.int64()) for w in masks), pa.array([_pack(columns)], pa.binary())], names=["part", "grp", "m0", "m1", "m2", "m3", "entries"])

    cells = m.df.select(*names, *(c for c in m.df.columns if c not in names)).mapInArrow(pack, "part int, entries binary")
    merged = cells.repartitionById(parts, F.col("part")).mapInArrow(merge, "part int, grp int, m0 bigint, m1 bigint, m2 bigint, m3 bigint, entries binary")
    return merged.repartitionById(parts, F.col("part"))


def _meetings(left: DataFrame, right: DataFrame, parts: int) -> DataFrame:
    """(tile, a, b): packed entries of every pair of ranges that may meet, each pair in a task of its own."""
    x, y = left.alias("x"), right.alias("y").hint("shuffle_replicate_nl")
    common = [F.col(f"x.{w}").bitwiseAND(F.col(f"y.{w}")) != 0 for w in ("m0", "m1", "m2", "m3")]
    pairs = x.join(y, (F.col("x.grp") - F.col("y.grp") == 0) & (common[0] | common[1] | common[2] | common[3]))
    return pairs.select((F.col("x.part").cast("bigint") * parts + F.col("y.part")).alias("tile"), F.col("x.entries").alias("a"), F.col("y.entries").alias("b"))


def _each_meeting(batches):
    """k, x, val and what goes with them, of both sides of each tile."""
    for batch in batches:
        for at in range(batch.num_rows):
            yield _unpack(batch.column(1)[at].as_py()), _unpack(batch.column(2)[at].as_py())


def _written(a: SparseMatrix, b: SparseMatrix) -> tuple[SparseMatrix, SparseMatrix]:
    """Both operands, written once, since they are counted before they are dealt out."""
    with shuffles_dropped(a.df.sparkSession):
        return a.with_df(cut(a.df, "tile-a")), b.with_df(cut(b.df, "tile-b"))


def _slices(rows: np.ndarray, products: np.ndarray, most: int, most_rows: int):
    """Bounds of runs of whole rows with at most about ``most`` products each."""
    first = np.flatnonzero(np.append(True, rows[1:] != rows[:-1]))
    work = np.add.reduceat(products, first)
    ends = np.append(first[1:], len(rows))
    low, n = 0, len(first)
    total = np.cumsum(work)
    while low < n:
        before = total[low] - work[low]
        high = max(low + 1, min(low + most_rows, int(np.searchsorted(total, before + most, side="right"))))
        yield first[low], ends[high - 1]
        low = high


def _held(values: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distinct values in order, and the place of each among them; without a sort where they are near
    one another."""
    low = int(values.min())
    span = int(values.max()) - low + 1
    if span > 4 * len(values) + 1024:
        return np.unique(values, return_inverse=True)
    there = np.zeros(span, bool)
    there[values - low] = True
    names = np.flatnonzero(there)
    place = np.empty(span, np.int64)
    place[names] = np.arange(len(names))
    return names + low, place[values - low]


def _dense_runs(lines: np.ndarray, size: np.ndarray) -> np.ndarray:
    """Number of the run of each line, where a run's lines times its entries fit ``DENSE_CELLS``."""
    names, place = _held(lines)
    run, count, entries, out = 0, 0, 0, np.zeros(len(names), np.int64)
    for i, n in enumerate(size[names].tolist()):
        if count and (count + 1) * (entries + n) > DENSE_CELLS:
            run, count, entries = run + 1, 0, 0
        count, entries, out[i] = count + 1, entries + n, run
    return out[place]


def _tile_product(left, right, kernel: str, run, s: Semiring, q: int, inner: int, most: int):
    """Rows, columns, values of one tile, a slice at a time. A's entries come by row, B's by inner index
    and column. Lines that hold nothing are left out of both operands before a kernel sees them,
    but for the columns of kernels that walk all of a block. A fourth column of B tells which
    inner indices are light: products of those are expanded, whatever the kernel of the others."""
    ka, ra, va = left
    kb, cb, vb, *light = right
    if not len(ka) or not len(kb):
        return
    names, first = np.unique(kb, return_index=True)
    size = np.diff(np.append(first, len(kb)))
    at = np.minimum(np.searchsorted(names, ka), len(names) - 1)
    held_a = names[at] == ka
    ka, ra, va, at = ka[held_a], ra[held_a], va[held_a], at[held_a]
    if not len(ka):
        return
    light = light[0][first] if light else np.zeros(len(names), bool)
    every = np.arange(cb.min(), cb.max() + 1) if kernel in WALKERS else None
    for low, high in _slices(ra, size[at], most, DENSE_ROWS if kernel == "dense" else SLICE_ROWS):
        found = []
        lines, k = at[low:high], ka[low:high]
        thin = light[lines]
        block = np.full(len(lines), -1)
        if not thin.all():
            block[~thin] = _dense_runs(lines[~thin], size) if kernel == "dense" else k[~thin] * q // max(1, inner)
        for bk in np.unique(block):
            here = np.flatnonzero(block == bk)
            row_names, rows = _held(ra[low:high][here])
            used, inner_a = _held(lines[here])
            length = size[used]
            entries = np.repeat(first[used] - np.cumsum(length) + length, length) + np.arange(int(length.sum()))
            col_names, cols = (every, cb[entries] - every[0]) if kernel in WALKERS else _held(cb[entries])
            left = Compressed.of(inner_a, rows, va[low:high][here], len(used))
            # Entries of B stand by row already, so its row form needs no sort.
            turned = Compressed(np.arange(len(used)), np.append(0, np.cumsum(length)), cols, vb[entries], len(used))
            r, c, v = run("vector" if bk < 0 else kernel, left, turned, s, (len(row_names), len(used), len(col_names)))
            found.append((row_names[r], col_names[c], v))
        if len(found) == 1:
            yield found[0]
        else:
            yield _reduce(*(np.concatenate(x) for x in zip(*found)), s)


def _run(kernel: str, left: Compressed, turned: Compressed, s: Semiring, extents):
    from hypermat.operators.blocked import ROW_FORM, run_kernel

    m, k, n = extents
    right = turned if kernel in ROW_FORM else turned.turned(n)
    return run_kernel(kernel, left, right, s, m, n, k)[:3]


def tiled(a: SparseMatrix, b: SparseMatrix, q: int = 1, kernel: str = "auto", semiring: Semiring | None = None, entries: int | None = None, products: int | None = None, light_under: int | None = None) -> SparseMatrix:
    """C = A B. Within a tile a sequential kernel runs for each of the ``q`` ranges of the inner index
    that hold something, and their results are added by position. Inner indices with fewer than
    ``light_under`` products in all are expanded instead, and added in the same task."""
    _check(a, b)
    s = semiring or a.semiring
    a, b = _written(a, b)
    qm, qn, groups = _grid(a, b, entries or ENTRIES)
    kind, inner, most = _arrow(a.df.schema["val"].dataType), a.ncols, products or SLICE
    if light_under is not None:
        b = _lightness(a, b, light_under)

    def run(batches):
        for left, right in _each_meeting(batches):
            for rows, cols, values in _tile_product(left, right, kernel, _run, s, q, inner, most):
                yield pa.RecordBatch.from_arrays([pa.array(rows, pa.int64()), pa.array(cols, pa.int64()), pa.array(values).cast(kind)], names=["row", "col", "val"])

    pairs = _meetings(_ranges(a, True, qm, groups), _ranges(b, False, qn, groups), qn * groups)
    found = pairs.mapInArrow(run, f"row bigint, col bigint, val {s.kind}")
    return SparseMatrix(merge_sum(found, s) if groups > 1 else found, a.nrows, b.ncols, s)


def _lightness(a: SparseMatrix, b: SparseMatrix, threshold: int) -> SparseMatrix:
    """B with a fourth column: its inner index has fewer than ``threshold`` products."""
    from dataclasses import replace

    heavy = intersect(a, b).where(F.col("size_a") * F.col("size_b") >= threshold).select(F.col("k").alias("row"), F.lit(False).alias("light"))
    with shuffles_dropped(b.df.sparkSession):
        return replace(b, df=cut(b.df.join(heavy, "row", "left").select("row", "col", "val", F.coalesce("light", F.lit(True)).alias("light")), "tile-b"))


def _salts(pieces):
    """Pieces that rows and columns are dealt into, about ``pieces`` pairs in all, as square as sizes allow."""
    ga = F.least("size_a", pieces, F.ceil(F.sqrt(pieces * F.col("size_a") / F.col("size_b"))))
    return [F.greatest(F.lit(1), ga).cast("bigint").alias("ga"), F.greatest(F.lit(1), F.least("size_b", F.ceil(pieces / F.greatest(F.lit(1), ga)))).cast("bigint").alias("gb")]


def _salted_tiles(a: SparseMatrix, b: SparseMatrix, entries: int, most: int):
    """(tile, a, b) as :func:`_meetings` gives it, but ranges of tiles with more than ``most`` products are cut
    further: their rows and columns are salted into as many pieces as the tile's products ask for, in
    the proportion of its heaviest inner index, and each pair of pieces is a tile of its own."""
    qm, qn, groups = _grid(a, b, entries)
    blocks = groups * max(1, -(-MASK_BITS // groups))
    group = F.floor(_bin("col", a.ncols, blocks) * groups / F.lit(blocks)).alias("group")
    left = a.df.select(F.col("col").alias("k"), group, _bin("row", a.nrows, qm).alias("ti")).groupBy("k", "group", "ti").agg(F.count("*").alias("size_a"))
    right = b.df.select(F.col("row").alias("k"), _bin("col", b.ncols, qn).alias("tj")).groupBy("k", "tj").agg(F.count("*").alias("size_b"))
    sized = F.struct(F.col("size_a") * F.col("size_b"), "size_a", "size_b")
    made = left.join(right, "k").groupBy("ti", "tj", "group").agg(F.sum(F.col("size_a") * F.col("size_b")).alias("n"), F.max(sized).alias("heaviest"))
    wide = made.where(F.col("n") > most).select("ti", "tj", "n", "heaviest.size_a", "heaviest.size_b").select("ti", "tj", *_salts(F.ceil(F.col("n") / F.lit(most))))
    salts = [np.ones(qm, np.int64), np.ones(qn, np.int64)]
    with shuffles_dropped(a.df.sparkSession):
        wide = cut(wide, "tile-salts")
        for side, (at, pieces) in enumerate((("ti", "ga"), ("tj", "gb"))):
            for r in wide.groupBy(at).agg(F.max(pieces).alias("n")).collect():
                salts[side][r[at]] = r["n"]
    pairs = _meetings(_ranges(a, True, qm, groups, salts[0]), _ranges(b, False, qn, groups, salts[1]), int(salts[1].sum()) * groups)
    return pairs, groups


def _piece(x: np.ndarray, pieces, seed: int = 0x9E3779B97F4A7C15) -> np.ndarray:
    """Salt of each row or column. Tiles are cut by another seed than ranges are."""
    mixed = x.astype(np.uint64) * np.uint64(seed)
    return ((mixed >> np.uint64(33)) % np.asarray(pieces, np.uint64)).astype(np.int64)


def _salted_tile(left, right, s: Semiring, tile_products: int, most: int):
    """Rows, columns, values of one tile, a pair of pieces at a time, so that no inner index lays out many
    more than ``tile_products`` products at once, nor all of them together more than about ``most``."""
    (ka, ra, va), (kb, cb, vb) = left, right
    if not len(ka) or not len(kb):
        return
    names, line_b = _held(kb)
    line_a = np.minimum(np.searchsorted(names, ka), len(names) - 1)
    there = names[line_a] == ka
    ra, va, line_a = ra[there], va[there], line_a[there]
    if not len(ra):
        return
    if va.dtype.kind == vb.dtype.kind == "i" and max(map(abs, (int(va.min()), int(va.max())))) * max(map(abs, (int(vb.min()), int(vb.max())))) * len(ra) >= 1 << 62:
        va, vb = va.astype(object), vb.astype(object)  # a sum beyond 64 bits is an error, as in Spark
    size_a, size_b = np.bincount(line_a, minlength=len(names)), np.bincount(line_b, minlength=len(names))
    heaviest = int(np.argmax(size_a * size_b))
    x, y = int(size_a[heaviest]), int(size_b[heaviest])
    pieces = -(-x * y // tile_products)
    pa = max(1, min(x, pieces, int(np.ceil(np.sqrt(pieces * x / y)))))
    pb = max(1, min(y, -(-pieces // pa)))
    col_names, cols = _held(cb)
    salt = _piece(cb, pb)
    right = []
    for v in range(pb):
        mine = np.flatnonzero(salt == v)
        mine = mine[np.argsort(line_b[mine], kind="stable")]
        size = np.bincount(line_b[mine], minlength=len(names))
        right.append((cols[mine], vb[mine], size, np.cumsum(size) - size))
    salt = _piece(ra, pa)
    for u in range(pa):
        mine = np.flatnonzero(salt == u)
        mine = mine[np.argsort(ra[mine], kind="stable")]
        rows, left, lines = ra[mine], va[mine], line_a[mine]
        for cols, values, size, first in right:
            length = size[lines]
            if not len(rows) or not length.any():
                continue
            for low, high in _slices(rows, length, most, len(rows)):
                n = length[low:high]
                at = np.repeat(first[lines[low:high]] - np.cumsum(n) + n, n) + np.arange(int(n.sum()))
                row_names, at_row = _held(rows[low:high])
                i, j, x = _reduce(np.repeat(at_row, n), cols[at], s.np_times(np.repeat(left[low:high], n), values[at]), s)
                yield row_names[i], col_names[j], x


def salted(a: SparseMatrix, b: SparseMatrix, semiring: Semiring | None = None, tile_products: int = TILE_PRODUCTS, entries: int | None = None, most: int | None = None) -> SparseMatrix:
    """C = A B with salted rows and columns. Salts are functions of a row or a column alone, so
    whatever adds up to a position meets in one task, and sums are not shuffled."""
    _check(a, b)
    s = semiring or a.semiring
    a, b = _written(a, b)
    pairs, groups = _salted_tiles(a, b, entries or ENTRIES, most or SALT_PRODUCTS)
    kind = _arrow(a.df.schema["val"].dataType)

    def run(batches):
        for left, right in _each_meeting(batches):
            for rows, cols, values in _salted_tile(left, right, s, tile_products, SLICE):
                yield pa.RecordBatch.from_arrays([pa.array(rows, pa.int64()), pa.array(cols, pa.int64()), pa.array(values).cast(kind)], names=["row", "col", "val"])

    found = pairs.mapInArrow(run, f"row bigint, col bigint, val {s.kind}")
    return SparseMatrix(merge_sum(found, s) if groups > 1 else found, a.nrows, b.ncols, s)


def _block_tile(held, size: int):
    """Rows, columns and values of one tile of a product whose entries are blocks, some rows at a time:
    blocks of one inner index are multiplied at once and added to dense sums."""
    (ka, ra, va), (kb, cb, vb) = _parts(held, 0), _parts(held, 1)
    if not len(ka) or not len(kb):
        return
    names, cols = _held(cb)
    order = np.argsort(kb, kind="stable")
    kb, cols, vb = kb[order], cols[order], vb[order].reshape(-1, size, size)
    order = np.argsort(ra, kind="stable")
    ka, ra, va = ka[order], ra[order], va[order].reshape(-1, size, size)
    row_names, rows = _held(ra)
    most = max(1, DENSE_CELLS // (len(names) * size * size))
    for top in range(0, len(row_names), most):
        low, high = np.searchsorted(rows, [top, top + most])
        k, r, x = ka[low:high], rows[low:high] - top, va[low:high]
        shape = (min(most, len(row_names) - top), len(names))
        sums, there = np.zeros((*shape, size, size)), np.zeros(shape, bool)
        by_k = np.argsort(k, kind="stable")
        for mine in np.split(by_k, np.flatnonzero(np.diff(k[by_k])) + 1):
            first, last = np.searchsorted(kb, [k[mine[0]], k[mine[0]] + 1])
            if first == last:
                continue
            made = x[mine].reshape(-1, size) @ vb[first:last].transpose(1, 0, 2).reshape(size, -1)
            at = np.ix_(r[mine], cols[first:last])
            np.add.at(sums, at, made.reshape(len(mine), size, last - first, size).transpose(0, 2, 1, 3))
            there[at] = True
        i, j = np.nonzero(there)
        yield row_names[top + i], names[j], sums[i, j].reshape(len(i), -1)


def block_values(a: DataFrame, b: DataFrame, size: int) -> DataFrame:
    """(row, col, val): product of matrices whose entries are ``size`` x ``size`` blocks, row-major
    arrays of double."""
    spark = a.sparkSession
    a, b = cut(a, "tile-a"), cut(b, "tile-b")
    x, y = a.agg(F.max("row"), F.max("col")).first(), b.agg(F.max("row"), F.max("col")).first()
    inner = max(x[1] or 0, y[0] or 0) + 1
    cells, groups = _tiles(SparseMatrix(a, (x[0] or 0) + 1, inner), SparseMatrix(b, inner, (y[1] or 0) + 1), max(1, ENTRIES // (size * size)))

    def run(batches):
        for held in each_tile(batches):
            for rows, cols, values in _block_tile(held, size):
                for low in range(0, len(rows), 20_000):
                    v = values[low : low + 20_000]
                    lists = pa.ListArray.from_arrays(pa.array(np.arange(len(v) + 1) * size * size, pa.int32()), pa.array(v.reshape(-1)))
                    yield pa.RecordBatch.from_arrays([pa.array(rows[low : low + 20_000], pa.int64()), pa.array(cols[low : low + 20_000], pa.int64()), lists], names=["row", "col", "val"])

    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    found = cells.repartition(parts, "tile").sortWithinPartitions("tile").mapInArrow(run, "row bigint, col bigint, val array<double>")
    if groups == 1:
        return found
    summed = found.select("row", "col", F.posexplode("val").alias("at", "v")).groupBy("row", "col", "at").agg(F.sum("v").alias("v"))
    return summed.groupBy("row", "col").agg(F.transform(F.sort_array(F.collect_list(F.struct("at", "v"))), lambda s: s["v"]).alias("val"))
