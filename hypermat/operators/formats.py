"""Storage forms of whole matrices as DataFrames, and lookups on them."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hypermat.matrix import SparseMatrix
from hypermat.operators.product import SEGMENT_BITS, exclusive_offsets, segments
from hypermat.scratch import cut


def to_csc(m: SparseMatrix) -> DataFrame:
    """(line, seg, ptr, entries): every column, empty ones too, in segments of bounded length; ptr is
    where the segment begins in the entry arrays, entries hold (ir, num) by row. A baseline form:
    its rows grow with the dimension."""
    return _plain(m, "col", "row", m.ncols)


def to_csr(m: SparseMatrix) -> DataFrame:
    return _plain(m, "row", "col", m.nrows)


def _plain(m: SparseMatrix, major: str, minor: str, extent: int) -> DataFrame:
    held = segments(m, major, minor, "line", ("ir", "num"))
    every = m.df.sparkSession.range(extent).select(F.col("id").alias("line")).join(held, "line", "left")
    none = F.array().cast(held.schema["entries"].dataType)
    sized = every.select("line", F.coalesce("seg", F.lit(0)).alias("seg"), F.coalesce("entries", none).alias("entries"))
    return exclusive_offsets(sized.withColumn("size", F.size("entries").cast("bigint")), ["line", "seg"], "size", "ptr").select("line", "seg", "ptr", "entries")


def pointers(m: SparseMatrix, axis: str = "col") -> DataFrame:
    """(line, ptr): the pointer array alone, one entry more than lines."""
    extent = m.ncols if axis == "col" else m.nrows
    sizes = m.df.groupBy(F.col(axis).alias("line")).agg(F.count("*").alias("n"))
    every = m.df.sparkSession.range(extent + 1).select(F.col("id").alias("line")).join(sizes, "line", "left").select("line", F.coalesce("n", F.lit(0)).alias("n"))
    return exclusive_offsets(every, "line", "n", "ptr").select("line", "ptr")


def pointer_diff(ptr: DataFrame) -> DataFrame:
    """(line, n): entries per line, from neighbouring pointers. Pointers meet their followers by a
    join on the line number, so no window spans the table."""
    after = ptr.select((F.col("line") - 1).alias("line"), F.col("ptr").alias("after"))
    return ptr.join(after, "line").select("line", (F.col("after") - F.col("ptr")).alias("n"))


def to_dcc(m: SparseMatrix) -> DataFrame:
    """(jc, seg, ordinal, cp, entries): the non-empty columns in ascending order, in segments of
    bounded length; ordinal numbers the columns, cp is where the segment begins in the entry arrays,
    entries hold (ir, num) by row. The column count n is never used."""
    return _compressed(m, "col", "row")


def to_dcr(m: SparseMatrix) -> DataFrame:
    return _compressed(m, "row", "col")


def _compressed(m: SparseMatrix, major: str, minor: str) -> DataFrame:
    return _placed(segments(m, major, minor, "jc", ("ir", "num")))


def _placed(lines: DataFrame) -> DataFrame:
    """Segments (jc, seg, entries) with the ordinals of their lines and their offsets."""
    sized = lines.withColumn("size", F.size("entries").cast("bigint"))
    offset = exclusive_offsets(sized, ["jc", "seg"], "size", "cp")
    heads = offset.groupBy("jc").agg(F.min("seg").alias("head"))
    numbered = exclusive_offsets(heads.withColumn("one", F.lit(1).cast("bigint")), "jc", "one", "ordinal")
    return offset.join(numbered.select("jc", "ordinal"), "jc").select("jc", "seg", "ordinal", "cp", "entries")


def csc_to_dcc(ptr: DataFrame) -> DataFrame:
    """(jc, ordinal, cp) from plain pointers: repeated ones go."""
    held = pointer_diff(ptr).where("n > 0").withColumnRenamed("line", "jc").withColumn("one", F.lit(1).cast("bigint"))
    placed = exclusive_offsets(exclusive_offsets(held, "jc", "n", "cp"), "jc", "one", "ordinal")
    return placed.select("jc", "ordinal", "cp")


def chunking(m: SparseMatrix, axis: str = "col") -> dict:
    """Compression factor and chunk length of the index over non-empty lines."""
    n = m.ncols if axis == "col" else m.nrows
    held = m.df.agg(F.count_distinct(axis)).first()[0]
    return {"n": n, "held": held, "cf": (n + 1) / held if held else None, "chunk": -(-(n + 1) // held) if held else n + 1}


def aux_index(dcc: DataFrame, n: int, chunk: int) -> DataFrame:
    """(chunk, first): ordinal of the first non-empty column in this chunk or a later one. Each
    column meets the one before it by a join on the ordinal, and the first column of a chunk fills
    the chunks since; behind the last column stands the number of columns."""
    lines = cut(dcc.select("ordinal", F.floor(F.col("jc") / chunk).alias("chunk")).distinct(), "chunks")
    before = lines.select((F.col("ordinal") + 1).alias("ordinal"), F.col("chunk").alias("prior"))
    heads = lines.join(before, "ordinal", "left").where("prior is null or prior < chunk")
    filled = heads.select(F.explode(F.sequence(F.coalesce(F.col("prior") + 1, F.lit(0).cast("bigint")), F.col("chunk"))).alias("chunk"), F.col("ordinal").alias("first"))
    end = lines.agg(F.max("chunk").alias("chunk"), F.count("*").alias("lines")).first()
    behind = dcc.sparkSession.range(0 if end["chunk"] is None else end["chunk"] + 1, -(-n // chunk) + 1)
    return filled.unionByName(behind.select(F.col("id").alias("chunk"), F.lit(end["lines"]).cast("bigint").alias("first")))


def chunk_stats(m: SparseMatrix, chunk: int, axis: str = "col") -> DataFrame:
    """(chunk, lines, nnz) of chunks that hold something: the skew of non-empty lines."""
    lines = m.df.groupBy(axis).agg(F.count("*").alias("n"))
    return lines.groupBy(F.floor(F.col(axis) / chunk).alias("chunk")).agg(F.count("*").alias("lines"), F.sum("n").alias("nnz"))


def get(m: SparseMatrix, i: int, j: int):
    """One element; the zero of the semiring where nothing is stored. The filter reaches the scan."""
    found = m.df.where((F.col("row") == i) & (F.col("col") == j)).select("val").first()
    return m.semiring.zero if found is None else found["val"]


def get_many(m: SparseMatrix, positions: DataFrame) -> DataFrame:
    """(row, col, val) of each asked position, zero where nothing is stored."""
    return positions.select("row", "col").join(m.df, ["row", "col"], "left").select("row", "col", F.coalesce("val", m.semiring.zero_column()).alias("val"))


def column(m: SparseMatrix, j: int) -> DataFrame:
    return m.df.where(F.col("col") == j)


def row(m: SparseMatrix, i: int) -> DataFrame:
    return m.df.where(F.col("row") == i)


def assemble(runs: DataFrame, order: str = "row") -> DataFrame:
    """Compressed lines (jc, seg, ordinal, cp, entries) of a product whose partitions are sorted runs,
    one range after the other (``outer``). A segment begins in the entry arrays where its first
    triplet stands: its place in its run, plus the lengths of the runs before, one number per run."""
    major, minor = ("row", "col") if order == "row" else ("col", "row")
    kept = cut(runs.withColumn("__at", F.monotonically_increasing_id()), "runs").withColumn("__run", F.shiftright("__at", 33))
    before, at = [], 0
    for r in sorted((r["__run"], r["n"]) for r in kept.groupBy("__run").agg(F.count("*").alias("n")).collect()):
        before.append((r[0], at))
        at += r[1]
    table = runs.sparkSession.createDataFrame(before or [(0, 0)], "__run bigint, __before bigint")
    place = F.col("__at").bitwiseAND((1 << 33) - 1) + F.col("__before")
    item = F.struct(F.col(minor).alias("ir"), F.col("val").alias("num"))
    lines = kept.join(F.broadcast(table), "__run").groupBy(F.col(major).alias("jc"), F.shiftright(minor, SEGMENT_BITS).alias("seg")).agg(F.min(place).alias("cp"), F.sort_array(F.collect_list(item)).alias("entries"))
    lines = cut(lines, "lines")
    heads = lines.select("jc").distinct().withColumn("one", F.lit(1).cast("bigint"))
    return lines.join(exclusive_offsets(heads, "jc", "one", "ordinal").select("jc", "ordinal"), "jc").select("jc", "seg", "ordinal", "cp", "entries")


def entries_of(lines: DataFrame, line: str = "jc") -> DataFrame:
    """(line, ir, num): the entries of any of the line forms, one row each."""
    return lines.select(F.col(line).alias("line"), F.inline("entries"))


def dual(m: SparseMatrix) -> tuple[SparseMatrix, SparseMatrix]:
    """The matrix in both layouts, sorted by column and sorted by row; written once each."""
    by = lambda *keys: m.with_df(cut(m.df.repartitionByRange(*keys).sortWithinPartitions(*keys), "layout"))
    return by("col", "row"), by("row", "col")


def split2d(m: SparseMatrix, q: int) -> DataFrame:
    """Triplets with their block coordinates in a q x q grid, indices rebased to the block. Any q
    works: block = floor(index * q / n)."""
    block = lambda c, n: F.floor(F.col(c) * q / F.lit(n)).cast("int")
    return m.df.select(block("row", max(1, m.nrows)).alias("bi"), block("col", max(1, m.ncols)).alias("bj"), "row", "col", "val")


def merge2d(blocks: DataFrame, m: SparseMatrix, q: int) -> SparseMatrix:
    """The matrix whose q x q grid of block rows (``blocked.block_rows``, left form: bi, bk and the
    rebased entry arrays ar, ac, av) is given: indices get their block's first index back."""
    first = lambda b, n: F.ceil(F.col(b) * F.lit(max(1, n)) / q).cast("bigint")
    cells = blocks.select("bi", "bk", F.explode(F.arrays_zip("ar", "ac", "av")).alias("e"))
    return m.with_df(cells.select((F.col("e.ar") + first("bi", m.nrows)).alias("row"), (F.col("e.ac") + first("bk", m.ncols)).alias("col"), F.col("e.av").alias("val")))


def relabel(m: SparseMatrix, places: DataFrame, key: str = "k") -> SparseMatrix:
    """P A P': both indices replaced through (key, place)."""
    p = cut(places.select(F.col(key).alias("k"), "place"), "places")
    left = m.df.join(p.select(F.col("k").alias("row"), F.col("place").alias("r2")), "row")
    both = left.join(p.select(F.col("k").alias("col"), F.col("place").alias("c2")), "col")
    return m.with_df(both.select(F.col("r2").alias("row"), F.col("c2").alias("col"), "val"))


def inverse(places: DataFrame, key: str = "k") -> DataFrame:
    return places.select(F.col("place").alias(key), F.col(key).alias("place"))


def relabel_columns(m: SparseMatrix, places: DataFrame, key: str = "k") -> SparseMatrix:
    p = places.select(F.col(key).alias("col"), F.col("place").alias("c2"))
    return m.with_df(m.df.join(p, "col").select("row", F.col("c2").alias("col"), "val"))
