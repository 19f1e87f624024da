"""Reading and writing matrices."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from hypermat.functions.semiring import PLUS_TIMES, SEMIRINGS, Semiring
from hypermat.matrix import SparseMatrix, from_triplets
from hypermat.plans.measures import matrix_stats

SCHEMA = "row bigint, col bigint, val {kind}"


def read_triplets(spark: SparkSession, path: str, form: str, nrows: int, ncols: int, semiring: Semiring = PLUS_TIMES, mode: str = "FAILFAST") -> SparseMatrix:
    """csv, json, parquet or orc with columns row, col, val. mode PERMISSIVE leaves malformed rows
    out, DROPMALFORMED likewise, FAILFAST raises."""
    schema = SCHEMA.format(kind=semiring.kind)
    reader = spark.read.schema(schema)
    if form in ("csv", "json"):
        reader = reader.option("mode", mode)
    df = getattr(reader, form)(path)
    if mode != "FAILFAST":
        df = df.where("row is not null and col is not null and val is not null")
    return from_triplets(df, "row", "col", "val", nrows, ncols, semiring)


def read_coordinate_text(spark: SparkSession, path: str, semiring: Semiring = PLUS_TIMES) -> SparseMatrix:
    """Coordinate exchange text: comment lines start with a percent sign, the first other line of
    the file holds rows, columns and entries, each further line a one-based position and a value
    (1 if absent). A folder of part files has that line as a comment, ``%size``, instead."""
    lines = spark.read.text(path).select(F.trim("value").alias("value"), F.monotonically_increasing_id().alias("n"))
    size = lines.where(F.col("value").startswith(_SIZE)).first()
    lines = lines.where(~F.col("value").startswith("%") & (F.col("value") != ""))
    if size is None:
        head = lines.orderBy("n").first()
        lines, header = lines.where(F.col("n") != head["n"]), head["value"]
    else:
        header = size["value"][len(_SIZE) :]
    nrows, ncols = (int(x) for x in header.split()[:2])
    body = lines.select(F.split("value", r"\s+").alias("p"))
    value = F.coalesce(F.try_element_at("p", F.lit(3)), F.lit("1")).cast(semiring.kind)
    return from_triplets(body, F.element_at("p", 1).cast("bigint") - 1, F.element_at("p", 2).cast("bigint") - 1, value, nrows, ncols, semiring)


_SIZE = "%size "


def write_coordinate_text(m: SparseMatrix, path: str) -> None:
    head = m.df.sparkSession.createDataFrame([(f"{_SIZE}{m.nrows} {m.ncols} {m.df.count()}",)], "value string").coalesce(1)
    body = m.df.select(F.concat_ws(" ", F.col("row") + 1, F.col("col") + 1, "val").alias("value"))
    head.unionByName(body).write.text(path)


def save(m: SparseMatrix, path: str, layout: str = "col", chunk_bits: int = 20, form: str = "parquet") -> None:
    """Triplets sorted by the layout's key within files that are partitioned by its high digits, so
    that a line lookup reads one folder and few row groups."""
    major, minor = ("col", "row") if layout == "col" else ("row", "col")
    placed = m.df.withColumn("chunk", F.shiftright(major, chunk_bits)).repartitionByRange("chunk", major).sortWithinPartitions("chunk", major, minor)
    placed.write.partitionBy("chunk").format(form).save(path)


def open_saved(spark: SparkSession, path: str, nrows: int, ncols: int, semiring: Semiring = PLUS_TIMES, form: str = "parquet") -> SparseMatrix:
    return SparseMatrix(spark.read.format(form).load(path).select("row", "col", "val"), nrows, ncols, semiring)


def save_blocks(m: SparseMatrix, path: str, q: int) -> None:
    from hypermat.operators.blocked import block_rows

    block_rows(m, q, True).write.partitionBy("bi").parquet(path)


def save_bucketed(m: SparseMatrix, table: str, buckets: int, key: str = "col") -> None:
    """A catalogue table bucketed and sorted by the inner index: repeated products on it need no
    exchange of this side."""
    m.df.write.bucketBy(buckets, key).sortBy(key).mode("overwrite").saveAsTable(table)


def save_stats(m: SparseMatrix, path: str) -> None:
    matrix_stats(m).withColumn("semiring", F.lit(m.semiring.name)).coalesce(1).write.parquet(path)


def load_stats(spark: SparkSession, path: str) -> dict:
    found = spark.read.parquet(path).first().asDict()
    found["semiring"] = SEMIRINGS.get(found["semiring"])
    return found


def bucketed(spark: SparkSession, table: str, nrows: int, ncols: int, semiring: Semiring = PLUS_TIMES) -> SparseMatrix:
    df: DataFrame = spark.table(table)
    return SparseMatrix(df.select("row", "col", "val"), nrows, ncols, semiring)
