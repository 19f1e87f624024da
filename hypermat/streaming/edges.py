"""Incremental matrices and products over event streams.

A product is bilinear, (A + D) B = A B + D B, so arriving entries D only need their own product.
"""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupStateTimeout

from hypermat.functions.semiring import PLUS_TIMES, Semiring
from hypermat.matrix import SparseMatrix
from hypermat.operators.product import merge_sum, product_rows

LATENESS = "10 minutes"


def edges(spark: SparkSession, path: str, schema=None, lateness: str = LATENESS) -> DataFrame:
    """Event stream from a folder of Parquet files, with a watermark. Event times are read without
    a zone and taken as UTC; the session's zone must be UTC for that."""
    schema = schema or spark.read.parquet(path).schema
    raw = spark.readStream.schema(schema).parquet(path)
    return raw.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", lateness)


def keyed(events: DataFrame) -> DataFrame:
    return events.withColumn("k", F.get_json_object("props", "$.k").cast("bigint")).where("k is not null")


def dedup(events: DataFrame, key: str = "event_id") -> DataFrame:
    return events.dropDuplicatesWithinWatermark([key])


def window_adjacency(events: DataFrame, size: str, slide: str | None = None, gap: str | None = None) -> DataFrame:
    """(start, end, row, col, val): user x key counts per tumbling, sliding or session window."""
    window = F.session_window("ts", gap) if gap else F.window("ts", size, slide) if slide else F.window("ts", size)
    counted = events.groupBy(window.alias("w"), F.col("user_id").alias("row"), F.col("k").alias("col")).agg(F.count("*").alias("val"))
    return counted.select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "row", "col", "val")


def delta_product(entries: DataFrame, b: SparseMatrix, semiring: Semiring = PLUS_TIMES, size: str | None = None) -> DataFrame:
    """D B for streamed entries (row, col, val, ts) against a static B; per window with ``size``."""
    left = entries.select("row", F.col("col").alias("k"), F.col("val").alias("a_val"), "ts")
    joined = left.join(b.df.select(F.col("row").alias("k"), "col", F.col("val").alias("b_val")), "k")
    cells = joined.select("ts", "row", "col", semiring.times(F.col("a_val"), F.col("b_val")).alias("val"))
    by = [F.window("ts", size).alias("w")] if size else []
    return cells.groupBy(*by, "row", "col").agg(semiring.plus(F.col("val")).alias("val"))


def pair_product(left: DataFrame, right: DataFrame, within: str) -> DataFrame:
    """Products of two entry streams (row, col, val, ts) whose inner indices match within a time
    interval; both sides carry watermarks, so state is bounded. Time is cut into buckets of twelve
    intervals that are part of the key, so an arrival looks through its bucket, not through all that
    is held of its inner index; a left entry is in every bucket that its interval touches."""
    reach = F.expr(f"unix_micros(timestamp_micros(0) + interval {within}) * 11 div 10")  # months differ in length
    micros = F.unix_micros(F.col("ts"))
    bucket = lambda x: F.floor(x / (reach * 12))
    a = left.select("row", F.col("col").alias("k"), F.col("val").alias("a_val"), F.col("ts").alias("ts_a"), F.explode(F.sequence(bucket(micros - reach), bucket(micros + reach))).alias("bucket"))
    b = right.select(F.col("row").alias("k2"), "col", F.col("val").alias("b_val"), F.col("ts").alias("ts_b"), bucket(micros).alias("bucket2"))
    near = F.expr(f"k = k2 and bucket = bucket2 and ts_b between ts_a - interval {within} and ts_a + interval {within}")
    return a.join(b, near).select("row", "col", (F.col("a_val") * F.col("b_val")).alias("val"), F.greatest("ts_a", "ts_b").alias("ts"))


def running_product(entries: DataFrame, b: SparseMatrix, ttl_ms: int | None = None) -> DataFrame:
    """(row, col, val): the running row of C after each batch, kept as state per output row.
    Entries (row, col, val) stream in; a row idle for ``ttl_ms`` is forgotten."""
    cells = entries.select("row", F.col("col").alias("k"), F.col("val").alias("a_val")).join(b.df.select(F.col("row").alias("k"), "col", F.col("val").alias("b_val")), "k")
    cells = cells.select("row", "col", (F.col("a_val") * F.col("b_val")).alias("val"))

    def step(key, batches, state):
        if state.hasTimedOut:
            state.remove()
            return
        held = dict(zip(*(list(x) for x in state.get))) if state.exists else {}
        touched = set()
        for pdf in batches:
            for col, val in pdf.groupby("col")["val"].sum().items():
                held[col] = held.get(col, 0) + int(val)
                touched.add(col)
        state.update((list(held), list(held.values())))
        if ttl_ms:
            state.setTimeoutDuration(ttl_ms)
        order = sorted(touched)
        yield pd.DataFrame({"row": [key[0]] * len(order), "col": order, "val": [held[c] for c in order]})

    timeout = GroupStateTimeout.ProcessingTimeTimeout if ttl_ms else GroupStateTimeout.NoTimeout
    return cells.groupBy("row").applyInPandasWithState(step, "row bigint, col bigint, val bigint", "cols array<bigint>, vals array<bigint>", "update", timeout)


class Upsert:
    """foreachBatch sink that keeps a running sum as versioned Parquet folders: batch n reads
    version n - 1 and writes version n, so a replayed batch writes the same again."""

    def __init__(self, path: str, semiring: Semiring = PLUS_TIMES):
        self.path, self.semiring = path, semiring

    def __call__(self, batch: DataFrame, number: int) -> None:
        spark = batch.sparkSession
        cells = batch.select("row", "col", "val")
        if number > 0 and self._exists(spark, number - 1):
            cells = cells.unionByName(spark.read.parquet(f"{self.path}/v{number - 1}"))
        merge_sum(cells, self.semiring).write.mode("overwrite").parquet(f"{self.path}/v{number}")

    def _exists(self, spark: SparkSession, number: int) -> bool:
        where = spark._jvm.org.apache.hadoop.fs.Path(f"{self.path}/v{number}")
        return where.getFileSystem(spark._jsc.hadoopConfiguration()).exists(where)

    def latest(self, spark: SparkSession, number: int) -> DataFrame:
        return spark.read.parquet(f"{self.path}/v{number}")


def late_rows(query) -> int:
    """Rows that watermarks dropped so far, from the query's progress."""
    return sum(int(op.get("numRowsDroppedByWatermark", 0)) for p in query.recentProgress for op in (p["stateOperators"] if isinstance(p, dict) else p.stateOperators or []))


def run_to_memory(stream: DataFrame, name: str, mode: str = "complete", checkpoint: str | None = None) -> DataFrame:
    """Run everything available and return the rows that came out. Each batch is written to the shared
    folder, so none of them passes through the driver; in complete mode the last batch is the
    result, in the others all of them are. A replayed batch writes the same folder again."""
    from hypermat.scratch import fresh_path

    spark = stream.sparkSession
    path, done = fresh_path(spark, name), {}

    def keep(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/b{number}")
        done[number] = f"{path}/b{number}"

    query = stream.writeStream.foreachBatch(keep).queryName(name).outputMode(mode).trigger(availableNow=True).option("checkpointLocation", checkpoint or fresh_path(spark, "stream")).start()
    query.awaitTermination()
    if not done:
        return spark.createDataFrame([], stream.schema)
    return spark.read.schema(stream.schema).parquet(*([done[max(done)]] if mode == "complete" else done.values()))


def batch_delta(a: SparseMatrix, delta: SparseMatrix, b: SparseMatrix, c: SparseMatrix) -> SparseMatrix:
    """C + D B, what an update of A by D makes of C = A B."""
    return c.with_df(merge_sum(c.df.unionByName(product_rows(delta.df, b.df, a.semiring)), a.semiring))
