"""Joins and groupings that deal the rows of a frequent key out over several tasks."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hypermat.llm import scan
from hypermat.scratch import cut


def deal(many: DataFrame, one: DataFrame, key: str, by: list[str], most: int, part: str, counted: DataFrame | None = None) -> tuple[DataFrame, DataFrame]:
    """Both frames with a column ``part``: the rows of ``many`` whose key occurs over ``most`` times
    are dealt by a hash of the columns ``by`` into parts of about ``most`` rows, and the rows of
    ``one`` (which has few rows of each key) are copied into each part of their key. Grouped or
    joined on (key, part), no task has a whole frequent key, and every pair meets once.

    The frequent keys, at most one for every ``most`` rows, are a written table, so that the
    optimizer knows whether it may be broadcast. ``counted`` (key, n) spares the counting where the
    keys' counts are known. Null keys match nothing; they stay in part 0."""
    parts = scan.fresh_name([*many.columns, *one.columns], "parts")
    counted = many.groupBy(key).agg(F.count("*").alias("n")) if counted is None else counted
    often = counted.where((F.col("n") > most) & F.col(key).isNotNull())
    often = cut(often.select(key, F.ceil(F.col("n") / most).cast("int").alias(parts)), "frequent")
    known = F.coalesce(F.col(parts), F.lit(1))
    dealt = many.join(often, key, "left").withColumn(part, F.pmod(F.xxhash64(*by), known).cast("int")).drop(parts)
    copied = one.join(often, key, "left").withColumn(part, F.explode(F.sequence(F.lit(0), known - 1))).drop(parts)
    return dealt, copied


def join(many: DataFrame, one: DataFrame, key: str, by: list[str], most: int = 1000) -> DataFrame:
    """Inner join on ``key`` without a task that holds all rows of a frequent key."""
    part = scan.fresh_name([*many.columns, *one.columns], "part")
    dealt, copied = deal(many, one, key, by, most, part)
    return dealt.join(copied, [key, part]).drop(part)
