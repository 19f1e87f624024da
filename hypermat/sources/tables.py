"""Matrices over the given tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from hypermat.functions.semiring import PLUS_TIMES
from hypermat.matrix import SparseMatrix, from_triplets
from hypermat.scratch import cut

TOKEN_SPLIT = "[^a-zà-ÿ0-9]+"


def load(spark: SparkSession, folder: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{folder}/{name}.parquet")


def extent(df: DataFrame, column: str) -> int:
    """One more than the largest key: answered from Parquet statistics where the scan allows."""
    return int(df.agg(F.max(column)).first()[0] or 0) + 1


def order_part(spark, folder):
    items = load(spark, folder, "lineitem")
    return from_triplets(items, "l_orderkey", "l_partkey", F.col("l_quantity").cast("bigint"), extent(load(spark, folder, "orders"), "o_orderkey"), extent(load(spark, folder, "part"), "p_partkey"))


def part_supplier(spark, folder):
    items = load(spark, folder, "lineitem")
    return from_triplets(items, "l_partkey", "l_suppkey", F.col("l_quantity").cast("bigint"), extent(load(spark, folder, "part"), "p_partkey"), extent(load(spark, folder, "supplier"), "s_suppkey"))


def customer_order(spark, folder):
    orders = load(spark, folder, "orders")
    return from_triplets(orders, "o_custkey", "o_orderkey", F.lit(1).cast("bigint"), extent(load(spark, folder, "customer"), "c_custkey"), extent(orders, "o_orderkey"))


def supplier_nation(spark, folder):
    s = load(spark, folder, "supplier")
    return from_triplets(s, "s_suppkey", "s_nationkey", F.lit(1).cast("bigint"), extent(s, "s_suppkey"), extent(load(spark, folder, "nation"), "n_nationkey"))


def nation_region(spark, folder):
    n = load(spark, folder, "nation")
    return from_triplets(n, "n_nationkey", "n_regionkey", F.lit(1).cast("bigint"), extent(n, "n_nationkey"), extent(load(spark, folder, "region"), "r_regionkey"))


def order_part_month(spark, folder, start="1998-01-01", end="1998-02-01"):
    """order x part of one order month; the date range reaches the orders scan."""
    orders = load(spark, folder, "orders").where((F.col("o_orderdate") >= F.lit(start).cast("timestamp_ntz")) & (F.col("o_orderdate") < F.lit(end).cast("timestamp_ntz")))
    items = load(spark, folder, "lineitem").join(orders.select(F.col("o_orderkey").alias("l_orderkey")), "l_orderkey", "left_semi")
    return from_triplets(items, "l_orderkey", "l_partkey", F.col("l_quantity").cast("bigint"), extent(load(spark, folder, "orders"), "o_orderkey"), extent(load(spark, folder, "part"), "p_partkey"))


def next_users(events: DataFrame) -> DataFrame:
    """(user_id, next_user, minutes): each event with the one after it. The order of all events is
    cut into ranges, written once; each range looks ahead by itself, and its last event meets the
    first event of the next range that has one, by a table of one row per range."""
    from hypermat.operators.product import plan_bytes, BROADCAST_BYTES

    spark = events.sparkSession
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    placed = events.select("ts", "event_id", "user_id").where("ts is not null").repartitionByRange(parts, "ts", "event_id")
    placed = cut(placed.withColumn("part", F.spark_partition_id()), "event-ranges")
    inner = Window.partitionBy("part").orderBy("ts", "event_id")
    linked = placed.select("part", "ts", "user_id", F.lead("user_id").over(inner).alias("next_user"), F.lead("ts").over(inner).alias("next_ts"))
    heads = placed.groupBy("part").agg(F.min_by(F.struct("user_id", "ts"), F.struct("ts", "event_id")).alias("head"))
    after = cut(heads.select("part", F.lead("head").over(Window.orderBy("part")).alias("after")), "range-heads")  # one row per range
    joined = linked.join(F.broadcast(after) if plan_bytes(after) <= BROADCAST_BYTES else after, "part")
    user, ts = F.coalesce("next_user", F.when(F.col("next_ts").isNull(), F.col("after.user_id"))), F.coalesce("next_ts", "after.ts")
    minutes = F.floor((F.unix_micros(ts.cast("timestamp")) - F.unix_micros(F.col("ts").cast("timestamp"))) / 60_000_000)
    return joined.select("user_id", user.alias("next_user"), minutes.cast("bigint").alias("minutes")).where("next_user is not null")


def user_next(spark, folder):
    events = load(spark, folder, "events")
    n = extent(events, "user_id")
    return from_triplets(next_users(events), "user_id", "next_user", F.lit(1).cast("bigint"), n, n)


def user_key(spark, folder):
    events = load(spark, folder, "events")
    keyed = events.select("user_id", F.get_json_object("props", "$.k").cast("bigint").alias("k")).where("k is not null and user_id is not null")
    return from_triplets(keyed, "user_id", "k", F.lit(1).cast("bigint"), extent(events, "user_id"), extent(keyed, "k"))


def ordinals(keys: DataFrame, key: str, name: str = "ordinal") -> DataFrame:
    """(key, ordinal): dense zero-based ranks of distinct keys without a one-task window. Keys are
    range-partitioned and written; each file range's offset is a prefix sum of counts."""
    placed = keys.select(key).where(F.col(key).isNotNull()).distinct()
    spark = keys.sparkSession
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    ranged = placed.repartitionByRange(parts, key).sortWithinPartitions(key).withColumn("__at", F.monotonically_increasing_id())
    fixed = cut(ranged, "ordinals").withColumn("__part", F.shiftright("__at", 33)).withColumn("__in", F.col("__at").bitwiseAND((1 << 33) - 1))
    sizes = {r["__part"]: r["n"] for r in fixed.groupBy("__part").agg(F.count("*").alias("n")).collect()}
    offset, at = [], 0
    for part in sorted(sizes):
        offset.append((part, at))
        at += sizes[part]
    table = spark.createDataFrame(offset or [(0, 0)], "__part bigint, __offset bigint")
    return fixed.join(F.broadcast(table), "__part").select(key, (F.col("__in") + F.col("__offset")).alias(name))


def tokens(texts: DataFrame, key: str) -> DataFrame:
    """(key, token, n): occurrences of each token of each text."""
    split = texts.select(key, F.explode(F.split(F.lower("text"), TOKEN_SPLIT)).alias("token")).where("token <> ''")
    return split.groupBy(key, "token").agg(F.count("*").alias("n"))


def token_dictionary(spark, folder) -> DataFrame:
    every = tokens(load(spark, folder, "documents"), "doc_id").select("token").distinct()
    return ordinals(every, "token", "token_id")


def doc_token(spark, folder):
    docs = load(spark, folder, "documents")
    counted = cut(tokens(docs, "doc_id"), "doc-tokens")
    ids = cut(ordinals(counted, "token", "token_id"), "dictionary")
    return from_triplets(counted.join(ids, "token"), "doc_id", "token_id", "n", extent(docs, "doc_id"), ids.count(), combine=False)


def item_token(spark, folder):
    """benchmark item x token, over the documents' token dictionary."""
    items = load(spark, folder, "benchmark")
    ids = cut(token_dictionary(spark, folder), "dictionary")
    named = tokens(items, "item_id").join(ids, "token")
    return from_triplets(named, "item_id", "token_id", "n", extent(items, "item_id"), ids.count(), combine=False)


def page_links(spark, folder) -> DataFrame:
    pages = load(spark, folder, "pages")
    return pages.select("page_id", F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))).alias("path"))


def page_path(spark, folder):
    links = page_links(spark, folder)
    ids = cut(ordinals(links, "path", "path_id"), "paths")
    return from_triplets(links.join(ids, "path"), "page_id", "path_id", F.lit(1).cast("bigint"), extent(load(spark, folder, "pages"), "page_id"), ids.count())


def permutation(keys: DataFrame, key: str) -> DataFrame:
    """(key, place): rank of each key in md5 order."""
    hashed = keys.select(F.col(key).cast("bigint").alias(key)).distinct().withColumn("__md5", F.md5(F.col(key).cast("string")))
    ranked = ordinals(hashed, "__md5", "place")
    return hashed.join(ranked, "__md5").select(key, "place")


def mesh_box(n: int) -> tuple[int, int, int]:
    """Sides x <= y <= z <= 2 x of the smallest box of at least ``n`` vertices; of several, the one
    with the least x, then the least y."""
    best = None
    for x in range(max(1, int((n / 4) ** (1 / 3)) - 1), int(round(n ** (1 / 3))) + 2):
        for y in range(x, 2 * x + 1):
            z = max(y, -(-n // (x * y)))
            if z <= 2 * x and (best is None or x * y * z < best[0]):
                best = (x * y * z, x, y, z)
    return best[1:]


def mesh(spark, folder):
    """7-point mesh over the part keys: 6 on the diagonal, -1 for each neighbour. A part's vertex is
    the place of its key, and the box is cut to as many vertices as there are parts."""
    from hypermat.operators.product import exclusive_offsets
    from hypermat.sources.generators import mesh3d

    parts = load(spark, folder, "part").select("p_partkey", F.lit(1).cast("bigint").alias("one"))
    n = parts.count()
    vertices = exclusive_offsets(parts, "p_partkey", "one", "id").select("id")
    m = mesh3d(spark, *mesh_box(n), vertices)
    return SparseMatrix(m.df.where(F.col("col") < n), n, n)


def quality_diagonal(spark, folder):
    labels = load(spark, folder, "labels").where("quality is not null")
    n = extent(load(spark, folder, "documents"), "doc_id")
    return from_triplets(labels.groupBy("doc_id").agg(F.max("quality").alias("q")), "doc_id", "doc_id", F.col("q").cast("bigint"), n, n, combine=False)


def embedding_entries(spark, folder, threshold: float | None = None):
    """Embeddings as integer entries round(1000 v); ``threshold`` keeps abs(v) above it."""
    e = load(spark, folder, "embeddings")
    cells = e.select("vec_id", F.posexplode("embedding").alias("at", "v"))
    if threshold is not None:
        cells = cells.where(F.abs("v") > threshold)
    return from_triplets(cells, "vec_id", "at", F.round(F.col("v").cast("double") * 1000).cast("bigint"), extent(e, "vec_id"), 64, PLUS_TIMES, combine=False)
