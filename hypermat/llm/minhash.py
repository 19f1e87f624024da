"""Near-duplicate groups by min-max hashing, bands and exact verification.

Each permutation is evaluated once per shingle and gives two signature values, its minimum and
its maximum; a band joins both values of ``PERMS_PER_BAND`` permutations. With 30 bands of four
values a pair of Jaccard similarity 0.8 shares a band with probability 1 - 1.4e-7.

Equal sets are collapsed to the class of their least doc_id first, so copies never meet as
pairs. Within a band bucket every class is compared with the bucket's least and largest member
(one row per member, found by aggregates); after components are formed, buckets that still hold
several components are finished exactly: small ones by their cross-component pairs, larger ones
by comparing blocks of members inside tasks. Pairs inside one component are never needed, and
no bucket is expanded into its pairs. Every link is confirmed on full sets. Joins on hubs and on
groups deal the rows of a frequent key out (``skew.deal``).

Edge cases: null, empty and word-less texts have an empty set and link with nothing; every
input row is a document, rows that repeat a doc_id form one node whose sets all count; null
doc_ids come back as rows of their own, kept, with a null component, and link with nothing; an
empty table gives no rows; only doc_id and text are read.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hypermat.llm import scan, skew
from hypermat.llm.components import connected_components
from hypermat.scratch import cut

BANDS = 30
PERMS_PER_BAND = 2
#: Open buckets of at most so many classes are finished pair by pair, larger ones in blocks.
PAIRED_BUCKET = 8
BLOCK_DOCS = 384
#: Pairs of one document that are verified in one task at most, about.
HUB_PAIRS = 500
_MUL = scan.stream(BANDS * PERMS_PER_BAND, 2024) | scan.U(1)
_ADD = scan.stream(BANDS * PERMS_PER_BAND, 4048)


def distinct_shingles(column: pa.Array, width: int):
    """Per chunk: first row, row count per document, sorted distinct shingle hashes by row."""
    for low, high, data, off in scan.chunks(column):
        row, value = scan.shingles(scan.words(data, off), width)
        bounds = np.searchsorted(row, np.arange(high - low + 1))
        sets = [np.unique(value[bounds[i] : bounds[i + 1]]) for i in range(high - low)]
        sizes = np.array([len(s) for s in sets], dtype=np.int64)
        yield low, sizes, np.concatenate(sets) if sets else np.zeros(0, scan.U)


def signature_bands(sizes: np.ndarray, values: np.ndarray) -> np.ndarray:
    """Band keys (rows with a set, BANDS) of min-max signatures."""
    at = np.concatenate([[0], np.cumsum(sizes[sizes > 0])])[:-1]
    out = np.zeros((len(at), BANDS), dtype=scan.U)
    with np.errstate(over="ignore"):
        for band in range(BANDS):
            key = np.full(len(at), band + 1, dtype=scan.U)
            for p in range(band * PERMS_PER_BAND, (band + 1) * PERMS_PER_BAND):
                x = values * _MUL[p] + _ADD[p]
                x ^= x >> scan.U(29)
                key = scan.mix(key * _MUL[0] + np.minimum.reduceat(x, at))
                key = scan.mix(key * _MUL[1] + np.maximum.reduceat(x, at))
            out[:, band] = key
    return out


def sketch(docs: DataFrame, width: int) -> DataFrame:
    """(doc_id, n, k1, k2, bands): set size, 128-bit set hash, band keys (null for empty sets)."""

    def fn(batch):
        sizes, k1, k2, bands = [], [], [], []
        for _, size, values in distinct_shingles(batch.column(1), width):
            sizes.append(size)
            full = size > 0
            a, b, keys = np.zeros(len(size), scan.U), np.zeros(len(size), scan.U), np.zeros((len(size), BANDS), scan.U)
            if full.any():
                at = np.concatenate([[0], np.cumsum(size[full])])[:-1]
                with np.errstate(over="ignore"):
                    a[full], b[full] = np.add.reduceat(scan.mix(values), at), np.add.reduceat(scan.mix(values ^ scan.U(0x5DEECE66D)), at)
                keys[full] = signature_bands(size, values)
            k1.append(a)
            k2.append(b)
            bands.append(keys)
        sizes, k1, k2, bands = np.concatenate(sizes), np.concatenate(k1), np.concatenate(k2), np.concatenate(bands)
        flat = pa.array(bands.reshape(-1).view(np.int64))
        listed = pa.ListArray.from_arrays(pa.array(np.arange(0, flat.__len__() + 1, BANDS), pa.int32()), flat)
        return pa.RecordBatch.from_arrays([batch.column(0), pa.array(sizes), pa.array(k1.view(np.int64)), pa.array(k2.view(np.int64)), listed], names=["doc_id", "n", "k1", "k2", "bands"])

    return scan.map_arrow(docs.select(F.col("doc_id").cast("long"), "text"), fn, "doc_id long, n long, k1 long, k2 long, bands array<long>")


def set_table(docs: DataFrame, wanted: DataFrame, width: int) -> DataFrame:
    """(doc, k1, k2, items): sorted shingle hashes of the wanted documents, as bytes."""

    def fn(batch):
        items = []
        for _, size, values in distinct_shingles(batch.column(1), width):
            ends = np.cumsum(size)
            items += [values[e - s : e].tobytes() for s, e in zip(size.tolist(), ends.tolist())]
        return pa.RecordBatch.from_arrays([batch.column(0), pa.array(items, pa.binary())], names=["doc", "items"])

    kept = docs.select(F.col("doc_id").cast("long"), "text").join(wanted.select(F.col("rep").alias("doc_id")), "doc_id", "left_semi")
    return scan.map_arrow(kept.select("doc_id", "text"), fn, "doc long, items binary")


def verify(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """Pairs (a, b) whose full sets have 100 * intersection >= percent * union."""

    def fn(batch):
        keep = np.zeros(batch.num_rows, dtype=bool)
        left, right = batch.column(2), batch.column(3)
        for i in range(batch.num_rows):
            x, y = (np.frombuffer(c[i].as_buffer(), "<u8") for c in (left, right))
            if len(x) > len(y):
                x, y = y, x
            at = np.searchsorted(y, x)
            both = int((y[np.minimum(at, len(y) - 1)] == x).sum())
            keep[i] = 100 * both >= percent * (len(x) + len(y) - both)
        picked = pa.array(keep)
        return pa.RecordBatch.from_arrays([batch.column(0).filter(picked), batch.column(1).filter(picked)], names=["a", "b"])

    # Pairs name the lesser document first, so hubs that many members meet stand in a or in b.
    pairs, left = skew.deal(pairs, sets.select(F.col("doc").alias("a"), F.col("items").alias("x")), "a", ["b"], HUB_PAIRS, "part_a")
    pairs, right = skew.deal(pairs, sets.select(F.col("doc").alias("b"), F.col("items").alias("y")), "b", ["a"], HUB_PAIRS, "part_b")
    joined = pairs.join(left, ["a", "part_a"]).join(right, ["b", "part_b"])
    return scan.map_arrow(joined.select("a", "b", "x", "y"), fn, "a long, b long")


def _sized(pairs: DataFrame, percent: int) -> DataFrame:
    """Distinct pairs that their set sizes allow. Columns a, na, b, nb."""
    return pairs.where(f"a <> b and 100 * least(na, nb) >= {percent} * greatest(na, nb)").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()


def block_links(members: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """Links (a, b) between documents of different components within groups, members (g, rep,
    component), without forming their pairs as rows.

    In each group the component with the most members is set aside: only the others ("loose"
    members) are compared, with all. Members are dealt into blocks of about ``BLOCK_DOCS``; a
    block of loose members meets each block of its group in one task, which counts overlaps
    through an inverted index of the block and returns one link per document and component."""
    counted = members.groupBy("g", "component").agg(F.count("*").alias("c")).groupBy("g").agg(F.sum("c").alias("total"), F.max(F.struct("c", "component")).alias("main"))
    dealt = skew.join(members, counted, "g", ["rep"]).withColumn("loose", F.col("component") != F.col("main.component"))
    dealt = dealt.withColumn("parts", F.ceil(F.col("total") / BLOCK_DOCS).cast("int")).withColumn("part", F.pmod(F.xxhash64("rep"), "parts").cast("int"))
    dealt = dealt.join(sets.withColumnRenamed("doc", "rep"), "rep").select("g", "rep", "component", "loose", "parts", "part", "items")
    every = F.explode(F.sequence(F.lit(0), F.col("parts") - 1))
    left = dealt.where("loose").select("g", F.col("part").alias("p"), every.alias("q"), "rep", "component", "items")
    right = dealt.select(F.col("g").alias("g2"), every.alias("p2"), F.col("part").alias("q2"), F.col("rep").alias("rep2"), F.col("component").alias("component2"), F.col("items").alias("items2"))

    def fn(x: pa.Table, y: pa.Table) -> pa.Table:
        out = set()
        if x.num_rows and y.num_rows:
            sets_y = [np.frombuffer(v, "<u8") for v in y.column("items2").to_pylist()]
            size_y = np.array([len(v) for v in sets_y])
            owner, items = np.repeat(np.arange(len(sets_y)), size_y), np.concatenate(sets_y)
            order = np.argsort(items, kind="stable")
            owner, items = owner[order], items[order]
            reps, groups = y.column("rep2").to_numpy(), y.column("component2").to_numpy()
            for rep, group, raw in zip(x.column("rep").to_pylist(), x.column("component").to_pylist(), x.column("items").to_pylist()):
                mine = np.frombuffer(raw, "<u8")
                low, high = np.searchsorted(items, mine), np.searchsorted(items, mine, side="right")
                n = high - low
                at = np.repeat(low - np.cumsum(n) + n, n) + np.arange(int(n.sum()))
                both = np.bincount(owner[at], minlength=len(sets_y))
                hit = np.flatnonzero((100 * both >= percent * (len(mine) + size_y - both)) & (groups != group))
                for i in hit[np.unique(groups[hit], return_index=True)[1]].tolist():
                    out.add((min(rep, int(reps[i])), max(rep, int(reps[i]))))
        a, b = zip(*sorted(out)) if out else ((), ())
        return pa.table({"a": pa.array(a, pa.int64()), "b": pa.array(b, pa.int64())})

    return left.groupBy("g", "p", "q").cogroup(right.groupBy("g2", "p2", "q2")).applyInArrow(fn, "a long, b long")


def near_duplicates(docs: DataFrame, width: int = 5, percent: int = 80) -> DataFrame:
    """(doc_id, n_shingles, component_id, kept) for every document."""
    sketched = cut(sketch(docs, width), "sketches")
    classes = cut(
        sketched.where("n > 0 and doc_id is not null").groupBy("k1", "k2").agg(F.min("doc_id").alias("rep"), F.first("n").alias("n"), F.first("bands").alias("bands")),
        "classes",
    )
    member = classes.select("rep", "n", F.explode("bands").alias("key"))
    shared = member.groupBy("key").agg(F.count("*").alias("size"), F.min(F.struct("rep", "n")).alias("lo"), F.max(F.struct("rep", "n")).alias("hi")).where("size > 1")
    met = cut(member.join(shared, "key"), "buckets")
    hubs = met.select(F.col("rep").alias("a"), F.col("n").alias("na"), F.explode(F.array("lo", "hi")).alias("hub")).select("a", "na", F.col("hub.rep").alias("b"), F.col("hub.n").alias("nb"))
    sets = cut(set_table(docs, met.select("rep").distinct(), width).where("doc is not null"), "sets")
    if _repeats(sets):
        sets = cut(sets.distinct(), "sets")
    links = cut(verify(cut(_sized(hubs, percent), "hub-pairs"), sets, percent), "links")
    # Rows that repeat a doc_id with different sets link the classes of these sets.
    several = sketched.where("n > 0 and doc_id is not null").groupBy("doc_id").agg(F.min("k1").alias("least"), F.max("k1").alias("most")).where("least <> most").select("doc_id")
    own = sketched.join(several, "doc_id").select("doc_id", "k1", "k2").join(classes.select("k1", "k2", "rep"), ["k1", "k2"]).select(F.col("doc_id").alias("a"), F.col("rep").alias("b"))
    links = links.unionByName(own)
    found = connected_components(links)

    placed = met.select("key", "rep", "n", "size", F.col("lo.rep").alias("g")).join(found.withColumnRenamed("node", "rep"), "rep", "left").withColumn("component", F.coalesce("component", "rep"))
    placed = cut(placed, "placed")
    open_keys = placed.groupBy("key").agg(F.min("component").alias("c0"), F.max("component").alias("c1")).where("c0 <> c1").select("key")
    rest = cut(placed.join(open_keys, "key"), "open-buckets")
    small = rest.where(F.col("size") <= PAIRED_BUCKET)
    left = small.select("key", F.col("rep").alias("a"), F.col("n").alias("na"), F.col("component").alias("ca"))
    right = small.select("key", F.col("rep").alias("b"), F.col("n").alias("nb"), F.col("component").alias("cb"))
    crossing = left.join(right, "key").where("a < b and ca <> cb").select("a", "na", "b", "nb")
    # Large buckets of one least member are nearly the same group in each band: they go together.
    large = cut(rest.where(F.col("size") > PAIRED_BUCKET).select("g", "rep", "component").distinct(), "large-groups")
    more = cut(verify(cut(_sized(crossing, percent), "crossing"), sets, percent).unionByName(block_links(large, sets, percent)), "links")
    if more.limit(1).count():
        found = connected_components(found.select(F.col("node").alias("a"), F.col("component").alias("b")).unionByName(more))

    named = classes.select("k1", "k2", "rep").join(found.withColumnRenamed("node", "rep"), "rep", "left").select("k1", "k2", F.coalesce("component", "rep").alias("component_id"))
    out = sketched.select("doc_id", "n", "k1", "k2").join(named, ["k1", "k2"], "left")
    component = F.when((F.col("n") > 0) & F.col("doc_id").isNotNull(), F.col("component_id")).otherwise(F.col("doc_id"))
    return out.select("doc_id", F.col("n").alias("n_shingles"), component.alias("component_id"), component.eqNullSafe(F.col("doc_id")).alias("kept"))


def _repeats(sets: DataFrame) -> bool:
    return sets.groupBy("doc").count().where("count > 1").limit(1).count() > 0
