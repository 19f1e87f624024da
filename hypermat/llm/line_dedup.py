"""Removal of lines that repeat across documents, by a sharded minimal perfect hash.

1. Every document gives its distinct line keys (128-bit hashes) under the document's bucket;
   counts are combined per bucket, and then per line before the shuffle, so a line that a third of
   the documents hold costs one row per task.
2. Each shard of the key space becomes one index row: a minimal perfect hash, and by its index
   a fingerprint, a document count and the largest document id.
3. Buckets probe the shards' arrays with their distinct keys and get back only repeated lines. A
   shard that is asked more often than ``SHARD_ASKED`` is copied, and each copy answers a part.
4. Documents, grouped by bucket, drop the lines found.

Nothing is broadcast; shards are bounded in keys, buckets in documents and bytes.

Edge cases: a null text counts as one empty line and stays null; every input row is a document,
so repeated rows count as often as they occur; a null doc_id orders below all others; an empty
table gives an empty result; extra columns pass through, but input columns with the names of the
two counts (``n_lines`` and ``n_dropped``, or the ``names`` given) are replaced by the operator's own.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from hypermat.llm import scan, skew
from hypermat.llm.perfect_hash import PerfectHash
from hypermat.scratch import cut

BUCKET_DOCS = 256
BUCKET_BYTES = 4 << 20
SHARD_KEYS = 20_000
SHARD_ASKED = 100_000
_B, _S = "__hm_bucket", "__hm_shard"
_LOWEST = -(1 << 63)
_SECOND = scan.stream(256, 1234)[scan.FOLD]


def line_spans(data: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Row, start and end of every \\n-split line; each row has at least one."""
    breaks = np.flatnonzero(data == 10)
    start = np.sort(np.concatenate([off[:-1], breaks + 1]))
    end = np.sort(np.concatenate([breaks, off[1:]]))
    held = np.bincount(np.searchsorted(off, breaks, side="right") - 1, minlength=len(off) - 1) + 1
    return np.repeat(np.arange(len(off) - 1), held), start, end


def line_keys(data: np.ndarray, off: np.ndarray, min_chars: int):
    """Row, two hashes and eligibility of every line's stripped, folded key."""
    row, start, end = line_spans(data, off)
    solid = np.append(np.flatnonzero(~scan.BLANKS[data]), len(data) + 1)
    left = np.minimum(solid[np.searchsorted(solid, start)], end)
    before = np.searchsorted(solid, end) - 1
    right = np.maximum(np.where(before >= 0, solid[before] + 1, 0), left)
    points = np.concatenate([[0], np.cumsum((data & 0xC0) != 0x80)])
    eligible = points[right] - points[left] >= min_chars
    first = np.zeros(len(row), dtype=scan.U)
    second = np.zeros(len(row), dtype=scan.U)
    if eligible.any():
        s, e = left[eligible], right[eligible]
        first[eligible] = scan.hash_spans(data, s, e)
        second[eligible] = scan.hash_spans(data, s, e, _SECOND)
    return row, first, second, eligible


def bucket_count(docs: DataFrame, most_docs: int, most_bytes: int) -> int:
    """Buckets of about ``most_docs`` documents or ``most_bytes`` of text, whichever is less."""
    size = docs.agg(F.count("*").alias("n"), F.sum(F.octet_length("text")).alias("bytes")).first()
    return max(1, -(-size["n"] // most_docs), -(-(size["bytes"] or 0) // most_bytes))


def bucketed(docs: DataFrame, buckets: int, name: str = _B) -> DataFrame:
    """Documents with their bucket, by id; those without an id by their text."""
    mark = F.when(F.col("doc_id").isNull(), F.xxhash64("text")).otherwise(F.xxhash64("doc_id"))
    return docs.withColumn(name, F.pmod(mark, F.lit(buckets)).cast("int"))


def line_counts(docs: DataFrame, buckets: int, min_chars: int) -> DataFrame:
    """(bucket, first, second, n, top): documents of the bucket that hold the line, and their
    largest id."""

    def fn(batch):
        ids = batch.column(1).fill_null(_LOWEST).to_numpy(zero_copy_only=False)
        bucket = batch.column(0).to_numpy(zero_copy_only=False)
        parts = []
        for low, _, data, off in scan.chunks(batch.column(2)):
            row, first, second, ok = line_keys(data, off, min_chars)
            row, first, second = row[ok], first[ok], second[ok]
            order = np.lexsort((second, first, row))
            row, first, second = row[order], first[order], second[order]
            fresh = np.ones(len(row), dtype=bool)
            fresh[1:] = (row[1:] != row[:-1]) | (first[1:] != first[:-1]) | (second[1:] != second[:-1])
            parts.append((row[fresh] + low, first[fresh], second[fresh]))
        row, first, second = (np.concatenate(x) for x in zip(*parts))
        return pa.RecordBatch.from_arrays(
            [pa.array(bucket[row], pa.int32()), pa.array(first.view(np.int64)), pa.array(second.view(np.int64)), pa.array(ids[row], pa.int64())],
            names=["bucket", "first", "second", "doc_id"],
        )

    rows = scan.map_arrow(
        bucketed(docs.select("doc_id", "text"), buckets).select(_B, F.col("doc_id").cast("long"), "text"), fn, "bucket int, first long, second long, doc_id long"
    )
    return rows.groupBy("bucket", "first", "second").agg(F.count("*").alias("n"), F.max("doc_id").alias("top"))


def _mph_key(first: np.ndarray, second: np.ndarray) -> np.ndarray:
    return scan.mix(first.view(scan.U)) ^ second.view(scan.U)


def build_index(lines: DataFrame, shards: int) -> DataFrame:
    """One row per shard of the distinct lines (first, second, n, top): hash, fingerprints, counts
    and largest ids."""

    def fn(table: pa.Table) -> pa.Table:
        first, second, n, top = (table.column(c).to_numpy() for c in ("first", "second", "n", "top"))
        mph = PerfectHash.build(_mph_key(first, second))
        slot = mph.lookup(_mph_key(first, second))
        fingerprint, held, largest = np.zeros(len(first), "<i8"), np.zeros(len(first), "<u4"), np.zeros(len(first), "<i8")
        fingerprint[slot], held[slot], largest[slot] = second, np.minimum(n, 0xFFFFFFFF), top
        return pa.table(
            {
                _S: pa.array([table.column(_S)[0].as_py()], pa.int32()),
                "mph": pa.array([mph.to_bytes()], pa.binary()),
                "fingerprint": pa.array([fingerprint.tobytes()], pa.binary()),
                "held": pa.array([held.tobytes()], pa.binary()),
                "largest": pa.array([largest.tobytes()], pa.binary()),
            }
        )

    keyed = lines.withColumn(_S, _shard(shards))
    return keyed.groupBy(_S).applyInArrow(fn, f"{_S} int, mph binary, fingerprint binary, held binary, largest binary")


def _shard(shards: int):
    return F.pmod(F.xxhash64(F.col("first")), F.lit(shards)).cast("int")


def probe(counts: DataFrame, index: DataFrame, shards: int, min_docs: int) -> DataFrame:
    """(bucket, first, second, top) of the lines that at least ``min_docs`` documents hold."""

    def fn(left: pa.Table, right: pa.Table) -> pa.Table:
        if not left.num_rows or not right.num_rows:
            return _ANSWERS
        bucket, first, second = (left.column(c).to_numpy() for c in ("bucket", "first", "second"))
        shard = right.to_pylist()[0]
        slot = PerfectHash.from_bytes(shard["mph"]).lookup(_mph_key(first, second))
        fingerprint = np.frombuffer(shard["fingerprint"], "<i8")
        held, largest = np.frombuffer(shard["held"], "<u4"), np.frombuffer(shard["largest"], "<i8")
        hit = (slot >= 0) & (fingerprint[slot] == second) & (held[slot] >= min_docs)
        return pa.table(
            {"bucket": pa.array(bucket[hit], pa.int32()), "first": pa.array(first[hit]), "second": pa.array(second[hit]), "top": pa.array(largest[slot[hit]].astype(np.int64))}
        )

    asked = counts.select("bucket", "first", "second").withColumn(_S, _shard(shards))
    asked, copies = skew.deal(asked, index, _S, ["bucket"], SHARD_ASKED, "part")
    return asked.groupBy(_S, "part").cogroup(copies.groupBy(_S, "part")).applyInArrow(fn, "bucket int, first long, second long, top long")


_ANSWERS = pa.schema([("bucket", pa.int32()), ("first", pa.int64()), ("second", pa.int64()), ("top", pa.int64())]).empty_table()


def dedup_lines(docs: DataFrame, min_chars: int = 40, min_docs: int = 5, names: tuple[str, str] = ("n_lines", "n_dropped")) -> DataFrame:
    """Documents with ``text`` less its repeated lines, plus the lines they had and lost (``names``).

    A line's key is the line stripped of ASCII blanks with A-Z lower-cased. Keys of at least
    ``min_chars`` code points in at least ``min_docs`` documents stay only in the largest
    ``doc_id`` that holds them.
    """
    docs = docs.drop(*names)
    home = scan.fresh_name(docs.columns, _B)
    buckets = bucket_count(docs, BUCKET_DOCS, BUCKET_BYTES)
    counts = cut(line_counts(docs, buckets, min_chars), "line-counts")
    lines = cut(counts.groupBy("first", "second").agg(F.sum("n").alias("n"), F.max("top").alias("top")), "lines")
    shards = max(1, -(-lines.count() // SHARD_KEYS))
    index = cut(build_index(lines, shards), "line-index")
    repeated = probe(counts, index, shards, min_docs)
    keyed = bucketed(docs, buckets, home)
    schema = T.StructType([*docs.schema.fields, *[T.StructField(name, T.LongType()) for name in names]])

    def fn(left: pa.Table, right: pa.Table) -> pa.Table:
        scan.clear_caches()
        left = left.drop_columns([home]).combine_chunks()
        known = np.sort(right.column("first").to_numpy())
        order = np.argsort(right.column("first").to_numpy(), kind="stable")
        second_of, top_of = right.column("second").to_numpy()[order], right.column("top").to_numpy()[order]
        at_text = left.column_names.index("text")
        ids = left.column("doc_id").cast(pa.int64()).combine_chunks().fill_null(_LOWEST).to_numpy(zero_copy_only=False)
        column = left.column("text").combine_chunks()
        n_lines, n_dropped, texts = [], [], column.to_pylist()
        for low, _, data, off in scan.chunks(column):
            row, first, second, ok = line_keys(data, off, min_chars)
            drop = np.zeros(len(row), dtype=bool)
            if len(known):
                mine, other = first.view(np.int64), second.view(np.int64)
                at = np.searchsorted(known, mine)
                while True:  # keys that share their first hash stand next to each other
                    inside = at < len(known)
                    safe = np.where(inside, at, 0)
                    same = ok & inside & (known[safe] == mine)
                    drop |= same & (second_of[safe] == other) & (top_of[safe] != ids[row + low])
                    rest = same & (second_of[safe] != other)
                    if not rest.any():
                        break
                    at = np.where(rest, at + 1, len(known))
            rows = len(off) - 1
            n_lines.append(np.bincount(row, minlength=rows))
            n_dropped.append(np.bincount(row[drop], minlength=rows))
            first_line = np.searchsorted(row, np.arange(rows))
            for r in np.flatnonzero(n_dropped[-1]):
                gone = drop[first_line[r] : first_line[r] + n_lines[-1][r]]
                texts[low + r] = "\n".join(x for x, g in zip(texts[low + r].split("\n"), gone) if not g)
        empty = np.zeros(0, dtype=np.int64)
        out = left.set_column(at_text, "text", pa.array(texts, column.type))
        out = out.append_column(names[0], pa.array(np.concatenate([empty, *n_lines]), pa.int64()))
        return out.append_column(names[1], pa.array(np.concatenate([empty, *n_dropped]), pa.int64()))

    return keyed.groupBy(home).cogroup(repeated.groupBy("bucket")).applyInArrow(fn, schema)
