"""Token ids in a binary file format: frequency-ranked codes of variable byte length.

Ids are replaced by their rank in the corpus (0 is the most frequent), ranks are stored in one
to four bytes, and the lengths, two bits each, stand apart in control bytes, four to a byte.
Decoding looks the control bytes up in tables of lengths and gathers the data bytes with numpy.

Files: a folder ``blocks`` of Parquet files that hold blocks (part, block, counts, document ids,
document lengths, control bytes, data bytes) in ascending document order, and a folder ``ranks``
with the id of each rank. Any reader of Parquet, Spark's on any store included, opens them.

Documents are tokenised once, into a table in the shared folder. The count of each id (at most
the vocabulary's size) and the token total of each part are all that reaches the driver.

Edge cases: a null text is empty and has the end id only; null doc_ids come first; rows that
repeat a doc_id stand next to each other, ordered by their ids; an empty table writes no block
and reads back as no rows; only doc_id and text are read.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from hypermat.llm import scan
from hypermat.llm.span_table import SpanTable, closing_marks, replace_texts
from hypermat.scratch import cut, fresh_path

PART_DOCS = 8192
BLOCK_TOKENS = 1 << 19
CHUNK = 2 << 20
#: Most distinct words that a worker remembers; about 50 bytes each.
CACHE = 1_500_000
_LENGTHS = (np.arange(256)[:, None] >> np.array([0, 2, 4, 6]) & 3) + 1


def pack(values: np.ndarray) -> tuple[bytes, bytes]:
    """Control and data bytes of unsigned numbers below 2**32."""
    values = values.astype("<u4")
    size = 1 + (values > 0xFF) + (values > 0xFFFF) + (values > 0xFFFFFF)
    padded = np.zeros(-(-len(values) // 4) * 4, dtype=np.uint8)
    padded[: len(values)] = size - 1
    control = (padded.reshape(-1, 4) << np.array([0, 2, 4, 6], dtype=np.uint8)).sum(axis=1).astype(np.uint8)
    used = np.arange(4) < size[:, None]
    return control.tobytes(), values.view(np.uint8).reshape(-1, 4)[used].tobytes()


def unpack(control: bytes, data: bytes, n: int) -> np.ndarray:
    """The ``n`` numbers behind control and data bytes."""
    size = _LENGTHS[np.frombuffer(control, np.uint8)].reshape(-1)[:n]
    out = np.zeros((n, 4), dtype=np.uint8)
    out[np.arange(4) < size[:, None]] = np.frombuffer(data, np.uint8)
    return out.reshape(-1).view("<u4")


class WordTokenizer:
    """The library's encoding of whole texts, put together from its encodings of distinct
    blank-separated words (the tokenizer drops white space and never joins across it). One
    closing mark after an ASCII letter or digit is a piece of its own and is split off first.
    Words are known by their case-folded hash, since the tokenizer lower-cases; at most ``CACHE``
    of them are kept. Texts that may hold a special token's string go to the library whole."""

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        self.library = Tokenizer.from_file(path)
        self.library.no_padding()
        self.library.no_truncation()
        self.special = [t.content.lower().encode() for t in self.library.get_added_tokens_decoder().values()]
        self.stop = self._ids(_STOP_BYTE.decode())
        self._check()
        self.table = SpanTable(self._ask, scan.FOLDED_VALUES, CACHE)

    def _check(self) -> None:
        """Raises for a tokenizer that this class does not serve: one that keeps case, joins across
        blanks or a closing mark, or has no id of its own for the stop word."""
        same = lambda x, *parts: self._ids(x).tolist() == [i for p in parts for i in self._ids(p).tolist()]
        served = same("Probe AZ", "probe az") and same("two words", "two", "words") and same(" two\t words\n", "two", "words") and same("end.", "end", ".")
        own = len(self.stop) > 0 and self.stop[0] not in np.concatenate([self._ids(x) for x in ("probe az two words end . , 0 9 !", "\x02", "\x03", "\u6f22", "\U0001f600")])
        if not (served and own):
            raise ValueError("the tokenizer must lower-case, split at blanks and know the stop word")

    def _ids(self, text: str) -> np.ndarray:
        return np.array(self.library.encode_batch_fast([text], add_special_tokens=False)[0].ids, np.uint32)

    def _ask(self, words: list[bytes]) -> list[np.ndarray]:
        """The library's ids of each word. Words go in runs with a stop word between, which is
        cheaper than one call each; a word that holds the stop's character goes alone."""
        out: list = [None] * len(words)
        plain = [i for i, w in enumerate(words) if _STOP_BYTE not in w]
        runs = [plain[i : i + RUN] for i in range(0, len(plain), RUN)]
        texts = [(b" " + _STOP_BYTE + b" ").join(words[i] for i in run).decode() for run in runs]
        for run, found in zip(runs, self.library.encode_batch_fast(texts, add_special_tokens=False)):
            ids = np.array(found.ids, np.uint32)
            stops = np.flatnonzero(ids == self.stop[0])
            for i, part in zip(run, np.split(ids, stops)):
                out[i] = part
            for i in run[1:]:
                out[i] = out[i][1:]
        for i, w in enumerate(words):
            if out[i] is None:
                out[i] = self._ids(w.decode())
        return out

    def encode(self, data: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all texts of a chunk, one after the other, and their number per text."""
        found = scan.words(data, off)
        closing = closing_marks(data, found.start, found.end)
        # Even places are words, odd ones the marks behind them.
        place = np.concatenate([2 * np.arange(len(closing)), 2 * np.flatnonzero(closing) + 1])
        order = np.argsort(place, kind="stable")
        cut_end = found.end - closing
        start = np.concatenate([found.start, cut_end[closing]])[order]
        end = np.concatenate([cut_end, found.end[closing]])[order]
        ids, counts = self.table.encode(data, start, end, found.row[place[order] // 2], len(off) - 1)
        raw = data.tobytes()
        low, whole = raw.lower(), {}
        if any(s in low for s in self.special):
            for i, (a, b) in enumerate(zip(off[:-1].tolist(), off[1:].tolist())):
                if any(s in low[a:b] for s in self.special):
                    whole[i] = self._ids(raw[a:b].decode())
        return replace_texts(ids, counts, whole)


_STOP_BYTE = b"\x01"
RUN = 200


@scan.worker_cache
def _tokenizer(path: str) -> WordTokenizer:
    import os

    os.environ["TOKENIZERS_PARALLELISM"] = "false"
    return WordTokenizer(path)


def id_type(tokenizer: str, end_id: int) -> str:
    """Narrowest unsigned type of a tokenizer's ids."""
    from tokenizers import Tokenizer

    return "<u2" if max(Tokenizer.from_file(tokenizer).get_vocab_size(), end_id) < 1 << 16 else "<u4"


def tokenise(docs: DataFrame, path: str, end_id: int) -> DataFrame:
    """(doc_id, ids): ids as little-endian bytes of :func:`id_type`, the end id last."""
    kind = id_type(path, end_id)

    def run(batches):
        for batch in batches:
            for low, high, data, off in scan.chunks(batch.column(1), CHUNK):
                ids, counts = _tokenizer(path).encode(data, off)
                ends = np.cumsum(counts + 1)
                flat = np.full(int(ends[-1]), end_id, kind)
                gap = np.ones(len(flat), bool)
                gap[ends - 1] = False
                flat[gap] = ids
                width = flat.dtype.itemsize
                offsets = pa.array(np.concatenate([[0], ends * width]), pa.int32())
                column = pa.BinaryArray.from_buffers(pa.binary(), high - low, [None, offsets.buffers()[1], pa.py_buffer(flat.tobytes())])
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(low, high - low), column], names=["doc_id", "ids"])

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(run, "doc_id long, ids binary")


def id_counts(tokens: DataFrame, kind: str) -> DataFrame:
    """(id, n) over all documents."""

    def run(batches):
        total = np.zeros(0, dtype=np.int64)
        for batch in batches:
            data, off = scan.string_buffers(batch.column(0))
            count = np.bincount(np.frombuffer(data[off[0] : off[-1]].tobytes(), kind)).astype(np.int64)
            if len(count) > len(total):
                count, total = total, count
            total[: len(count)] += count
        held = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(held), pa.array(total[held])], names=["id", "n"])

    return tokens.select("ids").mapInArrow(run, "id long, n long").groupBy("id").agg(F.sum("n").alias("n"))


def write_tokens(docs: DataFrame, path: str, tokenizer: str, end_id: int) -> None:
    """Tokenise ``docs`` and write the files under ``path``."""
    spark = docs.sparkSession
    kind = id_type(tokenizer, end_id)
    width = int(kind[-1])
    tokens = cut(tokenise(docs, tokenizer, end_id), "tokens")
    ranked = sorted(((-r["n"], r["id"]) for r in id_counts(tokens, kind).collect()))
    ids = np.array([i for _, i in ranked], dtype=np.int64)
    rank_of = np.zeros(int(ids.max()) + 1 if len(ids) else 1, dtype="<u4")
    rank_of[ids] = np.arange(len(ids))
    shared = spark.sparkContext.broadcast(rank_of)
    spark.createDataFrame([(i, int(x)) for i, x in enumerate(ids)], "rank int, id long").coalesce(1).write.parquet(f"{path}/ranks")

    def block(part, number, start, rows):
        counts = np.array([len(x) // width for _, x in rows], dtype="<u4")
        codes = shared.value[np.frombuffer(b"".join(x for _, x in rows), kind)]
        control, data = pack(codes)
        sizes = pack(counts)
        doc_ids = np.array([d or 0 for d, _ in rows], dtype="<i8").tobytes()
        none = np.packbits(np.array([d is None for d, _ in rows], dtype=np.uint8)).tobytes()
        values = [part, number, start, len(rows), len(codes), doc_ids, none, *sizes, control, data]
        return pa.RecordBatch.from_arrays([pa.array([v], t) for v, t in zip(values, _BLOCK.types)], schema=_BLOCK)

    def run(batches):
        part, number, start, rows, held = TaskContext.get().partitionId(), 0, 0, [], 0
        for batch in batches:
            for d, raw in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                rows.append((d, raw))
                held += len(raw) // width
                if held >= BLOCK_TOKENS:
                    yield block(part, number, start, rows)
                    number, start, rows, held = number + 1, start + held, [], 0
        if rows:
            yield block(part, number, start, rows)

    parts = max(1, -(-tokens.count() // PART_DOCS))
    ordered = tokens.repartitionByRange(parts, F.col("doc_id").asc_nulls_first()).sortWithinPartitions(F.col("doc_id").asc_nulls_first(), "ids")
    ordered.select("doc_id", "ids").mapInArrow(run, _BLOCK_SQL).write.parquet(f"{path}/blocks")


_BLOCK = pa.schema(
    [("part", pa.int32()), ("block", pa.int32()), ("start", pa.int64()), ("n_docs", pa.int64()), ("n_tokens", pa.int64())]
    + [(c, pa.binary()) for c in ("doc_ids", "doc_nulls", "size_control", "size_data", "control", "data")]
)
_BLOCK_SQL = "part int, block int, start long, n_docs long, n_tokens long, doc_ids binary, doc_nulls binary, size_control binary, size_data binary, control binary, data binary"


def read_tokens(spark: SparkSession, path: str) -> DataFrame:
    """(doc_id, start, n_tokens, ids) from the files under ``path``; ids as little-endian 32-bit
    bytes, start counts the ids of all documents before."""
    blocks = spark.read.schema(_BLOCK_SQL).parquet(f"{path}/blocks")
    base, at = {}, 0
    for r in sorted(blocks.groupBy("part").agg(F.sum("n_tokens").alias("n")).collect()):
        base[r["part"]], at = at, at + r["n"]
    ranks = spark.read.schema("rank int, id long").parquet(f"{path}/ranks").orderBy("rank").collect()
    shared = spark.sparkContext.broadcast((base, np.array([r["id"] for r in ranks], dtype="<u4")))

    def fn(batch):
        offsets, ids = shared.value
        out = []
        for b in batch.to_pylist():
            n = b["n_docs"]
            count = unpack(b["size_control"], b["size_data"], n).astype(np.int64)
            doc = np.frombuffer(b["doc_ids"], "<i8")
            none = np.unpackbits(np.frombuffer(b["doc_nulls"], np.uint8))[:n].astype(bool)
            end = np.cumsum(count)
            raw = ids[unpack(b["control"], b["data"], b["n_tokens"])].tobytes()
            lists = [raw[4 * (e - c) : 4 * e] for c, e in zip(count.tolist(), end.tolist())]
            out.append(
                pa.RecordBatch.from_arrays(
                    [pa.array(doc, mask=none), pa.array(end - count + b["start"] + offsets[b["part"]]), pa.array(count), pa.array(lists, pa.binary())], names=["doc_id", "start", "n_tokens", "ids"]
                )
            )
        return out

    def run(batches):
        for batch in batches:
            for i in range(batch.num_rows):
                yield from fn(batch.slice(i, 1))

    return blocks.mapInArrow(run, "doc_id long, start long, n_tokens long, ids binary")


END_ID = 2


def op6_token_store(spark, sf_dir):
    from hypermat import _tokenizer_assets

    path = fresh_path(spark, "token-files")
    write_tokens(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"), path, _tokenizer_assets.path("word_bpe_49k.json"), END_ID)
    return read_tokens(spark, path).select("doc_id", "start", "n_tokens", F.crc32("ids").alias("ids_crc32"))
