"""Byte-level BPE by merge replay over a corpus of distinct pieces, and decoding.

Texts are cut by the tokenizer's pattern. The distinct pieces that a batch adds are encoded
together: an inverted index leads from each applicable merge (named by the rank of the token it
makes) to the positions where it applies; ranks are replayed in ascending order, and each merge
looks only at its two touched neighbours for new entries. Should a merge ever make a pair of a
rank already passed, the piece is encoded again by itself, lowest rank first. A piece that is a
token is that token.

Encoded spans are kept from batch to batch in each worker (``CACHE`` spans at most). The rank
file's path is a parameter; workers read it once. Nothing is shuffled.

Edge cases: a null text is empty and has no ids; a text of any length is taken whole; repeated
rows are encoded alike; an empty table gives no rows; extra columns pass through, ones named
``token_ids`` or ``decoded`` are replaced; a null id list decodes to nothing.
"""

from __future__ import annotations

import base64
import heapq

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from hypermat.llm import scan
from hypermat.llm.span_table import SpanTable, closing_marks, replace_texts

CACHE = 400_000
#: Most pairs whose merges a worker remembers; about 130 bytes each.
PAIRS = 150_000
CHUNK = 1 << 19


@scan.worker_cache
def load_ranks(path: str) -> dict[bytes, int]:
    with open(path, "rb") as f:
        return {base64.b64decode(token): int(rank) for token, rank in (line.split() for line in f if line.strip())}


@scan.worker_cache
def token_bytes(path: str) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """All tokens' bytes in order of rank, where each begins, and its length."""
    ranks = load_ranks(path)
    table = [b""] * (max(ranks.values()) + 1)
    for token, rank in ranks.items():
        table[rank] = token
    size = np.array([len(t) for t in table], np.int64)
    return np.frombuffer(b"".join(table), np.uint8), np.cumsum(size) - size, size


class MergeReplay:
    """Encoder of distinct pieces under one rank file."""

    def __init__(self, ranks: dict[bytes, int]):
        self.ranks = ranks
        self.token = {rank: token for token, rank in ranks.items()}
        self.single = [ranks[bytes([b])] for b in range(256)]
        self.singles = np.array(self.single)
        self.byte_pairs = np.array([[ranks.get(bytes([a, b]), -1) for b in range(256)] for a in range(256)])
        self.made: dict[int, int] = {}

    def _merge(self, a: int, b: int) -> int:
        """Rank of the token that a and b make together; -1 if none."""
        key = a << 32 | b
        found = self.made.get(key)
        if found is None:
            if len(self.made) > PAIRS:
                self.made.clear()
            found = self.made[key] = self.ranks.get(self.token[a] + self.token[b], -1)
        return found

    def alone(self, piece: bytes) -> list[int]:
        """One piece, lowest rank first, leftmost first."""
        ids = [self.single[b] for b in piece]
        while len(ids) > 1:
            rank, at = min(((m, i) for i in range(len(ids) - 1) if (m := self._merge(ids[i], ids[i + 1])) >= 0), default=(-1, -1))
            if rank < 0:
                break
            ids[at : at + 2] = [rank]
        return ids

    def encode(self, pieces: list[bytes]) -> list[list[int]]:
        if not pieces:
            return []
        size = np.array([len(p) for p in pieces])
        stop = np.cumsum(size)
        raw = np.frombuffer(b"".join(pieces), np.uint8)
        n = len(raw)
        follow, prior, pair = np.arange(1, n + 1), np.arange(-1, n - 1), np.full(n, -1, np.int64)
        follow[stop - 1], prior[stop - size] = -1, -1
        pair[:-1] = self.byte_pairs[raw[:-1], raw[1:]]
        pair[stop - 1] = -1
        # The index: places by the rank of the merge that applies there, in ascending order.
        order = np.argsort(pair, kind="stable")
        order = order[pair[order] >= 0]
        ranks, first = np.unique(pair[order], return_index=True)
        index = {r: places.tolist() for r, places in zip(ranks.tolist(), np.split(order, first[1:]))}
        symbol, follow, prior, pair = self.singles[raw].tolist(), follow.tolist(), prior.tolist(), pair.tolist()
        heap, late, made, merge = list(index), [], self.made, self._merge
        heapq.heapify(heap)
        while heap:
            rank = heapq.heappop(heap)
            places = index.pop(rank)
            places.sort()
            for p in places:
                if pair[p] != rank:
                    continue
                q = follow[p]
                after, back = follow[q], prior[p]
                symbol[p], symbol[q], pair[q], follow[p] = rank, -1, -1, after
                pair[p] = -1
                if after >= 0:
                    prior[after] = p
                    m = made.get(rank << 32 | symbol[after])
                    if m is None:
                        m = merge(rank, symbol[after])
                    if m >= 0:
                        pair[p] = m
                        if m < rank:
                            late.append(p)
                        elif m in index:
                            index[m].append(p)
                        else:
                            index[m] = [p]
                            heapq.heappush(heap, m)
                if back >= 0:
                    m = made.get(symbol[back] << 32 | rank)
                    if m is None:
                        m = merge(symbol[back], rank)
                    pair[back] = m
                    if m >= 0:
                        if m < rank:
                            late.append(p)
                        elif m in index:
                            index[m].append(back)
                        else:
                            index[m] = [back]
                            heapq.heappush(heap, m)
        left = np.array(symbol)
        held = left >= 0
        kept = np.concatenate([[0], np.cumsum(held)])
        flat = left[held].tolist()
        out = [flat[a:b] for a, b in zip(kept[stop - size].tolist(), kept[stop].tolist())]
        if late:
            where = np.unique(np.searchsorted(stop, np.array(late), side="right"))
            for i in where.tolist():
                out[i] = self.alone(pieces[i])
        return out


class Encoder:
    """Texts to ids. A text is cut at ASCII blanks into spans that the pattern cuts alike on their
    own: a word with the space before it, the rest of a run of blanks, its last blank if that is
    no space, and a closing mark. Distinct spans are cut by the pattern and encoded once. Texts
    with other white space are cut by the pattern as a whole."""

    def __init__(self, path: str, pattern: str):
        self.ranks, self.pattern = load_ranks(path), regex.compile(pattern)
        self.replay = MergeReplay(self.ranks)
        self.table = SpanTable(self._spans, scan.PLAIN_VALUES, CACHE)

    def _pieces(self, pieces: list[bytes]) -> dict[bytes, list[int]]:
        """Ids of distinct pieces: a token as it stands, the others by one merge replay."""
        known = {p: [r] for p in pieces if (r := self.ranks.get(p)) is not None}
        rest = [p for p in pieces if p not in known]
        known.update(zip(rest, self.replay.encode(rest)))
        return known

    def _spans(self, spans: list[bytes]) -> list[list[int]]:
        cut = [[p.encode() for p in self.pattern.findall(s.decode())] for s in spans]
        known = self._pieces(sorted({p for pieces in cut for p in pieces}))
        return [known[pieces[0]] if len(pieces) == 1 else [i for p in pieces for i in known[p]] for pieces in cut]

    def encode(self, data: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all texts of a chunk, one after the other, and their number per text."""
        found = scan.words(data, off)
        row, start, end, rows = found.row, found.start, found.end, len(off) - 1
        n = len(start)
        # The run of blanks before each word, and behind the last word of each text.
        opens = np.ones(n, bool)
        opens[1:] = row[1:] != row[:-1]
        gap = np.where(opens, off[row], np.concatenate([[0], end[:-1]])[:n])
        blank = start > gap
        spaced = blank & (data[np.maximum(start - 1, 0)] == 32) if n else blank
        closing = closing_marks(data, start, end)
        cut_end = end - closing
        last = np.zeros(rows, np.int64)
        last[:] = off[:-1]
        held = found.counts > 0
        last[held] = end[found.first[1:][held] - 1]
        tail = np.flatnonzero(off[1:] > last)
        long, odd = np.flatnonzero(start - gap > 1), np.flatnonzero(blank & ~spaced)
        begins = np.concatenate([gap[long], start[odd] - 1, start - spaced, cut_end[closing], last[tail]])
        ends = np.concatenate([start[long] - 1, start[odd], cut_end, end[closing], off[1:][tail]])
        owner = np.concatenate([row[long], row[odd], row, row[closing], tail])
        order = np.argsort(begins, kind="stable")
        ids, counts = self.table.encode(data, begins[order], ends[order], owner[order], rows)
        raw, whole = data.tobytes(), {}
        if _OTHER_BLANKS.search(raw.decode()):
            for i, (a, b) in enumerate(zip(off[:-1].tolist(), off[1:].tolist())):
                if _OTHER_BLANKS.search(text := raw[a:b].decode()):
                    pieces = [p.encode() for p in self.pattern.findall(text)]
                    known = self._pieces(sorted(set(pieces)))
                    whole[i] = [x for p in pieces for x in known[p]]
        return replace_texts(ids, counts, whole)


_OTHER_BLANKS = regex.compile(r"[\x1c-\x1f]|[^\S\t-\r ]")


@scan.worker_cache
def encoder(path: str, pattern: str) -> Encoder:
    return Encoder(path, pattern)


def encode(docs: DataFrame, path: str, pattern: str) -> DataFrame:
    """Documents plus ``token_ids`` (array of int)."""
    docs = docs.drop("token_ids")
    names, at_text = docs.columns, docs.columns.index("text")

    def run(batches):
        for batch in batches:
            for low, high, data, off in scan.chunks(batch.column(at_text), CHUNK):
                ids, counts = encoder(path, pattern).encode(data, off)
                listed = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(counts)]), pa.int32()), pa.array(ids.view(np.int32)))
                yield pa.RecordBatch.from_arrays([*batch.slice(low, high - low).columns, listed], names=[*names, "token_ids"])

    return docs.mapInArrow(run, scan.with_field(docs, "token_ids", T.ArrayType(T.IntegerType())))


def decode(coded: DataFrame, path: str) -> DataFrame:
    """Rows plus ``decoded`` (binary), the bytes of ``token_ids``."""
    coded = coded.drop("decoded")
    names, at = coded.columns, coded.columns.index("token_ids")

    def run(batches):
        table, at_byte, size = token_bytes(path)
        for batch in batches:
            column = batch.column(at)
            count = column.value_lengths().fill_null(0).to_numpy(zero_copy_only=False).astype(np.int64)
            ids, edge = column.flatten().to_numpy(zero_copy_only=False), np.concatenate([[0], np.cumsum(count)])
            low = 0
            while low < batch.num_rows:
                high = max(low + 1, int(np.searchsorted(edge, edge[low] + CHUNK, side="right")) - 1)
                part = ids[edge[low] : edge[high]]
                n = size[part]
                flat = table[np.repeat(at_byte[part] - (np.cumsum(n) - n), n) + np.arange(int(n.sum()))]
                stop = np.concatenate([[0], np.cumsum(n)])[edge[low : high + 1] - edge[low]]
                out = pa.Array.from_buffers(pa.binary(), high - low, [None, pa.py_buffer(stop.astype(np.int32).tobytes()), pa.py_buffer(flat.tobytes())])
                yield pa.RecordBatch.from_arrays([*batch.slice(low, high - low).columns, out], names=[*names, "decoded"])
                low = high

    return coded.mapInArrow(run, scan.with_field(coded, "decoded", T.BinaryType()))


def multilingual() -> tuple[str, str]:
    """Rank file and pattern of the public multilingual tokenizer."""
    from hypermat import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"), _tokenizer_assets.PATTERN


def op7_byte_bpe(spark, sf_dir):
    path, pattern = multilingual()
    found = decode(encode(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"), path, pattern).select("doc_id", "token_ids"), path)
    return found.select(
        "doc_id", F.size("token_ids").cast("bigint").alias("n_tokens"), F.sha2(F.array_join(F.col("token_ids").cast("array<string>"), ","), 256).alias("ids_sha256"), F.sha2("decoded", 256).alias("decoded_sha256")
    )
