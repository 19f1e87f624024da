"""Language-model scoring by a hidden Markov model.

Tokens are words and one end per text. A word is emitted through its class: each of the ``HEAD``
most frequent training words is a class of its own, the others share ``TAIL`` ranges of their
hash, the end has its own class:

    P(text) = sum over state paths of start * transitions * P(class | state), times P(word | class)

P(word | class) is 1 in a class of one word, and comes in the others from the counts of all
training documents, with half a count added to each known word and to the unknown one. Start,
transition and class probabilities of ``STATES`` latent states are trained by Baum-Welch: each
pass runs over every training document, tasks add up expected counts as integers (2**20 to a
count, so the sum does not depend on its order), and one aggregate of at most
STATES * (CLASSES + STATES + 2) rows reaches the driver. Sequences are cut into segments for
training only; scores use the scaled forward recursion over whole texts, long ones as products of
segment transfer matrices, which is the same sum in another order.

Documents are dealt into buckets of bounded documents and bytes. Each bucket counts its distinct
words; per word the counts are added up before the shuffle, however many buckets hold it. A join
brings the counts back to the buckets that hold a word, its buckets dealt out over tasks where they
are over ``ASKED`` (a word of one bucket is counted there), and buckets score their documents with
these answers.

Edge cases: a null text is empty and has the end alone; every row is a document; without a
training document N is 0 and scores rest on the added half counts; null doc_ids count for
training; an empty table gives no rows; only doc_id and text are read. Words are told apart by
64-bit hashes.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from hypermat.llm import scan, skew
from hypermat.llm.line_dedup import bucket_count, bucketed
from hypermat.scratch import cut

STATES = 6
HEAD = 1024
TAIL_BITS = 10
TAIL = 1 << TAIL_BITS
CLASSES = HEAD + TAIL
END = CLASSES
PASSES = 5
SEGMENT = 512
BUCKET_DOCS = 2500
BUCKET_BYTES = 8 << 20
#: Buckets of one word that one task answers, about.
ASKED = 50_000
UNIT = float(1 << 20)
_B = "__hm_bucket"


def word_classes(hashes: np.ndarray, head: np.ndarray) -> np.ndarray:
    """Classes of words; ``head``: the sorted hashes of the words that are classes of their own."""
    tail = (hashes >> scan.U(64 - TAIL_BITS)).astype(np.int64) + HEAD
    if not len(head):
        return tail
    at = np.minimum(np.searchsorted(head, hashes), len(head) - 1)
    return np.where(head[at] == hashes, at, tail)


class Hmm:
    """start (K), move (K, K), emit (CLASSES + 1, K)."""

    def __init__(self, start, move, emit):
        self.start, self.move, self.emit = start, move, emit

    @classmethod
    def initial(cls, class_counts: np.ndarray, seed: int = 11) -> Hmm:
        """Class frequencies, perturbed by state; states like to stay."""
        rng = np.random.default_rng(seed)
        emit = (class_counts + 0.01)[:, None] * rng.uniform(0.2, 1.8, (CLASSES + 1, STATES))
        move = np.full((STATES, STATES), 0.1 / (STATES - 1)) + np.eye(STATES) * (0.9 - 0.1 / (STATES - 1))
        return cls(np.full(STATES, 1 / STATES), move, emit / emit.sum(axis=0))

    @classmethod
    def from_counts(cls, start, move, emit) -> Hmm:
        start, move, emit = start + 0.1, move + 0.1, emit + 0.01
        return cls(start / start.sum(), move / move.sum(axis=1, keepdims=True), emit / emit.sum(axis=0))

    def resting(self) -> np.ndarray:
        """Stationary distribution, by repeated squaring."""
        m = self.move
        for _ in range(20):
            m = m @ m
            m /= m.sum(axis=1, keepdims=True)
        return m.mean(axis=0)


def _grid(first: np.ndarray, length: np.ndarray, values: np.ndarray):
    """Sequences ordered by falling length, as a (time, sequence) grid of values and the number
    of sequences alive at each time."""
    order = np.argsort(-length, kind="stable")
    first, length = first[order], length[order]
    steps = int(length[0]) if len(length) else 0
    alive = len(length) - np.searchsorted(length[::-1], np.arange(1, steps + 1))
    grid = values[np.minimum(first[None, :] + np.arange(steps)[:, None], len(values) - 1)] if steps else np.zeros((0, 0), np.int64)
    return order, grid, alive


def expected_counts(model: Hmm, first: np.ndarray, length: np.ndarray, opening: np.ndarray, values: np.ndarray):
    """Expected start, move and emission counts of segments; ``opening`` marks those that open
    a text."""
    start, move, emit = np.zeros(STATES), np.zeros((STATES, STATES)), np.zeros((CLASSES + 1, STATES))
    order, grid, alive = _grid(first, length, values)
    if not len(alive):
        return start, move, emit
    opening = opening[order]
    steps, n = grid.shape
    alpha, scale = np.zeros((steps, n, STATES)), np.ones((steps, n))
    rest = model.resting()
    a = np.where(opening[:, None], model.start, rest) * model.emit[grid[0]]
    for t in range(steps):
        m = alive[t]
        if t:
            a = (alpha[t - 1, :m] @ model.move) * model.emit[grid[t, :m]]
        s = a.sum(axis=1)
        alpha[t, :m] = a / s[:, None]
        scale[t, :m] = s
    beta = np.ones((n, STATES))
    gamma = np.zeros((steps, n, STATES))
    for t in range(steps - 1, -1, -1):
        m = alive[t]
        gamma[t, :m] = alpha[t, :m] * beta[:m]
        if t:
            back = model.emit[grid[t, :m]] * beta[:m] / scale[t, :m, None]
            move += alpha[t - 1, :m].T @ back
            beta[:m] = back @ model.move.T
    move *= model.move
    start += gamma[0][opening].sum(axis=0)
    live = np.arange(n)[None, :] < alive[:, None]
    symbols, weights = grid[live], gamma[live]
    for k in range(STATES):
        emit[:, k] += np.bincount(symbols, weights[:, k], CLASSES + 1)
    return start, move, emit


def _segments(first: np.ndarray, length: np.ndarray):
    """Cut sequences into runs of at most SEGMENT symbols: first, length, owner, opening."""
    pieces = -(-length // SEGMENT)
    owner = np.repeat(np.arange(len(length)), pieces)
    number = np.arange(len(owner)) - np.repeat(np.cumsum(pieces) - pieces, pieces)
    at = first[owner] + number * SEGMENT
    return at, np.minimum(SEGMENT, length[owner] - number * SEGMENT), owner, number == 0


def log_likelihood(model: Hmm, first: np.ndarray, length: np.ndarray, values: np.ndarray) -> np.ndarray:
    """Natural log P of each whole sequence of classes."""
    out = np.zeros(len(first))
    short = np.flatnonzero(length <= SEGMENT)
    if len(short):
        order, grid, alive = _grid(first[short], length[short], values)
        total = np.zeros(len(short))
        a = np.tile(model.start, (len(short), 1))
        for t, m in enumerate(alive):
            a = (a[:m] @ model.move if t else a[:m]) * model.emit[grid[t, :m]]
            s = a.sum(axis=1)
            a /= s[:, None]
            total[:m] += np.log(s)
        out[short[order]] = total
    long = np.flatnonzero(length > SEGMENT)
    for low in range(0, len(long), 64):
        part = long[low : low + 64]
        at, size, owner, opening = _segments(first[part], length[part])
        order, grid, alive = _grid(at, size, values)
        n = len(at)
        product, total = np.tile(np.eye(STATES), (n, 1, 1)), np.zeros(n)
        opens = opening[order]
        for t, m in enumerate(alive):
            moved = product[:m] @ model.move
            if t == 0:
                moved[opens[:m]] = product[:m][opens[:m]]
            moved *= model.emit[grid[t, :m]][:, None, :]
            s = moved.sum(axis=(1, 2))
            product[:m] = moved / s[:, None, None]
            total[:m] += np.log(s)
        back = np.empty(n, np.int64)
        back[order] = np.arange(n)
        vector, logs = np.tile(model.start, (len(part), 1)), np.zeros(len(part))
        rank = np.arange(n) - np.searchsorted(owner, owner)
        for r in range(int(rank.max()) + 1):
            here = np.flatnonzero(rank == r)
            seg, doc = back[here], owner[here]
            v = np.einsum("nk,nkj->nj", vector[doc], product[seg])
            s = v.sum(axis=1)
            vector[doc] = v / s[:, None]
            logs[doc] += np.log(s) + total[seg]
        out[part] = logs
    return out


def sequences(column: pa.Array, head: np.ndarray, limit: int = 2 << 20):
    """Per chunk: first row, word spans, and the class sequences with their ends: first position,
    length, classes."""
    for low, high, data, off in scan.chunks(column, limit):
        found = scan.words(data, off)
        length = found.counts + 1
        first = np.cumsum(length) - length
        values = np.full(int(length.sum()), END, dtype=np.int64)
        values[np.arange(len(found.hash)) + found.row] = word_classes(found.hash, head)
        yield low, found, first, length, values


def held_out(doc_id: Column) -> Column:
    return F.crc32(F.coalesce(doc_id.cast("string"), F.lit("")).cast("binary")) % 5 == 1


class CorpusCounts:
    """answers (bucket, word, n): training counts of words that several buckets hold; head: sorted
    hashes of the words that are classes of their own; totals and distinct known words by class,
    ends included."""

    def __init__(self, answers: DataFrame, head: np.ndarray, totals: np.ndarray, distinct: np.ndarray, buckets: int):
        self.answers, self.head, self.totals, self.distinct, self.buckets = answers, head, totals, distinct, buckets
        self.tokens, self.vocabulary = int(totals.sum()), int(distinct.sum())


def _by_hash(counted: DataFrame) -> tuple[np.ndarray, np.ndarray]:
    """Words and counts of a bounded table (word, n), in order of the unsigned hash."""
    table = counted.select("word", "n").toArrow()
    word, n = table.column("word").to_numpy().view(scan.U), table.column("n").to_numpy()
    order = np.argsort(word)
    return word[order], n[order]


def local_counts(docs: DataFrame, buckets: int) -> DataFrame:
    """(bucket, word, n): training occurrences of every distinct word of each bucket; held-out
    documents' words come with 0."""

    def fn(table: pa.Table) -> pa.Table:
        trains = table.column("trains").to_numpy()
        hashes, learned = [np.zeros(0, scan.U)], [np.zeros(0, bool)]
        for low, _, data, off in scan.chunks(table.column("text").combine_chunks(), 2 << 20):
            found = scan.words(data, off)
            hashes.append(found.hash)
            learned.append(trains[low + found.row])
        word, at = np.unique(np.concatenate(hashes), return_inverse=True)
        n = np.bincount(at, np.concatenate(learned), len(word)).astype(np.int64)
        return pa.table({"bucket": pa.array(np.full(len(word), table.column(_B)[0].as_py()), pa.int32()), "word": pa.array(word.view(np.int64)), "n": pa.array(n)})

    return bucketed(docs, buckets).groupBy(_B).applyInArrow(fn, "bucket int, word long, n long")


def gather(docs: DataFrame) -> CorpusCounts:
    """Counts over (doc_id, text, trains) rows."""
    buckets = bucket_count(docs, BUCKET_DOCS, BUCKET_BYTES)
    rows = cut(local_counts(docs, buckets), "bucket-words")
    words = cut(rows.groupBy("word").agg(F.sum("n").alias("n"), F.count("*").alias("held")), "words")
    head, often = _by_hash(words.where("n > 0").orderBy(F.desc("n"), "word").limit(HEAD))
    shared = words.where("held > 1")
    asked, told = skew.deal(rows.select("bucket", "word"), shared.select("word", "n"), "word", ["bucket"], ASKED, "part", words.select("word", F.col("held").alias("n")))
    answers = asked.join(told, ["word", "part"]).select("bucket", "word", "n")
    totals, distinct = np.zeros(CLASSES + 1, np.int64), np.zeros(CLASSES + 1, np.int64)
    tail = F.shiftrightunsigned("word", 64 - TAIL_BITS).cast("int")
    for r in words.groupBy(tail.alias("c")).agg(F.sum("n").alias("n"), F.sum((F.col("n") > 0).cast("bigint")).alias("known")).collect():
        totals[HEAD + r["c"]], distinct[HEAD + r["c"]] = r["n"], r["known"]
    elsewhere = word_classes(head, head[:0])
    np.subtract.at(totals, elsewhere, often)
    np.subtract.at(distinct, elsewhere, 1)
    totals[: len(head)], distinct[: len(head)] = often, 1
    totals[END] = docs.where("trains").count()
    distinct[END] = int(totals[END] > 0)
    return CorpusCounts(answers, head, totals, distinct, buckets)


def train(docs: DataFrame, counts: CorpusCounts, passes: int = PASSES) -> Hmm:
    """Baum-Welch over the texts of all rows of ``docs``."""
    model = Hmm.initial(counts.totals.astype(float))
    if not counts.tokens:
        return model
    for _ in range(passes):
        shared = docs.sparkSession.sparkContext.broadcast((model, counts.head))

        def run(batches, shared=shared):
            now, head = shared.value
            sums = [np.zeros(STATES), np.zeros((STATES, STATES)), np.zeros((CLASSES + 1, STATES))]
            for batch in batches:
                for _, _, first, length, values in sequences(batch.column(0), head):
                    at, size, _, opening = _segments(first, length)
                    for a, b in zip(sums, expected_counts(now, at, size, opening, values)):
                        a += b
            flat = np.rint(np.concatenate([x.reshape(-1) for x in sums]) * UNIT).astype(np.int64)
            held = np.flatnonzero(flat)
            yield pa.RecordBatch.from_arrays([pa.array(held.astype(np.int32)), pa.array(flat[held])], names=["cell", "n"])

        found = docs.select("text").mapInArrow(run, "cell int, n long").groupBy("cell").agg(F.sum("n").alias("n")).toPandas()
        flat = np.zeros(STATES * (1 + STATES + CLASSES + 1))
        flat[found["cell"].to_numpy()] = found["n"].to_numpy() / UNIT
        k = STATES * (1 + STATES)
        model = Hmm.from_counts(flat[:STATES], flat[STATES:k].reshape(STATES, STATES), flat[k:].reshape(CLASSES + 1, STATES))
        shared.unpersist()
    return model


def score(docs: DataFrame, counts: CorpusCounts, model: Hmm) -> DataFrame:
    """(doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score) of (doc_id, text,
    trains) rows."""
    totals, tokens, vocabulary = counts.totals, counts.tokens, counts.vocabulary
    class_mass = np.log10(totals + 0.5 * (counts.distinct + 1))
    class_mass[: len(counts.head)] = np.log10(totals[: len(counts.head)] + 0.5)
    shared = docs.sparkSession.sparkContext.broadcast((model, counts.head, class_mass))

    def fn(left: pa.Table, right: pa.Table) -> pa.Table:
        found, head, class_mass = shared.value
        trains = left.column("trains").to_numpy()
        order = np.argsort(right.column("word").to_numpy().view(scan.U))
        asked, answer = right.column("word").to_numpy().view(scan.U)[order], right.column("n").to_numpy()[order]
        parts = list(sequences(left.column("text").combine_chunks(), head))
        hashes = np.concatenate([p[1].hash for p in parts])
        learned = np.concatenate([trains[p[0] + p[1].row] for p in parts])
        word, at = np.unique(hashes, return_inverse=True)
        n = np.bincount(at, learned, len(word)).astype(np.int64)
        if len(asked):
            place = np.minimum(np.searchsorted(asked, word), len(asked) - 1)
            n = np.where(asked[place] == word, answer[place], n)
        log_count, mass = np.log10(n + 0.5), class_mass[word_classes(word, head)]
        rows, low = [], 0
        end_count = int(totals[END])
        base_mass = np.log10(tokens + 0.5 * (vocabulary + 1))
        for _, spans, first, length, values in parts:
            mine = at[low : low + len(spans.hash)]
            low += len(spans.hash)
            size = len(length)
            logs = np.bincount(spans.row, log_count[mine], size)
            known = np.bincount(spans.row, n[mine] > 0, size).astype(np.int64)
            base = logs + np.log10(end_count + 0.5) - length * base_mass
            within = logs - np.bincount(spans.row, mass[mine], size)
            rows.append((length, known + (end_count > 0), base, within + log_likelihood(found, first, length, values) / np.log(10)))
        length, known, base, full = (np.concatenate(x) for x in zip(*rows))
        return pa.table(
            {
                "doc_id": left.column("doc_id").cast(pa.int64()),
                "held_out": pa.array(~trains),
                "n_tokens": pa.array(length, pa.int64()),
                "n_known": pa.array(known, pa.int64()),
                "train_tokens": pa.array(np.full(len(length), tokens), pa.int64()),
                "base_score": pa.array(base),
                "score": pa.array(full),
            }
        )

    schema = "doc_id long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double"

    def present(left: pa.Table, right: pa.Table) -> pa.Table:
        return fn(left, right) if left.num_rows else _NONE

    return bucketed(docs, counts.buckets).groupBy(_B).cogroup(counts.answers.groupBy("bucket")).applyInArrow(present, schema)


_NONE = pa.schema(
    [("doc_id", pa.int64()), ("held_out", pa.bool_()), ("n_tokens", pa.int64()), ("n_known", pa.int64()), ("train_tokens", pa.int64()), ("base_score", pa.float64()), ("score", pa.float64())]
).empty_table()


def op10_lm_score(spark, sf_dir):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    docs = docs.withColumn("trains", ~held_out(F.col("doc_id")))
    counts = gather(docs)
    model = train(docs.where("trains"), counts)
    return score(docs, counts, model)
