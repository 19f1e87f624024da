"""Toxicity by a factorization machine over hashed terms.

score = sigmoid(b + sum_i w_i x_i + sum_{i<j} <v_i, v_j> x_i x_j), where x_i marks the presence
of a hashed term (word or word prefix, ASCII case folded). Terms are chosen by document frequency
alone (``MIN_DOCS`` sample documents); all of them and all of their pairs compete for a place in
the machine. The fit takes in what violates the optimality conditions of the penalised
likelihood: a term whose gradient exceeds the L1 penalty (``L1``), and both terms of a pair whose
gradient under the fitted terms exceeds its own (``PAIR_L1``) and chance (``PAIR_Z``), however
neutral each of them is alone. Weights and factors of the terms taken in are trained together by
AdaGrad steps.

The sample is bounded in rows (``MAX_PER_CLASS`` per class) and in bytes (``MAX_SAMPLE_BYTES``),
and so is what is broadcast. Scoring is one pass without a shuffle.

Edge cases: a null or empty text scores the model's bias alone; without labels of both classes
the score is 0 (the share of toxic labels rounds to a class when only one is seen: 1 if all are
toxic); repeated label rows of a document count once, a document with both labels counts as
toxic; labels other than 0 and 1, null labels and null ids are ignored; empty tables give no
rows; extra columns pass through, one named ``score`` is replaced.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from hypermat.llm import scan
from hypermat.scratch import cut

BITS = 20
FACTORS = 4
PREFIXES = (4, 5, 6, 7, 8)
MAX_PER_CLASS = 4000
#: Most bytes of the sample's term lists, four to a term.
MAX_SAMPLE_BYTES = 16 << 20
MIN_DOCS = 3
#: Penalty on a weight: at least so many documents of full error, and so many standard deviations
#: that the term's gradient has by chance.
L1 = 0.5
L1_Z = 3.0
#: A pair is taken in when its gradient is over so many documents and so many standard deviations.
PAIR_L1 = 6.0
PAIR_Z = 7.0
EPOCHS = 12


def term_sets(column: pa.Array):
    """Per chunk: first and end row, rows in order and the hashed terms of each: every word, and
    the first ``PREFIXES`` bytes of longer words, which inflected forms share."""
    for low, high, data, off in scan.chunks(column):
        found = scan.words(data, off, scan.MARKS_FOLDED)
        rows, hashes = [found.row], [found.hash]
        for k in PREFIXES:
            long = np.flatnonzero(found.end - found.start > k)
            rows.append(found.row[long])
            hashes.append(scan.mix(scan.hash_spans(data, found.start[long], found.start[long] + k) + scan.U(k)))
        row, term = np.concatenate(rows), np.concatenate(hashes) >> scan.U(64 - BITS)
        order = np.argsort(row, kind="stable")
        yield low, high, row[order], term[order].astype(np.int64)


class Sample:
    """Sample documents as lists of term places, and each term's documents."""

    def __init__(self, rows: list[np.ndarray], labels: np.ndarray):
        flat = np.concatenate([np.zeros(0, np.int32), *rows]).astype(np.int32)
        held = np.bincount(flat, minlength=1 << BITS)
        self.terms = np.flatnonzero(held >= MIN_DOCS).astype(np.int32)
        place = np.full(1 << BITS, -1, np.int32)
        place[self.terms] = np.arange(len(self.terms))
        flat = place[flat]
        kept = flat >= 0
        self.owner = np.repeat(np.arange(len(rows), dtype=np.int32), [len(r) for r in rows])[kept]
        self.flat, self.labels = flat[kept], labels
        self.first = np.concatenate([[0], np.cumsum(np.bincount(self.owner, minlength=len(rows)))])
        self.docs = self.owner[np.argsort(self.flat, kind="stable")]
        self.at = np.concatenate([[0], np.cumsum(np.bincount(self.flat, minlength=len(self.terms)))])

    def holders(self, term: int) -> np.ndarray:
        return self.docs[self.at[term] : self.at[term + 1]]


def _chance(margin: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(margin, -35, 35)))


def linear_fit(sample: Sample, rounds: int = 60, batch: int = 300) -> tuple[float, np.ndarray]:
    """Bias and weights of the L1-penalised likelihood over all terms: coordinate steps on the
    terms held so far and on those that violate their condition most, until none does. The terms
    that end with a weight are fitted again under a tenth of ``L1``."""
    n, y = len(sample.terms), sample.labels
    w, bias = np.zeros(n), float(np.log(y.mean() / (1 - y.mean())))
    margin = np.full(len(y), bias)
    penalty = np.maximum(L1, L1_Z * np.sqrt(np.diff(sample.at) * y.mean() * (1 - y.mean())))
    for turn in range(rounds):
        gradient = np.bincount(sample.flat, (_chance(margin) - y)[sample.owner], n)
        excess = np.where(w != 0, np.abs(gradient + penalty * np.sign(w)), np.abs(gradient) - penalty) / penalty
        worst = np.argsort(-excess, kind="stable")[:batch]
        worst = worst[excess[worst] > 0.02]
        last = turn == rounds - 1 or not len(worst)
        if last:
            worst, penalty = worst[:0], np.full(n, L1 / 10)
        held = np.union1d(np.flatnonzero(w), worst).tolist()
        for _ in range(20 if last else 3):
            p = _chance(margin)
            step = np.clip((y - p).sum() / max(1e-6, (p * (1 - p)).sum()), -1, 1)
            bias, margin = bias + step, margin + step
            for j in held:
                docs = sample.holders(j)
                p = _chance(margin[docs])
                curve = max(float((p * (1 - p)).sum()), 1e-3)
                goal = w[j] + (y[docs] - p).sum() / curve
                goal = np.sign(goal) * max(abs(goal) - penalty[j] / curve, 0.0)
                move = np.clip(goal - w[j], -1, 1)
                w[j] += move
                margin[docs] += move
        if last:
            break
    return float(bias), w


def paired_terms(sample: Sample, chance: np.ndarray) -> np.ndarray:
    """Places of the terms of all pairs whose gradient is over ``PAIR_L1`` and ``PAIR_Z``. A pair's
    gradient is at most the summed error of either term's documents, so terms below that bound are
    in no such pair; all pairs of the others are counted over all documents."""
    error, spread = chance - sample.labels, chance * (1 - chance)
    n = len(sample.terms)
    able = np.bincount(sample.flat, np.abs(error)[sample.owner], n) > PAIR_L1
    number = np.cumsum(able) - 1
    kept = able[sample.flat]
    lists = np.split(number[sample.flat[kept]], np.cumsum(np.bincount(sample.owner[kept], minlength=len(chance)))[:-1])
    size, found, terms = np.array([len(x) for x in lists]), np.zeros(n, bool), np.flatnonzero(able)
    for i, term in enumerate(terms.tolist()):
        docs = sample.holders(term)
        others = np.concatenate([lists[d] for d in docs.tolist()])
        gradient = np.bincount(others, np.repeat(error[docs], size[docs]), len(terms))
        gradient[i] = 0
        if (np.abs(gradient) > PAIR_L1).any():
            deviation = np.sqrt(np.bincount(others, np.repeat(spread[docs], size[docs]), len(terms)))
            hit = np.abs(gradient) > np.maximum(PAIR_L1, PAIR_Z * deviation)
            found[terms[hit]] = True
            found[term] |= bool(hit.any())
    return np.flatnonzero(found)


class FactorizationMachine:
    """terms: sorted bucket numbers; bias, linear (n), factors (n, FACTORS)."""

    def __init__(self, terms: np.ndarray, bias: float, linear: np.ndarray, factors: np.ndarray):
        self.terms, self.bias, self.linear, self.factors = terms, bias, linear, factors

    def margin(self, at: np.ndarray) -> float:
        v = self.factors[at]
        total = v.sum(axis=0)
        return float(self.bias + self.linear[at].sum() + 0.5 * ((total * total).sum() - (v * v).sum()))

    def places(self, row: np.ndarray) -> np.ndarray:
        """Places of the machine's terms among a document's terms."""
        at = np.minimum(np.searchsorted(self.terms, row), max(len(self.terms) - 1, 0))
        return at[self.terms[at] == row] if len(self.terms) else np.zeros(0, np.int64)

    @classmethod
    def fit(cls, rows: list[np.ndarray], labels: np.ndarray, pairs: bool = True) -> FactorizationMachine:
        """rows: distinct terms of each sample document. Classes weigh by their shares in the
        sample. Without ``pairs`` the machine is linear."""
        share = float(np.mean(labels)) if len(labels) else 0.0
        if share in (0.0, 1.0):
            return cls(np.zeros(0, np.int64), 30.0 if share else -30.0, np.zeros(0), np.zeros((0, FACTORS)))
        sample = Sample(rows, labels)
        bias, w = linear_fit(sample)
        held = np.flatnonzero(w)
        if pairs:
            margin = np.full(len(labels), bias) + np.bincount(sample.owner, w[sample.flat], len(labels))
            held = np.union1d(held, paired_terms(sample, _chance(margin)))
        model = cls(sample.terms[held], bias, w[held], np.zeros((len(held), FACTORS)))
        return model._descend(rows, labels) if pairs else model

    def _descend(self, rows: list[np.ndarray], labels: np.ndarray, epochs: int = EPOCHS, rate: float = 0.1, l1: float = 2e-4, l2: float = 1e-4, seed: int = 3) -> FactorizationMachine:
        """AdaGrad steps from the present weights and small random factors."""
        coded = [self.places(r) for r in rows]
        rng = np.random.default_rng(seed)
        w, v = self.linear, rng.normal(0, 0.01, self.factors.shape)
        self.factors = v
        gw, gv, gb = np.full(len(w), 1e-1), np.full(v.shape, 1e-1), 1e-1
        for _ in range(epochs):
            for i in rng.permutation(len(coded)):
                at, y = coded[i], labels[i]
                own = v[at]
                total = own.sum(axis=0)
                g = _chance(self.bias + w[at].sum() + 0.5 * ((total * total).sum() - (own * own).sum())) - y
                if abs(g) < 1e-4:
                    continue
                gb += g * g
                self.bias -= rate * g / np.sqrt(gb)
                gw[at] += g * g
                step = rate / np.sqrt(gw[at])
                moved = w[at] - step * g
                w[at] = np.sign(moved) * np.maximum(np.abs(moved) - step * l1, 0)
                dv = g * (total - own) + l2 * own
                np.clip(dv, -1, 1, out=dv)
                gv[at] += dv * dv
                v[at] = own - 0.3 * rate * dv / np.sqrt(gv[at])
        return self


def _position(doc_id):
    """A number in [0, 1) by the id's hash: every run and size of cluster takes the same rows."""
    return F.pmod(F.xxhash64(doc_id), F.lit(1 << 30)) / float(1 << 30)


def labelled(docs: DataFrame, labels: DataFrame, max_per_class: int) -> tuple[DataFrame, list[float]]:
    """(doc_id, text, toxic, at): the rows of each class whose position is under its share of about
    ``max_per_class`` rows, and both shares."""
    marks = labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("toxic").cast("int").alias("toxic")).where("doc_id is not null and toxic in (0, 1)")
    marks = marks.groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
    size = {r["toxic"]: r["count"] for r in marks.groupBy("toxic").count().collect()}
    part = [min(1.0, max_per_class / max(1, size.get(label, 0))) for label in (0, 1)]
    picked = marks.withColumn("at", _position("doc_id")).where(F.col("at") < F.when(F.col("toxic") == 0, part[0]).otherwise(part[1]))
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").join(F.broadcast(picked), "doc_id"), part


def _within_bytes(sizes: list[tuple[float, int]], part: float, most: int) -> float:
    """Largest share of a class whose rows (position, bytes) hold at most ``most`` bytes together."""
    held = 0
    for at, size in sorted(sizes):
        held += size
        if held > most:
            return at
    return part


def fit(docs: DataFrame, labels: DataFrame, max_per_class: int = MAX_PER_CLASS, max_bytes: int = MAX_SAMPLE_BYTES) -> FactorizationMachine:
    """Model from the labelled documents; ``labels`` holds the rows that may be learned from. The
    bias gets the log odds that thinning the larger class took away."""

    def fn(batch):
        terms = [None] * batch.num_rows
        for low, high, row, term in term_sets(batch.column(0)):
            bounds = np.searchsorted(row, np.arange(high - low + 1))
            for r in range(high - low):
                terms[low + r] = np.unique(term[bounds[r] : bounds[r + 1]]).astype("<i4").tobytes()
        return pa.RecordBatch.from_arrays([pa.array(terms, pa.binary()), *batch.columns[1:]], names=["terms", "toxic", "at"])

    sample, part = labelled(docs, labels, max_per_class)
    sample = cut(scan.map_arrow(sample.select("text", "toxic", "at"), fn, "terms binary, toxic int, at double"), "labelled")
    sizes: tuple[list, list] = ([], [])
    for r in sample.select("toxic", "at", F.octet_length("terms").alias("size")).collect():
        sizes[r["toxic"]].append((r["at"], r["size"]))
    part = [_within_bytes(sizes[label], part[label], max_bytes // 2) for label in (0, 1)]
    rows = sample.where(F.col("at") < F.when(F.col("toxic") == 0, part[0]).otherwise(part[1])).toPandas().sort_values(["at", "terms"])
    model = FactorizationMachine.fit([np.frombuffer(t, "<i4") for t in rows["terms"]], rows["toxic"].to_numpy().astype(float))
    if min(part) > 0:
        model.bias += float(np.log(part[0] / part[1]))
    return model


def score_documents(docs: DataFrame, model: FactorizationMachine, name: str = "score") -> DataFrame:
    """Documents plus the column ``name``."""
    docs = docs.drop(name)
    names, at_text = docs.columns, docs.columns.index("text")
    lookup = np.full(1 << BITS, -1, dtype=np.int32)
    used = np.flatnonzero((model.linear != 0) | (np.abs(model.factors) > 1e-12).any(axis=1)) if len(model.terms) else np.zeros(0, np.int64)
    shared = docs.sparkSession.sparkContext.broadcast((model.bias, model.terms[used].astype(np.int32), model.linear[used].astype(np.float32), model.factors[used].astype(np.float32)))

    def run(batches):
        bias, terms, linear, factors = shared.value
        place = lookup.copy()
        place[terms] = np.arange(len(terms))
        for batch in batches:
            out = np.zeros(batch.num_rows)
            for low, high, row, term in term_sets(batch.column(at_text)):
                at = place[term]
                hit = at >= 0
                key = np.unique(row[hit] * (1 << 32) + at[hit])
                r, a = key >> 32, (key & 0xFFFFFFFF).astype(np.int64)
                rows = high - low
                first = np.bincount(r, linear[a], rows)
                square = np.bincount(r, (factors[a].astype(float) ** 2).sum(axis=1), rows)
                total = sum(np.bincount(r, factors[a, f], rows) ** 2 for f in range(factors.shape[1]))
                margin = bias + first + 0.5 * (total - square)
                out[low:high] = _chance(margin)
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(out)], names=[*names, name])

    return docs.mapInArrow(run, scan.with_field(docs, name, T.DoubleType()))


def _learnable(labels: DataFrame) -> DataFrame:
    return labels.where(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 5 != 0)


def op9_toxicity(spark, sf_dir):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    model = fit(docs, _learnable(spark.read.parquet(f"{sf_dir}/labels.parquet")))
    found = score_documents(docs, model)
    held = F.coalesce(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 5 == 0, F.lit(True))
    return found.select("doc_id", held.alias("held_out"), "score", F.when(F.col("score") >= 0.5, 1).otherwise(0).alias("predicted"))
