"""Language identification: multinomial logistic regression on TF-IDF character n-grams.

Character n-grams (orders ``ORDERS``, letters folded, other characters as one blank) are hashed
to ``DIMS`` buckets; a document's vector is log(1 + count) * idf, scaled to length one. Document
frequencies cover every row that may be learned from. Weights are trained by
follow-the-regularised-leader steps with elastic-net penalties on a bounded sample
(``MAX_SAMPLE`` rows in all, as many of each language as there are, up to an equal share, chosen by
a hash of id and text), a part of which is left out to fit the temperature that calibrates the
probabilities, which therefore hold for languages of equal share. At most ``MAX_LANGUAGES`` languages are learned, the most frequent ones.

Edge cases: a null text, or one without a letter, is `und` with score 0; without any row to learn
from every text is `und`; rows of a null language are not learned from; ties go to the language
first in order; repeated rows are predicted alike; an empty table gives no rows; extra columns
are not read.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hypermat.llm import scan

DIMS = 1 << 13
ORDERS = (1, 2, 3)
MAX_SAMPLE = 2000
MAX_LANGUAGES = 400
_MULTIPLIERS = (np.uint32(2654435761), np.uint32(2246822519), np.uint32(3266489917))


def _fold_table() -> np.ndarray:
    """Code points below 0x3000: letters folded, the rest a blank."""
    table = np.full(0x3000, 32, dtype=np.uint32)
    for c in range(0x3000):
        x = chr(c)
        if x.isalpha():
            table[c] = ord(x.lower()[0])
    return table


_FOLD = _fold_table()


def ngram_counts(text: str) -> np.ndarray | None:
    """Counts by bucket of one whole text; None without a letter."""
    points = np.frombuffer(text.encode("utf-32-le", "replace"), np.uint32)
    low = points < 0x3000
    c = np.where(low, _FOLD[np.where(low, points, 0)], points)
    if not (c != 32).any() or not (low.all() or any(x.isalpha() for x in text)):
        return None
    c = np.concatenate([[np.uint32(32)], c, [np.uint32(32)]]).astype(np.uint32)
    out = np.zeros(DIMS, dtype=np.int64)
    with np.errstate(over="ignore"):
        for order in ORDERS:
            if len(c) < order:
                continue
            value = np.full(len(c) - order + 1, np.uint32(order * 97), dtype=np.uint32)
            for j in range(order):
                value = (value ^ c[j : len(c) - order + 1 + j]) * _MULTIPLIERS[j % 3]
                value ^= value >> np.uint32(15)
            out += np.bincount((value & np.uint32(DIMS - 1)).astype(np.int64), minlength=DIMS)
    return out


class LanguageModel:
    """languages (sorted), idf (DIMS), weights (DIMS, languages), bias, temperature."""

    def __init__(self, languages, idf, weights, bias, temperature=1.0):
        self.languages, self.idf, self.weights, self.bias, self.temperature = languages, idf, weights, bias, temperature

    def vector(self, counts: np.ndarray) -> np.ndarray:
        v = np.log1p(counts) * self.idf
        return v / max(1e-12, float(np.sqrt((v * v).sum())))

    def probabilities(self, vectors: np.ndarray) -> np.ndarray:
        z = (vectors @ self.weights + self.bias) / self.temperature
        z = np.exp(z - z.max(axis=1, keepdims=True))
        return z / z.sum(axis=1, keepdims=True)

    @classmethod
    def fit(cls, rows: list[np.ndarray], tags: list[str], idf: np.ndarray, epochs: int = 3, alpha: float = 1.0, beta: float = 1.0, l1: float = 0.02, l2: float = 0.5) -> LanguageModel:
        languages = sorted(set(tags))
        k = len(languages)
        model = cls(languages, idf, np.zeros((DIMS, k)), np.zeros(k))
        if k < 2:
            return model
        target = np.array([languages.index(t) for t in tags])
        vectors = [model.vector(r) for r in rows]
        left_out = np.arange(len(rows)) % 5 == 4
        z, n, zb, nb = np.zeros((DIMS, k)), np.zeros((DIMS, k)), np.zeros(k), np.zeros(k)

        def proximal(z, n):
            return np.where(np.abs(z) <= l1, 0.0, -(z - np.sign(z) * l1) / ((beta + np.sqrt(n)) / alpha + l2))

        for _ in range(epochs):
            for i in np.flatnonzero(~left_out):
                at = np.flatnonzero(vectors[i])
                x, w, b = vectors[i][at], proximal(z[at], n[at]), proximal(zb, nb)
                score = x @ w + b
                p = np.exp(score - score.max())
                p /= p.sum()
                p[target[i]] -= 1
                g = x[:, None] * p
                sigma = (np.sqrt(n[at] + g * g) - np.sqrt(n[at])) / alpha
                z[at] += g - sigma * w
                n[at] += g * g
                zb += p - (np.sqrt(nb + p * p) - np.sqrt(nb)) / alpha * b
                nb += p * p
        model.weights, model.bias = proximal(z, n), proximal(zb, nb)
        held = np.flatnonzero(left_out)
        if len(held):
            logits = np.array([vectors[i] for i in held]) @ model.weights + model.bias

            def loss(t):
                s = logits / t
                s = s - s.max(axis=1, keepdims=True)
                return float((np.log(np.exp(s).sum(axis=1)) - s[np.arange(len(held)), target[held]]).mean())

            low, high = np.log(0.02), np.log(20.0)
            for _ in range(60):  # golden section on log temperature
                a, b = high - 0.618034 * (high - low), low + 0.618034 * (high - low)
                low, high = (low, b) if loss(np.exp(a)) <= loss(np.exp(b)) else (a, high)
            model.temperature = float(np.exp((low + high) / 2))
        return model


def document_frequencies(docs: DataFrame) -> np.ndarray:
    """Documents that hold each bucket, and in the last place all documents with a letter."""

    def run(batches):
        total = np.zeros(DIMS + 1, dtype=np.int64)
        for batch in batches:
            for text in batch.column(0).to_pylist():
                if text and (counts := ngram_counts(text)) is not None:
                    total[:-1] += counts > 0
                    total[-1] += 1
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(DIMS + 1, dtype=np.int32)), pa.array(total)], names=["bucket", "n"])

    out = np.zeros(DIMS + 1, dtype=np.int64)
    for r in docs.select("text").mapInArrow(run, "bucket int, n long").groupBy("bucket").agg(F.sum("n").alias("n")).collect():
        out[r["bucket"]] = r["n"]
    return out


def fit(docs: DataFrame, max_sample: int = MAX_SAMPLE) -> LanguageModel:
    """Model from (doc_id, text, lang) rows, all of which may be learned from."""
    usable = docs.select("doc_id", "text", "lang").where("lang is not null and text is not null")
    frequency = document_frequencies(usable)
    size = {r["lang"]: r["count"] for r in usable.groupBy("lang").count().orderBy(F.desc("count"), "lang").limit(MAX_LANGUAGES).collect()}
    if not size:
        return LanguageModel([], np.ones(DIMS), np.zeros((DIMS, 0)), np.zeros(0))
    each = max(5, max_sample // len(size))
    share = {lang: min(1.0, each / n) for lang, n in size.items()}
    shares = docs.sparkSession.createDataFrame(sorted(share.items()), "lang string, share double")
    position = F.pmod(F.xxhash64("doc_id", "text"), F.lit(1 << 30)) / float(1 << 30)

    def fn(batch):
        rows = [ngram_counts(t) for t in batch.column(0).to_pylist()]
        packed = [None if r is None else r.astype("<u4")[np.flatnonzero(r)].tobytes() + np.flatnonzero(r).astype("<u4").tobytes() for r in rows]
        return pa.RecordBatch.from_arrays([pa.array(packed, pa.binary()), batch.column(1), batch.column(2)], names=["counts", "lang", "at"])

    chosen = usable.join(F.broadcast(shares), "lang").where(position < F.col("share"))
    picked = scan.map_arrow(chosen.select("text", "lang", position.alias("at")), fn, "counts binary, lang string, at double")
    sample = sorted((r["at"], r["lang"], bytes(r["counts"])) for r in picked.where("counts is not null").limit(4 * max(max_sample, 5 * len(size))).collect())
    rows = []
    for _, _, raw in sample:
        half = np.frombuffer(raw, "<u4").reshape(2, -1)
        counts = np.zeros(DIMS, dtype=np.int64)
        counts[half[1]] = half[0]
        rows.append(counts)
    idf = np.log((1 + frequency[-1]) / (1 + frequency[:-1])) + 1
    return LanguageModel.fit(rows, [tag for _, tag, _ in sample], idf)


def predict(docs: DataFrame, model: LanguageModel) -> DataFrame:
    """(doc_id, lang_pred, score); only doc_id and text are read."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def fn(batch):
        found = shared.value
        tags, scores = ["und"] * batch.num_rows, np.zeros(batch.num_rows)
        texts = batch.column(1).to_pylist()
        for low in range(0, len(texts), 256):
            counted = [(i, c) for i in range(low, min(low + 256, len(texts))) if texts[i] and (c := ngram_counts(texts[i])) is not None]
            if counted and found.languages:
                at = [i for i, _ in counted]
                p = found.probabilities(np.array([found.vector(c) for _, c in counted], dtype=np.float32))
                for row, best in zip(at, p.argmax(axis=1)):
                    tags[row] = found.languages[best]
                scores[at] = p.max(axis=1)
        return pa.RecordBatch.from_arrays([batch.column(0), pa.array(tags), pa.array(scores)], names=["doc_id", "lang_pred", "score"])

    return scan.map_arrow(docs.select(F.col("doc_id").cast("long"), "text"), fn, "doc_id long, lang_pred string, score double")


def op4_language_id(spark, sf_dir):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text", "lang")
    held = F.crc32(F.coalesce(F.col("doc_id").cast("string"), F.lit("")).cast("binary")) % 4 == 2
    model = fit(docs.where(~held))
    return predict(docs, model).select("doc_id", held.alias("held_out"), "lang_pred", "score")
