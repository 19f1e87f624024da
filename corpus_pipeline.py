"""Training-data pipeline: toxicity, line dedup, near-dedup, decontamination, encoding.

Every stage but the last returns the columns of its input, whatever their names and types. Edge
cases: a null text is kept as null by the filters and encodes to no ids; documents without an id
are judged like others, and never count as near copies; rows that repeat are judged alike, and of
rows that repeat an id all stay or all go in near-dedup; empty tables give empty tables.
"""

from __future__ import annotations

from pyspark.sql import functions as F

from hypermat.llm import byte_bpe, decontaminate as benchmark, line_dedup, minhash, scan, toxicity
from hypermat.scratch import cut


def drop_toxic(spark, docs, sf_dir):
    """Documents that score under 0.5; learned from all labels of the folder."""
    model = toxicity.fit(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    score = scan.fresh_name(docs.columns, "score")
    return toxicity.score_documents(docs, model, score).where(F.col(score) < 0.5).select(*docs.columns)


def drop_repeated_lines(spark, docs, sf_dir):
    """All documents, less the lines that repeat across them; a numeric ``n_chars`` follows the text."""
    lines, dropped = scan.fresh_name(docs.columns, "n_lines"), scan.fresh_name(docs.columns, "n_dropped")
    found = line_dedup.dedup_lines(docs, names=(lines, dropped))
    kinds = dict(docs.dtypes)
    if kinds.get("n_chars") in ("int", "bigint"):
        found = found.withColumn("n_chars", F.when(F.col(dropped) > 0, F.length("text").cast(kinds["n_chars"])).otherwise(F.col("n_chars")))
    return found.select(*docs.columns)


def drop_near_duplicates(spark, docs, sf_dir):
    """One document, the least doc_id, of each group linked by five-word shingles at similarity 0.8."""
    gone = minhash.near_duplicates(docs).where(~F.col("kept")).select("doc_id")
    return docs.join(gone, "doc_id", "left_anti").select(*docs.columns)


def drop_benchmark_leaks(spark, docs, sf_dir):
    """Documents that hold no benchmark item."""
    return benchmark.decontaminate(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet")).select(*docs.columns)


def encode(spark, docs, sf_dir):
    """(doc_id, n_tokens, token_ids, decoded_ok): byte-level BPE ids of every text, decoded again
    and compared with it."""
    path, pattern = byte_bpe.multilingual()
    found = byte_bpe.decode(byte_bpe.encode(docs.select("doc_id", "text"), path, pattern), path)
    same = F.coalesce("text", F.lit("")).cast("binary") == F.col("decoded")
    return found.select("doc_id", F.size("token_ids").cast("bigint").alias("n_tokens"), "token_ids", same.alias("decoded_ok"))


STAGES = [
    ("toxicity", drop_toxic),
    ("line_dedup", drop_repeated_lines),
    ("near_dedup", drop_near_duplicates),
    ("decontamination", drop_benchmark_leaks),
    ("byte_bpe", encode),
]

#: Trained scores, fingerprints and merges have no SQL form.
ORACLE_SQL = None


def run(spark, sf_dir):
    """All stages over ``documents``, each written and read again."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = cut(stage(spark, docs, sf_dir), f"stage-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
