"""Queries of the training-data operators and their SQL oracles."""

from __future__ import annotations

from pyspark.sql import functions as F

from hypermat.llm import license_scan, quality
from hypermat.llm.byte_bpe import op7_byte_bpe
from hypermat.llm.decontaminate import op3_benchmark_leaks
from hypermat.llm.hmm import op10_lm_score
from hypermat.llm.language_id import op4_language_id
from hypermat.llm.license_scan import op1_license_scan
from hypermat.llm.line_dedup import dedup_lines
from hypermat.llm.minhash import near_duplicates
from hypermat.llm.quality import op8_quality_rules
from hypermat.llm.token_store import op6_token_store
from hypermat.llm.toxicity import op9_toxicity


def op2_line_dedup(spark, sf_dir):
    found = dedup_lines(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"))
    return found.select("doc_id", "n_lines", "n_dropped", F.sha2(F.coalesce("text", F.lit("")).cast("binary"), 256).alias("kept_sha256"))


def op5_near_duplicates(spark, sf_dir):
    return near_duplicates(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"), width=2)


def queries():
    every = (op1_license_scan, op2_line_dedup, op3_benchmark_leaks, op4_language_id, op5_near_duplicates, op6_token_store, op7_byte_bpe, op8_quality_rules, op9_toxicity, op10_lm_score)
    return {f.__name__: f for f in every}


_FOLD = "translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"

LINE_DEDUP = f"""
WITH l AS (SELECT doc_id, generate_subscripts(ls, 1) AS pos, unnest(ls) AS line FROM (SELECT doc_id, string_split(coalesce(text, ''), chr(10)) AS ls FROM documents)),
k AS (SELECT doc_id, pos, line, trim(translate(line, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), chr(32) || chr(9) || chr(10) || chr(11) || chr(12) || chr(13)) AS key FROM l),
r AS (SELECT key, max(doc_id) AS top FROM k WHERE length(key) >= 40 GROUP BY key HAVING count(DISTINCT doc_id) >= 5),
m AS (SELECT k.*, r.key IS NOT NULL AND k.doc_id <> r.top AS gone FROM k LEFT JOIN r USING (key))
SELECT doc_id, count(*)::BIGINT AS n_lines, count(*) FILTER (WHERE gone)::BIGINT AS n_dropped,
  sha256(coalesce(string_agg(line, chr(10) ORDER BY pos) FILTER (WHERE NOT gone), '')) AS kept_sha256
FROM m GROUP BY doc_id"""

NEAR_DUPLICATES = f"""
WITH RECURSIVE w AS (SELECT doc_id, regexp_extract_all({_FOLD}, '[^\\x20\\x09-\\x0D]+') AS ws FROM documents),
s AS (SELECT doc_id, list_distinct(CASE WHEN len(ws) = 0 THEN [] WHEN len(ws) < 2 THEN [ws[1]] ELSE list_transform(range(1, len(ws)), lambda i: ws[i] || ' ' || ws[i + 1]) END) AS ss FROM w),
t AS (SELECT doc_id, len(ss) AS n, unnest(ss) AS x FROM s),
p AS (SELECT a.doc_id AS a, b.doc_id AS b, a.n AS na, b.n AS nb, count(*) AS shared FROM t a JOIN t b ON a.x = b.x AND a.doc_id < b.doc_id AND 100 * least(a.n, b.n) >= 80 * greatest(a.n, b.n) GROUP BY ALL),
e AS (SELECT a, b FROM p WHERE 100 * shared >= 80 * (na + nb - shared)),
e2 AS (SELECT a, b FROM e UNION ALL SELECT b, a FROM e),
reach(node, seen) AS (SELECT a, b FROM e2 UNION SELECT reach.node, e2.b FROM reach JOIN e2 ON reach.seen = e2.a),
c AS (SELECT node, min(seen) AS low FROM reach GROUP BY node)
SELECT s.doc_id, len(ss)::BIGINT AS n_shingles, least(s.doc_id, coalesce(low, s.doc_id)) AS component_id, s.doc_id = least(s.doc_id, coalesce(low, s.doc_id)) AS kept
FROM s LEFT JOIN c ON c.node = s.doc_id"""


def _quality_sql() -> str:
    quote = lambda x: "'" + x.replace("'", "''") + "'"
    blanks = "chr(32) || chr(9) || chr(10) || chr(11) || chr(12) || chr(13)"
    word = "[^\\x20\\x09-\\x0D]+"
    some = lambda text, parts: "(" + " OR ".join(f"contains({text}, {quote(p)})" for p in parts) + ")"
    count = lambda text, marks: f"(length({text}) - length(translate({text}, {quote(marks)}, '')))"
    blank, separated, ends = f"trim(line, {blanks})", some("s", quality.SEPARATORS), "(" + " OR ".join(f"ends_with(rtrim(s, {quote(quality.CLOSERS)}), {quote(e)})" for e in quality.ENDINGS) + ")"
    passes = f"""s <> '' AND ({ends} OR len(regexp_extract_all(s, '{word}')) >= {quality.MIN_LINE_WORDS}) AND NOT (({separated} OR NOT {ends}) AND (regexp_matches(s, {quote(quality.NAVIGATION)}) OR ({separated} AND {count("s", "".join(quality.SEPARATORS))} >= {quality.MENU_SEPARATORS})))
  AND NOT (suspect AND regexp_matches(s, {quote(quality.BOILERPLATE)})) AND {count("s", quality.SYMBOLS)} * 5 <= length(s)"""
    return f"""
WITH d AS (SELECT doc_id, coalesce(text, '') AS text, regexp_extract_all(coalesce(text, ''), '{word}') AS ws FROM documents),
g AS (SELECT doc_id, i, ws[i:i + 4] AS gram FROM d, range(1, len(ws) - 3) r(i)),
twice AS (SELECT doc_id, i, count(*) OVER (PARTITION BY doc_id, gram) AS n FROM g),
rep AS (SELECT doc_id, count(*)::BIGINT AS n_repeat_words FROM (SELECT DISTINCT doc_id, unnest(range(i, i + 5)) AS at FROM twice WHERE n > 1) GROUP BY doc_id),
l AS (SELECT doc_id, unnest(string_split(text, chr(10))) AS line, {some("lower(text)", quality.TRIGGERS)} AS suspect FROM d),
j AS (SELECT doc_id, line, s, ({passes}) AS ok FROM (SELECT doc_id, line, suspect, {blank} AS s FROM l)),
judged AS (SELECT doc_id, (count(*) FILTER (WHERE s <> '') - count(DISTINCT line) FILTER (WHERE s <> ''))::BIGINT AS n_dup_lines, coalesce(sum(length(translate(line, {blanks}, ''))) FILTER (WHERE NOT ok), 0) AS lost FROM j GROUP BY doc_id),
b AS (SELECT d.doc_id, len(ws)::BIGINT AS n_words, length(array_to_string(ws, ''))::BIGINT AS word_chars, {count("text", quality.SYMBOLS)}::BIGINT AS n_symbols, n_dup_lines, coalesce(n_repeat_words, 0)::BIGINT AS n_repeat_words, lost
  FROM d JOIN judged USING (doc_id) LEFT JOIN rep USING (doc_id)),
f AS (SELECT *, n_words < 10 OR 100 * n_repeat_words > 20 * n_words AS base_failed FROM b)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, NOT base_failed AND word_chars > 0 AND 1 - lost::DOUBLE / word_chars >= {quality.MIN_KEPT} AS kept FROM f"""


def oracle_sql():
    return {"op1_license_scan": license_scan.oracle(), "op2_line_dedup": LINE_DEDUP, "op5_near_duplicates": NEAR_DUPLICATES, "op8_quality_rules": _quality_sql()}
