"""Quality rules, line first, with DataFrame functions only.

Base counts: words, their code points, symbols, repeated lines, and words inside 5-word windows
that occur twice or more. Windows are compared by 64-bit hashes within one text; documents whose
windows are all distinct stop there, the others have the covered positions of sorted windows
counted, so the cost stays at n log n even in long repetitive texts.

Line-first cleaning: each line is judged by itself (no word at all, navigation separators,
boilerplate phrases, a run of symbols, neither ending punctuation nor enough words); failing
lines go, and the document is rejected when it keeps under ``MIN_KEPT`` of its word characters.

Edge cases: a null text has no words and one line, and is rejected; rows are judged one by one;
an empty table gives no rows; extra columns are ignored; null doc_ids pass through.
"""

from __future__ import annotations

from functools import reduce
from operator import or_

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

BLANK = r"\x20\x09-\x0D"
WORD = f"[^{BLANK}]+"
SYMBOLS = "#*$%&|<>"
WINDOW = 5
MIN_KEPT = 0.5
#: A line of fewer words must end in punctuation.
MIN_LINE_WORDS = 3
#: A menu word before a separator or at the end of the line.
NAVIGATION = r"(?i)(^|\s)(home|menu|login|log in|sign in|sign up|next|previous|back to top|read more|click here|share this|skip to content)\s*([|>»/·]|$)"
SEPARATORS = ("|", ">", "»", "/", "·")
#: Lines with so many menu separators are menus.
MENU_SEPARATORS = 3
BOILERPLATE = r"(?i)(cookie policy|accept (all )?cookies|privacy policy|terms of (use|service)|enable javascript|javascript is (disabled|required)|subscribe to our newsletter|lorem ipsum)"
#: One of these stands in every text that BOILERPLATE finds.
TRIGGERS = ("cookie", "privacy policy", "terms of", "javascript", "newsletter", "lorem ipsum")
ENDINGS = tuple(".!?…。！？:;,")
CLOSERS = "\"'”’)]"
_BLANKS = " \t\n\x0b\x0c\r"


def let(value: Column, body) -> Column:
    """``body`` of a value that is computed once per row."""
    return F.transform(F.array(value), body)[0]


def repeated_words(words: Column) -> Column:
    """Words inside windows of WINDOW words that occur at least twice."""
    last = F.size(words) - WINDOW

    def covered(hashes: Column) -> Column:
        placed = F.sort_array(F.transform(hashes, lambda h, i: F.struct(h.alias("h"), i.alias("i"))))

        def positions(rows: Column) -> Column:
            n = F.size(rows)
            same = lambda x, j: F.when((j >= 0) & (j < n), F.get(rows, j)["h"] == x["h"]).otherwise(False)
            return F.sort_array(F.transform(F.filter(rows, lambda x, j: same(x, j - 1) | same(x, j + 1)), lambda x: x["i"]))

        start = F.struct(F.lit(0).alias("end"), F.lit(0).cast("bigint").alias("sum"))
        step = lambda acc, i: F.struct((i + WINDOW).alias("end"), (acc["sum"] + i + WINDOW - F.greatest(i, acc["end"])).cast("bigint").alias("sum"))
        return let(placed, lambda rows: F.aggregate(positions(rows), start, step, lambda acc: acc["sum"]))

    hashes = F.transform(F.sequence(F.lit(0), last), lambda i: F.xxhash64(*[F.get(words, i + j) for j in range(WINDOW)]))
    return F.when(last < 1, F.lit(0).cast("bigint")).otherwise(
        let(hashes, lambda h: F.when(F.size(F.array_distinct(h)) == F.size(h), F.lit(0).cast("bigint")).otherwise(covered(h)))
    )


def holds(text: Column, *parts: str) -> Column:
    return reduce(or_, [F.contains(text, F.lit(p)) for p in parts])


def count_of(text: Column, characters: str) -> Column:
    """Characters of a set in a text; texts without any are told by plain searches."""
    return F.when(holds(text, *characters), F.length(text) - F.length(F.translate(text, characters, ""))).otherwise(0)


def triggered(text: Column) -> Column:
    """Whether a text may hold boilerplate at all."""
    return let(F.lower(text), lambda low: holds(low, *TRIGGERS))


def line_passes(line: Column, suspect: Column) -> Column:
    """Whether one line stays. ``suspect``: whether its text may hold boilerplate."""

    def judge_line(stripped: Column) -> Column:
        ends = reduce(or_, [F.endswith(F.rtrim(stripped, F.lit(CLOSERS)), F.lit(e)) for e in ENDINGS])
        enough = F.size(F.split(stripped, f"[{BLANK}]+")) >= MIN_LINE_WORDS
        separated = holds(stripped, *SEPARATORS)
        # Without a separator a menu word can only be the line's end, which is then no punctuation.
        menu = (separated | ~ends) & (stripped.rlike(NAVIGATION) | (separated & (count_of(stripped, "".join(SEPARATORS)) >= MENU_SEPARATORS)))
        return (stripped != "") & (ends | enough) & ~menu & ~(suspect & stripped.rlike(BOILERPLATE)) & (count_of(stripped, SYMBOLS) * 5 <= F.length(stripped))

    return let(F.btrim(line, F.lit(_BLANKS)), judge_line)


def judge(docs: DataFrame) -> DataFrame:
    """(doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, kept,
    clean_text, kept_share)."""
    text = F.coalesce(F.col("text"), F.lit(""))
    words = F.regexp_extract_all(text, F.lit(WORD), F.lit(0))
    lines = F.split(text, "\n")
    worded = F.filter(lines, lambda x: F.btrim(x, F.lit(_BLANKS)) != "")
    sorted_out = lambda keep, glue: let(F.struct(lines.alias("l"), triggered(text).alias("s")), lambda t: F.array_join(F.filter(t["l"], lambda x: line_passes(x, t["s"]) == F.lit(keep)), glue))
    counted = docs.select(
        "doc_id",
        let(words, lambda w: F.struct(F.size(w).cast("bigint").alias("n_words"), F.length(F.array_join(w, "")).cast("bigint").alias("word_chars"), repeated_words(w).alias("n_repeat_words"))).alias("w"),
        count_of(text, SYMBOLS).cast("bigint").alias("n_symbols"),
        let(worded, lambda x: (F.size(x) - F.size(F.array_distinct(x))).cast("bigint")).alias("n_dup_lines"),
        sorted_out(True, "\n").alias("clean_text"),
        sorted_out(False, "").alias("removed"),
    )
    lost = F.length(F.translate("removed", _BLANKS, ""))
    share = F.when(F.col("w.word_chars") > 0, 1 - lost / F.col("w.word_chars")).otherwise(0.0)
    failed = (F.col("w.n_words") < 10) | (100 * F.col("w.n_repeat_words") > 20 * F.col("w.n_words"))
    return counted.select(
        "doc_id", "w.n_words", "w.word_chars", "n_symbols", "n_dup_lines", "w.n_repeat_words", failed.alias("base_failed"), (~failed & (share >= MIN_KEPT)).alias("kept"), "clean_text", share.alias("kept_share")
    )


def op8_quality_rules(spark, sf_dir):
    found = judge(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"))
    return found.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept")
