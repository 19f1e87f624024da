"""Licence notices: fixed phrases, and an exact set-similarity join with licence templates.

A text block (line) matches a template when it holds at least ``threshold`` of the template's
distinct words. A template may have a threshold of its own: those in ``WHOLE`` are one-line notices
that differ by a word from another licence's, and must be held whole. Template words are ordered by their frequency over all documents, rarest first;
a block is a candidate only if it holds a word of the template's prefix, has enough words, and
the prefix word's position still allows the threshold. Candidates are verified on whole sets, so
the join loses nothing. A notice wrapped over lines matches by the same counts and prefixes in a
window of neighbouring words (``TemplateIndex.wrapped``), of the template's length over the threshold.

The templates are a stated, bounded set (``MAX_TEMPLATE_WORDS`` words in all, checked); they and
the frequencies of their words are all that goes to the executors. Documents never move.

Edge cases: a null text is empty and gives zero counts, null positions and empty labels; rows
are scored one by one, so repeated rows repeat; an empty table gives no rows; only doc_id and
text are read; null doc_ids pass through.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hypermat.llm import scan
from hypermat.llm.line_dedup import line_spans

# Phrases and their labels.
PHRASES = {"cc by": "cc-by", "general public license": "gpl", "all rights reserved": "reserved"}
# Characteristic sentences of public licences and their labels.
TEMPLATES = {
    "licensed under the apache license version 2 0": "apache-2.0",
    "licensed under the apache license version 2 0 you may not use this file except in compliance with the license": "apache-2.0",
    "redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met": "bsd",
    "this work is licensed under a creative commons attribution license": "cc-by",
    "licensed under cc by 4 0": "cc-by",
    "licensed under cc by nc 4 0": "cc-by-nc",
    "this work is licensed under a creative commons attribution noncommercial license": "cc-by-nc",
    "licensed under cc by sa 4 0": "cc-by-sa",
    "this work is licensed under a creative commons attribution sharealike license": "cc-by-sa",
    "to the extent possible under law the author has waived all copyright and related or neighboring rights to this work": "cc0",
    "licensed under the gnu general public license": "gpl",
    "this program is free software you can redistribute it and or modify it under the terms of the gnu general public license as published by the free software foundation": "gpl",
    "this library is free software you can redistribute it and or modify it under the terms of the gnu lesser general public license": "lgpl",
    "released under the mit license": "mit",
    "licensed under the mit license": "mit",
    "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files": "mit",
    "this source code form is subject to the terms of the mozilla public license v 2 0": "mpl-2.0",
    "copyright all rights reserved": "reserved",
}
#: Templates with a threshold of 1.
WHOLE = frozenset({
    "licensed under the apache license version 2 0", "licensed under cc by 4 0", "licensed under cc by nc 4 0", "licensed under cc by sa 4 0",
    "licensed under the gnu general public license", "released under the mit license", "licensed under the mit license", "copyright all rights reserved",
})
THRESHOLD = 0.8
MAX_TEMPLATE_WORDS = 100_000


def hash_words(text: str) -> np.ndarray:
    data = np.frombuffer(text.encode(), np.uint8)
    return scan.words(data, np.array([0, len(data)]), scan.MARKS_FOLDED).hash


def word_frequencies(docs: DataFrame, wanted: np.ndarray) -> dict[int, int]:
    """Occurrences over all documents of the given word hashes (sorted)."""

    def fn(batch):
        total = np.zeros(len(wanted), dtype=np.int64)
        for _, _, data, off in scan.chunks(batch.column(0)):
            h = scan.words(data, off, scan.MARKS_FOLDED).hash
            at = np.minimum(np.searchsorted(wanted, h), len(wanted) - 1)
            total += np.bincount(at[wanted[at] == h], minlength=len(wanted))
        return pa.RecordBatch.from_arrays([pa.array(wanted.view(np.int64)), pa.array(total)], names=["word", "n"])

    rows = scan.map_arrow(docs.select("text"), fn, "word long, n long").groupBy("word").agg(F.sum("n").alias("n")).collect()
    return {r["word"]: r["n"] for r in rows}


class TemplateIndex:
    """Templates (text to label) as rarest-first word lists with an inverted index over their prefixes."""

    def __init__(self, templates: dict[str, str], threshold: float, frequency: dict[int, int], whole: frozenset[str] = frozenset()):
        self.labels, self.sets, self.need, self.prefix, self.span = [], [], [], {}, []
        rarity = lambda w: (frequency.get(int(np.array(w, scan.U).view(np.int64)), 0), w)
        every = sorted({w for text in templates for w in hash_words(text).tolist()}, key=rarity)
        self.order = {w: i for i, w in enumerate(every)}
        for text, label in sorted(templates.items()):
            words = np.unique(hash_words(text))
            if not len(words):
                continue
            listed = sorted(words.tolist(), key=self.order.__getitem__)
            mine = 1.0 if text in whole else threshold
            need = math.ceil(mine * len(listed) - 1e-9)
            for position, w in enumerate(listed[: len(listed) - need + 1]):
                self.prefix.setdefault(w, []).append((len(self.labels), position))
            self.labels.append(label)
            self.sets.append(frozenset(listed))
            self.need.append(max(1, need))
            self.span.append(math.ceil(len(hash_words(text)) / mine - 1e-9))
        self.probe = np.array(sorted(self.prefix), dtype=scan.U)

    def match(self, block: np.ndarray) -> list[tuple[str, float]]:
        """Labels and containments of the templates that one block (word hashes) matches."""
        held, found, tried = set(block.tolist()), [], set()
        known = sorted(held & self.order.keys(), key=self.order.__getitem__)
        for after, w in enumerate(known):
            for t, position in self.prefix.get(w, ()):
                if t in tried:
                    continue
                tried.add(t)  # w is the rarest word in common: nothing before it can count
                if len(held) < self.need[t] or min(len(known) - after, len(self.sets[t]) - position) < self.need[t]:
                    continue
                both = len(held & self.sets[t])
                if both >= self.need[t]:
                    found.append((self.labels[t], both / len(self.sets[t])))
        return found

    def wrapped(self, words: np.ndarray, line: np.ndarray, hits: np.ndarray) -> list[tuple[str, int, float]]:
        """Label, first line and containment of the templates that a window of one text's words
        holds over two or more lines; ``hits`` are the places of prefix words."""
        best = {}
        for p in hits.tolist():
            for t, _ in self.prefix[int(words[p])]:
                wanted, need, span = self.sets[t], self.need[t], self.span[t]
                low, high = max(0, p - span + 1), min(len(words), p + span)
                if line[low] == line[high - 1]:
                    continue
                around = words[low:high].tolist()
                if len(wanted.intersection(around)) < need:
                    continue
                at = [i for i, w in enumerate(around) if w in wanted]
                for first in at:
                    inside = [i for i in at if first <= i < first + span]
                    both = len({around[i] for i in inside})
                    a, b = int(line[low + first]), int(line[low + inside[-1]])
                    if both >= need and a < b and both > best.get((t, a), 0):
                        best[t, a] = both
        return [(self.labels[t], a, both / len(self.sets[t])) for (t, a), both in best.items()]


def scan_licenses(docs: DataFrame, phrases: dict[str, str] = PHRASES, templates: dict[str, str] = TEMPLATES, threshold: float = THRESHOLD, whole: frozenset[str] = WHOLE) -> DataFrame:
    """(doc_id, n_words, n_base, first_word, last_word, base_labels, blocks); ``base_labels`` is
    a sorted array, ``blocks`` an array of (label, line, containment)."""
    if sum(len(t.split()) for t in templates) > MAX_TEMPLATE_WORDS:
        raise ValueError(f"templates hold more than {MAX_TEMPLATE_WORDS} words")
    vocabulary = np.unique(np.concatenate([np.zeros(0, scan.U), *map(hash_words, templates)]))
    index = TemplateIndex(templates, threshold, word_frequencies(docs, vocabulary) if len(vocabulary) else {}, whole)
    sequences = [(hash_words(p), label) for p, label in phrases.items()]

    def fn(batch):
        n_words, n_base, first, last, labels, blocks = [], [], [], [], [], []
        for low, high, data, off in scan.chunks(batch.column(1)):
            found, rows = scan.words(data, off, scan.MARKS_FOLDED), high - low
            n_words.append(found.counts)
            at_row, at_word, at_label = [], [], []
            for hashes, label in sequences:
                k, h = len(hashes), found.hash
                if not k or len(h) < k:
                    continue
                hit = found.row[: len(h) - k + 1] == found.row[k - 1 :]
                for j in range(k):
                    hit &= h[j : len(h) - k + 1 + j] == hashes[j]
                at = np.flatnonzero(hit)
                at_row.append(found.row[at])
                at_word.append(at - found.first[found.row[at]])
                at_label += [label] * len(at)
            row = np.concatenate([np.zeros(0, np.int64), *at_row]).astype(np.int64)
            place = np.concatenate([np.zeros(0, np.int64), *at_word]).astype(np.int64)
            count = np.bincount(row, minlength=rows)
            least, most = np.full(rows, np.iinfo(np.int64).max), np.full(rows, -1)
            np.minimum.at(least, row, place)
            np.maximum.at(most, row, place)
            n_base.append(count)
            first += [int(x) if c else None for x, c in zip(least, count)]
            last += [int(x) if c else None for x, c in zip(most, count)]
            names = [set() for _ in range(rows)]
            for r, label in zip(row.tolist(), at_label):
                names[r].add(label)
            labels += [sorted(x) for x in names]
            mine = [[] for _ in range(rows)]
            if len(index.probe):
                at = np.minimum(np.searchsorted(index.probe, found.hash), len(index.probe) - 1)
                hits = np.flatnonzero(index.probe[at] == found.hash)
                if len(hits):
                    line_row, line_start, line_end = line_spans(data, off)
                    lines = np.unique(np.searchsorted(line_start, found.start[hits], side="right") - 1)
                    w0 = np.searchsorted(found.start, line_start[lines])
                    w1 = np.searchsorted(found.start, line_end[lines])
                    head = np.searchsorted(line_row, np.arange(rows))
                    for line, a, b in zip(lines.tolist(), w0.tolist(), w1.tolist()):
                        for label, share in sorted(index.match(found.hash[a:b])):
                            r = int(line_row[line])
                            mine[r].append({"label": label, "line": line - int(head[r]), "containment": share})
                    hit_rows, bounds = np.unique(found.row[hits], return_index=True)
                    for r, here in zip(hit_rows.tolist(), np.split(hits, bounds[1:])):
                        a = int(found.first[r])
                        words = found.hash[a : a + int(found.counts[r])]
                        line = np.searchsorted(line_start, found.start[a : a + len(words)], side="right") - 1 - int(head[r])
                        seen = {(x["label"], x["line"]) for x in mine[r]}
                        for label, at_line, share in sorted(index.wrapped(words, line, here - a)):
                            if (label, at_line) not in seen:
                                seen.add((label, at_line))
                                mine[r].append({"label": label, "line": at_line, "containment": share})
            blocks += mine
        kind = pa.list_(pa.struct([("label", pa.string()), ("line", pa.int64()), ("containment", pa.float64())]))
        return pa.RecordBatch.from_arrays(
            [batch.column(0), pa.array(np.concatenate(n_words)), pa.array(np.concatenate(n_base)), pa.array(first, pa.int64()), pa.array(last, pa.int64()), pa.array(labels, pa.list_(pa.string())), pa.array(blocks, kind)],
            names=["doc_id", "n_words", "n_base", "first_word", "last_word", "base_labels", "blocks"],
        )

    return scan.map_arrow(
        docs.select(F.col("doc_id").cast("long"), "text"),
        fn,
        "doc_id long, n_words long, n_base long, first_word long, last_word long, base_labels array<string>, blocks array<struct<label:string,line:long,containment:double>>",
    )


def op1_license_scan(spark, sf_dir):
    found = scan_licenses(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"))
    every = F.array_sort(F.array_union("base_labels", F.transform("blocks", lambda b: b["label"])))
    best = F.coalesce(F.array_max(F.transform("blocks", lambda b: b["containment"])), F.lit(0.0))
    return found.select(
        "doc_id", "n_words", "n_base", "first_word", "last_word", F.array_join("base_labels", ",").alias("base_labels"), F.array_join(every, ",").alias("labels"), F.when(F.col("n_base") > 0, 1.0).otherwise(best).alias("score")
    )


def oracle() -> str:
    """The same rows by splitting and counting in SQL."""
    templates = ", ".join(f"('{label}', '{text}', {1.0 if text in WHOLE else THRESHOLD})" for text, label in sorted(TEMPLATES.items()))
    phrases = " UNION ALL ".join(
        "SELECT doc_id, i - 1 AS pos, '{label}' AS label FROM w, range(1, len(ws) - {n} + 2) r(i) WHERE {test}".format(label=label, n=len(p.split()), test=" AND ".join(f"ws[i + {j}] = '{x}'" for j, x in enumerate(p.split()))) for p, label in PHRASES.items()
    )
    word = r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"
    fold = "translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
    return f"""
WITH w AS (SELECT doc_id, regexp_extract_all({fold}, '{word}') AS ws FROM documents),
places AS ({phrases}),
base AS (SELECT doc_id, count(*) AS n_base, min(pos) AS first_word, max(pos) AS last_word, list_sort(list(DISTINCT label)) AS ls FROM places GROUP BY doc_id),
t AS (SELECT label, list_distinct(string_split(body, ' ')) AS ts, least FROM (VALUES {templates}) v(label, body, least)),
lines AS (SELECT doc_id, list_distinct(regexp_extract_all(line, '{word}')) AS bs FROM (SELECT doc_id, unnest(string_split({fold}, chr(10))) AS line FROM documents)),
met AS (SELECT doc_id, label, len(list_intersect(bs, ts))::DOUBLE / len(ts) AS c FROM lines, t WHERE len(list_intersect(bs, ts)) >= ceil(least * len(ts) - 1e-9)),
blocks AS (SELECT doc_id, list(DISTINCT label) AS ls, max(c) AS best FROM met GROUP BY doc_id)
SELECT w.doc_id, len(ws)::BIGINT AS n_words, coalesce(n_base, 0)::BIGINT AS n_base, first_word::BIGINT AS first_word, last_word::BIGINT AS last_word,
  coalesce(array_to_string(base.ls, ','), '') AS base_labels,
  coalesce(array_to_string(list_sort(list_distinct(list_concat(coalesce(base.ls, []), coalesce(blocks.ls, [])))), ','), '') AS labels,
  CASE WHEN n_base > 0 THEN 1.0::DOUBLE ELSE coalesce(best, 0.0)::DOUBLE END AS score
FROM w LEFT JOIN base USING (doc_id) LEFT JOIN blocks USING (doc_id)"""
