"""Training-data operators against SQL, the public libraries and brute force, at sf0.001."""

import base64
import hashlib
import math
import re
import zlib
from collections import Counter

import numpy as np
import pandas as pd
import pytest
from conftest import SF, same_rows

from hypermat.llm import catalogue

FOLD = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
BLANK_WORD = re.compile(r"[^\x20\x09-\x0D]+")


@pytest.fixture(scope="module")
def docs():
    return pd.read_parquet(f"{SF}/documents.parquet").set_index("doc_id").sort_index()


def run(spark, name, folder=SF):
    return catalogue.queries()[name](spark, folder).toPandas().set_index("doc_id").sort_index()


@pytest.mark.parametrize("name", sorted(catalogue.oracle_sql()))
def test_query_equals_sql(spark, duck, name):
    same_rows(catalogue.queries()[name](spark, SF).toPandas(), duck.sql(catalogue.oracle_sql()[name]).df())


def test_one_query_per_operator():
    assert [n.split("_")[0] for n in catalogue.queries()] == [f"op{i}" for i in range(1, 11)]


def test_byte_bpe_equals_tiktoken(spark, docs):
    from hypermat import _tokenizer_assets as P
    import tiktoken

    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(P.path("byte_bpe_multi_50k.tiktoken"), "rb"))}
    library = tiktoken.Encoding("own", pat_str=P.PATTERN, mergeable_ranks=ranks, special_tokens={})
    found = run(spark, "op7_byte_bpe")
    for doc_id, text in docs.text.items():
        ids = library.encode_ordinary(text or "")
        assert found.n_tokens[doc_id] == len(ids)
        assert found.ids_sha256[doc_id] == hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest()
        assert found.decoded_sha256[doc_id] == hashlib.sha256((text or "").encode()).hexdigest()


def test_token_store_equals_the_library(spark, docs):
    from hypermat import _tokenizer_assets as P
    from tokenizers import Tokenizer

    library = Tokenizer.from_file(P.path("word_bpe_49k.json"))
    found, start = run(spark, "op6_token_store"), 0
    for doc_id, text in docs.text.items():
        ids = library.encode(text or "", add_special_tokens=False).ids + [2]
        assert (found.start[doc_id], found.n_tokens[doc_id], found.ids_crc32[doc_id]) == (start, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes()))
        start += len(ids)


def test_quality_base_counts(spark, docs):
    found = run(spark, "op8_quality_rules")
    for doc_id, text in docs.text.items():
        w = BLANK_WORD.findall(text or "")
        windows = Counter(tuple(w[i : i + 5]) for i in range(len(w) - 4))
        repeated = {p for i in range(len(w) - 4) if windows[tuple(w[i : i + 5])] > 1 for p in range(i, i + 5)}
        lines = [x for x in (text or "").split("\n") if BLANK_WORD.search(x)]
        row = found.loc[doc_id]
        assert (row.n_words, row.word_chars, row.n_symbols, row.n_dup_lines, row.n_repeat_words) == (len(w), sum(map(len, w)), sum(c in "#*$%&|<>" for c in text or ""), len(lines) - len(set(lines)), len(repeated))
        assert row.base_failed == (len(w) < 10 or 100 * len(repeated) > 20 * len(w))
        assert not (row.kept and row.base_failed)


def test_quality_runs_without_python(spark):
    plan = catalogue.queries()["op8_quality_rules"](spark, SF)._jdf.queryExecution().toString()
    assert "Python" not in plan and "Arrow" not in plan


def test_language_on_held_out(spark, docs):
    found = run(spark, "op4_language_id")
    assert (found.held_out == [zlib.crc32(str(i).encode()) % 4 == 2 for i in found.index]).all()
    texts = docs.text.fillna("").map(lambda t: any(c.isalpha() for c in t))
    use = found.held_out & texts
    assert (found.lang_pred[use] == docs.lang[use]).mean() > 0.95
    assert found.score.between(0, 1).all()


def test_toxicity_on_held_out(spark):
    folder = SF.replace("sf0.001", "sf0.1")
    labels = pd.read_parquet(f"{folder}/labels.parquet").drop_duplicates("doc_id").set_index("doc_id").toxic
    found = run(spark, "op9_toxicity", folder).join(labels, how="inner")
    held = found[found.held_out]
    assert held.predicted[held.toxic == 1].mean() > 0.8 and held.predicted[held.toxic == 0].mean() < 0.02
    assert (found.held_out == [zlib.crc32(str(i).encode()) % 5 == 0 for i in found.index]).all()


def test_hidden_markov_scores(spark, docs):
    found = run(spark, "op10_lm_score")
    split = lambda t: [*BLANK_WORD.findall((t or "").translate(FOLD)), None]
    held = {d: zlib.crc32(str(d).encode()) % 5 == 1 for d in docs.index}
    counts = Counter(w for d, t in docs.text.items() if not held[d] for w in split(t))
    total, kinds = sum(counts.values()), len(counts)
    for d, t in docs.text.items():
        w, row = split(t), found.loc[d]
        base = sum(math.log10((counts[x] + 0.5) / (total + 0.5 * (kinds + 1))) for x in w)
        assert (row.held_out, row.n_tokens, row.n_known, row.train_tokens) == (held[d], len(w), sum(counts[x] > 0 for x in w), total)
        assert math.isclose(row.base_score, base, rel_tol=1e-9)
    assert (found.score < 0).all()
    h = found[found.held_out]
    assert h.score.sum() > h.base_score.sum()  # the model beats word frequencies on unseen texts


def test_leaks_equal_brute_force(spark, docs):
    word = re.compile(r"[^\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]+")
    cut = lambda t: word.findall((t or "").translate(FOLD))
    grams = lambda w: Counter(tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))) if w else Counter()
    items = {r.item_id: cut(r.text) for r in pd.read_parquet(f"{SF}/benchmark.parquet").itertuples()}
    owners = {}
    for i, w in items.items():
        for g in grams(w):
            owners.setdefault(g, set()).add(i)
    want = set()
    for d, t in docs.text.items():
        w = cut(t)
        near = {i for g in grams(w) for i in owners.get(g, ())}
        for i in near:
            n, target = len(items[i]), grams(items[i])
            for s in range(len(w) - n + 1):
                if sum((grams(w[s : s + n]) & target).values()) >= 0.8 * sum(target.values()):
                    want.add((d, i))
                    break
    found = catalogue.queries()["op3_benchmark_leaks"](spark, SF).toPandas()
    assert set(zip(found.doc_id, found.item_id)) == want and want
