"""Parts of the operators on small inputs, and the edge cases that each operator defines."""

import math
import random

import numpy as np
import pyarrow as pa
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from hypermat import scratch
from hypermat.llm import byte_bpe, components, decontaminate, hmm, language_id, license_scan, line_dedup, minhash, quality, scan, skew, token_store, toxicity
from hypermat.llm.perfect_hash import PerfectHash

TEXTS = st.lists(st.text(alphabet=st.sampled_from("abA é\n\t.#漢"), max_size=40), max_size=8)


def table(spark, rows, extra=""):
    return spark.createDataFrame(rows, f"doc_id bigint, text string{extra}")


@settings(max_examples=150, deadline=None)
@given(TEXTS)
def test_words_equal_a_plain_split(texts):
    column = pa.array(texts, pa.string())
    got, counts = [], []
    for _, _, data, off in scan.chunks(column, 16):
        found = scan.words(data, off)
        counts += found.counts.tolist()
        got += found.hash.tolist()
    words = [w for t in texts for w in t.split(" ") for w in [w]]
    split = [[x for x in t.replace("\n", " ").replace("\t", " ").split(" ") if x] for t in texts]
    assert counts == [len(s) for s in split]
    names = {}
    for h, w in zip(got, [w for s in split for w in s]):
        folded = "".join(c.lower() if c.isascii() else c for c in w)
        assert names.setdefault(folded, h) == h
    assert len(set(names.values())) == len(names) or not words


@settings(max_examples=100, deadline=None)
@given(TEXTS)
def test_lines_equal_a_plain_split(texts):
    for _, _, data, off in scan.chunks(pa.array(texts, pa.string()), 1 << 20):
        row, start, end = line_dedup.line_spans(data, off)
        lines = [data[a:b].tobytes().decode() for a, b in zip(start, end)]
        assert lines == [x for t in texts for x in t.split("\n")]
        assert row.tolist() == [i for i, t in enumerate(texts) for _ in t.split("\n")]


def test_perfect_hash_is_minimal_and_survives_bytes():
    for n in (0, 1, 5, 3000):
        keys = np.unique(scan.stream(n, 3))
        mph = PerfectHash.build(keys)
        assert sorted(mph.lookup(keys).tolist()) == list(range(n))
        again = PerfectHash.from_bytes(mph.to_bytes())
        assert (again.lookup(keys) == mph.lookup(keys)).all()
    twice = PerfectHash.build(np.array([7, 7, 9], np.uint64))  # cannot be told apart: ends anyway
    assert len(twice.rest) >= 2


@settings(max_examples=60, deadline=None)
@given(st.lists(st.integers(0, 2**32 - 1), max_size=50))
def test_variable_byte_coding_round_trip(values):
    v = np.array(values, np.uint32)
    assert token_store.unpack(*token_store.pack(v), len(v)).tolist() == values


def test_multi_index_finds_everything_within_the_radius():
    rng = np.random.default_rng(0)
    prints = rng.integers(0, 2**64, 200, dtype=np.uint64)
    asked = prints[rng.integers(0, 200, 2000)].copy()
    for i in range(len(asked)):
        for bit in rng.choice(64, rng.integers(0, 24), replace=False):
            asked[i] ^= np.uint64(1) << np.uint64(bit)
    index = decontaminate.HammingIndex(prints)
    distance = np.bitwise_count(asked[:, None] ^ prints[None, :])
    found = index.search(asked)
    assert len(found[0]) and set(zip(*(x.tolist() for x in found))) == set(zip(*(x.tolist() for x in np.nonzero(distance <= decontaminate.RADIUS))))
    # Buckets hold few of the items, and of unrelated fingerprints under one pair in a thousand lies within the radius.
    others = rng.integers(0, 2**64, 200_000, dtype=np.uint64)
    assert sum(len(items) for _, _, items in index.tables) / (decontaminate.BLOCKS << 16) < 0.02 * len(prints)
    assert len(index.search(others)[0]) < 1e-3 * len(others) * len(prints)


def test_fingerprints_of_windows_equal_those_of_their_words():
    rng = np.random.default_rng(3)
    hashes = rng.integers(0, 2**64, 900, dtype=np.uint64)
    for length in (1, 5, 127, 128, 700):
        every = decontaminate.Fingerprints(hashes, length).windows(length)
        for s in (0, 17, len(hashes) - length):
            assert every[s] == decontaminate.Fingerprints(hashes[s : s + length], length).windows(length)[0]
    assert [decontaminate.window_length(n) for n in (1, 15, 16, 17, 31, 32, 67, 1000)] == [1, 15, 16, 16, 30, 32, 64, 960]


def test_edited_passages_are_found():
    """Items with words changed in places, in one run or at one end, as far as the threshold lets
    them: more than nine in ten are found, of the last kind eight in ten."""
    import pandas as pd
    from conftest import SF

    rng, cut = random.Random(5), lambda t: [w for w in "".join(c.lower() if c.isascii() and c.isalnum() or not c.isascii() else " " for c in t).split() if w]
    items = {r.item_id: cut(r.text) for r in pd.read_parquet(SF.replace("sf0.001", "sf0.01") + "/benchmark.parquet").itertuples() if r.text}
    index, total = decontaminate.ItemIndex([(k, " ".join(v)) for k, v in items.items()]), np.zeros(2)
    for kind in ("places", "run", "end"):
        asked = found = 0
        for k, w in items.items():
            n = len(w)
            for _ in range(4):
                v, most = list(w), int(0.2 * (n - 4))
                if kind == "places":
                    for at in rng.sample(range(4, n - 4), max(1, most // 5)):
                        v[at] = f"z{rng.random()}".replace(".", "")
                else:
                    size = max(1, most - 4) if kind == "run" else most
                    at = rng.randrange(4, n - size - 4) if kind == "run" else rng.choice([0, n - size])
                    v[at : at + size] = [f"z{rng.random()}".replace(".", "") for _ in range(size)]
                grams = lambda x: {tuple(x[i : i + 5]) for i in range(len(x) - 4)}
                if len(grams(v) & grams(w)) < 0.8 * len(grams(w)):
                    continue
                asked += 1
                data = np.frombuffer(" ".join(["other", "words", *v, "and", "more", "of", "them"]).encode(), np.uint8)
                words = scan.words(data, np.array([0, len(data)]), scan.MARKS_FOLDED)
                found += k in index.leaks(words.hash, words.row, words.first, 0.8).get(0, {})
        assert asked > 60 and found >= (0.8 if kind == "end" else 0.95) * asked, (kind, found, asked)
        total += np.array([found, asked])
    assert total[0] >= 0.9 * total[1]


def test_template_join_equals_brute_force():
    rng = random.Random(4)
    vocabulary = [f"w{i}" for i in range(30)]
    templates = {" ".join(rng.sample(vocabulary, rng.randint(1, 14))): f"t{i}" for i in range(14)}
    frequency = {int(license_scan.hash_words(w).view(np.int64)[0]): rng.randint(0, 50) for w in vocabulary}
    whole = frozenset(sorted(templates)[:5])
    index = license_scan.TemplateIndex(templates, 0.8, frequency, whole)
    for _ in range(400):
        block = rng.choices(vocabulary, k=rng.randint(0, 35))
        want = []
        for text, label in templates.items():
            words = set(text.split())
            both = len(set(block) & words)
            if both >= (len(words) if text in whole else 0.8 * len(words) - 1e-9):
                want.append((label, both / len(words)))
        assert sorted(index.match(license_scan.hash_words(" ".join(block)))) == sorted(want)


def test_min_max_bands_estimate_similarity():
    rng = np.random.default_rng(1)
    base = rng.integers(0, 2**63, 1000).astype(np.uint64)
    other = np.concatenate([base[:889], rng.integers(0, 2**63, 111).astype(np.uint64)])  # similarity 0.8
    values = np.concatenate([np.unique(base), np.unique(other)])
    bands = minhash.signature_bands(np.array([1000, 1000]), values)
    assert 0.2 < (bands[0] == bands[1]).mean() < 0.65  # 0.41 expected


def test_components(spark):
    edges = [(i, i + 1) for i in range(20)] + [(100, 105), (105, 103), (7, 7), (200, 201), (201, 200)]
    found = {r["node"]: r["component"] for r in components.connected_components(spark.createDataFrame(edges, "a bigint, b bigint")).collect()}
    assert found == {**{i: 0 for i in range(21)}, 100: 100, 105: 100, 103: 100, 200: 200, 201: 200}


def jaccard_components(texts, width, percent):
    sets = {}
    for d, t in texts.items():
        w = (t or "").split()
        sets[d] = {tuple(w[i : i + width]) for i in range(len(w) - width + 1)} or ({tuple(w)} if w else set())
    label = {d: d for d in texts}
    changed = True
    links = [(a, b) for a in sets for b in sets if a < b and sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= percent * len(sets[a] | sets[b])]
    while changed:
        changed = False
        for a, b in links:
            low = min(label[a], label[b])
            if label[a] != low or label[b] != low:
                label[a] = label[b] = low
                changed = True
    return label


def test_near_duplicates_with_chains_and_large_groups(spark):
    """Groups of near copies larger than a pair bucket, with members on both sides of the
    threshold: every component must come out whole."""
    rng = random.Random(9)
    texts = {}
    for g in range(3):
        base = [f"g{g}w{i}" for i in range(60)]
        for i in range(40):
            words = list(base)
            for at in rng.sample(range(60), rng.choice([0, 1, 2, 4, 6, 8])):
                words[at] = f"x{rng.random()}"
            texts[g * 1000 + i] = " ".join(words)
    texts |= {5000: "", 5001: None, 5002: "one", 5003: "one", 5004: "one two"}
    found = {r["doc_id"]: r for r in minhash.near_duplicates(table(spark, list(texts.items())), width=2).collect()}
    want = jaccard_components(texts, 2, 80)
    assert {d: r["component_id"] for d, r in found.items()} == want
    assert all(r["kept"] == (d == r["component_id"]) for d, r in found.items())
    assert found[5001]["n_shingles"] == 0 and found[5002]["component_id"] == 5002 and found[5003]["component_id"] == 5002


def test_rows_that_repeat_an_id_are_one_node_and_null_ids_link_with_nothing(spark):
    a, b = (" ".join(f"{x}{i}" for i in range(40)) for x in "ab")
    docs = table(spark, [(5, a), (5, b), (7, b + " more"), (9, a + " more"), (None, a), (3, "other words of its own"), (None, None)])
    rows = minhash.near_duplicates(docs, width=2).collect()
    assert {(r["doc_id"], r["component_id"], r["kept"]) for r in rows} == {(5, 5, True), (7, 5, False), (9, 5, False), (3, 3, True), (None, None, True)}
    assert len(rows) == 7


def test_frequent_keys_are_dealt_out(spark):
    many = spark.range(1000).select(F.when(F.col("id") < 700, 1).otherwise(F.col("id")).alias("k"), F.col("id").alias("v"), F.lit("x").alias("parts"))
    one = spark.createDataFrame([(1, "one"), (705, "other"), (5000, "none"), (None, "null")], "k bigint, name string")
    dealt, copied = skew.deal(many, one, "k", ["v"], 50, "part")
    assert dealt.groupBy("k", "part").count().agg(F.max("count")).first()[0] <= 90 and copied.where("k = 1").count() == 14 and copied.count() == 17
    found = skew.join(many, one, "k", ["v"], 50)
    assert found.columns == ["k", "v", "parts", "name"] and found.count() == 701


def test_block_links_equal_brute_force(spark):
    rng = np.random.default_rng(2)
    base = rng.integers(0, 2**63, 100).astype(np.uint64)
    sets, rows = {}, []
    for d in range(60):
        s = base.copy()
        s[rng.choice(100, rng.integers(0, 16), replace=False)] = rng.integers(0, 2**63, 1)
        sets[d] = np.unique(s)
        rows.append((0, d, 0 if d < 25 else d))
    members = spark.createDataFrame(rows, "g bigint, rep bigint, component bigint")
    stored = spark.createDataFrame([(d, bytearray(s.astype("<u8").tobytes())) for d, s in sets.items()], "doc bigint, items binary")
    found = {(r["a"], r["b"]) for r in minhash.block_links(members, stored, 80).collect()}
    group = {d: c for _, d, c in rows}
    every = {(a, b) for a in sets for b in sets if a < b and group[a] != group[b] and 100 * len(np.intersect1d(sets[a], sets[b])) >= 80 * len(np.union1d(sets[a], sets[b]))}
    assert found <= every
    assert {(a, group[b]) for a, b in every} <= {(a, group[b]) for a, b in found} | {(b, group[a]) for a, b in found} | {(a, group[b]) for a, b in every if group[a] == 0}


def test_merge_replay_equals_the_plain_loop():
    from hypermat import _tokenizer_assets

    replay = byte_bpe.MergeReplay(byte_bpe.load_ranks(_tokenizer_assets.path("byte_bpe_multi_50k.tiktoken")))
    rng = random.Random(3)
    pieces = ["".join(rng.choice("aaabcdeéthing漢 s") for _ in range(rng.randint(1, 24))).encode() for _ in range(500)] + [b"a" * 50, b"\x00\xff"]
    assert replay.encode(pieces) == [replay.alone(p) for p in pieces]


def test_forward_recursion_equals_enumeration():
    rng = np.random.default_rng(5)
    model = hmm.Hmm.initial(rng.integers(0, 5, hmm.CLASSES + 1).astype(float))
    length = np.array([1, 3, hmm.SEGMENT, hmm.SEGMENT + 1, 3 * hmm.SEGMENT + 7])
    values = rng.integers(0, hmm.CLASSES + 1, int(length.sum()))
    first = np.cumsum(length) - length
    got = hmm.log_likelihood(model, first, length, values)
    for f, n, g in zip(first, length, got):
        a, total = model.start * model.emit[values[f]], 0.0
        for t in range(1, n):
            s = a.sum()
            total += math.log(s)
            a = (a / s) @ model.move * model.emit[values[f + t]]
        assert math.isclose(total + math.log(a.sum()), g, rel_tol=1e-9)


def test_training_raises_the_likelihood():
    rng = np.random.default_rng(6)
    length = rng.integers(2, 60, 50)
    values = np.concatenate([np.append(rng.integers(0, 40, n - 1) + 40 * (i % 2), hmm.END) for i, n in enumerate(length)])
    first, opening = np.cumsum(length) - length, np.ones(50, bool)
    model = hmm.Hmm.initial(np.bincount(values, minlength=hmm.CLASSES + 1).astype(float))
    scores = []
    for _ in range(4):
        scores.append(hmm.log_likelihood(model, first, length, values).sum())
        counts = hmm.expected_counts(model, first, length, opening, values)
        assert math.isclose(counts[2].sum(), length.sum(), rel_tol=1e-9) and math.isclose(counts[0].sum(), 50, rel_tol=1e-9)
        model = hmm.Hmm.from_counts(*counts)
    assert scores[-1] > scores[0] and scores[1] > scores[0]


LONG = "word other. " * 20_000
ODD = [(1, None), (2, ""), (3, " \n\t"), (4, "a"), (None, "null id here"), (5, LONG), (6, "same text here with some words"), (6, "same text here with some words"), (7, "é漢 \x1c\x85 <|endoftext|> #"), (8, "a\n\na\n")]
NAMES = ", n_lines string, score string, leaks string, token_ids string, decoded string, bands string, lang string"


def odd(spark, rows):
    return table(spark, [(*r, *("x",) * 7) for r in rows], NAMES)


def applied(spark, docs):
    """Every operator on one table of documents; name to result."""
    from hypermat import _tokenizer_assets as P

    bench = spark.createDataFrame([(1, None), (2, ""), (3, "same text here with some words"), (4, "a"), (None, "null id")], "item_id bigint, text string")
    labels = spark.createDataFrame([(1, 0), (4, 1), (4, 0), (6, 1), (None, 1), (8, None)], "doc_id bigint, toxic int")
    path, pattern = byte_bpe.multilingual()
    trains = docs.select("doc_id", "text").withColumn("trains", ~hmm.held_out(F.col("doc_id")))
    counts = hmm.gather(trains)
    yield "licenses", license_scan.scan_licenses(docs)
    yield "lines", line_dedup.dedup_lines(docs)
    yield "leaks", decontaminate.find_leaks(docs, bench)
    yield "language", language_id.predict(docs, language_id.fit(docs))
    yield "near", minhash.near_duplicates(docs)
    where = scratch.fresh_path(spark, "files")
    token_store.write_tokens(docs, where, P.path("word_bpe_49k.json"), 2)
    yield "tokens", token_store.read_tokens(spark, where)
    yield "bpe", byte_bpe.decode(byte_bpe.encode(docs, path, pattern), path)
    yield "quality", quality.judge(docs)
    yield "toxicity", toxicity.score_documents(docs, toxicity.fit(docs, labels))
    yield "hmm", hmm.score(trains, counts, hmm.train(trains.where("trains"), counts, passes=1))


def test_odd_rows(spark):
    docs = odd(spark, ODD)
    for name, found in applied(spark, docs):
        rows = found.collect()
        assert len(rows) == len(ODD), name
        by = {}
        for r in rows:
            by.setdefault(r["doc_id"], []).append(r)
        assert len(by[6]) == 2 and by[6][0] == by[6][1] or name == "tokens", name
        if name == "lines":
            assert by[1][0]["text"] is None and by[1][0]["n_lines"] == 1 and by[8][0]["n_lines"] == 4
        if name == "leaks":
            assert [x["item_id"] for x in by[6][0]["leaks"]] == [3] and [x["item_id"] for x in by[4][0]["leaks"]] == [4]
        if name == "language":
            assert by[1][0]["lang_pred"] == by[2][0]["lang_pred"] == by[3][0]["lang_pred"] == "und"
        if name == "near":
            assert by[6][0]["component_id"] == 6 and by[2][0]["component_id"] == 2
        if name == "tokens":
            assert by[1][0]["n_tokens"] == 1 and by[None][0]["start"] == 0
        if name == "bpe":
            assert bytes(by[7][0]["decoded"]).decode() == "é漢 \x1c\x85 <|endoftext|> #" and by[1][0]["token_ids"] == []
        if name == "quality":
            assert by[1][0]["kept"] is False and by[5][0]["n_repeat_words"] == 40_000
        if name == "toxicity":
            assert all(0 <= r["score"] <= 1 for r in rows)
        if name == "hmm":
            assert by[1][0]["n_tokens"] == 1 and all(r["score"] < 0 for r in rows)


def test_odd_texts_encode_as_the_library_does(spark):
    from hypermat import _tokenizer_assets as P
    from tokenizers import Tokenizer

    library = Tokenizer.from_file(P.path("word_bpe_49k.json"))
    texts = [t for _, t in ODD if t] + ["Don't Stop.Now, ok!  A.B. x's ΑΣ ΑΣ. İx y z 12,5 \x1f\x1e end"]
    texts += ["\x01 a\x01b c", "<|ENDOFTEXT|> x <|endoftext|>y", "No, no. NO! no? . , a. é. 5: ..", ""]
    tokenizer = token_store.WordTokenizer(P.path("word_bpe_49k.json"))
    for _ in range(2):  # unknown words, then known ones
        got = []
        for _, _, data, off in scan.chunks(pa.array(texts), 64):
            ids, counts = tokenizer.encode(data, off)
            got += [x.tolist() for x in np.split(ids, np.cumsum(counts)[:-1])]
        assert got == [library.encode(t, add_special_tokens=False).ids for t in texts]


def test_token_store_refuses_tokenizers_that_keep_case(spark, tmp_path):
    from tokenizers import Tokenizer, models, pre_tokenizers

    cased = Tokenizer(models.WordLevel({"A": 0, "a": 1, "?": 2}, unk_token="?"))
    cased.pre_tokenizer = pre_tokenizers.Whitespace()
    cased.save(f"{tmp_path}/cased.json")
    with pytest.raises(ValueError):
        token_store.WordTokenizer(f"{tmp_path}/cased.json")


def test_a_rare_language_is_learned(spark):
    rows = [(i, f"the quick brown fox number {i} jumps over the lazy dog", "en") for i in range(1500)] + [(2000 + i, f"szybki brązowy lis numer {i} przeskakuje nad psem", "pl") for i in range(8)]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string, lang string")
    model = language_id.fit(docs, max_sample=100)
    asked = table(spark, [(1, "brązowy lis nad psem przeskakuje"), (2, "a brown dog jumps over the fox")])
    assert {r["doc_id"]: r["lang_pred"] for r in language_id.predict(asked, model).collect()} == {1: "pl", 2: "en"}


def test_empty_tables(spark):
    docs = odd(spark, []).limit(0)
    for name, found in applied(spark, docs):
        assert found.count() == 0, name


@pytest.mark.parametrize("rows", [[], [(1, 1)], [(1, 0)]], ids=["none", "toxic only", "clean only"])
def test_toxicity_without_both_classes(spark, rows):
    docs = table(spark, [(1, "some words"), (2, None)])
    labels = spark.createDataFrame(rows, "doc_id bigint, toxic int")
    scores = [r["score"] for r in toxicity.score_documents(docs, toxicity.fit(docs, labels)).collect()]
    assert all((s > 0.5) == (rows == [(1, 1)]) for s in scores)


def test_repeated_lines_stay_in_the_largest_document(spark):
    line = "This very line stands in many documents and is long."
    docs = table(spark, [(i, f"{line}\nown line {i} of this one document and nobody else\n  {line.upper()} ") for i in range(6)] + [(9, "short\nshort")])
    found = {r["doc_id"]: r for r in line_dedup.dedup_lines(docs).collect()}
    assert [found[i]["n_dropped"] for i in (0, 4, 5, 9)] == [2, 2, 0, 0]
    assert found[0]["text"] == "own line 0 of this one document and nobody else"
    assert line_dedup.dedup_lines(docs, min_docs=7).agg(F.sum("n_dropped")).first()[0] == 0


def test_leaks_survive_small_edits(spark):
    item = " ".join(f"word{i}" for i in range(40))
    edited = item.replace("word20", "changed")
    broken = " ".join(w if i % 5 else "other" for i, w in enumerate(item.split()))
    docs = table(spark, [(1, f"before {item.upper()}, after"), (2, f"x y z\n{edited}\nmore"), (3, broken), (4, "word1 word2 word3 word4 word5 word6")])
    bench = spark.createDataFrame([(7, item)], "item_id bigint, text string")
    found = {r["doc_id"]: [(x["item_id"], x["start"]) for x in r["leaks"]] for r in decontaminate.find_leaks(docs, bench).collect()}
    assert found[1] == [(7, 1)] and [i for i, _ in found[2]] == [7] and found[3] == [] and found[4] == []


def test_leaks_over_several_blocks_of_items(spark, monkeypatch):
    items = [" ".join(f"i{k}w{j}" for j in range(20 + k)) for k in range(12)]
    docs = table(spark, [(k, f"some words {items[k]} and others {items[(k + 1) % 12]}") for k in range(12)])
    bench = spark.createDataFrame([(k, t) for k, t in enumerate(items)] + [(3, items[3])], "item_id bigint, text string")
    monkeypatch.setattr(decontaminate, "BLOCK_BYTES", 600)
    found = {r["doc_id"]: sorted(x["item_id"] for x in r["leaks"]) for r in decontaminate.find_leaks(docs, bench).collect()}
    assert found == {k: sorted([k, (k + 1) % 12]) for k in range(12)}


def test_scratch_tables_can_be_cleared(spark):
    scratch.cut(spark.range(3).toDF("id"), "probe")
    assert scratch.clear(spark) >= 1


def test_toxicity_learns_pairs_of_neutral_terms():
    """Terms 1 and 2 are toxic together and as common in clean as in toxic documents alone."""
    rng, rows, labels = np.random.default_rng(0), [], []
    for i in range(2400):
        kind = i % 12
        held = {0: {1, 2}, 1: {3}, 2: {3}, 3: {1}, 4: {1}, 5: {1}, 6: {2}, 7: {2}, 8: {2}}.get(kind, set())
        rows.append(np.array(sorted(held | set(rng.choice(np.arange(1000, 1400), 12, replace=False).tolist())), "<i4"))
        labels.append(float(kind < 3))
    labels = np.array(labels)
    model = toxicity.FactorizationMachine.fit(rows[:1200], labels[:1200])
    place = np.full(1 << toxicity.BITS, -1)
    place[model.terms] = np.arange(len(model.terms))
    called = np.array([model.margin(p[p >= 0]) >= 0 for p in (place[r] for r in rows[1200:])])
    assert called[labels[1200:] == 1].mean() > 0.95 and called[labels[1200:] == 0].mean() < 0.05


def test_toxicity_scores_do_not_follow_the_sample(spark):
    """A word of half the toxic and a fifth of the clean documents, one in ten toxic: a sample of as
    many clean as toxic rows gives the scores of all rows."""
    toxic = lambda i: i % 10 == 0
    docs = table(spark, [(i, f"filler{i % 7}" + (" weak" if (i // 10) % (2 if toxic(i) else 5) == 0 else "")) for i in range(3000)])
    labels = spark.createDataFrame([(i, int(toxic(i))) for i in range(3000)], "doc_id bigint, toxic int")
    asked = table(spark, [(1, ""), (2, "weak")])
    every, few = ({r["doc_id"]: r["score"] for r in toxicity.score_documents(asked, toxicity.fit(docs, labels, n)).collect()} for n in (3000, 300))
    assert all(abs(every[i] - few[i]) < 0.1 for i in every) and few[2] < 0.5


def test_wrapped_licence_notices(spark):
    bsd = "# Redistribution and use in source and binary forms, with or without\n# modification, are permitted provided that the following conditions\n# are met:"
    mit = "x\n\nPermission is hereby granted, free of charge, to any person obtaining a copy\nof this software and associated documentation files"
    far = "Redistribution and use in source and binary forms, with or without\n" + "filler " * 40 + "\nmodification, are permitted provided that the following conditions are met"
    docs = table(spark, [(1, bsd), (2, mit), (3, "Licensed under the\nMIT License"), (4, far), (5, bsd.replace("\n# ", " "))])
    found = {r["doc_id"]: sorted({(b["label"], b["line"]) for b in r["blocks"]}) for r in license_scan.scan_licenses(docs).collect()}
    assert found == {1: [("bsd", 0)], 2: [("mit", 2)], 3: [("mit", 0)], 4: [], 5: [("bsd", 0)]}


def test_toxicity_learns_a_label_that_only_a_pair_tells():
    """Toxic with exactly one of two terms: each term, and every other, is as common in both classes."""
    rng, rows, labels = np.random.default_rng(1), [], []
    for _ in range(4000):
        a, b = rng.random(2) < 0.5
        others = rng.choice(2000, 30, replace=False) + 100
        rows.append(np.array(sorted([*others.tolist(), *([7] if a else []), *([11] if b else [])]), "<i4"))
        labels.append(float(a != b))
    labels = np.array(labels)

    def accuracy(pairs):
        model = toxicity.FactorizationMachine.fit(rows[:3000], labels[:3000], pairs)
        return (np.array([model.margin(model.places(r)) >= 0 for r in rows[3000:]]) == (labels[3000:] == 1)).mean()

    assert accuracy(True) > 0.95 and accuracy(False) < 0.6


def test_toxicity_sample_is_bounded_in_bytes(spark):
    docs = table(spark, [(i, " ".join(f"w{i}x{j}" for j in range(50)) + (" vile" if i % 2 else " fine")) for i in range(200)])
    labels = spark.createDataFrame([(i, i % 2) for i in range(200)], "doc_id bigint, toxic int")
    model = toxicity.fit(docs, labels, max_bytes=60_000)
    asked = toxicity.score_documents(table(spark, [(1, "vile"), (2, "fine")]), model).collect()
    assert {r["doc_id"]: r["score"] >= 0.5 for r in asked} == {1: True, 2: False}
    assert toxicity._within_bytes([(0.1, 5), (0.3, 5), (0.2, 5)], 0.9, 10) == 0.3 and toxicity._within_bytes([(0.1, 5)], 0.9, 10) == 0.9
