"""The pipeline, stage by stage, against plain Python."""

import pandas as pd
from conftest import SF

import corpus_pipeline

SMALL = SF.replace("sf0.001", "sf0.01")


def test_stages_keep_the_columns_and_only_drop_what_they_should(spark):
    docs = spark.read.parquet(f"{SMALL}/documents.parquet")
    frames = [docs.toPandas()]
    current = docs
    from hypermat.scratch import cut

    for name, stage in corpus_pipeline.STAGES[:-1]:
        current = cut(stage(spark, current, SMALL), f"test-{name}")
        assert current.columns == docs.columns
        frames.append(current.toPandas())
    ids = [set(f.doc_id) for f in frames]
    assert ids[0] >= ids[1] == ids[2] >= ids[3] >= ids[4]
    before, after = frames[1].set_index("doc_id").text, frames[2].set_index("doc_id").text
    assert all(set(after[d].split("\n")) <= set(before[d].split("\n")) | {""} for d in after.index)
    shingles = {}
    for r in frames[2].itertuples():
        w = "".join(c.lower() if c.isascii() else c for c in r.text or "").split()
        shingles[r.doc_id] = {tuple(w[i : i + 5]) for i in range(len(w) - 4)} or ({tuple(w)} if w else set())
    by_gram = {}
    for d, s in shingles.items():
        for g in s:
            by_gram.setdefault(g, []).append(d)
    near = {(a, b) for group in by_gram.values() for a in group for b in group if a < b}
    linked = {(a, b) for a, b in near if 5 * len(shingles[a] & shingles[b]) >= 4 * len(shingles[a] | shingles[b])}
    assert not any(a in ids[3] and b in ids[3] for a, b in linked)
    assert ids[2] - ids[3] <= {b for _, b in linked}


def test_toxic_documents_go_and_clean_ones_stay(spark):
    """At sf0.1: 449 toxic labels, about one in twenty of them on repetitive junk without a sign."""
    folder = SF.replace("sf0.001", "sf0.1")
    kept = {r["doc_id"] for r in corpus_pipeline.drop_toxic(spark, spark.read.parquet(f"{folder}/documents.parquet"), folder).select("doc_id").collect()}
    labels = pd.read_parquet(f"{folder}/labels.parquet").drop_duplicates("doc_id").set_index("doc_id").toxic
    toxic, clean = set(labels[labels == 1].index), set(labels[labels == 0].index)
    assert len(toxic & kept) <= 0.1 * len(toxic) and len(clean - kept) <= 0.01 * len(clean)


def test_run_encodes_all_that_is_kept(spark):
    found = corpus_pipeline.run(spark, SF).toPandas()
    assert found.decoded_ok.all() and (found.n_tokens == found.token_ids.map(len)).all() and len(found)


ODD = [(1, None), (2, ""), (3, " \n\t"), (4, "a"), (None, "null id here"), (5, "word other. " * 9000), (6, "same text here with some words"), (6, "same text here with some words"), (7, "é漢 \x1c <|endoftext|> #"), (8, "a\n\na\n")]
CLASHES = ["n_lines", "n_dropped", "score", "leaks", "token_ids", "decoded", "bands", "component_id", "kept", "__hm_bucket", "n_chars", "lang"]


def _folder(spark, tmp_path, rows):
    docs = spark.createDataFrame([(*r, *(f"{c}!" for c in CLASHES)) for r in rows], "doc_id bigint, text string, " + ", ".join(f"{c} string" for c in CLASHES))
    docs.write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([(3, "same text here with some words"), (None, "null id")][: len(rows)], "item_id bigint, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    spark.createDataFrame([(1, 0), (4, 0), (8, 1), (None, 1), (9, None)][: len(rows)], "doc_id bigint, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    return str(tmp_path)


def test_every_stage_takes_odd_rows_and_clashing_columns(spark, tmp_path):
    folder = _folder(spark, tmp_path, ODD)
    docs = spark.read.parquet(f"{folder}/documents.parquet")
    for name, stage in corpus_pipeline.STAGES[:-1]:
        found = stage(spark, docs, folder)
        assert found.columns == docs.columns, name
        rows = found.collect()
        assert {r["score"] for r in rows} == {"score!"} and {r["leaks"] for r in rows} == {"leaks!"} and {r["n_lines"] for r in rows} == {"n_lines!"}, name
        ids = [r["doc_id"] for r in rows]
        if name in ("toxicity", "line_dedup"):
            assert len(rows) >= len(ODD) - 1, name
        if name == "near_dedup":
            assert len(rows) == len(ODD) and ids.count(6) == 2 and None in ids
        if name == "decontamination":
            assert 6 not in ids and None in ids and len(rows) == len(ODD) - 2
    assert corpus_pipeline.run(spark, folder).where("not decoded_ok").count() == 0


def test_every_stage_takes_empty_tables(spark, tmp_path):
    folder = _folder(spark, tmp_path, [])
    docs = spark.read.parquet(f"{folder}/documents.parquet")
    for name, stage in corpus_pipeline.STAGES:
        found = stage(spark, docs, folder)
        assert found.count() == 0 and (name == "byte_bpe" or found.columns == docs.columns), name
    assert corpus_pipeline.run(spark, folder).count() == 0
