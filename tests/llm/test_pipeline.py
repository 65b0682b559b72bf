import numpy as np

import corpus_pipeline
from paretofold.llm import queries


def _text(seed, n=80):
    return " ".join(f"w{i}x" for i in np.random.default_rng(seed).integers(0, 500, n))


def test_stages_on_a_small_corpus(spark, tmp_path):
    passage = " ".join(f"bench{i}" for i in range(12))
    rows = [(i, _text(i)) for i in range(20)]
    rows += [(100, _text(0)), (101, _text(1) + " more"), (102, "123 456"), (103, None), (104, _text(50) + " " + passage), (105, passage), (106, _text(60) + " a.b@c.de"), (None, _text(70))]
    docs = spark.createDataFrame([(i, t, "en", "s", len(t or "")) for i, t in rows], "doc_id long, text string, lang string, source string, n_chars long")
    folder = str(tmp_path)
    docs.write.parquet(f"{folder}/documents.parquet")
    spark.createDataFrame([(1, passage)], "item_id long, text string").write.parquet(f"{folder}/benchmark.parquet")
    seen, now = {}, docs
    for name, stage in corpus_pipeline.STAGES[:-1]:
        now = stage(spark, now, folder)
        assert now.columns == docs.columns
        now.write.parquet(f"{folder}/{name}")
        now = spark.read.parquet(f"{folder}/{name}")
        seen[name] = {r["doc_id"]: r["text"] for r in now.collect()}
    texts = dict(rows)
    assert set(seen["language"]) == set(texts) - {102, 103}
    assert set(seen["near_duplicates"]) == set(seen["language"]) - {100, 101}
    assert set(seen["decontamination"]) == set(seen["near_duplicates"]) - {105}
    assert seen["decontamination"][104].split() == _text(50).split()
    assert seen["personal_data"][106] == _text(60) + " <EMAIL>"
    untouched = set(seen["personal_data"]) - {104, 106}
    assert all(seen["personal_data"][i] == texts[i] for i in untouched)
    packed = corpus_pipeline.run(spark, folder)
    assert {r["doc_id"] for r in packed.collect()} == set(seen["personal_data"])


def test_each_operator_has_one_query():
    names = list(queries.queries())
    assert [int(n[2:].split("_")[0]) for n in names] == list(range(1, 11))
    assert 4 <= len(corpus_pipeline.STAGES) <= 5


def test_unlabelled_documents_stay(spark, tmp_path):
    rows = [(1, "clean text", None), (2, "Ünïcode", "und"), (3, "123 !!", None), (4, None, None), (5, "", "und"), (None, "слово", None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    kept = corpus_pipeline.language(spark, docs, str(tmp_path))
    assert kept.columns == docs.columns and {r["doc_id"] for r in kept.collect()} == {1, 2, None}
