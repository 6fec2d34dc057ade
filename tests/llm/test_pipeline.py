import re

import corpus_pipeline
from pyspark.sql import functions as F

from perturblearn.llm import queries
from perturblearn.llm.common import materialize
from tests.llm.helpers import table
from tests.llm.test_near_copies import kept_by_hand
from tests.llm.test_text_operators import marked_by_hand


def test_stages_one_by_one(spark, small):
    docs = spark.read.parquet(f"{small}/documents.parquet")
    items = [(r.item_id, r.text) for r in spark.read.parquet(f"{small}/benchmark.parquet").collect()]
    names = [n for n, _ in corpus_pipeline.STAGES]
    assert names == ["language_id", "simhash_near_dedup", "benchmark_decontamination", "secret_scan", "mix_sources"]
    for name, stage in corpus_pipeline.STAGES:
        before = {r.doc_id: r for r in docs.collect()}
        docs = materialize(stage(spark, docs, small), name)
        after = {r.doc_id: r for r in docs.collect()}
        assert after.keys() <= before.keys()
        if name == "language_id":
            assert after.keys() == {k for k, r in before.items() if any(map(str.isalpha, r.text or ""))}
        elif name == "simhash_near_dedup":
            assert sorted(map(str, after)) == kept_by_hand([(k, r.text) for k, r in before.items()])
        elif name == "benchmark_decontamination":
            assert after.keys() == {k for k, r in before.items() if not marked_by_hand(r.text, items)[1]}
        elif name == "secret_scan":
            assert after.keys() == before.keys()
            for k, r in before.items():
                assert after[k].n_chars == len(after[k].text)
                if not re.search(r"[0-9]", r.text):
                    assert after[k].text == r.text
            assert not any(re.search(r'token = "[0-9a-f]{40}"', r.text) for r in after.values())
        else:
            assert after.keys() == before.keys() and "taken" in docs.columns
        if name != "mix_sources":
            assert docs.columns == ["doc_id", "text", "lang", "source", "n_chars"]


def test_stages_take_awkward_rows_and_empty_tables(spark, small):
    for data in (None, []):
        docs = table(spark, data)
        for name, stage in corpus_pipeline.STAGES:
            docs = materialize(stage(spark, docs, small), name)
        assert docs.count() == (0 if data == [] else docs.where(F.col("text").isNotNull()).count())


def test_stages_take_clashing_columns(spark, small):
    docs = table(spark, extra=True).withColumn("__node", F.lit("clash")).withColumn("lang_pred", F.lit("clash"))
    for name, stage in corpus_pipeline.STAGES:
        before = docs.columns
        docs = materialize(stage(spark, docs, small), name)
        if name != "mix_sources":
            assert docs.columns == before and {r.fp for r in docs.select("fp").collect()} == {"clash"}
    assert docs.count() > 0


def test_driver_gives_back_what_it_learned_from(spark, small, monkeypatch):
    given = []
    monkeypatch.setattr(corpus_pipeline, "release_memory", lambda: given.append(1), raising=False)
    docs = spark.read.parquet(f"{small}/documents.parquet")
    assert 0 < corpus_pipeline.keep_known_languages(spark, docs, small).count() <= docs.count()
    assert given


def test_registered(spark):
    assert [n for n in queries.queries()] == ["op1_token_counts", "op2_mix_sources", "op3_scan_secrets", "op4_score_texts", "op5_winnow_fingerprints", "op6_decontaminate", "op7_simhash_classes", "op8_remove_repeats", "op9_identify_language", "op10_scan_licenses"]
