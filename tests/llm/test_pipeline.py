"""The corpus pipeline: every stage on edge cases, the whole against what stages decide one by one."""

import pytest
from pyspark.sql import functions as F

import corpus_pipeline as cp
from segmatch.llm import queries


@pytest.fixture(scope="module")
def documents(spark, sf01):
    return spark.read.parquet(f"{sf01}/documents.parquet")


def test_stages_in_order():
    assert [n for n, _ in cp.STAGES] == ["language_id", "near_duplicates", "decontamination", "pii", "packing"] and cp.ORACLE_SQL is None


def test_each_stage_keeps_columns_and_takes_edges(spark, sf01, documents):
    rows = [(1, None, None, None, None), (2, "", "en", "s", 0), (3, "12 34", "en", "s", 5), (4, "one two three four five six", "en", "s", 27), (5, "one two three four five six", "en", "s", 27), (5, "one two three four five six", "en", "s", 27), (None, "mail a@b.org now", "en", None, 16)]
    edge = spark.createDataFrame(rows, documents.schema).withColumn("root", F.lit(1)).withColumn("uid", F.lit(2))
    for _, step in cp.STAGES[:-1]:
        out = step(spark, edge, sf01)
        assert out.columns == edge.columns
        out.collect()
        assert step(spark, edge.limit(0), sf01).count() == 0
    kept = sorted((r.doc_id or 0) for r in cp.near_duplicate_stage(spark, edge, sf01).collect())
    assert kept == [0, 1, 2, 3, 4]
    assert "mail [EMAIL] now" in {r.text for r in cp.pii_stage(spark, edge, sf01).collect()}
    assert cp.packing_stage(spark, edge, sf01).count() == len(rows)


def test_decisions_take_effect(spark, sf01, documents):
    bad = queries.op8_decontaminate(spark, sf01).where("contaminated").select("doc_id")
    kept = cp.decontamination_stage(spark, documents, sf01)
    assert kept.join(bad, "doc_id").count() == 0 and kept.count() == documents.count() - bad.count()
    near = cp.near_duplicate_stage(spark, documents, sf01)
    from segmatch.llm.ngram_join import similar_groups

    groups = similar_groups(documents)
    assert near.count() == groups.where("n_shingles > 0").select("component_id").distinct().count() + groups.where("n_shingles = 0").count()
    assert cp.language_stage(spark, documents, sf01).count() > 0.97 * documents.count()


def test_run(spark, sf01):
    out = cp.run(spark, sf01)
    assert out.count() > 800 and out.columns == ["doc_id", "piece", "first_token", "n_tokens", "bucket", "bucket_len", "batch", "slot"]


def test_registered():
    assert {n.split("_")[0] for n in queries.QUERIES} == {f"op{k}" for k in range(1, 11)}
