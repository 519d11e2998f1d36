"""What counts as unclear doesn't depend on how many languages were learnt."""

import pytest
from pyspark.sql import functions as F

import corpus_pipeline as cp

JUNK = ["kkkk jjjj wwww " * 4, "x9 3f a0 ff 7c 0b " * 10, "漢字かな交じり文の例です", "жйцк " * 20, "ACGTACGTTAGC" * 10, "qzxv wqkz jxqv " * 8]


@pytest.mark.parametrize("langs", [("en",), ("en", "de"), ("de", "en", "es", "fr")])
def test_junk_goes_and_clean_texts_stay(spark, sf01, langs):
    docs = spark.read.parquet(f"{sf01}/documents.parquet").where(F.col("lang").isin(*langs) & F.col("text").rlike(r"\p{L}"))
    junk = docs.limit(1).select("*", F.explode(F.array(*map(F.lit, JUNK))).alias("junk")).withColumn("text", F.col("junk")).drop("junk")
    # no row of junk may be learnt from
    junk = junk.withColumn("lang", F.lit(None).cast("string")).withColumn("doc_id", F.lit(-1).cast(docs.schema["doc_id"].dataType))
    kept = cp.language_stage(spark, docs.unionByName(junk), sf01)
    assert kept.where("doc_id = -1").count() == 0
    assert kept.where("doc_id >= 0").count() > 0.98 * docs.count()
