"""A training-corpus pipeline: language, near duplicates, benchmark passages, personal data, packing.

``STAGES`` are (name, function) pairs; each function takes (spark, docs, sf_dir)
and returns what the next one works on. All but the last return the columns of
``documents``. ``run`` writes each stage's result to the session's shared folder
and reads it back.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from segmatch.llm.common import crc_mod, stage, table, unstage
from segmatch.llm.decontaminate import find_items
from segmatch.llm.language import UNKNOWN, identify
from segmatch.llm.ngram_join import keep_one
from segmatch.llm.packing import pack
from segmatch.llm.pii import find_pii

#: Documents that are less alike to every landmark of the learnt languages are rejected.
LEAST_FAMILIAR = 0.24


def language_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents with a recognised language. Learns from labelled rows outside the held-out quarter.

    Null, empty, letterless and unclear texts go, as do all where no row can be learnt
    from; texts of any length are read whole; repeated rows and null ids stay as they are.
    """
    found = identify(docs, crc_mod("doc_id", 4) != 2, carry=True)
    return found.where((F.col("lang_pred") != UNKNOWN) & (F.col("familiar") >= LEAST_FAMILIAR)).select("row.*")


def near_duplicate_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document, that of the smallest id, of each group alike in 80 per cent of its 5-word shingles.

    Of repeated rows one stays; a null id is larger than any other; texts without
    words, null ones too, are like nothing and all stay.
    """
    return keep_one(docs)


def decontamination_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without a 10-word window of a benchmark item.

    Null and empty texts stay; an item of fewer words is one window, one without words
    or with a null id none; an empty benchmark rejects nothing.
    """
    return find_items(docs, table(spark, sf_dir, "benchmark"), carry=True).where(~F.col("contaminated")).select("row.*")


def pii_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, personal data replaced by its kind in brackets and ``n_chars`` counted anew.

    Null texts stay null, with a null count; repeated rows are each treated alike.
    """
    found = find_pii(docs, redact=True, carry=True)
    text = F.when(F.col("row.text").isNotNull(), F.col("redacted"))
    changed = {"text": text.alias("text"), "n_chars": F.length(text).cast(docs.schema["n_chars"].dataType if "n_chars" in docs.columns else "long").alias("n_chars")}
    return found.select(*[changed.get(c, F.col(f"row.`{c}`")) for c in docs.columns])


def packing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of all documents in batches of 16 length buckets; null and empty texts have no words and one piece without any."""
    return pack(docs)


STAGES = [
    ("language_id", language_stage),
    ("near_duplicates", near_duplicate_stage),
    ("decontamination", decontamination_stage),
    ("pii", pii_stage),
    ("packing", packing_stage),
]

#: Classifiers, taggers and the choice of boundaries are beyond SQL; tests hold the result against a plain version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, before = table(spark, sf_dir, "documents"), None
    for name, step in STAGES[:-1]:
        docs = stage(step(spark, docs, sf_dir), name)
        if before is not None:
            unstage(before)  # what this stage was made from isn't read again
        before = docs
    return STAGES[-1][1](spark, docs, sf_dir)
