"""The registered queries of this subpackage, and SQL for those that SQL can express."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import crc_mod, table


def op1_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Quality of each document, learnt outside the held-out third."""
    from .quality import score_quality

    found = score_quality(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"), crc_mod("doc_id", 3) != 1)
    return found.select("doc_id", F.coalesce(crc_mod("doc_id", 3) == 1, F.lit(False)).alias("held_out"), "score", "predicted")


def op2_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Personal data in all documents."""
    from .pii import find_pii

    return find_pii(table(spark, sf_dir, "documents")).drop("redacted")


def op3_length_buckets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Batches of all documents in 16 length buckets of least padding."""
    from .packing import pack

    return pack(table(spark, sf_dir, "documents"))


def op4_impact_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The 5 best inner products of each vector whose id is divisible by 50."""
    from .topk import top_k

    return top_k(table(spark, sf_dir, "embeddings"), F.col("vec_id") % 50 == 0)


def op5_differencing_shards(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents in 24 shards of nearly equal bytes."""
    from .sharding import shard_rows

    return shard_rows(table(spark, sf_dir, "documents"))


def op6_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Bytes of each document left without 50-byte strings of earlier documents."""
    from .suffixes import remove_repeats

    return remove_repeats(table(spark, sf_dir, "documents")).drop("kept")


def op7_ngram_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Components of documents whose 3-word shingle sets are 90 per cent alike."""
    from .ngram_join import similar_groups

    return similar_groups(table(spark, sf_dir, "documents"), width=3, similarity=(90, 100))


def op8_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Words of each document inside 10-word windows of the benchmark."""
    from .decontaminate import find_items

    return find_items(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark")).drop("items")


def op9_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Language of each document, learnt outside the held-out quarter."""
    from .language import identify

    docs = table(spark, sf_dir, "documents")
    found = identify(docs, crc_mod("doc_id", 4) != 2)
    return found.select("doc_id", F.coalesce(crc_mod("doc_id", 4) == 2, F.lit(False)).alias("held_out"), "lang_pred", "score")


def op10_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Tokens of every document under the word-level vocabulary file."""
    from segmatch import _tokenizer_assets

    from .token_counts import count_tokens

    return count_tokens(table(spark, sf_dir, "documents"), _tokenizer_assets.path("word_bpe_49k.json"))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_quality_classifier": op1_quality_classifier,
    "op2_pii": op2_pii,
    "op3_length_buckets": op3_length_buckets,
    "op4_impact_topk": op4_impact_topk,
    "op5_differencing_shards": op5_differencing_shards,
    "op6_suffix_dedup": op6_suffix_dedup,
    "op7_ngram_join": op7_ngram_join,
    "op8_decontaminate": op8_decontaminate,
    "op9_language_id": op9_language_id,
    "op10_token_counts": op10_token_counts,
}

ORACLE_SQL: dict[str, str] = {
    "op4_impact_topk": """
        WITH v AS (
            SELECT vec_id, [floor(256 * CAST(x AS DOUBLE)) FOR x IN embedding] AS e
            FROM embeddings
            WHERE vec_id IS NOT NULL AND embedding IS NOT NULL
              AND len([x FOR x IN embedding IF x IS NULL OR NOT isfinite(x)]) = 0
        ), s AS (
            SELECT q.vec_id AS query_id, v.vec_id, CAST(list_inner_product(q.e, v.e) AS BIGINT) AS score
            FROM v AS q JOIN v ON q.vec_id <> v.vec_id
            WHERE q.vec_id % 50 = 0
        ), r AS (
            SELECT query_id, vec_id, score,
                   CAST(row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS INTEGER) AS "rank"
            FROM s
        )
        SELECT query_id, "rank", vec_id, score FROM r WHERE "rank" <= 5
    """,
    "op6_suffix_dedup": """
        WITH d AS (
            SELECT doc_id, hex(encode(coalesce(text, ''))) AS h, octet_length(encode(coalesce(text, ''))) AS n FROM documents
        ), w AS (
            SELECT doc_id, i, substr(h, 2 * i + 1, 100) AS s
            FROM (SELECT doc_id, h, unnest(range(0, n - 49)) AS i FROM d WHERE n >= 50)
        ), e AS (
            SELECT s, min(doc_id) AS m FROM w GROUP BY s
        ), r AS (
            SELECT w.doc_id, w.i FROM w JOIN e ON w.s = e.s AND e.m < w.doc_id
        ), f AS (
            SELECT doc_id, i, CASE WHEN i - lag(i) OVER (PARTITION BY doc_id ORDER BY i) <= 50 THEN 0 ELSE 1 END AS fresh FROM r
        ), g AS (
            SELECT doc_id, i, sum(fresh) OVER (PARTITION BY doc_id ORDER BY i) AS run FROM f
        ), runs AS (
            SELECT doc_id, run, min(i) AS a, max(i) + 50 AS b FROM g GROUP BY doc_id, run
        ), gaps AS (
            SELECT doc_id, a, b, coalesce(lag(b) OVER (PARTITION BY doc_id ORDER BY a), 0) AS upto FROM runs
        ), k AS (
            SELECT d.doc_id, sum(b - a) AS n_removed, count(*) AS n_spans, max(b) AS last,
                   string_agg(substr(h, CAST(2 * upto + 1 AS BIGINT), CAST(2 * (a - upto) AS BIGINT)), '' ORDER BY a) AS kept
            FROM gaps JOIN d ON d.doc_id = gaps.doc_id GROUP BY d.doc_id
        )
        SELECT d.doc_id, CAST(n AS BIGINT) AS n_bytes, CAST(coalesce(n_removed, 0) AS BIGINT) AS n_removed,
               coalesce(n_spans, 0) AS n_spans,
               sha256(unhex(coalesce(kept || substr(h, CAST(2 * last + 1 AS BIGINT)), h))) AS kept_sha256
        FROM d LEFT JOIN k ON k.doc_id = d.doc_id
    """,
    "op8_decontaminate": """
        WITH d AS (
            SELECT row_number() OVER () AS uid, doc_id,
                   regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'),
                                      '[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+') AS w
            FROM documents
        ), b AS (
            SELECT item_id,
                   regexp_extract_all(translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'),
                                      '[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+') AS w
            FROM benchmark WHERE item_id IS NOT NULL AND text IS NOT NULL
        ), p AS (
            SELECT DISTINCT CAST(item_id AS VARCHAR) AS item, k, array_to_string(w[i:i + k - 1], ' ') AS s
            FROM (SELECT item_id, w, least(len(w), 10) AS k, unnest(range(1, len(w) - least(len(w), 10) + 2)) AS i
                  FROM b WHERE len(w) > 0)
        ), dw AS (
            SELECT uid, k, i, array_to_string(w[i:i + k - 1], ' ') AS s
            FROM (SELECT uid, w, k, unnest(range(1, len(w) - k + 2)) AS i
                  FROM d JOIN (SELECT DISTINCT k FROM p) ON len(w) >= k)
        ), m AS (
            SELECT uid, dw.k, i, item FROM dw JOIN p ON dw.k = p.k AND dw.s = p.s
        ), hits AS (
            SELECT uid, count(DISTINCT i + o) AS n_hit
            FROM (SELECT uid, i, unnest(range(0, k)) AS o FROM m) GROUP BY uid
        ), its AS (
            SELECT uid, count(*) AS n_items, string_agg(item, ',' ORDER BY item) AS items
            FROM (SELECT DISTINCT uid, item FROM m) GROUP BY uid
        )
        SELECT doc_id, CAST(len(w) AS BIGINT) AS n_words, coalesce(n_hit, 0) AS n_hit, coalesce(n_items, 0) AS n_items,
               sha256(coalesce(items, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
        FROM d LEFT JOIN hits USING (uid) LEFT JOIN its USING (uid)
    """,
}
