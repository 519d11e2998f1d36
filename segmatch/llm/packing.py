"""Batches of texts of similar length, with bucket boundaries of least padding.

1. Texts longer than ``max_len`` words are cut into pieces of that length (the
   last may be shorter), so no word is lost.
2. The global histogram of piece lengths (at most ``max_len + 1`` rows, whatever
   the corpus) goes to the driver, where a dynamic programme chooses ``buckets``
   boundaries among the occurring lengths such that padding every piece up to
   its bucket's boundary adds the fewest tokens.
3. Inside a bucket, consecutive pieces fill batches of ``budget`` padded tokens.

Edge cases: null and empty texts and texts without words are pieces of length 0
in the first bucket; null and repeated ids keep their rows; an empty table gives
an empty result; other columns aren't read.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import gapless_rank, prepare, stage

MAX_LEN = 2048
BUCKETS = 16
BUDGET = 1 << 15


def choose_boundaries(lengths: list[int], counts: list[int], buckets: int) -> tuple[list[int], int]:
    """Boundaries (each an occurring length, the last the largest) of least total padding, and that padding."""
    if not lengths:
        return [], 0
    by = np.argsort(lengths)
    size = np.asarray(lengths, dtype=np.int64)[by]
    n = np.concatenate([[0], np.cumsum(np.asarray(counts, dtype=np.int64)[by])])
    s = np.concatenate([[0], np.cumsum(size * np.asarray(counts, dtype=np.int64)[by])])
    m = len(size)
    best = size * n[1:] - s[1:]  # one bucket for the j+1 shortest lengths
    back: list[np.ndarray] = []
    for _ in range(1, min(buckets, m)):
        new, prev = best.copy(), np.full(m, -1)
        for j in range(1, m):
            cost = best[:j] + size[j] * (n[j + 1] - n[1 : j + 1]) - (s[j + 1] - s[1 : j + 1])
            i = int(np.argmin(cost))
            if cost[i] < new[j]:
                new[j], prev[j] = cost[i], i
        best = new
        back.append(prev)
    cuts, j = [m - 1], m - 1
    for prev in reversed(back):
        if prev[j] >= 0:
            j = int(prev[j])
            cuts.append(j)
    return [int(size[i]) for i in reversed(cuts)], int(best[m - 1])


def word_count(text: Column) -> Column:
    return F.regexp_count(F.coalesce(text, F.lit("")), F.lit(r"\S+"))


def pack(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", length: Column | None = None, max_len: int = MAX_LEN, buckets: int = BUCKETS, budget: int = BUDGET) -> DataFrame:
    """(id_col, piece, first_token, n_tokens, bucket, bucket_len, batch, slot) for each piece.

    ``length``: the number of tokens of a row; its words if not given.
    """
    prepare(docs.sparkSession)
    tokens = (word_count(F.col(text_col)) if length is None else length).cast("long")
    rows = docs.select(F.col(id_col).cast("long").alias("id"), tokens.alias("total"))
    pieces = rows.withColumn("piece", F.explode(F.sequence(F.lit(0), F.greatest(F.lit(0), F.ceil(F.col("total") / max_len).cast("int") - 1))))
    first = F.col("piece").cast("long") * max_len
    pieces = stage(pieces.select("id", "piece", first.alias("first_token"), F.least(F.col("total") - first, F.lit(max_len)).alias("n_tokens")), "pieces")
    histogram = pieces.groupBy("n_tokens").count().collect()
    bounds, _ = choose_boundaries([r.n_tokens for r in histogram], [r["count"] for r in histogram], buckets)
    if not bounds:
        bounds = [max_len]
    ends = F.array(*[F.lit(b).cast("long") for b in bounds])
    bucket = F.size(F.filter(ends, lambda b: b < F.col("n_tokens")))
    placed = pieces.withColumn("bucket", bucket).withColumn("bucket_len", F.element_at(ends, F.col("bucket") + 1))
    ranked = gapless_rank(placed, "bucket", ["id", "piece"], "_rank")
    room = F.greatest(F.lit(1), F.floor(F.lit(budget) / F.greatest(F.col("bucket_len"), F.lit(1))))
    return ranked.select(F.col("id").alias(id_col), "piece", "first_token", "n_tokens", "bucket", "bucket_len", F.floor(F.col("_rank") / room).alias("batch"), (F.col("_rank") % room).alias("slot"))
