"""Exact top-k inner products by an impact-ordered, score-at-a-time index.

Vectors become integers, floor(256 x). The index of a block of vectors keeps for
each dimension the vectors by quantised value, cut into *posting segments* of
one level each. For a query, a segment's impact is the most that its level can
add to a score, less the least that its dimension can add, so impacts are not
negative. Segments are processed by descending impact over all dimensions:

* an accumulator for each vector sums the impacts processed so far;
* what is unprocessed adds at most ``rest`` to any vector, the sum over
  dimensions of the largest impact left, and a level's values differ from its
  impact by at most ``slack`` in sum;
* so a vector whose accumulator plus ``rest`` is below the k-th largest
  accumulator less ``slack`` is proven not to be a member.

Work on a block stops when few vectors are left (or no segment is), and all
vectors that may still be members are scored exactly.

Queries and vectors meet in a grid of query blocks and vector blocks, each cell
in a task of its own; each cell gives at most k rows a query.

Edge cases: vectors that are null, have a null id, or hold null or non-finite
components take no part; shorter vectors count as padded with zeros; rows that
repeat an id are rows of their own, but none with the query's id is its result;
other columns aren't read.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import prepare, stage

BLOCK_ROWS = 1 << 14
QUERY_ROWS = 1 << 10
LEVELS = 16
ROUNDS = 12


class ImpactIndex:
    """Posting segments of a block: ``ids`` (n) and integer ``vectors`` (n x d)."""

    def __init__(self, ids: np.ndarray, vectors: np.ndarray, levels: int = LEVELS):
        self.ids, self.vectors = ids, vectors.astype(np.int64)
        n, d = vectors.shape
        low, high = self.vectors.min(axis=0), self.vectors.max(axis=0)
        self.step = (high - low) // levels + 1
        level = ((self.vectors - low) // self.step).astype(np.int16)
        order = np.argsort(level, axis=0, kind="stable")
        self.postings = np.ascontiguousarray(order.T).ravel().astype(np.int32)
        ranked = np.take_along_axis(level, order, axis=0)
        starts, dims, least = [], [], []
        for j in range(d):
            cut = np.flatnonzero(np.diff(ranked[:, j])) + 1
            first = np.concatenate([[0], cut])
            starts.append(first + j * n)
            dims.append(np.full(len(first), j))
            least.append(low[j] + ranked[first, j].astype(np.int64) * self.step[j])
        self.start = np.concatenate(starts)
        self.end = np.append(self.start[1:], n * d)
        self.dim = np.concatenate(dims)
        self.least = np.concatenate(least)
        self.most = self.least + self.step[self.dim] - 1

    def search(self, query: np.ndarray, own: int, k: int) -> tuple[np.ndarray, np.ndarray]:
        """Ids and scores of the k best vectors, ties to smaller ids, without those of id ``own``."""
        n = len(self.ids)
        q = query.astype(np.int64)
        best = np.maximum(q[self.dim] * self.least, q[self.dim] * self.most)
        floor = np.full(len(q), np.iinfo(np.int64).max)
        np.minimum.at(floor, self.dim, best)
        impact = best - floor[self.dim]
        slack = int((np.abs(q) * (self.step - 1)).sum())
        order = np.argsort(-impact, kind="stable")
        size = (self.end - self.start)[order]
        done = np.cumsum(size)
        mine = self.ids == own
        total = np.zeros(n)
        at, possible = 0, np.flatnonzero(~mine)
        left = impact.copy()
        for r in range(1, ROUNDS + 1):
            upto = int(np.searchsorted(done, done[-1] * r / ROUNDS)) + 1 if r < ROUNDS else len(order)
            segments = order[at:upto]
            if segments.size:
                span = size[at:upto]
                where = np.arange(int(span.sum())) + np.repeat(self.start[segments] - np.cumsum(span) + span, span)
                total += np.bincount(self.postings[where], weights=np.repeat(impact[segments], span), minlength=n)
                left[segments] = 0
                at = upto
            rest = np.zeros(len(q))
            np.maximum.at(rest, self.dim, left)
            have = total[possible]
            if len(have) <= k:
                break
            bar = np.partition(have, len(have) - k)[len(have) - k] - slack
            possible = possible[have + rest.sum() >= bar]
            if len(possible) <= max(4 * k, n // 64):
                break
        score = self.vectors[possible] @ q
        by = np.lexsort((self.ids[possible], -score))[:k]
        return self.ids[possible][by], score[by]


def _pack(size: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids: list[int] = []
        rows: list[list[int]] = []
        for batch in batches:
            ids += batch.column("id").to_pylist()
            rows += batch.column("v").to_pylist()
            while len(ids) >= size:
                yield _block(ids[:size], rows[:size])
                ids, rows = ids[size:], rows[size:]
        if ids:
            yield _block(ids, rows)

    return run


def _block(ids: list[int], rows: list[list[int]]) -> pa.RecordBatch:
    d = max(map(len, rows))
    m = np.zeros((len(rows), max(1, d)), dtype="<i8")
    for i, row in enumerate(rows):
        m[i, : len(row)] = row
    return pa.record_batch([[np.array(ids, dtype="<i8").tobytes()], [m.tobytes()], pa.array([m.shape[1]], pa.int32())], names=["ids", "m", "d"])


def _read(row: dict) -> tuple[np.ndarray, np.ndarray]:
    ids = np.frombuffer(row["ids"], dtype="<i8")
    return ids, np.frombuffer(row["m"], dtype="<i8").reshape(len(ids), row["d"])


_PACKED = "ids binary, m binary, d int"


def _cell(k: int):
    schema = pa.schema([("query", pa.int64()), ("query_id", pa.int64()), ("vec_id", pa.int64()), ("score", pa.int64())])

    def run(table: pa.Table) -> pa.Table:
        out: list[list[int]] = [[], [], [], []]
        for row in table.to_pylist():
            ids, vectors = _read(row)
            queries, wanted = _read({c: row[f"q{c}"] for c in ("ids", "m", "d")})
            d = max(vectors.shape[1], wanted.shape[1])
            vectors, wanted = (np.pad(x, ((0, 0), (0, d - x.shape[1]))) for x in (vectors, wanted))
            index = ImpactIndex(ids, vectors)
            for at, (own, q) in enumerate(zip(queries.tolist(), wanted, strict=True)):
                found, scores = index.search(q, own, k)
                out[0] += [row["qb"] * QUERY_ROWS + at] * len(found)
                out[1] += [own] * len(found)
                out[2] += found.tolist()
                out[3] += scores.tolist()
        return pa.table(out, schema=schema)

    return run


def top_k(vectors: DataFrame, is_query, id_col: str = "vec_id", vec_col: str = "embedding", k: int = 5, scale: int = 256) -> DataFrame:
    """(query_id, rank, vec_id, score): the k best rows for each row that meets the condition ``is_query``."""
    spark = vectors.sparkSession
    prepare(spark)
    finite = F.forall(F.col(vec_col), lambda x: x.isNotNull() & ~F.isnan(x.cast("double")) & (F.abs(x.cast("double")) < float("inf")))
    rows = vectors.where(F.col(vec_col).isNotNull() & F.col(id_col).isNotNull()).where(finite).select(F.col(id_col).cast("long").alias("id"), F.transform(F.col(vec_col), lambda x: F.floor(x.cast("double") * scale).cast("long")).alias("v"), is_query.alias("q"))
    rows = stage(rows, "vectors")
    number = F.monotonically_increasing_id()
    blocks = stage(rows.select("id", "v").mapInArrow(_pack(BLOCK_ROWS), _PACKED).withColumn("cb", number), "blocks")
    queries = stage(rows.where("q").select("id", "v").mapInArrow(_pack(QUERY_ROWS), _PACKED).withColumn("qb", number), "queries")
    # the grid is of block numbers only, one for each 2**14 vectors or 2**10 queries; payloads are joined to its cells
    numbered = queries.select("qb", (F.row_number().over(Window.orderBy("qb")) - 1).alias("qn"))
    n = numbered.count()
    grid = blocks.select("cb").withColumn("qn", F.explode(F.sequence(F.lit(0), F.lit(max(0, n - 1))))).join(numbered, "qn").drop("qn")
    cells = grid.join(queries.select("qb", *[F.col(c).alias(f"q{c}") for c in ("ids", "m", "d")]), "qb").join(blocks, "cb")
    found = cells.groupBy("qb", "cb").applyInArrow(_cell(k), "query long, query_id long, vec_id long, score long")
    rank = F.row_number().over(Window.partitionBy("query").orderBy(F.desc("score"), "vec_id"))
    return found.withColumn("rank", rank).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")
