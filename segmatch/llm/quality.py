"""Quality scores: random Fourier features, ridge regression and isotonic calibration.

1. Each whole text becomes a vector of statistics (shares of character classes,
   word and line repetition, lengths, byte entropy).
2. Random Fourier features of these vectors approximate a Gaussian kernel; each
   partition of the training rows sums its part of the normal equations, and the
   sums of the partitions are added on the driver (one fixed-size matrix each,
   at most ``PARTITIONS`` of them) and solved with a ridge.
3. The ridge scores of the training rows are counted in ``BINS`` bins, and
   pooling adjacent violators makes them a monotone map to the share of label 1.

Training rows are labelled rows that may be learnt from, at most ``SAMPLE`` of
them, chosen by a hash. Several labels of one id count as their mean, 1 from a
half on.

Edge cases: a null text counts as empty; null labels and labels of null ids are
not learnt from; without any training row, or with one class only, all scores
are 0.5, or that class; null and repeated ids keep one result row for each input
row; other columns aren't read.
"""

from __future__ import annotations

from collections.abc import Iterator
from typing import NamedTuple

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .bytekit import Chunk, chunks, span_hashes, word_spans
from .common import prepare, stage

SAMPLE = 50_000
PARTITIONS = 8
FEATURES = 256
BINS = 4096
RIDGE = 1e-4
WIDTH = 1.0  # of the kernel, in units of the root of the number of statistics
SEED = 17

_NEWLINE = np.zeros(256, dtype=bool)
_NEWLINE[10] = True


def _class_matrix() -> np.ndarray:
    m = np.zeros((256, 7))
    m[65:91, 0] = 1  # upper
    m[97:123, 1] = 1  # lower
    m[48:58, 2] = 1  # digits
    m[[32, *range(9, 14)], 3] = 1  # white space
    m[10, 4] = 1
    m[128:, 5] = 1
    m[[c for c in range(33, 127) if not chr(c).isalnum() and chr(c) not in ".,;:'\"?!-"], 6] = 1  # symbols
    return m


_CLASSES = _class_matrix()
STATISTICS = ("bytes", "words", "word_bytes", "upper", "digit", "space", "newline", "non_ascii", "symbol", "punctuation", "entropy", "distinct_words", "distinct_pairs", "top_word", "repeats", "distinct_lines", "line_bytes", "upper_words")


def statistics(chunk: Chunk) -> np.ndarray:
    """Row x statistic."""
    n = len(chunk.offsets) - 1
    size = np.diff(chunk.offsets)
    row = np.repeat(np.arange(n), size)
    hist = np.bincount(row * 256 + chunk.data, minlength=n * 256).reshape(n, 256).astype(float)
    total = np.maximum(size, 1)[:, None]
    share = hist @ _CLASSES / total
    p = hist / total
    entropy = -(p * np.log(np.where(p > 0, p, 1))).sum(axis=1)
    starts, ends, first = word_spans(chunk)
    words = span_hashes(chunk, starts, ends)
    capital = np.concatenate([[0], np.cumsum((chunk.data[starts] - 65) < 26)]) if len(starts) else np.zeros(1)
    pairs = words[:-1] * np.uint64(3) + words[1:] if len(words) > 1 else words[:0]
    same = np.concatenate([[0], np.cumsum(words[1:] == words[:-1])]) if len(words) else np.zeros(1)
    l_starts, l_ends, l_first = word_spans(chunk, _NEWLINE)
    lines = span_hashes(chunk, l_starts, l_ends)
    out = np.zeros((n, len(STATISTICS)))
    word_bytes = np.concatenate([[0], np.cumsum(ends - starts)])
    for i in range(n):
        a, b = int(first[i]), int(first[i + 1])
        w = b - a
        if w:
            _, count = np.unique(words[a:b], return_counts=True)
            own = np.unique(lines[l_first[i] : l_first[i + 1]])
            n_lines = int(l_first[i + 1] - l_first[i])
            out[i, [2, 11, 12, 13, 14, 15, 16, 17]] = (
                (word_bytes[b] - word_bytes[a]) / w,
                len(count) / w,
                len(np.unique(pairs[a : b - 1])) / (w - 1) if w > 1 else 1.0,
                count.max() / w,
                (same[b - 1] - same[a]) / (w - 1) if w > 1 else 0.0,
                len(own) / n_lines,
                np.log1p(size[i] / n_lines),
                (capital[b] - capital[a]) / w,
            )
            out[i, 1] = np.log1p(w)
    out[:, 0] = np.log1p(size)
    out[:, 3:9] = share[:, [0, 2, 3, 4, 5, 6]]
    out[:, 9] = 1 - share[:, [0, 1, 2, 3, 5, 6]].sum(axis=1)
    out[:, 10] = entropy
    return out


class Model(NamedTuple):
    mean: np.ndarray
    scale: np.ndarray
    project: np.ndarray
    phase: np.ndarray
    weights: np.ndarray
    edges: np.ndarray  # of the calibration: raw scores and their shares
    values: np.ndarray

    def features(self, x: np.ndarray) -> np.ndarray:
        z = np.clip((x - self.mean) / self.scale, -5, 5)
        f = np.cos(z @ self.project + self.phase) * np.sqrt(2 / self.project.shape[1])
        return np.concatenate([f, np.ones((len(x), 1))], axis=1)

    def score(self, x: np.ndarray) -> np.ndarray:
        return np.clip(np.interp(self.features(x) @ self.weights, self.edges, self.values), 0, 1)


def pool_violators(total: np.ndarray, ones: np.ndarray) -> np.ndarray:
    """Monotone fit of the shares ``ones / total`` of ordered bins, all with a count."""
    blocks: list[list[float]] = []
    for n, y in zip(total.tolist(), ones.tolist(), strict=True):
        blocks.append([n, y, 1])
        while len(blocks) > 1 and blocks[-2][1] * blocks[-1][0] >= blocks[-1][1] * blocks[-2][0]:
            n2, y2, k2 = blocks.pop()
            blocks[-1] = [blocks[-1][0] + n2, blocks[-1][1] + y2, blocks[-1][2] + k2]
    return np.concatenate([np.full(int(k), y / n) for n, y, k in blocks]) if blocks else np.zeros(0)


def _matrix(batch: pa.RecordBatch) -> np.ndarray:
    return np.frombuffer(b"".join(batch.column("x").to_pylist()), dtype="<f8").reshape(-1, len(STATISTICS))


def _sums(values: np.ndarray) -> bytes:
    return values.astype("<f8").tobytes()


def learn(rows: DataFrame) -> Model | None:
    """Fit on all of ``rows`` (x binary, y int), a staged and bounded table."""
    d = len(STATISTICS)
    spark = rows.sparkSession

    def summed(f) -> np.ndarray | None:
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            total = None
            for batch in batches:
                if len(batch):
                    part = f(_matrix(batch), np.array(batch.column("y").to_pylist(), dtype=float))
                    total = part if total is None else total + part
            if total is not None:
                yield pa.record_batch([[_sums(total)]], names=["s"])

        got = [np.frombuffer(r.s, dtype="<f8") for r in rows.mapInArrow(run, "s binary").collect()]
        return sum(got) if got else None

    moments = summed(lambda x, y: np.concatenate([[len(x), y.sum()], x.sum(axis=0), (x * x).sum(axis=0)]))
    if moments is None:
        return None
    n = moments[0]
    mean = moments[2 : 2 + d] / n
    scale = np.sqrt(np.maximum(moments[2 + d :] / n - mean**2, 1e-8))
    rng = np.random.default_rng(SEED)
    project = rng.normal(size=(d, FEATURES)) / (WIDTH * np.sqrt(d))
    blank = Model(mean, scale, project, rng.uniform(0, 2 * np.pi, FEATURES), np.zeros(FEATURES + 1), np.zeros(1), np.zeros(1))
    base = spark.sparkContext.broadcast(blank)

    def normal(x: np.ndarray, y: np.ndarray) -> np.ndarray:
        f = base.value.features(x)
        return np.concatenate([(f.T @ f).ravel(), f.T @ y])

    sums = summed(normal)
    m = FEATURES + 1
    weights = np.linalg.solve(sums[: m * m].reshape(m, m) + RIDGE * n * np.eye(m), sums[m * m :])
    fitted = spark.sparkContext.broadcast(blank._replace(weights=weights))

    def counted(x: np.ndarray, y: np.ndarray) -> np.ndarray:
        raw = fitted.value.features(x) @ fitted.value.weights
        at = np.clip(((raw + 1) / 3 * BINS).astype(int), 0, BINS - 1)
        return np.concatenate([np.bincount(at, minlength=BINS), np.bincount(at, weights=y, minlength=BINS)])

    bins = summed(counted).reshape(2, BINS)
    used = bins[0] > 0
    values = pool_violators(bins[0][used], bins[1][used])
    edges = (np.flatnonzero(used) + 0.5) / BINS * 3 - 1
    return blank._replace(weights=weights, edges=edges, values=values)


def score_quality(docs: DataFrame, labels: DataFrame, train: Column, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality", sample: int = SAMPLE) -> DataFrame:
    """(id_col, score, predicted) for each row of ``docs``; ``train``, on ``id_col``, marks ids that may be learnt from."""
    spark = docs.sparkSession
    prepare(spark)

    def measure(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            x = [_sums(row) for chunk in chunks(batch.column("text")) for row in statistics(chunk)]
            yield pa.record_batch([batch.column("id"), x], names=["id", "x"])

    stats = stage(docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text")).mapInArrow(measure, "id long, x binary"), "statistics")
    known = labels.where(F.col(id_col).isNotNull() & F.col(label_col).isNotNull() & train).groupBy(F.col(id_col).cast("long").alias("id")).agg((F.avg(F.col(label_col)) >= 0.5).cast("int").alias("y"))
    rows = stats.join(known, "id").orderBy(F.xxhash64("id"), "id").limit(sample).select("x", "y")
    # a limit leaves one partition; the sums are taken over several
    sent = spark.sparkContext.broadcast(learn(stage(rows.repartition(PARTITIONS), "labelled")))

    def score(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = sent.value
        for batch in batches:
            s = np.full(len(batch), 0.5) if model is None else model.score(_matrix(batch))
            yield pa.record_batch([batch.column("id"), s, (s >= 0.5).astype(np.int32)], names=["id", "score", "predicted"])

    return stats.mapInArrow(score, "id long, score double, predicted int").withColumnRenamed("id", id_col)
