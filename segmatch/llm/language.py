"""Language identification by string kernels.

A text's features are the byte n-grams (n = 1, 2, 3; A-Z as a-z, digits and
ASCII punctuation as spaces) that occur in it, each counted once: the blended
spectrum presence kernel of two texts is the number of n-grams they share, over
the root of the product of their own numbers. Nyström landmarks give each text
a short feature vector, on which one ridge regression for each language is fit;
a batch of texts is scored by two matrix products.

Learning uses at most ``SAMPLE`` distinct labelled rows, chosen by a hash of the
whole row, of which ``LANDMARKS`` are landmarks, as evenly over the languages as
they allow. A product with a landmark takes only the landmarks' n-grams; a text's
own number is that of all its n-grams.

Edge cases: a null text, or one without a letter, is ``und`` with score 0, as is
every text if no labelled text is there to learn from; rows with null labels or
null ids are not learnt from; null and repeated ids keep one result row for each
input row; other columns aren't read.
"""

from __future__ import annotations

from collections.abc import Iterator
from typing import NamedTuple

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .bytekit import Chunk, chunks
from .common import prepare, schema_of, stage, whole_row

SAMPLE = 4000
LANDMARKS = 96
RIDGE = 1e-3
#: Steepness of the scores' softmax.
SHARPNESS = 4.0
UNKNOWN = "und"

#: Symbols: 0 for all that is no letter, 1-26 for a-z, 27-154 for the bytes of non-ASCII characters.
_SYMBOL = np.zeros(256, dtype=np.int32)
_SYMBOL[97:123] = _SYMBOL[65:91] = np.arange(1, 27)
_SYMBOL[128:] = np.arange(27, 155)
_BASE = 155
_CODES = _BASE + _BASE**2 + _BASE**3


def gram_codes(data: np.ndarray) -> list[np.ndarray]:
    """Codes of the 1-, 2- and 3-grams that start at each byte."""
    s = _SYMBOL[data]
    two = s[:-1] * _BASE + s[1:]
    three = two[:-1] * _BASE + s[2:]  # both are empty for shorter data
    return [s, two + _BASE, three + (_BASE + _BASE**2)]


class Model(NamedTuple):
    vocabulary: np.ndarray  # codes of the landmarks' n-grams, sorted
    landmarks: np.ndarray  # landmark x n-gram, presence over the root of the landmark's number
    weights: np.ndarray  # landmark x language
    bias: np.ndarray
    languages: list[str]


def presence(chunk: Chunk, table: np.ndarray, size: int) -> tuple[np.ndarray, np.ndarray]:
    """Row x n-gram presence of the rows of a chunk, and the number of all n-grams of each row.

    ``table`` gives the column of a code, -1 if none.
    """
    rows = len(chunk.offsets) - 1
    out, own = np.zeros((rows, size + 1), dtype=np.float32), np.zeros(rows, np.int64)
    for n, codes in enumerate(gram_codes(chunk.data)):
        columns = table[codes]
        last = np.zeros(_CODES, np.int32)  # the last place of each code so far: a code's last place in a row counts once
        place = np.arange(len(codes), dtype=np.int32)
        for i in range(rows):
            a, b = int(chunk.offsets[i]), int(chunk.offsets[i + 1]) - n
            if b > a:
                out[i, columns[a:b]] = 1
                last[codes[a:b]] = place[a:b]
                own[i] += int((last[codes[a:b]] == place[a:b]).sum())
    return out[:, :size], own


def code_table(vocabulary: np.ndarray) -> np.ndarray:
    table = np.full(_CODES, -1, dtype=np.int32)
    table[vocabulary] = np.arange(len(vocabulary), dtype=np.int32)
    return table


def kernel(chunk: Chunk, table: np.ndarray, landmarks: np.ndarray) -> np.ndarray:
    """Row x landmark kernel values."""
    return kernel_and_known(chunk, table, landmarks)[0]


def kernel_and_known(chunk: Chunk, table: np.ndarray, landmarks: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Kernel values, and for each row the root of the share of its n-grams that some landmark has (1 for a row without any)."""
    p, own = presence(chunk, table, landmarks.shape[1])
    size = np.sqrt(np.maximum(own, 1)).astype(np.float32)
    return (p @ landmarks.T) / size[:, None], np.sqrt(np.maximum(p.sum(axis=1), 1)) / size


def _landmark_matrix(texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
    grams = []
    for text in texts:
        data = np.frombuffer(text.encode(), dtype=np.uint8)
        grams.append(np.unique(np.concatenate(gram_codes(data))))
    vocabulary = np.unique(np.concatenate(grams)) if grams else np.zeros(0, np.int64)
    m = np.zeros((len(texts), len(vocabulary)), dtype=np.float32)
    for i, g in enumerate(grams):
        m[i, np.searchsorted(vocabulary, g)] = 1 / np.sqrt(max(1, len(g)))
    return vocabulary, m


def solve(values: np.ndarray, labels: list[str], square: np.ndarray, ridge: float = RIDGE) -> tuple[np.ndarray, np.ndarray, list[str]]:
    """Weights on kernel values, bias and languages; ``square``: the landmarks' kernel matrix."""
    languages = sorted(set(labels))
    root, vectors = np.linalg.eigh(square)
    keep = root > 1e-6 * root.max()
    nystrom = vectors[:, keep] / np.sqrt(root[keep])
    phi = values @ nystrom
    mean = phi.mean(axis=0)
    y = np.where(np.array(labels)[:, None] == np.array(languages)[None, :], 1.0, -1.0)
    centre = phi - mean
    w = np.linalg.solve(centre.T @ centre + ridge * len(labels) * np.eye(centre.shape[1]), centre.T @ (y - y.mean(axis=0)))
    return nystrom @ w, y.mean(axis=0) - mean @ w, languages


def has_letter(text: str | None) -> bool:
    return text is not None and any(map(str.isalpha, text))


def learn(docs: DataFrame, train: Column, id_col: str, text_col: str, lang_col: str, sample: int = SAMPLE, landmarks: int = LANDMARKS) -> Model | None:
    """Fit on at most ``sample`` rows that meet ``train`` and have a label."""
    spark = docs.sparkSession
    usable = docs.where(train & F.col(lang_col).isNotNull() & F.col(id_col).isNotNull()).select(F.col(id_col).alias("id"), F.col(lang_col).alias("lang"), F.col(text_col).alias("text"))
    usable = usable.select(F.xxhash64("id", "lang", "text").alias("h"), "lang", "text").where(F.col("text").rlike(r"\p{L}"))
    chosen = usable.select("h").orderBy("h").limit(sample).agg(F.max("h")).first()[0]
    if chosen is None:
        return None
    rows = stage(usable.where(F.col("h") <= chosen).dropDuplicates(["h"]), "language-sample")
    by_lang = F.row_number().over(_per_lang())
    n_lang = max(1, rows.select("lang").distinct().count())
    each = max(1, landmarks // n_lang)
    marks = rows.withColumn("r", by_lang).where(F.col("r") <= each).orderBy("r", "lang").limit(landmarks).collect()
    if not marks:
        return None
    vocabulary, matrix = _landmark_matrix([r.text for r in marks])
    sent = spark.sparkContext.broadcast((vocabulary, matrix))

    def evaluate(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codes, lm = sent.value
        table = code_table(codes)
        for batch in batches:
            k = np.concatenate([kernel(c, table, lm) for c in chunks(batch.column("text"))]) if len(batch) else np.zeros((0, len(lm)))
            yield pa.record_batch([batch.column("h"), batch.column("lang"), [x.astype("<f4").tobytes() for x in k]], names=["h", "lang", "k"])

    got = rows.mapInArrow(evaluate, "h long, lang string, k binary").collect()
    got.sort(key=lambda r: (r.h, r.lang))
    values = np.array([np.frombuffer(r.k, dtype="<f4") for r in got], dtype=np.float64)
    weights, bias, languages = solve(values, [r.lang for r in got], (matrix @ matrix.T).astype(np.float64))
    return Model(vocabulary, matrix, weights.astype(np.float32), bias.astype(np.float32), languages)


def _per_lang():
    from pyspark.sql.window import Window

    return Window.partitionBy("lang").orderBy("h")


def identify(docs: DataFrame, train: Column, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", carry: bool = False, **bounds: int) -> DataFrame:
    """(id_col, lang_pred, score) for each row of ``docs``; ``train`` marks the rows that may be learnt from.

    With ``carry``, also ``familiar``, the text's largest kernel value with a landmark if
    only its n-grams that some landmark has are counted, which means the same however many
    languages are learnt, and the whole input row as the struct ``row``.
    """
    spark = docs.sparkSession
    prepare(spark)
    sent = spark.sparkContext.broadcast(learn(docs, train, id_col, text_col, lang_col, **bounds))

    def predict(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = sent.value
        table = None if model is None else code_table(model.vocabulary)
        for batch in batches:
            texts = batch.column("text")
            label, score = np.full(len(batch), UNKNOWN, dtype=object), np.zeros(len(batch))
            familiar = np.zeros(len(batch))
            if model is not None:
                for chunk in chunks(texts, 1 << 18):
                    k, share = kernel_and_known(chunk, table, model.landmarks)
                    f = k @ model.weights + model.bias
                    e = np.exp(SHARPNESS * (f - f.max(axis=1, keepdims=True)))
                    at = slice(chunk.first, chunk.first + len(f))
                    label[at] = np.array(model.languages, dtype=object)[f.argmax(axis=1)]
                    score[at] = 1 / e.sum(axis=1)
                    familiar[at] = k.max(axis=1) / share
                for i, text in enumerate(texts):
                    if not has_letter(text.as_py()):
                        label[i], score[i], familiar[i] = UNKNOWN, 0.0, 0.0
            columns = [batch.column("id"), pa.array(label, pa.string()), pa.array(score, pa.float64())]
            yield pa.record_batch([*columns, *([pa.array(familiar, pa.float64()), batch.column("row")] if carry else [])], names=["id", "lang_pred", "score", *(["familiar", "row"] * carry)])

    rows = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text"), *([whole_row(docs)] * carry))
    return rows.mapInArrow(predict, schema_of("id long, lang_pred string, score double" + ", familiar double" * carry, docs if carry else None)).withColumnRenamed("id", id_col)
