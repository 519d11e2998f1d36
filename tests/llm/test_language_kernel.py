"""The language kernel, its sample and its regression against plain versions."""

import random

import numpy as np
import pyarrow as pa
from pyspark.sql import functions as F

from segmatch.llm import language
from segmatch.llm.bytekit import chunks


def grams(text):
    """The 1-, 2- and 3-grams of a text's bytes, letters in lower case, all that is no letter alike."""
    data = ["" if b < 128 and not chr(b).isalpha() else chr(b).lower() if b < 128 else f"<{b}>" for b in text.encode()]
    return {tuple(data[i : i + n]) for n in (1, 2, 3) for i in range(len(data) - n + 1)}


def plain_kernel(a, b):
    x, y = grams(a), grams(b)
    return len(x & y) / np.sqrt(max(1, len(x)) * max(1, len(y)))


def test_kernel_values_are_as_stated():
    rng = random.Random(3)
    texts = ["".join(rng.choice("abcdeéß .7\n") for _ in range(rng.randrange(60))) for _ in range(40)] + ["a", "ab", "", "one two", "Ünï 日本"]
    marks = texts[:7] + ["the quick brown fox"]
    vocabulary, matrix = language._landmark_matrix(marks)
    table = language.code_table(vocabulary)
    got = np.concatenate([language.kernel(c, table, matrix) for c in chunks(pa.array(texts))])
    want = np.array([[plain_kernel(t, m) for m in marks] for t in texts])
    assert np.allclose(got, want, atol=1e-5)
    # a landmark's own row is the square matrix that the Nyström map is made of
    assert np.allclose(got[:7], (matrix @ matrix.T)[:7], atol=1e-5)


def test_ridge_against_plain_solution():
    rng = np.random.default_rng(2)
    marks = rng.random((6, 9))
    square = marks @ marks.T
    values = rng.random((30, 9)) @ marks.T
    labels = [str(int(x)) for x in rng.integers(0, 3, 30)]
    weights, bias, languages = language.solve(values, labels, square, ridge=0.01)
    root, vectors = np.linalg.eigh(square)
    phi = values @ (vectors / np.sqrt(root))
    for k, lang in enumerate(languages):
        y = np.where(np.array(labels) == lang, 1.0, -1.0)
        # ridge with a free constant: an augmented least squares problem
        a = np.vstack([np.hstack([phi, np.ones((30, 1))]), np.hstack([np.sqrt(0.01 * 30) * np.eye(6), np.zeros((6, 1))])])
        w = np.linalg.lstsq(a, np.concatenate([y, np.zeros(6)]), rcond=None)[0]
        assert np.allclose(values @ weights[:, k] + bias[k], phi @ w[:6] + w[6], atol=1e-6)


def test_sample_is_bounded_by_rows(spark):
    rows = [(1, "en", f"word number {i} of them") for i in range(300)] + [(2, "de", "ein wort und noch eins")] * 50
    docs = spark.createDataFrame(rows, "doc_id long, lang string, text string")
    seen = []
    real = language.solve
    language.solve = lambda values, labels, *a, **k: seen.append(len(labels)) or real(values, labels, *a, **k)
    try:
        found = language.identify(docs, F.lit(True), sample=40, landmarks=8).collect()
    finally:
        language.solve = real
    assert len(found) == 350 and seen[0] <= 40
