"""Quality and sharding against plain versions, and pipeline stages on very long texts."""

import random
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

import corpus_pipeline as cp
from segmatch.llm import quality, sharding
from segmatch.llm.common import stage


def plain_isotonic(shares, weights):
    """Monotone least squares by trying all blocks: the largest share of means that end here, of the least that begin."""
    n = len(shares)

    def mean(a, b):
        return np.average(shares[a : b + 1], weights=weights[a : b + 1])

    return [max(min(mean(a, b) for b in range(i, n)) for a in range(i + 1)) for i in range(n)]


def test_isotonic_fit():
    rng = np.random.default_rng(4)
    for n in (1, 2, 7, 15):
        total = rng.integers(1, 6, n).astype(float)
        ones = np.floor(total * rng.random(n))
        assert quality.pool_violators(total, ones) == pytest.approx(plain_isotonic(ones / total, total))


def test_quality_model_against_one_matrix(spark):
    """The sums of the partitions give the ridge of all rows at once, and the calibration that of all raw scores."""
    rng = np.random.default_rng(9)
    x = rng.normal(size=(300, len(quality.STATISTICS))) * rng.random(len(quality.STATISTICS)) * 4 + 1
    y = (x[:, 0] + x[:, 3] + rng.normal(size=300) > 2).astype(int)
    rows = spark.createDataFrame([(bytearray(quality._sums(a)), int(b)) for a, b in zip(x, y, strict=True)], "x binary, y int").repartition(5)
    got = quality.learn(stage(rows, "plain"))
    mean, scale = x.mean(axis=0), x.std(axis=0)
    draw = np.random.default_rng(quality.SEED)
    project = draw.normal(size=(x.shape[1], quality.FEATURES)) / (quality.WIDTH * np.sqrt(x.shape[1]))
    phase = draw.uniform(0, 2 * np.pi, quality.FEATURES)
    f = np.hstack([np.sqrt(2 / quality.FEATURES) * np.cos(np.clip((x - mean) / scale, -5, 5) @ project + phase), np.ones((300, 1))])
    weights = np.linalg.solve(f.T @ f + quality.RIDGE * 300 * np.eye(quality.FEATURES + 1), f.T @ y)
    assert np.allclose(got.mean, mean) and np.allclose(got.scale, scale)
    assert np.allclose(f @ got.weights, f @ weights, atol=1e-6)
    raw = f @ weights
    bins = np.clip(((raw + 1) / 3 * quality.BINS).astype(int), 0, quality.BINS - 1)
    used = sorted(set(bins.tolist()))
    shares = plain_isotonic(np.array([y[bins == b].mean() for b in used]), np.array([(bins == b).sum() for b in used], float))
    assert np.allclose(got.values, shares, atol=1e-6)
    # the random features approximate a Gaussian kernel of the scaled statistics
    z = np.clip((x - mean) / scale, -5, 5)[:40]
    exact = np.exp(-((z[:, None] - z[None]) ** 2).sum(axis=2) / (2 * quality.WIDTH**2 * x.shape[1]))
    assert np.abs(f[:40, :-1] @ f[:40, :-1].T - exact).mean() < 0.08


def plain_differencing(sizes, k):
    """Lists of loads, the two of largest spread combined in opposite order, over and over."""
    parts = [(sorted([s] + [0] * (k - 1), reverse=True), n) for n, s in enumerate(sizes)]
    number = len(parts)
    while len(parts) > 1:
        parts.sort(key=lambda p: (p[0][-1] - p[0][0], p[1]))
        (a, _), (b, _) = parts[:2]
        parts = [*parts[2:], (sorted((x + y for x, y in zip(a, reversed(b), strict=True)), reverse=True), number)]
        number += 1
    return parts[0][0]


def test_differencing_against_plain_version():
    rng = random.Random(8)
    for k in (2, 3, 5, 24):
        for n in (1, 4, 40):
            sizes = [rng.randrange(1, 500) for _ in range(n)]
            loads = Counter()
            for s, place in zip(sizes, sharding.difference([[s] for s in sizes], k), strict=True):
                loads[place[0]] += s
            assert sorted((loads[i] for i in range(k)), reverse=True) == plain_differencing(sizes, k)


def test_shards_hold_equal_texts_together_and_bytes_apart(spark):
    rng = random.Random(2)
    texts = ["".join(rng.choice("abc ") for _ in range(rng.randrange(1, 400))) for _ in range(300)]
    rows = [(k, texts[k % 300] if k % 5 else texts[0]) for k in range(900)]
    got = sharding.shard_rows(spark.createDataFrame(rows, "doc_id long, text string"), shards=7).collect()
    by_text: dict = {}
    loads = Counter()
    for r in got:
        by_text.setdefault(rows[r.doc_id][1], set()).add(r.shard)
        loads[r.shard] += r.size
        assert r.size == len(rows[r.doc_id][1]) + 8
    assert all(len(s) == 1 for s in by_text.values())
    hot = sum(r.size for r in got if rows[r.doc_id][1] == texts[0])
    rest = sorted(loads.values())[:-1]  # the hot text fills a shard of its own
    assert max(loads.values()) == max(hot, max(rest)) and max(rest) - min(rest) <= 450
    for shard in set(r.shard for r in got):
        slots = sorted(r.slot for r in got if r.shard == shard)
        assert slots == list(range(len(slots)))


def test_stages_take_very_long_texts(spark, sf01):
    schema = spark.read.parquet(f"{sf01}/documents.parquet").schema
    words = " ".join(f"word{k % 977} of plain text" for k in range(60_000))
    long = f"{words} call 555-123-4567 or write to someone@example.org {'9' * 7000}.1.2.3 " + "x" * 200_000
    rows = [(1, long, "en", "s", len(long)), (2, long, "en", "s", len(long)), (3, None, None, None, None), (4, " ".join(f"other {k % 991} text" for k in range(50_000)), "en", "s", None), (None, "", "en", "s", 0), (5, "the quick brown fox jumps over the lazy dog and on", "en", "s", 50)]
    docs = spark.createDataFrame(rows, schema)
    for name, step in cp.STAGES[:-1]:
        out = step(spark, docs, sf01)
        assert out.columns == docs.columns, name
        kept = out.collect()
        if name == "near_duplicates":
            assert {r.doc_id for r in kept} == {1, 3, 4, None, 5}
        if name == "pii":
            assert len(kept) == len(rows) and all("[EMAIL]" in r.text and len(r.text) == r.n_chars for r in kept if r.doc_id in (1, 2))
    assert cp.packing_stage(spark, docs, sf01).agg(F.sum("n_tokens")).first()[0] == sum(len((t or "").split()) for _, t, *_ in rows)
