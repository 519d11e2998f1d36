"""Windows of time that span very many rows: what is held follows the rows, not the segments."""

import tracemalloc

import numpy as np
import pyarrow as pa

from segmatch import workloads as wl
from segmatch.functions.aggregates import Block
from segmatch.operators.chunks import blocks
from segmatch.operators.kernel import Kernel, Space
from segmatch.plans.logical import prepare
from segmatch.plans.stats import draws, leaves

ROWS = 20_000


def crowded() -> Block:
    """All rows within one window, some of the ticker."""
    rng = np.random.default_rng(3)
    return Block.of(np.zeros(ROWS, np.int64), {"v": rng.integers(0, 1000, ROWS), "ticker": rng.integers(0, 50, ROWS), "t": np.sort(rng.integers(0, 20 * 3_600_000_000, ROWS))})


def peak_mb(run) -> float:
    tracemalloc.start()
    run()
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    return peak / 2**20


def test_statistics_make_only_the_segments_they_draw():
    b, tree = crowded(), prepare(wl.w_three_rises())
    drawn = {}
    assert peak_mb(lambda: drawn.update({d[0]: d for d in draws(b, tree, 4000, 7, True)})) < 50
    name, weight, n, passed, rows = drawn["W1"]
    assert n == 4000 and abs(weight / (ROWS * (ROWS + 1) / 2) - 1) < 0.1 and abs(rows / n / (ROWS / 3) - 1) < 0.1
    assert abs(drawn["A1"][3] / drawn["A1"][2] - 1 / 50) < 0.01
    few = {d[0]: d for d in draws(b, tree, 1 << 40, 7, True, n_starts=30)}  # all segments of some starts
    assert few["W1"][2] == few["W1"][1] * 30 / ROWS


def test_only_allowed_ends_are_laid_out():
    b = crowded()
    (leaf,) = [x for x in leaves(prepare(wl.w_fall_chain())) if x.name == "W"]
    mine = b.columns["ticker"] == 7
    found = []
    assert peak_mb(lambda: found.append(Kernel(b, set())._candidates(leaf, Space(starts=mine, ends=mine)))) < 20
    at = np.flatnonzero(mine).tolist()
    assert list(zip(found[0].i.tolist(), found[0].j.tolist(), strict=True)) == [(i, j) for i in at for j in at if j >= i]


def test_blocks_are_whole_chunks_in_order():
    rng = np.random.default_rng(5)
    for size in (1, 3, 7):
        chunk = np.repeat(np.arange(12), rng.integers(1, 9, 12))
        table = pa.table({"key": np.zeros(len(chunk), np.int64), "chunk": chunk, "i": np.arange(len(chunk))})
        got = list(blocks(iter(table.to_batches(max_chunksize=size)), ["key"], rows=10))
        assert len(got) > 1 and pa.concat_tables(got).equals(table)
        assert not any(set(a["chunk"].to_pylist()) & set(c["chunk"].to_pylist()) for a, c in zip(got, got[1:], strict=False))
