"""Comparison executors on a block as tasks get it: many series, each worked on whole."""

import numpy as np
import pytest

from segmatch import workloads as wl
from segmatch.baselines.executors import EXECUTORS
from segmatch.functions import aggregates
from segmatch.functions.aggregates import REGISTRY, Block
from segmatch.measures import limited
from segmatch.operators.kernel import Kernel
from segmatch.plans.logical import needed_bindings, prepare
from segmatch.plans.optimizer import rule_plan

#: Row-by-row runs of Python objects took from seconds to minutes over each.
LIMIT_S = 4


def many(series: int, rows: int = 290) -> Block:
    rng = np.random.default_rng(series)
    v = (2000 + np.cumsum(rng.integers(-50, 51, (series, rows)), axis=1)).reshape(-1)
    b = Block.of(np.repeat(np.arange(series), rows), {"v": v, "t": np.tile(np.arange(rows, dtype=np.int64), series)})
    b.reach = 30
    return b


def within_limit(kind, query, series, share=True):
    tree = prepare(query)
    b = many(series)
    want = Kernel(b, needed_bindings(tree, set())).run(rule_plan(tree))
    if kind.startswith("tree"):
        b.reach = None
    b.cache.clear()
    seconds, out = limited(lambda: EXECUTORS[kind](b, query, share)[0], LIMIT_S)
    assert seconds < LIMIT_S and len(want) and set(out) == set(zip(want.i.tolist(), want.j.tolist(), strict=True))


def test_automaton():
    within_limit("automaton", wl.w_vee(), 20)


@pytest.mark.parametrize("ends", ["start", "end", "mixed"])
def test_direct_sums_walk_as_they_add(ends):
    """Segments with one end in common are added up in one walk: the same sums as from the shared index."""
    b, rng = many(3, 40), np.random.default_rng(1)
    i, j = rng.integers(0, 30, 200), rng.integers(0, 10, 200)
    order = np.argsort(i if ends == "start" else i + j, kind="stable") if ends != "mixed" else np.arange(200)
    i, j = i[order], (i + j)[order]
    r2 = REGISTRY["lin_r2_signed"]
    args = ("i", "v")
    assert np.array_equal(r2.evaluate(b, i, j, args, True), r2.evaluate(b, i, j, args, False), equal_nan=True)


def test_register_automaton_without_sharing():
    within_limit("register", wl.w_vee(), 20, share=False)


def test_nested_automaton():
    within_limit("nested", wl.w_limit_sell(rise=1.1), 20)


def test_register_automaton():
    within_limit("register", wl.w_vee(), 20)


def test_event_tree_by_cost():
    within_limit("tree_cost", wl.w_vee(), 40)


def test_event_tree_without_sharing():
    within_limit("tree", wl.w_vee(), 40, share=False)


def fans(block: Block, runs: int, k: int, least: int) -> tuple[np.ndarray, np.ndarray]:
    """Segments as a leaf of an event tree asks for them: all starts of each last row, the same of each series."""
    ends = np.unique(block.first)[:runs] + least + k - 1
    return (ends[:, None] - np.arange(least + k - 1, least - 1, -1)).reshape(-1), np.repeat(ends, k)


def test_equal_runs_are_walked_side_by_side(monkeypatch):
    """All that event trees ask for without sharing, of series that are equally long, is added up series by series at once."""

    def listed(*_):
        raise AssertionError("segments added up one by one")

    monkeypatch.setattr(aggregates, "_in_runs", listed)
    within_limit("tree", wl.w_vee(), 40, share=False)


@pytest.mark.parametrize(("runs", "k", "least"), [(1, 250, 10), (3, 2, 0), (3, 1, 5), (40, 37, 3), (40, 37, 0)])
def test_equal_runs_give_the_same_sums(runs, k, least):
    b = many(40)
    i, j = fans(b, runs, k, least)
    shorter = np.arange(len(i)) != len(i) // 2  # one less: not all of one shape
    for f in ("lin_r2", "lin_r2_signed", "corr"):
        for x, y in ((i, j), (i[::-1], j[::-1]), (i[shorter], j[shorter])):
            assert np.array_equal(REGISTRY[f].evaluate(b, x, y, ("i", "v"), True), REGISTRY[f].evaluate(b, x, y, ("i", "v"), False), equal_nan=True)
    floats = Block.of(b.first, {"v": b.columns["v"] / 7, "t": b.columns["t"]})
    assert np.allclose(r := REGISTRY["lin_r2"].evaluate(floats, i, j, ("i", "v"), False), REGISTRY["lin_r2"].evaluate(b, i, j, ("i", "v"), False), equal_nan=True) and len(r) == len(i)


def test_segments_stay_in_arrays():
    """A task's segments are no Python pairs until someone reads them as such."""
    for kind in ("register", "nested", "automaton", "tree", "brute"):
        b = many(2, 60)
        out = EXECUTORS[kind](b, wl.w_vee(), True)[0]
        assert isinstance(out.i, np.ndarray) and len(out) == len(out.i) == len(out.j) > 0
        assert list(out) == sorted(set(out)) and out[0] == (out.i[0], out.j[0])
