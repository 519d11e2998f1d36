"""The array executor against definitions, all plans against each other, estimates against enumeration."""

import itertools
import random

import numpy as np
import pytest

from segmatch import workloads as wl
from segmatch.baselines.executors import Unsupported, run_automaton, run_brute, run_event_tree
from segmatch.equivalence import and_paths, desugar_segment, expand_paths, matches, not_paths
from segmatch.functions.aggregates import REGISTRY, Block, register_user, trend_z
from segmatch.lang.expr import Call, Const, Field
from segmatch.lang.parser import parse_pattern
from segmatch.lang.pattern import Builder, Window, both, chain, either, neg, rep, steps
from segmatch.measures import best_share, count_candidates, median_of_medians, ndcg, q_error, slowdown, speedup
from segmatch.operators.kernel import Kernel
from segmatch.plans.cost import Costs, Stats, expected_distinct, junction_size, sel_window, sel_window_given
from segmatch.plans.logical import Node, needed_bindings, prepare
from segmatch.plans.optimizer import IllegalPlan, Optimizer, check_refs, enumerate_plans, estimate, optimize, rule_plan
from segmatch.plans.physical import Plan
from segmatch.plans.stats import calibrate_aggs, calibrate_ops, stats_of_block


def block(*series):
    key = np.repeat(np.arange(len(series)), [len(s) for s in series])
    v = np.array([x for s in series for x in s], np.int64)
    return Block.of(key, {"v": v, "t": np.concatenate([np.arange(len(s)) for s in series]).astype(np.int64)})


def run(b, query, plan=None, share=True):
    tree = prepare(query)
    out = Kernel(b, needed_bindings(tree, set()), share).run(plan or rule_plan(tree))
    return set(zip(out.i.tolist(), out.j.tolist(), strict=True))


def down(b, name="F"):
    return b.segment(name, wl.last(name) < wl.first(name))


def up(b, name="R"):
    return b.segment(name, wl.last(name) > wl.first(name))


def q(make):
    b = Builder()
    return b.query(make(b))


B = block([3, 1, 2])


def test_definitions_by_hand():
    assert run(B, q(down)) == {(0, 1), (0, 2)}
    assert run(B, q(up)) == {(1, 2)}
    assert run(B, q(lambda b: chain(down(b), up(b)))) == {(0, 2)}
    assert run(B, q(lambda b: both(down(b), b.window("W", steps(1, 1))))) == {(0, 1)}
    assert run(B, q(lambda b: both(neg(down(b)), b.window("W", steps(0, 2))))) == {(0, 0), (1, 1), (2, 2), (1, 2)}
    one = lambda b: both(b.anyseg("A"), b.window("W", steps(1, 1)))
    assert run(B, q(lambda b: rep(one(b), 1, None))) == {(0, 1), (1, 2), (0, 2)}
    assert run(B, q(lambda b: rep(one(b), 0, None))) == {(0, 1), (1, 2), (0, 2), (0, 0), (1, 1), (2, 2)}
    assert run(B, q(lambda b: rep(one(b), 2, 2))) == {(0, 2)}
    assert run(B, q(lambda b: either(down(b), up(b)))) == {(0, 1), (0, 2), (1, 2)}


def test_points_do_not_share_rows():
    hi, lo = (lambda b: b.point("H", Field("H", "v") >= 2)), (lambda b: b.point("L", Field("L", "v") < 2))
    assert run(B, q(lambda b: chain(hi(b), lo(b)))) == {(0, 1)}
    assert run(B, q(lambda b: chain(lo(b), hi(b)))) == {(1, 2)}
    assert run(B, q(lambda b: chain(hi(b), b.anyseg("A"), lo(b)))) == {(0, 1)}


def test_degenerate_series():
    flat = block([5, 5, 5], [7])
    assert run(flat, q(lambda b: b.segment("X", wl.fit("X") >= 0))) == set()
    assert run(block([]), q(down)) == set()
    assert run(block([1, 2]), q(lambda b: both(b.anyseg("A"), b.window("W", steps(5, 9))))) == set()


def test_line_fit_and_trend():
    b = Block.of(np.zeros(3, int), {"v": np.array([1, 2, 2])})
    r2 = REGISTRY["lin_r2_signed"]
    at = (np.array([0]), np.array([2]))
    assert r2.evaluate(b, *at, ("i", "v"), True)[0] == pytest.approx(0.75)
    assert r2.evaluate(b, *at, ("i", "v"), False)[0] == pytest.approx(0.75)
    five = Block.of(np.zeros(5, int), {"v": np.arange(1, 6)})
    z = REGISTRY["trend_score"].evaluate(five, np.array([0]), np.array([4]), ("v",), True)[0]
    assert z == pytest.approx(9 / np.sqrt(300 / 18)) and trend_z(np.array([10]), 5)[0] == pytest.approx(2.204541, abs=1e-6)


@pytest.mark.parametrize("name", ["lin_r2", "lin_r2_signed", "corr", "trend_score", "net_ticks", "sum", "avg", "stddev", "min", "max"])
def test_lookup_equals_direct(name):
    rng = np.random.default_rng(3)
    b = block(rng.integers(0, 9, 40).tolist(), rng.integers(0, 9, 25).tolist())
    b.reach = 12
    i = rng.integers(0, 50, 200)
    j = np.minimum(i + rng.integers(0, 12, 200), b.last[i])
    args = ("i", "v") if name in ("lin_r2", "lin_r2_signed", "corr") else ("v",)
    a = REGISTRY[name]
    x, y = a.evaluate(b, i, j, args, True), a.evaluate(b, i, j, args, False)
    assert np.allclose(x, y, equal_nan=True)


def test_user_aggregate():
    register_user("spread_of", lambda c, col="v": float(c[col].max() - c[col].min()))
    assert run(B, q(lambda b: b.segment("X", Call("spread_of", (Field("X", "v"),)) >= 2))) == {(0, 1), (0, 2)}


SMALL = [
    wl.w_vee(leg=2, span=8),
    wl.w_rebound(fall=0.99, rise=1.0, span=8),
    wl.w_limit_sell(rise=1.1, fall=0.9, span=6),
    wl.w_outlier_rise(z=1.5, leg=4),
    wl.w_zigzag_equal(r=0.99, k=1, span=8),
    wl.w_zigzag_recover(r=0.99, span=8),
    wl.w_ref_corr(bound=0.5, t=0.3, lo=1, hi=3),
    wl.w_repeat_cycle(t=0.2, r=1.0, k=2, stretch=2, gap=1, cycle=6),
]


def _walk(seed, n=26):
    rng = np.random.default_rng(seed)
    return (200 + np.cumsum(rng.integers(-9, 10, n))).tolist()


@pytest.mark.parametrize("query", SMALL, ids=lambda x: str(x.pattern)[:30])
def test_all_plans_and_baselines_agree(query):
    b = block(_walk(1), _walk(2, 18))
    tree = prepare(query)
    want = run(b, query)
    stats = stats_of_block(b, tree)
    plans = [rule_plan(tree, o, k, n) for o in ("left", "right") for k in ("merge", "probe") for n in ("materialized", "probe")]
    plans += [optimize(tree, stats), optimize(tree, stats, allow_probe=False), optimize(tree, stats, pad=False)]
    for p in plans:
        for share in (True, False):
            assert run(b, query, p, share) == want, p.show()
    assert set(run_brute(b, query)[0]) == want
    for kind in ("automaton", "register", "nested"):
        assert set(run_automaton(b, tree, kind)[0]) == want
    for order in ("declared", "cost"):
        try:
            assert set(run_event_tree(b, query, order)[0]) == want
        except Unsupported:
            assert "+" in str(query.pattern)


def test_algebra():
    b = block(_walk(5, 14))
    w = lambda x: x.window("W", steps(0, 6))
    twice = q(lambda x: both(neg(neg(down(x))), w(x)))
    assert run(b, twice) == run(b, q(lambda x: both(down(x), w(x))))
    left = q(lambda x: both(neg(either(down(x), up(x))), w(x)))
    right = q(lambda x: both(neg(down(x)), neg(up(x)), w(x)))
    assert run(b, left) == run(b, right)
    assert run(b, q(lambda x: rep(both(down(x), w(x)), 1, 1))) == run(b, q(lambda x: both(down(x), w(x))))
    assert run(b, q(lambda x: rep(both(down(x), w(x)), 2, 2))) == run(b, q(lambda x: chain(both(down(x, "A"), x.window("V", steps(0, 6))), both(down(x, "B"), w(x)))))


def test_falling_is_transitive():
    """A closure of falling pairs adds bindings, but no new span."""
    b = Block.of(np.zeros(30, int), {"v": np.array(_walk(9, 30)), "ticker": np.array([7, 1, 7] * 10), "t": np.arange(30, dtype=np.int64) * 10**6})
    query = wl.w_fall_chain(hours=1)
    v, tick = b.columns["v"], b.columns["ticker"]
    pairs = {(i, j) for i in range(30) for j in range(i, 30) if tick[i] == tick[j] == 7 and v[j] < v[i]}
    assert run(b, query) == pairs


def test_estimates_by_enumeration():
    assert expected_distinct(10, 10) == pytest.approx(6.513216, abs=1e-6)
    assert junction_size(1, 1, 252) == 84 and junction_size(1, 252, 252) == 252
    assert sel_window(Window(1, 2), 5, 5, 100) == pytest.approx(0.28)
    assert sel_window(Window(0, 1), 1, 5, 100) == pytest.approx(0.4)
    n, parts = 50, [Window(1, 4), Window(2, 6)]
    sums = [a + c for a in range(1, 5) for c in range(2, 7)]
    assert sel_window_given(Window(4, 7), parts, n) == pytest.approx(sum(4 <= s <= 7 for s in sums) / len(sums))
    assert count_candidates((25, 30), (1, 5), 1854) == 1_397_185


def test_cards_do_not_depend_on_operators():
    tree = prepare(wl.w_vee())
    s = Stats(n=100, selectivity={"DOWN": 0.2, "UP": 0.1})
    assert len({round(p.rows, 6) for p in Optimizer(s)._plans(tree, 100, 100)}) == 1


def test_dynamic_programme_finds_the_least():
    for query in (wl.w_vee(), wl.w_limit_sell(), wl.w_index_corr()):
        tree = prepare(query)
        s = Stats(n=120, selectivity={"DOWN": 0.05, "UP": 0.3, "RISE": 0.1, "FALL": 0.2, "ALIKE": 0.1})
        best = optimize(tree, s, pad=False)
        every = [estimate(p, s) for p in enumerate_plans(tree)]
        assert best.cost <= min(every) * (1 + 1e-9)
        assert estimate(best, s) == pytest.approx(best.cost)


def test_trend_index_does_not_pay_after_selective_falls():
    tree = prepare(wl.w_cold_snap())
    s = Stats(n=1854, selectivity={"DROP": 0.01, "DOWN": 0.01, "WARM": 0.1}, mean_rows={"WARM": 28.5, "DOWN": 4})
    plan = optimize(tree, s)
    warm = next(p for p in plan.walk() if p.node.name == "WARM")
    assert warm.op == "scan_eval"


def test_probing_spares_dear_conditions():
    """Two selective conditions first: the trend is tried on a small share of the candidates."""
    rng = np.random.default_rng(4)
    v = np.cumsum(rng.integers(-20, 21, 400)) + np.arange(400)
    b = Block.of(np.zeros(400, int), {"v": v})
    tree = prepare(wl.w_cold_snap(drop=60, r2=0.95, z=1.0))
    probe = Kernel(b, set())
    probe.run(optimize(tree, stats_of_block(b, tree)))
    batch = Kernel(b, set())
    batch.run(rule_plan(tree))
    assert probe.counts["evaluated WARM"] < 0.5 * batch.counts["evaluated WARM"]


def test_references_need_their_provider_first():
    tree = prepare(wl.w_ref_corr())
    bad = Plan("chain_merge", tree, (Plan("scan_index", tree.kids[0]), rule_plan(Node("chain", tree.kids[1:]))))
    with pytest.raises(IllegalPlan):
        check_refs(bad)
    check_refs(optimize(tree, Stats()))


def test_calibration_gives_positive_weights():
    assert all(w > 0 for w in calibrate_ops((300, 600)).values())
    assert all(x >= 0 for w in calibrate_aggs(n=300, reach=8).values() for x in w)


def test_paths_and_equivalence():
    tests = {"a": lambda v, i: v[i] == 1, "b": lambda v, i: v[i] == 0}
    for text in ("a b", "a+ b", "a* b?", "(a | b) a"):
        p = parse_pattern(text)
        for n in range(1, 5):
            for values in itertools.product([0, 1], repeat=n):
                v = list(values)
                builder = Builder()
                builder.point("a", Field("a", "v").eq(1))
                builder.point("b", Field("b", "v").eq(0))
                got = run(block(v), builder.query(p))
                assert got == matches({x for x in expand_paths(p, n) if x}, v, tests)
    p, r = expand_paths(parse_pattern("a b"), 3), expand_paths(parse_pattern("a a | b"), 3)
    v = [1, 0, 1]
    assert matches(and_paths(p, r), v, tests) == matches(p, v, tests) & matches(r, v, tests)
    every = {(i, j) for i in range(3) for j in range(i, 3)}
    assert matches(not_paths(p, 3), v, tests) == every - matches(p, v, tests)


def test_desugared_segment_covers_the_same_rows():
    b = Builder()
    query = b.query(b.segment("S", Call("sum", (Field("S", "v"),)) > 3))
    out = desugar_segment(query, "S")
    assert str(out.pattern) == "S_P* S_Z" and out.subsets["S"] == ("S_P", "S_Z") and out.defines["S_Z"].cond == query.defines["S"].cond


def test_measures():
    assert slowdown({"a": 2.0, "b": 4.0}) == {"a": 1.0, "b": 2.0}
    assert speedup(1, 6) == 6 and speedup(6, 1) == -6
    assert ndcg([1, 2, 3], [1, 2, 3]) == pytest.approx(1) and ndcg([3, 2, 1], [1, 2, 30]) < 1
    assert median_of_medians({"a": [1, 2, 9], "b": [4]}) == 3 and best_share([1, 2], [[2], [1]]) == 0.5 and q_error(10, 5) == 2


def test_random_series_with_time_windows():
    rng = random.Random(5)
    for _ in range(20):
        n = rng.randint(1, 15)
        t = np.cumsum([rng.randint(1, 4) for _ in range(n)]).astype(np.int64)
        b = Block.of(np.zeros(n, int), {"v": np.arange(n), "t": t})
        lo, hi = rng.randint(0, 4), rng.randint(4, 9)
        from segmatch.lang.pattern import Query, var, window_call
        from segmatch.lang.pattern import Definition

        query = Query(var("W"), {"W": Definition("W", window_call(Window(lo, hi, "time")))})
        assert run(b, query) == {(i, j) for i in range(n) for j in range(i, n) if lo <= t[j] - t[i] <= hi}
    assert Const(1) == Const(1)


def test_brute_force_and_event_trees_on_repetitions_and_points():
    b = block(_walk(7, 12), _walk(8, 9))
    w = lambda x: x.window("W", steps(0, 7))
    step = lambda x: both(down(x), x.window("S", steps(1, 1)))
    high, low = (lambda x: x.point("HIGH", Field("HIGH", "v") >= 200)), (lambda x: x.point("LOW", Field("LOW", "v") < 200))
    for make in (
        lambda x: both(rep(step(x), 0, None), w(x)),
        lambda x: both(rep(step(x), 2, 3), w(x)),
        lambda x: both(rep(down(x), 2, None), w(x)),
        lambda x: both(rep(high(x), 1, 3), w(x)),
        lambda x: both(chain(high(x), low(x)), w(x)),
        lambda x: both(either(chain(high(x), low(x)), step(x)), w(x)),
        lambda x: both(neg(chain(high(x), x.anyseg("ANY"))), w(x)),
    ):
        query = q(make)
        want = run(b, query)
        assert set(run_brute(b, query)[0]) == want, str(query.pattern)
        for order in ("declared", "cost"):
            assert set(run_event_tree(b, query, order)[0]) == want, str(query.pattern)


def test_event_trees_buffer_what_the_span_would_prune():
    """Only the root knows the span, so buffers don't shrink with it; the engine's work does."""
    b = block(_walk(3, 40))
    kept = [run_event_tree(b, wl.w_vee(fall=-0.2, rise=0.2, leg=3, span=s))[1]["conditions"] for s in (8, 30)]
    assert kept[0] == kept[1]


def test_conditions_on_variables_of_a_side_that_is_never_run():
    """Blocks without a match of one side give none, whatever conditions wait for the other side's variables."""
    n = 30
    b = Block.of(np.zeros(n, int), {"v": np.arange(n), "ticker": np.zeros(n, int), "t": np.arange(n) * 1_000_000})
    query = wl.w_three_rises(ticker=7)
    tree = prepare(query)
    for p in enumerate_plans(tree):
        b.cache.clear()
        assert len(Kernel(b, needed_bindings(tree, set())).run(p)) == 0
    for probe in (True, False):
        assert len(Kernel(b, needed_bindings(tree, set())).run(optimize(tree, stats_of_block(b, tree), allow_probe=probe))) == 0
