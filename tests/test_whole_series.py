"""Registered comparisons run on all series of their tables."""

import duckdb
import pytest

from segmatch import oracles as o
from segmatch import registry
from segmatch import workloads as wl
from segmatch.baselines.executors import compare
from segmatch.sources.series import TABLES

#: Query and the SQL of its first ten series.
FEW = {
    "rw_embed": o.REBOUND.replace(o.sums("walk_user"), o.sums("walk_user", "key < 10")),
    "rule_merge_left": o.vee("key < 10"),
    "rule_sell_probe_right_pnot": o.limit_sell("key < 10"),
    "base_batch": o.vee("key < 10"),
    "base_no_sharing": o.vee("key < 10"),
    "micro_leaf_index_5": f"WITH {o.sums('walk_supp', 'key < 10')}, {o.segs('g', 1, 5)} SELECT key, i, j FROM g WHERE r2 <= -0.7",
    "micro_chain_probe_right_7": None,
    "micro_not_probe_5": None,
}


def rows(frame):
    return set(map(tuple, frame.select("key", "i", "j").collect()))


@pytest.fixture(scope="module")
def duck(sf01):
    c = duckdb.connect()
    for t in TABLES:
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf01}/{t}.parquet'")
    return c


@pytest.mark.parametrize("name", FEW)
def test_matches_of_all_series(spark, duck, sf01, name):
    got = rows(registry.QUERIES[name](spark, sf01))
    assert any(k >= 10 for k, _, _ in got)
    if FEW[name] is not None:
        assert {r for r in got if r[0] < 10} == set(duck.execute(FEW[name]).fetchall())


@pytest.mark.parametrize("name", ["base_event_tree", "base_event_tree_cost", "base_nested"])
def test_baselines_run_their_workload(spark, duck, sf01, name):
    got = rows(registry.QUERIES[name](spark, sf01))
    whole = o.limit_sell() if name == "base_nested" else o.vee()
    assert any(k >= 2 for k, _, _ in got) and got == set(duck.execute(whole).fetchall())


@pytest.mark.parametrize("kind", ["brute", "automaton", "register", "tree", "tree_cost"])
def test_baselines_on_two_short_series(spark, duck, sf01, kind):
    s = registry.series(spark, sf01, "walk_user").where("key < 2")
    few = f"WITH {o.sums('walk_user', 'key < 2')}, {o.segs('g', 3, 6)} SELECT DISTINCT d.key, d.i, u.j FROM g AS d JOIN g AS u ON d.key = u.key AND d.j = u.i WHERE d.r2 <= -0.7 AND u.r2 >= 0.7 AND u.j - d.i <= 9"
    assert rows(compare(s, wl.w_vee(leg=3, span=9), kind)) == set(duck.execute(few).fetchall())
