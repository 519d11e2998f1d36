"""Registered queries of translation rules, path equivalence, estimates over whole tables, statistics, counters and user functions."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window as W

from . import oracles as o
from . import workloads as wl
from .api import count_work, find
from .baselines.executors import compare
from .equivalence import and_paths, desugar_segment, expand_paths, matches, not_paths
from .functions.aggregates import Block, register_user
from .lang.expr import Call, Field
from .lang.parser import parse_query
from .lang.pattern import Builder, Query, Window, both, chain, neg, rep, steps, var
from .plans.cost import Costs, Stats
from .plans.logical import Node, build, embed_windows, prepare, push_windows
from .plans.optimizer import estimate, optimize, rule_plan
from .plans.physical import Plan
from .plans.stats import sample_stats
from .registry import add, series
from .translate import drop_idle, point_runs_to_segments, reassign_conjuncts, runs_of_points, split_conjuncts, subset_to_segment, time_conjunct_to_window, translate

V = "walk_user"
S = f"s AS (SELECT * FROM ({o.SERIES[V]}))"
PAIRS = f"WITH {S}, a AS (SELECT p.key, p.i, q.i AS j, p.v AS v0, q.v AS v1, q.t - p.t AS d FROM s AS p JOIN s AS q ON p.key = q.key AND q.i >= p.i)"
GIVEN = f"WITH {o.sums(V)}, {o.segs('g', 1, 5)}"


def _q(make: Callable) -> Query:
    b = Builder()
    return b.query(make(b))


# ---- translation, rule by rule: the rewritten query against SQL of the written one


def _rule(text: str, *rules: Callable[[Query], Query]) -> Callable[[SparkSession, str], DataFrame]:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        query = parse_query(f"PARTITION BY key ORDER BY t {text}")
        for rule in rules:
            changed = rule(query)
            assert changed != query, rule.__name__
            query = changed
        return find(series(spark, sf_dir, V), query)

    return run


add("tr_rule1", _rule("PATTERN (D+) DEFINE D AS t - first(D.t) <= INTERVAL '6' HOUR", point_runs_to_segments), PAIRS + " SELECT key, i, j FROM a WHERE d <= INTERVAL 6 HOUR")
add("tr_rule2", _rule("PATTERN (A B) SUBSET U = (A, B) DEFINE B AS last(U.v) - first(U.v) > 10000", subset_to_segment), PAIRS + " SELECT key, i, j FROM a WHERE j = i + 1 AND v1 - v0 > 10000")
_LEGS = "SEGMENT L AS window(2, 4)"
TWO = f"WITH {S}, a AS (SELECT p.key, p.i, q.i AS j, p.v AS v0, q.v AS v1 FROM s AS p JOIN s AS q ON p.key = q.key AND q.i BETWEEN p.i + 1 AND p.i + 3) SELECT DISTINCT a.key, a.i, b.j FROM a JOIN a AS b ON a.key = b.key AND a.j = b.i WHERE a.v1 - a.v0 < -5000 AND b.v1 > b.v0"
add("tr_rule3", _rule(f"PATTERN ((A & L) (B & L)) DEFINE SEGMENT A AS TRUE, SEGMENT B AS last(B.v) > first(B.v) AND last(A.v) - first(A.v) < -5000, {_LEGS}", reassign_conjuncts), TWO)
add("tr_rule4", _rule(f"PATTERN (A & L) DEFINE SEGMENT A AS last(A.v) > first(A.v) AND lin_r2_signed(A.i, A.v) >= 0.9, {_LEGS}", split_conjuncts), f"WITH {o.sums(V)}, {o.segs('g', 1, 3)} SELECT key, i, j FROM g WHERE v1 > v0 AND r2 >= 0.9")
add("tr_rule5", _rule(f"PATTERN ((A & FREE & L) REST) DEFINE SEGMENT A AS last(A.v) > first(A.v), SEGMENT FREE AS TRUE, REST AS TRUE, {_LEGS}", drop_idle), PAIRS + " SELECT key, i, j FROM a WHERE j - i BETWEEN 1 AND 3 AND v1 > v0")
add("tr_time", _rule("PATTERN (A) DEFINE SEGMENT A AS last(A.t) - first(A.t) BETWEEN INTERVAL '1' HOUR AND INTERVAL '9' HOUR AND last(A.v) > first(A.v)", time_conjunct_to_window), PAIRS + " SELECT key, i, j FROM a WHERE d BETWEEN INTERVAL 1 HOUR AND INTERVAL 9 HOUR AND v1 > v0")


def _alternatives(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The matches of every different result of the rules in every order, together: they are the same."""
    text = "PARTITION BY key ORDER BY t PATTERN (A & L) DEFINE SEGMENT A AS last(A.v) > first(A.v) AND last(A.t) - first(A.t) <= INTERVAL '9' HOUR, " + _LEGS
    s = series(spark, sf_dir, V)
    found = [find(s, q) for q in translate(parse_query(text), all_alternatives=True)]
    out = found[0]
    for f in found[1:]:
        out = out.unionByName(f)
    return out.groupBy("key", "i", "j").agg((F.count("*") == len(found)).alias("everywhere"))


add("tr_alternatives", _alternatives, PAIRS + " SELECT key, i, j, true AS everywhere FROM a WHERE j - i BETWEEN 1 AND 3 AND v1 > v0 AND d <= INTERVAL 9 HOUR")



def _runs(mode: str, kind: str | None = None) -> Callable[[SparkSession, str], DataFrame]:
    """Runs of rows that end no lower than they began; read row by row, none of their beginnings may end lower either."""
    query = runs_of_points(_q(lambda b: both(rep(b.point("D", wl.last("D") >= wl.first("D")), 1, None), b.window("W", steps(0, 6)))), mode)
    if kind:
        return lambda s, d: compare(series(s, d, V), query, kind)
    return lambda s, d: find(series(s, d, V), query)


_FINAL = PAIRS + " SELECT key, i, j FROM a WHERE j - i <= 6 AND v1 >= v0"
_RUNNING = _FINAL + " AND NOT EXISTS (SELECT 1 FROM s AS m WHERE m.key = a.key AND m.i BETWEEN a.i AND a.j AND m.v < a.v0)"
add("lang_final", _runs("final"), _FINAL)
add("lang_running", _runs("running"), _RUNNING)
add("lang_running_automaton", _runs("running", "register"), _RUNNING)

# ---- segments as points, and point patterns as paths


def _desugared(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A segment variable written as free points and a last one, and translated back."""
    query = _q(lambda b: both(b.segment("UP", wl.last("UP") - wl.first("UP") > 20000), b.window("L", steps(1, 6))))
    plain = desugar_segment(query, "UP")
    assert plain != query
    return find(series(spark, sf_dir, V), translate(plain))


add("eq_segment", _desugared, PAIRS + " SELECT key, i, j FROM a WHERE j - i BETWEEN 1 AND 6 AND v1 - v0 > 20000")
_HIGH, _LOW = var("HIGH"), var("LOW")
#: Patterns of points: a high row, low rows, a high row; rows that all are both; what is no such chain.
_POINTS = {
    "eq_paths": (chain(_HIGH, rep(_LOW, 0, None), _HIGH), lambda p, n: expand_paths(p, n)),
    "eq_and": (chain(_HIGH, var("ANY")), lambda p, n: and_paths(expand_paths(p, n), expand_paths(rep(_LOW, 1, None), n) | expand_paths(chain(var("ANY"), _LOW), n))),
    "eq_not": (chain(_HIGH, _LOW), lambda p, n: not_paths(expand_paths(p, n), 3)),
}


def _paths(name: str) -> Callable[[SparkSession, str], DataFrame]:
    pattern, make = _POINTS[name]

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        def of(pdf):
            import pandas as pd

            values = pdf.sort_values("i")["v"].tolist()
            tests = {"HIGH": lambda v, k: v[k] >= 60, "LOW": lambda v, k: v[k] < 60, "ANY": lambda v, k: True}
            found = sorted(matches(make(pattern, len(values)), values, tests))
            return pd.DataFrame({"key": pdf["key"].iloc[0], "i": [a for a, _ in found], "j": [b for _, b in found]})

        return series(spark, sf_dir, "conv_len").groupBy("key").applyInPandas(of, "key long, i long, j long")

    return run


_CONV = f"WITH s AS (SELECT * FROM ({o.SERIES['conv_len']})), a AS (SELECT p.key, p.i, q.i AS j, p.v AS v0, q.v AS v1 FROM s AS p JOIN s AS q ON p.key = q.key AND q.i >= p.i)"
add("eq_paths", _paths("eq_paths"), _CONV + " SELECT key, i, j FROM a WHERE j > i AND v0 >= 60 AND v1 >= 60 AND NOT EXISTS (SELECT 1 FROM s WHERE s.key = a.key AND s.i > a.i AND s.i < a.j AND v >= 60)")
add("eq_and", _paths("eq_and"), _CONV + " SELECT key, i, j FROM a WHERE j = i + 1 AND v0 >= 60 AND v1 < 60")
add("eq_not", _paths("eq_not"), _CONV + " SELECT key, i, j FROM a WHERE j - i < 3 AND NOT (j = i + 1 AND v0 >= 60 AND v1 < 60)")
add("eq_engine", lambda s, d: find(series(s, d, "conv_len"), _q(lambda b: both(chain(b.point("HIGH", Field("HIGH", "v") >= 60), rep(b.point("LOW", Field("LOW", "v") < 60), 0, None), b.point("LAST", Field("LAST", "v") >= 60)), b.window("W", steps(0, 1000)))), plan="merge_left"), _CONV + " SELECT key, i, j FROM a WHERE j > i AND v0 >= 60 AND v1 >= 60 AND NOT EXISTS (SELECT 1 FROM s WHERE s.key = a.key AND s.i > a.i AND s.i < a.j AND v >= 60)")

# ---- rewrites


def _planned(spark: SparkSession, sf_dir: str, tree_of: Callable[[Query], Node], query: Query) -> DataFrame:
    return find(series(spark, sf_dir, V), query, plan=rule_plan(tree_of(query)))


add("rw_loose", lambda s, d: _planned(s, d, lambda q: prepare(q, tight=False), wl.w_rebound()), o.REBOUND)
add("rw_tight", lambda s, d: _planned(s, d, lambda q: push_windows(embed_windows(build(q)), tight=True), wl.w_rebound()), o.REBOUND)
add("rw_merged_windows", lambda s, d: find(series(s, d, V), _q(lambda b: both(b.segment("UP", wl.last("UP") > wl.first("UP")), b.window("A", steps(1, 9)), b.window("B", steps(3, 5)), b.window("C", steps(0, 4))))), PAIRS + " SELECT key, i, j FROM a WHERE j - i BETWEEN 3 AND 4 AND v1 > v0")

def _unsatisfiable(spark: SparkSession, sf_dir: str) -> DataFrame:
    """For each series its rises in one window, in another, and in both, which no segment can lie in."""
    windows = {"near": (Window(1, 3),), "far": (Window(5, 9),), "together": (Window(1, 3), Window(5, 9))}
    s = series(spark, sf_dir, V)
    found = [find(s, _q(lambda b, ws=ws: both(b.segment("UP", wl.last("UP") > wl.first("UP")), *(b.window(f"W{k}", w) for k, w in enumerate(ws))))).select("key", F.lit(n).alias("kind")) for n, ws in windows.items()]
    return found[0].unionByName(found[1]).unionByName(found[2]).groupBy("key").agg(*[F.count_if(F.col("kind") == n).alias(n) for n in windows])


add("rw_unsatisfiable", _unsatisfiable, PAIRS + " SELECT key, count(*) FILTER (WHERE j - i BETWEEN 1 AND 3) AS near, count(*) FILTER (WHERE j - i BETWEEN 5 AND 9) AS far, count(*) FILTER (WHERE j - i BETWEEN 1 AND 3 AND j - i BETWEEN 5 AND 9) AS together FROM a WHERE v1 > v0 AND (j - i BETWEEN 1 AND 3 OR j - i BETWEEN 5 AND 9) GROUP BY key")
add("phys_n_ary", lambda s, d: _planned(s, d, prepare, _q(lambda b: both(b.segment("UP", wl.last("UP") > wl.first("UP")), b.segment("FAR", wl.last("FAR") - wl.first("FAR") < 20000), b.segment("FIT", wl.fit("FIT") >= 0.7), b.window("W", steps(1, 5))))), GIVEN + " SELECT key, i, j FROM g WHERE v1 > v0 AND v1 - v0 < 20000 AND r2 >= 0.7")
add("phys_payload", lambda s, d: find(series(s, d, V), _q(lambda b: chain(both(b.segment("UP", wl.difference("UP") > 15000), b.window("U", steps(1, 3))), both(b.anyseg("MID"), b.window("M", steps(0, 2))), both(b.segment("DOWN", wl.first("UP") > wl.last("DOWN")), b.window("D", steps(1, 3)))))), f"WITH {S}, a AS (SELECT p.key, p.i, q.i AS j, p.v AS v0, q.v AS v1 FROM s AS p JOIN s AS q ON p.key = q.key AND q.i BETWEEN p.i + 1 AND p.i + 3) SELECT DISTINCT u.key, u.i, d.j FROM a AS u JOIN a AS d ON u.key = d.key AND d.i BETWEEN u.j AND u.j + 2 WHERE u.v1 - u.v0 > 15000 AND u.v0 > d.v1")

# ---- cost model, with lengths and selectivities measured over a whole table

_RARE, _HALF = -20000, 0


def _measured(spark: SparkSession, sf_dir: str) -> Stats:
    """Rounded mean length, and shares of the segments of 1 to 5 steps that fall by some amounts."""
    s = series(spark, sf_dir, V)
    n = s.groupBy("key").count().agg(F.round(F.avg("count")).alias("n")).first().n
    ends = s.select("key", "i", F.col("v").alias("w"))
    starts = s.select("key", "v", F.explode(F.sequence(F.col("i") + 1, F.col("i") + 5)).alias("i"))
    r = starts.join(ends, ["key", "i"]).agg(F.count("*").alias("n"), F.count_if(F.col("w") - F.col("v") < _RARE).alias("x"), F.count_if(F.col("w") - F.col("v") < _HALF).alias("y")).first()
    return Stats(n=float(n or 1), selectivity={"X": (r.x or 0) / max(1, r.n), "Y": (r.y or 0) / max(1, r.n), "X?": (r.x or 0) / max(1, r.n)})


MEASURED = f"""WITH {S}, n AS (SELECT round(avg(c)) AS n FROM (SELECT count(*) AS c FROM s GROUP BY key)),
    m AS (SELECT count(*) AS k, count(*) FILTER (WHERE q.v - p.v < {_RARE}) AS x, count(*) FILTER (WHERE q.v - p.v < {_HALF}) AS y FROM s AS p JOIN s AS q ON p.key = q.key AND q.i BETWEEN p.i + 1 AND p.i + 5),
    e AS (SELECT n, 5 * n - 15 AS space, x / CAST(k AS DOUBLE) AS sx, y / CAST(k AS DOUBLE) AS sy FROM n, m),
    f AS (SELECT *, space * sx AS kx, space * sy AS ky, space / (n * (n + 1) / 2) AS s11, 502 * (space + space * sx) AS scan_x, 502 * (space + space * sy) AS scan_y,
                 n * (1 - pow(1 - 1 / n, space * sx)) AS dx, n * (1 - pow(1 - 1 / n, space * sy)) AS dy FROM e)"""


def _leaf(name: str) -> Node:
    return Node("leaf", name=name, cond=wl.last(name) < wl.first(name), windows=(Window(1, 5),))


def _estimates(make: Callable[[Stats], list[tuple[str, float]]]) -> Callable[[SparkSession, str], DataFrame]:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        return spark.createDataFrame([(k, round(float(x), 3)) for k, x in make(_measured(spark, sf_dir))], "kind string, value double")

    return run


def _sql(**kinds: str) -> str:
    return MEASURED + " " + " UNION ALL ".join(f"SELECT '{k}' AS kind, round(CAST({e} AS DOUBLE), 3) AS value FROM f" for k, e in kinds.items())


X, Y = _leaf("X"), _leaf("Y")
LX, LY = Plan("scan_eval", X), Plan("scan_eval", Y)
CHAIN, BOTH = Node("chain", (X, Y)), Node("both", (X, Y), windows=(Window(1, 5),))
FIT = Node("leaf", name="X", cond=wl.fit("X") <= -0.7, windows=(Window(1, 5),))
NEG, REP = Node("neg", (X,), windows=(Window(1, 5),)), Node("rep", (X,), lo=1, hi=None)


def _cost(op: str, node: Node, *kids: Plan) -> Callable[[Stats], float]:
    return lambda stats: estimate(Plan(op, node, kids), stats)


def _costs(**plans: Callable[[Stats], float]) -> Callable[[SparkSession, str], DataFrame]:
    return _estimates(lambda stats: [(k, f(stats)) for k, f in plans.items()])


def _card(node: Node) -> Callable[[Stats], float]:
    return lambda stats: Costs(stats).card(node, stats.n, stats.n)


add("opt_card_leaf", _costs(x=_card(X), y=_card(Y)), _sql(x="kx", y="ky"))
add("opt_card_filter", _costs(filtered=_card(Node("chain", (X, Y), post=(("X", wl.last("X") > wl.first("Y")),)))), _sql(filtered="kx * ky / n * sx"))
add("opt_card_chain", _costs(chain=_card(CHAIN)), _sql(chain="kx * ky / n"))
add("opt_card_both", _costs(both=_card(BOTH)), _sql(both="kx * ky / space"))
add("opt_card_either", _costs(either=_card(Node("either", (X, Y)))), _sql(either="kx + ky"))
add("opt_card_not", _costs(neg=_card(NEG)), _sql(neg="space - kx"))
add("opt_card_rep", _costs(rep=_card(REP)), _sql(rep="kx + kx * kx / n"))
add("opt_cost_scan", _costs(eval=_cost("scan_eval", X), window=_cost("scan_window", Node("leaf", name="A", windows=(Window(1, 5),))), direct=_cost("scan_eval", FIT), index=_cost("scan_index", FIT)), _sql(eval="scan_x", window="193 * 2 * space", direct="scan_x + space * 903 * 4", index="501 * (space + kx) + 380 * n"))
add("opt_cost_chain", _costs(merge=_cost("chain_merge", CHAIN, LX, LY), right=_cost("chain_probe_right", CHAIN, LX, LY), left=_cost("chain_probe_left", CHAIN, LX, LY)), _sql(merge="671 * (kx + ky + kx * ky / n) + scan_x + scan_y", right="1583 * (kx + kx * ky / n) + scan_x + dx * 502 * 5 * (1 + sy)", left="1583 * (ky + kx * ky / n) + scan_y + dy * 502 * 5 * (1 + sx)"))
add("opt_cost_both", _costs(merge=_cost("both_merge", BOTH, LX, LY), right=_cost("both_probe_right", BOTH, LX, LY), left=_cost("both_probe_left", BOTH, LX, LY)), _sql(merge="588 * (kx + ky + kx * ky / space) + scan_x + scan_y", right="2077 * (kx + kx * ky / space) + scan_x + kx * 502 * (1 + sy)", left="2077 * (ky + kx * ky / space) + scan_y + ky * 502 * (1 + sx)"))
add("opt_cost_not", _costs(materialized=_cost("not_materialized", NEG, LX), probe=_cost("not_probe", NEG, LX)), _sql(materialized="440 * space + scan_x", probe="2168 * (s11 * sx + space - kx) + space * 502 * s11 * (1 + sx)"))
add("opt_cost_rep", _costs(rep=_cost("repeat_materialized", REP, LX)), _sql(rep="1577 * (2 * kx + kx * kx / n) + scan_x"))
add("opt_cost_either", _costs(either=_cost("either_merge", Node("either", (X, Y)), LX, LY)), _sql(either="747 * 2 * (kx + ky) + scan_x + scan_y"))
add("opt_cost_once", _costs(probed=_cost("chain_probe_right", Node("chain", (X, FIT)), LX, Plan("scan_index", FIT))), _sql(probed="1583 * (kx + kx * kx / n) + scan_x + 380 * n + dx * 501 * 5 * (1 + sx)"))


def _choice(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The operator that the search over all plans puts at the root, for chains and conjunctions both ways round."""
    stats = _measured(spark, sf_dir)
    trees = {"chain_xy": CHAIN, "chain_yx": Node("chain", (Y, X)), "both_xy": BOTH, "both_yx": Node("both", (Y, X), windows=(Window(1, 5),))}
    return spark.createDataFrame([(k, optimize(t, stats).op) for k, t in trees.items()], "kind string, op string")


def _least(kind: str, op: str, merge: str, right: str, left: str) -> str:
    return f"SELECT '{kind}' AS kind, CASE WHEN {merge} <= least({right}, {left}) THEN '{op}_merge' WHEN {right} <= {left} THEN '{op}_probe_right' ELSE '{op}_probe_left' END AS op FROM f"


_CM, _CX, _CY = "671 * (kx + ky + kx * ky / n) + scan_x + scan_y", "1583 * (kx + kx * ky / n) + scan_x + dx * 502 * 5 * (1 + sy)", "1583 * (ky + kx * ky / n) + scan_y + dy * 502 * 5 * (1 + sx)"
_BM, _BX, _BY = "588 * (kx + ky + kx * ky / space) + scan_x + scan_y", "2077 * (kx + kx * ky / space) + scan_x + kx * 502 * (1 + sy)", "2077 * (ky + kx * ky / space) + scan_y + ky * 502 * (1 + sx)"
add("opt_plan_choice", _choice, MEASURED + " " + " UNION ALL ".join([_least("chain_xy", "chain", _CM, _CX, _CY), _least("chain_yx", "chain", _CM, _CY, _CX), _least("both_xy", "both", _BM, _BX, _BY), _least("both_yx", "both", _BM, _BY, _BX)]))

# ---- statistics: the sampler, drawing everything


def _sampled(spark: SparkSession, sf_dir: str, use_index: bool) -> DataFrame:
    tree = prepare(_q(lambda b: chain(both(b.segment("FALL", wl.fit("FALL") <= -0.7), b.window("F", steps(1, 5))), both(b.segment("RISE", wl.difference("RISE") > 10000), b.window("R", steps(2, 4))))))
    # every series, start and segment, so that nothing is left to chance
    stats = sample_stats(series(spark, sf_dir, V), tree, ["key"], None, 1 << 40, use_index=use_index, n_starts=1 << 40)
    return spark.createDataFrame([(k, round(stats.selectivity[k], 9), round(stats.mean_rows[k], 9)) for k in sorted(stats.mean_rows)], "leaf string, selectivity double, mean_rows double")


_DRAWN = f"WITH {o.sums(V)}, {o.segs('g', 1, 5)}, d AS (SELECT 'FALL' AS leaf, coalesce(r2 <= -0.7, false) AS good, j - i + 1 AS n FROM g UNION ALL SELECT 'RISE', v1 - v0 > 10000, j - i + 1 FROM g WHERE j - i BETWEEN 2 AND 4)"
add("stat_selectivity", lambda s, d: _sampled(s, d, False).select("leaf", "selectivity"), _DRAWN + " SELECT leaf, round((count(*) FILTER (WHERE good) + 0.5::DOUBLE) / (count(*) + 1), 9) AS selectivity FROM d GROUP BY leaf")
add("stat_selectivity_index", lambda s, d: _sampled(s, d, True).select("leaf", "selectivity"), _DRAWN + " SELECT leaf, round((count(*) FILTER (WHERE good) + 0.5::DOUBLE) / (count(*) + 1), 9) AS selectivity FROM d GROUP BY leaf")
add("stat_mean_len", lambda s, d: _sampled(s, d, True).select("leaf", "mean_rows"), _DRAWN + " SELECT leaf, round(avg(n), 9) AS mean_rows FROM d GROUP BY leaf")

# ---- counters: what probing spares


def _falls(b: Builder):
    return chain(both(b.segment("RARE", wl.difference("RARE") < -8000), b.window("A", steps(1, 5))), both(b.segment("FIT", wl.fit("FIT") >= 0.9), b.window("B", steps(1, 5))))


_WORK = f"WITH {S}, r AS (SELECT DISTINCT p.key, q.i FROM s AS p JOIN s AS q ON p.key = q.key AND q.i BETWEEN p.i + 1 AND p.i + 5 WHERE q.v - p.v < -8000)"
add("m_evaluated_merge", lambda s, d: count_work(series(s, d, V), _q(_falls), plan="merge_left").where("counter = 'evaluated FIT'"), _WORK + " SELECT 'evaluated FIT' AS counter, count(*) AS n FROM s AS p JOIN s AS q ON p.key = q.key AND q.i BETWEEN p.i + 1 AND p.i + 5")
add("m_evaluated_probe", lambda s, d: count_work(series(s, d, V), _q(_falls), plan="probe_left").where("counter = 'evaluated FIT'"), _WORK + " SELECT 'evaluated FIT' AS counter, count(*) AS n FROM r AS p JOIN s AS q ON p.key = q.key AND q.i BETWEEN p.i + 1 AND p.i + 5")
add("base_tree_no_sharing", lambda s, d: compare(series(s, d, "walk_supp"), wl.w_vee(), "tree", share=False), o.vee())

# ---- aggregates: ratios both ways, and users' own, with and without an index

add("agg_ratio", lambda s, d: find(series(s, d, V), _q(lambda b: both(b.segment("A", wl.ratio("A", ">", 1.1)), neg(b.segment("B", wl.ratio("B", ">", 0.88, True))), b.window("W", steps(1, 5))))), PAIRS + " SELECT key, i, j FROM a WHERE j - i BETWEEN 1 AND 5 AND v0 > 0 AND v1 / v0 > 1.1 AND NOT (v1 > 0 AND v0 / v1 > 0.88)")


def _range_of(columns: dict, col: str = "v") -> float:
    return float(columns[col].max() - columns[col].min())


def _rises_direct(columns: dict, col: str = "v") -> float:
    return float((np.diff(columns[col]) > 0).sum())


def _rises_build(block: Block, col: str = "v") -> np.ndarray:
    up = np.zeros(block.size, np.int64)
    up[1:] = (block.columns[col][1:] > block.columns[col][:-1]) & (block.first[1:] == block.first[:-1])
    return np.cumsum(up)


def _rises_lookup(block: Block, index: np.ndarray, i: np.ndarray, j: np.ndarray, col: str = "v") -> np.ndarray:
    return (index[j] - index[i]).astype(float)


def _own(name: str, bound: float, lo: int, hi: int, **options) -> Callable[[SparkSession, str], DataFrame]:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        register_user("range_of", _range_of)
        register_user("rises", _rises_direct, build=_rises_build, lookup=_rises_lookup)
        return find(series(spark, sf_dir, V), _q(lambda b: both(b.segment("X", Call(name, (Field("X", "v"),)) > bound), b.window("W", steps(lo, hi)))), **options)

    return run


add("agg_user", _own("range_of", 30000, 2, 3), f"WITH {S} SELECT p.key, p.i, q.i AS j FROM s AS p JOIN s AS q ON p.key = q.key AND q.i BETWEEN p.i + 2 AND p.i + 3 JOIN s AS m ON m.key = p.key AND m.i BETWEEN p.i AND q.i GROUP BY p.key, p.i, q.i HAVING max(m.v) - min(m.v) > 30000")
_RISES = f"WITH {S}, u AS (SELECT key, i, CASE WHEN v > lag(v) OVER (PARTITION BY key ORDER BY i) THEN 1 ELSE 0 END AS up FROM s), c AS (SELECT key, i, sum(up) OVER (PARTITION BY key ORDER BY i ROWS UNBOUNDED PRECEDING) AS c FROM u) SELECT p.key, p.i, q.i AS j FROM c AS p JOIN c AS q ON p.key = q.key AND q.i BETWEEN p.i + 3 AND p.i + 6 WHERE q.c - p.c > 2"
add("agg_user_index", _own("rises", 2, 3, 6, plan="merge_left"), _RISES)
add("agg_user_index_direct", _own("rises", 2, 3, 6, plan="merge_left", share=False), _RISES)

# ---- matches that don't overlap, taken greedily by their ends


def greedy(found: DataFrame, by: str = "key") -> DataFrame:
    """Of each series the match that ends first (of these the longest), then the first to end that starts behind it, and so on.

    Matches that overlap by turns form an island; nothing crosses an island's edge, so
    each is settled on its own, by a fold over its matches in order of their ends.
    """
    w = W.partitionBy(by).orderBy("i", "j")
    before = F.max("j").over(w.rowsBetween(W.unboundedPreceding, -1))
    island = F.sum(F.when(before >= F.col("i"), 0).otherwise(1)).over(w.rowsBetween(W.unboundedPreceding, 0))
    # of the matches with one end only the longest can be taken first, and of those only one can
    rows = found.withColumn("_island", island).groupBy(by, "_island").agg(F.array_sort(F.collect_list(F.struct("j", "i"))).alias("m"))
    kept = F.aggregate("m", F.array().cast("array<struct<j:bigint,i:bigint>>"), lambda a, x: F.when((F.size(a) == 0) | (F.element_at(a, -1)["j"] < x["i"]), F.concat(a, F.array(x))).otherwise(a))
    return rows.select(by, F.explode(kept).alias("k")).select(by, "k.i", "k.j")


add(
    "match_greedy",
    lambda s, d: greedy(find(series(s, d, "walk_supp"), wl.w_limit_sell(), plan="probe_left_pnot")),
    f"""WITH RECURSIVE m AS (SELECT key, i, j, row_number() OVER (PARTITION BY key ORDER BY j, i) AS r FROM ({o.limit_sell()})),
    g AS (SELECT key, i, j, r FROM m WHERE r = 1
          UNION ALL SELECT n.key, n.i, n.j, n.r FROM g JOIN m AS n ON n.key = g.key AND n.r = (SELECT min(x.r) FROM m AS x WHERE x.key = g.key AND x.i > g.j AND x.r > g.r))
    SELECT key, i, j FROM g""",
)
add("win_nth", lambda s, d: series(s, d, V).select("key", "i", *[F.coalesce(f.over(W.partitionBy("key").orderBy("i").rowsBetween(W.unboundedPreceding, W.unboundedFollowing)), F.lit(-1)).alias(n) for n, f in {"second": F.nth_value("v", 2), "final": F.last("v"), "fifth": F.nth_value("v", 5)}.items()]), f"SELECT key, i, coalesce(nth_value(v, 2) OVER w, -1) AS second, last_value(v) OVER w AS final, coalesce(nth_value(v, 5) OVER w, -1) AS fifth FROM ({o.SERIES[V]}) WINDOW w AS (PARTITION BY key ORDER BY i ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")

# ---- user functions of the host


def _pandas_udf(spark: SparkSession, sf_dir: str) -> DataFrame:
    @F.pandas_udf("long")
    def band(v):
        return (v // 10000).astype("int64")

    return series(spark, sf_dir, V).select("key", "i", band("v").alias("band"))


def _grouped_udf(spark: SparkSession, sf_dir: str) -> DataFrame:
    width = F.pandas_udf(lambda v: float(v.max() - v.min()), "double", F.PandasUDFType.GROUPED_AGG)
    return series(spark, sf_dir, V).groupBy("key").agg(width("v").alias("width"))


def _batches(spark: SparkSession, sf_dir: str) -> DataFrame:
    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield pa.record_batch([b.column("key"), pa.compute.greater(b.column("v"), 250000)], names=["key", "above"])

    return series(spark, sf_dir, V).select("key", "v").mapInArrow(count, "key long, above boolean").groupBy("key").agg(F.count_if("above").alias("above"))


class _Segments:
    def eval(self, size: int):
        for i in range(size):
            for j in range(i, min(size, i + 3)):
                yield i, j


def _udtf(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Segments of each series as a table function of its length."""
    spark.udtf.register("segments_of", F.udtf(_Segments, returnType="i bigint, j bigint"))
    series(spark, sf_dir, V).groupBy("key").agg(F.count("*").cast("int").alias("n")).createOrReplaceTempView("_series_sizes")
    return spark.sql("SELECT key, i, j FROM _series_sizes, LATERAL segments_of(n)")


add("udf_pandas", _pandas_udf, f"SELECT key, i, CAST(floor(v / 10000) AS BIGINT) AS band FROM ({o.SERIES[V]})")
add("udf_grouped", _grouped_udf, f"SELECT key, CAST(max(v) - min(v) AS DOUBLE) AS width FROM ({o.SERIES[V]}) GROUP BY key")
add("udf_arrow_batches", _batches, f"SELECT key, count(*) FILTER (WHERE v > 250000) AS above FROM ({o.SERIES[V]}) GROUP BY key")
add("udtf_segments", _udtf, f"WITH {S} SELECT p.key, p.i, q.i AS j FROM s AS p JOIN s AS q ON p.key = q.key AND q.i BETWEEN p.i AND p.i + 2")
