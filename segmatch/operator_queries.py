"""Registered queries of single operators, aggregates, rewrites and rule plans, on all series of a table."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from . import oracles as o
from . import workloads as wl
from .api import find
from .lang.expr import Bool, Call, Const, Expr, Field
from .lang.pattern import Builder, Pattern, Query, Window, both, chain, either, neg, rep, rows, steps, time_window
from .operators.relational import find_relational
from .plans.cost import Stats
from .plans.logical import prepare
from .plans.optimizer import Choice, Optimizer, optimize
from .registry import add, series

V = "walk_user"


def call(name: str, var: str, *args) -> Expr:
    return Call(name, (Field(var, "v"), *[Const(a) for a in args]))


def _q(make: Callable[[Builder], Pattern]) -> Query:
    b = Builder()
    return b.query(make(b))


def relational(query: Callable[[], Query], source: str = V, **options) -> Callable[[SparkSession, str], DataFrame]:
    return lambda s, d: find_relational(series(s, d, source), query(), **options)


def kernel(query: Callable[[], Query], source: str = V, **options) -> Callable[[SparkSession, str], DataFrame]:
    return lambda s, d: find(series(s, d, source), query(), **options)


def _s(where: str = "true", source: str = V) -> str:
    return f"s AS (SELECT * FROM ({o.SERIES[source]}) WHERE {where})"


G = f"WITH {o.sums(V)}, {o.segs('g', 1, 5)}, f AS (SELECT key, i, j FROM g WHERE r2 <= -0.7), u AS (SELECT key, i, j FROM g WHERE r2 >= 0.7)"
PAIRS = f"WITH {_s()}, a AS (SELECT p.key, p.i, q.i AS j, p.v AS v0, q.v AS v1, p.t AS t0, q.t AS t1 FROM s AS p JOIN s AS q ON p.key = q.key AND q.i >= p.i)"


def fall(b: Builder, name: str = "FALL", w: Window | None = None) -> Pattern:
    return both(b.segment(name, wl.fit(name) <= -0.7), b.window(f"{name}_W", w or steps(1, 5)))


def rise(b: Builder, name: str = "RISE") -> Pattern:
    return both(b.segment(name, wl.fit(name) >= 0.7), b.window(f"{name}_W", steps(1, 5)))


def high(b: Builder) -> Pattern:
    return b.point("HIGH", Field("HIGH", "v") >= 250000)


def low(b: Builder) -> Pattern:
    return b.point("LOW", Field("LOW", "v") < 250000)


# ---- variables and windows

add("seg_point", relational(lambda: _q(high)), f"WITH {_s()} SELECT key, i, i AS j FROM s WHERE v >= 250000")
add("seg_point_any", relational(lambda: _q(lambda b: b.point("ANY"))), f"WITH {_s()} SELECT key, i, i AS j FROM s")
add("seg_var_ratio", relational(lambda: _q(lambda b: both(b.segment("UP", wl.ratio("UP", ">", 1.05)), b.window("W", steps(1, 5))))), PAIRS + " SELECT key, i, j FROM a WHERE j - i BETWEEN 1 AND 5 AND v0 > 0 AND v1 / v0 > 1.05")
add("seg_any", relational(lambda: _q(lambda b: both(b.anyseg("ANY"), b.window("W", steps(0, 5))))), PAIRS + " SELECT key, i, j FROM a WHERE j - i <= 5")
add("win_rows", relational(lambda: _q(lambda b: b.window("W", rows(3, 6)))), PAIRS + " SELECT key, i, j FROM a WHERE j - i + 1 BETWEEN 3 AND 6")
add("win_rows_fixed", relational(lambda: _q(lambda b: b.window("W", rows(4)))), PAIRS + " SELECT key, i, j FROM a WHERE j - i + 1 = 4")
add("win_rows_open", kernel(lambda: _q(lambda b: b.window("W", rows(60, None))), plan="merge_left"), PAIRS + " SELECT key, i, j FROM a WHERE j - i + 1 >= 60")
add("win_time", relational(lambda: _q(lambda b: b.window("W", time_window(1, 12, "HOUR")))), PAIRS + " SELECT key, i, j FROM a WHERE t1 - t0 BETWEEN INTERVAL 1 HOUR AND INTERVAL 12 HOUR")
add("win_time_kernel", kernel(lambda: _q(lambda b: b.window("W", time_window(1, 12, "HOUR"))), plan="merge_left"), PAIRS + " SELECT key, i, j FROM a WHERE t1 - t0 BETWEEN INTERVAL 1 HOUR AND INTERVAL 12 HOUR")
add("win_time_fixed", kernel(lambda: _q(lambda b: b.window("W", time_window(1, unit="HOUR"))), "smooth_global", plan="merge_left"), f"WITH {_s(source='smooth_global')} SELECT p.key, p.i, q.i AS j FROM s AS p JOIN s AS q ON q.t = p.t + INTERVAL 1 HOUR")

# ---- operators of the language

_chain = lambda: _q(lambda b: chain(fall(b), rise(b)))
CHAIN = G + " SELECT DISTINCT f.key, f.i, u.j FROM f JOIN u ON f.key = u.key AND f.j = u.i"
add("op_chain_points", relational(lambda: _q(lambda b: chain(high(b), low(b)))), f"WITH {_s()} SELECT p.key, p.i, q.i AS j FROM s AS p JOIN s AS q ON p.key = q.key AND q.i = p.i + 1 WHERE p.v >= 250000 AND q.v < 250000")
add("op_chain_shared", relational(_chain), CHAIN)
add("op_chain_mixed", relational(lambda: _q(lambda b: chain(high(b), both(b.anyseg("ANY"), b.window("W", steps(1, 3))), low(b)))), PAIRS + " SELECT key, i, j FROM a WHERE j - i BETWEEN 1 AND 3 AND v0 >= 250000 AND v1 < 250000")
EITHER = G + " SELECT key, i, j FROM f UNION SELECT key, i, j FROM u"
add("op_either", relational(lambda: _q(lambda b: either(fall(b), rise(b)))), EITHER)
STEP = f"WITH RECURSIVE {_s()}, st AS (SELECT p.key, p.i, q.i AS j FROM s AS p JOIN s AS q ON p.key = q.key AND q.i = p.i + 1 WHERE q.v < p.v), r AS (SELECT key, i, j, 1 AS n FROM st UNION SELECT r.key, r.i, st.j, n + 1 FROM r JOIN st ON st.key = r.key AND st.i = r.j WHERE st.j - r.i <= 12)"


def step_down(b: Builder) -> Pattern:
    return both(b.segment("DOWN", wl.last("DOWN") < wl.first("DOWN")), b.window("STEP", steps(1, 1)))


def repeated(lo: int, hi: int | None) -> Callable[[], Query]:
    return lambda: _q(lambda b: both(rep(step_down(b), lo, hi), b.window("SPAN", steps(0, 12))))


_reps = {"star": (0, None, "SELECT DISTINCT key, i, j FROM r UNION SELECT key, i, i FROM s"), "plus": (1, None, "SELECT DISTINCT key, i, j FROM r"), "opt": (0, 1, "SELECT key, i, j FROM st UNION SELECT key, i, i FROM s"), "n": (3, 3, "SELECT DISTINCT key, i, j FROM r WHERE n = 3"), "mn": (2, 4, "SELECT DISTINCT key, i, j FROM r WHERE n BETWEEN 2 AND 4")}
for _name, (_lo, _hi, _sql) in _reps.items():
    add(f"op_rep_{_name}", kernel(repeated(_lo, _hi)), f"{STEP} {_sql}")
    if _name in ("plus", "mn"):
        add(f"op_rep_{_name}_relational", relational(repeated(_lo, _hi)), f"{STEP} {_sql}")
_both = lambda: _q(lambda b: both(b.segment("FALL", wl.fit("FALL") <= -0.7), b.segment("STEEP", wl.ratio("STEEP", "<", 0.95)), b.window("W", steps(1, 5))))
BOTH = f"WITH {o.sums(V)}, {o.segs('g', 1, 5)} SELECT key, i, j FROM g WHERE r2 <= -0.7 AND v0 > 0 AND v1 / v0 < 0.95"
add("op_both", relational(_both), BOTH)
_neg = lambda: _q(lambda b: both(neg(b.segment("FALL", wl.fit("FALL") <= -0.7)), b.window("W", steps(1, 5))))
NEG = f"WITH {o.sums(V)}, {o.segs('g', 1, 5)} SELECT key, i, j FROM g WHERE coalesce(NOT r2 <= -0.7, true)"
add("op_neg", relational(_neg), NEG)
add("op_neg_fused", kernel(_neg), NEG)
add("op_neg_inside", kernel(lambda: _q(lambda b: both(neg(both(b.segment("FALL", wl.fit("FALL") <= -0.7), b.window("W", steps(1, 3)))), b.window("SPAN", steps(0, 5))))), f"WITH {o.sums(V)}, {o.segs('g', 0, 5)} SELECT key, i, j FROM g WHERE NOT (j - i BETWEEN 1 AND 3 AND coalesce(r2 <= -0.7, false))")
add("op_ref_corr", relational(wl.w_ref_corr), o.REF_CORR)
add("lang_subset", lambda s, d: _subset(s, d), CHAIN.replace("SELECT DISTINCT f.key, f.i, u.j", "SELECT DISTINCT f.key, f.i, u.j, CAST(u.j - f.i + 1 AS DOUBLE) AS both_rows"))
add("lang_measures", lambda s, d: _measures(s, d), PAIRS + " SELECT key, i, j, CAST(v0 AS DOUBLE) AS start_v, CAST(v1 - v0 AS DOUBLE) AS gain FROM a WHERE j - i BETWEEN 1 AND 5 AND v0 > 0 AND v1 / v0 > 1.05")
add("lang_text", lambda s, d: find(series(s, d, "walk_supp"), TEXT), o.vee())

TEXT = """
PARTITION BY key ORDER BY t
PATTERN ((DOWN & LEG) (UP & LEG)) & SPAN
DEFINE SEGMENT DOWN AS lin_r2_signed(DOWN.i, DOWN.v) <= -0.7,
       SEG UP AS lin_r2_signed(i, v) >= 0.7,
       SEGMENT LEG AS window(11, null),
       SEGMENT SPAN AS window(1, 31)
"""


def _subset(spark: SparkSession, sf_dir: str) -> DataFrame:
    b = Builder()
    p = chain(fall(b), rise(b))
    q = b.query(p, subsets={"BOTH": ("FALL", "RISE")}, measures={"both_rows": Call("count", (Field("BOTH", "v"),))})
    return find(series(spark, sf_dir, V), q).distinct()


def _measures(spark: SparkSession, sf_dir: str) -> DataFrame:
    b = Builder()
    p = both(b.segment("UP", wl.ratio("UP", ">", 1.05)), b.window("W", steps(1, 5)))
    return find(series(spark, sf_dir, V), b.query(p, measures={"start_v": wl.first("UP"), "gain": wl.difference("UP")}))


# ---- physical operators

SCAN = f"WITH {o.sums(V)}, {o.segs('g', 1, 5)} SELECT key, i, j FROM g WHERE r2 <= -0.7"
_fall = lambda: _q(fall)
add("phys_scan_window", relational(lambda: _q(lambda b: b.window("W", steps(1, 5)))), PAIRS + " SELECT key, i, j FROM a WHERE j - i BETWEEN 1 AND 5")
add("phys_scan_eval", relational(_fall, share=False), SCAN.replace("SELECT key, i, j FROM g", "SELECT key, i, j FROM g"))
add("phys_scan_index", relational(_fall), SCAN)
add("phys_post_filter", relational(lambda: _q(lambda b: chain(fall(b), both(b.segment("RISE", wl.last("RISE") > wl.first("FALL")), b.window("RW", steps(1, 5)))))), f"WITH {o.sums(V)}, {o.segs('g', 1, 5)} SELECT DISTINCT f.key, f.i, u.j FROM g AS f JOIN g AS u ON f.key = u.key AND f.j = u.i WHERE f.r2 <= -0.7 AND u.v1 > f.v0")
for _op, _plan in (("merge", "merge_left"), ("probe_right", "probe_left"), ("probe_left", "probe_right")):
    add(f"phys_chain_{_op}", relational(_chain, plan=_plan), CHAIN)
    add(f"phys_both_{_op}", relational(_both, plan=_plan), BOTH)
add("phys_chain_hash", relational(_chain, join="hash"), CHAIN)
add("phys_either", relational(lambda: _q(lambda b: either(fall(b), rise(b)))), EITHER)
add("phys_not_mat", relational(_neg, plan="merge_left"), NEG)
add("phys_not_probe", relational(_neg, plan="merge_left_pnot"), NEG)
add("phys_repeat", relational(repeated(1, None)), f"{STEP} SELECT DISTINCT key, i, j FROM r")


def _gap_query() -> Query:
    return _q(lambda b: both(chain(fall(b), both(b.anyseg("ANY"), b.window("G", steps(1, 4))), rise(b)), b.window("SPAN", steps(0, 12))))


def _gap_plan(spark: SparkSession, sf_dir: str) -> DataFrame:
    plan = Optimizer(Stats(), Choice(probe=False, pad=False))
    tree = prepare(_gap_query())
    gap = next(p for p in plan._plans(tree, 100, 100) if p.op == "chain_gap")
    return find_relational(series(spark, sf_dir, V), _gap_query(), plan=gap)


add("phys_chain_gap", _gap_plan, G + " SELECT DISTINCT f.key, f.i, u.j FROM f JOIN u ON f.key = u.key AND u.i - f.j BETWEEN 1 AND 4 WHERE u.j - f.i <= 12")

# ---- aggregates


def one(e: Callable[[str], Expr], lo: int = 1, hi: int = 5) -> Callable[[], Query]:
    return lambda: _q(lambda b: both(b.segment("X", e("X")), b.window("W", steps(lo, hi))))


add("agg_r2_direct", kernel(one(lambda x: Call("lin_r2", (Field(x, "i"), Field(x, "v"))) >= 0.9), share=False), SCAN.replace("r2 <= -0.7", "abs(r2) >= 0.9"))
add("agg_r2_index", kernel(one(lambda x: Call("lin_r2", (Field(x, "i"), Field(x, "v"))) >= 0.9), plan="merge_left"), SCAN.replace("r2 <= -0.7", "abs(r2) >= 0.9"))
add("agg_r2_signed", kernel(_fall), SCAN)
TREND = f"WITH {_s()}, {o.trend(V, 6, 9)} SELECT key, i, j FROM warm"
add("agg_trend_direct", kernel(one(lambda x: call("trend_score", x) >= 3.0, 6, 9), share=False), TREND)
add("agg_trend_index", kernel(one(lambda x: call("trend_score", x) >= 3.0, 6, 9), plan="merge_left"), TREND)
add("agg_trend_relational", relational(one(lambda x: call("trend_score", x) >= 3.0, 6, 9)), TREND)
OUTLIER = f"""WITH {_s()}, z AS (SELECT key, i, v - first_value(v) OVER (PARTITION BY key ORDER BY i) AS v FROM s),
    x AS (SELECT key, i, v, count(*) OVER c AS n, CAST(sum(v) OVER c AS BIGINT) AS t, CAST(sum(v * v) OVER c AS BIGINT) AS q
          FROM z WINDOW c AS (PARTITION BY key ORDER BY i ROWS BETWEEN 5 PRECEDING AND 5 FOLLOWING))
    SELECT key, i, i AS j FROM x WHERE n * q - t * t > 0 AND abs(n * v - t) / sqrt(CAST(n * q - t * t AS DOUBLE)) > 1.8"""
_outlier = lambda: _q(lambda b: b.point("X", call("outlier_score", "X", 5) > 1.8))
add("agg_outlier", kernel(_outlier), OUTLIER)
add("agg_outlier_relational", relational(_outlier), OUTLIER)
add("agg_corr", relational(wl.w_index_corr, "walk_supp_ref"), o.INDEX_CORR)
TICKS = f"WITH {_s()}, st AS (SELECT key, i, coalesce(sign(v - lag(v) OVER (PARTITION BY key ORDER BY i)), 0) AS d FROM s), c AS (SELECT key, i, sum(d) OVER (PARTITION BY key ORDER BY i ROWS UNBOUNDED PRECEDING) AS c FROM st) SELECT p.key, p.i, q.i AS j FROM c AS p JOIN c AS q ON p.key = q.key AND q.i BETWEEN p.i + 2 AND p.i + 6 WHERE q.c = p.c"
add("agg_equal_ticks", kernel(one(lambda x: call("net_ticks", x).eq(0), 2, 6)), TICKS)
add("agg_equal_ticks_direct", kernel(one(lambda x: call("net_ticks", x).eq(0), 2, 6), share=False), TICKS)
BASIC = f"WITH {_s()} SELECT p.key, p.i, q.i AS j FROM s AS p JOIN s AS q ON p.key = q.key AND q.i BETWEEN p.i + 2 AND p.i + 4 JOIN s AS m ON m.key = p.key AND m.i BETWEEN p.i AND q.i GROUP BY p.key, p.i, q.i HAVING max(m.v) - min(m.v) > 20000 AND avg(m.v) > 240000"
_basic = lambda x: Bool("and", ((call("max", x) - call("min", x)) > 20000, call("avg", x) > 240000))
add("agg_basic", kernel(one(_basic, 2, 4)), BASIC)
add("agg_basic_direct", kernel(one(_basic, 2, 4), share=False), BASIC)
add("agg_first_last", relational(one(lambda x: wl.difference(x) > 10000)), PAIRS + " SELECT key, i, j FROM a WHERE j - i BETWEEN 1 AND 5 AND v1 - v0 > 10000")


# ---- rewrites and plans: the same matches


def _supp(spark: SparkSession, sf_dir: str) -> DataFrame:
    return series(spark, sf_dir, "walk_supp")


def _unrewritten(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Windows left as leaves of their own."""
    from .plans.logical import build
    from .plans.optimizer import rule_plan

    query = wl.w_rebound()
    tree = build(query)
    return find(series(spark, sf_dir, V), query, plan=rule_plan(tree), chunk=1 << 20)


add("rw_embed", lambda s, d: _unrewritten(s, d), o.REBOUND)
add("rw_push", kernel(wl.w_rebound), o.REBOUND)
add("seg_chunked", kernel(wl.w_vee, "walk_supp", chunk=64), o.vee())
for _order in ("left", "right"):
    for _binary in ("merge", "probe"):
        add(f"rule_{_binary}_{_order}", lambda s, d, p=f"{_binary}_{_order}": find(_supp(s, d), wl.w_vee(), plan=p), o.vee())
        for _pnot in ("", "_pnot"):
            add(f"rule_sell_{_binary}_{_order}{_pnot}", lambda s, d, p=f"{_binary}_{_order}{_pnot}": find(_supp(s, d), wl.w_limit_sell(), plan=p), o.limit_sell())
add("base_batch", lambda s, d: find(_supp(s, d), wl.w_vee(), plan="batch"), o.vee())
add("base_no_sharing", lambda s, d: find(_supp(s, d), wl.w_vee(), plan="batch", share=False), o.vee())
for _w in (5, 10, 20, 40):
    add(f"micro_leaf_eval_{_w}", lambda s, d, w=_w: find(_supp(s, d), one(lambda x: wl.fit(x) <= -0.7, 1, w)(), share=False), f"WITH {o.sums('walk_supp')}, {o.segs('g', 1, _w)} SELECT key, i, j FROM g WHERE r2 <= -0.7")
    add(f"micro_leaf_index_{_w}", lambda s, d, w=_w: find(_supp(s, d), one(lambda x: wl.fit(x) <= -0.7, 1, w)(), plan="merge_left"), f"WITH {o.sums('walk_supp')}, {o.segs('g', 1, _w)} SELECT key, i, j FROM g WHERE r2 <= -0.7")
for _a in (0.1, 0.3, 0.5, 0.7, 0.9):
    for _p in ("merge_left", "probe_left", "probe_right"):
        add(f"micro_chain_{_p}_{int(_a * 10)}", lambda s, d, a=_a, p=_p: find(_supp(s, d), wl.w_vee(fall=-a, rise=a, leg=4, span=20), plan=p), f"WITH {o.sums('walk_supp')}, {o.segs('g', 4, 16)} SELECT DISTINCT d.key, d.i, u.j FROM g AS d JOIN g AS u ON d.key = u.key AND d.j = u.i WHERE d.r2 <= -{_a} AND u.r2 >= {_a} AND u.j - d.i <= 20")


def _no_drop(w: int) -> Query:
    return _q(lambda b: both(neg(chain(b.segment("DROP", wl.ratio("DROP", "<", 0.95)), b.anyseg("AFTER"))), b.window("W", steps(1, w))))


for _w in (5, 10, 20, 40):
    for _p in ("merge_left", "merge_left_pnot"):
        add(f"micro_not_{'probe' if 'pnot' in _p else 'mat'}_{_w}", lambda s, d, w=_w, p=_p: find(_supp(s, d), _no_drop(w), plan=p), f"WITH {_s(source='walk_supp')} SELECT p.key, p.i, q.i AS j FROM s AS p JOIN s AS q ON p.key = q.key AND q.i BETWEEN p.i + 1 AND p.i + {_w} JOIN s AS m ON m.key = p.key AND m.i BETWEEN p.i AND q.i GROUP BY p.key, p.i, q.i HAVING NOT bool_or(p.v > 0 AND m.v / p.v < 0.95)")


def chosen(query: Query, stats: Stats) -> list[str]:
    return optimize(prepare(query), stats).ops()
