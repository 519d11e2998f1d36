"""The experiment workloads as queries, with their parameter grids.

Each function gives a query over a series table of ``sources.series``; ``GRIDS``
lists the instances of each, ``DEFAULT`` the one that is registered.
"""

from __future__ import annotations

from collections.abc import Callable
from typing import Any

from .lang.expr import Bool, Call, Const, Expr, Field, Op
from .lang.pattern import Builder, Query, both, chain, neg, rep, steps, time_window


def fit(name: str, y: str = "v") -> Expr:
    return Call("lin_r2_signed", (Field(name, "i"), Field(name, y)))


def first(name: str, c: str = "v") -> Expr:
    return Call("first", (Field(name, c),))


def last(name: str, c: str = "v") -> Expr:
    return Call("last", (Field(name, c),))


def ratio(name: str, sign: str, bound: float, reverse: bool = False) -> Expr:
    """last / first (or first / last) against a bound; false where the divisor is not positive."""
    a, b = (last(name), first(name)) if reverse else (first(name), last(name))
    return Bool("and", (Op(">", a, Const(0)), Op(sign, Op("/", b, a), Const(bound))))


def difference(name: str) -> Expr:
    return Op("-", last(name), first(name))


def w_vee(fall: float = -0.7, rise: float = 0.7, leg: int = 10, span: int = 30) -> Query:
    """A falling line, then a rising one."""
    b = Builder()
    leg_w, whole = b.window("LEG", steps(leg, None)), b.window("SPAN", steps(0, span))
    down, up = b.segment("DOWN", fit("DOWN") <= fall), b.segment("UP", fit("UP") >= rise)
    return b.query(both(chain(both(down, leg_w), both(up, leg_w)), whole))


def w_head_shoulders(t: float = 0.7, r1: float = 1.1, r2: float = 1.0, span: int = 40) -> Query:
    """Shoulder, head and shoulder out of six lines."""
    b = Builder()
    leg = b.window("LEG", steps(2, 9))
    up = [b.segment(f"UP{k}", fit(f"UP{k}") >= t) for k in (1, 2, 3)]
    down = [b.segment(f"DOWN{k}", fit(f"DOWN{k}") <= -t) for k in (1, 2, 3)]
    to_head, from_head = b.segment("TO_HEAD", ratio("TO_HEAD", ">", r1)), b.segment("FROM_HEAD", ratio("FROM_HEAD", ">", r1, True))
    above, below = b.segment("ABOVE", ratio("ABOVE", ">", r2)), b.segment("BELOW", ratio("BELOW", ">", r2, True))
    rising = both(chain(both(down[0], leg), both(up[1], leg, to_head)), above)
    falling = both(chain(both(down[1], leg, from_head), both(up[2], leg)), below)
    return b.query(both(chain(both(up[0], leg), rising, falling, both(down[2], leg)), b.window("SPAN", steps(0, span))))


def w_outlier_rise(t: float = 0.7, context: int = 5, z: float = 1.8, leg: int = 15) -> Query:
    """A rising line up to an outlying point, and another after it."""
    b = Builder()
    out = b.point("OUT", Call("outlier_score", (Field("OUT", "v"), Const(context))) > z)
    w = b.window("LEG", steps(1, leg))
    up = [b.segment(f"UP{k}", fit(f"UP{k}") >= t) for k in (1, 2)]
    return b.query(both(chain(both(up[0], w), out, both(up[1], w)), b.window("SPAN", steps(0, 2 * leg))))


def w_rebound(t: float = 0.7, fall: float = 0.9, rise: float = 1.1, span: int = 20) -> Query:
    """A rise, then a steep fall and a rise that together gain."""
    b = Builder()
    up = [b.segment(f"UP{k}", fit(f"UP{k}") >= t) for k in (1, 2)]
    down, steep = b.segment("DOWN", fit("DOWN") <= -t), b.segment("STEEP", ratio("STEEP", "<", fall))
    gain = b.segment("GAIN", ratio("GAIN", ">", rise))
    return b.query(both(chain(up[0], both(chain(both(down, steep), up[1]), gain)), b.window("SPAN", steps(0, span))))


def _snap(b: Builder, drop: int, r2: float, fused: bool) -> Any:
    w = b.window("SHORT", steps(1, 5))
    if fused:
        core = both(b.segment("DROP", Bool("and", (fit("DROP") <= -r2, difference("DROP") < -drop))), w)
    else:
        core = both(b.segment("DOWN", fit("DOWN") <= -r2), b.segment("DROP", difference("DROP") < -drop), w)
    return chain(b.anyseg("BEFORE"), core, b.anyseg("AFTER"))


def _warm(b: Builder, z: float) -> Any:
    return b.segment("WARM", Call("trend_score", (Field("WARM", "v"),)) >= z)


def w_cold_snap(drop: int = 100, r2: float = 0.85, z: float = 3.0, fused: bool = False) -> Query:
    """A short steep fall inside a longer stretch with a rising trend."""
    b = Builder()
    return b.query(both(_snap(b, drop, r2, fused), _warm(b, z), b.window("SPAN", steps(25, 30))))


def w_no_cold_snap(drop: int = 100, r2: float = 0.85, z: float = 3.0) -> Query:
    """A stretch with a rising trend and no short steep fall inside."""
    b = Builder()
    return b.query(both(neg(_snap(b, drop, r2, False)), _warm(b, z), b.window("SPAN", steps(25, 30))))


def w_repeat_cycle(t: float = 0.7, r: float = 1.2, k: int = 1, stretch: int = 12, gap: int = 2, cycle: int = 30) -> Query:
    """Cycles of fixed length, k in a row: a rising and a falling stretch with a gap between, padded."""
    b = Builder()
    w, g = b.window("STRETCH", steps(stretch, stretch)), b.window("GAP", steps(gap, gap))
    up = both(b.segment("UP", fit("UP") >= t), b.segment("RISE", ratio("RISE", ">", r)), w)
    down = both(b.segment("DOWN", fit("DOWN") <= -t), b.segment("FALL", ratio("FALL", "<", 1 / r)), w)
    one = both(chain(b.anyseg("BEFORE"), up, g, down, b.anyseg("AFTER")), b.window("CYCLE", steps(cycle, cycle)))
    return b.query(one if k == 1 else rep(one, k, k))


def w_limit_sell(rise: float = 1.3, fall: float = 0.9, span: int = 20) -> Query:
    """A gain with no beginning that falls under a bound."""
    b = Builder()
    gain, loss = b.segment("RISE", ratio("RISE", ">", rise)), b.segment("FALL", ratio("FALL", "<", fall))
    return b.query(both(gain, b.window("SPAN", steps(0, span)), neg(chain(loss, b.anyseg("AFTER")))))


def w_three_rises(ticker: int = 7, hours: int = 24) -> Query:
    """Three points of one ticker, each higher than the one before."""
    b = Builder()
    a = [b.point(f"A{k}", Field(f"A{k}", "ticker").eq(ticker)) for k in (1, 2, 3)]
    inc = [b.point(f"INC{k}", Field(f"INC{k}", "v") > Field(f"A{k}", "v")) for k in (1, 2)]
    w = [b.anyseg(f"W{k}") for k in (1, 2)]
    return b.query(both(chain(a[0], w[0], both(a[1], inc[0]), w[1], both(a[2], inc[1])), b.window("SPAN", time_window(0, hours, "HOUR"))))


def w_fall_chain(ticker: int = 7, hours: int = 24) -> Query:
    """One or more falling pairs of points of one ticker, end to start."""
    b = Builder()
    a = [b.point(f"A{k}", Field(f"A{k}", "ticker").eq(ticker)) for k in (1, 2)]
    pair = both(chain(a[0], b.anyseg("W"), a[1]), b.segment("FALL", last("FALL") < first("FALL")))
    return b.query(both(rep(pair, 1, None), b.window("SPAN", time_window(0, hours, "HOUR"))))


def _groups(b: Builder) -> Any:
    w = b.window("STEP", steps(1, 1))
    fall, rise = b.segment("FALL", last("FALL") < first("FALL")), b.segment("RISE", last("RISE") > first("RISE"))
    return chain(rep(both(fall, w), 1, None), rep(both(rise, w), 1, None)), w


def w_zigzag_equal(r: float = 0.925, k: int = 2, span: int = 30, whole: bool = False) -> Query:
    """A large fall of one step, then k groups of falling and rising steps with as many of both."""
    b = Builder()
    group, w = _groups(b)
    big = both(b.segment("BIG", ratio("BIG", "<", r)), w)
    equal = b.segment("EQUAL", Call("net_ticks", (Field("EQUAL", "v"),)).eq(0))
    zigzag = group if k == 1 else rep(group, k, k)
    body = both(chain(big, zigzag), equal) if whole else chain(big, both(zigzag, equal))
    return b.query(both(body, b.window("SPAN", steps(0, span))))


def w_zigzag_recover(r: float = 0.925, span: int = 30, repeated: bool = True) -> Query:
    """A large fall of one step, groups of falling and rising steps, and a recovery over all."""
    b = Builder()
    group, w = _groups(b)
    big = both(b.segment("BIG", ratio("BIG", "<", r)), w)
    whole = b.segment("RECOVER", last("RECOVER") >= first("RECOVER"))
    return b.query(both(chain(big, rep(group, 1, None) if repeated else group), whole, b.window("SPAN", steps(0, span))))


def w_index_corr(bound: float = 0.95, lo: int = 9, hi: int = 14) -> Query:
    """Stretches where a series moves with a reference (column ``ref``)."""
    b = Builder()
    return b.query(both(b.segment("ALIKE", Call("corr", (Field("ALIKE", "v"), Field("ALIKE", "ref"))) >= bound), b.window("SPAN", steps(lo, hi))))


def w_ref_corr(bound: float = 0.95, t: float = 0.7, lo: int = 2, hi: int = 5) -> Query:
    """A rise, a fall, then a stretch that correlates with the matched rise."""
    b = Builder()
    w = b.window("LEG", steps(lo, hi))
    up, down = b.segment("UP", fit("UP") >= t), b.segment("DOWN", fit("DOWN") <= -t)
    like = b.segment("LIKE", Call("corr", (Field("LIKE", "v"), Field("UP", "v"))) >= bound)
    return b.query(chain(both(up, w), both(down, w), both(like, w)))


#: Name: (query, series, default parameters, grid).
WORKLOADS: dict[str, tuple[Callable[..., Query], str, list[dict[str, Any]]]] = {
    "w_vee": (w_vee, "walk_supp", [{"rise": r, "span": s} for r in (0.7, 0.9, 1.0) for s in (20, 25, 30)]),
    "w_head_shoulders": (w_head_shoulders, "walk_supp", [{"r1": a, "r2": b, "span": s} for a in (1.1, 1.15) for b in (1.0, 1.05, 1.11) for s in (30, 40)]),
    "w_outlier_rise": (w_outlier_rise, "walk_user", [{"context": c, "z": z} for c in (3, 5, 7) for z in (1.5, 1.8, 2.0)]),
    "w_rebound": (w_rebound, "walk_user", [{"fall": f, "rise": r, "span": s} for f in (0.85, 0.9, 0.95) for r in (1.05, 1.1) for s in (15, 20)]),
    "w_cold_snap": (w_cold_snap, "smooth_nation", [{"drop": d, "r2": r} for d in (100, 125, 150) for r in (0.85, 0.9, 0.95)]),
    "w_repeat_cycle": (w_repeat_cycle, "smooth_global", [{"r": r, "k": k} for r in (1.2, 1.35, 1.5) for k in (1, 2, 3)]),
    "w_limit_sell": (w_limit_sell, "walk_supp", [{"rise": r, "fall": f, "span": s} for r in (1.3, 1.5) for f in (0.7, 0.8, 0.9) for s in (15, 20)]),
    "w_three_rises": (w_three_rises, "stream_global", [{"hours": h} for h in (6, 12, 18, 24, 30)]),
    "w_fall_chain": (w_fall_chain, "stream_global", [{"hours": h} for h in (6, 12, 24, 48, 72)]),
    "w_zigzag_equal": (w_zigzag_equal, "walk_supp", [{"r": 0.95 - 0.025 * x, "k": k} for k in (1, 2, 3) for x in range(9)]),
    "w_zigzag_recover": (w_zigzag_recover, "walk_supp", [{"r": 0.95 - 0.025 * x} for x in range(9)]),
    "w_index_corr": (w_index_corr, "walk_supp_ref", [{"bound": x} for x in (0.9, 0.95)]),
    "w_ref_corr": (w_ref_corr, "walk_user", [{"bound": x} for x in (0.9, 0.95)]),
    "w_no_cold_snap": (w_no_cold_snap, "smooth_nation", [{"drop": d} for d in (100, 150)]),
}
