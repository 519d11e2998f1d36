"""Cardinalities and costs of plans from the sizes of their search spaces.

A space is known by its numbers of allowed starts and ends (a, b); a chain's
junction then has m positions. Cardinalities belong to logical nodes and are the
same for all their plans; costs add weights times rows for each operator, and
for conditions with aggregates the cost of building, looking up or evaluating.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from ..functions.aggregates import REGISTRY
from ..functions.evaluate import aggregates_of
from ..lang.expr import TRUE
from ..lang.pattern import Window
from .logical import Node

# Nanoseconds for each row of an operator, as published for another machine; refit by ``calibrate_ops``.
OPERATOR_WEIGHTS = {
    "scan_window": 193.0,
    "scan_eval": 502.0,
    "scan_index": 501.0,
    "post_filter": 502.0,
    "chain_merge": 671.0,
    "chain_probe_right": 1583.0,
    "chain_probe_left": 1583.0,
    "chain_gap": 671.0,
    "chain_pad_left": 193.0,
    "chain_pad_right": 193.0,
    "either_merge": 747.0,
    "not_materialized": 440.0,
    "not_probe": 2168.0,
    "repeat_materialized": 1577.0,
    "both_merge": 588.0,
    "both_probe_left": 2077.0,
    "both_probe_right": 2077.0,
}
# Fixed values: (build, lookup, direct) nanoseconds for each unit of the aggregate's shape.
AGGREGATE_WEIGHTS = {
    "lin_r2": (380.0, 0.0, 903.0),
    "lin_r2_signed": (380.0, 0.0, 903.0),
    "corr": (380.0, 0.0, 903.0),
    "trend_score": (761.0, 0.0, 99.0),
    "outlier_score": (0.0, 0.0, 34.0),
}
#: The same for the array executor, whose operators work on whole arrays: fitted by ``calibrate_ops`` and ``calibrate_aggs`` and rounded.
KERNEL_WEIGHTS = OPERATOR_WEIGHTS | {
    "scan_window": 65.0,
    "scan_eval": 100.0,
    "scan_index": 100.0,
    "post_filter": 100.0,
    "chain_merge": 520.0,
    "chain_probe_right": 520.0,
    "chain_probe_left": 520.0,
    "chain_gap": 520.0,
    "chain_pad_left": 90.0,
    "chain_pad_right": 90.0,
    "either_merge": 90.0,
    "not_materialized": 350.0,
    "not_probe": 210.0,
    "repeat_materialized": 1800.0,
    "both_merge": 180.0,
    "both_probe_left": 200.0,
    "both_probe_right": 200.0,
}
KERNEL_AGGREGATES = {
    "lin_r2": (60.0, 80.0, 90.0),
    "lin_r2_signed": (60.0, 80.0, 90.0),
    "corr": (60.0, 80.0, 90.0),
    "trend_score": (60.0, 60.0, 16.0),
    "outlier_score": (0.0, 0.0, 7.0),
}
_DEFAULT_AGGREGATE = (380.0, 0.0, 100.0)


def junction_size(a: float, b: float, n: float) -> float:
    """Expected number of positions where the parts of a chain can meet."""
    return n / 3 if a == 1 and b == 1 else max(a, b)


def expected_distinct(draws: float, m: float) -> float:
    """Expected number of different items among uniform draws with replacement from m."""
    if m <= 1:
        return min(draws, 1.0)
    return m * (1 - (1 - 1 / m) ** draws)


def sel_window(w: Window, a: float, b: float, n: float) -> float:
    """Share of the start-end pairs of a space that lie in a step window and in order."""
    a, b, n = (max(1, round(x)) for x in (a, b, n))
    lo, hi = w.lo, n - 1 if w.hi is None else min(w.hi, n - 1)
    if hi < lo:
        return 0.0
    if a == 1 and b == 1:
        total = n * (n + 1) / 2
        return sum_distances(lo, hi, n) / total
    m = max(a, b)
    hi = min(hi, m - 1)
    if hi < lo:
        return 0.0
    if min(a, b) == 1:
        return (hi - lo + 1) / m
    return sum_distances(lo, hi, m) / (a * b)


def sum_distances(lo: int, hi: int, m: int) -> float:
    """Number of pairs of m positions at distances lo..hi."""
    hi = min(hi, m - 1)
    return (hi - lo + 1) * (2 * m - lo - hi) / 2 if hi >= lo else 0.0


def sel_window_given(w: Window, parts: list[Window], n: float) -> float:
    """Share of sums of the parts' lengths (uniform in their windows) that lie in w."""
    n = max(1, round(n))
    spans = [(p.lo, n - 1 if p.hi is None else max(p.lo, min(p.hi, n - 1))) for p in parts]
    if w.lo == 0 and w.hi is None:
        return 1.0
    hi = 2 * n if w.hi is None else w.hi
    if len(spans) == 1:
        a, b = spans[0]
        return max(0, min(b, hi) - max(a, w.lo) + 1) / (b - a + 1)
    (a, b), (c, d) = spans
    total = (b - a + 1) * (d - c + 1)
    good = sum(max(0, min(d, hi - x) - max(c, w.lo - x) + 1) for x in range(a, b + 1))
    return good / total


@dataclass
class Stats:
    """Sampled statistics: series length, selectivity of each condition in its window, mean length of segments."""

    n: float = 252
    series: float = 1
    spacing: float | None = None
    selectivity: dict[str, float] = field(default_factory=dict)
    mean_rows: dict[str, float] = field(default_factory=dict)
    weights: dict[str, float] = field(default_factory=lambda: dict(OPERATOR_WEIGHTS))
    aggregates: dict[str, tuple[float, float, float]] = field(default_factory=lambda: dict(AGGREGATE_WEIGHTS))
    together: bool = False  # whether probes of one operator run at once, so that none costs more than the whole space
    kleene_term: str = "derived"  # of the two-occurrence term: derived, table or text

    def steps(self, node: Node) -> Window:
        """The node's windows in steps; time windows by the mean spacing."""
        w = node.bound()
        t = node.bound("time")
        if self.spacing and (t.lo or t.hi is not None):
            w = w.meet(Window(int(t.lo // self.spacing), None if t.hi is None else int(t.hi // self.spacing)))
        return w


class Costs:
    """Memoised cardinalities and operator costs for one tree and one set of statistics."""

    def __init__(self, stats: Stats):
        self.s = stats
        self._cards: dict = {}

    # ---- cardinalities

    def card(self, node: Node, a: float, b: float) -> float:
        key = (node, round(a, 3), round(b, 3))
        if key not in self._cards:
            self._cards[key] = self._card(node, a, b)
        return self._cards[key]

    def window(self, node: Node, a: float, b: float) -> float:
        return sel_window(self.s.steps(node), a, b, self.s.n)

    def card_in(self, node: Node, a: float, b: float) -> float:
        return a * b * self.window(node, a, b)

    def probes(self, node: Node, a: float, b: float) -> float:
        """Different segments of a node: those of chains come in many ways each, but are probed once."""
        rows = self.card(node, a, b)
        return expected_distinct(rows, self.card_in(node, a, b)) if _has_chain(node) else rows

    def _card(self, node: Node, a: float, b: float) -> float:
        s = self.s
        m = junction_size(a, b, s.n)
        if node.kind == "leaf":
            out = self.card_in(node, a, b) * (s.selectivity.get(node.name, 0.1) if node.cond != TRUE or node.point else 1.0)
        elif node.kind == "chain":
            out = self.card(node.kids[0], a, m)
            width = s.steps(node.kids[0])
            for at, kid in enumerate(node.kids[1:], 1):
                last = at == len(node.kids) - 1
                whole = s.steps(node) if last else Window(0, s.steps(node).hi)
                out = out * self.card(kid, m, b if last else m) / max(m, 1) * sel_window_given(whole, [width, s.steps(kid)], s.n)
                own = s.steps(kid)
                width = Window(width.lo + own.lo, None if width.hi is None or own.hi is None else width.hi + own.hi)
        elif node.kind == "both":
            space = max(self.card_in(node, a, b), 1e-9)
            out = space
            for kid in node.kids:
                out *= min(1.0, self.card(kid, a, b) / space)
        elif node.kind == "either":
            out = sum(self.card(k, a, b) * sel_window_given(s.steps(node), [s.steps(k)], s.n) for k in node.kids)
        elif node.kind == "neg":
            space = self.card_in(node, a, b)
            inside = self.card(node.kids[0], a, b)
            if _has_chain(node.kids[0]):
                inside = expected_distinct(inside, space)
            out = max(0.0, space - inside)
        else:
            kid = node.kids[0]
            inside = self.card(kid, m, m)
            share = a * b / (m * m)
            power = {"derived": 1, "text": 0, "table": -1}[s.kleene_term]
            w, own = s.steps(node), s.steps(kid)
            out = inside * share * sel_window_given(w, [own], s.n) + inside * inside * share / m**power * sel_window_given(w, [own, own], s.n)
        for name, _ in node.post:
            out *= s.selectivity.get(f"{name}?", 0.3)
        return out

    # ---- costs

    def aggregates(self, node: Node, how: int, size: float) -> float:
        """Cost of a condition's aggregates: how 0 build, 1 lookup, 2 direct."""
        total = 0.0
        for c in aggregates_of(node.cond):
            agg = REGISTRY[c.name]
            shape = (agg.build_shape, agg.lookup_shape, agg.direct_shape)[how]
            weight = self.s.aggregates.get(c.name, _DEFAULT_AGGREGATE)[how]
            # an index of all pairs of rows is only built as far as the window reaches
            hi = self.s.steps(node).hi
            other = min(size, hi + 1) if how == 0 and hi is not None else size
            total += weight * {"constant": 1.0, "linear": size, "quadratic": size * other}[shape]
        return total

    def mean_rows(self, node: Node) -> float:
        w = self.s.steps(node)
        hi = w.hi if w.hi is not None else self.s.n
        return self.s.mean_rows.get(node.name, (w.lo + hi) / 2 + 1)

    def scan(self, op: str, node: Node, a: float, b: float) -> tuple[float, float]:
        """The cost of a scan, and the part of it that is paid once: an index serves all spaces of a series."""
        rows_in, out = self.card_in(node, a, b), self.card(node, a, b)
        cost, once = self.s.weights[op] * (rows_in + out), 0.0
        if op == "scan_eval":
            cost += rows_in * self.aggregates(node, 2, self.mean_rows(node))
        elif op == "scan_index":
            once = self.aggregates(node, 0, self.s.n)
            cost += once + rows_in * self.aggregates(node, 1, self.mean_rows(node))
        return cost, once

    def post(self, node: Node, rows: float) -> float:
        return self.s.weights["post_filter"] * rows * 2 if node.post else 0.0


def _has_chain(node: Node) -> bool:
    return node.kind == "chain" or any(_has_chain(k) for k in node.kids)
