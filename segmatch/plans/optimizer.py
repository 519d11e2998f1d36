"""Choice of plans: dynamic programming over all orders and operators, rule-made plans, plan enumeration."""

from __future__ import annotations

import math
from collections.abc import Callable, Iterator
from dataclasses import dataclass, replace
from itertools import combinations, product

from ..functions.aggregates import REGISTRY
from ..functions.evaluate import aggregates_of
from ..lang.expr import TRUE, variables
from ..lang.pattern import Window
from .cost import Costs, Stats, expected_distinct, junction_size
from .logical import Node
from .physical import Plan


class IllegalPlan(ValueError):
    pass


def part(node: Node, kids: tuple[Node, ...], whole: bool) -> Node:
    """The node of some consecutive (or some) children; windows of the whole apply to all of them only."""
    if len(kids) == 1 and not whole:
        return kids[0]
    if whole:
        return replace(node, kids=kids)
    names = {n for k in kids for n in k.names()}
    post = tuple((n, e) for n, e in node.post if variables(e) | {n} <= names)
    if node.kind == "chain":
        known = (*node.windows, *node.within)
        return replace(node, kids=kids, windows=(), within=tuple(dict.fromkeys(Window(0, w.hi, w.kind) for w in known if w.hi is not None)), post=post)
    return replace(node, kids=kids, post=post)


def has_index(node: Node) -> bool:
    return any(REGISTRY[c.name].build is not None for c in aggregates_of(node.cond))


def crossing(node: Node, left: Node, right: Node) -> bool:
    """Whether a condition of the node needs matches of both sides."""
    a, b = set(left.names()), set(right.names())
    return any((variables(e) | {n}) & a and (variables(e) | {n}) & b for n, e in node.post)


@dataclass
class Choice:
    """What the search may use."""

    probe: bool = True
    pad: bool = True
    gap: bool = True
    share: bool = True


class Optimizer:
    """Least-cost plans; a plan that is probed often is chosen by its cost a probe, what is paid once put aside."""

    def __init__(self, stats: Stats, choice: Choice | None = None):
        self.costs = Costs(stats)
        self.s, self.choice = stats, choice or Choice()
        self._memo: dict = {}

    def best(self, node: Node, a: float | None = None, b: float | None = None, times: float = 1.0) -> Plan:
        a, b = (self.s.n if x is None else x for x in (a, b))
        often = max(0, round(math.log(max(times, 1.0), 8)))  # how often it is probed matters roughly only
        key = (node, round(a, 3), round(b, 3), often)
        if key not in self._memo:
            plans = list(self._plans(node, a, b, 8.0**often))
            self._memo[key] = min(plans, key=lambda p: repeated(p, 8.0**often))
        return self._memo[key]

    def _made(self, op: str, node: Node, kids: tuple[Plan, ...], cost: float, a: float, b: float, once: float) -> Plan:
        rows = self.costs.card(node, a, b)
        return Plan(op, node, kids, cost + self.costs.post(node, rows), rows, once)

    def _plans(self, node: Node, a: float, b: float, times: float = 1.0) -> Iterator[Plan]:
        c, w = self.costs, self.s.weights
        if node.kind == "leaf":
            for op in scan_ops(node, self.choice.share):
                cost, once = c.scan(op, node, a, b)
                yield self._made(op, node, (), cost, a, b, once)
        elif node.kind == "either":
            kids = tuple(self.best(k, a, b, times) for k in node.kids)
            rows = sum(k.rows for k in kids) + c.card(node, a, b)
            yield self._made("either_merge", node, kids, w["either_merge"] * rows + sum(k.cost for k in kids), a, b, sum(k.once for k in kids))
        elif node.kind == "neg":
            kid = self.best(node.kids[0], a, b, times)
            out = c.card(node, a, b)
            yield self._made("not_materialized", node, (kid,), w["not_materialized"] * (kid.rows + out) + kid.cost, a, b, kid.once)
            if self.choice.probe:
                probes = c.card_in(node, a, b) / max(c.card(node.kids[0], 1, 1), 1)
                one = self.best(node.kids[0], 1, 1, times * probes)
                yield self._made("not_probe", node, (one,), w["not_probe"] * (one.rows + out) + repeated(one, probes), a, b, one.once)
        elif node.kind == "rep":
            m = junction_size(a, b, self.s.n)
            kid = self.best(node.kids[0], m, m, times)
            yield self._made("repeat_materialized", node, (kid,), w["repeat_materialized"] * (kid.rows + c.card(node, a, b)) + kid.cost, a, b, kid.once)
        elif node.kind == "chain":
            for at in range(1, len(node.kids)):
                left = part(node, node.kids[:at], False)
                right = part(node, node.kids[at:], False)
                yield from self._chain(node, left, right, a, b, times)
            if self.choice.gap:
                for at in range(1, len(node.kids) - 1):
                    if node.kids[at].always and not node.points_only:
                        yield self._gap(node, at, a, b, times)
        else:
            for some in _splits(len(node.kids)):
                left = part(node, tuple(node.kids[x] for x in some), False)
                right = part(node, tuple(k for x, k in enumerate(node.kids) if x not in some), False)
                yield from self._both(node, left, right, a, b, times)

    def _chain(self, node: Node, left: Node, right: Node, a: float, b: float, times: float) -> Iterator[Plan]:
        c, w = self.costs, self.s.weights
        m, out = junction_size(a, b, self.s.n), self.costs.card(node, a, b)
        l, r = self.best(left, a, m, times), self.best(right, m, b, times)
        crossed = crossing(node, left, right)
        if not crossed or not self.choice.probe:
            yield self._made("chain_merge", node, (l, r), w["chain_merge"] * (l.rows + r.rows + out) + l.cost + r.cost, a, b, l.once + r.once)
        if self.choice.probe:
            probes = expected_distinct(l.rows, m)
            cost, probed = probing(self.best(right, 1, b, times * probes), probes, r, self.s.together)
            yield self._made("chain_probe_right", node, (l, probed), w["chain_probe_right"] * (l.rows + out) + l.cost + cost, a, b, l.once + probed.once)
            if not crossed:
                probes = expected_distinct(r.rows, m)
                cost, probed = probing(self.best(left, a, 1, times * probes), probes, l, self.s.together)
                yield self._made("chain_probe_left", node, (probed, r), w["chain_probe_left"] * (r.rows + out) + r.cost + cost, a, b, r.once + probed.once)
        if self.choice.pad and left.always and not right.points_only:
            yield self._made("chain_pad_left", node, (self.best(left, 1, 1), r), w["chain_pad_left"] * (r.rows + out) + r.cost, a, b, r.once)
        if self.choice.pad and right.always and not left.points_only:
            yield self._made("chain_pad_right", node, (l, self.best(right, 1, 1)), w["chain_pad_right"] * (l.rows + out) + l.cost, a, b, l.once)

    def _gap(self, node: Node, at: int, a: float, b: float, times: float) -> Plan:
        m, out = junction_size(a, b, self.s.n), self.costs.card(node, a, b)
        l = self.best(part(node, node.kids[:at], False), a, m, times)
        r = self.best(part(node, node.kids[at + 1 :], False), m, b, times)
        middle = self.best(node.kids[at], 1, 1)
        return self._made("chain_gap", node, (l, middle, r), self.s.weights["chain_gap"] * (l.rows + r.rows + out) + l.cost + r.cost, a, b, l.once + r.once)

    def _both(self, node: Node, left: Node, right: Node, a: float, b: float, times: float) -> Iterator[Plan]:
        c, w = self.costs, self.s.weights
        out = c.card(node, a, b)
        l, r = self.best(left, a, b, times), self.best(right, a, b, times)
        crossed = crossing(node, left, right)
        if not crossed or not self.choice.probe:
            yield self._made("both_merge", node, (l, r), w["both_merge"] * (l.rows + r.rows + out) + l.cost + r.cost, a, b, l.once + r.once)
        if self.choice.probe:
            sel = max(c.window(node, 1, 1), 1e-9)
            rows_l, rows_r = c.probes(left, a, b), c.probes(right, a, b)
            probed = self.best(right, 1, 1, times * rows_l / sel)
            yield self._made("both_probe_right", node, (l, probed), w["both_probe_right"] * (rows_l + out) + l.cost + repeated(probed, rows_l / sel), a, b, l.once + probed.once)
            if not crossed:
                probed = self.best(left, 1, 1, times * rows_r / sel)
                yield self._made("both_probe_left", node, (probed, r), w["both_probe_left"] * (rows_r + out) + r.cost + repeated(probed, rows_r / sel), a, b, r.once + probed.once)


def repeated(plan: Plan, times: float) -> float:
    """The cost of running a plan so many times: what is paid once, and the rest as often."""
    return plan.once + times * (plan.cost - plan.once)


def probing(one: Plan, times: float, whole: Plan, together: bool) -> tuple[float, Plan]:
    """The cost of probing, and the plan to probe; probes that run together cost no more than the whole space."""
    cost = repeated(one, times)
    return (whole.cost, whole) if together and whole.cost < cost else (cost, one)


def scan_ops(node: Node, share: bool = True) -> list[str]:
    if node.cond == TRUE:
        return ["scan_window"]
    return ["scan_eval", "scan_index"] if share and has_index(node) else ["scan_eval"]


def _splits(n: int) -> Iterator[tuple[int, ...]]:
    """One side of each split of n things in two, the side with the first."""
    for size in range(n - 1):
        for rest in combinations(range(1, n), size):
            yield (0, *rest)


def optimize(tree: Node, stats: Stats, allow_probe: bool = True, share: bool = True, pad: bool = True) -> Plan:
    """The plan of least estimated cost."""
    return Optimizer(stats, Choice(probe=allow_probe, share=share, pad=pad)).best(tree)


def rule_plan(tree: Node, order: str = "left", binary: str = "merge", neg: str = "materialized", share: bool = True) -> Plan:
    """A plan by rule: left- or right-deep, merging or probing, an index wherever there is one.

    Left-deep plans probe the right side, right-deep ones the left side; where a
    condition's references forbid that, the legal side is probed.
    """

    def of(node: Node) -> Plan:
        if node.kind == "leaf":
            return Plan(scan_ops(node, share)[-1], node)
        if node.kind == "either":
            return Plan("either_merge", node, tuple(of(k) for k in node.kids))
        if node.kind == "neg":
            return Plan("not_probe" if neg == "probe" else "not_materialized", node, (of(node.kids[0]),))
        if node.kind == "rep":
            return Plan("repeat_materialized", node, (of(node.kids[0]),))
        at = len(node.kids) - 1 if order == "left" else 1
        left, right = part(node, node.kids[:at], False), part(node, node.kids[at:], False)
        crossed = crossing(node, left, right)
        kind = "both" if node.kind == "both" else "chain"
        op = f"{kind}_merge" if binary == "merge" and not crossed else f"{kind}_probe_{'right' if order == 'left' or crossed else 'left'}"
        return Plan(op, node, (of(left), of(right)))

    return of(tree)


RULES = [("left", "merge"), ("right", "merge"), ("left", "probe"), ("right", "probe")]


def enumerate_plans(tree: Node, choice: Choice | None = None) -> Iterator[Plan]:
    """All legal plans of a tree (for small trees)."""
    choice = choice or Choice(pad=False, gap=False)

    def of(node: Node) -> list[Plan]:
        if node.kind == "leaf":
            return [Plan(op, node) for op in scan_ops(node, choice.share)]
        if node.kind in ("either", "neg", "rep"):
            ops = {"either": ["either_merge"], "neg": ["not_materialized", "not_probe"] if choice.probe else ["not_materialized"], "rep": ["repeat_materialized"]}[node.kind]
            return [Plan(op, node, kids) for op in ops for kids in product(*(of(k) for k in node.kids))]
        kind = "both" if node.kind == "both" else "chain"
        if kind == "chain":
            splits = [(part(node, node.kids[:at], False), part(node, node.kids[at:], False)) for at in range(1, len(node.kids))]
        else:
            splits = [(part(node, tuple(node.kids[x] for x in some), False), part(node, tuple(k for x, k in enumerate(node.kids) if x not in some), False)) for some in _splits(len(node.kids))]
        out = []
        for left, right in splits:
            crossed = crossing(node, left, right)
            ops = ([] if crossed else [f"{kind}_merge"]) + ([f"{kind}_probe_right"] + ([] if crossed else [f"{kind}_probe_left"]) if choice.probe else [])
            out += [Plan(op, node, kids) for op in ops for kids in product(of(left), of(right))]
        return out

    yield from of(tree)


def estimate(plan: Plan, stats: Stats, a: float | None = None, b: float | None = None) -> float:
    """Estimated cost of a given plan."""
    c, w, n = Costs(stats), stats.weights, stats.n

    def of(p: Plan, a: float, b: float) -> Plan:
        """The plan with its cost over ranges of sizes a and b."""
        node, m = p.node, junction_size(a, b, n)
        out = c.card(node, a, b)

        def made(cost: float, *kids: Plan) -> Plan:
            return Plan(p.op, node, (), cost + c.post(node, out), out, sum(k.once for k in kids))

        if p.op.startswith("scan"):
            cost, once = c.scan(p.op, node, a, b)
            return Plan(p.op, node, (), cost + c.post(node, out), out, once)
        if p.op == "either_merge":
            kids = [of(k, a, b) for k in p.kids]
            return made(w[p.op] * (sum(k.rows for k in kids) + out) + sum(k.cost for k in kids), *kids)
        if p.op == "not_probe":
            one = of(p.kids[0], 1, 1)
            return made(w[p.op] * (one.rows + out) + repeated(one, c.card_in(node, a, b) / max(one.rows, 1)), one)
        if p.op in ("not_materialized", "repeat_materialized"):
            kid = of(p.kids[0], a, b) if p.op == "not_materialized" else of(p.kids[0], m, m)
            return made(w[p.op] * (kid.rows + out) + kid.cost, kid)
        if p.op.startswith("chain"):
            left, right = p.kids[0], p.kids[-1]
            l, r = of(left, a, m), of(right, m, b)
            if p.op in ("chain_merge", "chain_gap"):
                return made(w[p.op] * (l.rows + r.rows + out) + l.cost + r.cost, l, r)
            if p.op == "chain_probe_right":
                cost, probed = probing(of(right, 1, b), expected_distinct(l.rows, m), r, stats.together)
                return made(w[p.op] * (l.rows + out) + l.cost + cost, l, probed)
            if p.op == "chain_probe_left":
                cost, probed = probing(of(left, a, 1), expected_distinct(r.rows, m), l, stats.together)
                return made(w[p.op] * (r.rows + out) + r.cost + cost, r, probed)
            core = r if p.op == "chain_pad_left" else l
            return made(w[p.op] * (core.rows + out) + core.cost, core)
        left, right = p.kids
        l, r, sel = of(left, a, b), of(right, a, b), max(c.window(node, 1, 1), 1e-9)
        if p.op == "both_merge":
            return made(w[p.op] * (l.rows + r.rows + out) + l.cost + r.cost, l, r)
        first, second = (l, of(right, 1, 1)) if p.op == "both_probe_right" else (r, of(left, 1, 1))
        rows = c.probes(first.node, a, b)
        return made(w[p.op] * (rows + out) + first.cost + repeated(second, rows / sel), first, second)

    return of(plan, n if a is None else a, n if b is None else b).cost


def check_refs(plan: Plan) -> None:
    """Raise unless every referenced segment is matched before a condition that needs it is tried by probing."""
    for p in plan.walk():
        if p.op in ("chain_merge", "both_merge", "chain_probe_left", "both_probe_left") and len(p.kids) == 2 and crossing(p.node, p.kids[0].node, p.kids[1].node):
            raise IllegalPlan(f"{p.op} across a reference: {[str(e) for _, e in p.node.post]}")


PlanMaker = Callable[[Node, Stats], Plan]


def plan_by_name(name: str) -> PlanMaker:
    """auto, batch, or a rule such as merge_left, probe_right, probe_left_pnot."""
    if name == "auto":
        return lambda tree, stats: optimize(tree, stats)
    if name == "batch":
        return lambda tree, stats: optimize(tree, stats, allow_probe=False)
    words = name.split("_")
    return lambda tree, stats: rule_plan(tree, words[1], words[0], "probe" if words[-1] == "pnot" else "materialized")
