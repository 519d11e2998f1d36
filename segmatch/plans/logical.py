"""Logical trees: patterns with conditions and windows at their nodes, and the rewrites that place them."""

from __future__ import annotations

from dataclasses import dataclass, field, replace

from ..lang.expr import TRUE, Expr, conjunction, conjuncts, variables
from ..lang.pattern import Pattern, Query, Window, split_windows


@dataclass(frozen=True)
class Node:
    """kind: leaf, chain, either, both, neg, rep.

    ``cond`` is a leaf's condition, or of other nodes a condition on their
    output that needs references (``post``). ``windows`` bound the node's own
    segments; ``within`` are bounds that follow from its ancestors and only prune.
    """

    kind: str
    kids: tuple[Node, ...] = ()
    name: str | None = None
    cond: Expr = TRUE
    point: bool = False
    lo: int = 1
    hi: int | None = 1
    windows: tuple[Window, ...] = ()
    within: tuple[Window, ...] = ()
    post: tuple[tuple[str, Expr], ...] = field(default=())
    held: bool = False  # a condition further up needs this leaf's own segment

    @property
    def points_only(self) -> bool:
        return self.point if self.kind == "leaf" else all(k.points_only for k in self.kids)

    @property
    def nullable(self) -> bool:
        """Whether a pattern of points may match no row at all."""
        if not self.points_only or self.kind in ("leaf", "neg"):
            return False
        if self.kind == "rep":
            return self.lo == 0 or self.kids[0].nullable
        return (any if self.kind == "either" else all)(k.nullable for k in self.kids)

    @property
    def always(self) -> bool:
        """A leaf that any segment meets."""
        return self.kind == "leaf" and not self.point and self.cond == TRUE and not self.held

    def names(self) -> list[str]:
        return ([self.name] if self.kind == "leaf" and self.name else []) + [n for k in self.kids for n in k.names()]

    def bound(self, kind: str = "steps") -> Window:
        """The meeting of all own and inherited windows of a kind."""
        out = Window(0, None, kind)
        for w in (*self.windows, *self.within):
            if w.kind == kind:
                out = out.meet(w)
        return out

    def own_bound(self, kind: str = "steps") -> Window:
        out = Window(0, None, kind)
        for w in self.windows:
            if w.kind == kind:
                out = out.meet(w)
        return out

    def show(self, depth: int = 0) -> str:
        what = self.name or {"rep": f"rep {self.lo}..{'' if self.hi is None else self.hi}"}.get(self.kind, self.kind)
        extra = "".join([f" [{w.kind} {w.lo}..{'' if w.hi is None else w.hi}]" for w in self.windows], ) + "".join(f" <{w.kind} {w.lo}..{'' if w.hi is None else w.hi}>" for w in self.within)
        cond = f" : {self.cond}" if self.cond != TRUE else ""
        post = "".join(f" if {n}: {e}" for n, e in self.post)
        return "\n".join([f"{'  ' * depth}{what}{extra}{cond}{post}", *(k.show(depth + 1) for k in self.kids)])


class UnknownVariable(KeyError):
    pass


def build(query: Query) -> Node:
    """The tree of a query as written: window variables are leaves of their own."""
    seen: dict[str, int] = {}

    def of(p: Pattern) -> Node:
        if p.kind == "var":
            d = query.define(p.name)
            seen[p.name] = seen.get(p.name, 0) + 1
            own, rest = split_windows(d.cond)
            return Node("leaf", name=p.name, cond=rest, point=not d.segment, windows=tuple(own))
        return Node(p.kind, tuple(of(k) for k in p.kids), lo=p.lo, hi=p.hi)

    tree = of(query.pattern)
    return hoist(tree, query)


def hoist(tree: Node, query: Query) -> Node:
    """Move conditions that refer to other variables up to the lowest node that has matched them all."""

    def of(n: Node) -> tuple[Node, list[tuple[str, Expr]]]:
        if n.kind == "leaf":
            mine, foreign = [], []
            for c in conjuncts(n.cond):
                (foreign if variables(c) - {n.name} else mine).append(c)
            return replace(n, cond=conjunction(mine), held=bool(foreign)), [(n.name, c) for c in foreign]
        parts = [of(k) for k in n.kids]
        waiting = [w for _, ws in parts for w in ws]
        have = {x for k, _ in parts for x in k.names()}
        ready = [(name, c) for name, c in waiting if variables(c) <= have] if n.kind in ("chain", "both") else []
        return replace(n, kids=tuple(k for k, _ in parts), post=(*n.post, *ready)), [w for w in waiting if w not in ready]

    out, waiting = of(tree)
    if waiting:
        raise UnknownVariable(f"references that no match provides: {[str(c) for _, c in waiting]}")
    return out


def needed_bindings(tree: Node, wanted: set[str]) -> set[str]:
    """Variables whose segments must be carried: wanted ones and those that conditions refer to."""
    out = set(wanted)
    for name, e in tree.post:
        out |= variables(e) | {name}
    for k in tree.kids:
        out |= needed_bindings(k, set())
    return out


# ---- rewrites


def embed_windows(n: Node) -> Node:
    """Window-only parts of a conjunction become a window of the others; points get one row."""
    kids = tuple(embed_windows(k) for k in n.kids)
    n = replace(n, kids=kids)
    if n.kind == "leaf" and n.point:
        return replace(n, windows=(*n.windows, Window(0, 0)))
    if n.kind != "both":
        return n
    plain = [k for k in kids if not (k.always and k.windows and not k.post)]
    windows = tuple(w for k in kids if k.always and not k.post for w in k.windows)
    if len(plain) == len(kids):
        return n
    if not plain:
        return replace(kids[0], windows=(*windows, *n.windows))
    if len(plain) == 1 and not n.post:
        return replace(plain[0], windows=(*plain[0].windows, *windows, *n.windows))
    return replace(n, kids=tuple(replace(k, windows=(*k.windows, *windows)) for k in plain), windows=(*n.windows, *windows))


def push_windows(n: Node, inherited: tuple[Window, ...] = (), tight: bool = False) -> Node:
    """Hand windows down: whole to parts of conjunctions and alternations, upper bounds to parts of chains and repetitions."""
    within = tuple(dict.fromkeys((*n.within, *inherited)))
    n = replace(n, within=within)
    if not n.kids:
        return n
    known = (*n.windows, *within)
    if n.kind in ("both", "either", "neg"):
        return replace(n, kids=tuple(push_windows(k, known, tight) for k in n.kids))
    kids = []
    for at, k in enumerate(n.kids):
        caps = []
        for w in known:
            if w.hi is not None:
                spare = sum(least_steps(x) for i, x in enumerate(n.kids) if i != at) if tight and w.kind == "steps" and n.kind == "chain" else 0
                caps.append(Window(0, max(0, w.hi - spare), w.kind))
        kids.append(push_windows(k, tuple(caps), tight))
    return replace(n, kids=tuple(kids))


def least_steps(n: Node) -> int:
    """A lower bound on the steps of the node's segments."""
    own = n.own_bound().lo
    if n.kind == "chain":
        return max(own, sum(least_steps(k) for k in n.kids))
    if n.kind == "both":
        return max([own, *(least_steps(k) for k in n.kids)])
    if n.kind == "either":
        return max(own, min(least_steps(k) for k in n.kids))
    if n.kind == "rep":
        return max(own, n.lo * least_steps(n.kids[0]))
    return own


def simplify(n: Node) -> Node:
    """Merge windows of one kind, flatten nested chains and conjunctions without windows, mark what can't match."""
    kids = tuple(simplify(k) for k in n.kids)
    if n.kind in ("chain", "both", "either"):
        flat: list[Node] = []
        for k in kids:
            same = k.kind == n.kind and not k.windows and not k.post
            if same and n.kind == "chain" and len({x.points_only for x in (*kids, *k.kids)}) > 1:
                same = False  # the junction rule of points depends on the grouping
            flat += k.kids if same else [k]
        kids = tuple(flat)
    windows = tuple(w for kind in ("steps", "time") if (w := n.own_bound(kind)) != Window(0, None, kind))
    return replace(n, kids=kids, windows=windows)


def unsatisfiable(n: Node) -> bool:
    if any(n.bound(k).empty for k in ("steps", "time")):
        return True
    if n.kind in ("chain", "both"):
        return any(unsatisfiable(k) for k in n.kids)
    if n.kind == "either":
        return all(unsatisfiable(k) for k in n.kids)
    return n.kind == "rep" and n.lo > 0 and unsatisfiable(n.kids[0])


def prepare(query: Query, tight: bool = True) -> Node:
    """The rewritten tree that plans are made of."""
    tree = simplify(embed_windows(build(query)))
    return push_windows(tree, tight=tight)


def reach(n: Node, spacing: float | None = None) -> int | None:
    """The most steps that a match can have; None if nothing bounds it."""
    hi = n.bound().hi
    if hi is None and spacing and n.bound("time").hi is not None:
        hi = int(n.bound("time").hi // spacing) + 1
    own: int | None = None
    if n.kind == "chain":
        # parts that are all points follow each other; others share their ends
        parts = [reach(k, spacing) for k in n.kids]
        own = None if any(p is None for p in parts) else sum(parts) + (len(parts) - 1 if n.points_only else 0)
    elif n.kind == "both":
        parts = [p for p in (reach(k, spacing) for k in n.kids) if p is not None]
        own = min(parts) if parts else None
    elif n.kind == "either":
        parts = [reach(k, spacing) for k in n.kids]
        own = None if any(p is None for p in parts) else max(parts)
    elif n.kind == "rep" and n.hi is not None:
        part = reach(n.kids[0], spacing)
        own = None if part is None else part * n.hi + (max(0, n.hi - 1) if n.kids[0].points_only else 0)
    both = [x for x in (hi, own) if x is not None]
    return min(both) if both else None


def context(n: Node) -> int:
    """Rows that conditions look at outside their segment."""
    from ..lang.expr import Const, calls

    own = max([int(c.args[1].value) for c in calls(n.cond) if c.name == "outlier_score" and isinstance(c.args[1], Const)], default=0)
    return max([own, *(context(k) for k in n.kids)])


def functions_of(n: Node) -> set[str]:
    """Names of all functions in a tree's conditions."""
    from ..lang.expr import calls

    return {c.name for e in (n.cond, *[e for _, e in n.post]) for c in calls(e)}.union(*[functions_of(k) for k in n.kids])
