"""Rewriting of point-wise row patterns into segment form, rule by rule."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import replace
from itertools import permutations

from .lang.expr import TRUE, Bool, Call, Const, Expr, Field, Op, calls, conjunction, conjuncts, rename, variables
from .lang.pattern import Definition, Pattern, Query, Window, both, chain, neg, rep, var, window_call


def _map(p: Pattern, f: Callable[[Pattern], Pattern]) -> Pattern:
    kids = tuple(_map(k, f) for k in p.kids)
    return f(replace(p, kids=kids))


def _renamed(query: Query, names: dict[str, str], keep: set[str] = frozenset()) -> dict[str, Definition]:
    return {n: d if n in keep else replace(d, cond=rename(d.cond, names)) for n, d in query.defines.items()}


def _elapsed(e: Expr) -> tuple[str, str, str, int] | None:
    """(variable, form, comparison, micros) of a bound on elapsed time; form 'row' or 'whole'."""
    if not (isinstance(e, Op) and isinstance(e.right, Const) and isinstance(e.left, Op) and e.left.sign == "-"):
        return None
    a, b = e.left.left, e.left.right
    if isinstance(b, Call) and b.name == "first" and isinstance(b.args[0], Field):
        if isinstance(a, Field) and a == b.args[0]:
            return a.var, "row", e.sign, e.right.value
        if isinstance(a, Call) and a.name == "last" and a.args == b.args and b.args[0].col == "t":
            return b.args[0].var, "whole", e.sign, e.right.value
    return None


def _points(query: Query, name: str) -> bool:
    return not query.define(name).segment


def point_runs_to_segments(query: Query) -> Query:
    """Starred free points become free segments; runs bounded in time become time windows."""
    defines = dict(query.defines)
    names: dict[str, str] = {}
    fresh: dict[str, Definition] = {}

    def of(p: Pattern) -> Pattern:
        if p.kind != "rep" or p.hi is not None or p.lo > 1 or p.kids[0].kind != "var" or not _points(query, p.kids[0].name):
            return p
        x = p.kids[0].name
        cond = query.define(x).cond
        bound = _elapsed(cond)
        seg = f"{x}_SEG"
        if cond == TRUE and p.lo == 0:
            fresh[seg], names[x] = Definition(seg), seg
            return var(seg)
        if bound and bound[1] == "row" and bound[2] == "<=":
            fresh[seg], names[x] = Definition(seg, window_call(Window(0, bound[3], "time"))), seg
            if p.lo == 0:
                return var(seg)
            some = f"{x}_ROWS"
            fresh[some] = Definition(some, window_call(Window(0, None)))
            return both(var(seg), var(some))
        return p

    pattern = _map(query.pattern, of)
    if not names:
        return query
    for x in names:
        defines.pop(x, None)
    out = query.with_pattern(pattern, defines=defines | fresh)
    return replace(out, defines=_renamed(out, names))


def subset_to_segment(query: Query) -> Query:
    """A subset variable over a chain of points becomes a free segment beside it."""
    for name, members in query.subsets.items():
        found: list[Pattern] = []

        def look(p: Pattern, members: tuple[str, ...] = members, found: list[Pattern] = found) -> None:
            inside = [k for k in p.kids if set(members) <= set(k.names())]
            for k in inside:
                look(k, members, found)
            if not inside and set(members) <= set(p.names()):
                found.append(p)

        look(query.pattern)
        if not found:
            continue
        target, part = found[0], found[0]
        whole = query.pattern
        if target.kind == "chain" and set(target.names()) != set(members):
            # the shortest run of the chain's parts that holds all members
            at = [k for k, kid in enumerate(target.kids) if set(kid.names()) & set(members)]
            run = target.kids[at[0] : at[-1] + 1]
            part = Pattern("chain", run) if len(run) > 1 else run[0]
        if set(part.names()) != set(members) or not _plain(part):
            continue
        seg = f"{name}_SEG"
        new = both(part, var(seg))
        if part is target:
            pattern = _replace(whole, target, new)
        else:
            kids = (*target.kids[: at[0]], new, *target.kids[at[-1] + 1 :])
            pattern = _replace(whole, target, Pattern("chain", kids))
        subsets = {k: v for k, v in query.subsets.items() if k != name}
        out = query.with_pattern(pattern, defines=query.defines | {seg: Definition(seg)}, subsets=subsets)
        return replace(out, defines=_renamed(out, {name: seg}))
    return query


def _plain(p: Pattern) -> bool:
    return p.kind == "var" or (p.kind in ("chain", "rep") and all(_plain(k) for k in p.kids))


def _replace(p: Pattern, old: Pattern, new: Pattern) -> Pattern:
    return new if p is old else replace(p, kids=tuple(_replace(k, old, new) for k in p.kids))


def reassign_conjuncts(query: Query) -> Query:
    """Move each conjunct to the segment variable that it alone mentions."""
    parts = {n: conjuncts(d.cond) for n, d in query.defines.items()}
    moved = False
    for z in list(parts):
        for c in list(parts[z]):
            about = variables(c)
            if len(about) == 1 and (x := next(iter(about))) != z and x in query.defines and query.defines[x].segment:
                parts[z].remove(c)
                parts[x].append(c)
                moved = True
    if not moved:
        return query
    return replace(query, defines={n: replace(d, cond=conjunction(parts[n])) for n, d in query.defines.items()})


def split_conjuncts(query: Query) -> Query:
    """A segment variable of several conjuncts becomes a conjunction of variables with one each."""
    defines = dict(query.defines)
    swap: dict[str, Pattern] = {}
    names: dict[str, str] = {}
    for n, d in query.defines.items():
        cs = conjuncts(d.cond)
        if d.segment and len(cs) > 1:
            new = [f"{n}_{k}" for k in range(1, len(cs) + 1)]
            for k, c in zip(new, cs, strict=True):
                defines[k] = Definition(k, rename(c, {n: k}))
            swap[n], names[n] = both(*map(var, new)), new[0]
            del defines[n]
    if not swap:
        return query
    pattern = _map(query.pattern, lambda p: swap.get(p.name, p) if p.kind == "var" else p)
    pattern = _map(pattern, lambda p: both(*p.kids) if p.kind == "both" else p)
    out = query.with_pattern(pattern, defines=defines)
    return replace(out, defines=_renamed(out, names))


def drop_idle(query: Query) -> Query:
    """Drop free variables that nothing refers to, beside a conjunction or at the end of the pattern."""
    used = {v for n, d in query.defines.items() for v in variables(d.cond) - {n}} | {v for e in query.measures.values() for v in variables(e)} | {v for s in query.subsets.values() for v in s}

    def idle(p: Pattern) -> bool:
        return p.kind == "var" and query.define(p.name).cond == TRUE and p.name not in used

    def of(p: Pattern) -> Pattern:
        if p.kind == "both":
            kept = [k for k in p.kids if not idle(k) or _points(query, k.name)]
            if kept and len(kept) < len(p.kids):
                return both(*kept)
        return p

    pattern = _map(query.pattern, of)
    if pattern.kind == "chain" and idle(pattern.kids[-1]) and len(pattern.kids) > 1:
        rest = pattern.kids[:-1]
        pattern = rest[0] if len(rest) == 1 else Pattern("chain", rest)
    left = set(pattern.names())
    return query.with_pattern(pattern, defines={n: d for n, d in query.defines.items() if n in left})


def time_conjunct_to_window(query: Query) -> Query:
    """last(X.t) - first(X.t) between bounds becomes a time window of X."""
    defines = {}
    for n, d in query.defines.items():
        lo, hi, rest = 0, None, []
        for c in conjuncts(d.cond):
            e = _elapsed(c)
            if e and e[0] == n and e[1] == "whole" and e[2] in ("<=", ">="):
                lo, hi = (lo, e[3]) if e[2] == "<=" else (e[3], hi)
            else:
                rest.append(c)
        if (lo, hi) != (0, None) and d.segment:
            rest.append(window_call(Window(lo, hi, "time")))
        defines[n] = replace(d, cond=conjunction(rest)) if (lo, hi) != (0, None) and d.segment else d
    return query if defines == query.defines else replace(query, defines=defines)


def runs_of_points(query: Query, mode: str = "final") -> Query:
    """Repeated points whose condition is about all their rows, by one of the two ways of reading it.

    ``final``: the condition is tried on the whole run. ``running``: on each of its
    prefixes as well, as executors do that try it row by row, so a run is lost as soon
    as one prefix fails; that is a run with no failing beginning.
    """
    if mode not in ("final", "running"):
        raise ValueError(mode)
    fresh: dict[str, Definition] = {}
    names: dict[str, str] = {}

    def of(p: Pattern) -> Pattern:
        if p.kind != "rep" or p.lo != 1 or p.hi is not None or p.kids[0].kind != "var" or not _points(query, p.kids[0].name):
            return p
        x = p.kids[0].name
        cond = query.define(x).cond
        if not any(isinstance(a, Field) and a.var == x for c in calls(cond) for a in c.args):
            return p
        run, bad, rest = f"{x}_RUN", f"{x}_FAILS", f"{x}_REST"
        fresh[run], names[x] = Definition(run, rename(cond, {x: run})), run
        if mode == "final":
            return var(run)
        fresh[bad], fresh[rest] = Definition(bad, Bool("not", (rename(cond, {x: bad}),))), Definition(rest)
        return both(var(run), neg(chain(var(bad), var(rest))))

    pattern = _map(query.pattern, of)
    if not names:
        return query
    defines = {n: d for n, d in query.defines.items() if n not in names}
    out = query.with_pattern(pattern, defines=defines | fresh)
    return replace(out, defines=_renamed(out, names, set(fresh)))


RULES = (subset_to_segment, point_runs_to_segments, reassign_conjuncts, time_conjunct_to_window, split_conjuncts, drop_idle)


def translate(query: Query, all_alternatives: bool = False) -> Query | list[Query]:
    """Apply the rules until nothing changes; or with every order of the rules, the different results."""

    def run(rules: tuple) -> Query:
        now = query
        while True:
            was = now
            for rule in rules:
                now = rule(now)
            if now == was:
                return now

    if not all_alternatives:
        return run(RULES)
    out: list[Query] = []
    for rules in permutations(RULES):
        q = run(rules)
        if q not in out:
            out.append(q)
    return out


def lint(query: Query) -> list[str]:
    """Advice on forms that leave the optimizer little room."""
    out = []
    for n, d in query.defines.items():
        if d.segment and len([c for c in conjuncts(d.cond) if not (isinstance(c, Call) and c.name == "window")]) > 1:
            out.append(f"{n}: split its conditions into variables joined by &")
        if not d.segment and variables(d.cond) - {n}:
            out.append(f"{n}: a point that depends on other variables; a segment variable over both can be pruned")

    def reps(p: Pattern) -> bool:
        return p.kind == "rep" or any(reps(k) for k in p.kids)

    if reps(query.pattern):
        out.append("a repetition is evaluated in full; a segment variable may say the same")
    return out


__all__ = ["rep", "runs_of_points", "translate", "lint", *[r.__name__ for r in RULES]]
