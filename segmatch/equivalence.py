"""Segment patterns in terms of points: desugaring, path expansion, conjunction and negation of paths.

For small series only: the constructions are exponential.
"""

from __future__ import annotations

from collections.abc import Callable
from itertools import product

from .lang.expr import TRUE
from .lang.pattern import Definition, Pattern, Query, chain, rep, var

Test = Callable[[list, int], bool]
Path = tuple[frozenset, ...]  # for each row the names of the variables that it must match


def desugar_segment(query: Query, name: str) -> Query:
    """A segment variable as free points and a last one, whose condition is that of all of them (a subset)."""
    p, z = f"{name}_P", f"{name}_Z"
    run = chain(rep(var(p), 0, None), var(z))

    def of(x: Pattern) -> Pattern:
        if x.kind == "var":
            return run if x.name == name else x
        return Pattern(x.kind, tuple(of(k) for k in x.kids), x.name, x.lo, x.hi)

    defines = {n: d for n, d in query.defines.items() if n != name}
    defines[p] = Definition(p, TRUE, False)
    defines[z] = Definition(z, query.define(name).cond, False)
    return Query(of(query.pattern), defines, query.partition, query.order, query.subsets | {name: (p, z)}, query.measures)


def expand_paths(p: Pattern, n: int) -> set[Path]:
    """All chains of points, at most n long, that a point pattern stands for."""
    if p.kind == "var":
        return {(frozenset([p.name]),)}
    if p.kind == "either":
        return {x for k in p.kids for x in expand_paths(k, n)}
    if p.kind == "chain":
        out: set[Path] = {()}
        for k in p.kids:
            out = {a + b for a, b in product(out, expand_paths(k, n)) if len(a) + len(b) <= n}
        return out
    if p.kind == "rep":
        base = expand_paths(p.kids[0], n)
        layer: set[Path] = {()}
        out = {()} if p.lo == 0 else set()
        times = 0
        while layer and (p.hi is None or times < p.hi):
            layer = {a + b for a, b in product(layer, base) if len(a) + len(b) <= n}
            times += 1
            if times >= p.lo:
                if p.hi is None and layer <= out:
                    break
                out |= layer
        return out
    if p.kind == "both":
        parts = [expand_paths(k, n) for k in p.kids]
        out = parts[0]
        for q in parts[1:]:
            out = and_paths(out, q)
        return out
    return not_paths(expand_paths(p.kids[0], n), n)


def and_paths(a: set[Path], b: set[Path]) -> set[Path]:
    """Paths of equal length, joined row by row."""
    return {tuple(x | y for x, y in zip(p, q, strict=True)) for p, q in product(a, b) if len(p) == len(q)}


def not_paths(paths: set[Path], n: int) -> set[Path]:
    """Free paths of every other length, and of each length those that break each path in some row."""
    out: set[Path] = set()
    for size in range(1, n + 1):
        same = [p for p in paths if len(p) == size]
        options: set[Path] = {tuple(frozenset() for _ in range(size))}
        for p in same:
            broken = {tuple(frozenset([("not", p[k])]) if k == at else frozenset() for k in range(size)) for at in range(size) if p[at]}
            options = and_paths(options, broken)
        out |= options
    return out


def path_matches(path: Path, values: list, start: int, tests: dict[str, Test]) -> bool:
    def row(need: frozenset, at: int) -> bool:
        return all(not row(x[1], at) if isinstance(x, tuple) else tests[x](values, at) for x in need)

    return all(row(need, start + k) for k, need in enumerate(path))


def matches(paths: set[Path], values: list, tests: dict[str, Test]) -> set[tuple[int, int]]:
    """Segments that some path matches."""
    n = len(values)
    return {(i, i + len(p) - 1) for p in paths if p for i in range(n - len(p) + 1) if path_matches(p, values, i, tests)}
