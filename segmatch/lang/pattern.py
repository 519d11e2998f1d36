"""Patterns: variables, windows and the operators that combine them.

Precedence in text, tightest first: repetition, ``~``, ``&``, juxtaposition, ``|``.
"""

from __future__ import annotations

from dataclasses import dataclass, field, replace

from .expr import TRUE, Call, Expr, conjunction, conjuncts, variables

MICROS = {"MICROSECOND": 1, "SECOND": 10**6, "MINUTE": 60 * 10**6, "HOUR": 3600 * 10**6, "DAY": 86400 * 10**6}


@dataclass(frozen=True)
class Window:
    """Bounds on a segment: ``steps`` on j - i, or ``time`` (microseconds) on t[j] - t[i]; hi may be open."""

    lo: int = 0
    hi: int | None = None
    kind: str = "steps"

    def meet(self, other: Window | None) -> Window:
        if other is None:
            return self
        if other.kind != self.kind:
            raise ValueError("a row window and a time window are kept apart")
        his = [h for h in (self.hi, other.hi) if h is not None]
        return Window(max(self.lo, other.lo), min(his) if his else None, self.kind)

    @property
    def empty(self) -> bool:
        return self.hi is not None and self.lo > self.hi


def rows(lo: int, hi: int | None = -1) -> Window:
    """A window of lo..hi rows; of exactly lo rows if hi isn't given."""
    hi = lo if hi == -1 else hi
    return Window(max(0, lo - 1), None if hi is None else hi - 1)


def steps(lo: int, hi: int | None) -> Window:
    return Window(lo, hi)


def time_window(lo: int, hi: int | None = -1, unit: str = "SECOND") -> Window:
    hi = lo if hi == -1 else hi
    return Window(lo * MICROS[unit], None if hi is None else hi * MICROS[unit], "time")


@dataclass(frozen=True)
class Pattern:
    """kind: var, chain, either, both, neg, rep."""

    kind: str
    kids: tuple[Pattern, ...] = ()
    name: str | None = None
    lo: int = 1
    hi: int | None = 1

    def __and__(self, other: Pattern) -> Pattern:
        return both(self, other)

    def __or__(self, other: Pattern) -> Pattern:
        return either(self, other)

    def __invert__(self) -> Pattern:
        return neg(self)

    def names(self) -> list[str]:
        return [self.name] if self.kind == "var" else [n for k in self.kids for n in k.names()]

    def __str__(self) -> str:
        return show(self)


@dataclass(frozen=True)
class Definition:
    """Of a variable: a condition on a whole segment, or on one row of a point."""

    name: str
    cond: Expr = TRUE
    segment: bool = True


@dataclass(frozen=True)
class Query:
    pattern: Pattern
    defines: dict[str, Definition] = field(default_factory=dict)
    partition: tuple[str, ...] = ()
    order: tuple[str, ...] = ()
    subsets: dict[str, tuple[str, ...]] = field(default_factory=dict)
    measures: dict[str, Expr] = field(default_factory=dict)

    def define(self, name: str) -> Definition:
        return self.defines.get(name, Definition(name, TRUE, False))

    def with_pattern(self, pattern: Pattern, **changes) -> Query:
        return replace(self, pattern=pattern, **changes)


def var(name: str) -> Pattern:
    return Pattern("var", name=name)


def _flat(kind: str, parts: tuple[Pattern, ...]) -> Pattern:
    out: list[Pattern] = []
    for p in parts:
        out += p.kids if p.kind == kind else [p]
    return out[0] if len(out) == 1 else Pattern(kind, tuple(out))


def chain(*parts: Pattern) -> Pattern:
    return _flat("chain", parts)


def either(*parts: Pattern) -> Pattern:
    return _flat("either", parts)


def both(*parts: Pattern) -> Pattern:
    return _flat("both", parts)


def neg(part: Pattern) -> Pattern:
    return Pattern("neg", (part,))


def rep(part: Pattern, lo: int, hi: int | None) -> Pattern:
    return Pattern("rep", (part,), lo=lo, hi=hi)


_LEVEL = {"either": 0, "chain": 1, "both": 2, "neg": 3, "rep": 4, "var": 5}


def show(p: Pattern, level: int = 0) -> str:
    own = _LEVEL[p.kind]
    if p.kind == "var":
        return p.name
    if p.kind == "rep":
        mark = {(0, None): "*", (1, None): "+", (0, 1): "?"}.get((p.lo, p.hi)) or (f"{{{p.lo}}}" if p.lo == p.hi else f"{{{p.lo},{'' if p.hi is None else p.hi}}}")
        text = show(p.kids[0], own + 1) + mark
    elif p.kind == "neg":
        text = "~" + show(p.kids[0], own)
    else:
        text = {"either": " | ", "chain": " ", "both": " & "}[p.kind].join(show(k, own + 1) for k in p.kids)
    return f"({text})" if own < level else text


class Builder:
    """Builds a query: each method defines a variable and returns its pattern."""

    def __init__(self, partition: tuple[str, ...] = ("key",), order: tuple[str, ...] = ("t",)):
        self.defines: dict[str, Definition] = {}
        self.partition, self.order = partition, order

    def _add(self, name: str, cond: Expr, segment: bool) -> Pattern:
        if name in self.defines:
            raise ValueError(f"{name} is defined twice")
        self.defines[name] = Definition(name, cond, segment)
        return var(name)

    def segment(self, name: str, cond: Expr) -> Pattern:
        return self._add(name, cond, True)

    def anyseg(self, name: str) -> Pattern:
        return self._add(name, TRUE, True)

    def point(self, name: str, cond: Expr = TRUE) -> Pattern:
        return self._add(name, cond, False)

    def window(self, name: str, window: Window) -> Pattern:
        return self._add(name, Call("window", (_Bounds(window),)), True)

    def query(self, pattern: Pattern, **more) -> Query:
        return Query(pattern, self.defines, self.partition, self.order, **more)


@dataclass(frozen=True, eq=True)
class _Bounds(Expr):
    window: Window

    def __str__(self) -> str:
        w = self.window
        return f"{w.kind}, {w.lo}, {'null' if w.hi is None else w.hi}"


def split_windows(cond: Expr) -> tuple[list[Window], Expr]:
    """The window conjuncts of a condition, and what is left."""
    own, rest = [], []
    for c in conjuncts(cond):
        if isinstance(c, Call) and c.name == "window":
            own.append(c.args[0].window)
        else:
            rest.append(c)
    return own, conjunction(rest)


def window_call(window: Window) -> Call:
    return Call("window", (_Bounds(window),))


def references(d: Definition) -> set[str]:
    """Other variables that a definition mentions."""
    return variables(d.cond) - {d.name}
