"""Conditions of variables: small expression trees, evaluated on arrays or turned into columns."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass
from typing import Any


class Expr:
    """Base of all nodes; comparison and arithmetic operators build trees."""

    def __lt__(self, other: Any) -> Expr:
        return Op("<", self, lift(other))

    def __le__(self, other: Any) -> Expr:
        return Op("<=", self, lift(other))

    def __gt__(self, other: Any) -> Expr:
        return Op(">", self, lift(other))

    def __ge__(self, other: Any) -> Expr:
        return Op(">=", self, lift(other))

    def eq(self, other: Any) -> Expr:
        return Op("=", self, lift(other))

    def __add__(self, other: Any) -> Expr:
        return Op("+", self, lift(other))

    def __sub__(self, other: Any) -> Expr:
        return Op("-", self, lift(other))

    def __mul__(self, other: Any) -> Expr:
        return Op("*", self, lift(other))

    def __truediv__(self, other: Any) -> Expr:
        return Op("/", self, lift(other))

    def __and__(self, other: Expr) -> Expr:
        return Bool("and", (self, other))

    def __or__(self, other: Expr) -> Expr:
        return Bool("or", (self, other))

    def __invert__(self) -> Expr:
        return Bool("not", (self,))


@dataclass(frozen=True, eq=True)
class Const(Expr):
    value: Any

    def __str__(self) -> str:
        return f"'{self.value}'" if isinstance(self.value, str) else str(self.value)


@dataclass(frozen=True, eq=True)
class Field(Expr):
    """Column of a variable: at the row of a point, or the stretch of a segment as an aggregate's argument."""

    var: str | None
    col: str

    def __str__(self) -> str:
        return f"{self.var}.{self.col}" if self.var else self.col


@dataclass(frozen=True, eq=True)
class Call(Expr):
    name: str
    args: tuple[Expr, ...]

    def __str__(self) -> str:
        return f"{self.name}({', '.join(map(str, self.args))})"


@dataclass(frozen=True, eq=True)
class Op(Expr):
    sign: str
    left: Expr
    right: Expr

    def __str__(self) -> str:
        return f"{_in(self.left)} {self.sign} {_in(self.right)}"


@dataclass(frozen=True, eq=True)
class Bool(Expr):
    sign: str
    parts: tuple[Expr, ...]

    def __str__(self) -> str:
        if self.sign == "not":
            return f"not {_in(self.parts[0])}"
        return f" {self.sign} ".join(_in(p) for p in self.parts)


TRUE = Const(True)


def _in(e: Expr) -> str:
    return f"({e})" if isinstance(e, Op | Bool) else str(e)


def lift(value: Any) -> Expr:
    return value if isinstance(value, Expr) else Const(value)


def conjuncts(e: Expr | None) -> list[Expr]:
    if e is None or e == TRUE:
        return []
    if isinstance(e, Bool) and e.sign == "and":
        return [c for p in e.parts for c in conjuncts(p)]
    return [e]


def conjunction(parts: list[Expr]) -> Expr:
    if not parts:
        return TRUE
    return parts[0] if len(parts) == 1 else Bool("and", tuple(parts))


def walk(e: Expr) -> Iterator[Expr]:
    yield e
    kids = e.args if isinstance(e, Call) else (e.left, e.right) if isinstance(e, Op) else e.parts if isinstance(e, Bool) else ()
    for k in kids:
        yield from walk(k)


def variables(e: Expr | None) -> set[str]:
    return {x.var for x in walk(e) if isinstance(x, Field) and x.var} if e is not None else set()


def calls(e: Expr | None) -> list[Call]:
    return [x for x in walk(e) if isinstance(x, Call)] if e is not None else []


def rebuild(e: Expr, f: Callable[[Expr], Expr]) -> Expr:
    """Bottom-up replacement of nodes."""
    if isinstance(e, Call):
        e = Call(e.name, tuple(rebuild(a, f) for a in e.args))
    elif isinstance(e, Op):
        e = Op(e.sign, rebuild(e.left, f), rebuild(e.right, f))
    elif isinstance(e, Bool):
        e = Bool(e.sign, tuple(rebuild(p, f) for p in e.parts))
    return f(e)


def rename(e: Expr, names: dict[str, str]) -> Expr:
    return rebuild(e, lambda x: Field(names.get(x.var, x.var), x.col) if isinstance(x, Field) and x.var else x)
