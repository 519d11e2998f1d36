"""Text front end: the row-pattern clause with segment variables, ``&`` and ``~``.

    PARTITION BY key ORDER BY t
    PATTERN (A+ (B & W)) & SPAN
    SUBSET U = (A, B)
    DEFINE A AS A.v > 3, SEGMENT B AS lin_r2_signed(B.i, B.v) >= 0.9,
           SEGMENT W AS window(3, 10), SEGMENT SPAN AS window(t, 1, 5, DAY)
    MEASURES last(B.v) AS top
"""

from __future__ import annotations

import re

from .expr import TRUE, Bool, Call, Const, Expr, Field, Op
from .pattern import MICROS, Definition, Pattern, Query, both, chain, either, neg, rep, rows, time_window, var, window_call

_TOKEN = re.compile(r"\s*(?:--[^\n]*\n\s*)*(?:(?P<num>\d+\.\d+|\d+)|(?P<str>'[^']*')|(?P<id>[A-Za-z_]\w*)|(?P<op><=|>=|<>|!=|[-+*/<>=(){}\[\],.&|~?]))")
_CLAUSES = ("PARTITION", "ORDER", "PATTERN", "SUBSET", "DEFINE", "MEASURES")


class ParseError(ValueError):
    pass


class _Reader:
    def __init__(self, text: str):
        self.tokens: list[tuple[str, str]] = []
        at, text = 0, text.rstrip() + "\n"
        while text[at:].strip():
            m = _TOKEN.match(text, at)
            if not m:
                raise ParseError(f"at {text[at : at + 20]!r}")
            self.tokens.append((m.lastgroup, m[m.lastgroup]))
            at = m.end()
        self.at = 0

    def peek(self, ahead: int = 0) -> tuple[str, str]:
        i = self.at + ahead
        return self.tokens[i] if i < len(self.tokens) else ("end", "")

    def is_(self, *words: str) -> bool:
        kind, text = self.peek()
        return kind != "str" and text.upper() in words

    def take(self, *words: str) -> str:
        kind, text = self.peek()
        if kind == "end" or (words and text.upper() not in words):
            raise ParseError(f"expected {' or '.join(words) or 'more'}, found {text or 'the end'!r}")
        self.at += 1
        return text

    def may(self, *words: str) -> bool:
        if self.is_(*words):
            self.at += 1
            return True
        return False

    def name(self) -> str:
        kind, text = self.peek()
        if kind != "id":
            raise ParseError(f"expected a name, found {text!r}")
        self.at += 1
        return text


# ---- patterns


def _either(r: _Reader) -> Pattern:
    parts = [_chain(r)]
    while r.may("|"):
        parts.append(_chain(r))
    return either(*parts)


def _chain(r: _Reader) -> Pattern:
    parts = [_both(r)]
    while (r.peek()[0] == "id" and r.peek()[1].upper() not in _CLAUSES) or r.is_("(", "~"):
        parts.append(_both(r))
    return chain(*parts)


def _both(r: _Reader) -> Pattern:
    parts = [_unary(r)]
    while r.may("&"):
        parts.append(_unary(r))
    return both(*parts)


def _unary(r: _Reader) -> Pattern:
    if r.may("~"):
        return neg(_unary(r))
    if r.may("("):
        p = _either(r)
        r.take(")")
    else:
        p = var(r.name())
    while True:
        if r.may("*"):
            p = rep(p, 0, None)
        elif r.may("+"):
            p = rep(p, 1, None)
        elif r.may("?"):
            p = rep(p, 0, 1)
        elif r.may("{"):
            lo = int(r.take())
            hi: int | None = lo
            if r.may(","):
                hi = None if r.is_("}") else int(r.take())
            r.take("}")
            p = rep(p, lo, hi)
        else:
            return p


# ---- conditions


def _or(r: _Reader) -> Expr:
    parts = [_and(r)]
    while r.may("OR"):
        parts.append(_and(r))
    return parts[0] if len(parts) == 1 else Bool("or", tuple(parts))


def _and(r: _Reader) -> Expr:
    parts = [_not(r)]
    while r.may("AND"):
        parts.append(_not(r))
    return parts[0] if len(parts) == 1 else Bool("and", tuple(parts))


def _not(r: _Reader) -> Expr:
    if r.may("NOT"):
        return Bool("not", (_not(r),))
    left = _sum(r)
    if r.may("BETWEEN"):
        lo = _sum(r)
        r.take("AND")
        hi = _sum(r)
        return Bool("and", (Op(">=", left, lo), Op("<=", left, hi)))
    if r.is_("<", "<=", ">", ">=", "=", "<>", "!="):
        sign = r.take()
        return Op("<>" if sign == "!=" else sign, left, _sum(r))
    return left


def _sum(r: _Reader) -> Expr:
    e = _product(r)
    while r.is_("+", "-"):
        e = Op(r.take(), e, _product(r))
    return e


def _product(r: _Reader) -> Expr:
    e = _atom(r)
    while r.is_("*", "/"):
        e = Op(r.take(), e, _atom(r))
    return e


def _number(text: str) -> int | float:
    return float(text) if "." in text else int(text)


def _atom(r: _Reader) -> Expr:
    if r.may("-"):
        e = _atom(r)
        return Const(-e.value) if isinstance(e, Const) else Op("-", Const(0), e)
    if r.may("("):
        e = _or(r)
        r.take(")")
        return e
    kind, text = r.peek()
    if kind == "num":
        r.take()
        return Const(_number(text))
    if kind == "str":
        r.at += 1
        return Const(text[1:-1])
    word = r.name()
    if word.upper() == "TRUE":
        return TRUE
    if word.upper() == "NULL":
        return Const(None)
    if word.upper() == "INTERVAL":
        value = int(r.take().strip("'"))
        return Const(value * MICROS[r.name().upper()])
    if r.may("("):
        args: list[Expr] = []
        while not r.may(")"):
            args.append(_or(r))
            if not r.is_(")"):
                r.take(",")
        return _window(args) if word.lower() == "window" else Call(word.lower(), tuple(args))
    if r.may("."):
        return Field(word, r.name())
    return Field(None, word)


def _window(args: list[Expr]) -> Call:
    """window(lo, hi), window(rows), window(column, lo, hi, UNIT), window(column, size, UNIT)."""
    if args and isinstance(args[0], Field):
        unit = args[-1].col.upper()
        sizes = [a.value for a in args[1:-1]]
        return window_call(time_window(*sizes, unit=unit))
    return window_call(rows(*[a.value for a in args]))


def _own(e: Expr, name: str) -> Expr:
    """Columns without a variable are the defined variable's own."""
    from .expr import rebuild

    return rebuild(e, lambda x: Field(name, x.col) if isinstance(x, Field) and x.var is None else x)


def _names(r: _Reader) -> tuple[str, ...]:
    out = [r.name()]
    while r.may(","):
        out.append(r.name())
    return tuple(out)


def parse_pattern(text: str) -> Pattern:
    r = _Reader(text)
    p = _either(r)
    if r.peek()[0] != "end":
        raise ParseError(f"unexpected {r.peek()[1]!r}")
    return p


def parse_condition(text: str, name: str) -> Expr:
    return _own(_or(_Reader(text)), name)


def parse_query(text: str) -> Query:
    r = _Reader(text)
    partition: tuple[str, ...] = ()
    order: tuple[str, ...] = ()
    pattern: Pattern | None = None
    defines: dict[str, Definition] = {}
    subsets: dict[str, tuple[str, ...]] = {}
    measures: dict[str, Expr] = {}
    while r.peek()[0] != "end":
        clause = r.take(*_CLAUSES).upper()
        if clause in ("PARTITION", "ORDER"):
            r.take("BY")
            names = _names(r)
            partition, order = (names, order) if clause == "PARTITION" else (partition, names)
        elif clause == "PATTERN":
            pattern = _either(r)
        elif clause == "SUBSET":
            while True:
                name = r.name()
                r.take("=")
                r.take("(")
                subsets[name] = _names(r)
                r.take(")")
                if not r.may(","):
                    break
        elif clause == "DEFINE":
            while True:
                segment = r.may("SEGMENT", "SEG")
                name = r.name()
                r.take("AS")
                defines[name] = Definition(name, _own(_or(r), name), segment)
                if not r.may(","):
                    break
        else:
            while True:
                e = _or(r)
                r.take("AS")
                measures[r.name()] = e
                if not r.may(","):
                    break
    if pattern is None:
        raise ParseError("no PATTERN")
    return Query(pattern, defines, partition, order, subsets, measures)
