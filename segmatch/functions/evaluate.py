"""Conditions on arrays of segments."""

from __future__ import annotations

import numpy as np

from ..lang.expr import Bool, Call, Const, Expr, Field, Op
from .aggregates import REGISTRY, Block, pair_corr

Binds = dict[str, tuple[np.ndarray, np.ndarray]]


def holds(e: Expr, block: Block, own: str | None, i: np.ndarray, j: np.ndarray, binds: Binds, share: bool = True) -> np.ndarray:
    """Whether each segment meets the condition; null is false."""
    out = _value(e, block, own, i, j, binds, share)
    return np.broadcast_to(np.asarray(out, bool), i.shape)


def _place(var: str | None, own: str | None, i: np.ndarray, j: np.ndarray, binds: Binds) -> tuple[np.ndarray, np.ndarray]:
    if var is None or var == own:
        return i, j
    if var not in binds:
        raise KeyError(f"{var} is not matched yet")
    return binds[var]


def _value(e: Expr, block: Block, own: str | None, i: np.ndarray, j: np.ndarray, binds: Binds, share: bool):
    if isinstance(e, Const):
        return e.value
    if isinstance(e, Field):
        a, _ = _place(e.var, own, i, j, binds)
        return block.columns[e.col][a]
    if isinstance(e, Bool):
        parts = [_value(p, block, own, i, j, binds, share) for p in e.parts]
        if e.sign == "not":
            return ~np.asarray(parts[0], bool)
        out = parts[0]
        for p in parts[1:]:
            out = (out & p) if e.sign == "and" else (out | p)
        return out
    if isinstance(e, Op):
        return _apply(e.sign, *(_value(x, block, own, i, j, binds, share) for x in (e.left, e.right)))
    fields = [a for a in e.args if isinstance(a, Field)]
    places = {f.var for f in fields}
    if e.name == "corr" and len(places) > 1:
        (a, b), (p, q) = (_place(f.var, own, i, j, binds) for f in fields)
        return pair_corr(block, a, b, p, q, fields[0].col, fields[1].col)
    a, b = _place(fields[0].var if fields else None, own, i, j, binds)
    args = tuple(x.col if isinstance(x, Field) else x.value for x in e.args)
    return REGISTRY[e.name].evaluate(block, a, b, args, share)


def _apply(sign: str, a, b):
    if a is None or b is None:
        return False if sign in "<=>=<>" else np.nan
    if sign == "/":
        with np.errstate(divide="ignore", invalid="ignore"):
            return np.where(np.asarray(b) == 0, np.nan, np.divide(a, b))
    with np.errstate(invalid="ignore"):
        return {"<": np.less, "<=": np.less_equal, ">": np.greater, ">=": np.greater_equal, "=": np.equal, "<>": _differ, "+": np.add, "-": np.subtract, "*": np.multiply}[sign](a, b)


def _differ(a, b):
    a, b = np.asarray(a), np.asarray(b)
    known = ~(np.isnan(a) if a.dtype.kind == "f" else False) & ~(np.isnan(b) if b.dtype.kind == "f" else False)
    return (a != b) & known


def aggregates_of(e: Expr) -> list[Call]:
    from ..lang.expr import calls

    return [c for c in calls(e) if not REGISTRY[c.name].cheap]
