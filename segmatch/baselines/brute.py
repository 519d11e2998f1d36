"""Brute force: every segment is tested, with every way to split it, by direct aggregates.

Nothing is pruned: both sides of each split are tested, whatever the other side
gave, and only the windows that the query itself writes at a part bound it.
"""

from __future__ import annotations

from collections import Counter
from dataclasses import replace

import numpy as np

from ..functions.aggregates import Block, spread
from ..functions.evaluate import Binds, holds
from ..lang.expr import TRUE
from ..plans.logical import Node

#: Segments whose splits are laid out at a time.
AT_ONCE = 1 << 12


class Brute:
    def __init__(self, block: Block, keep: set[str]):
        self.b, self.keep = block, keep
        self.counts: Counter = Counter()

    def matches(self, tree: Node) -> list[tuple[int, int]]:
        i = np.arange(self.b.size)
        hi = self.b.last
        bound = tree.bound()
        if bound.hi is not None:
            hi = np.minimum(hi, i + bound.hi)
        row, j = spread(i, hi)
        i = i[row]
        out: list[tuple[int, int]] = []
        for at in range(0, len(i), AT_ONCE):
            a, b = i[at : at + AT_ONCE], j[at : at + AT_ONCE]
            rows, _ = self.ways(tree, a, b)
            hit = np.unique(rows)
            out += zip(a[hit].tolist(), b[hit].tolist(), strict=True)
        return out

    def _inside(self, node: Node, i: np.ndarray, j: np.ndarray) -> np.ndarray:
        ok = np.ones(len(i), bool)
        for w in node.windows:
            d = j - i if w.kind == "steps" else self.b.columns["t"][j] - self.b.columns["t"][i]
            ok &= (d >= w.lo) & (True if w.hi is None else d <= w.hi)
        return ok

    def ways(self, node: Node, i: np.ndarray, j: np.ndarray) -> tuple[np.ndarray, Binds]:
        """The rows of (i, j) that the node matches, each as often as in different ways, with the variables kept."""
        inside = np.flatnonzero(self._inside(node, i, j))
        rows, binds = getattr(self, f"_{node.kind}")(node, i[inside], j[inside])
        rows = inside[rows]
        for name, cond in node.post:
            a, b = binds[name] if name in binds else (i[rows], j[rows])
            ok = np.flatnonzero(holds(cond, self.b, name, a, b, binds, False))
            rows, binds = rows[ok], _at(binds, ok)
        return _distinct(rows, binds)

    def _leaf(self, node: Node, i: np.ndarray, j: np.ndarray) -> tuple[np.ndarray, Binds]:
        rows = np.flatnonzero(i == j) if node.point else np.arange(len(i))
        if node.cond != TRUE and len(rows):
            self.counts["conditions"] += len(rows)
            rows = rows[holds(node.cond, self.b, node.name, i[rows], j[rows], {}, False)]
        return rows, {node.name: (i[rows], j[rows])} if node.name in self.keep else {}

    def _either(self, node: Node, i: np.ndarray, j: np.ndarray) -> tuple[np.ndarray, Binds]:
        parts = [self.ways(k, i, j) for k in node.kids]
        common = set.intersection(*({*b} for _, b in parts))
        return np.concatenate([r for r, _ in parts]), {k: tuple(np.concatenate([b[k][e] for _, b in parts]) for e in (0, 1)) for k in common}

    def _neg(self, node: Node, i: np.ndarray, j: np.ndarray) -> tuple[np.ndarray, Binds]:
        found, _ = self.ways(node.kids[0], i, j)
        return np.setdiff1d(np.arange(len(i)), found), {}

    def _both(self, node: Node, i: np.ndarray, j: np.ndarray) -> tuple[np.ndarray, Binds]:
        rows, binds = self.ways(node.kids[0], i, j)
        for k in node.kids[1:]:
            rows, binds = _join(rows, binds, *self.ways(k, i, j))
        return rows, binds

    def _splits(self, i: np.ndarray, j: np.ndarray, shift: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """For each segment every end of a first part: (row, end, start of what follows)."""
        row, end = spread(i, j - shift)
        self.counts["splits"] += len(row)
        return row, end, end + shift

    def _chain(self, node: Node, i: np.ndarray, j: np.ndarray) -> tuple[np.ndarray, Binds]:
        first, rest = node.kids[0], node.kids[1] if len(node.kids) == 2 else replace(node, kids=node.kids[1:], windows=(), within=(), post=())
        row, end, start = self._splits(i, j, 1 if node.points_only else 0)
        at, binds = _join(*self.ways(first, i[row], end), *self.ways(rest, start, j[row]))
        return row[at], binds

    def _rep(self, node: Node, i: np.ndarray, j: np.ndarray) -> tuple[np.ndarray, Binds]:
        kid = node.kids[0]
        shift = 1 if kid.points_only else 0
        out = [np.flatnonzero(i == j)] if node.lo == 0 and not shift else []
        if node.hi is None or node.hi >= 1:
            once, _ = self.ways(kid, i, j)
            if node.lo <= 1:
                out.append(once)
            if node.hi is None or node.hi >= 2:
                # a first part that moves on, and the rest; parts of one position alone repeat as often as is asked for
                row, end, start = self._splits(i, j, shift)
                ok = np.flatnonzero(start > i[row])
                row, end, start = row[ok], end[ok], start[ok]
                head, _ = self.ways(kid, i[row], end)
                left = replace(node, lo=max(1, node.lo - 1), hi=None if node.hi is None else node.hi - 1, windows=(), within=(), post=())
                ok = np.intersect1d(head, np.arange(len(row)))
                if len(ok):
                    tail, _ = self.ways(left, start[ok], j[row[ok]])
                    out.append(row[ok[tail]])
                if not shift:
                    still, _ = self.ways(kid, i, i)
                    same = np.intersect1d(still, np.arange(len(i)))
                    if len(same) and node.lo > 1:
                        tail, _ = self.ways(replace(left, lo=max(1, node.lo - 1)), i[same], j[same])
                        out.append(same[tail])
        return np.unique(np.concatenate(out)) if out else np.zeros(0, np.int64), {}


def _at(binds: Binds, rows: np.ndarray) -> Binds:
    return {k: (a[rows], b[rows]) for k, (a, b) in binds.items()}


def _distinct(rows: np.ndarray, binds: Binds) -> tuple[np.ndarray, Binds]:
    if len(rows) < 2:
        return rows, binds
    keys = [c for k in sorted(binds) for c in binds[k]]
    order = np.lexsort((*keys, rows))
    every = np.stack([rows, *keys])[:, order]
    new = np.append(True, (every[:, 1:] != every[:, :-1]).any(axis=0))
    return rows[order[new]], _at(binds, order[new])


def _join(a: np.ndarray, x: Binds, b: np.ndarray, y: Binds) -> tuple[np.ndarray, Binds]:
    """All pairs of ways of the same row; both sides are in order of rows."""
    lo, hi = np.searchsorted(b, a, "left"), np.searchsorted(b, a, "right")
    left, right = spread(lo, hi - 1)
    return a[left], _at(x, left) | _at(y, right)
