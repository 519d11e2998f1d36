"""Event trees: rows are taken one by one, and each node of the tree holds what it has matched so far.

A new row is the last of all matches that it completes. Leaves test it against
every earlier row their own window allows; a chain joins its right side's new
matches with the left side's buffer; a conjunction meets what both sides have
completed by this row; a repetition lengthens its buffered runs. Buffers are kept
to the end of a series, and the window of the whole is a filter at the root:
nothing else knows it. So work grows with the product of the buffers. The series
of a block take their rows together, the first of each, then the second, and so on;
no match has rows of two series.

``declared`` trees take a chain's parts in the order written, left-deep;
``cost`` trees take the tree over neighbours with the least expected number of
buffered matches, by sampled selectivities.
"""

from __future__ import annotations

from collections import Counter
from dataclasses import dataclass
from typing import Any

import numpy as np

from ..functions.aggregates import Block, spread
from ..functions.evaluate import holds
from ..lang.expr import TRUE, variables
from ..lang.pattern import Query
from ..operators.kernel import Segs
from ..plans.cost import Costs, Stats
from ..plans.logical import Node, build, embed_windows, needed_bindings, simplify
from ..plans.optimizer import part


#: Pairs that are met at a time.
AT_ONCE = 1 << 18


class Unsupported(NotImplementedError):
    """A pattern that an executor can't evaluate."""


def nested_repetition(node: Node, inside: bool = False) -> bool:
    return (node.kind == "rep" and inside) or any(nested_repetition(k, inside or node.kind == "rep") for k in node.kids)


class Buffer:
    """Matches by their last row: all in one run of arrays, and where those of each row lie."""

    def __init__(self, rows: int):
        self.at, self.count = np.zeros(rows, np.int64), np.zeros(rows, np.int64)
        self.size, self.columns = 0, {}

    def add(self, ends: np.ndarray, columns: dict[Any, np.ndarray]) -> None:
        """More matches, in order of their last rows, none of which the buffer has."""
        if not len(ends):
            return
        heads = np.flatnonzero(np.append(True, ends[1:] != ends[:-1]))
        self.at[ends[heads]], self.count[ends[heads]] = self.size + heads, np.diff(np.append(heads, len(ends)))
        for c, v in columns.items():
            have = self.columns.get(c)
            if have is None or len(have) < self.size + len(v):
                more = np.zeros(max(1024, 2 * (self.size + len(v))), np.int64)
                if have is not None:
                    more[: self.size] = have[: self.size]
                self.columns[c] = have = more
            have[self.size : self.size + len(v)] = v
        self.size += len(ends)


@dataclass
class Part:
    """A node of the event tree: a leaf, or a binary join of two parts."""

    node: Node
    kids: tuple[Part, ...] = ()
    buffer: Buffer | None = None  # of a chain's left side: matches, which later rows are joined with
    runs: Buffer | None = None  # of a repetition: start and times

    def walk(self):
        yield self
        for k in self.kids:
            yield from k.walk()


def grow(node: Node, costs: Costs | None) -> Part:
    """The binary tree of a pattern: as declared, or of least expected buffers."""
    if not node.kids:
        return Part(node)
    if node.kind in ("neg", "rep", "either") or len(node.kids) == 1:
        return Part(node, tuple(grow(k, costs) for k in node.kids))
    if costs is None:
        splits = [(node.kids[:-1], node.kids[-1:])]
    elif node.kind == "chain":
        splits = [(node.kids[:at], node.kids[at:]) for at in range(1, len(node.kids))]
    else:
        rare = sorted(node.kids, key=lambda k: costs.card(k, costs.s.n, costs.s.n))
        splits = [(tuple(rare[:-1]), tuple(rare[-1:]))]
    trees = [(part(node, a, False), part(node, b, False)) for a, b in splits]
    best = min(trees, key=lambda s: _buffered(s[0], costs) + _buffered(s[1], costs)) if costs is not None else trees[0]
    return Part(node, tuple(grow(k, costs) for k in best))


def _buffered(node: Node, costs: Costs) -> float:
    n = costs.s.n
    own = costs.card(node, n, n)
    if node.kind == "chain" and len(node.kids) > 1:
        return own + min(_buffered(part(node, node.kids[:at], False), costs) + _buffered(part(node, node.kids[at:], False), costs) for at in range(1, len(node.kids)))
    return own + sum(_buffered(k, costs) for k in node.kids)


class EventTree:
    def __init__(self, block: Block, query: Query, order: str = "declared", share: bool = True):
        # windows stay where the query writes them
        tree = simplify(embed_windows(build(query)))
        if nested_repetition(tree):
            raise Unsupported("nested repetition")
        if any(x.nullable for x in _nodes(tree)):
            raise Unsupported("points that may match no row")
        self.b, self.share = block, share
        self.keep = needed_bindings(tree, set())
        self.counts: Counter = Counter()
        costs = None
        if order == "cost":
            from ..plans.stats import stats_of_block

            costs = Costs(stats_of_block(block, tree))
        self.root = grow(tree, costs)
        for p in self.root.walk():
            if p.node.kind == "rep":
                p.runs = Buffer(block.size)
            elif p.node.kind == "chain":
                p.kids[0].buffer = Buffer(block.size)

    def matches(self) -> np.ndarray:
        """First and last positions of all matches, each once and in order, as one number: first times rows plus last."""
        heads = np.unique(self.b.first)
        n = max(1, self.b.size)
        out = [np.zeros(0, np.int64)]
        # every series takes its next row; none sees another's
        for step in range(int((self.b.last[heads] - heads).max()) + 1 if len(heads) else 0):
            heads = heads[self.b.last[heads] - heads >= step]
            s = self.arrive(self.root, heads + step)
            out.append(np.unique(s.i * n + s.j))
        return np.sort(np.concatenate(out))

    def arrive(self, p: Part, rows: np.ndarray) -> Segs:
        """What a part completes with these rows, one of each series; it goes to the part's buffer as well."""
        out = getattr(self, f"_{p.node.kind}")(p, rows)
        # the window of a part, and conditions on other variables as far as both are matched
        out = self._windowed(p.node, out)
        have = set(p.node.names())
        for name, cond in p.node.post:
            if variables(cond) | {name} <= have and len(out):
                i, at = out.binds[name] if name in out.binds else (out.i, out.j)
                self.counts["conditions"] += len(out)
                out = out.at(np.flatnonzero(holds(cond, self.b, name, i, at, out.binds, self.share)))
        self.counts["buffered"] += len(out)
        if p.buffer is not None:
            out = out.at(np.argsort(out.j, kind="stable"))
            p.buffer.add(out.j, {"i": out.i} | {(k, e): x for k, ends in out.binds.items() for e, x in enumerate(ends)})
        return out

    def _windowed(self, node: Node, s: Segs, kinds: tuple[str, ...] = ("steps", "time")) -> Segs:
        for w in node.windows:
            if w.kind not in kinds:
                continue
            d = s.j - s.i if w.kind == "steps" else self.b.columns["t"][s.j] - self.b.columns["t"][s.i]
            s = s.at(np.flatnonzero((d >= w.lo) & (True if w.hi is None else d <= w.hi)))
        return s

    def _starts(self, node: Node, rows: np.ndarray) -> Segs:
        lo, hi = rows if node.point else self.b.first[rows], rows
        for w in node.windows:
            if w.kind == "steps":
                lo, hi = lo if w.hi is None else np.maximum(lo, rows - w.hi), np.minimum(hi, rows - w.lo)
        ok = np.flatnonzero(hi >= lo)
        which, i = spread(lo[ok], hi[ok])
        return self._windowed(node, Segs(i, rows[ok][which]), ("time",))

    def _leaf(self, p: Part, rows: np.ndarray) -> Segs:
        out = self._starts(p.node, rows)
        if p.node.cond != TRUE and len(out):
            self.counts["conditions"] += len(out)
            out = out.at(np.flatnonzero(holds(p.node.cond, self.b, p.node.name, out.i, out.j, {}, self.share)))
        if p.node.name in self.keep:
            out.binds = {p.node.name: (out.i, out.j)}
        return out

    def _chain(self, p: Part, rows: np.ndarray) -> Segs:
        left, right = p.kids
        self.arrive(left, rows)
        new = self.arrive(right, rows)
        shift = 1 if left.node.points_only and right.node.points_only else 0
        at, count = self._held(left.buffer, new.i, shift)
        parts, total, held = [], np.cumsum(count), left.buffer.columns
        edges = [0, *np.searchsorted(total, np.arange(AT_ONCE, total[-1] if len(total) else 0, AT_ONCE)).tolist(), len(new)]
        for a, z in zip(edges, edges[1:], strict=False):
            y, x = spread(at[a:z], at[a:z] + count[a:z] - 1)
            self.counts["joined"] += len(x)
            # every pair is met, and what the window of the whole leaves is made
            s = self._windowed(p.node, _Pairs(held["i"][x], new.j[a:z][y], x, y + a)) if len(x) else None
            if s is not None and len(s):
                binds = {k: (held[k, 0][s.x], held[k, 1][s.x]) for k, e in [c for c in held if c != "i"] if e == 0}
                parts.append(_once(Segs(s.i, s.j, binds | {k: (u[s.y], v[s.y]) for k, (u, v) in new.binds.items()})))
        return _several(parts)

    def _held(self, buffer: Buffer, starts: np.ndarray, shift: int) -> tuple[np.ndarray, np.ndarray]:
        """Where a buffer's matches that end before each start lie, and how many there are."""
        before = np.maximum(starts - shift, 0)
        inside = starts - shift >= self.b.first[starts]
        return buffer.at[before], np.where(inside, buffer.count[before], 0)

    def _both(self, p: Part, rows: np.ndarray) -> Segs:
        a, b = (self.arrive(k, rows) for k in p.kids)
        order = np.argsort(b.i, kind="stable")
        b = b.at(order)
        left, right = spread(np.searchsorted(b.i, a.i, "left"), np.searchsorted(b.i, a.i, "right") - 1)
        self.counts["joined"] += len(left)
        a, b = a.at(left), b.at(right)
        return Segs(a.i, a.j, a.binds | b.binds)

    def _either(self, p: Part, rows: np.ndarray) -> Segs:
        return _several([self.arrive(k, rows) for k in p.kids])

    def _neg(self, p: Part, rows: np.ndarray) -> Segs:
        found = self.arrive(p.kids[0], rows)
        out = self._starts(p.node, rows)
        return out.at(np.flatnonzero(~np.isin(out.i, found.i)))

    def _rep(self, p: Part, rows: np.ndarray) -> Segs:
        (kid,), lo, hi = p.kids, p.node.lo, p.node.hi
        shift = 1 if kid.node.points_only else 0
        new = self.arrive(kid, rows)
        at = np.unique(new.i)
        # more than ``lo`` times count alike if there is no upper bound
        cap = hi if hi is not None else max(1, lo)
        here = np.zeros(self.b.size, np.int64)  # of each series, by its first row: the row that arrives
        here[self.b.first[rows]] = rows

        def longer(start: np.ndarray, times: np.ndarray) -> np.ndarray:
            ok = times < hi if hi is not None else np.ones(len(times), bool)
            self.counts["joined"] += int(ok.sum())
            return start[ok] * (cap + 1) + np.minimum(times[ok] + 1, cap)

        place, count = self._held(p.runs, at, shift)
        _, k = spread(place, place + count - 1)
        held = p.runs.columns
        runs = np.union1d(at * (cap + 1) + 1, longer(held["start"][k], held["times"][k]) if len(k) else np.zeros(0, np.int64))
        alone = at[at - shift == here[self.b.first[at]]]  # a part of this row alone may follow others that end here
        while len(alone):
            again = runs[np.isin(self.b.first[runs // (cap + 1)], self.b.first[alone])]
            more = np.union1d(runs, longer(again // (cap + 1), again % (cap + 1)))
            if len(more) == len(runs):
                break
            runs = more
        start, times = runs // (cap + 1), runs % (cap + 1)
        p.runs.add(here[self.b.first[start]], {"start": start, "times": times})
        good = np.unique(np.concatenate([start[times >= lo], rows if lo == 0 and not shift else rows[:0]]))
        return Segs(good, here[self.b.first[good]])


@dataclass
class _Pairs:
    """Pairs of a buffered match and a new one: the whole's ends, and the numbers of both."""

    i: np.ndarray
    j: np.ndarray
    x: np.ndarray
    y: np.ndarray

    def __len__(self) -> int:
        return len(self.i)

    def at(self, rows: np.ndarray) -> _Pairs:
        return _Pairs(self.i[rows], self.j[rows], self.x[rows], self.y[rows])


def _nodes(node: Node):
    yield node
    for k in node.kids:
        yield from _nodes(k)


def _several(parts: list[Segs]) -> Segs:
    parts = [p for p in parts if len(p)]
    if not parts:
        return Segs(np.zeros(0, np.int64), np.zeros(0, np.int64))
    common = set.intersection(*({*p.binds} for p in parts))
    return _once(Segs(np.concatenate([p.i for p in parts]), np.concatenate([p.j for p in parts]), {k: tuple(np.concatenate([p.binds[k][e] for p in parts]) for e in (0, 1)) for k in common}))


def _once(s: Segs) -> Segs:
    """Different matches, in order of their starts."""
    if len(s) < 2:
        return s
    keys = [c for k in sorted(s.binds) for c in s.binds[k]]
    order = np.lexsort((*keys, s.i))
    every = np.stack([s.i, *keys])[:, order]
    return s.at(order[np.append(True, (every[:, 1:] != every[:, :-1]).any(axis=0))])
