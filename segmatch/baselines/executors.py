"""Executors to compare with: brute force, automata over rows, event trees.

All take the same series and queries as the engine and give the same segments;
they differ in what they leave out, which their counters show.

* ``brute``: every segment is tested, with every way to split it (``brute``).
* ``automaton``: runs over rows, many at a time; conditions are tried on complete matches only.
* ``register_automaton``: runs that try a variable's condition when it closes,
  cheap ones first, and stop at windows as early as they can.
* ``nested_automaton``: conditions on whole stretches first, then what lies inside.
* ``event_tree``: rows one by one through a tree of buffers in declared or cost
  order; the span's window is a filter at the root; no nested repetition
  (``event_tree``).
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Callable, Iterator, Sequence
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from ..api import _schema
from ..functions.aggregates import Block, spread
from ..functions.evaluate import Binds, aggregates_of, holds
from ..lang.expr import TRUE
from ..lang.pattern import Query, Window
from ..operators.chunks import changes, dealt, numbers, run_blocks
from ..operators.kernel import Kernel
from ..plans.logical import Node, build, embed_windows, needed_bindings, prepare, reach, simplify
from ..runtime import ship
from .brute import Brute
from .event_tree import EventTree, Unsupported, nested_repetition

#: Runs that are followed at a time.
AT_ONCE = 1 << 15
#: Starts that are taken at a time.
STARTS = 1 << 14


@dataclass(frozen=True)
class Layout:
    """Ways to lay a pattern's parts out over rows: arrays, one element for each way."""

    node: Node
    i: np.ndarray
    j: np.ndarray
    kids: tuple[Layout, ...] = ()

    def bindings(self) -> Binds:
        own = {self.node.name: (self.i, self.j)} if self.node.name else {}
        for k in self.kids:
            own |= k.bindings()
        return own

    def at(self, rows: np.ndarray) -> Layout:
        return Layout(self.node, self.i[rows], self.j[rows], tuple(k.at(rows) for k in self.kids))


@dataclass
class Found:
    """Matches of a part from some starts: number of the start, last position, bindings."""

    row: np.ndarray
    j: np.ndarray
    binds: Binds

    def at(self, rows: np.ndarray) -> Found:
        return Found(self.row[rows], self.j[rows], _taken(self.binds, rows))


def _taken(binds: Binds, rows: np.ndarray) -> Binds:
    return {k: (a[rows], z[rows]) for k, (a, z) in binds.items()}


class Runs:
    """Shared parts of the automata: positions of one block, conditions on segments, counters.

    Runs take the rows behind their starts one part after the other, each by itself;
    many are followed at a time, in batches that bound what is held.
    """

    def __init__(self, block: Block, keep: set[str], share: bool = True):
        self.b, self.keep, self.share = block, keep, share
        self.counts: Counter = Counter()
        self.kernel = Kernel(block, set())

    def test(self, name: str | None, cond, i: np.ndarray, j: np.ndarray, binds: Binds) -> np.ndarray:
        self.counts["conditions"] += len(i)
        return holds(cond, self.b, name, i, j, binds, self.share) if len(i) else np.zeros(0, bool)

    def inside(self, node: Node, i: np.ndarray, j: np.ndarray) -> np.ndarray:
        return self.kernel._inside(i, j, (*node.windows, *node.within))

    def upto(self, node: Node, i: np.ndarray, upto: np.ndarray) -> np.ndarray:
        """Last positions that upper bounds allow from each start."""
        for w in (*node.windows, *node.within):
            if w.hi is not None:
                upto = np.minimum(upto, i + w.hi if w.kind == "steps" else self.kernel._time_ends(i, Window(0, w.hi, "time"))[1])
        return upto

    def ends(self, node: Node, i: np.ndarray, upto: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """(number of the start, position) where a stretch from each start may end by its windows."""
        lo, hi = i, i if node.kind == "leaf" and node.point else self.upto(node, i, upto)
        for w in (*node.windows, *node.within):
            lo = np.maximum(lo, i + w.lo if w.kind == "steps" else self.kernel._time_ends(i, Window(w.lo, None, "time"))[0])
        keep = np.flatnonzero(hi >= lo)
        lo, hi = lo[keep], hi[keep]
        for a, z in _batches(hi - lo + 1):
            row, j = spread(lo[a:z], hi[a:z])
            self.counts["runs"] += len(row)
            yield keep[a:z][row], j

    # ---- complete matches first, conditions last

    def partial(self, node: Node, i: np.ndarray, upto: np.ndarray) -> Iterator[tuple[np.ndarray, Layout]]:
        """All ways to lay the variables out from the starts on, whatever their conditions."""
        if node.kind == "chain":
            yield from self._lay(node, np.arange(len(i)), i, i, self.upto(node, i, upto), ())
        elif node.kind == "either":
            for k in node.kids:
                for row, x in self.partial(k, i, upto):
                    yield row, Layout(node, i[row], x.j, (x,))
        elif node.kind == "both":
            body = max(node.kids, key=lambda k: (k.kind not in ("leaf", "neg"), k.kind == "leaf"))
            for row, x in self.partial(body, i, self.upto(node, i, upto)):
                yield row, Layout(node, i[row], x.j, (x, *(Layout(k, i[row], x.j) for k in node.kids if k is not body)))
        elif node.kind == "rep":
            for m in self._repeat(node, i, upto):
                yield m.row, Layout(node, i[m.row], m.j)
        else:
            for row, j in self.ends(node, i, upto):
                yield row, Layout(node, i[row], j)

    def _lay(self, node: Node, origin: np.ndarray, i: np.ndarray, here: np.ndarray, upto: np.ndarray, done: tuple[Layout, ...]) -> Iterator[tuple[np.ndarray, Layout]]:
        for row, x in self.partial(node.kids[len(done)], here, upto):
            laid = (*(k.at(row) for k in done), x)
            if len(laid) == len(node.kids):
                yield origin[row], Layout(node, i[row], x.j, laid)
                continue
            nxt = x.j + (1 if node.points_only else 0)
            ok = np.flatnonzero(nxt <= upto[row])
            yield from self._lay(node, origin[row[ok]], i[row[ok]], nxt[ok], upto[row[ok]], tuple(k.at(ok) for k in laid))

    def check(self, x: Layout) -> np.ndarray:
        """Rows of the laid-out matches that meet all their conditions."""
        node = x.node
        good = np.flatnonzero(self.inside(node, x.i, x.j))
        if not x.kids:
            return good[self.match(node, x.i[good], x.j[good], {})]
        for k in x.kids:
            good = good[self.check(k.at(good))]
        binds = _taken(x.bindings(), good) if node.post else {}
        for n, e in node.post:
            ok = np.flatnonzero(self.test(n, e, *binds.get(n, (x.i[good], x.j[good])), binds))
            good, binds = good[ok], _taken(binds, ok)
        return good

    def _repeat(self, node: Node, i: np.ndarray, upto: np.ndarray) -> Iterator[Found]:
        (kid,), n = node.kids, self.b.size + 1
        shift = 1 if kid.points_only else 0
        upto = self.upto(node, i, upto)
        if node.lo == 0 and not shift:
            yield Found(np.arange(len(i)), i, {})
        # a layer: (number of the start, last position and one) as one number
        layer, seen, out, times = np.arange(len(i)) * n + i - shift + 1, np.zeros(0, np.int64), np.zeros(0, np.int64), 0
        while len(layer) and (node.hi is None or times < node.hi):
            row, start = layer // n, layer % n - 1 + shift
            ok = start <= upto[row]
            row, start = row[ok], start[ok]
            found = [np.unique(row[m.row] * n + m.j + 1) for m in self.early(kid, start, upto[row])]
            layer = np.unique(np.concatenate(found)) if found else np.zeros(0, np.int64)
            times += 1
            if node.hi is None and times >= max(1, node.lo):
                layer = np.setdiff1d(layer, seen, assume_unique=True)
                seen = np.union1d(seen, layer)
            if times >= node.lo:
                out = np.union1d(out, layer)
        yield Found(out // n, out % n - 1, {})

    def match(self, node: Node, i: np.ndarray, j: np.ndarray, binds: Binds) -> np.ndarray:
        """Whether a node matches exactly (i, j), with those bindings where it has any."""
        if node.kind in ("chain", "rep"):
            return self._among(node, i, j)
        ok = self.inside(node, i, j)
        if node.kind == "leaf":
            if node.point:
                ok &= i == j
            return self._also(ok, lambda r: self.test(node.name, node.cond, i[r], j[r], _taken(binds, r))) if node.cond != TRUE else ok
        if node.kind == "both":
            for k in node.kids:
                ok = self._also(ok, lambda r, k=k: self.match(k, i[r], j[r], _taken(binds, r)))
            for n, e in node.post:
                if n in binds or n in [k.name for k in node.kids]:
                    ok = self._also(ok, lambda r, n=n, e=e: self.test(n, e, *_taken({n: binds.get(n, (i, j))}, r)[n], _taken(binds, r)))
            return ok
        if node.kind == "neg":
            return self._also(ok, lambda r: ~self.match(node.kids[0], i[r], j[r], {}))
        any_ = np.zeros(len(i), bool)
        for k in node.kids:
            any_ |= self._also(ok & ~any_, lambda r, k=k: self.match(k, i[r], j[r], binds and _taken(binds, r)))
        return ok & any_

    def _also(self, ok: np.ndarray, test: Callable[[np.ndarray], np.ndarray]) -> np.ndarray:
        """What is true already and passes a test, which is made for these alone."""
        rows = np.flatnonzero(ok)
        out = np.zeros(len(ok), bool)
        if len(rows):
            out[rows[test(rows)]] = True
        return out

    def _among(self, node: Node, i: np.ndarray, j: np.ndarray) -> np.ndarray:
        """Whether each (i, j) is among a node's matches from i on."""
        if not len(i):
            return np.zeros(0, bool)
        starts, which = np.unique(i, return_inverse=True)
        far = np.zeros(len(starts), np.int64)
        np.maximum.at(far, which, j)
        n = self.b.size
        asked, found = i * n + j, np.zeros(len(i), bool)
        for m in self.early(node, starts, far):
            found |= np.isin(asked, starts[m.row] * n + m.j)
        return found

    # ---- conditions as soon as a variable closes

    def early(self, node: Node, i: np.ndarray, upto: np.ndarray) -> Iterator[Found]:
        if not len(i):
            return
        if node.kind == "leaf":
            for row, j in self.ends(node, i, upto):
                if node.cond != TRUE:
                    ok = np.flatnonzero(self.test(node.name, node.cond, i[row], j, {}))
                    row, j = row[ok], j[ok]
                yield Found(row, j, {node.name: (i[row], j)} if node.name in self.keep else {})
            return
        if node.kind == "chain":
            found: Iterator[Found] = self._follow(node, 0, np.arange(len(i)), i, self.upto(node, i, upto), {})
        elif node.kind == "either":
            found = (m for k in node.kids for m in self.early(k, i, upto))
        elif node.kind == "both":
            found = self._meet(node, i, self.upto(node, i, upto))
        elif node.kind == "neg":
            found = (Found(row[ok], j[ok], {}) for row, j in self.ends(node, i, upto) for ok in [np.flatnonzero(~self.match(node.kids[0], i[row], j, {}))])
        else:
            found = self._repeat(node, i, upto)
        for m in found:
            m = m.at(np.flatnonzero(self.inside(node, i[m.row], m.j)))
            for n, e in node.post:
                m = m.at(np.flatnonzero(self.test(n, e, *m.binds.get(n, (i[m.row], m.j)), m.binds)))
            if len(m.row):
                yield m

    def _follow(self, node: Node, at: int, origin: np.ndarray, here: np.ndarray, upto: np.ndarray, binds: Binds) -> Iterator[Found]:
        for m in self.early(node.kids[at], here, upto):
            every = _taken(binds, m.row) | m.binds
            if at == len(node.kids) - 1:
                yield Found(origin[m.row], m.j, every)
                continue
            nxt = m.j + (1 if node.points_only else 0)
            ok = np.flatnonzero(nxt <= upto[m.row])
            yield from self._follow(node, at + 1, origin[m.row[ok]], nxt[ok], upto[m.row[ok]], _taken(every, ok))

    def _meet(self, node: Node, i: np.ndarray, upto: np.ndarray) -> Iterator[Found]:
        """Parts that lay rows out come first, cheap conditions next, dear ones last."""
        order = sorted(node.kids, key=lambda k: (k.kind == "leaf" or k.kind == "neg", k.kind == "neg", len(aggregates_of(k.cond))))
        first, rest = order[0], order[1:]
        for m in self.early(first, i, upto):
            for k in rest:
                m = m.at(np.flatnonzero(self.match(k, i[m.row], m.j, m.binds)))
                if k.kind == "leaf" and k.name in self.keep:
                    m.binds[k.name] = (i[m.row], m.j)
            yield m

    def nested(self, node: Node, i: np.ndarray, upto: np.ndarray) -> Iterator[Found]:
        """Of a conjunction the conditions on the whole first, then the parts inside."""
        leaves = [k for k in node.kids if k.kind == "leaf"]
        inner = [k for k in node.kids if k.kind != "leaf"]
        if node.kind != "both" or not inner or any(_has_rep(k) for k in inner):
            yield from self.early(node, i, upto)
            return
        for row, j in self.ends(node, i, upto):
            self.counts["outer"] += len(row)
            for k, test in (*((k, self.match) for k in leaves), *((k, self._within) for k in inner)):
                ok = np.flatnonzero(test(k, i[row], j, {}))
                row, j = row[ok], j[ok]
            yield Found(row, j, {})

    def _within(self, node: Node, i: np.ndarray, j: np.ndarray, binds: Binds) -> np.ndarray:
        if node.kind == "neg":
            return ~self._within(node.kids[0], i, j, binds)
        return self._among(node, i, j)


def _batches(sizes: np.ndarray) -> Iterator[tuple[int, int]]:
    """Stretches of about ``AT_ONCE`` in all."""
    total = np.cumsum(sizes)
    cuts = np.searchsorted(total, np.arange(AT_ONCE, total[-1] if len(total) else 0, AT_ONCE))
    edges = [0, *dict.fromkeys(cuts.tolist()), len(sizes)]
    return ((a, z) for a, z in zip(edges, edges[1:], strict=False) if z > a)


def _has_rep(node: Node) -> bool:
    return node.kind == "rep" or any(_has_rep(k) for k in node.kids)


def _nullable(node: Node) -> bool:
    return node.nullable or any(_nullable(k) for k in node.kids)


def _posts(node: Node) -> set[str]:
    return {n for n, _ in node.post}.union(*(_posts(k) for k in node.kids))


class Pairs(Sequence):
    """Segments in order, held as arrays and read as pairs of first and last positions."""

    def __init__(self, i: np.ndarray, j: np.ndarray):
        self.i, self.j = i, j

    @classmethod
    def of(cls, keys: np.ndarray, rows: int) -> Pairs:
        return cls(*np.divmod(keys, max(1, rows)))

    def __len__(self) -> int:
        return len(self.i)

    def __getitem__(self, at: int) -> tuple[int, int]:
        return int(self.i[at]), int(self.j[at])

    def __iter__(self) -> Iterator[tuple[int, int]]:
        return zip(self.i.tolist(), self.j.tolist(), strict=True)


def run_automaton(block: Block, tree: Node, kind: str, share: bool = True) -> tuple[Pairs, Counter]:
    if _nullable(tree):
        raise Unsupported("points that may match no row")
    runs = Runs(block, needed_bindings(tree, set()) | _posts(tree), share)
    n, out = block.size, [np.zeros(0, np.int64)]
    for at in range(0, n, STARTS):
        i = np.arange(at, min(n, at + STARTS))
        here = [np.zeros(0, np.int64)]
        if kind == "automaton":
            for row, x in runs.partial(tree, i, block.last[i]):
                good = runs.check(x)
                here.append(_unique(i[row[good]] * n + x.j[good]))
        else:
            for m in (runs.early if kind == "register" else runs.nested)(tree, i, block.last[i]):
                here.append(_unique(i[m.row] * n + m.j))
        out.append(_unique(np.concatenate(here)))
    return Pairs.of(np.concatenate(out), n), runs.counts


def _unique(keys: np.ndarray) -> np.ndarray:
    keys = np.sort(keys)
    return keys[np.append(True, keys[1:] != keys[:-1])] if len(keys) else keys


def run_brute(block: Block, query: Query) -> tuple[Pairs, Counter]:
    tree = simplify(embed_windows(build(query)))
    if _nullable(tree):
        raise Unsupported("points that may match no row")
    brute = Brute(block, needed_bindings(tree, set()))
    found = np.array(sorted(set(brute.matches(tree))), np.int64).reshape(-1, 2)
    return Pairs(found[:, 0], found[:, 1]), brute.counts


def run_event_tree(block: Block, query: Query, order: str = "declared", share: bool = True) -> tuple[Pairs, Counter]:
    tree = EventTree(block, query, order, share)
    return Pairs.of(tree.matches(), block.size), tree.counts


#: Executors by name: each gives the segments of a block and its counters.
EXECUTORS: dict[str, Callable[[Block, Query, bool], tuple[Pairs, Counter]]] = {
    "brute": lambda block, query, share: run_brute(block, query),
    "automaton": lambda block, query, share: run_automaton(block, prepare(query), "automaton", share),
    "register": lambda block, query, share: run_automaton(block, prepare(query), "register", share),
    "nested": lambda block, query, share: run_automaton(block, prepare(query), "nested", share),
    "tree": lambda block, query, share: run_event_tree(block, query, "declared", share),
    "tree_cost": lambda block, query, share: run_event_tree(block, query, "cost", share),
}


def compare(series: DataFrame, query: Query, kind: str, by: tuple[str, ...] = ("key",), share: bool = True) -> DataFrame:
    """(by..., i, j) by one of ``EXECUTORS``."""
    ship(series.sparkSession)
    tree = prepare(query)
    if kind.startswith("tree") and nested_repetition(tree):
        raise Unsupported("nested repetition")
    far = reach(tree)
    run = EXECUTORS[kind]

    def search(table: pa.Table) -> pa.Table:
        starts = changes(table, [*by, "chunk"])
        which = np.zeros(table.num_rows, np.int64)
        which[starts] = 1
        block = Block.of(np.cumsum(which) - 1, {c: numbers(table[c]) for c in table.column_names if c not in by and c != "chunk"})
        # event trees test segments of any length, as they don't know the span's window
        block.reach = None if kind.startswith("tree") else far
        found, _ = run(block, query, share)
        place = block.columns["i"]
        return pa.table([*[table[c].take(pa.array(found.i)) for c in by], place[found.i], place[found.j]], names=[*by, "i", "j"])

    # these work on whole series, as they know no chunks, and take long over few bytes
    tasks = int(series.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return dealt(series, list(by), None, tasks=tasks).mapInArrow(run_blocks(search, list(by)), _schema(series, by, query.with_pattern(query.pattern, measures={}), []))
