"""Array executor: evaluates a physical plan on a block of series.

A set of segments is a pair of position arrays plus the segments of those
variables that are still needed. A search space restricts starts and ends by
masks over positions, or is a list of candidate segments; a probing operator
turns one side's result into the space of the other.
"""

from __future__ import annotations

from collections import Counter
from dataclasses import dataclass, field, replace

import numpy as np

from ..functions.aggregates import Block, spread
from ..functions.evaluate import Binds, holds
from ..lang.expr import TRUE
from ..lang.pattern import Window
from ..plans.logical import Node
from ..plans.physical import Plan


@dataclass(frozen=True)
class Space:
    """Allowed starts and ends (None: all), or candidate segments."""

    starts: np.ndarray | None = None
    ends: np.ndarray | None = None
    pairs: tuple[np.ndarray, np.ndarray] | None = None


ALL = Space()


@dataclass
class Segs:
    i: np.ndarray
    j: np.ndarray
    binds: Binds = field(default_factory=dict)

    def __len__(self) -> int:
        return len(self.i)

    def at(self, rows: np.ndarray) -> Segs:
        return Segs(self.i[rows], self.j[rows], {k: (a[rows], b[rows]) for k, (a, b) in self.binds.items()})


def _none() -> Segs:
    return Segs(np.zeros(0, np.int64), np.zeros(0, np.int64))


class Kernel:
    """Runs plans on one block. ``keep``: variables whose segments the result needs."""

    def __init__(self, block: Block, keep: set[str], share: bool = True):
        self.b, self.keep, self.share = block, keep, share
        self.counts: Counter = Counter()

    # ---- segments and windows

    def _distinct(self, s: Segs) -> Segs:
        if len(s) < 2:
            return s
        keys = [c for k in sorted(s.binds) for c in s.binds[k]]
        order = np.lexsort((*keys, s.j, s.i))
        s = s.at(order)
        new = np.ones(len(s), bool)
        same = (s.i[1:] == s.i[:-1]) & (s.j[1:] == s.j[:-1])
        for k in s.binds:
            for c in s.binds[k]:
                same &= c[1:] == c[:-1]
        new[1:] = ~same
        return s.at(np.flatnonzero(new))

    def _inside(self, i: np.ndarray, j: np.ndarray, windows: tuple[Window, ...]) -> np.ndarray:
        ok = np.ones(len(i), bool)
        for w in windows:
            d = j - i if w.kind == "steps" else self.b.columns["t"][j] - self.b.columns["t"][i]
            ok &= d >= w.lo
            if w.hi is not None:
                ok &= d <= w.hi
        return ok

    def _allowed(self, i: np.ndarray, j: np.ndarray, space: Space) -> np.ndarray:
        ok = np.ones(len(i), bool)
        if space.starts is not None:
            ok &= space.starts[i]
        if space.ends is not None:
            ok &= space.ends[j]
        if space.pairs is not None:
            ok &= _member(i, j, *space.pairs)
        return ok

    def _candidates(self, node: Node, space: Space) -> Segs:
        """All segments of the space that the node's windows allow."""
        windows = (*node.windows, *node.within)
        if space.pairs is not None:
            i, j = space.pairs
            ok = self._inside(i, j, windows)
            return Segs(i[ok], j[ok])
        if space.starts is None and space.ends is not None:
            return self._back_from(np.flatnonzero(space.ends), windows)
        starts = np.arange(self.b.size) if space.starts is None else np.flatnonzero(space.starts)
        lo, hi = self._ends(starts, windows)
        if space.ends is None:
            return Segs(*_expand(starts, lo, hi))
        # only allowed ends are laid out, however long the windows are
        ends = np.flatnonzero(space.ends)
        i, k = _expand(starts, np.searchsorted(ends, lo, side="left"), np.searchsorted(ends, hi, side="right") - 1)
        return Segs(i, ends[k])

    def _ends(self, starts: np.ndarray, windows: tuple[Window, ...]) -> tuple[np.ndarray, np.ndarray]:
        """First and last positions where the windows allow segments from these starts to end."""
        lo, hi = starts, self.b.last[starts]
        for w in windows:
            if w.kind == "steps":
                lo = np.maximum(lo, starts + w.lo)
                hi = hi if w.hi is None else np.minimum(hi, starts + w.hi)
            else:
                a, z = self._time_ends(starts, w)
                lo, hi = np.maximum(lo, a), np.minimum(hi, z)
        return lo, hi

    def _back_from(self, ends: np.ndarray, windows: tuple[Window, ...]) -> Segs:
        lo, hi = self.b.first[ends], ends
        for w in windows:
            if w.kind == "steps":
                hi = np.minimum(hi, ends - w.lo)
                lo = lo if w.hi is None else np.maximum(lo, ends - w.hi)
            else:
                t, key = self._time_key()
                at = t[ends]
                base = self.b.first[ends]
                hi = np.minimum(hi, np.searchsorted(key, self._keyed(base, at - w.lo), side="right") - 1)
                if w.hi is not None:
                    lo = np.maximum(lo, np.searchsorted(key, self._keyed(base, at - w.hi), side="left"))
        j, i = _expand(ends, lo, hi)
        order = np.lexsort((j, i))
        return Segs(i[order], j[order])

    def _time_key(self) -> tuple[np.ndarray, np.ndarray]:
        t = self._times()[0]
        return t, self.b.once("time key", lambda: self._keyed(self.b.first, t))

    def _times(self) -> tuple[np.ndarray, int, int]:
        def make() -> tuple[np.ndarray, int, int]:
            t = self.b.columns["t"].astype(np.int64)
            low, high = (int(t.min()), int(t.max())) if len(t) else (0, 0)
            return t, low, high - low + 2

        return self.b.once("times", make)

    def _keyed(self, base: np.ndarray, t: np.ndarray) -> np.ndarray:
        # series are numbered by their first row, so keys rise along the block
        _, low, span = self._times()
        number = self.b.once("number", lambda: np.cumsum(np.arange(self.b.size) == self.b.first))[base]
        return number * span + np.clip(t - low, -1, span - 1)

    def _time_ends(self, starts: np.ndarray, w: Window) -> tuple[np.ndarray, np.ndarray]:
        t, key = self._time_key()
        base, at = self.b.first[starts], t[starts]
        lo = np.searchsorted(key, self._keyed(base, at + w.lo), side="left")
        hi = np.searchsorted(key, self._keyed(base, at + w.hi), side="right") - 1 if w.hi is not None else self.b.last[starts]
        return np.maximum(lo, starts), np.minimum(hi, self.b.last[starts])

    # ---- operators

    def run(self, plan: Plan, space: Space = ALL) -> Segs:
        out = getattr(self, "_" + plan.op.split("_")[0])(plan, space)
        node = plan.node
        for name, cond in node.post if len(out) else ():  # an empty side may not have come to all its variables
            i, j = out.binds[name] if name in out.binds else (out.i, out.j)
            out = out.at(np.flatnonzero(holds(cond, self.b, name, i, j, out.binds, self.share)))
        self.counts[plan.op] += len(out)
        return out

    def _scan(self, plan: Plan, space: Space) -> Segs:
        node = plan.node
        out = self._candidates(node, space)
        if node.cond != TRUE and len(out):
            self.counts[f"evaluated {node.name}"] += len(out)
            share = self.share and plan.op == "scan_index"
            out = out.at(np.flatnonzero(holds(node.cond, self.b, node.name, out.i, out.j, {}, share)))
        if node.name in self.keep:
            out.binds = {node.name: (out.i, out.j)}
        return out

    def _chain(self, plan: Plan, space: Space) -> Segs:
        if plan.op == "chain_gap":
            return self._gap(plan, space)
        if plan.op.startswith("chain_pad"):
            return self._pad(plan, space)
        left, right = plan.kids
        gap = 1 if left.node.points_only and right.node.points_only else 0
        ls, rs = self._sides(space, plan.node)
        if gap and (left.node.nullable or right.node.nullable):
            # a side that may match no row leaves the other side's segments as they are
            a, b = self.run(left, replace(ls, ends=None)), self.run(right, replace(rs, starts=None))
            parts = [self._join(plan.node, a, b, gap, space)]
            parts += [p for p, other in ((a, right), (b, left)) if other.node.nullable]
            out = Segs(np.concatenate([p.i for p in parts]), np.concatenate([p.j for p in parts]))
            ok = self._inside(out.i, out.j, (*plan.node.windows, *plan.node.within)) & self._allowed(out.i, out.j, space)
            return self._distinct(out.at(np.flatnonzero(ok)))
        if plan.op == "chain_probe_right":
            a = self.run(left, ls)
            b = self.run(right, replace(rs, starts=_mask(self.b.size, a.j + gap)))
        elif plan.op == "chain_probe_left":
            b = self.run(right, rs)
            a = self.run(left, replace(ls, ends=_mask(self.b.size, b.i - gap)))
        else:
            a = self.run(left, ls)
            b = self.run(right, rs) if len(a) else _none()  # nothing to join: the other side isn't needed
        return self._join(plan.node, a, b, gap, space)

    def _sides(self, space: Space, node: Node) -> tuple[Space, Space]:
        """Spaces of the two sides: each keeps its outer end, and its inner one lies no further from the other's than a match is long."""
        if space.pairs is not None:
            i, j = space.pairs
            space = Space(starts=_mask(self.b.size, i), ends=_mask(self.b.size, j))
        return Space(starts=space.starts, ends=self._before(space.ends, node)), Space(starts=self._after(space.starts, node), ends=space.ends)

    def _after(self, starts: np.ndarray | None, node: Node) -> np.ndarray | None:
        """Positions that a match from one of these starts can reach."""
        if starts is None:
            return None
        at = np.flatnonzero(starts)
        return _covered(self.b.size, at, self._furthest(at, node))

    def _furthest(self, at: np.ndarray, node: Node) -> np.ndarray:
        hi, cap, t = self.b.last[at], node.bound().hi, node.bound("time").hi
        if cap is not None:
            hi = np.minimum(hi, at + cap)
        return hi if t is None else np.minimum(hi, self._time_ends(at, Window(0, t, "time"))[1])

    def _before(self, ends: np.ndarray | None, node: Node) -> np.ndarray | None:
        """Positions from which a match can reach one of these ends."""
        if ends is None:
            return None
        at = np.flatnonzero(ends)
        lo, cap, t = self.b.first[at], node.bound().hi, node.bound("time").hi
        if cap is not None:
            lo = np.maximum(lo, at - cap)
        if t is not None:
            times, key = self._time_key()
            lo = np.maximum(lo, np.searchsorted(key, self._keyed(self.b.first[at], times[at] - t), side="left"))
        return _covered(self.b.size, lo, at)

    def _join(self, node: Node, a: Segs, b: Segs, gap: int, space: Space) -> Segs:
        """Pairs with left end (plus gap) = right start in one series, inside the windows."""
        if not len(a) or not len(b):
            return self._empty(a, b)
        order = np.argsort(b.i, kind="stable")
        b = b.at(order)
        key = a.j + gap
        inside = key <= self.b.last[a.j]
        lo = np.searchsorted(b.i, key, side="left")
        hi = np.where(inside, np.searchsorted(b.i, key, side="right"), lo)
        return self._paired(node, a, b, lo, hi, space)

    def _empty(self, a: Segs, b: Segs) -> Segs:
        out = _none()
        out.binds = {k: (out.i, out.i) for k in (*a.binds, *b.binds)}
        return out

    def _paired(self, node: Node, a: Segs, b: Segs, lo: np.ndarray, hi: np.ndarray, space: Space) -> Segs:
        parts = []
        size = np.maximum(hi - lo, 0)
        total = np.cumsum(size)
        for rows in np.split(np.arange(len(a)), np.searchsorted(total, np.arange(1 << 21, int(total[-1]) if len(total) else 0, 1 << 21))):
            if not len(rows):
                continue
            left = np.repeat(rows, size[rows])
            shift = np.arange(len(left)) - np.repeat(np.cumsum(size[rows]) - size[rows], size[rows])
            right = lo[left] + shift
            i, j = a.i[left], b.j[right]
            ok = np.flatnonzero(self._inside(i, j, (*node.windows, *node.within)) & self._allowed(i, j, space))
            left, right = left[ok], right[ok]
            binds = {k: (x[left], y[left]) for k, (x, y) in a.binds.items()} | {k: (x[right], y[right]) for k, (x, y) in b.binds.items()}
            parts.append(self._distinct(Segs(i[ok], j[ok], binds)))
        if not parts:
            return self._empty(a, b)
        out = Segs(np.concatenate([p.i for p in parts]), np.concatenate([p.j for p in parts]), {k: (np.concatenate([p.binds[k][0] for p in parts]), np.concatenate([p.binds[k][1] for p in parts])) for k in parts[0].binds})
        return self._distinct(out) if len(parts) > 1 else out

    def _gap(self, plan: Plan, space: Space) -> Segs:
        """Left and right with any stretch between: no stretch is made."""
        left, middle, right = plan.kids
        ls, rs = self._sides(space, plan.node)
        a = self.run(left, ls)
        if not len(a):
            return _none()
        b = self.run(right, rs)
        b = b.at(np.argsort(b.i, kind="stable"))
        w = middle.node.bound()
        lo_at = a.j + w.lo
        hi_at = self.b.last[a.j] if w.hi is None else np.minimum(self.b.last[a.j], a.j + w.hi)
        cap = plan.node.bound().hi
        if cap is not None:
            hi_at = np.minimum(hi_at, a.i + cap)
        for t in (plan.node.bound("time"), middle.node.bound("time")):
            if t.hi is not None:
                hi_at = np.minimum(hi_at, self._time_ends(a.i if t == plan.node.bound("time") else a.j, Window(0, t.hi, "time"))[1])
        lo = np.searchsorted(b.i, lo_at, side="left")
        hi = np.searchsorted(b.i, hi_at, side="right")
        return self._paired(plan.node, a, b, lo, hi, space)

    def _pad(self, plan: Plan, space: Space) -> Segs:
        """Any stretch before (or after) the other side: only the tightest match for each end (or start) counts."""
        before = plan.op == "chain_pad_left"
        any_, core = plan.kids if before else plan.kids[::-1]
        ls, rs = self._sides(space, plan.node)
        s = self.run(core, rs if before else ls)
        w, node = any_.node.bound(), plan.node
        cap = node.bound().hi
        if not s.binds and w.lo == 0:
            # segments of one end (start) all come from the one that starts last (ends first)
            order = np.lexsort((-s.i, s.j)) if before else np.lexsort((s.j, s.i))
            s = s.at(order)
            key = s.j if before else s.i
            new = np.ones(len(s), bool)
            new[1:] = key[1:] != key[:-1]
            s = s.at(np.flatnonzero(new))
        if before:
            hi = s.i - w.lo
            lo = self.b.first[s.i] if w.hi is None else np.maximum(self.b.first[s.i], s.i - w.hi)
            lo = lo if cap is None else np.maximum(lo, s.j - cap)
        else:
            lo = s.j + w.lo
            hi = self.b.last[s.j] if w.hi is None else np.minimum(self.b.last[s.j], s.j + w.hi)
            hi = hi if cap is None else np.minimum(hi, s.i + cap)
        size = np.maximum(hi - lo + 1, 0)
        row = np.repeat(np.arange(len(s)), size)
        new_end = np.arange(len(row)) - np.repeat(np.cumsum(size) - size, size) + lo[row]
        i, j = (new_end, s.j[row]) if before else (s.i[row], new_end)
        ok = np.flatnonzero(self._inside(i, j, (*node.windows, *node.within)) & self._allowed(i, j, space))
        out = Segs(i[ok], j[ok], {k: (x[row[ok]], y[row[ok]]) for k, (x, y) in s.binds.items()})
        return self._distinct(out)

    def _both(self, plan: Plan, space: Space) -> Segs:
        left, right = plan.kids
        if plan.op == "both_merge":
            a = self.run(left, space)
            b = self.run(right, space)
        else:
            first, second = (left, right) if plan.op == "both_probe_right" else (right, left)
            a = self.run(first, space)
            b = self.run(second, Space(pairs=_unique_pairs(a.i, a.j)))
        return self._meet(plan.node, a, b)

    def _meet(self, node: Node, a: Segs, b: Segs) -> Segs:
        if not len(a) or not len(b):
            return self._empty(a, b)
        n = self.b.size
        b = b.at(np.lexsort((b.j, b.i)))
        key, other = a.i * n + a.j, b.i * n + b.j
        lo, hi = np.searchsorted(other, key, side="left"), np.searchsorted(other, key, side="right")
        size = hi - lo
        left = np.repeat(np.arange(len(a)), size)
        right = lo[left] + np.arange(len(left)) - np.repeat(np.cumsum(size) - size, size)
        binds = {k: (x[left], y[left]) for k, (x, y) in a.binds.items()} | {k: (x[right], y[right]) for k, (x, y) in b.binds.items()}
        i, j = a.i[left], a.j[left]
        ok = np.flatnonzero(self._inside(i, j, node.windows))
        return self._distinct(Segs(i, j, binds).at(ok))

    def _either(self, plan: Plan, space: Space) -> Segs:
        parts = [self.run(k, space) for k in plan.kids]
        parts = [p for p in parts if len(p)] or parts[:1]
        common = set.intersection(*({*p.binds} for p in parts)) if parts else set()
        out = Segs(np.concatenate([p.i for p in parts]), np.concatenate([p.j for p in parts]), {k: (np.concatenate([p.binds[k][0] for p in parts]), np.concatenate([p.binds[k][1] for p in parts])) for k in common})
        ok = np.flatnonzero(self._inside(out.i, out.j, plan.node.windows))
        return self._distinct(out.at(ok))

    def _not(self, plan: Plan, space: Space) -> Segs:
        every = self._candidates(plan.node, space)
        if not len(every):
            return every
        inner = space if plan.op == "not_materialized" else Space(pairs=(every.i, every.j))
        found = self.run(plan.kids[0], inner)
        hit = _member(every.i, every.j, found.i, found.j)
        return every.at(np.flatnonzero(~hit))

    def _repeat(self, plan: Plan, space: Space) -> Segs:
        node, (child,) = plan.node, plan.kids
        gap = 1 if child.node.points_only else 0
        base = self.run(child, self._span(space, node))
        base = self._distinct(Segs(base.i, base.j))
        bound = (*node.windows, *node.within)
        caps = tuple(Window(0, w.hi, w.kind) for w in bound if w.hi is not None)
        found: list[Segs] = []
        if child.node.nullable:
            node = replace(node, lo=min(node.lo, 1))
        if node.lo == 0 and not gap:
            k = np.arange(self.b.size)
            found.append(Segs(k, k))
        layer, times, seen = base, 1, _none()
        relaxed = replace(node, windows=caps, within=())
        while len(layer):
            unbounded = node.hi is None
            if times >= node.lo or unbounded:
                if unbounded and times >= node.lo:
                    fresh = layer.at(np.flatnonzero(~_member(layer.i, layer.j, seen.i, seen.j)))
                    seen = Segs(np.concatenate([seen.i, fresh.i]), np.concatenate([seen.j, fresh.j]))
                    layer = fresh
                if times >= node.lo:
                    found.append(layer)
            if not len(layer) or (node.hi is not None and times >= node.hi):
                break
            if times > self.b.size + node.lo:
                break
            layer = self._distinct(self._join(relaxed, Segs(layer.i, layer.j), base, gap, ALL))
            times += 1
        out = Segs(np.concatenate([f.i for f in found]) if found else np.zeros(0, np.int64), np.concatenate([f.j for f in found]) if found else np.zeros(0, np.int64))
        ok = np.flatnonzero(self._inside(out.i, out.j, bound) & self._allowed(out.i, out.j, space))
        return self._distinct(out.at(ok))

    def _span(self, space: Space, node: Node) -> Space:
        """A repetition's parts lie anywhere from its first start to its last end."""
        if space.pairs is None and space.starts is None and space.ends is None:
            return ALL
        if space.pairs is not None:
            i, j = space.pairs
            edge = np.zeros(self.b.size + 1, np.int64)
            np.add.at(edge, i, 1)
            np.add.at(edge, j + 1, -1)
            mask = np.cumsum(edge)[:-1] > 0
            return Space(starts=mask, ends=mask)
        # all parts lie within a match's length behind an allowed start, and before an allowed end
        starts, ends = self._after(space.starts, node), self._before(space.ends, node)
        both = starts if ends is None else ends if starts is None else starts & ends
        return Space(starts=both, ends=both)


def _covered(n: int, lo: np.ndarray, hi: np.ndarray) -> np.ndarray:
    """Mask of the positions in some range, both ends included."""
    edge = np.bincount(lo, minlength=n + 1) - np.bincount(hi + 1, minlength=n + 1) if len(lo) else np.zeros(n + 1, np.int64)
    return np.cumsum(edge)[:n] > 0


def _mask(n: int, at: np.ndarray) -> np.ndarray:
    out = np.zeros(n, bool)
    out[at[(at >= 0) & (at < n)]] = True
    return out


def _expand(at: np.ndarray, lo: np.ndarray, hi: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    keep = hi >= lo
    at, lo, hi = at[keep], lo[keep], hi[keep]
    row, other = spread(lo, hi)
    return at[row], other


def _unique_pairs(i: np.ndarray, j: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    if not len(i):
        return i, j
    order = np.lexsort((j, i))
    i, j = i[order], j[order]
    new = np.ones(len(i), bool)
    new[1:] = (i[1:] != i[:-1]) | (j[1:] != j[:-1])
    return i[new], j[new]


def _member(i: np.ndarray, j: np.ndarray, p: np.ndarray, q: np.ndarray) -> np.ndarray:
    """Whether each (i, j) is among the (p, q)."""
    if not len(i) or not len(p):
        return np.zeros(len(i), bool)
    n = int(max(j.max(), q.max())) + 1
    return np.isin(i * n + j, p * n + q)
