"""Aggregates of segments, evaluated directly or by an index that all segments share.

All functions work on many segments at once: ``i`` and ``j`` are arrays of first
and last positions (inclusive) in the rows of a block of series. An index is
built once for a block; ``lookup`` then costs the same for any segment. Null
results are NaN, and every comparison with NaN is false.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field
from typing import Any

import numpy as np


@dataclass
class Block:
    """Rows of whole series (or chunks of series), one after another, ordered inside each."""

    columns: dict[str, np.ndarray]
    first: np.ndarray  # for each row the first row of its series
    last: np.ndarray
    cache: dict[Any, Any] = field(default_factory=dict)
    reach: int | None = None  # the longest segment (steps) that may be asked for

    @property
    def size(self) -> int:
        return len(self.first)

    @classmethod
    def of(cls, series: np.ndarray, columns: dict[str, np.ndarray]) -> Block:
        n = len(series)
        new = np.ones(n, bool)
        new[1:] = series[1:] != series[:-1]
        starts = np.flatnonzero(new)
        ends = np.append(starts[1:], n) - 1
        which = np.cumsum(new) - 1
        first, last = (starts[which], ends[which]) if n else (np.zeros(0, np.int64),) * 2
        columns = dict(columns)
        columns.setdefault("i", np.arange(n) - first)
        return cls(columns, first, last)

    def once(self, key: Any, make: Callable[[], Any]) -> Any:
        if key not in self.cache:
            self.cache[key] = make()
        return self.cache[key]


@dataclass(frozen=True)
class SegAggregate:
    """An aggregate; shapes of cost are constant, linear or quadratic, as the optimizer takes them."""

    name: str
    direct: Callable[..., np.ndarray]
    build: Callable[..., Any] | None = None
    lookup: Callable[..., np.ndarray] | None = None
    build_shape: str = "linear"
    lookup_shape: str = "constant"
    direct_shape: str = "linear"
    cheap: bool = False  # no cost worth modelling

    def evaluate(self, block: Block, i: np.ndarray, j: np.ndarray, args: tuple, share: bool) -> np.ndarray:
        if share and self.build is not None:
            index = block.once((self.name, args), lambda: self.build(block, *args))
            return self.lookup(block, index, i, j, *args)
        return self.direct(block, i, j, *args)


REGISTRY: dict[str, SegAggregate] = {}


def register(aggregate: SegAggregate) -> SegAggregate:
    REGISTRY[aggregate.name] = aggregate
    return aggregate


def register_user(name: str, f: Callable[[dict[str, np.ndarray]], float], shape: str = "linear", build: Callable | None = None, lookup: Callable | None = None) -> SegAggregate:
    """A user's aggregate: ``f`` gets the columns of one segment; an index of their own is optional."""

    def direct(block: Block, i: np.ndarray, j: np.ndarray, *args: Any) -> np.ndarray:
        return np.array([f({c: v[a : b + 1] for c, v in block.columns.items()}, *args) for a, b in zip(i.tolist(), j.tolist(), strict=True)], dtype=float)

    return register(SegAggregate(name, direct, build, lookup, direct_shape=shape))


def spread(i: np.ndarray, j: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Number of the segment and position of each row of each segment."""
    size = j - i + 1
    row = np.repeat(np.arange(len(i)), size)
    return row, np.arange(len(row)) - np.repeat(np.cumsum(size) - size, size) + i[row]


#: Segments are spread in runs of about so many rows.
_RUN = 1 << 20


def _in_runs(f: Callable[[np.ndarray, np.ndarray], np.ndarray], i: np.ndarray, j: np.ndarray) -> np.ndarray:
    total = np.cumsum(j - i + 1)
    cuts = np.searchsorted(total, np.arange(_RUN, total[-1] if len(total) else 0, _RUN))
    edges = [0, *dict.fromkeys(cuts.tolist()), len(i)]
    parts = [f(i[a:b], j[a:b]) for a, b in zip(edges, edges[1:], strict=False) if b > a]
    return np.concatenate(parts) if parts else np.zeros(0)


def _running(values: np.ndarray) -> np.ndarray:
    """Running sums with a leading 0; whole numbers stay whole."""
    whole = values.dtype.kind in "iub"
    out = np.zeros(len(values) + 1, np.int64 if whole else np.float64)
    np.cumsum(values, out=out[1:])
    return out


def _local(block: Block, col: str) -> np.ndarray:
    """A column less its value at the start of its series, which changes no variance and keeps sums small."""
    v = block.columns[col]
    return block.once(("local", col), lambda: v - v[block.first])


# ---- line fits and correlation


def _pair_index(block: Block, x: str, y: str) -> list[np.ndarray]:
    a, b = _local(block, x), _local(block, y)
    return [_running(v) for v in (a, b, a * a, b * b, a * b)]


def _pair_sums(block: Block, index: list[np.ndarray], i: np.ndarray, j: np.ndarray) -> list[np.ndarray]:
    return [s[j + 1] - s[i] for s in index]


def _pair_direct(block: Block, i: np.ndarray, j: np.ndarray, x: str, y: str) -> list[np.ndarray]:
    """Sums over each segment's own rows, with no index of the block.

    Whole numbers of segments that begin (or end) together are added up in one walk
    from that row, so a run that grows by a row costs one addition.
    """
    a, b = _local(block, x), _local(block, y)
    whole = a.dtype.kind in "iu" and b.dtype.kind in "iu"
    walk = min((_walks(i, j), _walks(j, i)), key=lambda w: w[1]) if whole and len(i) else None
    if walk is not None and walk[1] < int((j - i + 1).sum()):
        return _walked(a, b, i, j, walk[0])
    row, at = spread(i, j)
    a, b = a[at], b[at]
    out = []
    for v in (a, b, a * a, b * b, a * b):
        total = np.zeros(len(i), v.dtype if v.dtype.kind == "i" else np.float64)
        np.add.at(total, row, v)
        out.append(total)
    return out


def _walks(fixed: np.ndarray, other: np.ndarray) -> tuple[np.ndarray, int]:
    """First segments of runs of segments with one end in common, and the rows that a walk for each run takes."""
    heads = np.flatnonzero(np.append(True, fixed[1:] != fixed[:-1])[: len(fixed)])
    at = fixed[heads]
    return heads, int((np.maximum(np.maximum.reduceat(other, heads) - at, at - np.minimum.reduceat(other, heads)) + 1).sum())


def _walked(a: np.ndarray, b: np.ndarray, i: np.ndarray, j: np.ndarray, heads: np.ndarray) -> list[np.ndarray]:
    forward = bool((i[heads] == np.maximum.reduceat(i, heads)).all() and (i[heads] == np.minimum.reduceat(i, heads)).all())
    size = (np.maximum.reduceat(j, heads) - i[heads] if forward else j[heads] - np.minimum.reduceat(i, heads)) + 1
    offset = np.cumsum(size) - size
    step = np.arange(int(size.sum())) - np.repeat(offset, size)
    at = np.repeat(i[heads], size) + step if forward else np.repeat(j[heads], size) - step
    a, b = a[at], b[at]
    begin = np.repeat(offset, np.diff(np.append(heads, len(i))))
    end = begin + (j - i) + 1
    return [s[end] - s[begin] for s in (_running(v) for v in (a, b, a * a, b * b, a * b))]


#: Rows that the walks of runs of segments take at a time.
_WALK = 1 << 15


def _fans(i: np.ndarray, j: np.ndarray) -> tuple[int, int] | None:
    """(segments, most steps) of each run, if all are runs with one last row in common and first rows one by one, all of one shape."""
    k = (int(np.argmax(j != j[0])) or len(j)) if len(j) else 0
    if not k or len(j) % k:
        return None
    i, j = i.reshape(-1, k), j.reshape(-1, k)
    steps = int(j[0, 0] - i[0, 0])
    if (j[:, 0] - i[:, 0] != steps).any() or (j != j[:, :1]).any() or (i - i[:, :1] != np.arange(k)).any():
        return None
    return k, steps


def _fanned(block: Block, j: np.ndarray, k: int, steps: int, x: str, y: str, finish: Callable) -> np.ndarray:
    """As ``_pair_direct`` and ``finish`` of such runs: one walk back from each last row, those of many runs side by side."""
    a, b = _local(block, x), _local(block, y)
    out = np.empty((len(j) // k, k))
    size, back = np.arange(steps - k + 2, steps + 2), np.arange(steps + 1)
    for ends, rows in zip(*(np.array_split(v, -(-len(out) * (steps + 1) // _WALK)) for v in (j[::k], out)), strict=True):
        at = ends[:, None] - back
        s = np.empty((5, *at.shape), np.int64)
        s[0], s[1] = a[at], b[at]
        np.multiply(s[:2], s[:2], out=s[2:4])
        np.multiply(s[0], s[1], out=s[4])
        for v in s:
            np.cumsum(v, axis=1, out=v)
        # the longest comes first
        rows[:] = finish(size, list(s[:, :, steps - k + 1 :]))[:, ::-1]
    return out.reshape(-1)


def _moments(n: np.ndarray, sums: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """n squared times covariance and variances; takes the sums' arrays for it."""
    sx, sy, sxx, syy, sxy = sums
    for total, product in ((sxy, sx * sy), (sxx, sx * sx), (syy, sy * sy)):
        np.multiply(total, n, out=total)
        total -= product
    return sxy.astype(float), sxx.astype(float), syy.astype(float)


def _r2(n: np.ndarray, sums: list[np.ndarray], signed: bool) -> np.ndarray:
    cov, vx, vy = _moments(n, sums)
    with np.errstate(divide="ignore", invalid="ignore"):
        r2 = np.where(np.minimum(vx, vy) > 0, cov * cov / (vx * vy), np.nan)
    return np.copysign(r2, cov) if signed else r2


def _corr(n: np.ndarray, sums: list[np.ndarray]) -> np.ndarray:
    cov, vx, vy = _moments(n, sums)
    with np.errstate(divide="ignore", invalid="ignore"):
        return np.where((vx > 0) & (vy > 0), cov / np.sqrt(vx * vy), np.nan)


def _from_sums(finish: Callable) -> tuple[Callable, Callable]:
    def direct(block: Block, i: np.ndarray, j: np.ndarray, x: str, y: str) -> np.ndarray:
        if all(block.columns[c].dtype.kind in "iu" for c in (x, y)) and (fans := _fans(i, j)):
            return _fanned(block, j, *fans, x, y, finish)
        return _in_runs(lambda a, b: finish(b - a + 1, _pair_direct(block, a, b, x, y)), i, j)

    def lookup(block: Block, index: list[np.ndarray], i: np.ndarray, j: np.ndarray, x: str, y: str) -> np.ndarray:
        return finish(j - i + 1, _pair_sums(block, index, i, j))

    return direct, lookup


for _name, _finish in (("lin_r2", lambda n, s: _r2(n, s, False)), ("lin_r2_signed", lambda n, s: _r2(n, s, True)), ("corr", _corr)):
    _direct, _lookup = _from_sums(_finish)
    register(SegAggregate(_name, _direct, _pair_index, _lookup))


# ---- monotone trend


def _trend_direct(block: Block, i: np.ndarray, j: np.ndarray, col: str) -> np.ndarray:
    v = block.columns[col]
    out = np.zeros(len(i))
    size = j - i + 1
    for n in np.unique(size).tolist():
        at = np.flatnonzero(size == n)
        for part in np.array_split(at, max(1, len(at) * n // _RUN)):
            w = v[i[part][:, None] + np.arange(n)[None, :]]
            s = np.zeros(len(part), np.int64)
            for d in range(1, n):
                s += np.sign(w[:, d:] - w[:, :-d]).astype(np.int64).sum(axis=1)
            out[part] = trend_z(s, n)
    return out


def trend_z(s: np.ndarray, n: np.ndarray | int) -> np.ndarray:
    """Normal score of the rank-sign sum, with continuity correction."""
    n = np.asarray(n, float)
    var = n * (n - 1) * (2 * n + 5) / 18
    with np.errstate(divide="ignore", invalid="ignore"):
        return np.where(var > 0, (s - np.sign(s)) / np.sqrt(var), np.nan)


def _trend_build(block: Block, col: str) -> np.ndarray:
    """Rank-sign sums of all segments up to the block's reach: row = first position, column = steps."""
    v, n = block.columns[col], block.size
    reach = int(block.reach if block.reach is not None else (block.last - block.first).max(initial=0))
    table = np.zeros((n, reach + 1), np.int32)
    ends = np.zeros(n, np.int32)  # of each row: signs against the d rows before it
    for d in range(1, reach + 1):
        here = np.arange(d, n)
        inside = here - d >= block.first[here]
        here = here[inside]
        ends[here] += np.sign(v[here] - v[here - d]).astype(np.int32)
        table[here - d, d] = table[here - d, d - 1] + ends[here]
    return table


def _trend_lookup(block: Block, table: np.ndarray, i: np.ndarray, j: np.ndarray, col: str) -> np.ndarray:
    return trend_z(table[i, j - i].astype(np.int64), j - i + 1)


register(SegAggregate("trend_score", _trend_direct, _trend_build, _trend_lookup, build_shape="quadratic", direct_shape="quadratic"))


# ---- outliers, ticks, plain aggregates


def _outlier(block: Block, i: np.ndarray, j: np.ndarray, col: str, reach: int, align: str = "centred") -> np.ndarray:
    """Distance of the segment's first row from the mean of its context, in standard deviations."""
    lo = np.maximum(i - reach, block.first[i])
    hi = np.minimum(i + reach, block.last[i]) if align == "centred" else i
    v = _local(block, col)
    s, ss = _running(v), _running(v * v)
    n = hi - lo + 1
    total, square = s[hi + 1] - s[lo], ss[hi + 1] - ss[lo]
    var = (n * square - total * total).astype(float)
    with np.errstate(divide="ignore", invalid="ignore"):
        return np.where(var > 0, np.abs(n * v[i] - total) / np.sqrt(var), np.nan)


register(SegAggregate("outlier_score", _outlier))


def _ticks_build(block: Block, col: str) -> np.ndarray:
    v = block.columns[col]
    step = np.zeros(block.size, np.int64)
    step[1:] = np.sign(v[1:] - v[:-1])
    step[block.first] = 0
    return _running(step)


def _ticks_lookup(block: Block, index: np.ndarray, i: np.ndarray, j: np.ndarray, col: str) -> np.ndarray:
    return (index[j + 1] - index[i + 1]).astype(float)


def _ticks_direct(block: Block, i: np.ndarray, j: np.ndarray, col: str) -> np.ndarray:
    v = block.columns[col]

    def run(a: np.ndarray, b: np.ndarray) -> np.ndarray:
        row, at = spread(a, b)
        later = at > a[row]
        return np.bincount(row[later], weights=np.sign(v[at[later]] - v[at[later] - 1]), minlength=len(a))

    return _in_runs(run, i, j)


#: Rising less falling steps: equal_ticks(v) = 0 asks for as many of both.
register(SegAggregate("net_ticks", _ticks_direct, _ticks_build, _ticks_lookup))


def _sum_direct(block: Block, i: np.ndarray, j: np.ndarray, col: str) -> np.ndarray:
    def run(a: np.ndarray, b: np.ndarray) -> np.ndarray:
        row, at = spread(a, b)
        return np.bincount(row, weights=block.columns[col][at], minlength=len(a))

    return _in_runs(run, i, j)


def _sum_lookup(block: Block, index: np.ndarray, i: np.ndarray, j: np.ndarray, col: str) -> np.ndarray:
    return (index[j + 1] - index[i]).astype(float)


register(SegAggregate("sum", _sum_direct, lambda b, c: _running(b.columns[c]), _sum_lookup))
register(SegAggregate("avg", lambda b, i, j, c: _sum_direct(b, i, j, c) / (j - i + 1), lambda b, c: _running(b.columns[c]), lambda b, x, i, j, c: _sum_lookup(b, x, i, j, c) / (j - i + 1)))
register(SegAggregate("count", lambda b, i, j, *c: (j - i + 1).astype(float), cheap=True))
register(SegAggregate("first", lambda b, i, j, c: b.columns[c][i], cheap=True))
register(SegAggregate("last", lambda b, i, j, c: b.columns[c][j], cheap=True))


def _sd_build(block: Block, col: str) -> list[np.ndarray]:
    v = _local(block, col)
    return [_running(v), _running(v * v)]


def _sd_lookup(block: Block, index: list[np.ndarray], i: np.ndarray, j: np.ndarray, col: str) -> np.ndarray:
    n, (s, q) = j - i + 1, index
    total = s[j + 1] - s[i]
    return np.sqrt(np.maximum((n * (q[j + 1] - q[i]) - total * total).astype(float), 0)) / n


register(SegAggregate("stddev", lambda b, i, j, c: _sd_lookup(b, _sd_build(b, c), i, j, c), _sd_build, _sd_lookup))


def _extreme(name: str, f: Callable, fill: Callable) -> None:
    def build(block: Block, col: str) -> list[np.ndarray]:
        levels = [block.columns[col]]
        while 2 ** len(levels) <= block.size:
            half = 2 ** (len(levels) - 1)
            levels.append(f(levels[-1][:-half], levels[-1][half:]))
        return levels

    def lookup(block: Block, levels: list[np.ndarray], i: np.ndarray, j: np.ndarray, col: str) -> np.ndarray:
        k = np.floor(np.log2(j - i + 1)).astype(int) if len(i) else np.zeros(0, int)
        out = np.zeros(len(i), levels[0].dtype)
        for level in np.unique(k).tolist():
            at = np.flatnonzero(k == level)
            out[at] = f(levels[level][i[at]], levels[level][j[at] - 2**level + 1])
        return out

    def direct(block: Block, i: np.ndarray, j: np.ndarray, col: str) -> np.ndarray:
        v = block.columns[col]
        out = np.full(len(i), fill(v))
        row, at = spread(i, j)
        f.at(out, row, v[at])
        return out

    register(SegAggregate(name, direct, build, lookup))


_extreme("min", np.minimum, lambda v: np.iinfo(np.int64).max if v.dtype.kind == "i" else np.inf)
_extreme("max", np.maximum, lambda v: np.iinfo(np.int64).min if v.dtype.kind == "i" else -np.inf)


def pair_corr(block: Block, i: np.ndarray, j: np.ndarray, p: np.ndarray, q: np.ndarray, x: str, y: str) -> np.ndarray:
    """Correlation of column x over (i, j) with column y over (p, q), row by row; NaN for unequal lengths."""
    out = np.full(len(i), np.nan)
    at = np.flatnonzero((j - i) == (q - p))

    def run(a: np.ndarray, b: np.ndarray) -> np.ndarray:
        row, where = spread(a, b)
        other = where - a[row] + start[row]
        u, w = _local(block, x)[where], block.columns[y][other] - block.columns[y][start][row]
        sums = []
        for v in (u, w, u * u, w * w, u * w):
            total = np.zeros(len(a), v.dtype if v.dtype.kind == "i" else np.float64)
            np.add.at(total, row, v)
            sums.append(total)
        return _corr(b - a + 1, sums)

    for part in np.array_split(at, max(1, int((j[at] - i[at] + 1).sum()) // _RUN)):
        start = p[part]
        out[part] = run(i[part], j[part])
    return out

BUILT_IN = frozenset(REGISTRY)


def registered(names: set[str]) -> dict[str, SegAggregate]:
    """Users' aggregates among some names, to be sent along to the tasks that need them."""
    return {n: REGISTRY[n] for n in names if n not in BUILT_IN and n in REGISTRY}


def use(aggregates: dict[str, SegAggregate]) -> None:
    """Make aggregates that were sent along known in a task."""
    REGISTRY.update(aggregates)
