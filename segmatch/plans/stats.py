"""Statistics of a query on a data set: sampled selectivities and lengths, and calibration of weights."""

from __future__ import annotations

import functools
import time
from collections.abc import Callable

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.aggregates import REGISTRY, Block, registered, use
from ..functions.evaluate import aggregates_of, holds
from ..lang.expr import TRUE
from ..operators.chunks import CHUNK, changes, dealt, numbers, run_blocks
from ..operators.kernel import Kernel, Segs
from .cost import AGGREGATE_WEIGHTS, KERNEL_AGGREGATES, KERNEL_WEIGHTS, OPERATOR_WEIGHTS, Stats
from .logical import Node, context, functions_of, reach

SAMPLE_SEGMENTS = 4_000
#: Series are told apart by a hash into so many buckets, of each of which one may be sampled.
KEY_BUCKETS = 4_096
#: Of longer samples so many chunks are read, chosen by a hash.
SAMPLE_CHUNKS = 64


def series_stats(series: DataFrame, by: list[str]) -> tuple[float, float]:
    """Number of series and their mean length."""
    k, n, _ = overview(series, by, 0)
    return k, n


def overview(series: DataFrame, by: list[str], n_series: int | None) -> tuple[float, float, list[tuple]]:
    """Number of series, their mean length, and (key..., rows) of up to ``n_series`` of them, in one pass.

    The sample is the series with the smallest hash of each bucket of hashes, so what
    reaches the driver is bounded; two series of one bucket are not both sampled.
    """
    if not by:
        n = float(series.count())
        return (1.0 if n else 0.0), n, [(int(n),)] if n else []
    h = F.xxhash64(*[F.col(c) for c in by])
    sizes = series.groupBy(*by).agg(F.count("*").alias("_n"))
    buckets = sizes.groupBy(F.pmod(h, F.lit(KEY_BUCKETS)).alias("b")).agg(F.count("*").alias("k"), F.sum("_n").alias("n"), F.min_by(F.struct(*by, "_n"), h).alias("least"), F.min(h).alias("h"))
    rows = sorted(buckets.collect(), key=lambda r: r.h)
    k, n = sum(r.k for r in rows), sum(r.n for r in rows)
    return float(k), float(n) / max(1, k), [tuple(r.least) for r in rows[:n_series]]


def sample_rows(series: DataFrame, by: list[str], picked: list[tuple]) -> DataFrame:
    """Rows of the picked series; of very long ones some chunks."""
    if by and len(by) == 1:
        rows = series.where(F.col(by[0]).isin([p[0] for p in picked]) | (F.col(by[0]).isNull() if any(p[0] is None for p in picked) else F.lit(False)))
    elif by:
        rows = series.where(functools.reduce(lambda a, c: a | c, [functools.reduce(lambda x, y: x & y, [F.col(c).eqNullSafe(F.lit(v)) for c, v in zip(by, p, strict=False)]) for p in picked] or [F.lit(False)]))
    else:
        rows = series
    total = sum(p[-1] for p in picked)
    if total > SAMPLE_CHUNKS * CHUNK:
        share = int((1 << 20) * SAMPLE_CHUNKS * CHUNK / total)
        rows = rows.where(F.pmod(F.xxhash64(*[F.col(c) for c in by], F.floor(F.col("i") / CHUNK)), F.lit(1 << 20)) <= share)
    return rows


def block_of(series: DataFrame, by: list[str], rows: int = 20_000) -> Block:
    """The first rows of whole series, in order of a hash of their keys, as a block on the driver."""
    table = series.orderBy(F.xxhash64(*[F.col(c) for c in by]) if by else F.lit(0), *by, "i").limit(rows).toArrow()
    names = [c for c in table.column_names if c not in by]
    key = np.zeros(table.num_rows, np.int64)
    for c in by:
        v = numbers(table[c])
        key[1:] += np.cumsum(v[1:] != v[:-1])
    return Block.of(key, {c: numbers(table[c]) for c in names})


def leaves(node: Node) -> list[Node]:
    return [node] if node.kind == "leaf" else [x for k in node.kids for x in leaves(k)]


def sample_stats(series: DataFrame, tree: Node, by: list[str], n_series: int | None = 5, n_segments: int = SAMPLE_SEGMENTS, seed: int = 7, use_index: bool = True, n_starts: int = 2000) -> Stats:
    """Selectivity and mean length of each leaf, from segments of ``n_series`` series (None: all) drawn where their rows are.

    One pass over the series counts them, another reads the picked ones; tasks draw
    from their own blocks, and send a few numbers for each leaf.
    """
    k, n, picked = overview(series, by, n_series)
    total = max(1, sum(p[-1] for p in picked) if n_series is not None else int(k * n))
    users = registered(functions_of(tree))

    def draw(table: pa.Table) -> pa.Table:
        use(users)
        starts = changes(table, [*by, "chunk"])
        which = np.zeros(table.num_rows, np.int64)
        which[starts] = 1
        block = Block.of(np.cumsum(which) - 1, {c: numbers(table[c]) for c in table.column_names if c not in by and c != "chunk"})
        drawn = draws(block, tree, max(64, n_segments * block.size // total), seed, use_index, n_starts)
        return pa.table([pa.array(c, t) for c, t in zip(zip(*drawn, strict=True), (pa.string(), *[pa.float64()] * 4), strict=True)], names=["leaf", "weight", "drawn", "passed", "rows"])

    far = reach(tree)
    sampled = series if n_series is None else sample_rows(series, by, picked)
    got = dealt(sampled, by, 0 if far is None else min(far, CHUNK), context(tree)).mapInArrow(run_blocks(draw, by), "leaf string, weight double, drawn double, passed double, rows double").collect() if picked else []
    out = combined([tuple(r) for r in got])
    out.n, out.series = max(1.0, n), k
    return out


def stats_of_block(block: Block, tree: Node, n_segments: int = SAMPLE_SEGMENTS, seed: int = 7, use_index: bool = True) -> Stats:
    out = combined(draws(block, tree, n_segments, seed, use_index))
    out.n = float(np.mean(block.last - block.first + 1)) if block.size else 1.0
    return out


Draw = tuple[str, float, float, float, float]  # leaf, segments it stands for, segments drawn, passed (less than 0: no condition), their rows


def draws(block: Block, tree: Node, n_segments: int, seed: int, use_index: bool, n_starts: int = 2000) -> list[Draw]:
    """For each leaf what a sample of the block's segments gives; under the name "" steps and the time they take."""
    rng = np.random.default_rng(seed)
    t = block.columns.get("t")
    inner = np.flatnonzero(np.arange(block.size) < block.last)
    out: list[Draw] = []
    if t is not None and len(inner) and t.dtype.kind in "iu":
        out.append(("", float(len(inner)), float((t[inner + 1] - t[inner]).astype(float).sum()), -1.0, 0.0))
    kernel = Kernel(block, set(), use_index)
    for leaf in leaves(tree):
        if not block.size:
            continue
        # windows of some starts, then some of the segments
        starts = rng.choice(block.size, min(block.size, n_starts), replace=False)
        starts.sort()
        lo, hi = kernel._ends(starts, (*leaf.windows, *leaf.within))
        # a window may span any number of rows: its segments are numbered, and only those drawn are made
        size = np.maximum(hi - lo + 1, 0)
        total = int(size.sum())
        weight = total * block.size / len(starts)  # the block's segments, as far as its starts tell
        number = np.arange(total) if total <= n_segments else np.sort(rng.choice(total, n_segments, replace=False))
        before = np.cumsum(size) - size
        which = np.searchsorted(before + size, number, side="right")
        every = Segs(starts[which], lo[which] + number - before[which])
        if len(every):
            passed = -1.0
            if leaf.cond != TRUE:
                share = use_index and not any(REGISTRY[c.name].build_shape == "quadratic" for c in aggregates_of(leaf.cond))
                passed = float(holds(leaf.cond, block, leaf.name, every.i, every.j, {}, share).sum())
            out.append((leaf.name, weight, float(len(every)), passed, float((every.j - every.i + 1).sum())))
    return out


def combined(drawn: list[Draw]) -> Stats:
    """Statistics from what was drawn in each block, weighted by the blocks' sizes."""
    out = Stats(weights=dict(KERNEL_WEIGHTS), aggregates=dict(KERNEL_AGGREGATES), together=True)
    steps = [d for d in drawn if d[0] == ""]
    out.spacing = sum(d[2] for d in steps) / sum(d[1] for d in steps) if steps else None
    for name in dict.fromkeys(d[0] for d in drawn if d[0]):
        own = [d for d in drawn if d[0] == name]
        weight, segments = sum(d[1] for d in own), sum(d[2] for d in own)
        out.mean_rows[name] = sum(d[1] * d[4] / d[2] for d in own) / weight
        if own[0][3] >= 0:
            share = sum(d[1] * d[3] / d[2] for d in own) / weight
            out.selectivity[name] = (share * segments + 0.5) / (segments + 1)
    return out


# ---- calibration


def _timed(f: Callable[[], object]) -> float:
    t = time.perf_counter_ns()
    f()
    return time.perf_counter_ns() - t


def synthetic_block(n: int, seed: int = 1) -> Block:
    rng = np.random.default_rng(seed)
    return Block.of(np.zeros(n, np.int64), {"v": rng.integers(0, 1000, n), "t": np.arange(n, dtype=np.int64)})


def calibrate_ops(sizes: tuple[int, ...] = (2000, 8000), seed: int = 1) -> dict[str, float]:
    """Nanoseconds for each row of the operators, fitted on uniform synthetic segments."""
    from ..lang.expr import Const, Field, Op
    from ..lang.pattern import Window
    from .physical import Plan

    cond = Op("<", Field("X", "v"), Const(500))
    out = dict(OPERATOR_WEIGHTS)
    points: dict[str, list[tuple[float, float]]] = {}
    for n in sizes:
        block = synthetic_block(n, seed)
        any_ = Node("leaf", name="A", windows=(Window(1, 8),))
        some = Node("leaf", name="X", cond=cond, windows=(Window(1, 8),))
        leaf_any, leaf = Plan("scan_window", any_), Plan("scan_eval", some)
        chain = Node("chain", (some, any_), windows=(Window(0, 16),))
        both = Node("both", (some, any_), windows=(Window(1, 8),))
        neg = Node("neg", (some,), windows=(Window(1, 8),))
        either = Node("either", (some, any_))
        repeat = Node("rep", (some,), lo=1, hi=None, windows=(Window(0, 16),))
        plans = [leaf_any, leaf, *(Plan(op, chain, (leaf, leaf_any)) for op in ("chain_merge", "chain_probe_right", "chain_probe_left")), *(Plan(op, both, (leaf, leaf_any)) for op in ("both_merge", "both_probe_right", "both_probe_left")), Plan("not_materialized", neg, (leaf,)), Plan("not_probe", neg, (leaf,)), Plan("either_merge", either, (leaf, leaf_any)), Plan("repeat_materialized", repeat, (leaf,))]
        for p in plans:
            kernel = Kernel(block, set())
            took = _timed(lambda p=p, kernel=kernel: kernel.run(p))
            rows = sum(kernel.counts[q.op] for q in {q.op: q for q in p.walk()}.values())
            points.setdefault(p.op, []).append((max(1.0, rows), took))
    for op, xy in points.items():
        x, y = np.array(xy).T
        out[op] = float((x * y).sum() / (x * x).sum())
    return out


def calibrate_aggs(names: tuple[str, ...] = ("lin_r2", "lin_r2_signed", "corr", "trend_score", "outlier_score"), n: int = 2000, reach: int = 24, seed: int = 1) -> dict[str, tuple[float, float, float]]:
    """(build, lookup, direct) nanoseconds for each unit of the aggregates' shapes."""
    out = dict(AGGREGATE_WEIGHTS)
    rng = np.random.default_rng(seed)
    for name in names:
        agg = REGISTRY[name]
        block = synthetic_block(n, seed)
        block.reach = reach
        args = {"outlier_score": ("v", 5), "trend_score": ("v",)}.get(name, ("i", "v"))
        i = rng.integers(0, n - reach - 1, 4000)
        j = i + rng.integers(1, reach, 4000)
        rows = float((j - i + 1).mean())
        size = {"constant": 1.0, "linear": rows, "quadratic": rows * rows}
        direct = _timed(lambda: agg.direct(block, i, j, *args)) / len(i) / size[agg.direct_shape]
        build = lookup = 0.0
        if agg.build is not None:
            made: list = []
            build = _timed(lambda: made.append(agg.build(block, *args))) / {"linear": n, "quadratic": n * reach, "constant": 1}[agg.build_shape]
            lookup = _timed(lambda: agg.lookup(block, made[0], i, j, *args)) / len(i)
        out[name] = (build, lookup, direct)
    return out
