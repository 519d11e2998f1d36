"""The public search: ``find`` runs a query on a table of series."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .functions.aggregates import Block, registered, use
from .functions.evaluate import _value
from .lang.expr import calls
from .lang.parser import parse_query
from .lang.pattern import Query, Window
from .operators.chunks import CHUNK, changes, dealt, dealt_by_time, micros, numbers, run_blocks
from .operators.kernel import Kernel
from .plans.cost import Stats
from .plans.logical import Node, context, functions_of, needed_bindings, prepare, reach, unsatisfiable
from .plans.optimizer import plan_by_name
from .plans.physical import Plan
from .plans.stats import sample_stats, stats_of_block
from .runtime import ship

#: Chunks of time are so many windows long: a row goes to one and a half of them on average, and a task holds the rows of three windows.
STRETCH = 2


def planned(series: DataFrame, query: Query | str, by: tuple[str, ...] = ("key",), plan: str | Plan = "auto", stats: Stats | None = None, n_series: int = 5) -> tuple[Node, Plan, Stats | None]:
    """The rewritten tree, the plan, and the statistics it was chosen by."""
    query = parse_query(query) if isinstance(query, str) else query
    tree = prepare(query)
    if isinstance(plan, Plan):
        return tree, plan, stats
    if stats is None and plan in ("auto", "batch"):
        stats = sample_stats(series, tree, list(by), n_series)
    return tree, plan_by_name(plan)(tree, stats or Stats()), stats


def find(series: DataFrame, query: Query | str, by: tuple[str, ...] = ("key",), plan: str | Plan = "auto", stats: Stats | None = None, share: bool = True, with_bindings: bool = False, chunk: int = CHUNK, backend: str = "kernel") -> DataFrame:
    """All matches: (by..., i, j), distinct; with the variables' segments and the query's measures if asked for.

    ``series`` has the columns of ``by``, a position ``i`` and the measures that
    the query mentions. The query's windows bound matches; without any bound each
    series is worked on as a whole.

    With ``plan`` "auto" or "batch" and no ``stats``, every task chooses its plan by
    statistics of its own first block, so nothing is read before the search; all plans
    give the same matches. "sampled" plans once, by a sample of ``planned``.
    """
    query = parse_query(query) if isinstance(query, str) else query
    spark = series.sparkSession
    ship(spark)
    by = tuple(by)
    if backend == "relational":
        from .operators.relational import find_relational

        return find_relational(series, query, by, plan, share)
    if plan in ("auto", "batch") and stats is None:
        tree, chosen = prepare(query), None
    else:
        tree, chosen, stats = planned(series, query, by, "auto" if plan == "sampled" else plan, stats)
    make = plan_by_name(plan) if chosen is None else None
    names = tree.names()
    wanted = set(names) if with_bindings else {v for v in names if query.measures and any(v in str(e) for e in query.measures.values())} | {v for s in query.subsets.values() for v in s if query.measures}
    keep = needed_bindings(tree, wanted)
    far, ahead, hi, width = reach(tree), context(tree), tree.bound("time").hi, None
    if far is None and hi is not None:
        if ahead:  # conditions that look at so many rows around need chunks of rows
            far = _time_reach(series, by, hi)
        else:
            width = max(1, STRETCH * hi)
    schema = _schema(series, by, query, sorted(wanted) if with_bindings else [])
    if unsatisfiable(tree):
        return spark.createDataFrame([], schema)

    users = registered(functions_of(tree) | {c.name for e in query.measures.values() for c in calls(e)})
    mine: list[Plan] = [chosen] if chosen is not None else []

    def planner(block: Block) -> Plan:
        if not mine:
            mine.append(make(tree, stats_of_block(block, tree, use_index=share)))
        return mine[0]

    def search(table: pa.Table) -> pa.Table:
        use(users)
        return search_block(table, by, planner, keep, query, share, far, chunk, sorted(wanted) if with_bindings else [], (hi, width) if width else None)

    if width:
        return dealt_by_time(series, list(by), hi, width).mapInArrow(run_blocks(search, list(by)), schema)
    return dealt(series, list(by), far, ahead, chunk).mapInArrow(run_blocks(search, list(by)), schema)


def _schema(series: DataFrame, by: tuple[str, ...], query: Query, binds: list[str]) -> T.StructType:
    fields = [T.StructField(c, series.schema[c].dataType) for c in by]
    fields += [T.StructField(c, T.LongType()) for c in ("i", "j")]
    fields += [T.StructField(f"{v}_{e}", T.LongType()) for v in binds for e in "ij"]
    fields += [T.StructField(m, T.DoubleType()) for m in query.measures]
    return T.StructType(fields)


def _time_reach(series: DataFrame, by: tuple[str, ...], hi: int) -> int:
    """Most rows that any time window of length ``hi`` can span: counted in buckets of that length."""
    most = series.groupBy(*by, F.floor(micros(series) / F.lit(max(1, hi))).alias("b")).count().agg(F.max("count")).first()[0]
    return 2 * int(most or 0)


def search_block(table: pa.Table, by: tuple[str, ...], planner: Callable[[Block], Plan], keep: set[str], query: Query, share: bool, far: int | None, chunk: int, binds: list[str], times: tuple[int, int] | None = None) -> pa.Table:
    """Matches that chunks of one block own; ``times``: longest match and chunks' length, if these are stretches of time."""
    n = table.num_rows
    starts = changes(table, [*by, "chunk"])
    which = np.zeros(n, np.int64)
    which[starts] = 1
    which = np.cumsum(which) - 1
    columns = {c: numbers(table[c]) for c in table.column_names if c not in by and c != "chunk"}
    place = columns["i"]
    block = Block.of(which, columns)
    block.reach = far
    kernel = Kernel(block, keep, share)
    if times:
        everyone = np.arange(n)
        block.reach = int((kernel._time_ends(everyone, Window(0, times[0], "time"))[1] - everyone).max()) if n else 0
    out = kernel.run(planner(block))
    if times:
        ok = np.flatnonzero(numbers(table["t"])[out.i] // times[1] == numbers(table["chunk"])[out.i])
        out = out.at(ok)
    elif far is not None:
        mine = numbers(table["chunk"])
        ok = np.flatnonzero(place[out.i] // chunk == mine[out.i])
        out = out.at(ok)
    if not binds and not query.measures and out.binds:
        out.binds = {}
        out = kernel._distinct(out)
    result = [table[c].take(pa.array(out.i)) for c in by] + [place[out.i], place[out.j]]
    names = [*by, "i", "j"]
    for v in binds:
        a, b = out.binds.get(v, (np.full(len(out), -1),) * 2)
        for e, x in zip("ij", (a, b), strict=True):
            result.append(np.where(x >= 0, place[np.maximum(x, 0)], -1))
            names.append(f"{v}_{e}")
    spans = dict(out.binds)
    for name, members in query.subsets.items():
        have = [spans[m] for m in members if m in spans]
        if have:
            spans[name] = (np.minimum.reduce([a for a, _ in have]), np.maximum.reduce([b for _, b in have]))
    for name, e in query.measures.items():
        value = _value(e, block, None, out.i, out.j, spans, share)
        result.append(np.broadcast_to(np.asarray(value, float), out.i.shape))
        names.append(name)
    return pa.table([x if isinstance(x, pa.ChunkedArray | pa.Array) else pa.array(np.asarray(x)) for x in result], names=names)


def count_work(series: DataFrame, query: Query | str, by: tuple[str, ...] = ("key",), plan: str | Plan = "auto", share: bool = True) -> DataFrame:
    """(counter, n): rows that operators made and segments that conditions were evaluated on.

    The halos of chunks are worked on as well, and counted.
    """
    query = parse_query(query) if isinstance(query, str) else query
    ship(series.sparkSession)
    tree, chosen, _ = planned(series, query, by, plan)
    far, keep, users = reach(tree), needed_bindings(tree, set()), registered(functions_of(tree))

    def work(table: pa.Table) -> pa.Table:
        use(users)
        starts = changes(table, [*by, "chunk"])
        which = np.zeros(table.num_rows, np.int64)
        which[starts] = 1
        block = Block.of(np.cumsum(which) - 1, {c: numbers(table[c]) for c in table.column_names if c not in by and c != "chunk"})
        block.reach = far
        kernel = Kernel(block, keep, share)
        kernel.run(chosen)
        return pa.table([pa.array(list(kernel.counts), pa.string()), pa.array(list(kernel.counts.values()), pa.int64())], names=["counter", "n"])

    found = dealt(series, list(by), far, context(tree)).mapInArrow(run_blocks(work, list(by)), "counter string, n long")
    return found.groupBy("counter").agg(F.sum("n").alias("n"))


def explain(series: DataFrame, query: Query | str, by: tuple[str, ...] = ("key",), plan: str = "auto") -> str:
    """The rewritten tree and the plan with estimated rows and costs."""
    tree, chosen, stats = planned(series, query, by, plan)
    return f"{tree.show()}\n\n{chosen.show()}\n\nseries {stats.series:.0f} of {stats.n:.0f} rows, selectivity {stats.selectivity}" if stats else f"{tree.show()}\n\n{chosen.show()}"


def count_candidates(span: tuple[int, int], inner: tuple[int, int], n: int) -> int:
    """Number of placements of an inner stretch in an outer one, both by steps, in a series of n rows."""
    return sum(max(0, n - w) * sum(w - v + 1 for v in range(inner[0], inner[1] + 1)) for w in range(span[0], span[1] + 1))
