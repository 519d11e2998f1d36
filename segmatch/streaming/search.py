"""Search over streams: state of the last rows of each key, matches as their last row is final.

A match ends at one row, so each new row is the end of all new matches; only the
last ``reach`` rows of a key can be their starts, and only these are kept. With a
watermark, rows wait until it has passed them, and are then taken in order of
time, so that rows which come late, but within it, have their place.
"""

from __future__ import annotations

from collections.abc import Iterator
from typing import Any

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..functions.aggregates import Block
from ..lang.expr import Field, walk
from ..lang.pattern import Query
from ..operators.chunks import numbers
from ..operators.kernel import Kernel
from ..plans.cost import Stats
from ..plans.logical import Node, context, needed_bindings, prepare, reach
from ..plans.optimizer import optimize
from ..runtime import ship


class UnboundedQuery(ValueError):
    """Without a bound on matches, state would grow with the stream."""


def columns_of(tree: Node) -> set[str]:
    """The columns that a tree's conditions name."""
    own = {x.col for e in (tree.cond, *[e for _, e in tree.post]) for x in walk(e) if isinstance(x, Field)}
    return own.union(*[columns_of(k) for k in tree.kids])


def _plain(column: Column, kind: T.DataType) -> Column:
    """A column as the kernels see it: times in microseconds, decimals as doubles, whole numbers as long, all else as it is."""
    if isinstance(kind, T.TimestampType | T.TimestampNTZType):
        return F.unix_micros(column.cast("timestamp"))
    if isinstance(kind, T.DateType):
        return F.unix_date(column).cast("long") * 86_400_000_000
    if isinstance(kind, T.DecimalType | T.FloatType):
        return column.cast("double")
    return column.cast("long") if isinstance(kind, T.IntegralType) else column


def _pack(table: pa.Table) -> bytes:
    sink = pa.BufferOutputStream()
    with pa.ipc.new_stream(sink, table.schema) as writer:
        writer.write_table(table)
    return sink.getvalue().to_pybytes()


def _unpack(raw: bytes) -> pa.Table:
    return pa.ipc.open_stream(raw).read_all()


def stream_find(rows: DataFrame, query: Query, by: str = "key", order: str = "t", value: str = "v", stats: Stats | None = None, watermark: str | None = None, tiebreak: tuple[str, ...] = (), idle_ms: int | None = None) -> DataFrame:
    """(key, i, j) of matches, appended when their last row is final; positions count a key's rows from 0.

    All columns that the query names are kept with their types (``v`` stands for the
    column ``value``). Without ``watermark``, rows of a key must arrive in order. With
    it, a row is final once the watermark has passed its time; rows later than that are
    dropped. Rows of one time go by ``tiebreak``, then by arrival. State is the last
    rows that a match can still begin at; a query with a time window, under a watermark,
    lets go of rows that are too old for it. With ``idle_ms``, a key without rows for so
    long (event time under a watermark, else processing time) is forgotten: it begins
    anew, at position 0, if it comes back.
    """
    ship(rows.sparkSession)
    tree = prepare(query)
    far = reach(tree)
    if far is None or context(tree):
        raise UnboundedQuery("a streamed query needs a bound in rows, and conditions on its own rows only")
    plan = optimize(tree, stats or Stats(n=max(far, 1)))
    keep = needed_bindings(tree, set())
    longest = tree.bound("time").hi
    measures = sorted((columns_of(tree) | {"t"}) - {"i"})
    source = {c: order if c == "t" else value if c == "v" else c for c in measures}
    if watermark:
        rows = rows.withWatermark(order, watermark)

    wanted = [f"c_{c}" for c in measures] + [f"o_{c}" for c in tiebreak]

    def step(key: tuple, parts: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut and not watermark:
            state.remove()
            return
        seen, final, kept, waiting = state.get if state.exists else (0, -(1 << 62), None, None)
        tables = [_unpack(bytes(x)) if x is not None else None for x in (kept, waiting)]
        fresh = [] if state.hasTimedOut else [pa.Table.from_pandas(p[wanted], preserve_index=False) for p in parts]
        fresh = [p.filter(pa.compute.greater(p["c_t"], final)) for p in fresh]
        have = [x for x in (tables[1], *fresh) if x is not None and x.num_rows]
        now = state.getCurrentWatermarkMs() * 1000 if watermark else 1 << 62
        ready, later = None, None
        if have:
            every = pa.concat_tables(have, promote_options="permissive")
            turn = every.append_column("_turn", pa.array(np.arange(every.num_rows)))
            every = every.take(pa.compute.sort_indices(turn, [(c, "ascending") for c in ("c_t", *(f"o_{c}" for c in tiebreak), "_turn")]))
            upto = int(pa.compute.sum(pa.compute.less_equal(every["c_t"], now)).as_py())
            ready, later = every.slice(0, upto), every.slice(upto)
        past = tables[0].num_rows if tables[0] is not None else 0
        block_rows = pa.concat_tables([x for x in (tables[0], ready) if x is not None and x.num_rows], promote_options="permissive") if past or (ready is not None and ready.num_rows) else None
        pairs = pd.DataFrame()
        if ready is not None and ready.num_rows:
            n = block_rows.num_rows
            first = seen - past
            block = Block.of(np.zeros(n, np.int64), {**{c: numbers(block_rows[f"c_{c}"]) for c in measures}, "i": np.arange(n) + first})
            block.reach = far
            out = Kernel(block, keep).run(plan)
            new = out.j >= past
            pairs = pd.DataFrame({by: key[0], "i": out.i[new] + first, "j": out.j[new] + first}).drop_duplicates()
            seen += ready.num_rows
        held = block_rows.slice(max(0, block_rows.num_rows - far)) if block_rows is not None and far else None
        last = int(pa.compute.max(block_rows["c_t"]).as_py()) if block_rows is not None else final
        if held is not None and longest is not None and watermark:
            held = held.filter(pa.compute.greater(held["c_t"], now - longest))
        wait = later is not None and later.num_rows
        if watermark and idle_ms is not None and not wait and last + idle_ms * 1000 < now:
            state.remove()
        else:
            state.update((seen, max(final, now) if watermark else final, _pack(held.combine_chunks()) if held is not None and held.num_rows else None, _pack(later.combine_chunks()) if wait else None))
            if watermark and (wait or idle_ms is not None):
                due = -(-int(later["c_t"][0].as_py()) // 1000) if wait else -(-last // 1000) + idle_ms
                state.setTimeoutTimestamp(max(due, now // 1000 + 1))
            elif idle_ms is not None:
                state.setTimeoutDuration(idle_ms)
        if len(pairs):
            yield pairs

    names = [_plain(F.col(source[c]), rows.schema[source[c]].dataType).alias(f"c_{c}") for c in measures]
    names += [_plain(F.col(c), rows.schema[c].dataType).alias(f"o_{c}") for c in tiebreak]
    kept = rows.select(by, *names, *([order] if watermark else []))
    out = T.StructType([T.StructField(by, rows.schema[by].dataType), T.StructField("i", T.LongType()), T.StructField("j", T.LongType())])
    wait = GroupStateTimeout.EventTimeTimeout if watermark else GroupStateTimeout.ProcessingTimeTimeout if idle_ms is not None else GroupStateTimeout.NoTimeout
    return kept.groupBy(by).applyInPandasWithState(step, out, "seen long, final long, kept binary, waiting binary", "append", wait)


def resampled(events: DataFrame, time: str, width: str, slide: str | None = None, late: str | None = None, **aggregates: Any) -> DataFrame:
    """Tumbling or sliding windows, for streams (with ``late``) and tables alike."""
    if late:
        events = events.withWatermark(time, late)
    w = F.window(time, width, slide) if slide else F.window(time, width)
    return events.groupBy(w.alias("w")).agg(*[c.alias(n) for n, c in aggregates.items()]).select(F.col("w.start").alias("t"), *aggregates)


def sessions(events: DataFrame, by: str, time: str, gap: str, late: str | None = None) -> DataFrame:
    if late:
        events = events.withWatermark(time, late)
    return events.groupBy(by, F.session_window(time, gap).alias("w")).agg(F.count("*").alias("n")).select(by, F.col("w.start").alias("t"), "n")


def deduplicated(events: DataFrame, keys: list[str], time: str, late: str) -> DataFrame:
    return events.withWatermark(time, late).dropDuplicatesWithinWatermark(keys)


def followed(left: DataFrame, right: DataFrame, by: str, time: str, within: str, late: str) -> DataFrame:
    """Pairs of a left row and a later right row of the same key within a span: a chain of two points on streams."""
    a = left.withWatermark(time, late).alias("a")
    b = right.withWatermark(time, late).alias("b")
    cond = f"a.{by} = b.{by} AND b.{time} > a.{time} AND b.{time} <= a.{time} + INTERVAL {within}"
    return a.join(b, F.expr(cond))
