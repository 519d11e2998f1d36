"""Series cut into chunks with a halo, and the stream of blocks that tasks work on.

A match has at most ``reach`` steps, so it lies within its owner's chunk (that of
its start) and the next ``reach`` rows. No task needs a whole series, and rows of
many short series are worked on together. One shuffle deals out the chunks.
Where only a time window bounds matches, chunks are stretches of time, at least as
long as the window, so each row goes to two chunks at most, however rows are spread.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

CHUNK = 1 << 16
BLOCK_ROWS = 1 << 16


def cut(series: DataFrame, reach: int | None, context: int = 0, size: int = CHUNK) -> DataFrame:
    """Add ``chunk``: each row once for each chunk that needs it."""
    if reach is None:
        return series.withColumn("chunk", F.lit(0).cast("long"))
    i = F.col("i")
    least = F.greatest(F.lit(0), F.ceil((i - (size - 1) - reach - context) / size)).cast("long")
    most = F.floor((i + context) / size).cast("long")
    return series.withColumn("chunk", F.explode(F.sequence(least, most)))


def micros(series: DataFrame, column: str = "t") -> Column:
    """A time as the kernels see it: timestamps and dates in microseconds, numbers as they are."""
    c, kind = F.col(column), series.schema[column].dataType
    if isinstance(kind, T.DateType):
        return F.unix_date(c).cast("long") * 86_400_000_000
    return F.unix_micros(c.cast("timestamp")) if isinstance(kind, T.TimestampType | T.TimestampNTZType) else c.cast("long")


def cut_by_time(series: DataFrame, hi: int, width: int) -> DataFrame:
    """Add ``chunk``: stretches of ``width``, each with the rows that a match of at most ``hi`` from inside it may reach."""
    t = micros(series)
    least, most = F.floor((t - F.lit(hi)) / F.lit(width)), F.floor(t / F.lit(width))
    return series.withColumn("chunk", F.explode(F.sequence(least.cast("long"), most.cast("long"))))


def dealt_by_time(series: DataFrame, by: list[str], hi: int, width: int) -> DataFrame:
    return cut_by_time(series, hi, max(width, hi)).repartition(*by, "chunk").sortWithinPartitions(*by, "chunk", "i")


def dealt(series: DataFrame, by: list[str], reach: int | None, context: int = 0, size: int = CHUNK, tasks: int | None = None) -> DataFrame:
    """Chunks of all series, each whole in a partition and ordered; ``tasks``: so many partitions, however few the bytes."""
    return cut(series, reach, context, size).repartition(*([tasks] if tasks else []), *by, "chunk").sortWithinPartitions(*by, "chunk", "i")


def blocks(batches: Iterator[pa.RecordBatch], by: list[str], rows: int = BLOCK_ROWS) -> Iterator[pa.Table]:
    """Tables of whole chunks, about ``rows`` rows each (one chunk may be longer)."""
    whole: list[pa.RecordBatch] = []  # chunks that are complete, and the one that may go on
    last: list[pa.RecordBatch] = []
    for batch in batches:
        if not batch.num_rows:
            continue
        # only the new rows are looked at, so a long chunk is put together once
        seam = pa.Table.from_batches([last[-1].slice(last[-1].num_rows - 1), batch] if last else [batch])
        at = int(changes(seam, [*by, "chunk"])[-1]) - (1 if last else 0)
        if at > 0 or (at == 0 and last):
            whole += [*last, batch.slice(0, at)] if at else last
            last = [batch.slice(at)]
        elif last:
            last.append(batch)
        else:
            last = [batch]
        if whole and sum(b.num_rows for b in whole) + sum(b.num_rows for b in last) >= rows:
            table, whole = pa.Table.from_batches(whole).combine_chunks(), []
            yield table
            del table
    if whole or last:
        table = pa.Table.from_batches([*whole, *last]).combine_chunks()
        del whole, last
        yield table


def changes(table: pa.Table, columns: list[str]) -> np.ndarray:
    """First rows of runs of equal values."""
    new = np.zeros(table.num_rows, bool)
    new[:1] = True
    for c in columns:
        v = numbers(table[c])
        new[1:] |= v[1:] != v[:-1]
    return np.flatnonzero(new)


def numbers(column: pa.ChunkedArray | pa.Array) -> np.ndarray:
    """A column as an array: times in microseconds, dates in days times a day's microseconds, decimals as doubles."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    kind = column.type
    if pa.types.is_timestamp(kind):
        return column.cast(pa.timestamp("us", kind.tz)).cast(pa.int64()).to_numpy(zero_copy_only=False)
    if pa.types.is_date(kind):
        return column.cast(pa.int32()).to_numpy(zero_copy_only=False).astype(np.int64) * 86_400_000_000
    if pa.types.is_decimal(kind):
        return column.cast(pa.float64()).to_numpy(zero_copy_only=False)
    if pa.types.is_boolean(kind):
        return column.to_numpy(zero_copy_only=False)
    return column.to_numpy(zero_copy_only=False)


def run_blocks(f: Callable[[pa.Table], pa.Table | None], by: list[str]) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for table in blocks(batches, by):
            out = f(table)
            if out is not None and out.num_rows:
                yield from out.combine_chunks().to_batches()

    return run
