"""Shared pieces of the training-data operators: tables, staged results, row ranks.

Staged tables are written to the folder the session names in
``spark.checkpoint.dir``, which all executors share, so that a lost executor
costs a re-read, not a re-run of what came before.
"""

from __future__ import annotations

import ctypes
import inspect
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import Window

from ..runtime import shared_dir, ship, stage, unstage

__all__ = ["crc_mod", "gapless_rank", "join_totals", "prepare", "schema_of", "shared_dir", "shuffle_parts", "stage", "table", "trimmed", "unstage", "whole_row"]

#: Arrow batches hold at most so many rows, so that a run of long texts stays small in a Python worker.
ROWS_PER_BATCH = 512


def trimmed(f: Callable) -> Callable:
    """A task function that gives freed memory back to the system when it ends: workers are used again by later stages."""

    def give_back() -> None:
        pa.default_memory_pool().release_unused()
        try:
            ctypes.CDLL(None).malloc_trim(0)
        except (AttributeError, OSError):  # another C library
            pass

    if inspect.isgeneratorfunction(f):

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            yield from f(batches)
            give_back()

        return run

    def once(table: pa.Table) -> pa.Table:
        try:
            return f(table)
        finally:
            give_back()

    return once


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def prepare(spark: SparkSession) -> None:
    """Send the package to the workers, and bound the Arrow batches handed to them."""
    ship(spark)
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    have = int(spark.conf.get(key, "10000"))
    if have <= 0 or have > ROWS_PER_BATCH:
        spark.conf.set(key, str(ROWS_PER_BATCH))


def shuffle_parts(spark: SparkSession) -> int:
    return max(1, int(spark.conf.get("spark.sql.shuffle.partitions", "200")))


def whole_row(docs: DataFrame) -> Column:
    """All columns of a row as one struct, ``row``, to be carried through a Python task."""
    return F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row")


def schema_of(ddl: str, docs: DataFrame | None = None) -> T.StructType:
    """A schema, with the struct of ``whole_row`` if ``docs`` is given."""
    out = T.StructType.fromDDL(ddl)
    return out if docs is None else T.StructType([*out.fields, T.StructField("row", docs.schema)])


def crc_mod(column: str, modulus: int) -> Column:
    """crc32 of a column's text modulo ``modulus``; null for null."""
    return F.crc32(F.col(column).cast("string")) % modulus


def gapless_rank(df: DataFrame, group: str, order: list[str], out: str, rows_per_block: int = 1 << 16) -> DataFrame:
    """Number the rows of each ``group`` from 0 without gaps, with no task that holds a whole group.

    Rows are dealt into ordered blocks by a range partitioning of ``order``;
    block counts (one row for each group and block) give each block its offset,
    and only rows of one block are sorted together. Equal rows are numbered in
    any order: a last key of the range that differs from row to row lets even these
    be dealt to many blocks. ``df`` must be staged, since it is read twice.
    """
    spark = df.sparkSession
    parts = shuffle_parts(spark)
    order = [*order, "_tie"]
    tied = df.withColumn("_tie", F.monotonically_increasing_id())
    dealt = stage(tied.repartitionByRange(parts, *[F.col(c) for c in order]).withColumn("_block", F.spark_partition_id()), "dealt")
    counts = dealt.groupBy(group, "_block").agg(F.count("*").alias("_n"))
    before = counts.withColumn("_off", F.sum("_n").over(Window.partitionBy(group).orderBy("_block").rowsBetween(Window.unboundedPreceding, -1)))
    before = before.select(group, "_block", F.coalesce("_off", F.lit(0)).alias("_off"))
    local = F.row_number().over(Window.partitionBy(group, "_block").orderBy(*order)) - 1
    return dealt.withColumn("_local", local).join(before, [group, "_block"]).withColumn(out, F.col("_local") + F.col("_off")).drop("_local", "_off", "_block", "_tie")


def join_totals(rows: DataFrame, totals: DataFrame, key: str, count: str) -> DataFrame:
    """``rows`` joined to ``totals``, one row for each ``key`` with its number of rows in ``count``, however hot a key is.

    Keys with more rows than a fair task would hold are at most as many as there are
    tasks, so these totals are broadcast, and their rows aren't shuffled. All others
    meet by a shuffle in which no key can fill a task. Both tables must be staged.
    """
    parts = shuffle_parts(rows.sparkSession)
    every = totals.agg(F.sum(count)).first()[0] or 0
    hot = totals.where(F.col(count) > max(1, every // parts))
    few = totals.join(F.broadcast(hot.select(key)), key, "left_anti")
    marked = rows.join(F.broadcast(hot.select(F.col(key).alias("_hot"))), F.col(key) == F.col("_hot"), "left")
    cold = marked.where("_hot is null").drop("_hot").join(few, key)
    return rows.join(F.broadcast(hot), key).unionByName(cold)
