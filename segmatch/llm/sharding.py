"""Shards of nearly equal bytes, by the differencing method of Karmarkar and Karp.

Rows with equal texts form a group that no shard boundary may cut. A *partial
partition* is a vector of ``k`` loads; a single group is one with a single load.
The two partial partitions of largest spread are combined again and again, the
largest load of one with the smallest of the other, until one is left.

The groups of one hash bucket are combined in one task (buckets hold about
``GROUPS_PER_TASK`` groups, so their number grows with the data); what each task
leaves is itself a partial partition, and up to ``FAN_IN`` of these are combined
in the next task, and so on. Loads stay whole numbers throughout.

Edge cases: null text counts as empty (size 8, crc32 0) and groups with empty
texts; null and repeated ids keep one result row for each input row; an empty
table gives an empty result; other columns aren't read.
"""

from __future__ import annotations

import heapq
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import gapless_rank, prepare, stage

SHARDS = 24
GROUPS_PER_TASK = 1 << 15
FAN_IN = 512
#: Groups with more than this share of all rows are joined by a broadcast; there are fewer of them than its inverse.
HEAVY_SHARE = 1 / 256


def difference(loads: list[list[int]], k: int) -> list[list[int]]:
    """For each partial partition (``k`` loads, or one load alone) the final part of each of its positions."""
    vectors: list[list[int]] = []
    order: list[list[int]] = []
    for row in loads:
        full = list(row) + [0] * (k - len(row))
        by = sorted(range(k), key=lambda i: -full[i])
        order.append(by)
        vectors.append([full[i] for i in by])
    heap = [(v[-1] - v[0], i) for i, v in enumerate(vectors)]
    heapq.heapify(heap)
    joined: dict[int, tuple[int, int, list[int]]] = {}
    live = {i: v for i, v in enumerate(vectors)}
    n = len(vectors)
    while len(heap) > 1:
        a, b = heapq.heappop(heap)[1], heapq.heappop(heap)[1]
        total = [x + y for x, y in zip(live.pop(a), reversed(live.pop(b)), strict=True)]
        by = sorted(range(k), key=total.__getitem__, reverse=True)
        live[n] = [total[i] for i in by]
        joined[n] = (a, b, by)
        heapq.heappush(heap, (live[n][-1] - live[n][0], n))
        n += 1
    placed: dict[int, list[int]] = {n - 1: list(range(k))} if n else {}
    for node in range(n - 1, len(vectors) - 1, -1):
        a, b, by = joined.pop(node)
        part = placed.pop(node)
        left, right = [0] * k, [0] * k
        for j, i in enumerate(by):
            left[i] = right[k - 1 - i] = part[j]
        placed[a], placed[b] = left, right
    out = []
    for i, by in enumerate(order):
        final = [0] * k
        for j, position in enumerate(by):
            final[position] = placed[i][j]
        out.append(final)
    return out


def _first_level(k: int):
    schema = pa.schema([("key", pa.binary()), ("part", pa.int64()), ("pos", pa.int32())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = pa.Table.from_batches(list(batches))
        rows = sorted(zip(table["bytes"].to_pylist(), table["key"].to_pylist(), strict=True), reverse=True)
        placed = difference([[size] for size, _ in rows], k)
        part = table["part"][0].as_py()
        yield pa.record_batch([[key for _, key in rows], [part] * len(rows), [p[0] for p in placed]], schema=schema)

    return run


def _next_level(k: int):
    schema = pa.schema([("part", pa.int64()), ("pos", pa.int32()), ("parent", pa.int64()), ("up", pa.int32())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = pa.Table.from_batches(list(batches))
        loads: dict[int, list[int]] = {}
        for part, pos, size in sorted(zip(*(table[c].to_pylist() for c in ("part", "pos", "bytes")), strict=True)):
            loads.setdefault(part, [0] * k)[pos] = size
        placed = difference(list(loads.values()), k)
        parent = table["parent"][0].as_py()
        rows = [(part, pos, parent, up) for part, final in zip(loads, placed, strict=True) for pos, up in enumerate(final)]
        yield pa.record_batch([list(c) for c in zip(*rows, strict=True)], schema=schema)

    return run


def assign_groups(groups: DataFrame, k: int = SHARDS, per_task: int = GROUPS_PER_TASK, fan_in: int = FAN_IN) -> DataFrame:
    """(key, shard) for each row (key binary, bytes long) of ``groups``."""
    n = groups.count()
    parts = max(1, -(-n // per_task))
    dealt = groups.select("key", "bytes", F.pmod(F.xxhash64("key"), F.lit(parts)).alias("part"))
    placed = stage(dealt.groupBy("part").applyInArrow(_first_level(k), "key binary, part long, pos int"), "placed")
    while parts > 1:
        loads = placed.join(groups, "key").groupBy("part", "pos").agg(F.sum("bytes").alias("bytes"))
        up = loads.withColumn("parent", F.floor(F.col("part") / fan_in)).groupBy("parent").applyInArrow(_next_level(k), "part long, pos int, parent long, up int")
        placed = stage(placed.join(up, ["part", "pos"]).select("key", F.col("parent").alias("part"), F.col("up").alias("pos")), "placed")
        parts = -(-parts // fan_in)
    return placed.select("key", F.col("pos").alias("shard"))


def shard_rows(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shards: int = SHARDS) -> DataFrame:
    """(id_col, size, text_crc32, law, shard, slot, grown_shard) for each row of ``docs``; the law is 'bytes'."""
    prepare(docs.sparkSession)
    text = F.coalesce(F.col(text_col), F.lit(""))
    rows = docs.select(F.col(id_col).cast("long").alias("id"), (F.octet_length(text) + 8).cast("long").alias("size"), F.crc32(text).alias("text_crc32"), F.unhex(F.sha2(text, 256)).alias("key"))
    rows = stage(rows, "sizes")
    groups = stage(rows.groupBy("key").agg(F.sum("size").alias("bytes"), F.count("*").alias("n")), "groups")
    placed = assign_groups(groups.select("key", "bytes"), shards)
    total = groups.agg(F.sum("n")).first()[0] or 0
    heavy = F.broadcast(placed.join(groups.where(F.col("n") > total * HEAVY_SHARE).select("key"), "key"))
    few = rows.join(heavy, "key")
    rest = rows.join(heavy, "key", "left_anti").join(placed, "key")
    every = stage(few.unionByName(rest).select("id", "size", "text_crc32", "shard"), "sharded")
    ranked = gapless_rank(every, "shard", ["id", "text_crc32"], "slot")
    return ranked.select(F.col("id").alias(id_col), "size", "text_crc32", F.lit("bytes").alias("law"), "shard", F.col("slot").cast("long").alias("slot"), F.lit(None).cast("int").alias("grown_shard"))
