"""Streamed search against the batch: types, rows that come late, restarts, keys that fall silent."""

import random

import pytest
from pyspark.sql import functions as F

from segmatch import workloads as wl
from segmatch.api import find
from segmatch.lang.expr import Field
from segmatch.lang.pattern import Builder, both, chain, rows, time_window
from segmatch.sources.series import SeriesSpec, index
from segmatch.streaming.search import stream_find

SCHEMA = "key long, t timestamp, v double, w long"


def rising(least: int = 2, most: int = 2):
    b = Builder()
    return b.query(both(b.segment("UP", wl.last("UP") > wl.first("UP")), b.window("W", rows(least, most))))


def at(df):
    return df.select("key", F.timestamp_seconds(F.col("s") + 1_700_000_000).alias("t"), "v", "w")


def table(spark, data):
    return at(spark.createDataFrame(data, "key long, s long, v double, w long"))


def batch(df, query, **options):
    return set(map(tuple, find(index(df, SeriesSpec(("key",), ("t",), ("w",))), query, plan="merge_left", **options).select("key", "i", "j").collect()))


def streamed(spark, tmp_path, name, parts, query, restart=False, again=False, **options):
    """Matches after each part came as one micro-batch; with ``restart``, each in a run of its own from the same checkpoint."""
    src, sink = str(tmp_path / f"{name}-in"), str(tmp_path / f"{name}-out")

    def run():
        stream = spark.readStream.schema(SCHEMA).option("maxFilesPerTrigger", 1).parquet(src)
        q = stream_find(stream, query, **options).writeStream.format("parquet").option("path", sink).option("checkpointLocation", str(tmp_path / f"{name}-ck")).outputMode("append").start()
        try:
            q.processAllAvailable()
        finally:
            q.stop()

    for part in parts:
        table(spark, part).coalesce(1).write.mode("append").parquet(src)
        if restart:
            run()
    if not restart:
        run()
    found = [tuple(r) for r in spark.read.schema("key long, i long, j long").parquet(sink).collect()]
    if again:
        return sorted(found)
    assert len(found) == len(set(found))
    return set(found)


def test_fractional_values_and_other_columns(spark, tmp_path):
    data = [(1, s, v, w) for s, (v, w) in enumerate([(1.0, 5), (1.5, 4), (1.9, 9), (2.5, 1)])]
    assert streamed(spark, tmp_path, "f", [data[:2], data[2:]], rising()) == batch(table(spark, data), rising()) == {(1, 0, 1), (1, 1, 2), (1, 2, 3)}
    b = Builder()
    both_columns = b.query(chain(b.point("A", Field("A", "w") >= 5), b.point("B", (Field("B", "v") > Field("A", "v")) & (Field("B", "w") < Field("A", "w")))))
    assert streamed(spark, tmp_path, "w", [data[:1], data[1:]], both_columns) == batch(table(spark, data), both_columns) == {(1, 0, 1), (1, 2, 3)}


END = (99, 10_000_000, 0.0, 0)  # moves the watermark beyond all other rows


@pytest.mark.parametrize("restart", [False, True])
def test_shuffled_arrival_within_the_watermark(spark, tmp_path, restart):
    rng = random.Random(6)
    data = [(k, 10 * s + rng.randrange(3), float(rng.randrange(40)) / 4, s) for k in range(5) for s in range(40)]
    by_time = sorted(data, key=lambda r: r[1])
    late = [by_time[i] for i in sorted(range(len(by_time)), key=lambda i: by_time[i][1] + rng.randrange(60))]
    parts = [late[i : i + 50] for i in range(0, len(late), 50)] + [[END], [END]]
    for query in (rising(2, 5), wl.w_rebound(span=8)):
        got = streamed(spark, tmp_path, f"s{restart}{id(query)}", parts, query, restart, watermark="70 seconds", tiebreak=("w",))
        assert {m for m in got if m[0] != 99} == batch(table(spark, data), query)


def test_late_row_takes_its_place(spark, tmp_path):
    data = [(1, 0, 1.0, 0), (1, 10, 2.0, 1), (1, 30, 4.0, 3), (1, 20, 0.5, 2), (1, 40, 5.0, 4)]
    parts = [data[:3], data[3:], [END], [END]]
    got = {m for m in streamed(spark, tmp_path, "late", parts, rising(), watermark="1 minute") if m[0] != 99}
    assert got == batch(table(spark, data), rising()) == {(1, 0, 1), (1, 2, 3), (1, 3, 4)}


def test_time_windows_and_silent_keys(spark, tmp_path):
    b = Builder()
    near = b.query(both(b.segment("UP", wl.last("UP") > wl.first("UP")), b.window("W", time_window(1, 25, "SECOND")), b.window("R", rows(2, 4))))
    data = [(k, 10 * s, float((7 * s + k) % 11), s) for k in range(3) for s in range(30)]
    parts = [data[i : i + 30] for i in range(0, 90, 30)]
    spread = [[r for p in parts for r in p if r[1] // 100 == c] for c in range(3)] + [[END], [END]]
    got = {m for m in streamed(spark, tmp_path, "near", spread, near, watermark="5 seconds") if m[0] != 99}
    assert got == batch(table(spark, data), near)
    # a key that was silent for long begins anew
    twice = [[(1, 0, 1.0, 0), (1, 10, 2.0, 1)], [(2, 500, 1.0, 0)], [(2, 510, 1.0, 1)], [(1, 900, 5.0, 2), (1, 910, 6.0, 3)], [END], [END]]
    got = [m for m in streamed(spark, tmp_path, "idle", twice, rising(), again=True, watermark="1 second", idle_ms=60_000) if m[0] == 1]
    assert got == [(1, 0, 1), (1, 0, 1)]
    got = {m for m in streamed(spark, tmp_path, "kept", twice, rising(), watermark="1 second") if m[0] == 1}
    assert got == {(1, 0, 1), (1, 1, 2), (1, 2, 3)}


def test_chains_of_points_across_chunks(spark):
    """Points follow each other, so a chain of k of them reaches k - 1 rows, also beyond a chunk's end."""
    b = Builder()
    query = b.query(chain(*[b.point(n, Field(n, "v") >= 0) for n in "ABC"]))
    assert batch(table(spark, [(1, s, float(s), 0) for s in range(40)]), query, chunk=8) == {(1, s, s + 2) for s in range(38)}


def test_each_batch_goes_to_a_folder_of_its_own(spark, tmp_path):
    from segmatch.sources.sinks import save_each_batch

    data = [(1, s, float((5 * s) % 7), s) for s in range(20)]
    src = str(tmp_path / "in")
    for part in (data[:8], data[8:]):
        table(spark, part).coalesce(1).write.mode("append").parquet(src)
    stream = spark.readStream.schema(SCHEMA).option("maxFilesPerTrigger", 1).parquet(src)
    run = save_each_batch(stream_find(stream, rising()), str(tmp_path / "out"), str(tmp_path / "ck"))
    run.processAllAvailable()
    run.stop()
    found = spark.read.parquet(str(tmp_path / "out"))
    assert {tuple(r) for r in found.select("key", "i", "j").collect()} == batch(table(spark, data), rising()) and found.select("batch").distinct().count() == 2
