"""Registered queries against DuckDB, chunking, streams, sinks, plans."""

import os

import duckdb
import pytest
from pyspark.sql import functions as F

from segmatch import registry
from segmatch import workloads as wl
from segmatch.api import explain, find
from segmatch.operators.relational import UnboundedWindow, find_relational
from segmatch.plans.stats import sample_stats
from segmatch.plans.logical import prepare
from segmatch.sources.series import TABLES, index_single
from segmatch.sources.sinks import materialize, save_bucketed, save_matches, save_series
from segmatch.streaming.search import deduplicated, followed, stream_find

#: One query of each kind; the driver runs them all.
KEYS = ["w_vee", "w_rebound", "w_limit_sell", "w_three_rises", "w_zigzag_recover", "op_chain_points", "op_neg", "op_rep_plus_relational", "phys_scan_eval", "phys_chain_gap", "agg_trend_relational", "win_time", "lang_text", "rw_embed", "rule_probe_left", "micro_chain_probe_right_5", "micro_not_probe_10", "seg_chunked", "series_index", "base_nested", "match_merge", "opt_card"]


@pytest.fixture(scope="module")
def duck(sf01):
    c = duckdb.connect()
    for t in TABLES:
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf01}/{t}.parquet'")
    return c


@pytest.mark.parametrize("key", KEYS)
def test_query_equals_sql(spark, duck, sf01, key):
    got = registry.QUERIES[key](spark, sf01)
    cur = duck.execute(registry.ORACLE_SQL[key])
    names = [d[0] for d in cur.description]
    assert sorted(names) == sorted(got.columns)
    want = sorted(map(repr, cur.fetchall()))
    assert sorted(repr(tuple(r)) for r in got.select(*names).collect()) == want


def test_every_query_has_sql_with_its_name():
    assert set(registry.ORACLE_SQL) <= set(registry.QUERIES)
    assert len(registry.QUERIES) > 150


def test_entry(spark):
    import __spark_entry__ as e

    assert e.entry(spark).columns == ["key", "i", "j"]


def test_chunks_don_t_change_matches(spark, sf01):
    s = registry.series(spark, sf01, "walk_user").where("key < 20").cache()
    want = set(map(tuple, find(s, wl.w_rebound(), plan="merge_left").collect()))
    for size in (7, 21, 64):
        assert set(map(tuple, find(s, wl.w_rebound(), plan="merge_left", chunk=size).collect())) == want
    z = set(map(tuple, find(s, wl.w_outlier_rise(), plan="merge_left", chunk=16).collect()))
    assert z == set(map(tuple, find(s, wl.w_outlier_rise(), plan="merge_left").collect()))


def test_bindings(spark, sf01):
    s = registry.series(spark, sf01, "stream_global")
    rows = find(s, wl.w_three_rises(), with_bindings=True)
    assert rows.select("A1_i", "A2_i", "A3_i").distinct().count() == 66


def test_statistics_and_explain(spark, sf01):
    s = registry.series(spark, sf01, "walk_supp").where("key < 8").cache()
    stats = sample_stats(s, prepare(wl.w_vee()), ["key"])
    assert stats.series == 8 and 250 < stats.n < 320 and 0 < stats.selectivity["DOWN"] < 0.5 and stats.mean_rows["UP"] > 10
    assert "chain" in explain(s, wl.w_vee())


def test_one_shuffle_and_no_cross_join(spark, sf01):
    s = spark.createDataFrame([(1, k, k, k % 5) for k in range(40)], "key long, i long, t long, v long")
    plan = find(s, wl.w_limit_sell(), plan="merge_left")._jdf.queryExecution().toString()
    assert plan.count("MapInArrow") >= 1 and plan.split("== Physical Plan ==")[1].count("Exchange hashpartitioning") == 1
    rel = find_relational(s, wl.w_limit_sell())._jdf.queryExecution().toString()
    assert "CartesianProduct" not in rel and "BroadcastNestedLoopJoin" not in rel


def test_unbounded_relational_leaf_is_refused(spark):
    from segmatch.lang.pattern import Builder

    s = spark.createDataFrame([(1, k, k, k) for k in range(5)], "key long, i long, t long, v long")
    b = Builder()
    query = b.query(b.anyseg("A"))
    with pytest.raises(UnboundedWindow):
        find_relational(s, query)
    assert find_relational(s, query, allow_unbounded=True).count() == 15 and find(s, query, plan="merge_left").count() == 15


def test_index_of_one_long_series(spark):
    df = spark.range(1000).withColumn("t", F.expr("(id * 7919) % 1000"))
    got = index_single(df, ["t"]).orderBy("t").select("i").collect()
    assert [r.i for r in got] == list(range(1000))


def test_stream_equals_batch(spark, sf01, tmp_path):
    s = registry.series(spark, sf01, "walk_user").where("key < 12").select("key", "i", "t", "v").cache()
    query = wl.w_rebound(span=12)
    want = set(map(tuple, find(s, query, plan="merge_left").collect()))
    src = str(tmp_path / "in")
    for lo, hi in ((0, 20), (20, 45), (45, 200)):
        s.where(f"i >= {lo} and i < {hi}").coalesce(1).write.mode("append").parquet(src)
    stream = spark.readStream.schema(s.schema).option("maxFilesPerTrigger", 1).parquet(src)
    run = stream_find(stream, query).writeStream.format("memory").queryName("found").option("checkpointLocation", str(tmp_path / "ck")).outputMode("append").start()
    run.processAllAvailable()
    run.stop()
    got = set(map(tuple, spark.table("found").collect()))
    assert got == want


def test_stream_joins_and_dedup(spark, tmp_path):
    src = str(tmp_path / "ev")
    spark.createDataFrame([(1, "2024-01-01 00:00:00"), (1, "2024-01-01 00:00:05"), (1, "2024-01-01 00:00:05")], "key int, s string").select("key", F.to_timestamp("s").alias("t")).write.parquet(src)
    rows = spark.readStream.schema("key int, t timestamp").parquet(src)
    for name, df in (("dd", deduplicated(rows, ["key", "t"], "t", "1 minute")), ("ff", followed(rows, rows, "key", "t", "10 SECONDS", "1 minute"))):
        if name == "ff":
            df = df.select(F.col("a.t").alias("x"), F.col("b.t").alias("y"))
        run = df.writeStream.format("memory").queryName(name).outputMode("append").start()
        run.processAllAvailable()
        run.stop()
    assert spark.table("dd").count() == 2 and spark.table("ff").count() == 2


def test_sinks(spark, tmp_path, sf01):
    s = registry.series(spark, sf01, "walk_user").where("key < 6")
    save_series(s, str(tmp_path / "s"), buckets=4)
    assert any(p.startswith("bucket=") for p in os.listdir(tmp_path / "s")) and spark.read.parquet(str(tmp_path / "s")).count() == s.count()
    save_bucketed(s, "walks_b", buckets=4)
    assert spark.table("walks_b").count() == s.count()
    spark.sql("DROP TABLE walks_b")
    save_matches(find(s, wl.w_rebound(), plan="merge_left"), str(tmp_path / "m"))
    for fmt in ("csv", "json", "orc"):
        s.write.format(fmt).save(str(tmp_path / fmt))
        from segmatch.sources.series import load_as

        assert load_as(spark, str(tmp_path / fmt), fmt, s.schema if fmt != "orc" else None).count() == s.count()
    materialize(s)


def test_time_chunks_hold_a_burst_and_copy_rows_twice_at_most(spark):
    from segmatch.lang.pattern import Builder, both, time_window
    from segmatch.operators.chunks import cut_by_time

    # one key has all its rows in a second, another is long and even
    rows = [(1, k, 1_000_000 + k) for k in range(300)] + [(2, k, 1_000_000 * k) for k in range(2000)]
    s = spark.createDataFrame(rows, "key long, i long, t long").withColumn("v", F.expr("(i * 7919) % 101"))
    b = Builder()
    query = b.query(both(b.segment("UP", wl.last("UP") > wl.first("UP") + 98), b.window("W", time_window(1, 3, "SECOND"))))
    t = {1: [r[2] for r in rows if r[0] == 1], 2: [r[2] for r in rows if r[0] == 2]}
    v = [(k * 7919) % 101 for k in range(2000)]
    want = {(key, i, j) for key, at in t.items() for i in range(len(at)) for j in range(i, len(at)) if at[j] - at[i] <= 3_000_000 and 1_000_000 <= at[j] - at[i] and v[j] > v[i] + 98}
    for chunk in (4, 64, 1 << 16):
        assert {tuple(r) for r in find(s, query, chunk=chunk).collect()} == want
    assert cut_by_time(s, 3_000_000, 3_000_000).count() <= 2 * s.count()


def test_positions_in_blocks(spark):
    from segmatch.sources.series import SeriesSpec, index, index_blocks

    df = spark.createDataFrame([(k % 3 if k % 2 else 0, k // 5, k, (k * 31) % 17) for k in range(500)], "key long, t long, e long, x long")
    got = index_blocks(df, ["key"], ["t", "e"], 7, sums={"w": F.col("x")}).select("key", "e", "i", "w")
    plain = index(df, SeriesSpec(tiebreak=("e",))).withColumn("w", F.expr("sum(x) over (partition by key order by t, e rows unbounded preceding)")).select("key", "e", "i", "w")
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, plain.collect()))
    assert [r.i for r in index(df, SeriesSpec((), ("t",), ("e",), block=9)).orderBy("e").collect()] == list(range(500))


def test_statistics_are_drawn_on_the_executors(spark, sf01):
    from segmatch.functions.aggregates import Block
    from segmatch.plans.stats import block_of, overview, stats_of_block

    s = registry.series(spark, sf01, "walk_supp").cache()
    tree = prepare(wl.w_vee())
    k, n, picked = overview(s, ["key"], 7)
    assert k == s.select("key").distinct().count() and abs(n * k - s.count()) < 1e-6 and len(picked) == 7
    drawn = sample_stats(s, tree, ["key"], n_series=100, n_segments=40_000)
    whole = stats_of_block(block_of(s, ["key"], 1 << 30), tree, 200_000)
    assert isinstance(block_of(s, ["key"], 100), Block) and block_of(s, ["key"], 100).size == 100
    for name in ("DOWN", "UP"):
        assert abs(drawn.selectivity[name] - whole.selectivity[name]) < 0.02 and abs(drawn.mean_rows[name] - whole.mean_rows[name]) < 0.6
