"""Series: positions, preparation, and the series built from the given tables.

A series table has columns key, i (position from 0), t and v, and perhaps more
measures. Values are whole numbers, so sums are exact in any engine.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..operators.chunks import micros
from ..runtime import stage

#: A day in microseconds.
DAY = 86_400_000_000
TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


def load(spark: SparkSession, sf_dir: str, name: str, columns: list[str] | None = None) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def load_as(spark: SparkSession, path: str, fmt: str, schema=None, **options) -> DataFrame:
    reader = spark.read.format(fmt).options(**options)
    return (reader.schema(schema) if schema is not None else reader).load(path)


def register(spark: SparkSession, sf_dir: str) -> None:
    for name in TABLES:
        load(spark, sf_dir, name).createOrReplaceTempView(name)


@dataclass(frozen=True)
class SeriesSpec:
    """How rows become series: by (none: one series), order, and a tiebreak that makes the order total.

    ``block``, a length of time in microseconds, is for series too long for one task:
    positions are then counted in blocks of the first order column.
    """

    by: tuple[str, ...] = ("key",)
    order: tuple[str, ...] = ("t",)
    tiebreak: tuple[str, ...] = ()
    block: int | None = None


def index(df: DataFrame, spec: SeriesSpec, out: str = "i") -> DataFrame:
    """Add positions from 0 inside each series."""
    order = [*spec.order, *spec.tiebreak]
    if spec.block:
        return index_blocks(df, list(spec.by), order, spec.block, out)
    if spec.by:
        w = Window.partitionBy(*spec.by).orderBy(*order)
        return df.withColumn(out, (F.row_number().over(w) - 1).cast("long"))
    return index_single(df, order, out)


def index_blocks(df: DataFrame, by: list[str], order: list[str], block: int, out: str = "i", sums: dict[str, Column] | None = None) -> DataFrame:
    """Positions (and running sums) of series of any length: no task holds more than one block of one series.

    Blocks are stretches of time; what lies before a block comes from one row for
    each block. The rows are shuffled once, for their local numbers and the join alike.
    """
    sums = sums or {}
    d = df.withColumn("_block", F.coalesce(F.floor(micros(df, order[0]) / F.lit(block)), F.lit(-(1 << 62)))).withColumns({f"_x_{c}": e for c, e in sums.items()})
    totals = d.groupBy(*by, "_block").agg(F.count("*").alias("_n"), *[F.sum(f"_x_{c}").alias(f"_s_{c}") for c in sums])
    earlier = (Window.partitionBy(*by) if by else Window.partitionBy(F.lit(0))).orderBy("_block").rowsBetween(Window.unboundedPreceding, -1)
    before = totals.select(*by, "_block", *[F.coalesce(F.sum(f"_{c}").over(earlier), F.lit(0)).alias(f"_off_{c}") for c in ("n", *(f"s_{c}" for c in sums))])
    here = Window.partitionBy(*by, "_block").orderBy(*order)
    d = d.withColumn(out, F.row_number().over(here) - 1).withColumns({c: F.sum(f"_x_{c}").over(here.rowsBetween(Window.unboundedPreceding, 0)) for c in sums})
    d = d.join(before, [*by, "_block"])
    d = d.withColumn(out, (F.col(out) + F.col("_off_n")).cast("long")).withColumns({c: F.coalesce(F.col(c), F.lit(0)) + F.col(f"_off_s_{c}") for c in sums})
    return d.drop("_block", "_off_n", *[f"{p}{c}" for p in ("_x_", "_off_s_") for c in sums])


def index_single(df: DataFrame, order: list[str], out: str = "i") -> DataFrame:
    """Positions of one long series without a task that holds it: ranges of the order, their counts, local numbers."""
    # ranges come from a sample, so they are written down once for both uses
    ranged = stage(df.repartitionByRange(*[F.col(c) for c in order]).withColumn("_range", F.spark_partition_id()), "ranges")
    sizes = ranged.groupBy("_range").agg(F.count("*").alias("_n"))
    before = sizes.select("_range", F.coalesce(F.sum("_n").over(Window.orderBy("_range").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("_off"))
    local = F.row_number().over(Window.partitionBy("_range").orderBy(*order)) - 1
    return ranged.withColumn("_local", local).join(F.broadcast(before), "_range").withColumn(out, (F.col("_local") + F.col("_off")).cast("long")).drop("_local", "_off", "_range")


def running_sum(value: Column, by: list[str], order: list[str]) -> Column:
    return F.sum(value).over(Window.partitionBy(*by).orderBy(*order).rowsBetween(Window.unboundedPreceding, 0))


def trailing_sum(value: Column, rows: int, by: list[str], order: list[str]) -> Column:
    return F.sum(value).over(Window.partitionBy(*by).orderBy(*order).rowsBetween(1 - rows, 0))


def resample(df: DataFrame, by: list[str], time: str, unit: str, **aggregates: Column) -> DataFrame:
    return df.groupBy(*by, F.date_trunc(unit, F.col(time)).alias("t")).agg(*[c.alias(n) for n, c in aggregates.items()])


def resample_every(df: DataFrame, by: list[str], time: str, width: str, **aggregates: Column) -> DataFrame:
    return df.groupBy(*by, F.window(time, width)["start"].alias("t")).agg(*[c.alias(n) for n, c in aggregates.items()])


def fill_calendar(df: DataFrame, keys: DataFrame, lo: str, hi: str, step: str, value: str = "x", kind: str = "date") -> DataFrame:
    """One row for each key and step from lo to hi; missing values are 0."""
    spark = df.sparkSession
    days = spark.sql(f"SELECT explode(sequence(CAST('{lo}' AS {kind}), CAST('{hi}' AS {kind}), INTERVAL {step})) AS t")
    grid = keys.join(F.broadcast(days)) if "key" in keys.columns else days
    on = ["key", "t"] if "key" in keys.columns else ["t"]
    return grid.join(df, on, "left").withColumn(value, F.coalesce(value, F.lit(0)))


def forward_fill(df: DataFrame, value: str, by: list[str], order: list[str]) -> DataFrame:
    return df.withColumn(value, F.last(value, ignorenulls=True).over(Window.partitionBy(*by).orderBy(*order).rowsBetween(Window.unboundedPreceding, 0)))


def returns(df: DataFrame, value: str, by: list[str], order: list[str], out: str = "r") -> DataFrame:
    return df.withColumn(out, F.col(value) - F.lag(value).over(Window.partitionBy(*by).orderBy(*order)))


def znorm(df: DataFrame, value: str, by: list[str], out: str = "z") -> DataFrame:
    w = Window.partitionBy(*by)
    return df.withColumn(out, (F.col(value) - F.avg(value).over(w)) / F.stddev_pop(value).over(w))


def asof(left: DataFrame, right: DataFrame, by: list[str], time: str, value: str, out: str) -> DataFrame:
    """For each left row the latest right value at or before its time: a union and a forward fill, no range join."""
    a = left.withColumn("_side", F.lit(1)).withColumn(out, F.lit(None).cast(right.schema[value].dataType))
    b = right.select(*by, time, F.col(value).alias(out), F.lit(0).alias("_side"))
    w = Window.partitionBy(*by).orderBy(time, "_side").rowsBetween(Window.unboundedPreceding, 0)
    return a.unionByName(b, allowMissingColumns=True).withColumn(out, F.last(out, ignorenulls=True).over(w)).where("_side = 1").drop("_side")


def cents(column: str) -> Column:
    return F.round(F.col(column) * 100).cast("long")


# ---- series of the given tables


def walk_user(spark: SparkSession, sf_dir: str) -> DataFrame:
    # a user may have any share of all events, so positions and sums are taken in blocks of ten days
    e = load(spark, sf_dir, "events", ["user_id", "ts", "event_id", "value"])
    out = index_blocks(e, ["user_id"], ["ts", "event_id"], 10 * DAY, sums={"w": cents("value") - 4963})
    return out.select(F.col("user_id").alias("key"), "i", F.col("ts").alias("t"), (F.lit(250000) + F.col("w")).cast("long").alias("v"))


def walk_supp(spark: SparkSession, sf_dir: str) -> DataFrame:
    x = load(spark, sf_dir, "lineitem", ["l_suppkey", "l_shipdate", "l_quantity"])
    # a supplier has two lines a week: added up before the shuffle they are half as many rows, which costs more than it saves
    x = x.select("l_suppkey", F.date_trunc("week", "l_shipdate").alias("t"), (2 * F.col("l_quantity") - 51).alias("x"))
    wk = x.repartition("l_suppkey", "t").groupBy("l_suppkey", "t").agg(F.sum("x").cast("long").alias("x"))
    wk = wk.withColumn("v", (F.lit(2000) + running_sum(F.col("x"), ["l_suppkey"], ["t"])).cast("long"))
    return index(wk, SeriesSpec(("l_suppkey",), ("t",))).select(F.col("l_suppkey").alias("key"), "i", "t", "v")


def smooth_nation(spark: SparkSession, sf_dir: str) -> DataFrame:
    x = load(spark, sf_dir, "lineitem", ["l_suppkey", "l_shipdate", "l_quantity"])
    s = load(spark, sf_dir, "supplier", ["s_suppkey", "s_nationkey"])
    # add up by supplier and day before the join, which then moves a row for each of these
    daily = x.groupBy("l_suppkey", F.col("l_shipdate").cast("date").alias("t")).agg(F.sum("l_quantity").cast("long").alias("q"))
    daily = daily.join(s, F.col("l_suppkey") == F.col("s_suppkey")).groupBy(F.col("s_nationkey").alias("key"), "t").agg(F.sum("q").alias("x"))
    nations = load(spark, sf_dir, "nation", ["n_nationkey"]).select(F.col("n_nationkey").alias("key"))
    y = fill_calendar(daily, nations, "1995-01-02", "2001-11-04", "1 DAY")
    y = y.withColumn("v", trailing_sum(F.col("x"), 7, ["key"], ["t"]).cast("long"))
    return index(y, SeriesSpec()).select("key", "i", "t", "v")


def smooth_global(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = load(spark, sf_dir, "events", ["ts"])
    n = resample_every(e, [], "ts", "5 minutes", x=F.count("*"))
    y = fill_calendar(n, spark.range(1).select(F.lit(0)), "2024-01-01 00:00:00", "2024-01-30 23:55:00", "5 MINUTE", kind="timestamp_ntz")
    y = y.withColumn("key", F.lit(0).cast("long"))  # one short series: a row for each five minutes, whatever the number of events
    y = y.withColumn("v", (trailing_sum(F.col("x"), 12, ["key"], ["t"]) + 1).cast("long"))
    return index(y, SeriesSpec()).select("key", "i", "t", "v")


def stream_global(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = load(spark, sf_dir, "events", ["ts", "event_id", "user_id", "value"])
    e = index_blocks(e, [], ["ts", "event_id"], DAY // 24)
    return e.select(F.lit(0).cast("long").alias("key"), "i", F.col("ts").alias("t"), F.col("user_id").cast("long").alias("ticker"), cents("value").alias("v"))


def vec(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = load(spark, sf_dir, "embeddings", ["vec_id", "embedding"])
    return e.select(F.col("vec_id").alias("key"), F.posexplode("embedding").alias("i", "x")).select("key", F.col("i").cast("long").alias("i"), F.col("i").cast("long").alias("t"), F.round(F.col("x").cast("double") * 1000000).cast("long").alias("v"))


def orders_nation(spark: SparkSession, sf_dir: str) -> DataFrame:
    o = load(spark, sf_dir, "orders", ["o_custkey", "o_orderdate"])
    c = load(spark, sf_dir, "customer", ["c_custkey", "c_nationkey"])
    x = o.join(c, F.col("o_custkey") == F.col("c_custkey")).groupBy(F.col("c_nationkey").alias("key"), F.col("o_orderdate").cast("date").alias("t")).agg(F.count("*").alias("x"))
    nations = load(spark, sf_dir, "nation", ["n_nationkey"]).select(F.col("n_nationkey").alias("key"))
    y = fill_calendar(x, nations, "1995-01-01", "2001-08-01", "1 DAY").withColumn("v", trailing_sum(F.col("x"), 7, ["key"], ["t"]).cast("long"))
    return index(y, SeriesSpec()).select("key", "i", "t", "v")


def conv_len(spark: SparkSession, sf_dir: str) -> DataFrame:
    c = load(spark, sf_dir, "conversations", ["conv_id", "turn", "text"])
    return index(c, SeriesSpec(("conv_id",), ("turn",))).select(F.col("conv_id").alias("key"), "i", F.col("turn").alias("t"), F.length("text").cast("long").alias("v"))


def doc_len(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = load(spark, sf_dir, "documents", ["source", "doc_id", "n_chars"])
    return index(d, SeriesSpec(("source",), ("doc_id",))).select(F.col("source").alias("key"), "i", F.col("doc_id").alias("t"), F.col("n_chars").alias("v"))


SERIES = {f.__name__: f for f in (walk_user, walk_supp, smooth_nation, smooth_global, stream_global, vec, orders_nation, conv_len, doc_len)}
