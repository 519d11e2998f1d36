"""Writing series and matches."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def save_series(series: DataFrame, path: str, by: str = "key", buckets: int = 64) -> None:
    """Parquet, partitioned by a bucket of the key, so that searches of few keys read few files."""
    bucket = F.pmod(F.xxhash64(by), F.lit(buckets)).cast("int")
    series.withColumn("bucket", bucket).repartition("bucket").sortWithinPartitions(by, "i").write.mode("overwrite").partitionBy("bucket").parquet(path)


def save_bucketed(series: DataFrame, name: str, by: str = "key", buckets: int = 16) -> None:
    """A bucketed and sorted table, whose key joins need no shuffle."""
    series.write.mode("overwrite").bucketBy(buckets, by).sortBy(by, "i").saveAsTable(name)


def save_matches(matches: DataFrame, path: str) -> None:
    matches.write.mode("overwrite").parquet(path)


def materialize(df: DataFrame) -> None:
    """Run a plan without keeping its result."""
    df.write.format("noop").mode("overwrite").save()


def save_each_batch(found: DataFrame, path: str, checkpoint: str):
    """A running stream that writes each micro-batch to a folder of its own number, so that one that is run again replaces itself."""

    def write(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/batch={number}")

    return found.writeStream.foreachBatch(write).option("checkpointLocation", checkpoint).outputMode("append").start()
