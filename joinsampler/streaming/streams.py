"""Streams: sampling requests against a static index, windows, deduplication, joins and reservoirs."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..functions.scratch import new_path
from ..operators.index import PatternIndex
from ..operators.sample import sample_conj


def table_stream(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A Parquet table as a stream of files."""
    path = f"{sf_dir}/{name}.parquet"
    stream = spark.readStream.schema(spark.read.parquet(path).schema)
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    if where.getFileSystem(spark._jsc.hadoopConfiguration()).getFileStatus(where).isDirectory():
        return stream.parquet(path)
    return stream.option("pathGlobFilter", f"{name}.parquet").parquet(sf_dir)


def run_to_end(df: DataFrame, name: str, mode: str = "append") -> DataFrame:
    """Run a stream over what is there now into a Parquet sink with exactly-once files, and read that."""
    spark = df.sparkSession
    out, at = new_path(spark, name), new_path(spark, f"{name}-progress")
    if mode == "append":
        s = df.writeStream.format("parquet").option("path", out).option("checkpointLocation", at).trigger(availableNow=True).start()
        s.awaitTermination()
        return spark.read.schema(df.schema).parquet(out)
    # complete or update results: every batch replaces the last one
    s = df.writeStream.outputMode(mode).foreachBatch(lambda batch, n: batch.write.mode("overwrite").parquet(out)).option("checkpointLocation", at).trigger(availableNow=True).start()
    s.awaitTermination()
    return spark.read.schema(df.schema).parquet(out)


def answer_requests(index: PatternIndex, requests: DataFrame, seed: int) -> DataFrame:
    """A stream of requests (op_id, z..., k) against a static index.

    Draws depend on the seed and the op_id alone: a replayed batch gives the same samples, and op_ids that differ
    are independent across batches. Each batch appends its samples under its number, so that a replay overwrites.
    """
    spark = requests.sparkSession
    out, at = new_path(spark, "answers"), new_path(spark, "answers-progress")

    def each(batch: DataFrame, n: int) -> None:
        sample_conj(index, batch, seed).write.mode("overwrite").parquet(f"{out}/batch={n}")

    requests.writeStream.foreachBatch(each).option("checkpointLocation", at).trigger(availableNow=True).start().awaitTermination()
    return spark.read.parquet(out).drop("batch")


def events_with_time(stream: DataFrame, delay: str = "10 minutes") -> DataFrame:
    return stream.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", delay)


def reservoir(stream: DataFrame, key: str, item: str, size: int, seed: int) -> DataFrame:
    """key, n, items: a uniform sample of the items of each key so far, in state that does not grow.

    Kept are the items with the smallest keyed hashes; that is a uniform sample without replacement and does not
    depend on the order of arrival.
    """
    rows = stream.select(F.col(key).cast("string").alias("key"), F.col(item).cast("long").alias("item"), F.xxhash64(F.lit(seed), F.col(key), F.col(item)).alias("h"))

    def update(k: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        n, hs, items = state.get if state.exists else (0, [], [])
        best = list(zip(hs, items, strict=True))
        for pdf in batches:
            n += len(pdf)
            best = sorted([*best, *zip(pdf["h"].tolist(), pdf["item"].tolist(), strict=True)])[:size]
        state.update((n, [h for h, _ in best], [i for _, i in best]))
        yield pd.DataFrame({"key": [k[0]], "n": [n], "items": [[i for _, i in best]]})

    return rows.groupBy("key").applyInPandasWithState(update, "key string, n long, items array<long>", "n long, h array<long>, items array<long>", "update", GroupStateTimeout.NoTimeout)
