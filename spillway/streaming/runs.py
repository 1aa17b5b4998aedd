"""Streams: micro-batches as sorted runs, and windows, late rows, duplicates and joins over events."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from spillway.operators.merge import merge_runs
from spillway.operators.onepass import addressed
from spillway.operators.runs import manifest
from spillway.sources.store import fresh


def event_stream(spark: SparkSession, sf_dir: str, name: str = "events", files: int | None = None) -> DataFrame:
    """The table as a file stream; its rows keep their timestamps with a zone, as watermarks need."""
    path = f"{sf_dir}/{name}.parquet"
    schema = spark.read.parquet(path).schema
    reader = spark.readStream.schema(schema)
    if files:
        reader = reader.option("maxFilesPerTrigger", files)
    found = list_parquet(spark, path)
    stream = reader.parquet(path) if found else reader.option("pathGlobFilter", f"{name}.parquet").parquet(sf_dir)
    return stream.withColumn("ts", F.col("ts").cast("timestamp")) if "ts" in schema.names else stream


def staged(spark: SparkSession, parts: list[DataFrame]) -> str:
    """``parts`` as files that a stream meets one after another: a file source takes files in the order in which they came."""
    path = fresh(spark, "arrivals")
    for i, p in enumerate(parts):
        p.coalesce(1).write.mode("append").parquet(path)
        time.sleep(0.02 if i + 1 < len(parts) else 0)  # files are ordered by the millisecond of their last change
    return path


def arriving(spark: SparkSession, parts: list[DataFrame]) -> DataFrame:
    """A stream with one micro-batch for each part; ``ts`` has a zone, as watermarks need."""
    stream = spark.readStream.schema(parts[0].schema).option("maxFilesPerTrigger", 1).parquet(staged(spark, parts))
    return stream.withColumn("ts", F.col("ts").cast("timestamp")) if "ts" in stream.columns else stream


def list_parquet(spark: SparkSession, path: str) -> bool:
    """Whether the table is a folder of files rather than one file."""
    p = spark._jvm.org.apache.hadoop.fs.Path(path)
    return p.getFileSystem(spark._jsc.hadoopConfiguration()).getFileStatus(p).isDirectory()


def ended(query, within: float = 600) -> None:
    """Waits for an available-now query; stops it and raises if it fails or takes too long."""
    began = time.time()
    try:
        while not query.awaitTermination(5):
            if time.time() - began > within:
                raise TimeoutError("the stream did not end")
    finally:
        query.stop()


def append_runs(stream: DataFrame, ties: tuple[str, ...], p_count: int, path: str, checkpoint: str) -> None:
    """Each micro-batch becomes a sorted run in a folder named by its number, so a batch that is replayed replaces itself."""

    def write(batch: DataFrame, number: int) -> None:
        rows = addressed(batch, p_count)
        rows.repartitionById(p_count, "dest").sortWithinPartitions("p56", "key", *ties).write.mode("overwrite").parquet(f"{path}/wave={number}")

    ended(stream.writeStream.foreachBatch(write).option("checkpointLocation", checkpoint).trigger(availableNow=True).start())


def merged_runs(spark: SparkSession, path: str, ties: tuple[str, ...], p_count: int) -> DataFrame:
    """All runs written so far as one order; a run's number is its batch's."""
    return merge_runs(manifest(spark, path, p_count, 1), ties, p_count)


def to_table(stream: DataFrame, name: str, mode: str = "complete") -> DataFrame:
    """Runs an aggregation over what the stream has now and returns its last result.

    Complete results replace each other, so the rows kept are those of the last batch.
    """
    spark = stream.sparkSession
    path = fresh(spark, name)

    def put(batch: DataFrame, number: int) -> None:
        target = f"{path}/result" if mode == "complete" else f"{path}/result/batch={number}"
        batch.write.mode("overwrite").parquet(target)

    ended(stream.writeStream.outputMode(mode).foreachBatch(put).option("checkpointLocation", f"{path}/state").trigger(availableNow=True).start())
    out = spark.read.parquet(f"{path}/result")
    return out.drop("batch") if mode != "complete" else out


def tumbling(stream: DataFrame, width: str) -> DataFrame:
    return stream.groupBy(F.window("ts", width).alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "event_type", "n")


def sliding(stream: DataFrame, width: str, step: str) -> DataFrame:
    return stream.groupBy(F.window("ts", width, step).alias("w")).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "n")


def sessions(stream: DataFrame, gap: str) -> DataFrame:
    return stream.groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count("*").alias("n")).select("user_id", F.col("w.start").alias("start"), "n")


def running_counts(stream: DataFrame, key: str) -> DataFrame:
    """How many rows of each key have come so far, kept as state between micro-batches."""
    from pyspark.sql.streaming.state import GroupStateTimeout

    def count(group, frames, state):
        import pandas as pd

        n = (state.get[0] if state.exists else 0) + sum(len(f) for f in frames)
        state.update((n,))
        yield pd.DataFrame({key: [group[0]], "n": [n]})

    return stream.groupBy(key).applyInPandasWithState(count, f"{key} bigint, n bigint", "n bigint", "update", GroupStateTimeout.NoTimeout)
