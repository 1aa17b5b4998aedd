"""Sending records to their destinations, global ranks, and models of the exchange."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

RECORD_BYTES, SEND_BUFFER_BYTES = 100, 4_096


def send(df: DataFrame, p_count: int, dest: str = "dest") -> DataFrame:
    """One exchange: each row goes to the partition that its destination names.

    A destination outside 0..P-1 or null would land elsewhere unnoticed, so it
    stops the job.
    """
    checked = F.when(F.col(dest).between(0, p_count - 1), F.col(dest).cast("int")).otherwise(F.raise_error(F.lit("a row has no destination")).cast("int"))
    return df.withColumn(dest, checked).repartitionById(p_count, dest)


def dest_counts(df: DataFrame, dest: str = "dest") -> DataFrame:
    return df.groupBy(dest).agg(F.count("*").alias("n"))


def offsets(counts: list[tuple[int, int]]) -> dict[int, int]:
    """Rows before each destination."""
    out, at = {}, 0
    for d, n in sorted(counts):
        out[d], at = at, at + n
    return out


def global_rank(ordered: DataFrame, counts: DataFrame, dest: str = "dest", name: str = "rank") -> DataFrame:
    """1-based positions over all destinations, right after a per-partition sort of what :func:`send` dealt.

    The position inside a partition comes from the row ids Spark gives in
    order; the rows before it from one count per destination, which is all
    that reaches the driver. There is no window over the data.
    """
    before = offsets([(r[dest], r["n"]) for r in counts.collect()])
    spark = ordered.sparkSession
    table = spark.createDataFrame(list(before.items()) or [(0, 0)], "_dest_of int, _rows_before bigint")
    local = ordered.withColumn("_at", F.monotonically_increasing_id().bitwiseAND((1 << 33) - 1))
    return local.join(F.broadcast(table), F.col(dest) == F.col("_dest_of")).withColumn(name, F.col("_rows_before") + F.col("_at") + 1).drop("_at", "_dest_of", "_rows_before")


def rebalance_input(df: DataFrame, slots: int) -> DataFrame:
    """Spreads rows that stand in fewer input partitions than there are slots."""
    return df.repartition(slots)


def balance_report(df: DataFrame, dest: str = "dest") -> DataFrame:
    """Records per destination, and each against the mean over all that have some; the greatest is the sort's balance."""
    counts = dest_counts(df, dest)
    mean = counts.agg(F.avg("n").alias("mean"))  # one row
    return counts.crossJoin(F.broadcast(mean)).select(dest, "n", F.round(F.col("n") / F.col("mean"), 6).alias("of_mean"))


def imbalance(df: DataFrame, p_count: int, dest: str = "dest") -> float:
    row = dest_counts(df, dest).agg(F.max("n").alias("m"), F.sum("n").alias("s")).first()
    return (row["m"] or 0) * p_count / row["s"] if row["s"] else 1.0


def exchange_schedule(spark: SparkSession, p_count: int) -> DataFrame:
    """The rotation: in iteration i each source serves the destination i places on."""
    grid = spark.range(p_count).select(F.explode(F.sequence(F.lit(0), F.lit(p_count - 1))).alias("iteration"), F.col("id").alias("src"))
    grid = grid.withColumn("iteration", F.col("iteration").cast("bigint"))
    return grid.withColumn("dst", (F.col("src") + F.col("iteration")) % p_count)


def traffic_matrix(df: DataFrame, src: Column, dst: Column) -> DataFrame:
    """Records and bytes from each source slice to each destination."""
    return df.select(src.cast("int").alias("src"), dst.cast("int").alias("dst")).groupBy("src", "dst").agg(F.count("*").alias("records")).withColumn("bytes", F.col("records") * RECORD_BYTES)


def flush_counts(traffic: DataFrame, buffer_bytes: int = SEND_BUFFER_BYTES) -> DataFrame:
    """Messages when whole records fill buffers of the given size, the last one partly."""
    return traffic.select("src", "dst", "records", F.ceil(F.col("records") / (buffer_bytes // RECORD_BYTES)).cast("bigint").alias("messages"))


def expansion_factor(traffic: DataFrame, p_count: int) -> DataFrame:
    """How much larger than an even share a send buffer must be, for each source and at most."""
    per = traffic.groupBy("src").agg(F.sum("records").alias("n"), F.max("records").alias("m"))
    return per.select("src", "n", F.round(F.col("m") * p_count / F.col("n"), 6).alias("factor"))


def buffer_memory(spark: SparkSession, p_count: int, n_local: int, factor: float) -> DataFrame:
    """Peak staging bytes of a node with ``n_local`` records under each way of overlapping."""
    local = n_local * RECORD_BYTES
    rows = [
        ("synchronous_naive", 2 * local),
        ("synchronous", round((p_count + 1) * factor * local / p_count)),
        ("interleaved", local + p_count * SEND_BUFFER_BYTES),
        ("threaded", local + 2 * p_count * SEND_BUFFER_BYTES),
    ]
    return spark.createDataFrame(rows, "mode string, bytes bigint")
