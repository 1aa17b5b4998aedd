"""One-pass sorts: read, send, sort, write, with selectable overlap."""

from __future__ import annotations

from pyspark import StorageLevel
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from spillway.functions import keys
from spillway.operators.exchange import dest_counts, global_rank, send
from spillway.operators.kernels import sort_kernel
from spillway.operators.merge import prefetched
from spillway.plans.stripes import StripeLayout, read_striped, write_striped
from spillway.sources.store import fresh, held

#: Batches that the threaded sort reads ahead of what it sends.
BUFFER_SETS = 2
VECTORISED = "spark.sql.parquet.enableVectorizedReader"


def addressed(df: DataFrame, p_count: int, b: int = 4) -> DataFrame:
    """``df`` (key, p56) with destination, bucket and partial key; all native, so they fuse with the scan."""
    if p_count & (p_count - 1) == 0:
        dest, bucket, prefix = keys.two_level_address("p56", p_count, b)
    else:  # buckets don't nest in destinations that aren't powers of two; order by the top bits stays right
        dest, bucket, prefix = keys.bit_destination("p56", p_count), keys.bit_bucket("p56", b), keys.key_prefix("p56", b)
    return df.withColumns({"dest": dest, "bucket": bucket, "prefix32": prefix})


def one_pass_local(df: DataFrame, ties: tuple[str, ...], *, kernel: str = "bucket", b: int = 4, overlap: str = "distribute") -> DataFrame:
    """All rows in one partition: the building block for tests and small tables.

    ``distribute`` addresses rows while they are read, ``none`` puts each step's result down first.
    """
    return one_pass_parallel(df, ties, 1, kernel=kernel, b=b, mode="synchronous" if overlap == "none" else "interleaved")


def one_pass_parallel(df: DataFrame, ties: tuple[str, ...], p_count: int, *, b: int = 4, mode: str = "interleaved", kernel: str = "prefix", layout: StripeLayout | None = None, read_members: tuple[int, ...] = (1,), ranked: bool = True) -> DataFrame:
    """``df`` (key, p56 and ties) in total order over ``p_count`` partitions, with ``rank``.

    Modes: ``interleaved`` reads, addresses and sends in one stage;
    ``synchronous`` puts each step's result down before the next begins;
    ``threaded`` reads ahead in a thread of its own, with two sets of buffers,
    while the task addresses and sends; ``hybrid`` has its input on the members
    ``read_members`` of ``layout``, writes over all and reads the result back.
    Partition i holds smaller keys than partition i + 1.
    """
    if mode == "hybrid":
        roots = fresh(df.sparkSession, "stripes")
        layout = layout or StripeLayout(1000, ((f"{roots}/slow", 2), (f"{roots}/fast", 3)))
        df = placed_on(df, StripeLayout(layout.rows, tuple((f"{layout.members[i][0]}/input", layout.members[i][1]) for i in read_members)))
    rows = addressed(df, p_count, b)
    counts = dest_counts(rows)
    if mode == "synchronous":
        rows = rows.persist(StorageLevel.DISK_ONLY)
        rows.count()
        moved = held(send(rows, p_count))
        moved.count()
        rows.unpersist()
        ordered = sort_kernel(moved, kernel, ties)
    elif mode == "threaded":
        ahead = df.mapInArrow(lambda batches: prefetched(batches, BUFFER_SETS), df.schema)
        ordered = sort_kernel(send(addressed(ahead, p_count, b), p_count), kernel, ties)
    elif mode in ("interleaved", "hybrid"):
        ordered = sort_kernel(send(rows, p_count), kernel, ties)
    else:
        raise ValueError(f"no such mode: {mode}")
    if not ranked:
        return ordered
    result = global_rank(ordered, counts)
    if mode == "hybrid":
        write_striped(result, layout)
        result = read_striped(df.sparkSession, layout)
    return result


def placed_on(df: DataFrame, layout: StripeLayout) -> DataFrame:
    """``df`` striped over the members of ``layout`` by its rows' places in the input, and read from there."""
    write_striped(df.withColumn("_place", F.monotonically_increasing_id() + 1), layout, "_place")
    return read_striped(df.sparkSession, layout).drop("_place")


def record_session(spark: SparkSession) -> SparkSession:
    """A session over the same context whose Parquet scans aren't vectorised; the other settings that plans depend on are taken over."""
    own = spark.newSession()
    for key in ("spark.sql.shuffle.partitions", "spark.sql.session.timeZone", "spark.sql.adaptive.enabled", "spark.sql.autoBroadcastJoinThreshold"):
        own.conf.set(key, spark.conf.get(key))
    own.conf.set(VECTORISED, "false")
    return own


def scan_plan(df: DataFrame, io: str) -> DataFrame:
    """The three ways of reading, by analogy: ``buffered_rows`` keeps a copy of what it reads, ``rows`` is planned by a session
    that reads Parquet record by record (:func:`record_session`), ``columnar_stream`` is the vectorised scan as it is."""
    if io == "buffered_rows":
        return held(df, StorageLevel.MEMORY_AND_DISK)
    if io == "rows" and df.sparkSession.conf.get(VECTORISED) != "false":
        raise ValueError("read the table in a record_session")
    if io in ("rows", "columnar_stream"):
        return df
    raise ValueError(f"no such scan: {io}")


def range_builtin(df: DataFrame, by: list[str], p_count: int) -> DataFrame:
    """The built-in baseline: sampled ranges, then a sort in each."""
    ordered = df.repartitionByRange(p_count, *by).sortWithinPartitions(*by).withColumn("dest", F.spark_partition_id())
    return ordered
