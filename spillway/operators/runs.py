"""Sorted runs in the shared store, and the manifest that lists them.

Runs are made from slices of the input, each read once: a slice is sent to
(run, destination) slots in one exchange and sorted there, and each slot is one
immutable file. Run numbers and destinations are in the file's place and name
and its figures in its footer, so the manifest can always be read again from
the store without a look at the rows.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from concurrent.futures import ThreadPoolExecutor

import pyarrow as pa
import pyarrow.parquet as pq
from pyarrow import fs
from pyspark import StorageLevel, inheritable_thread_target
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from spillway.operators.exchange import send
from spillway.operators.kernels import sort_kernel


def slice_by_rank(position: Column, n: int, runs: int) -> Column:
    """Contiguous slices of a dense 0-based position."""
    return F.floor(position * runs / n).cast("int")


def slice_by_hash(columns: list[str], runs: int) -> Column:
    """Even slices by a hash of the rows' order columns, for inputs without a dense position."""
    return F.pmod(F.xxhash64(*columns), F.lit(runs)).cast("int")


def input_slices(files: list[tuple[str, int]], n: int) -> list[list[str]]:
    """At most ``n`` groups of files (path, bytes) in a row, with about equal bytes: slices that can be read apart, each file once."""
    total, at, out = sum(b for _, b in files), 0, []
    for path, size in files:
        group = min(n - 1, at * n // total) if total else 0
        while len(out) <= group:
            out.append([])
        out[group].append(path)
        at += size
    return [g for g in out if g]


def create_runs(slices: DataFrame | list[DataFrame], ties: tuple[str, ...], p_count: int, runs: int, path: str, *, at_once: int = 1, kernel: str = "prefix", pipelined: bool = True, by: tuple[str, ...] | None = None) -> DataFrame:
    """Writes about ``runs`` runs of the slices (dest, order columns and what else they have) and returns the manifest.

    Each slice gives its share of the runs; rows are dealt to them by
    ``run_id`` (0 up, within the slice) or, without that column, by a hash.
    ``at_once`` slices are in the making at the same time. Without
    ``pipelined`` a slice's sent rows are put down before they are sorted. The order is that of a kernel (key
    and ties) or of the columns ``by``.
    """
    slices = [slices] if isinstance(slices, DataFrame) else slices
    spark, each = slices[0].sparkSession, -(-runs // len(slices))
    order = by or ("key", *ties)

    def make(number: int) -> None:
        rows = slices[number]
        rows = rows if "run_id" in rows.columns else rows.withColumn("run_id", slice_by_hash(list(order), each))
        columns = [c for c in rows.columns if c != "run_id"]
        moved = send(rows.withColumn("slot", (F.col("run_id") * p_count + F.col("dest")).cast("int")), each * p_count, "slot")

        if not pipelined:
            moved = moved.persist(StorageLevel.DISK_ONLY)
            moved.count()
        ordered = sort_kernel(moved, kernel, ties) if by is None else moved.sortWithinPartitions(*by)
        ordered.select(*columns).write.mode("overwrite").parquet(f"{path}/wave={number}")
        if not pipelined:
            moved.unpersist()

    if at_once > 1 and len(slices) > 1:
        with ThreadPoolExecutor(at_once) as pool:
            for done in [pool.submit(inheritable_thread_target(spark)(make), i) for i in range(len(slices))]:
                done.result()
    else:
        for i in range(len(slices)):
            make(i)
    return manifest(spark, path, p_count, each, order[0])


MANIFEST = "run_id int, dest int, path string, n bigint, bytes bigint, min_key string, max_key string"


def manifest(spark: SparkSession, path: str, p_count: int, each: int = 1, key: str = "key") -> DataFrame:
    """``MANIFEST``, one row per file with rows, from the files' names and footers; ``each`` runs to a wave.

    Bounds are of the first order column as text, null where the footer has none.
    """

    def told(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        schema = pa.schema([("run_id", pa.int32()), ("dest", pa.int32()), ("path", pa.string()), ("n", pa.int64()), ("bytes", pa.int64()), ("min_key", pa.string()), ("max_key", pa.string())])
        for batch in batches:
            rows = [f for p in batch.column(0).to_pylist() if (f := footer(p, p_count, each, key))]
            yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], f.type) for i, f in enumerate(schema)], schema=schema)

    listed = spark.read.format("binaryFile").option("recursiveFileLookup", "true").option("pathGlobFilter", "*.parquet").load(path).select("path")
    rows = listed.repartition(max(1, min(200, spark.sparkContext.defaultParallelism))).mapInArrow(told, MANIFEST).collect()  # one per file, read once
    return spark.createDataFrame(rows, MANIFEST)


def footer(path: str, p_count: int, each: int, key: str) -> tuple | None:
    """A manifest row, or None for a file without rows."""
    where, name = fs.FileSystem.from_uri(path)
    with where.open_input_file(name) as f:
        meta = pq.ParquetFile(f).metadata
        if not meta.num_rows:
            return None
        slot, wave = int(re.search(r"part-(\d+)-", path)[1]), int(re.search(r"/wave=(\d+)/", path)[1])
        groups = [meta.row_group(i) for i in range(meta.num_row_groups)]
        at = next((i for i in range(meta.num_columns) if groups[0].column(i).path_in_schema == key), None)
        stats = [g.column(at).statistics for g in groups] if at is not None else []
        bounds = [(s.min, s.max) for s in stats if s and s.has_min_max]
        whole = len(bounds) == len(groups)
        low, high = (str(min(b[0] for b in bounds)), str(max(b[1] for b in bounds))) if whole else (None, None)
        return wave * each + slot // p_count, slot % p_count, path, meta.num_rows, sum(g.total_byte_size for g in groups), low, high


def run_summary(rows: DataFrame) -> DataFrame:
    """(run_id, n, min_key, max_key) of slices, before they are written."""
    return rows.groupBy("run_id").agg(F.count("*").alias("n"), F.min("key").alias("min_key"), F.max("key").alias("max_key"))
