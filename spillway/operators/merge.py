"""Merging sorted runs: one task per destination reads its run files, without moving rows between tasks.

The frontier merge keeps two halves of a batch of each run. The frontier is the least
of the last buffered rows among runs that have more to read; everything up to
it is emitted in one vectorised step, then all runs are refilled. So
memory is bounded by runs x batches x bytes in a batch; above a stated memory
runs are merged in levels, as few as it allows and none wider than they need. Rows are compared by key and all tie-break columns. Files are opened by URI through pyarrow; for stores it
can't open, the ``resort`` kernel merges with Spark's own readers.
"""

from __future__ import annotations

import heapq
import queue
import threading
from bisect import bisect_left, bisect_right
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import pyarrow.parquet as pq
from pyarrow import fs
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from spillway.operators.exchange import global_rank, send
from spillway.operators.runs import manifest as listed
from spillway.plans.budget import CHUNK_BYTES, least_fan_in
from spillway.sources.store import fresh

#: Rows that the heap emits at once.
EMIT_ROWS = 8_192


def batches_of(path: str, chunk_bytes: int) -> Iterator[pa.RecordBatch]:
    """The file's rows in batches of about ``chunk_bytes``, by the width that its footer tells."""
    where, name = fs.FileSystem.from_uri(path)
    with where.open_input_file(name) as f:
        file = pq.ParquetFile(f)
        size = sum(file.metadata.row_group(i).total_byte_size for i in range(file.metadata.num_row_groups))
        yield from file.iter_batches(batch_size=max(1, chunk_bytes * max(1, file.metadata.num_rows) // max(1, size)), use_threads=False)


def prefetched(batches: Iterator[pa.RecordBatch], depth: int) -> Iterator[pa.RecordBatch]:
    """The same batches, read ahead by a thread into a bounded queue."""
    ahead: queue.Queue = queue.Queue(depth)

    def read() -> None:
        try:
            for b in batches:
                ahead.put(b)
            ahead.put(None)
        except BaseException as e:  # handed to the merging thread
            ahead.put(e)

    threading.Thread(target=read, daemon=True).start()
    while (b := ahead.get()) is not None:
        if isinstance(b, BaseException):
            raise b
        yield b


class Run:
    """One run's unread batches and the rows of it that are buffered: two batches at most.

    Rows are found by the first order column; the others are looked at only where that one is equal.
    """

    def __init__(self, source: Iterator[pa.RecordBatch], by: list[str]):
        self.source, self.by = source, by
        self.batches: list[pa.RecordBatch] = []
        self.firsts: list[list] = []
        self.at, self.more, self.last = 0, True, None

    def refill(self) -> None:
        while self.more and len(self.batches) < 2:
            new = next((b for b in self.source if b.num_rows), None)
            if new is None:
                self.more = False
            else:
                self.batches.append(new)
                self.firsts.append(new.column(self.by[0]).to_pylist())
                self.last = key_at(new, self.by, new.num_rows - 1)

    def take_to(self, frontier: tuple | None) -> list[pa.RecordBatch]:
        """Removes and returns the buffered rows at or below the frontier (None: all)."""
        out = []
        while self.batches:
            batch, n = self.batches[0], self.batches[0].num_rows
            to = n if frontier is None else self.rows_to(frontier)
            if to > self.at:
                out.append(batch.slice(self.at, to - self.at))
            self.at = to
            if to < n:
                break
            del self.batches[0], self.firsts[0]
            self.at = 0
        return out

    def rows_to(self, frontier: tuple) -> int:
        """How many rows of the first buffered batch are at or below the frontier."""
        batch, first = self.batches[0], self.firsts[0]
        nulls = batch.column(self.by[0]).null_count  # they stand before all others
        has_value, value = frontier[0]
        if has_value:
            low = bisect_left(first, value, max(self.at, nulls))
            high = bisect_right(first, value, low)
        else:
            low, high = min(self.at, nulls), nulls
        while low < high:
            middle = (low + high) // 2
            if key_at(batch, self.by, middle) <= frontier:
                low = middle + 1
            else:
                high = middle
        return max(low, self.at)


def key_at(batch: pa.RecordBatch, by: list[str], i: int) -> tuple:
    row = (batch.column(c)[i].as_py() for c in by)
    return tuple((v is not None, v) for v in row)


def ordered(rows: pa.RecordBatch, by: list[str]) -> pa.RecordBatch:
    """By the first column; by all of them if that one has equal values."""
    if len(by) > 1:
        out = rows.take(pc.array_sort_indices(rows.column(by[0]), null_placement="at_start"))
        first = out.column(by[0])
        if first.null_count < 2 and not pc.any(pc.equal(first[1:], first[:-1])).as_py():
            return out
    return rows.take(pc.sort_indices(rows, sort_keys=[(c, "ascending") for c in by], null_placement="at_start"))


def frontier_merge(sources: list[Iterator[pa.RecordBatch]], by: list[str]) -> Iterator[pa.Table]:
    """Tables in order that hold all rows of the sorted sources. Every run is read ahead to two batches, so a step emits about one of each."""
    runs = [Run(s, by) for s in sources]
    while runs:
        for r in runs:
            r.refill()
        frontier = min((r.last for r in runs if r.more), default=None)
        if parts := [b for r in runs for b in r.take_to(frontier)]:
            yield pa.Table.from_batches([ordered(pa.concat_batches(parts), by)])
        runs = [r for r in runs if r.more or r.batches]


class Head:
    """A run's batch and the row of it that stands in the heap; heads with equal first columns are told apart by the others."""

    def __init__(self, source: Iterator[pa.RecordBatch], by: list[str], number: int):
        self.source, self.by, self.number = source, by, number
        self.batch, self.first, self.at, self.begin = None, [], 0, 0

    def refill(self) -> bool:
        self.batch = next((b for b in self.source if b.num_rows), None)
        self.first = self.batch.column(self.by[0]).to_pylist() if self.batch is not None else []
        self.at = self.begin = 0
        return self.batch is not None

    def entry(self) -> tuple:
        v = self.first[self.at]
        return v is not None, v, self

    def __lt__(self, other: Head) -> bool:
        mine, others = key_at(self.batch, self.by[1:], self.at), key_at(other.batch, self.by[1:], other.at)
        return (mine, self.number) < (others, other.number)

    def passed(self) -> pa.RecordBatch:
        """The rows that have left the heap since the last time."""
        out, self.begin = self.batch.slice(self.begin, self.at - self.begin), self.at
        return out


def heap_merge(sources: list[Iterator[pa.RecordBatch]], by: list[str]) -> Iterator[pa.Table]:
    """The same, one record at a time from a heap of run heads. The heap tells the run of each record; the records are gathered when a batch ends."""
    heads = [Head(s, by, i) for i, s in enumerate(sources)]
    heap = [h.entry() for h in heads if h.refill()]
    heapq.heapify(heap)
    while heap:
        taken: list[int] = []
        while True:
            head = heap[0][2]
            taken.append(head.number)
            head.at += 1
            if head.at == len(head.first):
                break
            v = head.first[head.at]
            heapq.heapreplace(heap, (v is not None, v, head))
            if len(taken) == EMIT_ROWS:
                break
        place = np.empty(len(taken), np.int64)
        place[np.argsort(taken, kind="stable")] = np.arange(len(taken))  # a run's records stand in a row, in the order they were taken
        yield pa.Table.from_batches([pa.concat_batches([h.passed() for h in heads if h.batch is not None]).take(pa.array(place))])
        if head.at == len(head.first):
            if head.refill():
                heapq.heapreplace(heap, head.entry())
            else:
                heapq.heappop(heap)


def merged_rows(manifest: DataFrame, schema, by: list[str], slots: int, slot, *, kernel: str, b_m: int, chunk_bytes: int) -> DataFrame:
    """Each slot's runs merged in its own partition; columns of ``schema`` and ``_pos``, the 0-based place in the slot."""
    work = manifest.select(slot.cast("int").alias("slot"), F.struct("run_id", "path").alias("f")).groupBy("slot").agg(F.array_sort(F.collect_list("f")).alias("files"))
    names = [f.name for f in schema.fields]

    def merge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for files in batch.column("files"):
                halves = 1 if kernel == "heap" else 2  # the frontier holds two
                sources = [batches_of(f["path"], max(1, chunk_bytes // halves)) for f in files.as_py()]
                if b_m > 1:
                    sources = [prefetched(s, halves * (b_m - 1)) for s in sources]
                at = 0
                for table in (heap_merge if kernel == "heap" else frontier_merge)(sources, by):
                    table = table.select(names).append_column("_pos", pa.array(range(at, at + len(table)), pa.int64()))
                    at += len(table)
                    yield from table.to_batches()

    return send(work, slots, "slot").select("files").mapInArrow(merge, ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in schema.fields) + ", _pos bigint")


def merge_runs(manifest: DataFrame, ties: tuple[str, ...], p_count: int, *, kernel: str = "frontier", b_m: int = 1, chunk_bytes: int = CHUNK_BYTES, by: tuple[str, ...] | None = None, memory: int | None = None) -> DataFrame:
    """All runs of the manifest in total order with ``rank``; its partitions are the destinations.

    The order is key and ties, or the columns ``by``. With ``memory`` bytes a
    task a merge that needs more (runs x ``b_m`` x ``chunk_bytes``) is made in
    levels. The ``resort`` kernel leaves order and memory to Spark's own sort.
    """
    order = list(by or ("key", *ties))
    if memory and kernel != "resort":
        fan_in = max(2, (memory - 1) // (chunk_bytes * b_m))
        if manifest.agg(F.count_distinct("run_id")).first()[0] > fan_in:
            return merge_cascade(manifest, ties, p_count, fan_in, chunk_bytes=chunk_bytes, by=by, memory=memory)
    spark = manifest.sparkSession
    paths = [r["path"] for r in manifest.select("path").collect()]  # one per run and destination, never rows
    schema = spark.read.parquet(paths[0]).schema if paths else None
    counts = manifest.groupBy("dest").agg(F.sum("n").alias("n"))
    if schema is None:
        raise ValueError("the manifest lists no files")
    if kernel == "resort":
        rows = spark.read.parquet(*paths)
        return global_rank(send(rows, p_count).sortWithinPartitions(*(["p56"] if by is None else []), *order), counts)
    rows = merged_rows(manifest, schema, order, p_count, F.col("dest"), kernel=kernel, b_m=b_m, chunk_bytes=chunk_bytes)
    before, total = [], 0
    for r in sorted(counts.collect(), key=lambda r: r["dest"]):
        before.append((r["dest"], total))
        total += r["n"]
    table = spark.createDataFrame(before, "_dest_of int, _rows_before bigint")
    return rows.join(F.broadcast(table), F.col("dest") == F.col("_dest_of")).withColumn("rank", F.col("_rows_before") + F.col("_pos") + 1).drop("_pos", "_dest_of", "_rows_before")


def merge_cascade(manifest: DataFrame, ties: tuple[str, ...], p_count: int, fan_in: int, *, chunk_bytes: int = CHUNK_BYTES, by: tuple[str, ...] | None = None, memory: int | None = None) -> DataFrame:
    """Merges at most ``fan_in`` runs at a time into longer runs until one merge can take them all.

    All levels merge about as many runs, so that none has but a few wide
    tasks; what a narrower merge leaves of ``memory`` goes into its batches.
    """
    spark = manifest.sparkSession
    runs = manifest.agg(F.max("run_id")).first()[0] + 1
    fan_in = least_fan_in(runs, fan_in)
    if memory:
        chunk_bytes = max(chunk_bytes, min(CHUNK_BYTES, (memory - 1) // fan_in))
    while runs > fan_in:
        groups = -(-runs // fan_in)
        path = fresh(spark, "cascade")
        schema = spark.read.parquet(manifest.first()["path"]).schema
        slot = F.floor(F.col("run_id") / fan_in) * p_count + F.col("dest")
        order = list(by or ("key", *ties))
        merged_rows(manifest, schema, order, groups * p_count, slot, kernel="frontier", b_m=1, chunk_bytes=chunk_bytes).drop("_pos").write.parquet(f"{path}/wave=0")
        manifest, runs = listed(spark, path, p_count, groups, order[0]), groups
    return merge_runs(manifest, ties, p_count, chunk_bytes=chunk_bytes, by=by)
