"""In-memory kernels: what happens to a partition's rows after the exchange.

``prefix``, ``global`` and ``bucket`` are native sorts: by a selective 56-bit
prefix first, by whole keys alone, and by buckets of partial keys. ``radix`` sorts (partial key, row
number) pairs of one bucket at a time in numpy: two stable counting passes of
11 bits, lowest digit first, then a clean-up of rows that agree in all bits
sorted by. ``rowswap`` moves whole rows at each step and is there to be
compared with. Every kernel gives the same total order.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

DIGIT_BITS, PASSES = 11, 2


def sort_kernel(df: DataFrame, kernel: str, ties: tuple[str, ...], *, digit: int = DIGIT_BITS, passes: int = PASSES, overlap_write: bool = True) -> DataFrame:
    """Each partition of ``df`` (p56, key, bucket, prefix32 and ties) in order of key and ties.

    With ``overlap_write`` the radix and row-swapping kernels hand on each
    bucket as soon as it is sorted, so it is written while the next is sorted;
    without it a partition's buckets are all sorted first.
    """
    if kernel == "prefix":
        return df.sortWithinPartitions("p56", "key", *ties)
    if kernel == "global":
        return df.sortWithinPartitions("key", *ties)
    if kernel == "bucket":
        return df.sortWithinPartitions("bucket", "prefix32", "key", *ties)
    if kernel == "radix":
        return df.sortWithinPartitions("bucket").mapInArrow(bucket_stream(lambda t: radix_order(t, ties, digit, passes), overlap_write), df.schema)
    if kernel == "rowswap":
        return df.sortWithinPartitions("bucket").mapInArrow(bucket_stream(lambda t: swapped(t, ties), overlap_write), df.schema)
    raise ValueError(f"no such kernel: {kernel}")


def bucket_stream(order, overlap: bool = True):
    """Runs ``order`` on one bucket at a time; an unfinished bucket is carried over to the next batch. Without ``overlap`` nothing is handed on before all are done."""

    def streamed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        open_: list[pa.Table] = []
        for batch in batches:
            table = pa.Table.from_batches([batch])
            if not len(table):
                continue
            bucket = table.column("bucket").to_numpy()
            edges = [0, *(np.flatnonzero(np.diff(bucket)) + 1).tolist(), len(bucket)]
            for a, b in zip(edges[:-1], edges[1:], strict=True):
                if open_ and open_[-1].column("bucket")[0].as_py() != bucket[a]:
                    yield from order(pa.concat_tables(open_)).to_batches()
                    open_ = []
                open_.append(table.slice(a, b - a))
        if open_:
            yield from order(pa.concat_tables(open_)).to_batches()

    def at_once(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        yield from list(streamed(batches))

    return streamed if overlap else at_once


def counting_pass(digit: np.ndarray, size: int) -> np.ndarray:
    """Each row's place in a stable counting sort: its digit's starting rank plus the equal digits before it."""
    start = np.concatenate(([0], np.cumsum(np.bincount(digit, minlength=size))[:-1]))
    grouped = np.argsort(digit.astype(np.uint16), kind="stable")  # numpy's own radix sort, for the counts within a digit
    rank = np.empty(len(digit), np.int64)
    equal_before = np.arange(len(digit)) - start[digit[grouped]]
    rank[grouped] = start[digit[grouped]] + equal_before
    return rank


def tie_groups(sorted_bits: np.ndarray) -> list[tuple[int, int]]:
    """Ranges of more than one row with equal bits."""
    edges = np.concatenate(([0], np.flatnonzero(np.diff(sorted_bits)) + 1, [len(sorted_bits)]))
    return [(a, b) for a, b in zip(edges[:-1].tolist(), edges[1:].tolist(), strict=True) if b - a > 1]


def radix_order(table: pa.Table, ties: tuple[str, ...], digit: int, passes: int) -> pa.Table:
    table = table.combine_chunks()
    prefix = table.column("prefix32").to_numpy()
    bits = prefix >> (32 - digit * passes)
    order = np.arange(len(bits))
    for k in range(passes):
        now = (bits[order] >> (digit * k)) & ((1 << digit) - 1)
        moved = np.empty_like(order)
        moved[counting_pass(now, 1 << digit)] = order
        order = moved
    return table.take(pa.array(cleaned_up(table, order, bits[order], ties)))


def cleaned_up(table: pa.Table, order: np.ndarray, sorted_bits: np.ndarray, ties: tuple[str, ...]) -> np.ndarray:
    """``order`` with the rows that agree in the bits sorted by in full order: all groups at once, as keys follow their top bits."""
    same = sorted_bits[1:] == sorted_bits[:-1]
    tied = np.flatnonzero(np.concatenate((same, [False])) | np.concatenate(([False], same)))
    if len(tied):
        rows = table.select(["key", *ties]).take(pa.array(order[tied]))
        order[tied] = order[tied][full_order(rows, ties)]
    return order


def full_order(table: pa.Table, ties: tuple[str, ...]) -> np.ndarray:
    by = [("key", "ascending"), *((t, "ascending") for t in ties)]
    return pc.sort_indices(table, sort_keys=by, null_placement="at_start").to_numpy()


def swapped(table: pa.Table, ties: tuple[str, ...], width: int = 64) -> pa.Table:
    """A merge sort that copies whole rows at every level; all pairs of a level are merged in one step."""
    table = table.combine_chunks()
    p56, n = table.column("p56").to_numpy(), len(table)
    while True:
        blocks = np.full(-(-n // width) * width, np.iinfo(np.int64).max)  # the last block is filled up with what stays behind
        blocks[:n] = p56
        within = np.argsort(blocks.reshape(-1, width), axis=1, kind="stable")  # finds the two sorted halves of a block and merges them
        order = (within + np.arange(0, len(blocks), width)[:, None]).ravel()[:n]
        table, p56 = table.take(pa.array(order)), p56[order]
        if width >= n:
            return table.take(pa.array(cleaned_up(table, np.arange(n), p56, ties)))
        width *= 2


def digit_histogram(df: DataFrame, pass_no: int, *, digit: int = DIGIT_BITS, passes: int = PASSES) -> DataFrame:
    """Rows per bucket and digit of a pass (0 is the lowest)."""
    return df.select("bucket", digit_of(pass_no, digit, passes).alias("digit")).groupBy("bucket", "digit").agg(F.count("*").alias("n"))


def digit_of(pass_no: int, digit: int = DIGIT_BITS, passes: int = PASSES):
    return F.shiftright(F.col("prefix32"), 32 - digit * passes + digit * pass_no).bitwiseAND((1 << digit) - 1)


def digit_ranks(hist: DataFrame) -> DataFrame:
    """Where each digit's rows begin in their bucket."""
    before = Window.partitionBy("bucket").orderBy("digit").rowsBetween(Window.unboundedPreceding, -1)
    return hist.withColumn("start", F.coalesce(F.sum("n").over(before), F.lit(0)))


def permute_by_digit(df: DataFrame, position: str, pass_no: int, name: str) -> DataFrame:
    """Each row's place in its bucket after a pass, stable in ``position``: digit start plus the number of equal digits before it."""
    d = df.withColumn("_d", digit_of(pass_no))
    starts = digit_ranks(digit_histogram(df, pass_no)).select(F.col("bucket").alias("_b"), F.col("digit").alias("_e"), "start")
    within = F.row_number().over(Window.partitionBy("bucket", "_d").orderBy(position))
    placed = d.join(starts, (F.col("bucket") == F.col("_b")) & (F.col("_d") == F.col("_e")))
    return placed.withColumn(name, (F.col("start") + within - 1).cast("bigint")).drop("_d", "_b", "_e", "start")


def tied_rows(df: DataFrame) -> DataFrame:
    """Groups of more than one row that agree in bucket and in the 22 bits sorted by: what the clean-up has to order."""
    bits = F.shiftright(F.col("prefix32"), 32 - DIGIT_BITS * PASSES)
    return df.select("bucket", bits.alias("bits")).groupBy("bucket", "bits").agg(F.count("*").alias("n")).where("n > 1")


def gather_records(ranked_keys: DataFrame, source: DataFrame, on: str) -> DataFrame:
    """Late materialisation: records fetched by pointer after only keys were sorted."""
    return ranked_keys.join(source, on)
