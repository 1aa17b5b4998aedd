"""Two-pass sorts: sorted runs first, then a merge that is local to each destination."""

from __future__ import annotations

from pyspark.sql import DataFrame

from spillway.operators import exchange, splitters
from spillway.operators.merge import merge_runs
from spillway.operators.onepass import addressed
from spillway.operators.runs import create_runs, slice_by_hash
from spillway.plans.budget import CHUNK_BYTES
from spillway.sources.store import fresh


def sliced(df: DataFrame, runs: int) -> DataFrame:
    """``df`` with a run number for each row, unless it has one."""
    return df if "run_id" in df.columns else df.withColumn("run_id", slice_by_hash(["key"], runs))


def two_pass_parallel(df: DataFrame | list[DataFrame], ties: tuple[str, ...], p_count: int, *, runs: int, overlap: frozenset[str] = frozenset(), b: int = 4, kernel: str = "prefix", merge: str = "frontier", b_m: int = 1, b_c: int = 1, chunk_bytes: int = CHUNK_BYTES, memory: int | None = None) -> DataFrame:
    """``df`` (key, p56, ties), or slices of the input that can be read apart, in total order with ``rank``.

    Each record is read once to make runs and crosses the network once; the
    merge moves only file names. ``read_send`` in ``overlap`` keeps reading,
    sending, sorting and writing of a slice in one job; without it what was
    sent is put down first. ``read_write`` (or ``b_c`` buffers) has several
    slices in the making at the same time. With ``memory`` the merge is made
    in levels where one merge would need more.
    """
    slices = [addressed(s, p_count, b) for s in ([df] if isinstance(df, DataFrame) else df)]
    path = fresh(slices[0].sparkSession, "runs")
    at_once = max(b_c, 2 if "read_write" in overlap else 1)
    listed = create_runs(slices, ties, p_count, runs, path, at_once=at_once, kernel=kernel, pipelined="read_send" in overlap)
    return merge_runs(listed, ties, p_count, kernel=merge, b_m=b_m, chunk_bytes=chunk_bytes, memory=memory)


def two_pass_local(df: DataFrame | list[DataFrame], ties: tuple[str, ...], *, runs: int, create: str = "pipelined", merge: str = "pipelined") -> DataFrame:
    """The same on one destination; each phase ``pipelined`` or ``synchronous``."""
    overlap = frozenset({"read_send", "read_write"}) if create == "pipelined" else frozenset()
    return two_pass_parallel(df, ties, 1, runs=runs, overlap=overlap, b_m=2 if merge == "pipelined" else 1)


#: Types whose order Python's comparisons don't share (NaN, structs); their runs are merged by Spark's own sort.
RESORTED = ("double", "float", "struct", "array")


def two_pass_typed(df: DataFrame | list[DataFrame], by: tuple[str, ...], p_count: int, *, runs: int, b_m: int = 1, chunk_bytes: int = CHUNK_BYTES, memory: int | None = None, sample: DataFrame | None = None) -> DataFrame:
    """Slices with any orderable columns ``by``, which make the order total: sampled splitters deal destinations, then runs and a merge as above."""
    slices = [df] if isinstance(df, DataFrame) else df
    whole = sample
    for s in slices if sample is None else ():
        whole = s.select(*by) if whole is None else whole.unionByName(s.select(*by))
    cuts = splitters.sample_splitters(whole, list(by), p_count)
    placed = [splitters.range_destination(s, list(by), cuts) for s in slices]
    listed = create_runs(placed, (), p_count, runs, fresh(slices[0].sparkSession, "runs"), by=by)
    kernel = "resort" if any(slices[0].schema[c].dataType.simpleString().startswith(RESORTED) for c in by) else "frontier"
    return merge_runs(listed, (), p_count, kernel=kernel, b_m=b_m, chunk_bytes=chunk_bytes, by=by, memory=memory)


def one_exchange(df: DataFrame, by: tuple[str, ...], p_count: int) -> DataFrame:
    """The one-pass sample sort: splitters, one exchange, local sorts, ranks."""
    placed, counts = splitters.balanced_destination(df, list(by), p_count)
    return exchange.global_rank(exchange.send(placed, p_count).sortWithinPartitions(*by), counts)
