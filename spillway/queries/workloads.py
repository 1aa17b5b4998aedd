"""The experiments as sweeps: each case is a sort of part of ``lineitem``, checked by a sum over its ranks and timed by the bench."""

from __future__ import annotations

import statistics
import time

from pyspark import StorageLevel
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from spillway.functions import measures as m
from spillway.operators.exchange import global_rank, send
from spillway.operators.kernels import sort_kernel
from spillway.operators.onepass import addressed, one_pass_parallel, record_session, scan_plan
from spillway.operators.twopass import two_pass_parallel
from spillway.plans.stripes import StripeLayout, read_striped, write_striped
from spillway.queries.sorting import LINEITEM, keyed_sql, lineitem
from spillway.sources.store import clear, fresh, held, mark
from spillway.sources.tables import input_slices

QUERIES: dict = {}
ORACLE: dict[str, str] = {}
P = 8
#: Parts of the table: the three spare digits after the prefix are below this.
PARTS = {"quarter": 1_024, "half": 2_048, "whole": 4_096}
OVERLAPS = {"none": (), "read_send": ("read_send",), "read_write": ("read_write",), "all": ("read_send", "read_write")}
MODES = ("synchronous", "interleaved", "threaded", "hybrid")


def part(spark, sf_dir: str, below: int) -> DataFrame:
    return part_of(lineitem(spark, sf_dir), below)


def part_of(rows: DataFrame, below: int) -> DataFrame:
    return rows if below >= 4_096 else rows.where(F.substring("key", 15, 3) < f"{below:03x}")


def layout_of(spark, disks: int) -> StripeLayout:
    """The first half of the members slow, the other fast."""
    base = fresh(spark, "disks")
    return StripeLayout(1_000, tuple((f"{base}/disk{i}", 2 if i < disks / 2 else 3) for i in range(disks)))


def striped(spark, ordered: DataFrame, disks: int) -> DataFrame:
    layout = layout_of(spark, disks)
    write_striped(ordered.select("p56", "rank"), layout)
    return read_striped(spark, layout)


def over_disks(spark, sf_dir: str, mode: str, disks: int) -> DataFrame:
    if mode == "hybrid":
        return one_pass_parallel(lineitem(spark, sf_dir), LINEITEM, P, mode=mode, layout=layout_of(spark, disks), read_members=tuple(range(disks // 2, disks)))
    return striped(spark, one_pass_parallel(lineitem(spark, sf_dir), LINEITEM, P, mode=mode), disks)


#: Experiment -> (variants, sizes with the bound of their part, the sort of a case).
SWEEPS = {
    "interface_sweep": (("buffered_rows", "rows", "columnar_stream"), PARTS, lambda s, d, v, z: one_pass_parallel(scan_plan(part(record_session(s) if v == "rows" else s, d, PARTS[z]), v), LINEITEM, P)),
    "kernel_sweep": (("global", "prefix", "bucket", "radix", "rowswap"), PARTS, lambda s, d, v, z: one_pass_parallel(part(s, d, PARTS[z]), LINEITEM, P, kernel=v)),
    "one_node_sweep": (("2_disks", "4_disks"), PARTS, lambda s, d, v, z: striped(s, one_pass_parallel(part(s, d, PARTS[z]), LINEITEM, 1), int(v[0]))),
    "variant_sweep": (MODES, {"2_disks": 4_096, "4_disks": 4_096}, lambda s, d, v, z: over_disks(s, d, v, int(z[0]))),
    "scaleup_sweep": (("interleaved",), {"1": 512, "2": 1_024, "4": 2_048, "8": 4_096}, lambda s, d, v, z: one_pass_parallel(part(s, d, 512 * int(z)), LINEITEM, int(z))),
    "speedup_sweep": (("interleaved",), {"1": 4_096, "2": 4_096, "4": 4_096, "8": 4_096}, lambda s, d, v, z: one_pass_parallel(lineitem(s, d), LINEITEM, int(z))),
    "two_pass_nodes": (("none", "all"), {"1": 4_096, "2": 4_096, "4": 4_096, "8": 4_096}, lambda s, d, v, z: two_pass_parallel(input_slices(s, d, "lineitem", 4), LINEITEM, int(z), runs=4, overlap=frozenset(OVERLAPS[v]))),
}


def kernel_cases(spark, sf_dir: str):
    """The kernels start from the same rows in the same places, so the table is read, sent and counted once for all of a sweep's cases."""
    moved = held(send(addressed(lineitem(spark, sf_dir), P), P))
    sizes = SWEEPS["kernel_sweep"][1]
    some = [z for z in sizes if sizes[z] < 4_096]
    counted = moved.groupBy("dest").agg(F.count("*").alias("whole"), *(F.count_if(F.substring("key", 15, 3) < f"{sizes[z]:03x}").alias(z) for z in some)).collect()  # one row a destination

    def sort(spark, sf_dir, kernel: str, size: str) -> DataFrame:
        counts = spark.createDataFrame([(r["dest"], r[size]) for r in counted], "dest int, n bigint")
        return global_rank(sort_kernel(part_of(moved, sizes[size]), kernel, LINEITEM), counts)

    return sort


#: Sweeps whose cases share steps when all of them are run; the bench times each case by itself.
SHARED = {"kernel_sweep": kernel_cases}


def swept(name: str):
    variants, sizes, alone = SWEEPS[name]

    def run(spark, sf_dir):
        out = None
        sort = SHARED[name](spark, sf_dir) if name in SHARED else alone
        for v in variants:
            for z in sizes:
                told = sort(spark, sf_dir, v, z).agg(F.count("*").alias("n"), F.sum(F.col("rank") * (F.col("p56") % 997)).cast("bigint").alias("checksum"))
                told = told.select(F.lit(v).alias("variant"), F.lit(z).alias("size"), "n", "checksum")
                out = told if out is None else out.unionByName(told)
        return out

    return run


def swept_sql(name: str) -> str:
    variants, sizes, _ = SWEEPS[name]
    ranked = f"select p56, row_number() over (order by key, {', '.join(LINEITEM)}) as rank from {keyed_sql('lineitem')} where ('0x' || substring(key, 15, 3))::bigint < "
    told = {z: f"(select count(*)::bigint as n, sum(rank * (p56 % 997))::bigint as checksum from ({ranked}{below}))" for z, below in sizes.items()}
    return " union all ".join(f"select '{v}' as variant, '{z}' as size, n, checksum from {told[z]}" for v in variants for z in sizes)


for _name in SWEEPS:
    QUERIES[_name] = swept(_name)
    ORACLE[_name] = swept_sql(_name)


def timed(spark, sf_dir: str, name: str, only: list[str] | None = None, turns: int = 2) -> list[tuple[str, str, int, float]]:
    """(variant, size, records, seconds) of an experiment's cases: the median of ``turns`` after one that compiles."""
    variants, sizes, sort = SWEEPS[name]
    out = []
    for v in only or variants:
        for z in sizes:
            n, seconds = part(spark, sf_dir, sizes[z]).count(), []
            for _ in range(turns + 1):
                at, began = mark(spark), time.perf_counter()
                m.put(sort(spark, sf_dir, v, z))
                seconds.append(time.perf_counter() - began)
                clear(spark, at)
            out.append((v, z, n, statistics.median(seconds[1:])))
    return out


def incore_rows(spark, rows: DataFrame, kernels: tuple[str, ...] = ("global", "bucket", "radix")) -> list[tuple[str, float, float, float]]:
    """(kernel, seconds in memory, seconds from files to files, share) as measured: what was sent is put down once, and a copy of it without a sort is taken off."""
    moved = send(addressed(rows, P), P).persist(StorageLevel.DISK_ONLY)
    moved.count()
    least = min(m.measured(spark, lambda: m.put(moved))[0] for _ in range(2))
    out = []
    for kernel in kernels:
        sort = lambda: min(m.measured(spark, lambda: m.put(sort_kernel(moved, kernel, LINEITEM)))[0] for _ in range(2))  # noqa: B023, E731
        inside = max(0.0, sort() - least)
        total, _ = m.measured(spark, lambda: one_pass_parallel(rows, LINEITEM, P, kernel=kernel, ranked=False).write.parquet(fresh(spark, "incore")))  # noqa: B023
        out.append((kernel, inside, total, inside / total))
    moved.unpersist()
    return out


def phase_rows(spark, rows: DataFrame) -> list[tuple[str, str, float, float, float]]:
    """(mode, phase, seconds, seconds of tasks, CPU seconds). The steps of ``synchronous`` follow each other; the other modes overlap
    reading with sending and sorting with writing, which is told from their stages."""
    out = []

    def step(phase: str, df: DataFrame) -> DataFrame:
        kept = df.persist(StorageLevel.DISK_ONLY)
        seconds, stages = m.measured(spark, kept.count)
        out.append(("synchronous", phase, seconds, sum(s["run_s"] for s in stages), sum(s["cpu_s"] for s in stages)))
        return kept

    read = step("read", addressed(rows, P))
    moved = step("communicate", send(read, P))
    ordered = step("sort", sort_kernel(moved, "prefix", LINEITEM))
    path = fresh(spark, "phases")
    seconds, stages = m.measured(spark, lambda: ordered.write.parquet(path))
    out.append(("synchronous", "write", seconds, sum(s["run_s"] for s in stages), sum(s["cpu_s"] for s in stages)))
    for df in (read, moved, ordered):
        df.unpersist()
    for mode in MODES[1:3]:
        sort = one_pass_parallel(rows, LINEITEM, P, mode=mode, ranked=False)
        seconds, stages = m.measured(spark, lambda sort=sort: sort.write.parquet(fresh(spark, "phases")))
        for phase, mine in (("read_communicate", [s for s in stages if s["shuffle_write"]]), ("sort_write", [s for s in stages if s["shuffle_read"]])):
            out.append((mode, phase, seconds, sum(s["run_s"] for s in mine), sum(s["cpu_s"] for s in mine)))
    return out
