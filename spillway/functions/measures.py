"""Measures of sorts: bandwidth, balance, scaling, price. Column expressions unless said otherwise."""

from __future__ import annotations

import time
from collections import defaultdict
from contextlib import contextmanager

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

FIVE_YEARS = 157_680_000


def phase_bandwidth(megabytes: Column, seconds: Column) -> Column:
    """Each byte is read and written once in a phase."""
    return 2 * megabytes / seconds


def delivered_bandwidth(megabytes: Column, passes: Column, seconds: Column) -> Column:
    return 2 * passes * megabytes / seconds


def bus_load(read: Column, send: Column, receive: Column) -> Column:
    return read + send + receive


def incore_share(incore: Column, total: Column) -> Column:
    return incore / total


def scaling_efficiency(volume: Column, nodes: Column, one: Column) -> Column:
    """What P nodes sort in the time against P times what one does."""
    return volume / (nodes * one)


def cents_per_sort(price: Column, seconds: Column) -> Column:
    """The share of a system's price that its use for some seconds costs, over five years."""
    return 100 * price * seconds / FIVE_YEARS


def dollars_per_gb(price: Column, gigabytes: Column) -> Column:
    """A minute's share of the price (about a millionth per dollar) for each GB sorted in it."""
    return price / 1_000_000 / gigabytes


def system_price(parts: DataFrame, prices: DataFrame) -> DataFrame:
    return parts.join(prices, "part").groupBy("system").agg(F.sum(F.col("qty") * F.col("usd")).alias("usd"))


class PhaseTimer:
    """Wall-clock seconds by phase, on the driver."""

    def __init__(self) -> None:
        self.seconds: dict[str, float] = defaultdict(float)

    @contextmanager
    def phase(self, name: str):
        began = time.perf_counter()
        yield
        self.seconds[name] += time.perf_counter() - began

    def table(self, spark: SparkSession, megabytes: float) -> DataFrame:
        rows = [(k, v, megabytes) for k, v in self.seconds.items()] or [("none", 1.0, 0.0)]
        return spark.createDataFrame(rows, "phase string, seconds double, mb double").withColumn("mb_s", phase_bandwidth(F.col("mb"), F.col("seconds")))


def last_stage(spark: SparkSession) -> int:
    """The number of the newest stage, from which :func:`stage_metrics` may begin."""
    return max((s["stage"] for s in stage_metrics(spark)), default=-1)


def stage_metrics(spark: SparkSession, after: int = -1) -> list[dict]:
    """Tasks, seconds, records and bytes of the finished stages after one, as the driver keeps them: one row a stage."""
    sc = spark.sparkContext
    sc._jsc.sc().listenerBus().waitUntilEmpty()
    none = sc._gateway.new_array(spark._jvm.double, 0)
    stages = sc._jsc.sc().statusStore().stageList(None, False, False, none, spark._jvm.java.util.ArrayList())
    out = []
    for s in (stages.apply(i) for i in range(stages.size())):
        if s.stageId() > after and s.status().toString() == "COMPLETE":
            out.append({
                "stage": s.stageId(), "tasks": s.numTasks(), "run_s": s.executorRunTime() / 1e3, "cpu_s": s.executorCpuTime() / 1e9, "input_records": s.inputRecords(),
                "shuffle_read": s.shuffleReadBytes(), "shuffle_write": s.shuffleWriteBytes(), "output_bytes": s.outputBytes(), "spill_bytes": s.diskBytesSpilled(),
            })
    return sorted(out, key=lambda s: s["stage"])


def measured(spark: SparkSession, action) -> tuple[float, list[dict]]:
    """Seconds of ``action()`` and the figures of the stages that it ran (and of others that ran meanwhile)."""
    before, began = last_stage(spark), time.perf_counter()
    action()
    return time.perf_counter() - began, stage_metrics(spark, before)


def put(df: DataFrame) -> None:
    """Computes all rows of ``df`` and keeps none."""
    df.write.format("noop").mode("overwrite").save()


def utilisation(seconds: float, stages: list[dict], cores: int) -> dict:
    """CPU seconds against what tasks ran and against what the cores could have given, and bytes shuffled and spilled."""
    run, cpu = sum(s["run_s"] for s in stages), sum(s["cpu_s"] for s in stages)
    return {"seconds": seconds, "run_s": run, "cpu_s": cpu, "of_tasks": cpu / run if run else 0.0, "of_cores": cpu / (seconds * cores) if seconds else 0.0, "shuffle_bytes": sum(s["shuffle_write"] for s in stages), "spill_bytes": sum(s["spill_bytes"] for s in stages)}


def startup_seconds(spark: SparkSession, tasks: int) -> float:
    """What launching that many empty tasks takes."""
    began = time.perf_counter()
    spark.range(tasks, numPartitions=tasks).write.format("noop").mode("overwrite").save()
    return time.perf_counter() - began


def knee(points: list[tuple[float, float]], slack: float = 0.15) -> float:
    """The largest size whose time is still linear: within ``slack`` of the best time per unit so far."""
    best, last = float("inf"), points[0][0]
    for size, seconds in sorted(points):
        rate = seconds / size
        if rate > best * (1 + slack):
            break
        best, last = min(best, rate), size
    return last


def largest_in_time(seconds_for, limit: float, start: int, top: int, tolerance: float = 0.05) -> tuple[int, list[tuple[int, float]]]:
    """The largest input sorted within ``limit`` seconds, by doubling and then halving the gap, with the trials made."""
    trials: list[tuple[int, float]] = []

    def fits(n: int) -> bool:
        trials.append((n, seconds_for(n)))
        return trials[-1][1] <= limit

    good, n = 0, start
    while n <= top and fits(n):
        good, n = n, 2 * n
    bad = min(n, top + 1)
    while good and bad - good > tolerance * good and n <= top:
        middle = (good + bad) // 2
        if fits(middle):
            good = middle
        else:
            bad = middle
    return good, trials


def event_log_report(spark: SparkSession, path: str) -> DataFrame:
    """Per stage of an event log: tasks, run and CPU seconds, utilisation, shuffle and spill bytes."""
    metrics = "struct<`Executor Run Time`:bigint,`Executor CPU Time`:bigint,`Disk Bytes Spilled`:bigint,`Shuffle Write Metrics`:struct<`Shuffle Bytes Written`:bigint>>"
    e = spark.read.schema(f"Event string, `Stage ID` bigint, `Task Metrics` {metrics}").json(path).where("Event = 'SparkListenerTaskEnd'")
    m = F.col("Task Metrics")
    return e.groupBy(F.col("Stage ID").alias("stage")).agg(
        F.count("*").alias("tasks"),
        F.sum(m["Executor Run Time"] / 1e3).alias("run_s"),
        F.sum(m["Executor CPU Time"] / 1e9).alias("cpu_s"),
        (F.sum(m["Executor CPU Time"] / 1e9) / F.sum(m["Executor Run Time"] / 1e3)).alias("utilisation"),
        F.sum(m["Shuffle Write Metrics"]["Shuffle Bytes Written"]).alias("shuffle_bytes"),
        F.sum(m["Disk Bytes Spilled"]).alias("spill_bytes"),
    )


def tie_rate(df: DataFrame, key: str) -> DataFrame:
    """Rows whose key is not theirs alone, and the largest group of equal keys."""
    groups = df.groupBy(key).agg(F.count("*").alias("n"))
    return groups.agg(F.sum("n").alias("n_rows"), F.sum(F.when(F.col("n") > 1, F.col("n")).otherwise(0)).alias("tied"), F.max("n").alias("largest"))


