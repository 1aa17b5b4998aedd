"""How much memory a sort may use, and what follows from it: passes, runs, fan-in."""

from __future__ import annotations

import math
from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import SparkSession

MB = 1 << 20
#: The share of an estimate that is used, what scans through mapped files take, and the CPU share that means "fits".
SAFETY, MAPPED_RESERVE, FITS = 0.95, 0.10, 0.85
#: Runs beyond which a merge was seen to slow down; measure it anew on other machines.
MAX_RUNS = 17
CHUNK_BYTES, RECORD_BYTES = 512 * 1024, 100


@dataclass(frozen=True)
class Step:
    step: int
    size: int
    cpu: float
    fits: bool


def estimate_budget(probe: Callable[[int], float], lo: int = MB, hi: int = 1 << 40, threshold: float = FITS, tolerance: int = MB, mode: str = "anonymous") -> tuple[int, list[Step]]:
    """The largest size that ``probe`` finds to fit, within ``tolerance``, and the search's trace.

    ``probe(bytes)`` fills and touches a buffer and returns CPU utilisation;
    swapping shows as a low one. The size doubles until it doesn't fit, then
    the gap is halved. In ``mapped`` mode the reserve for mapped scans is taken off.
    """
    trace: list[Step] = []

    def fits(size: int) -> bool:
        cpu = probe(size)
        trace.append(Step(len(trace) + 1, size, cpu, cpu >= threshold))
        return trace[-1].fits

    good, bad = 0, None
    size = lo
    while bad is None and size <= hi:
        if fits(size):
            good, size = size, size * 2
        else:
            bad = size
    while bad is not None and bad - good > tolerance:
        middle = (good + bad) // 2
        if fits(middle):
            good = middle
        else:
            bad = middle
    return int(good * (1 - MAPPED_RESERVE)) if mode == "mapped" else good, trace


def simulated_probe(limit: int) -> Callable[[int], float]:
    return lambda size: 0.99 if size <= limit else 0.30


def spill_probe(spark: SparkSession, row_bytes: int = 1_000) -> Callable[[int], float]:
    """A real probe: one task sorts that many bytes, and spilling means that they don't fit. Returns what a CPU share would be."""
    from pyspark.sql import functions as F

    from spillway.functions.measures import measured, put

    def probe(size: int) -> float:
        rows = spark.range(0, max(1, size // row_bytes), 1, 1).select(F.xxhash64("id").alias("k"), F.repeat(F.md5(F.col("id").cast("string")), row_bytes // 32).alias("v"))
        _, stages = measured(spark, lambda: put(rows.sortWithinPartitions("k")))
        return 0.30 if any(s["spill_bytes"] for s in stages) else 0.99

    return probe


def usable(estimate: float, safety: float = SAFETY) -> float:
    return estimate * safety


def executor_budget(spark: SparkSession) -> int:
    """Execution memory of one core in bytes, from the session's settings."""
    conf = spark.sparkContext.getConf()

    def size(key: str, default: str) -> int:
        v = conf.get(key, default).lower().rstrip("b")
        return int(float(v[:-1]) * {"k": 1 << 10, "m": MB, "g": 1 << 30, "t": 1 << 40}[v[-1]]) if v[-1] in "kmgt" else int(v)

    master = conf.get("spark.master", "local[1]")
    heap = size("spark.driver.memory" if master.startswith("local[") else "spark.executor.memory", "1g")
    cores = spark.sparkContext.defaultParallelism if master.startswith("local[") else int(conf.get("spark.executor.cores", "1"))
    return max(MB, int((heap - 300 * MB) * float(conf.get("spark.memory.fraction", "0.6")) / cores))


def choose_passes(n_bytes: int, budget: int, p_count: int) -> int:
    """One pass if each destination's share fits the budget, else two."""
    return 1 if n_bytes <= budget * p_count else 2


@dataclass(frozen=True)
class RunPlan:
    """Runs of a two-pass sort: records in each, how many, buffers in use, and whether the merge is feasible."""

    run_len: int
    runs: int
    b_c: int
    b_m: int
    chunk: int
    feasible: bool
    fan_in: int
    cascade: bool


def plan_runs(n: int, memory: int, b_c: int = 2, b_m: int = 2, chunk: int = CHUNK_BYTES, record: int = RECORD_BYTES, max_runs: int = MAX_RUNS) -> RunPlan:
    """Runs as long as ``b_c`` buffers in ``memory`` allow; with too many of them one buffer, then a cascade."""
    fan_in = max(2, (memory - 1) // (chunk * b_m))

    def with_buffers(k: int) -> RunPlan:
        length = max(1, math.floor(memory * SAFETY / (k * record)))
        runs = -(-n // length)
        return RunPlan(length, runs, k, b_m, chunk, chunk * runs * b_m < memory, fan_in, False)

    plan = with_buffers(b_c)
    if plan.runs > max_runs and b_c > 1:
        plan = with_buffers(1)
    cascade = plan.runs > max_runs or not plan.feasible
    return RunPlan(plan.run_len, plan.runs, plan.b_c, b_m, chunk, plan.feasible, fan_in, cascade)


def merge_levels(runs: int, fan_in: int) -> int:
    """How many merges a record takes part in if ``fan_in`` runs are merged at a time."""
    levels = 1
    while runs > fan_in:
        runs, levels = -(-runs // fan_in), levels + 1
    return levels


def least_fan_in(runs: int, fan_in: int) -> int:
    """The narrowest merges that need no more levels than merges of ``fan_in`` runs."""
    levels, low = merge_levels(runs, fan_in), 2
    while low < fan_in:
        middle = (low + fan_in) // 2
        if merge_levels(runs, middle) <= levels:
            fan_in = middle
        else:
            low = middle + 1
    return fan_in


def plan_io(n_bytes: int, passes: int) -> int:
    """Bytes read and written by a sort of that many passes."""
    return 2 * passes * n_bytes


def layout_for(create: str, merge: str, disks: int) -> dict[str, int | str]:
    """Disks that hold input, runs and output, and the phase that this puts at a disadvantage.

    A pipelined phase reads one half of the disks and writes the other; a
    synchronous one uses all. Runs are shared by both phases, so if one of them
    is pipelined they stand on half of the disks, to the loss of the other.
    """
    half = max(1, disks // 2)
    both = create == merge == "synchronous"
    slowed = "none" if create == merge else "create" if create == "synchronous" else "merge"
    return {"input": disks if create == "synchronous" else half, "runs": disks if both else half, "output": disks if merge == "synchronous" else half, "slowed": slowed}


def overlap_advice(rate: float, nodes: int, cap: float) -> str:
    """What a parallel two-pass sort should overlap, from a phase's disk rate and what the I/O bus can carry.

    All but one node's share is sent and as much received; what doesn't fit
    the bus is left out, the overlap of reading and writing first.
    """
    crossing = 2 * rate * (nodes - 1) / nodes
    if 2 * rate + crossing <= cap:
        return "read_send,read_write"
    return "read_send" if rate + crossing <= cap else "none"
