"""A sort's decisions in one place: made from sizes and a budget, printable, and run as stated."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame

from spillway.functions import keys
from spillway.operators.onepass import one_pass_parallel
from spillway.operators.twopass import one_exchange, two_pass_parallel, two_pass_typed
from spillway.plans import budget as budgets


@dataclass(frozen=True)
class SortPlan:
    """What a sort does. ``uniform`` keys are dealt out by their top bits, others by sampled splitters."""

    by: tuple[str, ...]
    ties: tuple[str, ...]
    p_count: int
    bucket_bits: int
    passes: int
    runs: int = 1
    kernel: str = "prefix"
    mode: str = "interleaved"
    overlap: frozenset[str] = frozenset({"read_send"})
    uniform: bool = False
    n_rows: int = 0
    record_bytes: int = budgets.RECORD_BYTES
    budget: int = 0
    b_c: int = 1
    b_m: int = 1
    chunk: int = budgets.CHUNK_BYTES
    fan_in: int = 0
    notes: tuple[str, ...] = field(default=())

    @classmethod
    def choose(cls, df: DataFrame, by: list[str], ties: list[str], *, budget: int | None = None, p_count: int | None = None, record_bytes: int = budgets.RECORD_BYTES, uniform: bool = False, kernel: str = "prefix", b_c: int = 1, b_m: int = 1) -> SortPlan:
        """Passes, runs and bucket bits for ``df`` under ``budget`` bytes a core (the session's by default)."""
        spark = df.sparkSession
        n = df.count()
        budget = budget or budgets.executor_budget(spark)
        p_count = p_count or int(spark.conf.get("spark.sql.shuffle.partitions"))
        passes = budgets.choose_passes(n * record_bytes, int(budgets.usable(budget)), p_count)
        more: dict = {"runs": 1}
        if passes == 2:
            plan = budgets.plan_runs(-(-n // p_count), budget, b_c=b_c, b_m=b_m, chunk=min(budgets.CHUNK_BYTES, max(1, budget // 64)), record=record_bytes)
            more = {"runs": plan.runs, "b_c": plan.b_c, "b_m": plan.b_m, "chunk": plan.chunk, "fan_in": plan.fan_in}
            levels = budgets.merge_levels(plan.runs, plan.fan_in)
            more["notes"] = (f"merge in {levels} levels of at most {plan.fan_in} runs" if levels > 1 else "one merge", f"{plan.b_c} runs at a time")
        return cls(tuple(by), tuple(ties), p_count, share_bits(n, p_count), passes, kernel=kernel, uniform=uniform, n_rows=n, record_bytes=record_bytes, budget=budget, **more)

    def explain(self) -> str:
        size = self.n_rows * self.record_bytes
        return "\n".join(
            [
                f"sort by {', '.join(self.by)}; ties by {', '.join(self.ties)}",
                f"destinations: {self.p_count}, {'by top bits' if self.uniform else 'by sampled splitters'}; buckets: 2^{self.bucket_bits}; kernel: {self.kernel}",
                f"passes: {self.passes}; runs: {self.runs}; overlap: {', '.join(sorted(self.overlap)) or 'none'}{''.join(f'; {x}' for x in self.notes)}",
                f"input: {self.n_rows} records, {size} bytes; budget: {self.budget} bytes a core; predicted I/O: {budgets.plan_io(size, self.passes)} bytes",
            ]
        )

    def run(self, df: DataFrame) -> DataFrame:
        """``df`` in the plan's order with ``rank``.

        Uniform plans need ``key`` and ``p56``; others take any orderable
        columns, which sampled splitters deal out. Two passes make the planned
        runs, and a merge that would exceed the budget is made in levels.
        """
        if self.uniform:
            if self.passes == 1:
                return one_pass_parallel(df, self.ties, self.p_count, b=self.bucket_bits, kernel=self.kernel, mode=self.mode)
            return two_pass_parallel(df, self.ties, self.p_count, runs=self.runs, overlap=self.overlap, b=self.bucket_bits, kernel=self.kernel, b_c=self.b_c, b_m=self.b_m, chunk_bytes=self.chunk, memory=self.budget)
        by = tuple(dict.fromkeys((*self.by, *self.ties)))
        if self.passes == 1:
            return one_exchange(df, by, self.p_count)
        return two_pass_typed(df, by, self.p_count, runs=self.runs, b_m=self.b_m, chunk_bytes=self.chunk, memory=self.budget)


def share_bits(n: int, p_count: int) -> int:
    """Bucket bits of a destination's share, within the bits that a 56-bit prefix leaves."""
    bits = keys.choose_bucket_bits(max(1, n // p_count), copies=2)
    return max(0, min(bits, 24 - max(0, (p_count - 1).bit_length())))
