"""Weighted striping over storage roots: layouts, calibration, factors, predictions, reads and writes."""

from __future__ import annotations

import itertools
import json
import time
from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from spillway.sources.striped import MEMBER, StripedSource, listed


@dataclass(frozen=True)
class StripeLayout:
    """``rows`` records per stripe; each member (root, factor) takes ``factor`` stripes in a row of every cycle."""

    rows: int
    members: tuple[tuple[str, int], ...]

    @classmethod
    def equal(cls, roots: list[str], rows: int) -> StripeLayout:
        return cls(rows, tuple((r, 1) for r in roots))

    @property
    def roots(self) -> list[str]:
        return [r for r, _ in self.members]

    def of(self, places: list[int]) -> StripeLayout:
        """The layout over some of the members: input may stand on the fast ones while output goes to all."""
        return StripeLayout(self.rows, tuple(self.members[i] for i in places))

    @property
    def cycle(self) -> list[int]:
        return [i for i, (_, f) in enumerate(self.members) for _ in range(f)]

    def stripe(self, rank: Column) -> Column:
        return F.floor((rank - 1) / self.rows).cast("bigint")

    def member(self, rank: Column) -> Column:
        places = F.array(*(F.lit(m) for m in self.cycle))
        return F.get(places, F.pmod(self.stripe(rank), F.lit(len(self.cycle))).cast("int"))


def solve_factors(bandwidths: list[float], max_factor: int = 8, target: float = 0.96) -> list[int]:
    """The smallest whole factors whose predicted bandwidth reaches ``target`` of the sum; the best ones if none do."""
    peak, best = sum(bandwidths), None
    kinds = sorted(set(bandwidths))
    for top in range(1, max_factor + 1):
        for choice in itertools.product(range(1, top + 1), repeat=len(kinds)):
            if max(choice) != top:
                continue
            f = [choice[kinds.index(b)] for b in bandwidths]
            share = predicted(f, bandwidths) / peak
            if best is None or share > best[0] + 1e-12:
                best = share, f
        if best[0] >= target:
            break
    return best[1]


def predicted(factors: list[int], bandwidths: list[float]) -> float:
    """Bandwidth of a cycle: its stripes over the time of the slowest member."""
    return sum(factors) / max(f / b for f, b in zip(factors, bandwidths, strict=True))


def effective_rates(solo: list[float], groups: list[list[int]], together: list[float]) -> list[float]:
    """A member's rate: its own, or its share of what its group delivers if that is saturated."""
    out = list(solo)
    for members, rate in zip(groups, together, strict=True):
        if rate < sum(solo[i] for i in members) * 0.99:
            for i in members:
                out[i] = rate / len(members)
    return out


def write_striped(ranked: DataFrame, layout: StripeLayout, rank: str = "rank") -> None:
    """Writes all members' stripes in one job; what stood there is replaced when the new manifest is in place."""
    ranked.sparkSession.dataSource.register(StripedSource)
    placed = ranked.withColumn(MEMBER, layout.member(F.col(rank)))
    placed.write.format("striped").option("roots", json.dumps(layout.roots)).mode("append").save()


def read_striped(spark: SparkSession, layout: StripeLayout) -> DataFrame:
    """The rows that the layout's manifest lists, by Spark's own reader."""
    files = [p for member in listed(layout.roots) for p in member]
    return spark.read.parquet(*files)


def timed_scan(spark: SparkSession, root: str) -> float:
    began = time.perf_counter()
    spark.read.parquet(root).write.format("noop").mode("overwrite").save()
    return time.perf_counter() - began


def timed_write(rows: DataFrame, root: str) -> float:
    began = time.perf_counter()
    rows.write.mode("overwrite").parquet(f"{root}/calibration")
    return time.perf_counter() - began


def calibrate_roots(spark: SparkSession, roots: list[str], groups: list[list[int]], sizes: list[int], mode: str = "read", rows: DataFrame | None = None) -> dict:
    """Measured rates of each root alone and of each group at once, saturation, and the factors that follow.

    ``read`` scans what stands under the roots, ``write`` puts ``rows`` under
    each; the two may give different factors, so each direction keeps its own.
    """
    if mode not in ("read", "write") or (mode == "write" and rows is None):
        raise ValueError("mode is read, or write with rows to be written")

    def timed(root: str) -> float:
        return timed_scan(spark, root) if mode == "read" else timed_write(rows, root)

    solo = [n / timed(r) for r, n in zip(roots, sizes, strict=True)]
    together = []
    for members in groups:
        began = time.perf_counter()
        with ThreadPoolExecutor(len(members)) as pool:
            list(pool.map(lambda i: timed(roots[i]), members))
        together.append(sum(sizes[i] for i in members) / (time.perf_counter() - began))
    rates = effective_rates(solo, groups, together)
    return {"solo": solo, "together": together, "rates": rates, "factors": solve_factors([round(r, 6) for r in rates], target=0.9)}
