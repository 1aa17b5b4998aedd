"""Joins that sorting brings along: ranges against intervals, as-of, intervals in time, sorted unions."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def range_join(df: DataFrame, key: str, intervals: DataFrame, low: str, high: str, width: int) -> DataFrame:
    """Rows joined to the intervals [low, high) of integers that hold their key.

    Both sides meet in cells of ``width``: a row is in one, an interval in each
    that it covers, so the join is by equality and spreads over the cluster.
    """
    cells = intervals.withColumn("_cell", F.explode(F.sequence(F.floor(F.col(low) / width), F.floor((F.col(high) - 1) / width))))
    rows = df.withColumn("_cell", F.floor(F.col(key) / width))
    return rows.join(cells, "_cell").where((F.col(key) >= F.col(low)) & (F.col(key) < F.col(high))).drop("_cell")


def asof_join(left: DataFrame, right: DataFrame, on: str, at: str, value: str, name: str) -> DataFrame:
    """``left`` with the last ``value`` of ``right`` strictly before each row's time, per ``on``: one union, one sort per group, no range join."""
    both = left.withColumns({"_left": F.lit(1), "_v": F.lit(None)}).unionByName(right.select(on, at, F.lit(0).alias("_left"), F.col(value).alias("_v")), allowMissingColumns=True)
    before = Window.partitionBy(on).orderBy(at, F.desc("_left")).rowsBetween(Window.unboundedPreceding, -1)
    return both.withColumn(name, F.last("_v", ignorenulls=True).over(before)).where("_left = 1").drop("_left", "_v")


def interval_join(left: DataFrame, right: DataFrame, on: str, left_at: Column, right_at: Column, within: int) -> DataFrame:
    """Pairs of the same ``on`` whose times (in whole seconds) lie at most ``within`` apart, met in cells of that width."""
    a = left.withColumn("_s", left_at).withColumn("_cell", F.explode(F.array(*(F.floor(F.col("_s") / within) + d for d in (-1, 0, 1)))))
    b = right.withColumn("_r", right_at).withColumn("_cell", F.floor(F.col("_r") / within))
    return a.join(b, [on, "_cell"]).where(F.abs(F.col("_s") - F.col("_r")) <= within).drop("_cell", "_s", "_r")


def merge_union(a: DataFrame, b: DataFrame, by: list[str], p_count: int) -> DataFrame:
    """Two inputs as one in order over ``p_count`` ranges."""
    return a.unionByName(b).repartitionByRange(p_count, *by).sortWithinPartitions(*by)


def dedup_keep_first(df: DataFrame, by: list[str], order: str) -> DataFrame:
    """Of rows that agree in ``by`` the one with the least ``order``; partial results shrink before the shuffle."""
    return df.groupBy(*by).agg(F.min_by(F.struct(*df.columns), order).alias("r")).select("r.*")


def group_top_k(df: DataFrame, by: list[str], order: list, k: int) -> DataFrame:
    """The first ``k`` rows of each group; the limit is pushed below the shuffle."""
    return df.withColumn("position", F.row_number().over(Window.partitionBy(*by).orderBy(*order))).where(F.col("position") <= k)
