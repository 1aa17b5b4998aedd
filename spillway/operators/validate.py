"""Checks that a result is sorted and holds the same rows as its input."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def order_violations(df: DataFrame, by: list[str], part: str = "dest", position: str = "rank") -> DataFrame:
    """One row: pairs of neighbours out of order inside destinations, and destinations that begin below the end of those before."""
    key = F.struct(*by)
    w = Window.partitionBy(part).orderBy(position)
    inside = df.select(part, key.alias("k"), F.lag(key).over(w).alias("before"))
    ends = inside.groupBy(part).agg(F.count_if(F.col("before") > F.col("k")).alias("inside"), F.min("k").alias("low"), F.max("k").alias("high"))
    across = Window.orderBy(part)  # one row per destination
    return ends.select("inside", (F.lag("high").over(across) > F.col("low")).alias("over")).agg(F.coalesce(F.sum("inside"), F.lit(0)).alias("inside"), F.count_if("over").alias("across"))


def multiset(df: DataFrame, columns: list[str]) -> DataFrame:
    """(n, fingerprint): equal for equal bags of rows, whatever their order."""
    return df.agg(F.count("*").alias("n"), F.coalesce(F.sum(F.xxhash64(*columns).cast("decimal(38,0)")), F.lit(0).cast("decimal(38,0)")).cast("string").alias("fingerprint"))
