"""Sample sort: destinations for keys of any distribution.

Splitters are (key, tie) pairs, so a hot key may span destinations without
breaking the order. They are drawn from a scan of the key columns alone; the
table that is broadcast has one row per destination.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from spillway.operators import exchange

#: Keys drawn per destination, before the logarithmic factor, and how uneven destinations may be.
OVERSAMPLE, SLACK = 64, 0.2


def row_key(by: list[str]) -> Column:
    return F.struct(*by)


def sample_size(p_count: int, oversample: int | None = None) -> int:
    return p_count * (oversample or math.ceil(OVERSAMPLE * max(1.0, math.log(max(2, p_count)))))


def balanced_destination(df: DataFrame, by: list[str], p_count: int, turns: int = 3) -> tuple[DataFrame, DataFrame]:
    """``df`` with ``dest``, and the records per destination; the sample is drawn anew at double rate while the fullest exceeds the mean by ``SLACK``.

    One key may be more than its share only if rows agree in all of ``by``.
    """
    rate = math.ceil(OVERSAMPLE * max(1.0, math.log(max(2, p_count))))
    for turn in range(turns):
        placed = range_destination(df, by, sample_splitters(df, by, p_count, oversample=rate << turn, seed=7 + turn))
        counts = [(r["dest"], r["n"]) for r in exchange.dest_counts(placed).collect()]  # one row a destination
        if max((n for _, n in counts), default=0) * p_count <= (1 + SLACK) * sum(n for _, n in counts):
            break
    return placed, df.sparkSession.createDataFrame(counts, "dest int, n bigint")


def text_order(text: str, tie: str, chars: int = 64) -> list[Column]:
    """Columns of bounded size that agree with the order by text and tie: the head, whether more follows, and the tie of texts that the head is all of.

    Long texts that share a head go together; equal short texts may be dealt out by their ties.
    """
    more = F.coalesce(F.length(text) > chars, F.lit(False))
    return [F.substring(text, 1, chars).alias("head"), more.alias("more"), F.when(~more, F.col(tie)).alias("tie")]


def sample_splitters(df: DataFrame, by: list[str], p_count: int, *, oversample: int | None = None, seed: int = 7) -> DataFrame:
    """P-1 splitters (``splitter`` struct of ``by``) at even steps of a sorted sample of bounded size."""
    wanted = sample_size(p_count, oversample)
    keys_ = df.select(*by)
    n = keys_.count()
    drawn = keys_ if n <= wanted else keys_.sample(fraction=min(1.0, 1.3 * wanted / n), seed=seed)
    return even_steps(drawn.withColumn("w", F.lit(1)), by, p_count)


def weighted_sample(df: DataFrame, by: list[str], weight: str, wanted: int, seed: int = 7) -> DataFrame:
    """A sample (``by``, w) of about ``wanted`` rows, at most twice that: a row is drawn by its share of the whole weight and then stands for what it makes up for."""
    rows = df.select(*by, F.coalesce(F.col(weight), F.lit(0)).cast("double").alias("v")).where("v > 0")
    total = rows.agg(F.sum("v")).first()[0] or 1.0
    share = F.least(F.lit(1.0), F.col("v") * wanted / total)
    return rows.where(F.rand(seed) < share).select(*by, (F.col("v") / share).alias("w"))


def weighted_splitters(df: DataFrame, by: list[str], weight: str, p_count: int, *, oversample: int | None = None, seed: int = 7) -> DataFrame:
    """Splitters that deal out about equal sums of ``weight`` (bytes, for rows of uneven width), from a sample of bounded size."""
    wanted = sample_size(p_count, oversample)
    drawn = weighted_sample(df, by, weight, wanted, seed)
    return even_steps(drawn, by, p_count) if not drawn.isEmpty() else sample_splitters(df, by, p_count, oversample=oversample, seed=seed)


def even_steps(drawn: DataFrame, by: list[str], p_count: int) -> DataFrame:
    """The last sampled key of each P-th of the total weight, without the greatest."""
    ordered = Window.orderBy(*by)  # over the sample only, whose size is bounded
    at = drawn.withColumn("upto", F.sum("w").over(ordered.rowsBetween(Window.unboundedPreceding, 0))).withColumn("total", F.sum("w").over(Window.partitionBy()))
    part = at.withColumn("part", F.least(F.floor((F.col("upto") - F.col("w") / 2) * p_count / F.col("total")), F.lit(p_count - 1)).cast("int"))
    lasts = part.groupBy("part").agg(F.max(row_key(by)).alias("splitter"))
    return lasts.where(F.col("part") < p_count - 1).select("part", "splitter")


def constant(value, kind) -> Column:
    """A literal of any type that rows can be ordered by, structs included."""
    if isinstance(kind, T.StructType) and value is not None:
        return F.struct(*(constant(v, f.dataType).alias(f.name) for v, f in zip(value, kind.fields, strict=True)))
    return F.lit(value).cast(kind)


def range_destination(df: DataFrame, by: list[str], splitters: DataFrame, name: str = "dest") -> DataFrame:
    """Each row's destination: the number of splitters below its key.

    The splitters, one per destination, reach tasks as a constant array; the
    search halves it log2(P) times a row.
    """
    rows = [r["splitter"] for r in splitters.orderBy("splitter").collect()]
    if not rows:
        return df.withColumn(name, F.lit(0))
    array = F.array(*(constant(r, splitters.schema["splitter"].dataType) for r in rows))
    joined = df.withColumn("_splitters", array)
    key = row_key(by)
    steps = [1 << i for i in reversed(range(len(rows).bit_length()))]

    def halve(at: Column, step: Column) -> Column:
        below = (at + step <= len(rows)) & (F.get("_splitters", at + step - 1) < key)
        return F.when(below, at + step).otherwise(at)

    at = F.aggregate(F.array(*map(F.lit, steps)), F.lit(0), halve)
    return joined.withColumn(name, at.cast("int")).drop("_splitters")


def exact_splitters(df: DataFrame, by: str, p_count: int) -> DataFrame:
    """The keys at ranks ceil(i * n / P), from the global ranks of a sample sort: exact at every size. Null keys don't count."""
    keys_ = df.select(by).where(F.col(by).isNotNull())
    placed = range_destination(keys_, [by], sample_splitters(keys_, [by], p_count))
    counts = exchange.dest_counts(placed)
    n = counts.agg(F.sum("n")).first()[0] or 0
    ranked = exchange.global_rank(exchange.send(placed, p_count).sortWithinPartitions(by), counts)
    wanted = df.sparkSession.createDataFrame([(i - 1, -(-i * n // p_count)) for i in range(1, p_count)], "part int, wanted bigint")
    return ranked.join(F.broadcast(wanted), F.col("rank") == F.col("wanted")).select("part", F.col(by).alias("splitter"))
