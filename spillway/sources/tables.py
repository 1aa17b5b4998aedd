"""The given tables as sort inputs."""

from __future__ import annotations

import uuid
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession

from spillway.functions import keys
from spillway.sources.store import root

LINEITEM = ("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_returnflag", "l_linestatus", "l_shipdate")


@dataclass(frozen=True)
class Input:
    """A table as sort input: the columns that the key is made from, the tie-break columns, and the columns that queries show."""

    table: str
    keyed: tuple[str, ...]
    ties: tuple[str, ...]
    shown: tuple[str, ...]


INPUTS = {
    "lineitem": Input("lineitem", ("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey"), LINEITEM, ("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey")),
    "orders": Input("orders", ("o_orderkey",), ("o_orderkey",), ("o_orderkey",)),
    "events": Input("events", ("event_id",), ("event_id",), ("event_id",)),
    "documents": Input("documents", ("doc_id",), ("doc_id",), ("doc_id",)),
}


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def keyed(df: DataFrame, name: str) -> DataFrame:
    """The shown and tie-break columns of ``df`` (the table ``name`` or part of it) with ``key`` (20 hex digits, uniform) and ``p56`` (its top 56 bits)."""
    what = INPUTS[name]
    kept = dict.fromkeys((*what.shown, *what.ties))
    return df.select(*kept, keys.uniform_key(*what.keyed).alias("key")).withColumn("p56", keys.p56("key"))


def sort_input(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return keyed(load(spark, sf_dir, name), name)


def file_sizes(spark: SparkSession, path: str) -> list[tuple[str, int]]:
    """(path, bytes) of a table's files, from the store's own listing."""
    rows = spark.read.format("binaryFile").option("pathGlobFilter", "*.parquet").load(path).select("path", "length").orderBy("path").collect()  # one row a file
    return [(r["path"], r["length"]) for r in rows]


_STAGED: dict[tuple, str] = {}


def input_slices(spark: SparkSession, sf_dir: str, name: str, n: int) -> list[DataFrame]:
    """The sort input as ``n`` slices that can be read apart: groups of the table's files.

    A table of fewer files is first put into the shared store as ``n`` files, once for a session.
    """
    from spillway.operators.runs import input_slices as grouped

    path = f"{sf_dir}/{name}.parquet"
    files = file_sizes(spark, path)
    if len(files) < n:
        at = (spark.sparkContext.applicationId, path, n)
        if at not in _STAGED:
            _STAGED[at] = f"{root(spark)}/input-{uuid.uuid4().hex}"  # stays for the session, whatever else is cleared
            load(spark, sf_dir, name).repartition(n).write.parquet(_STAGED[at])
        files = file_sizes(spark, _STAGED[at])
    return [keyed(spark.read.parquet(*group), name) for group in grouped(files, n)]
