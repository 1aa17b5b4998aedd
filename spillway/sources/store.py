"""The shared folder that runs, checkpoints and striped outputs go to, and what stands in it."""

from __future__ import annotations

import re
import tempfile
import uuid

from pyspark import StorageLevel
from pyspark.sql import DataFrame, SparkSession

#: Folders and persisted frames that this process has made, by application.
_PATHS: dict[str, list[str]] = {}
_HELD: dict[str, list[DataFrame]] = {}


def root(spark: SparkSession) -> str:
    """``spark.checkpoint.dir``; where it is unset, a temporary folder of this machine in local mode and an error on a cluster."""
    sc = spark.sparkContext
    now = sc._jsc.sc().getCheckpointDir()
    if not now.isDefined():
        shared = sc.getConf().get("spark.checkpoint.dir", None)
        if not shared and not re.match(r"local(\[|$)", sc.master):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        sc.setCheckpointDir(shared or tempfile.mkdtemp(prefix="spillway-"))
        now = sc._jsc.sc().getCheckpointDir()
    return now.get()


def fresh(spark: SparkSession, what: str) -> str:
    path = f"{root(spark)}/{what}-{uuid.uuid4().hex}"
    _PATHS.setdefault(spark.sparkContext.applicationId, []).append(path)
    return path


def stored(df: DataFrame, what: str) -> DataFrame:
    """``df`` written as Parquet and read back, so that later plans start from files whose size is known."""
    path = fresh(df.sparkSession, what)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def held(df: DataFrame, level: StorageLevel = StorageLevel.DISK_ONLY) -> DataFrame:
    """``df`` persisted until :func:`clear`; what is lost with an executor is computed again."""
    df = df.persist(level)
    _HELD.setdefault(df.sparkSession.sparkContext.applicationId, []).append(df)
    return df


def mark(spark: SparkSession) -> tuple[int, int]:
    """Where the lists of folders and frames stand now, for :func:`clear`."""
    app = spark.sparkContext.applicationId
    return len(_PATHS.get(app, [])), len(_HELD.get(app, []))


def clear(spark: SparkSession, since: tuple[int, int] = (0, 0)) -> int:
    """Deletes the folders and releases the frames made since ``mark``, once their results have been used; returns how many."""
    app = spark.sparkContext.applicationId
    paths, frames = _PATHS.get(app, []), _HELD.get(app, [])
    gone = paths[since[0] :], frames[since[1] :]
    del paths[since[0] :], frames[since[1] :]
    for path in gone[0]:
        p = spark._jvm.org.apache.hadoop.fs.Path(path)
        p.getFileSystem(spark._jsc.hadoopConfiguration()).delete(p, True)
    for df in gone[1]:
        df.unpersist()
    return len(gone[0]) + len(gone[1])
