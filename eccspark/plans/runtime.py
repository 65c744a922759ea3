"""Cutting lineage in shared storage, and results kept for a session."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Callable
from typing import TypeVar

from pyspark.sql import DataFrame, SparkSession

Kept = TypeVar("Kept")
_kept: dict[tuple, object] = {}


def shared_dir(spark: SparkSession) -> str:
    """The folder of spark.checkpoint.dir; in a local session without one, a folder of our own."""
    sc = spark.sparkContext
    if sc._jsc.sc().getCheckpointDir().isEmpty():
        named = sc.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
        if named is None and not sc.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir has to name a folder that all executors share")
        sc.setCheckpointDir(named or tempfile.mkdtemp(prefix="eccspark-"))
    return sc._jsc.sc().getCheckpointDir().get()


def cut(df: DataFrame) -> DataFrame:
    """A reliable checkpoint in the folder that spark.checkpoint.dir names (one of our own where it is unset): later
    steps read files that all executors share, so a lost executor costs no more than its running tasks."""
    shared_dir(df.sparkSession)
    return df.checkpoint(eager=True)


def filed(df: DataFrame) -> DataFrame:
    """df written as a table beside the checkpoints and read back, for loops that join a round's rows with one another: a checkpoint
    keeps the planner's estimate of its size, and in such a loop its digits can double every round."""
    path = f"{shared_dir(df.sparkSession)}/filed-{uuid.uuid4().hex}"
    df.write.parquet(path)
    files, folder = _folder(df.sparkSession, path)
    files.deleteOnExit(folder)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out._filed_at = path
    return out


def unfiled(df: DataFrame) -> None:
    """Delete a table that ``filed`` made and nothing reads any more."""
    files, folder = _folder(df.sparkSession, df._filed_at)
    files.delete(folder, True)


def _folder(spark: SparkSession, path: str):
    folder = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    return folder.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()), folder


def once(spark: SparkSession, key: tuple, make: Callable[[], Kept]) -> Kept:
    """make()'s result, made once for a session and key."""
    full = (spark.sparkContext.applicationId, id(spark._jsparkSession), *key)
    if full not in _kept:
        _kept[full] = make()
    return _kept[full]  # type: ignore[return-value]
