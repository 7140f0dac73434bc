"""Cutting lineage on storage that every executor can read."""

from __future__ import annotations

import re
import threading
import uuid
from collections.abc import Callable, Iterator
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession

#: Used only by local masters (single machine, as in tests) where neither the session nor the application names a folder.
LOCAL_CHECKPOINTS = "/tmp/checkpoints"

_open = threading.local()


def shared_folder(spark: SparkSession) -> str:
    """The cluster's shared folder: spark.checkpoint.dir, else the checkpoint directory the application has set.

    Without either a local master gets a local folder; on a cluster that would be lost with its machine, so it's an error.
    """
    sc = spark.sparkContext
    named, have = spark.conf.get("spark.checkpoint.dir", None), sc._jsc.sc().getCheckpointDir()
    if not named and have.isDefined():
        return have.get()
    if not named:
        if not re.match(r"local(\[|$)", sc.master):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        named = LOCAL_CHECKPOINTS
    if have.isEmpty():
        sc.setCheckpointDir(named)
    return named


def cut(df: DataFrame) -> DataFrame:
    """An eager reliable checkpoint: keeps partitioning and order, drops lineage."""
    shared_folder(df.sparkSession)
    return df.checkpoint(eager=True)


def _folder(spark: SparkSession) -> str:
    scopes = getattr(_open, "scopes", [])
    return scopes[-1] if scopes else shared_folder(spark).rstrip("/")


def _write(df: DataFrame, folder: str) -> DataFrame:
    path = f"{folder}/routeatlas-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def written(df: DataFrame) -> DataFrame:
    """Write df as Parquet in the shared folder and read it back.

    Smaller on disk than a checkpoint and pruned by column when read, but order
    and partitioning are lost. The files survive lost executors; inside a `scratch` scope they go with it.
    """
    return _write(df, _folder(df.sparkSession))


def release(spark: SparkSession) -> None:
    """Let go of finished jobs' broadcasts and shuffle files: Spark frees them only once the driver has collected the handles, which a driver with room left does late."""
    spark._jvm.System.gc()


@contextmanager
def scratch(spark: SparkSession) -> Iterator[Callable[[DataFrame], DataFrame]]:
    """A scope whose `written` tables are deleted at its end. The function it gives writes a result that outlives it."""
    outer = _folder(spark)
    inner = f"{outer}/scratch-{uuid.uuid4().hex}"
    _open.scopes = [*getattr(_open, "scopes", []), inner]
    try:
        yield lambda df: _write(df, outer)
    finally:
        _open.scopes = _open.scopes[:-1]
        where = spark._jvm.org.apache.hadoop.fs.Path(inner)
        where.getFileSystem(spark._jsc.hadoopConfiguration()).delete(where, True)


def rows_within(df: DataFrame, bound: int) -> bool:
    """Whether df has at most bound rows, found without counting all of it."""
    return len(df.limit(bound + 1).select().collect()) <= bound if bound < 2000 else df.limit(bound + 1).count() <= bound
