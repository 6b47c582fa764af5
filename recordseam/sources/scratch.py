"""A place for intermediate files that driver and executors share: the folder in spark.checkpoint.dir."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


_MADE: dict[str, list[str]] = {}  # by session


def _own(spark: SparkSession) -> list[str]:
    return _MADE.setdefault(spark._jsparkSession.sessionUUID(), [])


def shared_folder(spark: SparkSession) -> str:
    """The folder in spark.checkpoint.dir. Where none is set, one of our own, on a local master only: other machines could not read it."""
    if named := spark.conf.get("spark.checkpoint.dir", None):
        return named.rstrip("/")
    context = spark.sparkContext
    if not context._jsc.sc().getCheckpointDir().isDefined():
        if not context.master.startswith("local") or context.master.startswith("local-cluster"):
            raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
        context.setCheckpointDir(tempfile.mkdtemp(prefix="shared-"))
    return context._jsc.sc().getCheckpointDir().get().rstrip("/")


def scratch(spark: SparkSession, name: str) -> str:
    """A new path in the shared folder; it stays until clear()."""
    _own(spark).append(f"{shared_folder(spark)}/{name}-{uuid.uuid4().hex}")
    return _own(spark)[-1]


def clear(spark: SparkSession) -> int:
    """Deletes what this session has put there; to be called once none of its results is read any more."""
    made = _own(spark)
    n = len(made)
    while made:
        path = spark._jvm.org.apache.hadoop.fs.Path(made.pop())
        path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)
    return n


def kept(df: DataFrame, name: str) -> DataFrame:
    """The table written once and read again, for what is used more than once and costly to make."""
    path = scratch(df.sparkSession, name)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)
