"""Intermediate tables and files in the folder that driver and executors share."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from recordseam.sources import scratch


def fresh(spark: SparkSession, name: str) -> str:
    """A path in the shared folder that no other call gets. It stays until clear(), as results are read from there."""
    return scratch.scratch(spark, name)


def clear(spark: SparkSession) -> int:
    """Deletes what this session has put into the shared folder; to be called once no result is read any more."""
    return scratch.clear(spark)


def settle(df: DataFrame, name: str) -> DataFrame:
    """Write a table to the shared folder and read it again: what follows no longer depends on what came before."""
    path = fresh(df.sparkSession, name)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def lower_ascii(text: Column) -> Column:
    """A-Z in lower case, every other character unchanged; null becomes empty."""
    return F.translate(F.coalesce(text, F.lit("")), "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def arrow_schema(ddl: str) -> pa.Schema:
    """The Arrow schema of a DDL string; to be called on the driver."""
    from pyspark.sql.pandas.types import to_arrow_schema
    from pyspark.sql.types import _parse_datatype_string

    return to_arrow_schema(_parse_datatype_string(ddl))
