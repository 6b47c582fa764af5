"""Reading tables, pages and streams, and writing records."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

PAGES = "page_id long, url string, html string"


def table(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    """A given table; only the named columns are read."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def usable_pages(pages: DataFrame) -> DataFrame:
    """Pages with markup."""
    return pages.filter(F.col("html").isNotNull() & (F.length(F.trim("html")) > 0))


def pages_from_files(spark: SparkSession, path: str, glob: str = "*.html", charset: str = "UTF-8") -> DataFrame:
    """A folder of raw pages as (page_id, url, html); page_id is a hash of the path."""
    files = spark.read.format("binaryFile").option("pathGlobFilter", glob).option("recursiveFileLookup", "true").load(path)
    return files.select(F.xxhash64("path").alias("page_id"), F.col("path").alias("url"), F.decode("content", charset).alias("html"))


def read_any(spark: SparkSession, kind: str, path: str, schema: str = PAGES, **options: str) -> DataFrame:
    """Pages stored as parquet, orc, json lines, csv, xml or text."""
    reader = spark.read.options(**options)
    if kind == "text":
        return reader.option("wholetext", "true").text(path).select(F.xxhash64("value").alias("page_id"), F.input_file_name().alias("url"), F.col("value").alias("html"))
    return reader.schema(schema).format(kind).load(path)


def page_stream(spark: SparkSession, path: str, kind: str = "parquet", schema: str = PAGES, files_per_batch: int | None = 100) -> DataFrame:
    """files_per_batch: None for all that is there in one."""
    reader = spark.readStream.schema(schema)
    return (reader.option("maxFilesPerTrigger", files_per_batch) if files_per_batch else reader).format(kind).load(path)


def write_records(records: DataFrame, path: str, buckets: int = 64, kind: str = "parquet") -> None:
    """Records partitioned by a hash bucket of their page, replacing only the partitions written."""
    keyed = records.withColumn("page_bucket", F.pmod(F.xxhash64("page_id"), F.lit(buckets)))
    keyed.write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("page_bucket").format(kind).save(path)


def register(spark: SparkSession, sf_dir: str, names: list[str]) -> None:
    for name in names:
        table(spark, sf_dir, name).createOrReplaceTempView(name)


def save_bucketed(df: DataFrame, name: str, buckets: int = 64, by: str = "page_id") -> None:
    """A table whose joins and groups on ``by`` need no shuffle."""
    df.write.mode("overwrite").bucketBy(buckets, by).sortBy(by).saveAsTable(name)
