"""Exact deduplication by a streaming query with disk-backed keyed state.

1. Each row's normalised text (A-Z in lower case, nothing else changed) becomes a digest, beside the
   row's doc_id and the place of its content: file and row in it.
2. A streaming query reads these narrow rows in micro-batches. Its state, in RocksDB and without
   expiry, has for each digest the largest doc_id with its place, and the number of rows. Rows of a
   batch are summed before they are dealt by digest, so a digest that holds a third of all rows
   sends one row per task. Each batch writes the keys it changed; the last word on a key counts.
3. A hit (a digest with more than one row) is checked on full bytes: texts of such rows are fetched
   by place and compared with the text of the row that stays. Rows that differ although their
   digests agree are grouped by the text itself.

Defined cases: null text is the empty text; of rows with the same text and doc_id exactly one stays;
a null doc_id is smaller than any other; an empty table gives an empty table; columns of the input
that are named like ours do not matter, as only doc_id and text are read.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.errors import AnalysisException
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .shared import documents, fresh, lower_ascii, partitions, settle

ROCKS = "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider"
DIGESTS = "doc_id long, digest binary, file string, row long"
STATE = "digest binary, group_size long, keep struct<doc_id: long, file: string, row: long>"


def sha256(text: Column) -> Column:
    return F.unhex(F.sha2(text.cast("binary"), 256))


_ROW_BY_ROW = {"LogicalRelation", "SubqueryAlias", "Project", "Filter"}


def has_places(docs: DataFrame) -> bool:
    """Whether each row is one row of a file: a scan with projections and filters only. Exploded, joined or united rows may share a place."""
    try:
        docs.select("_metadata.row_index", "_metadata.file_path")
    except AnalysisException:
        return False
    node = docs._jdf.queryExecution().analyzed()
    while node.nodeName() in _ROW_BY_ROW:
        if node.children().size() == 0:
            return True
        node = node.children().head()
    return False


def with_places(docs: DataFrame) -> DataFrame:
    """docs itself if its rows have a place of their own (file and row in it), else a written copy."""
    return docs if has_places(docs) else settle(docs, "texts")


def placed(docs: DataFrame) -> DataFrame:
    """doc_id, text, file, row of a frame that has places."""
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text", F.col("_metadata.file_path").alias("file"), F.col("_metadata.row_index").alias("row"))


def state_of_stream(stream: DataFrame) -> DataFrame:
    """The stateful part: for each digest its rows so far and the row that stays."""
    return stream.groupBy("digest").agg(F.count(F.lit(1)).alias("group_size"), F.max(F.struct("doc_id", "file", "row")).alias("keep"))


def run_stream(spark: SparkSession, folder: str, home: str | None = None, batch_bytes: int = 32 << 30, batch_files: int | None = None) -> DataFrame:
    """Streams the digest table in ``folder`` through the state, as far as it goes now; returns the state's last word.

    home: a folder that keeps the checkpoint and the updates. A later call with the same one reads only files that came
    since and meets the keys of all before.
    """
    home = home or fresh(spark, "state")
    out = f"{home}/updates"
    settings = {
        "spark.sql.streaming.stateStore.providerClass": ROCKS,
        "spark.sql.streaming.stateStore.rocksdb.changelogCheckpointing.enabled": "true",
        # A store takes several MB of disk and memory even if empty, and holds millions of these narrow keys: one for 8 shuffle partitions.
        "spark.sql.streaming.internal.stateStore.partitions": str(max(8, partitions(spark) // 8)),
    }

    def changed(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{out}/batch={number}")

    before = {k: spark.conf.get(k, None) for k in settings}
    for k, v in settings.items():
        spark.conf.set(k, v)
    try:
        limit = {"maxFilesPerTrigger": batch_files} if batch_files else {"maxBytesPerTrigger": batch_bytes}
        stream = spark.readStream.schema(DIGESTS).options(**limit).parquet(folder)
        query = state_of_stream(stream).writeStream.outputMode("update").foreachBatch(changed).option("checkpointLocation", f"{home}/checkpoint").trigger(availableNow=True).start()
        query.awaitTermination()
    finally:
        for k, v in before.items():
            spark.conf.unset(k) if v is None else spark.conf.set(k, v)
    spark.createDataFrame([], STATE).write.mode("overwrite").parquet(f"{out}/batch=-1")
    updates = spark.read.schema(STATE).parquet(*[f"{out}/*"])
    last = updates.groupBy("digest").agg(F.max(F.struct("group_size", "keep")).alias("last")).select("digest", "last.*")
    return settle(last, "last-word")  # so that a join with it may split a large group


def dedupe(docs: DataFrame, digest: Callable[[Column], Column] = sha256, home: str | None = None, **stream: object) -> DataFrame:
    """doc_id, keep_id, group_size, kept, digest, file and row of every row of docs (doc_id, text).

    home: a folder in which digests and state stay. When files are added to the table that docs reads, the next call with
    the same home streams only the rows of files it has not seen, against all digests so far.
    """
    spark = docs.sparkSession
    if home and not has_places(docs):
        raise ValueError("a table that grows has to be read from files")
    rows, table = placed(with_places(docs)), f"{home}/digests" if home else fresh(spark, "digests")
    new = rows
    if home:
        spark.createDataFrame([], DIGESTS).write.mode("append").parquet(table)
        new = rows.join(spark.read.schema(DIGESTS).parquet(table).select("file").distinct(), "file", "left_anti")
    new.select("doc_id", digest(lower_ascii(F.col("text"))).alias("digest"), "file", "row").write.mode("append").parquet(table)
    digests = spark.read.schema(DIGESTS).parquet(table)
    state = run_stream(spark, table, home, **stream)
    joined = digests.join(state, "digest")
    kept = (F.col("file") == F.col("keep.file")) & (F.col("row") == F.col("keep.row"))
    found = settle(joined.select("doc_id", F.col("keep.doc_id").alias("keep_id"), "group_size", kept.alias("kept"), "digest", "file", "row"), "groups")
    hits = found.filter("group_size > 1").select("digest", "kept", "file", "row")
    texts = settle(rows.select("text", "file", "row").join(hits, ["file", "row"]).select("digest", "kept", "file", "row", lower_ascii(F.col("text")).alias("text")), "hits")
    stays = texts.filter("kept").select("digest", F.col("text").alias("_stays"))
    wrong = texts.filter("not kept").join(stays, "digest").filter(F.col("text") != F.col("_stays")).select("digest")
    if wrong.isEmpty():  # no grouping by digest here, so that the join may split a large group
        return found
    return _by_text(found, texts, wrong.distinct())


def _by_text(found: DataFrame, texts: DataFrame, wrong: DataFrame) -> DataFrame:
    """Groups anew, by digest and text, the rows whose digests are shared by different texts."""
    again = texts.join(wrong, "digest").join(found.select("doc_id", "file", "row"), ["file", "row"])
    groups = again.groupBy("digest", "text").agg(F.count(F.lit(1)).alias("group_size"), F.max(F.struct("doc_id", "file", "row")).alias("keep"))
    kept = (F.col("file") == F.col("keep.file")) & (F.col("row") == F.col("keep.row"))
    anew = again.join(groups, ["digest", "text"]).select("doc_id", F.col("keep.doc_id").alias("keep_id"), "group_size", kept.alias("kept"), "digest", "file", "row")
    return found.join(wrong, "digest", "left_anti").select(anew.columns).unionByName(anew)


def keep_one(docs: DataFrame) -> DataFrame:
    """The rows of docs that stay, all columns."""
    source = with_places(docs)
    stays = dedupe(source).filter("kept").select(F.col("file").alias("_file"), F.col("row").alias("_row"))
    at = source.withColumns({"_at_file": F.col("_metadata.file_path"), "_at_row": F.col("_metadata.row_index")})
    return at.join(stays, (F.col("_at_file") == F.col("_file")) & (F.col("_at_row") == F.col("_row")), "left_semi").select(docs.columns)


def op5_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = dedupe(documents(spark, sf_dir))
    return found.select("doc_id", "keep_id", "group_size", "kept", F.lower(F.hex("digest")).alias("text_sha256"))


OP5_SQL = """
with n as (select doc_id, coalesce(translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '') as t from documents),
g as (select t, max(doc_id) as keep_id, count(*) as group_size from n group by t)
select n.doc_id, g.keep_id, g.group_size, n.doc_id = g.keep_id as kept, sha256(n.t) as text_sha256
from n join g on n.t = g.t
"""
