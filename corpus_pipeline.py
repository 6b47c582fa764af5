"""Documents to packed training windows: quality, exact and near duplicates, mixing, packing.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame; all but the last return the columns of documents.

Defined cases: a null text is the empty text, and texts without words are all near copies of each other; a null doc_id is
smaller than any other where the largest stays and is passed over where the smallest names a group; of repeated rows with
one text exactly one outlives the exact stage; a null source is a source of its own; without labels all documents are good;
an empty table gives no pieces; columns beyond doc_id, text and source are carried along, whatever their names, up to the
packing, which returns its own.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from recordseam.llm import alike, exact_dedup, mixing, packing, quality
from recordseam.llm.shared import documents, settle


def good(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the ordinal classifier, fitted on the labels, takes for good."""
    return quality.keep_good(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))


def exact(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of documents with the same text one."""
    return exact_dedup.keep_one(docs)


def near(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of documents linked by a similarity of 0.8 or more of their five-word shingles one."""
    return alike.keep_one(docs)


def mixed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """As many copies of each document as its source's target asks for."""
    return mixing.emit(mixing.mix(docs))


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of documents and their places in windows of 2048 tokens."""
    return packing.pack(docs, packing.default_vocabulary(), keep_ids=False)


STAGES = [("quality classifier", good), ("exact dedup", exact), ("near-dedup", near), ("mixing", mixed), ("packing", packed)]
ORACLE_SQL = None  # a fitted model, token ids and bit votes have no SQL; tests/llm holds run() against a plain version


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    for name, stage in STAGES[:-1]:
        docs = settle(stage(spark, docs, sf_dir), name.replace(" ", "-"))
    return STAGES[-1][1](spark, docs, sf_dir)
