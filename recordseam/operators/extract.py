"""Records from patterns, as relations beside the fused kernel."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType

from recordseam.functions import sequences


def region_bounds(patterns: DataFrame) -> DataFrame:
    """Adds start_pos and end_pos of the span of a pattern's matches (starts)."""
    return patterns.withColumns({"start_pos": F.element_at("starts", 1), "end_pos": F.element_at("starts", -1) + F.size("node_seq") - 1})


def exact_records(patterns: DataFrame) -> DataFrame:
    """page_id, node_seq, record_no, start_pos, end_pos: a row per match."""
    return patterns.select("page_id", "node_seq", F.posexplode("starts").alias("_n", "start_pos")).select("page_id", "node_seq", (F.col("_n") + 1).alias("record_no"), "start_pos", (F.col("start_pos") + F.size("node_seq") - 1).alias("end_pos"))


def gap_stretches(patterns: DataFrame, seqs: DataFrame) -> DataFrame:
    """page_id, node_seq, start_pos, gap (ids): the stretches between matches that do not touch."""
    n = F.size("node_seq")
    pairs = F.transform(F.sequence(F.lit(1), F.greatest(F.size("starts") - 1, F.lit(1))), lambda i: F.struct((F.get("starts", i - 1) + n).alias("start"), (F.get("starts", i) - F.get("starts", i - 1) - n).alias("size")))
    cut = patterns.select("page_id", "node_seq", F.explode(F.filter(pairs, lambda g: g["size"] > 0)).alias("_g"))
    return cut.join(seqs.select("page_id", "seq"), "page_id").select("page_id", "node_seq", F.col("_g.start").alias("start_pos"), F.slice("seq", F.col("_g.start"), F.col("_g.size")).alias("gap"))


def lcs_length(a: Column, b: Column) -> Column:
    """Length of the longest common subsequence of two arrays, as a fold over rows of the usual table (SQL functions only)."""
    width = F.size(b)
    zero = F.array_repeat(F.lit(0), width + 1)

    def row(above: Column, x: Column) -> Column:
        step = lambda done, j: F.concat(done, F.array(F.when(F.get(b, j - 1) == x, F.get(above, j - 1) + 1).otherwise(F.greatest(F.get(above, j), F.element_at(done, -1)))))
        return F.aggregate(F.sequence(F.lit(1), width), F.array(F.lit(0)), step)

    return F.element_at(F.aggregate(a, zero, row), -1)


def usability(gap: Column, ids: Column) -> Column:
    """Common subsequence by the longer of the two; stretches whose length alone rules out one half score 0 there."""
    n, x = F.size(ids), F.size(gap)
    return F.when((n == 0) | (x == 0), 0.0).otherwise(lcs_length(gap, ids) / F.greatest(n, x))


@F.pandas_udf(DoubleType())
def usability_udf(gap: pd.Series, ids: pd.Series) -> pd.Series:
    return pd.Series([sequences.usability(list(g), list(p)) for g, p in zip(gap, ids, strict=True)], dtype="float64")


def tolerant_records(patterns: DataFrame, seqs: DataFrame, threshold: float = 0.5) -> DataFrame:
    """page_id, node_seq, match_kind, usability, start_pos, end_pos: exact matches and the stretches that are useful enough."""
    exact = exact_records(patterns).select("page_id", "node_seq", F.lit("exact").alias("match_kind"), F.lit(1.0).alias("usability"), "start_pos", "end_pos")
    n, x = F.size("node_seq"), F.size("gap")
    near = gap_stretches(patterns, seqs).filter(F.least(n, x) / F.greatest(n, x) >= threshold).withColumn("usability", usability(F.col("gap"), F.col("node_seq"))).filter(F.col("usability") >= threshold)
    return exact.unionByName(near.select("page_id", "node_seq", F.lit("tolerated").alias("match_kind"), "usability", "start_pos", (F.col("start_pos") + x - 1).alias("end_pos")))


def record_fields(records: DataFrame) -> DataFrame:
    """page_id, region_id, record_no, field_no, path, text, href: a row per field."""
    rows = records.select("page_id", "region_id", "record_no", F.posexplode("fields").alias("_n", "_f"))
    return rows.select("page_id", "region_id", "record_no", (F.col("_n") + 1).alias("field_no"), F.col("_f.path").alias("path"), F.col("_f.text").alias("text"), F.element_at("_f.attrs", "href").alias("href"))


def to_wide(records: DataFrame, most: int = 40) -> DataFrame:
    """A column field_1, field_2, ... per place in the record, and an array with the texts of all later places; no pivot is needed as places are known."""
    places = [F.get("fields", F.lit(i))["text"].alias(f"field_{i + 1}") for i in range(most)]
    return records.select("page_id", "region_id", "record_no", *places, F.slice("fields.text", most + 1, F.greatest(F.size("fields"), F.lit(1))).alias("more"))


def record_key(records: DataFrame) -> DataFrame:
    """page_id, region_id, record_key: href|text of the record's first link, or else its place (#start-end), so that every record counts."""
    link = F.get(F.filter("fields", lambda f: f["path"].endswith("/a") & F.element_at(f["attrs"], "href").isNotNull()), F.lit(0))
    place = F.concat(F.lit("#"), F.col("start_pos").cast("string"), F.lit("-"), F.col("end_pos").cast("string"))
    return records.withColumn("_l", link).select("page_id", "region_id", F.when(F.col("_l").isNull(), place).otherwise(F.concat_ws("|", F.element_at("_l.attrs", "href"), F.col("_l.text"))).alias("record_key"))
