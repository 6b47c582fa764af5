"""Accuracy and cost measures."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def as_text(ids: str) -> Column:
    """Ids as a string with one private-use character each, so that string functions count ids."""
    return F.array_join(F.transform(ids, lambda i: F.decode(F.unhex(F.lpad(F.hex(i + 57344), 4, "0")), "UTF-16BE")), "")


def pattern_similarity(pairs: DataFrame, clamp: bool = False) -> DataFrame:
    """Adds similarity of two id lists standard and found: (length of standard - edit distance) / length of standard."""
    value = (F.size("standard") - F.levenshtein(as_text("standard"), as_text("found"))) / F.size("standard")
    return pairs.withColumn("similarity", F.greatest(value, F.lit(0.0)) if clamp else value)


def pattern_ok(similarities: DataFrame, *by: str, ts: float = 0.5) -> DataFrame:
    """Pages, those at ts or more, those below one half and above three quarters."""
    s = F.col("similarity")
    return similarities.groupBy(*by).agg(F.count(F.lit(1)).alias("pages"), F.count_if(s >= ts).alias("ok"), F.count_if(s < 0.5).alias("below_half"), F.count_if(s > 0.75).alias("above_three_quarters"))


def record_confusion(truth: DataFrame, found: DataFrame) -> DataFrame:
    """page_id, tp, fp, fn of two tables (page_id, record_key). Repeated keys count as often as they occur on both sides."""
    count = lambda df, name: df.groupBy("page_id", "record_key").agg(F.count(F.lit(1)).alias(name))
    both = count(truth, "t").join(count(found, "f"), ["page_id", "record_key"], "full").fillna(0, ["t", "f"])
    return both.groupBy("page_id").agg(F.sum(F.least("t", "f")).alias("tp"), F.sum(F.greatest(F.col("f") - F.col("t"), F.lit(0))).alias("fp"), F.sum(F.greatest(F.col("t") - F.col("f"), F.lit(0))).alias("fn"))


def precision_recall(confusion: DataFrame, *by: str) -> DataFrame:
    """tp, fp, fn, and precision, recall and their harmonic mean: over all records (micro) and as means over pages (macro)."""
    p, r = F.try_divide("tp", F.col("tp") + F.col("fp")), F.try_divide("tp", F.col("tp") + F.col("fn"))
    out = confusion.withColumns({"_p": p, "_r": r}).groupBy(*by).agg(F.sum("tp").alias("tp"), F.sum("fp").alias("fp"), F.sum("fn").alias("fn"), F.avg("_p").alias("macro_precision"), F.avg("_r").alias("macro_recall"))
    out = out.withColumns({"precision": p, "recall": r})
    return out.withColumn("f1", F.when(F.col("tp") > 0, 2 * F.col("tp") / (2 * F.col("tp") + F.col("fp") + F.col("fn"))))


def repeat_counts(nodes: DataFrame) -> DataFrame:
    """How many nodes occur more often in the tree than without overlap."""
    return nodes.agg(F.count(F.lit(1)).alias("nodes"), F.sum("occ").alias("occ"), F.sum("real_occ").alias("real_occ"), F.count_if(F.col("occ") > F.col("real_occ")).alias("overlapping"))


def noise_level(regions: DataFrame) -> DataFrame:
    """page_id, region_id, noise: share of a region's span that no match covers."""
    span = F.col("end_pos") - F.col("start_pos") + 1
    return regions.select("page_id", "region_id", ((span - F.col("n_records") * F.size("pattern")) / span).alias("noise"))


def observation_report(regions: DataFrame, pages: DataFrame) -> DataFrame:
    """What is said of data regions, over all pages: few per page, apart, two or more records and ids, short patterns, little noise."""
    per_page = regions.groupBy("page_id").agg(F.count(F.lit(1)).alias("regions"))
    apart = regions.alias("a").join(regions.alias("b"), F.expr("a.page_id = b.page_id and a.region_id < b.region_id and a.start_pos <= b.end_pos and b.start_pos <= a.end_pos"), "left_semi").agg(F.count(F.lit(1)).alias("meeting"))
    most = pages.select("page_id").join(per_page, "page_id", "left").agg(F.count(F.lit(1)).alias("pages"), F.count("regions").alias("pages_with_regions"), F.coalesce(F.max("regions"), F.lit(0)).alias("most_regions"))
    of = regions.agg(F.count(F.lit(1)).alias("regions"), F.min("n_records").alias("least_records"), F.min(F.size(F.array_distinct("pattern"))).alias("least_distinct"), F.max(F.size("pattern")).alias("longest"))
    noise = noise_level(regions).agg(F.round(F.avg("noise"), 6).alias("mean_noise"))
    one = F.lit(1).alias("_one")
    out = most.select("*", one)
    for other in (of, apart, noise):
        out = out.join(other.select("*", one), "_one")
    return out.drop("_one")


def cost_profile(seqs: DataFrame, nodes: DataFrame) -> DataFrame:
    """Slope and correlation of nodes and of all their starts against the length of the sequence."""
    per = nodes.groupBy("page_id").agg(F.count(F.lit(1)).alias("nodes"), F.sum("occ").alias("starts"))
    both = seqs.select("page_id", F.size("seq").alias("n")).join(per, "page_id")
    return both.agg(F.count(F.lit(1)).alias("pages"), F.max("n").alias("longest"), F.sum("nodes").alias("nodes"), F.sum("starts").alias("starts"), F.round(F.regr_slope("nodes", "n"), 6).alias("nodes_slope"), F.round(F.regr_slope("starts", "n"), 6).alias("starts_slope"), F.round(F.corr("starts", "n"), 6).alias("starts_corr"))
