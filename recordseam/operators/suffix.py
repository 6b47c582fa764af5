"""Node tables of suffix trees, in three engines that agree."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from recordseam.functions.sequences import SuffixTree, nodes_of
from recordseam.operators.dom import per_row

NODE_TABLE = "node_seq array<int>, node_len int, occ int, starts array<int>, n_distinct int"


def suffixes(seqs: DataFrame, key: str = "page_id") -> DataFrame:
    """All suffixes of each sequence; quadratic output, for showing only."""
    return seqs.filter(F.size("seq") > 0).select(key, F.posexplode(F.transform(F.sequence(F.lit(1), F.size("seq")), lambda i: F.slice("seq", i, F.size("seq")))).alias("_at", "suffix")).select(key, (F.col("_at") + 1).alias("start"), "suffix")


def node_table(seqs: DataFrame, engine: str = "array", max_len: int | None = None, key: str = "page_id", key_type: str = "long") -> DataFrame:
    """key, node_seq, node_len, occ, starts, n_distinct of every branching node of each sequence's suffix tree.

    engine: "array" (suffix array) and "tree" (online tree) in Arrow kernels without a shuffle; "windows"
    counts all windows in SQL functions and needs max_len (40 n rows at its usual 40).
    """
    if engine == "windows":
        return _windows(seqs, max_len or 40, key)
    row = lambda k, s: ((k, list(x.ids), len(x.ids), x.occ, list(x.starts), len(set(x.ids))) for x in nodes_of(s or [], engine, max_len))
    return per_row(seqs, f"{key} {key_type}, {NODE_TABLE}", row, key, "seq")


def _windows(seqs: DataFrame, max_len: int, key: str) -> DataFrame:
    n = F.size("seq")
    at = seqs.filter(n > 0).select(key, "seq", F.explode(F.sequence(F.lit(1), n)).alias("start"))
    longest = F.least(F.lit(max_len), F.size("seq") - F.col("start") + 1)
    cut = at.select(key, "start", F.explode(F.transform(F.sequence(F.lit(1), longest), lambda s: F.struct(F.slice("seq", F.col("start"), s).alias("node_seq"), F.coalesce(F.get("seq", F.col("start") + s - 1), F.lit(-1)).alias("after")))).alias("_w"))
    grouped = cut.groupBy(key, F.col("_w.node_seq").alias("node_seq")).agg(F.count(F.lit(1)).cast("int").alias("occ"), F.count_distinct("_w.after").alias("_followers"), F.sort_array(F.collect_list("start")).alias("starts"))
    return grouped.filter("occ > 1 and _followers > 1").select(key, "node_seq", F.size("node_seq").alias("node_len"), "occ", "starts", F.size(F.array_distinct("node_seq")).alias("n_distinct"))


def leaves(seqs: DataFrame, key: str = "page_id") -> DataFrame:
    """The leaves: suffixes that occur once, with their starts."""
    return per_row(seqs, f"{key} long, node_seq array<int>, start int", lambda k, s: ((k, list(x.ids), x.starts[0]) for x in SuffixTree(s or []).nodes(leaves=True)), key, "seq")


def generalized_node_table(seqs: DataFrame, by: str = "host", max_len: int = 40) -> DataFrame:
    """One tree over all sequences of a group: by, node_seq, occ (in all), pages.

    seqs needs ids that mean the same in the whole group (corpus ids). Equal sequences of a group are counted first and
    cut once, since pages of one template have the same. Nodes are found as windows that are summed before the shuffle,
    so a group of any size fits: no tree of a group is ever built in one task.
    """
    once = seqs.filter(F.size("seq") > 0).groupBy(by, "seq").agg(F.count(F.lit(1)).alias("_pages"))
    at = once.withColumn("_of", F.md5(F.to_json("seq"))).select(by, "_of", "_pages", "seq", F.explode(F.sequence(F.lit(1), F.size("seq"))).alias("start"))
    longest = F.least(F.lit(max_len), F.size("seq") - F.col("start") + 1)
    end = F.lit(-1).cast(seqs.schema["seq"].dataType.elementType)
    window = lambda s: F.struct(F.slice("seq", F.col("start"), s).alias("node_seq"), F.coalesce(F.get("seq", F.col("start") + s - 1), end).alias("after"))
    cut = at.select(by, "_of", "_pages", F.explode(F.transform(F.sequence(F.lit(1), longest), window)).alias("_w")).select(by, "_of", "_pages", "_w.*")
    per_page = cut.groupBy(by, "node_seq", "_of", "_pages").agg(F.count(F.lit(1)).alias("n"), F.min("after").alias("lo"), F.max("after").alias("hi"))
    out = per_page.groupBy(by, "node_seq").agg(F.sum(F.col("n") * F.col("_pages")).alias("occ"), F.sum("_pages").alias("pages"), F.min("lo").alias("_lo"), F.max("hi").alias("_hi"))
    return out.filter("occ > 1 and _lo != _hi").drop("_lo", "_hi")
