"""Path dictionaries, signals and their similarity, as relations."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def path_dictionary(nodes: DataFrame) -> DataFrame:
    """page_id, path, path_id (by first appearance on the page), first_pos, n."""
    seen = nodes.groupBy("page_id", "path").agg(F.min("pos").alias("first_pos"), F.count(F.lit(1)).cast("int").alias("n"))
    return seen.withColumn("path_id", F.row_number().over(Window.partitionBy("page_id").orderBy("first_pos")))


def corpus_path_dictionary(nodes: DataFrame) -> DataFrame:
    """One id space for all pages: a hash of the path, so that no global order is needed; pages and nodes that have it."""
    return nodes.groupBy("path").agg(F.xxhash64(F.first("path")).alias("path_id"), F.count_distinct("page_id").alias("pages"), F.count(F.lit(1)).alias("n"))


def sequences_from_nodes(nodes: DataFrame) -> DataFrame:
    """page_id and seq, by joins and a group: the relational form of page_sequence."""
    ids = nodes.join(path_dictionary(nodes).select("page_id", "path", "path_id"), ["page_id", "path"])
    return ids.groupBy("page_id").agg(F.sort_array(F.collect_list(F.struct("pos", "path_id"))).alias("_s")).select("page_id", F.col("_s.path_id").alias("seq"))


def visual_signals(seqs: DataFrame, dense: bool = False) -> DataFrame:
    """page_id, path_id, m (length of the sequence), positions, and with dense the 0/1 vector bits."""
    hits = seqs.select("page_id", F.size("seq").alias("m"), F.posexplode("seq").alias("_at", "path_id"))
    out = hits.groupBy("page_id", "path_id").agg(F.first("m").alias("m"), F.sort_array(F.collect_list(F.col("_at") + 1)).alias("positions"))
    if dense:
        out = out.withColumn("bits", F.transform(F.sequence(F.lit(1), F.col("m")), lambda j: F.array_contains("positions", j).cast("int")))
    return out


def signal_matrix_view(signals: DataFrame) -> DataFrame:
    """A line of # and . per path."""
    return signals.select("page_id", "path_id", F.array_join(F.transform(F.sequence(F.lit(1), F.col("m")), lambda j: F.when(F.array_contains("positions", j), "#").otherwise(".")), "").alias("line"))


def signal_similarity(signals: DataFrame, eps: float = 0.1) -> DataFrame:
    """page_id, path_a < path_b, offset, interleave and sim of every two paths of a page (see functions.baselines)."""
    a = signals.select("page_id", F.col("path_id").alias("path_a"), F.col("positions").alias("a"))
    b = signals.select("page_id", F.col("path_id").alias("path_b"), F.col("positions").alias("b"))
    both = a.join(b, "page_id").filter("path_a < path_b")
    mean = lambda x: F.aggregate(x, F.lit(0.0), lambda s, v: s + v) / F.size(x)

    def spread(x: str, y: str):
        edges = F.concat(F.array(F.lit(0)), F.col(x), F.array(F.lit(1 << 30)))
        counts = F.transform(F.sequence(F.lit(1), F.size(x) + 1), lambda i: F.size(F.filter(y, lambda p: (p >= F.element_at(edges, i)) & (p < F.element_at(edges, i + 1)))).cast("double"))
        squares = F.aggregate(counts, F.lit(0.0), lambda s, v: s + v * v) / F.size(counts)
        return squares - mean(counts) * mean(counts)

    both = both.withColumns({"offset": F.abs(mean(F.col("a")) - mean(F.col("b"))), "interleave": F.greatest(spread("a", "b"), spread("b", "a"))})
    return both.select("page_id", "path_a", "path_b", "offset", "interleave", (F.lit(eps) / (F.col("offset") * F.col("interleave") + eps)).alias("sim"))
