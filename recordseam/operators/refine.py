"""The four filters over node tables, in SQL functions. The fused kernel (plans.pipeline) gives the same results without shuffles."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from recordseam.operators.dom import per_row


def real_occurrences(nodes: DataFrame) -> DataFrame:
    """Adds real_starts (matches from the left that do not overlap) and real_occ."""
    none = F.array().cast("array<int>")
    greedy = F.aggregate(
        "starts",
        F.struct(F.lit(0).alias("free"), none.alias("taken")),
        lambda a, s: F.when(s >= a["free"], F.struct((s + F.col("node_len")).alias("free"), F.concat(a["taken"], F.array(s)).alias("taken"))).otherwise(a),
        lambda a: a["taken"],
    )
    return nodes.withColumn("real_starts", greedy).withColumn("real_occ", F.size("real_starts"))


def node_filter(nodes: DataFrame, min_occ: int = 2, min_distinct: int = 2, max_len: int = 40, prunes: tuple[str, ...] = ("occ", "distinct", "length")) -> DataFrame:
    """Keeps nodes that repeat, have enough different ids and are short enough; prunes names those of the three to apply."""
    tests = {"occ": F.col("occ") >= min_occ, "distinct": F.size(F.array_distinct("node_seq")) >= min_distinct, "length": F.size("node_seq") <= max_len}
    for name in prunes:
        nodes = nodes.filter(tests[name])
    return nodes


def gaps(nodes: DataFrame) -> DataFrame:
    """Adds gaps, an array of (start, size) of the stretches between real matches."""
    pairs = F.transform(F.sequence(F.lit(1), F.greatest(F.size("real_starts") - 1, F.lit(1))), lambda i: F.struct((F.get("real_starts", i - 1) + F.col("node_len")).alias("start"), (F.get("real_starts", i) - F.get("real_starts", i - 1) - F.col("node_len")).alias("size")))
    return nodes.withColumn("gaps", F.filter(pairs, lambda g: g["size"] > 0))


def valid_rate(nodes: DataFrame, gap_weight: str = "runs") -> DataFrame:
    """Adds valid_rate: matches / (matches + gaps); with gap_weight "ids" a gap counts by its length."""
    noise = F.size("gaps") if gap_weight == "runs" else F.aggregate("gaps", F.lit(0), lambda a, g: a + g["size"])
    return nodes.withColumn("valid_rate", F.col("real_occ") / (F.col("real_occ") + noise))


def gap_filter(nodes: DataFrame, threshold: float = 0.75, strict: bool = False) -> DataFrame:
    return nodes.filter(F.size("gaps") == 0) if strict else nodes.filter(F.col("valid_rate") >= threshold)


def is_power(ids: str | Column = "node_seq") -> Column:
    """Whether a list is a repetition of a shorter one."""
    p, n = F.col(ids) if isinstance(ids, str) else ids, F.size(ids)
    tried = F.sequence(F.lit(1), F.greatest(F.floor(n / 2).cast("int"), F.lit(1)))
    return (n > 1) & F.exists(tried, lambda d: (n % d == 0) & (F.slice(p, 1, n - d) == F.slice(p, d + 1, n - d)))


def repeating_filter(nodes: DataFrame) -> DataFrame:
    return nodes.filter(~is_power())


def rotate_right(ids: Column, k: Column) -> Column:
    """The last k ids moved to the head, one at a time from the tail."""
    n = F.size(ids)
    return F.when(k % n == 0, ids).otherwise(F.concat(F.slice(ids, n - k % n + 1, k % n), F.slice(ids, 1, n - k % n)))


def qualified(ids: Column) -> Column:
    """The first right rotation that begins with the least id: the tail from its last place goes first."""
    least, n = F.array_min(ids), F.size(ids)
    from_tail = F.array_position(F.reverse(ids), least).cast("int")  # ids from its last place to the end
    return F.when(F.get(ids, F.lit(0)) == least, ids).otherwise(F.concat(F.slice(ids, n - from_tail + 1, from_tail), F.slice(ids, 1, n - from_tail)))


def tree_filter(nodes: DataFrame, seqs: DataFrame, min_occ: int = 2, gap_weight: str = "runs", key: str = "page_id") -> DataFrame:
    """Rotates patterns until they begin with their least id, counts those that turned anew, and drops copies."""
    turned = nodes.withColumn("_new", qualified(F.col("node_seq")))
    same = turned.filter("_new = node_seq").drop("_new")
    other = turned.filter("_new != node_seq").select(key, F.col("_new").alias("node_seq")).distinct().join(same.select(key, "node_seq"), [key, "node_seq"], "left_anti").join(seqs.select(key, "seq"), key)
    n = F.size("node_seq")
    starts = F.filter(F.sequence(F.lit(1), F.greatest(F.size("seq") - n + 1, F.lit(1))), lambda i: F.slice("seq", i, n) == F.col("node_seq"))
    again = other.select(key, "node_seq", n.alias("node_len"), F.size(starts).alias("occ"), starts.alias("starts"), F.size(F.array_distinct("node_seq")).alias("n_distinct"))
    return same.unionByName(valid_rate(gaps(real_occurrences(again)), gap_weight).filter(F.col("real_occ") >= min_occ))


def refine(nodes: DataFrame, seqs: DataFrame, min_occ: int = 2, min_distinct: int = 2, max_len: int = 40, threshold: float = 0.75, strict: bool = False) -> DataFrame:
    """Node, gap, repeating and tree filter in this order, with the count of real matches after the first."""
    some = real_occurrences(node_filter(nodes, min_occ, min_distinct, max_len)).filter(F.col("real_occ") >= min_occ)
    some = repeating_filter(gap_filter(valid_rate(gaps(some)), threshold, strict))
    return tree_filter(some, seqs, min_occ)


def needs_rotation_paths(patterns: DataFrame) -> DataFrame:
    """Adds needs_rotation by the path rules to a table (node_seq, paths): a later path above the first, or parallel with a smaller id."""
    from recordseam.functions.sequences import needs_rotation

    return per_row(patterns, "node_seq array<int>, needs_rotation boolean", lambda s, p: [(s, needs_rotation(tuple(s), p))], "node_seq", "paths")
