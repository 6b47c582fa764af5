"""Mixing sources to target weights by systematic sampling, in DataFrame functions only.

Targets: each source has a share of the wanted total in proportion to its weight, but at most
``most`` times its own size; what a full source can't take goes to the others by weight.
That level is found in one pass over the sources sorted by the level at which they fill up.

Sampling: the documents of a source stand in a fixed order by size. Each expects
``target / source size`` copies; the running sum of these, moved by one offset per source, passes
a whole number once for each copy taken. Documents of like size stand together, so that the
words taken differ from the target by little more than one document.

The running sum needs no sorted source in one task: documents are counted by (source, block),
where a block is a narrow range of sizes and one of ``SPLITS`` hash classes in it; only these
counts, at most some thousands a source, are summed per source, and each block is then numbered
alone. So a source or a size that holds a third of all rows is still split.

Defined cases: null text has size 0; null source is a source of its own, after all others; a
null or repeated doc_id only affects the order; an empty table gives an empty table; columns of
the input named like ours are replaced.
"""

from __future__ import annotations

from math import ceil

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .shared import documents, settle

WEIGHTS = (5.0, 2.0, 1.0)
SHARE = 1.5
MOST = 2.0
SPLITS = 32
BLOCK_ROWS = 200_000
WORD = r"[^\x20\x09-\x0D]+"
OWN = ("size", "source_size", "weight", "target", "copies", "taken")


def n_words(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def text_digest(text: Column) -> Column:
    """Part of a row's place in its block, so that rows of one doc_id are spread too."""
    return F.md5(F.coalesce(text, F.lit("")))


def cyclic_weights(sizes: DataFrame, weights: tuple[float, ...] = WEIGHTS) -> DataFrame:
    """Weights dealt in turn to the sources in code point order, null last. sizes: a row per source."""
    turn = F.row_number().over(Window.orderBy(F.col("source").asc_nulls_last())) - 1
    return sizes.withColumn("weight", F.element_at(F.array(*map(F.lit, weights)), (turn % len(weights) + 1).cast("int")))


def targets(sizes: DataFrame, share: float = SHARE, most: float = MOST) -> DataFrame:
    """Adds target to a table of (source, source_size, weight), a row per source.

    Sources are sorted by most * size / weight, the level at which they are full. With the first
    k full, the others stand at level (total - sizes of these) / (their weights); a source is full
    if the level with all before it full reaches its own, and the first that isn't sets the level.
    """
    everything, by_level = Window.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing), Window.orderBy("_full", F.col("source").asc_nulls_last())
    before = by_level.rowsBetween(Window.unboundedPreceding, -1)
    room = most * F.col("source_size")
    ranked = (
        sizes.withColumn("_full", room / F.col("weight"))
        .withColumn("_total", share * F.sum("source_size").over(everything))
        .withColumn("_nth", F.row_number().over(by_level))
        .withColumn("_level", (F.col("_total") - F.coalesce(F.sum(room).over(before), F.lit(0.0))) / F.sum("weight").over(by_level.rowsBetween(Window.currentRow, Window.unboundedFollowing)))
        .withColumn("_first", F.min(F.when(F.col("_level") < F.col("_full"), F.struct("_nth", "_level"))).over(everything))
    )
    is_full = F.col("_first").isNull() | (F.col("_nth") < F.col("_first._nth"))
    return ranked.withColumn("target", F.when(is_full, room).otherwise(F.col("_first._level") * F.col("weight")).cast("double")).drop("_full", "_total", "_level", "_nth", "_first")


def _block(size: Column, tie: Column, splits: int) -> Column:
    """A number that rises with the size in steps of a sixteenth, split by hash within each step."""
    size = F.greatest(size, F.lit(1))
    octave = F.length(F.bin(size)) - 1
    step = F.call_function("shiftright", size * 16, octave) - 16
    return ((octave * 16 + step) * splits + F.conv(F.substring(tie, 1, 8), 16, 10).cast("long") % splits).cast("long")


def mix(docs: DataFrame, weights: DataFrame | tuple[float, ...] = WEIGHTS, share: float = SHARE, most: float = MOST, seed: int = 17, size: Column | None = None, digest: Column | None = None) -> DataFrame:
    """docs with size, source_size, weight, target, copies and taken (copies x size).

    weights: dealt in turn by code point of the source, or a table (source, weight).
    size, digest: words and text_digest of a document if they are known already, since docs is read three times.
    Blocks of like size are split so that even one that holds all rows has about BLOCK_ROWS in a task.
    """
    docs = docs.withColumns({"_size": n_words(F.col("text")) if size is None else size, "_digest": text_digest(F.col("text")) if digest is None else digest})
    kept = docs.drop(*OWN)
    splits = SPLITS * max(1, ceil(docs.count() / (SPLITS * BLOCK_ROWS)))
    tie = F.md5(F.concat(F.lit(f"{seed}:"), F.coalesce(F.col("doc_id").cast("string"), F.lit("")), F.lit(":"), F.col("_digest")))
    sized = kept.withColumnRenamed("_size", "size").withColumn("_tie", tie).drop("_digest").withColumn("_block", _block(F.col("size"), F.col("_tie"), splits))
    blocks = sized.groupBy("source", "_block").agg(F.count(F.lit(1)).alias("_n"), F.sum("size").alias("_words"))
    per_source = blocks.groupBy("source").agg(F.sum("_words").alias("source_size"))
    weighted = cyclic_weights(per_source, weights) if isinstance(weights, tuple) else per_source.join(weights.withColumnRenamed("source", "_of"), F.col("source").eqNullSafe(F.col("_of"))).drop("_of")
    aims = targets(weighted, share, most).withColumnRenamed("source", "_of")
    earlier = F.sum("_n").over(Window.partitionBy("source").orderBy("_block").rowsBetween(Window.unboundedPreceding, -1))
    placed = (
        blocks.withColumn("_before", F.coalesce(earlier, F.lit(0)))
        .join(aims, F.col("source").eqNullSafe(F.col("_of")))
        .select(F.col("source").alias("_of"), F.col("_block").alias("_at"), "_before", "source_size", "weight", "target")
    )
    numbered = sized.withColumn("_nth", F.row_number().over(Window.partitionBy("source", "_block").orderBy("size", "_tie", "doc_id")))
    at = F.col("_before") + F.col("_nth")
    rate = F.when(F.col("source_size") > 0, F.least(F.lit(most), F.col("target") / F.col("source_size"))).otherwise(0.0)
    offset = F.conv(F.substring(F.md5(F.concat(F.lit(f"{seed}"), F.coalesce(F.concat(F.lit("+"), "source"), F.lit("-")))), 1, 4), 16, 10).cast("long") / float(1 << 16)
    copies = (F.floor(at * rate + offset) - F.floor((at - 1) * rate + offset)).cast("long")
    return (
        numbered.join(placed, F.col("source").eqNullSafe(F.col("_of")) & (F.col("_block") == F.col("_at")))
        .withColumn("copies", copies)
        .withColumn("taken", F.col("copies") * F.col("size"))
        .drop("_of", "_at", "_before", "_nth", "_block", "_tie")
    )


def emit(mixed: DataFrame) -> DataFrame:
    """A row for each copy taken; the columns mix() added are gone."""
    return mixed.filter("copies > 0").withColumn("_copy", F.explode(F.sequence(F.lit(1), F.col("copies")))).drop("_copy", *OWN)


def op1_mix_sources(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = settle(documents(spark, sf_dir).select("doc_id", "source", n_words(F.col("text")).alias("words"), text_digest(F.col("text")).alias("digest")), "sizes")
    return mix(docs, size=F.col("words"), digest=F.col("digest")).select("doc_id", "size", "source_size", "target", "taken", "copies")


OP1_SQL = rf"""
with d as (select doc_id, source, len(regexp_extract_all(coalesce(text, ''), '{WORD}'))::bigint as size, md5('17:' || coalesce(doc_id::varchar, '') || ':' || md5(coalesce(text, ''))) as tie from documents),
p as (select {SPLITS} * greatest(1, ceil(count(*) / {SPLITS * BLOCK_ROWS}.0))::bigint as splits from documents),
o as (select *, length(bin(greatest(size, 1))) - 1 as octave from d),
b as (select *, (octave * 16 + ((greatest(size, 1) * 16) >> octave) - 16) * splits + ('0x' || substring(tie, 1, 8))::bigint % splits as block from o, p),
s as (select source, sum(size)::bigint as source_size from d group by source),
w as (select *, [5.0, 2.0, 1.0][(row_number() over (order by source nulls last) - 1) % 3 + 1]::double as weight from s),
f as (select *, 2.0::double * source_size / weight as fills from w),
r as (select *, row_number() over (order by fills, source nulls last) as nth, (1.5::double * sum(source_size) over ()
    - coalesce(sum(2.0::double * source_size) over (order by fills, source nulls last rows between unbounded preceding and 1 preceding), 0)) / sum(weight) over (order by fills, source nulls last rows between current row and unbounded following) as level from f),
x as (select min(nth) filter (level < fills) as k, arg_min(level, nth) filter (level < fills) as level from r),
t as (select r.source, source_size, case when k is null or nth < k then 2.0::double * source_size else x.level * weight end as target,
    ('0x' || substring(md5('17' || coalesce('+' || r.source, '-')), 1, 4))::bigint / 65536.0::double as start from r, x),
n as (select *, row_number() over (partition by source order by block, size, tie, doc_id) as pos from b),
j as (select doc_id, size, source_size, target, pos, start, case when source_size > 0 then least(2.0::double, target / source_size) else 0.0::double end as rate from n join t on n.source is not distinct from t.source)
select doc_id, size, source_size, target, (floor(pos * rate + start) - floor((pos - 1) * rate + start))::bigint as copies, (floor(pos * rate + start) - floor((pos - 1) * rate + start))::bigint * size as taken from j
"""
