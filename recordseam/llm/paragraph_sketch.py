"""Document fingerprints as invertible Bloom lookup sketches of paragraph digests, in DataFrame functions only.

A text falls into paragraphs: pieces of at most ``WORDS`` words of a line, with the white space that follows.
The key of a paragraph is a digest of it and of how often it stood before in the text, so that
keys of a text are all different. A sketch has three tables of ``2^bits`` cells; each key is added
to one cell of each, and a cell holds the number, the xor of the keys and the xor of their checks.
Sketches of two versions are subtracted cell by cell. A cell whose number is 1 or -1 and whose check
fits its key is pure: it gives up that key, which is taken from its other two cells, and so on.
If cells remain that way, the versions are compared again with larger sketches, at most ``TRIES`` times in all;
what does not come apart even then (never seen) is compared key by key. The stored fingerprint has ``2^BITS`` cells
a table and is the first sketch tried. Tasks are dealt by the cells to be made, about ``TASK_CELLS`` for each.

Likeness: 1 - (keys in one version only) / (keys of both), 1 for two texts without paragraphs.

The document after a given one in descending doc_id comes from windows over ranges of doc_id (two levels
of quantiles, about 16 ranges for each shuffle partition), joined up at their ends: no task sees all ids. An id
that fills whole quantiles is split further by the hash of the text.

Defined cases: null text is the empty text; null doc_id comes last; rows with the same doc_id are ordered by a
hash of the text; a single document follows itself; an empty table gives an empty table; other columns are not read.
"""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce
from math import ceil, sqrt

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .shared import documents, partitions, settle

WORDS, BITS, GROW_BITS, ROUNDS, TABLES, TRIES, TASK_CELLS = 24, 4, 2, 6, 3, 5, 1 << 17
FEW = 50_000  # failed pairs whose numbers (20 bytes each) are broadcast; more are joined by a shuffle
PIECE = r"(?:[^ \n]+ *){1,%d}\n*"
ROW = ["_range", "_nth"]
FIRST_ID = -(1 << 63)
# A cell's number: comparison, bits of a place, table, place. Table TABLES counts the keys that were found.
PAIR_AT, BITS_AT, TABLE_AT = 56, 50, 48
SPLIT = 1 << 24  # more than the parts of one id
BASE = -(1 << BITS_AT)  # the part that all cells of a sketch share


def keys_of(text: Column, words: int = WORDS) -> Column:
    """The different keys of a text's paragraphs."""
    digests = F.array_sort(F.transform(F.regexp_extract_all(text, F.lit(PIECE % words), F.lit(0)), lambda x: F.xxhash64(x)))
    numbered = lambda d: F.transform(d, lambda x, i: F.xxhash64(x, i.cast("long") - F.array_position(d, x)))
    return F.element_at(F.transform(F.array(digests), numbered), 1)  # the outer transform only names the digests


def base_of(pair: Column, bits: Column) -> Column:
    """What the numbers of all cells of one sketch begin with."""
    return F.shiftleft(pair.cast("long"), PAIR_AT).bitwiseOR(F.shiftleft(bits.cast("long"), BITS_AT))


def _cells(key: Column, base: Column) -> Column:
    """A key's three cells."""
    bits = F.shiftright(base, BITS_AT).bitwiseAND(F.lit((1 << (PAIR_AT - BITS_AT)) - 1)).cast("int")
    last = F.call_function("shiftleft", F.lit(1).cast("long"), bits) - 1
    return F.array(*[F.xxhash64(key, F.lit(t)).bitwiseAND(last).bitwiseOR(base).bitwiseOR(F.lit(t << TABLE_AT)) for t in range(TABLES)])


def _table(cell: Column) -> Column:
    return F.shiftright(cell, TABLE_AT).bitwiseAND(F.lit(3))


def _check(key: Column) -> Column:
    return F.xxhash64(key, F.lit("check")).bitwiseAND(F.lit(0xFFFFFFFF))


def sketch(rows: DataFrame, by: list[str]) -> DataFrame:
    """Cells (by, cell, n, k, c) of rows (by, base, key, sign). No shuffle if rows are dealt by ``by``."""
    cells = rows.select(*by, "key", "sign", F.explode(_cells(F.col("key"), F.col("base"))).alias("cell"))
    return cells.groupBy(*by, "cell").agg(F.sum("sign").alias("n"), F.bit_xor("key").alias("k"), F.bit_xor(_check(F.col("key"))).alias("c"))


def peel(cells: DataFrame, by: list[str], rounds: int = ROUNDS) -> DataFrame:
    """Per by and pair: found (keys in one version only) and left (cells that did not come apart).

    Each round takes the pure cells of one table; a key stands once in a table, so none is taken twice.
    """
    entry = lambda cell, n, k, c: F.struct(cell.alias("cell"), n.alias("n"), k.alias("k"), c.alias("c"))
    zero, one = F.lit(0).cast("long"), F.lit(1).cast("long")
    now = cells.filter("n != 0 or k != 0 or c != 0")
    for r in range(rounds):
        table = r % TABLES
        cell, n, k, c = (F.col(x) for x in ("cell", "n", "k", "c"))
        pure = (_table(cell) == table) & (F.abs(n) == 1) & (c == _check(k))
        base = cell.bitwiseAND(F.lit(BASE))
        others = [entry(F.element_at(_cells(k, base), t + 1), -n, k, c) for t in range(TABLES) if t != table]
        found = entry(base.bitwiseOR(F.lit(TABLES << TABLE_AT)), one, zero, zero)
        out = F.when(pure, F.array(found, *others)).otherwise(F.array(entry(cell, n, k, c)))
        now = now.select(*by, F.explode(out).alias("_e")).select(*by, "_e.*")
        now = now.groupBy(*by, "cell").agg(F.sum("n").alias("n"), F.bit_xor("k").alias("k"), F.bit_xor("c").alias("c"))
        now = now.filter("n != 0 or k != 0 or c != 0")
    told = _table(F.col("cell")) == TABLES
    pair = F.shiftright("cell", PAIR_AT).cast("int").alias("pair")
    return now.groupBy(*by, pair).agg(F.sum(F.when(told, F.col("n")).otherwise(0)).alias("found"), F.count_if(~told).alias("left"))


def differing(table: DataFrame, pairs: list[tuple[str, str]], bits: int = BITS, tries: int = TRIES) -> DataFrame:
    """ROW, pair (its place in pairs) and differing, the number of keys in one version only.

    table: ROW and arrays of keys; pairs: names of the two arrays to compare. Pairs without any difference have no row.
    """
    spark, done, failed = table.sparkSession, [], None
    version = lambda i, sign, name, most: F.struct(F.lit(i).alias("pair"), F.lit(sign).cast("long").alias("sign"), F.col(name).alias("keys"), most.alias("most"))
    both = F.array(*[version(i, sign, name, F.greatest(F.size(a), F.size(b))) for i, (a, b) in enumerate(pairs) for sign, name in ((1, a), (-1, b))])
    for again in range(tries + 1):
        if failed is None:
            wanted, size = both, F.lit(bits)
        else:
            wanted = F.filter(both, lambda v: F.array_contains("_again", v["pair"]))
            size = F.greatest(F.lit(bits), F.ceil(F.log2(4.0 * F.greatest(F.col("_v.most"), F.lit(1)))).cast("int")) + F.lit(GROW_BITS * (again - 1))
            marked = failed.groupBy(*ROW).agg(F.collect_set("pair").alias("_again"))
            few = failed.limit(FEW + 1).count() <= FEW
        if again == tries:  # key by key
            apart = [F.when(F.array_contains("_again", i), F.struct(F.lit(i).alias("pair"), (F.size(F.array_except(a, b)) + F.size(F.array_except(b, a))).cast("long").alias("differing"))) for i, (a, b) in enumerate(pairs)]
            done.append(table.join(marked, ROW).select(*ROW, F.explode(F.filter(F.array(*apart), lambda x: x.isNotNull())).alias("_d")).select(*ROW, "_d.*"))
            break
        if failed is None:
            made = TABLES * F.aggregate(both, F.lit(0).cast("long"), lambda n, v: n + F.size(v["keys"]))
            sums = table.agg(F.sum(F.least(F.lit(TABLES * len(pairs) << bits).cast("long"), made)).alias("first"), F.sum(made).alias("later")).first()
        cells = (sums["first"] if failed is None else sums["later"]) or 0
        tasks = max(partitions(spark), ceil(cells / TASK_CELLS))
        if failed is None:
            dealt = table.repartition(tasks, *ROW)
        elif few:
            dealt = table.join(F.broadcast(marked), ROW).repartition(tasks, *ROW)
        else:  # both sides are dealt once, for the join and for what follows
            dealt = table.repartition(tasks, *ROW).join(marked.hint("shuffle_hash"), ROW)
        versions = dealt.select(*ROW, F.explode(wanted).alias("_v"))
        keys = versions.select(*ROW, base_of(F.col("_v.pair"), size).alias("base"), "_v.sign", F.explode("_v.keys").alias("key"))
        # A task works its parts off one after the other, so that few files are written but little is held.
        outcome = settle(peel(sketch(keys, ROW), ROW).coalesce(partitions(spark)), "peeled")
        done.append(outcome.filter("left = 0").select(*ROW, "pair", F.col("found").alias("differing")))
        failed = outcome.filter("left > 0").select(*ROW, "pair")
        if failed.isEmpty():
            break
    return reduce(DataFrame.unionByName, done)


def followed(docs: DataFrame, derive: Callable[[DataFrame], DataFrame] = lambda df: df) -> DataFrame:
    """docs (doc_id, text) and what derive adds, with ROW and next: the next document in descending doc_id, as a struct."""
    width = max(2, ceil(sqrt(16 * partitions(docs.sparkSession))))
    share = F.array(*[F.lit(i / width) for i in range(1, width)])
    above = lambda bounds, x: F.size(F.filter(bounds, lambda b: b >= x)).cast("long")
    times = lambda bounds, x: F.greatest(F.lit(1), F.size(F.filter(bounds, lambda b: b == x)))
    known = lambda df: df.withColumn("_id", F.coalesce("doc_id", F.lit(FIRST_ID)))
    bounds = known(docs.select("doc_id")).agg(F.percentile_approx("_id", share, F.lit(10_000))).first()[0] or []  # fewer than width numbers
    outer = F.array(*map(F.lit, bounds)).cast("array<bigint>")
    coarse = above(outer, F.col("_id"))
    fine = known(docs.select("doc_id")).withColumn("_of", coarse).groupBy("_of").agg(F.percentile_approx("_id", share, F.lit(10_000)).alias("_bounds"))

    def ranged(df: DataFrame) -> DataFrame:
        found = known(df).withColumn("_of", coarse).join(F.broadcast(fine), "_of")  # at most width rows
        tie = F.xxhash64("text")
        parts = times(outer, F.col("_id")) * times(F.col("_bounds"), F.col("_id"))  # 1 unless the id fills whole quantiles
        part = parts - 1 - F.floor((tie / 2.0**64 + 0.5) * parts)
        range_ = (F.col("_of") * (width + 1) + above(F.col("_bounds"), F.col("_id"))) * SPLIT + F.when(parts > 1, F.greatest(part, F.lit(0))).otherwise(SPLIT - 1)
        return found.withColumns({"_range": range_, "_place": F.struct(F.col("_id"), tie.alias("tie"))}).drop("_of", "_bounds", "_id")

    rows = ranged(docs)
    firsts = rows.groupBy("_range").agg(F.max("_place").alias("_place"))  # a row for each range
    ordered = Window.orderBy("_range")
    firsts = firsts.withColumn("_before", F.coalesce(F.lag("_range").over(ordered), F.max("_range").over(Window.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing))))
    heads = derive(rows.join(F.broadcast(firsts.drop("_range")), "_place").dropDuplicates(["_before"]))
    columns = [c for c in heads.columns if c not in ("_place", "_range", "_before")]
    heads = heads.select(F.col("_before").alias("_range"), F.struct(*columns).alias("_head"))
    order = Window.partitionBy("_range").orderBy(F.col("_place").desc())
    placed = derive(rows).withColumns({"_nth": F.row_number().over(order), "next": F.lead(F.struct(*columns)).over(order)})
    return placed.join(heads, "_range").select(*columns, *ROW, F.coalesce("next", "_head").alias("next"))


def edited(text: Column, following: Column) -> Column:
    """The text with the last half of its code points replaced by the first as many of the following text."""
    n = F.char_length(text)
    half = F.floor(n / 2).cast("int")
    return F.concat(F.substring(text, F.lit(1), n - half), F.substring(following, F.lit(1), half))


def fingerprints(table: DataFrame, columns: list[str], bits: int = BITS) -> DataFrame:
    """ROW and for each array of keys its sketch as text: cells in order, each as table, place, number, keys and checks in hex."""
    dealt = table.select(*ROW, *columns).repartition(partitions(table.sparkSession), *ROW)
    versions = dealt.select(*ROW, F.explode(F.array(*[F.struct(F.lit(i).alias("version"), F.col(c).alias("keys")) for i, c in enumerate(columns)])).alias("_v"))
    keys = versions.select(*ROW, base_of(F.col("_v.version"), F.lit(bits)).alias("base"), F.lit(1).cast("long").alias("sign"), F.explode("_v.keys").alias("key"))
    place = F.shiftleft(_table(F.col("cell")), bits).bitwiseOR(F.col("cell").bitwiseAND(F.lit((1 << bits) - 1)))
    cell = F.concat(F.lpad(F.hex(place), 2, "0"), F.lit(":"), F.hex("n"), F.lit(":"), F.lpad(F.hex("k"), 16, "0"), F.lpad(F.hex("c"), 8, "0"))
    texts = [F.array_join(F.array_sort(F.collect_list(F.when(F.shiftright("cell", PAIR_AT) == i, cell))), ",").alias(c) for i, c in enumerate(columns)]
    return sketch(keys, ROW).groupBy(*ROW).agg(*texts)


def op7_paragraph_sketch(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir).select("doc_id", F.coalesce("text", F.lit("")).alias("text"))
    rows = followed(docs, lambda df: df.withColumn("keys", keys_of(F.col("text"))))
    changed = rows.withColumn("edited", edited(F.col("text"), F.col("next.text")))
    table = settle(
        changed.select(*ROW, "doc_id", F.char_length("text").cast("long").alias("n_chars"), F.sha2(F.col("edited").cast("binary"), 256).alias("edited_sha256"), "keys", keys_of(F.col("edited")).alias("edited_keys"), F.col("next.keys").alias("next_keys")),
        "versions",
    )
    found = differing(table, [("keys", "edited_keys"), ("keys", "next_keys")])
    wide = found.groupBy(*ROW).agg(*[F.sum(F.when(F.col("pair") == i, F.col("differing"))).alias(c) for i, c in enumerate(("_edited", "_next"))])
    prints = fingerprints(table, ["keys", "edited_keys"]).withColumnsRenamed({"keys": "fingerprint", "edited_keys": "edited_fingerprint"})
    like = lambda d, other: F.when(F.size("keys") + F.size(other) == 0, 1.0).otherwise(1.0 - F.coalesce(d, F.lit(0)) / (F.size("keys") + F.size(other)))
    measured = table.join(wide, ROW, "left").select(*ROW, "doc_id", "n_chars", "edited_sha256", like("_edited", "edited_keys").alias("near_edited"), like("_next", "next_keys").alias("near_next"))
    return measured.hint("shuffle_hash").join(prints, ROW, "left").select("doc_id", "n_chars", "edited_sha256", F.coalesce("fingerprint", F.lit("")).alias("fingerprint"), F.coalesce("edited_fingerprint", F.lit("")).alias("edited_fingerprint"), "near_edited", "near_next")
