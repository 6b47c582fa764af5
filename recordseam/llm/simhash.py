"""SimHash near-duplicates: fingerprints, links by multi-index hashing, components.

A bit of a fingerprint is 1 if it is set in over half of the XXH64 (seed 42) hashes of the text's shingles,
repeats counted. Fingerprints that differ in few bits are found through tables of their
halves, in which each stands under every half at most one bit away; the whole distance is then
checked, and links are drawn together into components.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .components import components
from .shared import documents, settle
from .text import slices, spread, utf8, words_of

SHINGLE, SEED = 4, 42


def fingerprints_of(texts: pa.Array, shingle: int = SHINGLE) -> np.ndarray:
    """Unsigned 64-bit fingerprint of each text of a LargeString array."""
    words, counts = words_of(texts, lower=True)
    offsets = np.frombuffer(words.buffers()[1], np.int64)
    size = np.diff(offsets)
    start = offsets[:-1] + np.arange(len(size))
    spaced = np.full(int(offsets[-1]) + len(size), 32, np.uint8)
    spaced[spread(start, size)] = np.frombuffer(words.buffers()[2] or b"", np.uint8)
    n = np.where(counts > 0, np.maximum(counts - shingle + 1, 1), 0)
    first = spread(np.cumsum(counts) - counts, n)
    last = first + np.repeat(np.minimum(counts, shingle), n) - 1
    data, digest = memoryview(spaced.tobytes()), xxhash.xxh64_intdigest
    hashes = np.fromiter((digest(data[a:b], SEED) for a, b in zip(start[first].tolist(), (start + size)[last].tolist(), strict=True)), np.uint64, len(first))
    return bits_of(hashes, n)


def bits_of(hashes: np.ndarray, n: np.ndarray) -> np.ndarray:
    """The bits set in over half of each run of n hashes; 0 for a run of none."""
    out, some = np.zeros(len(n), np.uint64), np.flatnonzero(n)
    if len(some):
        bits = np.unpackbits(hashes.astype("<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
        ones = np.add.reduceat(bits, (np.cumsum(n) - n)[some], axis=0, dtype=np.int32)
        out[some] = np.packbits(2 * ones > n[some, None], axis=1, bitorder="little").view("<u8")[:, 0]
    return out


def fingerprints(docs: DataFrame, shingle: int = SHINGLE) -> DataFrame:
    """doc_id and fingerprint (a long with the 64 bits) of every document."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch, "text", 2 << 20):
                found = fingerprints_of(utf8(part.column("text")), shingle)
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), pa.array(found.view(np.int64))], ["doc_id", "fingerprint"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, "doc_id long, fingerprint long")


def _balls(distinct: DataFrame) -> DataFrame:
    """For each fingerprint and each half of it the half itself and all halves that differ in one bit: 66 keys.

    Two fingerprints that differ in 4 bits or fewer differ in at most 2 bits in one half, and then a half one bit from both
    (or either itself) is a key of both. Keys hold the half's side in bit 32.
    """
    keys = []
    for side in (0, 1):
        half = F.shiftrightunsigned("fingerprint", 32 * side).bitwiseAND(F.lit(0xFFFFFFFF))
        keys += [half.bitwiseXOR(F.lit(flip)).bitwiseOR(F.lit(side << 32)) for flip in (0, *(1 << i for i in range(32)))]
    return distinct.select("fingerprint", F.explode(F.array(*keys)).alias("key"))


def linked(distinct: DataFrame, most: int = 4) -> DataFrame:
    """Pairs (a, b) of fingerprints, a < b, that differ in at most ``most`` (4 or fewer) bits, each once.

    Fingerprints may share many keys. Their pair counts under one: of the lower half if that differs
    in at most 2 bits, else of the upper; there under a's half, with the lowest of two differing bits flipped.
    Each side has 66 rows a fingerprint, of which Spark's estimate knows nothing: the hint keeps it from
    broadcasting a side, which the driver would hold whole.
    """
    if most > 4:
        raise ValueError("two halves with one flipped bit each reach 4 bits only")
    a, b = (_balls(distinct).withColumnsRenamed({"fingerprint": name}) for name in "ab")
    low, differs = F.lit(0xFFFFFFFF), F.col("a").bitwiseXOR(F.col("b"))
    upper = F.bit_count(differs.bitwiseAND(low)) > 2
    half = lambda x: F.when(upper, F.shiftrightunsigned(x, 32)).otherwise(x.bitwiseAND(low))
    flip = F.when(F.bit_count(half(differs)) == 2, half(differs).bitwiseAND(-half(differs))).otherwise(F.lit(0))
    first = half(F.col("a")).bitwiseXOR(flip).bitwiseOR(F.when(upper, F.lit(1 << 32)).otherwise(F.lit(0)))
    return a.hint("merge").join(b, "key").filter((F.col("a") < F.col("b")) & (F.bit_count(differs) <= most) & (F.col("key") == first)).select("a", "b")


def near_groups(docs: DataFrame, shingle: int = SHINGLE, most: int = 4) -> DataFrame:
    """doc_id, fingerprint, component_id (smallest doc_id reachable over links) of every document of docs (doc_id, text).

    Documents with the same fingerprint are one node of the graph, so copies cost nothing.
    Defined cases: a null text has no words; texts without words have fingerprint 0; null
    doc_ids are ignored in the minimum; an empty table gives an empty table; only doc_id and text are read.
    """
    prints = settle(fingerprints(docs, shingle), "fingerprints")
    distinct = settle(prints.groupBy("fingerprint").agg(F.min("doc_id").alias("least")), "distinct")
    roots = components(linked(distinct.select("fingerprint"), most))
    nodes = roots.unionByName(roots.select(F.col("root").alias("node"), "root").distinct())
    least = settle(nodes.join(distinct, F.col("node") == F.col("fingerprint")).groupBy("root").agg(F.min("least").alias("component_id")), "components")
    grouped = nodes.join(least, "root").select("node", "component_id")
    named = distinct.join(grouped, F.col("fingerprint") == F.col("node"), "left").select("fingerprint", F.coalesce("component_id", "least").alias("component_id"))
    return prints.join(settle(named, "named"), "fingerprint").select("doc_id", "fingerprint", "component_id")  # two tables: a join that may split a large group


def keep_one(docs: DataFrame, shingle: int = SHINGLE, most: int = 4) -> DataFrame:
    """The documents whose doc_id is the smallest of their group, columns as given; of rows with the same doc_id all stay."""
    stays = near_groups(docs, shingle, most).filter(F.col("doc_id").eqNullSafe(F.col("component_id"))).select(F.col("doc_id").alias("_stays")).distinct()
    return docs.join(stays, F.col("doc_id").eqNullSafe(F.col("_stays")), "left_semi")


def op6_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = near_groups(documents(spark, sf_dir))
    return found.select("doc_id", F.lpad(F.lower(F.hex("fingerprint")), 16, "0").alias("fingerprint"), "component_id")
