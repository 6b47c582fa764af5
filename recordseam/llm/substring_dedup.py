"""Removal of repeated passages: FM-index shards and matching statistics.

A window is ``WINDOW`` words of one document; words covered by a window whose words also start anywhere else are
removed. No shard could hold all text and no document could be streamed past all shards, so pieces are routed by content:

1. Anchors. The anchor of a window is the least hash of its ``GRAM``-word grams. Equal windows have equal anchors, so a
   window whose anchor gram stands nowhere else cannot be repeated. Runs are consecutive windows with the same
   anchor (at most ``RUN`` of them); each document gives a narrow row per run: anchor, how often its gram stands in the run, digest of the run's words, place.
2. Runs stay whose anchor grams stand elsewhere too. Equal runs count as one with a weight; one of each is fetched as text.
3. Shards. Runs are dealt by anchor, so all windows that could be equal are in the same shard, each shard being an FM-index
   of at most about ``SHARD`` words. The shard's runs are streamed past it: backward search over its wavelet
   matrix gives matching statistics, and windows that occur twice or more by weight are reported.
   An anchor with more than ``HOT`` different runs (a very common passage with many different surroundings) is split: its
   windows are routed one by one by a hash of their words, equal ones drawn together before the shuffle.
4. The reported windows go back to all places of their runs and are joined with the documents.

Defined cases: null text has no words; a document below ``WINDOW`` words keeps all; equal windows within a document
count, overlapping ones too; equal or null doc_ids do not matter, rows are told apart by file and row; an empty
table gives an empty table; only doc_id and text are read.
"""

from __future__ import annotations

import gc
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .exact_dedup import with_places
from .fm_index import Index
from .shared import arrow_schema, documents, partitions, settle
from .text import coded, slices, spread, utf8, words_of

WINDOW, GRAM, RUN, HOT, SHARD = 35, 8, 64, 256, 400_000
_ODD, _MIX = 0x9E3779B97F4A7C15, 0xD6E8FEB86659FD93


def _powers(n: int, of: int) -> np.ndarray:
    return np.multiply.accumulate(np.r_[np.uint64(1), np.full(max(n - 1, 0), of, np.uint64)])[:n] if n else np.zeros(0, np.uint64)


def _mixed(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(32))) * np.uint64(_MIX)
    return x ^ (x >> np.uint64(29))


def _least(x: np.ndarray, width: int) -> np.ndarray:
    """Minimum over each ``width`` neighbours."""
    out, have = x, 1
    while 2 * have <= width:
        out, have = np.minimum(out[:-have], out[have:]), 2 * have
    return np.minimum(out[: len(x) - width + 1], out[width - have :]) if have < width else out


def runs_of(texts: pa.Array, window: int = WINDOW, gram: int = GRAM) -> dict[str, np.ndarray]:
    """text, first (word), n (windows), anchor, grams (that equal it) and digest of every run of windows of the texts."""
    none = {k: np.zeros(0, np.int64) for k in ("text", "first", "n", "anchor", "grams", "digest")}
    words, counts = words_of(texts)
    if len(words) < window:
        return none
    index, values = coded(words)
    of_word = np.fromiter((xxhash.xxh64_intdigest(w) for w in values.to_pylist()), np.uint64, len(values))
    x = of_word[index]
    grams, have = x, 1
    while have < gram:  # gram is a power of two
        grams, have = grams[:-have] * np.uint64(pow(_ODD, have, 1 << 64)) + grams[have:], 2 * have
    grams = _mixed(grams)
    anchor = _least(grams, window - gram + 1)
    ends = np.cumsum(counts)
    text = np.repeat(np.arange(len(counts)), counts)
    start = np.arange(len(anchor))
    valid = start + window <= ends[text[: len(anchor)]]
    begins = valid & np.r_[True, ~valid[:-1] | (anchor[1:] != anchor[:-1]) | (text[1 : len(anchor)] != text[: len(anchor) - 1])]
    at = np.flatnonzero(begins)
    if not len(at):
        return none
    kept = np.flatnonzero(valid)
    run_of = np.cumsum(begins)[kept] - 1
    cut = kept[(kept - at[run_of]) % RUN == 0]
    order = np.searchsorted(kept, cut)
    n = np.diff(np.r_[order, len(kept)])
    wide = n + window - gram
    equal = np.add.reduceat(grams[spread(cut, wide)] == np.repeat(anchor[cut], wide), np.cumsum(wide) - wide, dtype=np.int64)
    sums = np.r_[np.uint64(0), np.cumsum(x * _powers(len(x), _ODD), dtype=np.uint64)]
    back = _powers(len(x), pow(_ODD, -1, 1 << 64))
    digest = _mixed((sums[cut + n + window - 1] - sums[cut]) * back[cut] + n.astype(np.uint64))
    return {"text": text[cut], "first": cut - (ends - counts)[text[cut]], "n": n, "anchor": anchor[cut].view(np.int64), "grams": equal, "digest": digest.view(np.int64)}


RUNS = "file long, row long, first int, n int, anchor long, grams int, digest long"


def runs(rows: DataFrame) -> DataFrame:
    """The runs of rows (file, row, text)."""

    def find(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch, "text"):
                r = runs_of(utf8(part.column("text")))
                at = pa.array(r["text"])
                yield pa.RecordBatch.from_arrays([part.column("file").take(at), part.column("row").take(at), pa.array(r["first"], pa.int32()), pa.array(r["n"], pa.int32()), pa.array(r["anchor"]), pa.array(r["grams"], pa.int32()), pa.array(r["digest"])], ["file", "row", "first", "n", "anchor", "grams", "digest"])

    return rows.mapInArrow(find, RUNS)


FETCHED = "route long, k1 long, k2 long, words binary, n int, weight long, anchor long, digest long, nth int"


def fetch(chosen: DataFrame) -> DataFrame:
    """The words of chosen runs (text, wanted: array of first, n, anchor, digest, weight, hot); of hot ones, window by window."""
    schema = arrow_schema(FETCHED)

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch, "text", 1 << 20):
                out: list[tuple] = []
                for text, wanted in zip(utf8(part.column("text")).to_pylist(), part.column("wanted").to_pylist(), strict=True):
                    words = text.encode("utf-8", "surrogatepass").split()
                    for w in wanted:
                        a, n, anchor, digest = w["first"], w["n"], w["anchor"], w["digest"]
                        if not w["hot"]:
                            out.append((anchor, anchor, digest, b" ".join(words[a : a + n + WINDOW - 1]), n, w["weight"], anchor, digest, -1))
                            continue
                        for j in range(n):
                            one = b" ".join(words[a + j : a + j + WINDOW])
                            k1, k2 = (xxhash.xxh64_intdigest(one, seed) - (1 << 63) for seed in (0, 1))
                            out.append((k1, k1, k2, one, 1, w["weight"], anchor, digest, j))
                yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*out, strict=True) if out else [[]] * len(schema), schema, strict=True)], schema=schema)

    return chosen.mapInArrow(cut, FETCHED)


def shard(words: list[bytes], weights: np.ndarray, window: int = WINDOW) -> list[np.ndarray]:
    """For each piece of an index of them all: how often each of its windows occurs."""
    joined = pa.array([b" ".join(words)], pa.large_binary()).view(pa.large_string())
    flat, _ = words_of(joined)
    index, values = coded(flat)
    lengths = np.fromiter((w.count(b" ") + 1 for w in words), np.int64, len(words))
    return Index(index.astype(np.int64) + 1, lengths, weights, len(values) + 1, window).occurrences()


REPORTED = "k1 long, k2 long, mask long"


def report(pieces: DataFrame, size: int = SHARD) -> DataFrame:
    """k1, k2 and a bit per window that occurs twice or more, of pieces (route, k1, k2, words, n, weight) dealt and sorted by route."""

    def search(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple] = []
        words = 0

        def out() -> pa.RecordBatch:
            counts = shard([h[3] for h in held], np.array([h[5] for h in held], np.int64))
            masks = [int(sum(1 << j for j in np.flatnonzero(c >= 2).tolist())) for c in counts]
            masks = [m - (1 << 64) if m >> 63 else m for m in masks]
            return pa.RecordBatch.from_arrays([pa.array([h[1] for h in held], pa.int64()), pa.array([h[2] for h in held], pa.int64()), pa.array(masks, pa.int64())], ["k1", "k2", "mask"])

        for batch in batches:
            for row in zip(*(batch.column(c).to_pylist() for c in ("route", "k1", "k2", "words", "n", "weight")), strict=True):
                if words >= size and row[0] != held[-1][0]:
                    yield out()
                    held, words = [], 0
                held.append(row)
                words += row[4] + WINDOW
        if held:
            yield out()

    return pieces.select("route", "k1", "k2", "words", "n", "weight").mapInArrow(search, REPORTED)


def _free(spark: SparkSession) -> None:
    """Lets Spark drop shuffle files of finished steps now instead of at some later collection of garbage."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()


def repeated_runs(rows: DataFrame, hot: int = HOT) -> DataFrame:
    """file, row, first and mask (a bit per window) of every run with a repeated window, of rows (file, row, text)."""
    spark = rows.sparkSession
    found = settle(runs(rows), "runs")
    shared = found.groupBy("anchor").agg(F.sum("grams").alias("_n")).filter("_n > 1").select("anchor")
    places = settle(found.drop("grams").join(shared, "anchor"), "shared-runs")
    _free(spark)
    each = places.groupBy("anchor", "digest").agg(F.count(F.lit(1)).alias("weight"), F.min(F.struct("file", "row", "first", "n")).alias("at"))
    kinds = places.groupBy("anchor", "digest").agg(F.lit(1).alias("_1")).groupBy("anchor").agg(F.count(F.lit(1)).alias("_kinds")).filter(F.col("_kinds") > hot)
    marked = each.join(kinds.select("anchor", F.lit(True).alias("_hot")), "anchor", "left")
    one = F.struct(F.col("at.first").alias("first"), F.col("at.n").alias("n"), "anchor", "digest", "weight", F.coalesce("_hot", F.lit(False)).alias("hot"))
    wanted = marked.groupBy(F.col("at.file").alias("_file"), F.col("at.row").alias("_row")).agg(F.collect_list(one).alias("wanted"))
    chosen = rows.join(wanted, (F.col("file") == F.col("_file")) & (F.col("row") == F.col("_row"))).select("text", "wanted")
    pieces = settle(fetch(chosen), "pieces")
    _free(spark)
    single = pieces.filter("nth < 0").select("route", "k1", "k2", "words", "n", "weight")
    drawn = pieces.filter("nth >= 0").groupBy("route", "k1", "k2").agg(F.min("words").alias("words"), F.first("n").alias("n"), F.sum("weight").alias("weight"))
    dealt = single.unionByName(drawn).repartition(partitions(spark), "route").sortWithinPartitions("route")
    told = settle(report(dealt), "reported").filter("mask != 0")
    windows = pieces.filter("nth >= 0").select("k1", "k2", "anchor", "digest", "nth").join(told, ["k1", "k2"])
    gathered = windows.groupBy("anchor", "digest").agg(F.bit_or(F.expr("shiftleft(1L, nth)")).alias("mask"))
    hot_keys = pieces.filter("nth >= 0").select(F.col("anchor"), F.col("digest")).distinct()
    whole = told.select(F.col("k1").alias("anchor"), F.col("k2").alias("digest"), "mask").join(hot_keys, ["anchor", "digest"], "left_anti")
    masks = whole.unionByName(gathered.select("anchor", "digest", "mask"))
    return settle(places.join(masks, ["anchor", "digest"]).select("file", "row", "first", "mask"), "repeated")


KEPT = "doc_id long, n_words long, n_removed long, removed array<struct<first: long, end: long>>, kept string"


def remove_repeats(docs: DataFrame, window: int = WINDOW) -> DataFrame:
    """doc_id, n_words, n_removed, removed (intervals of words) and kept (the other words, joined by one space) of every document."""
    if window != WINDOW:
        raise ValueError("runs and shards are built for windows of WINDOW words")
    source = with_places(docs)
    path = F.col("_metadata.file_path")
    seed = next(s for s in range(100) if source.select(path.alias("p")).agg(F.count_distinct("p") == F.count_distinct(F.xxhash64("p", F.lit(s)))).first()[0])
    rows = source.select(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64(path, F.lit(seed)).alias("file"), F.col("_metadata.row_index").alias("row"), "text")
    found = repeated_runs(rows.select("file", "row", "text"))
    _free(docs.sparkSession)
    spans = found.groupBy(F.col("file").alias("_file"), F.col("row").alias("_row")).agg(F.collect_list(F.struct("first", "mask")).alias("spans"))
    schema = arrow_schema(KEPT)

    def remove(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch, "text", 2 << 20):
                out: dict[str, list] = {f.name: [] for f in schema}
                for doc_id, text, found in zip(part.column("doc_id").to_pylist(), utf8(part.column("text")).to_pylist(), part.column("spans").to_pylist(), strict=True):
                    words = text.encode("utf-8", "surrogatepass").split()
                    intervals: list[dict] = []
                    n = len(words)
                    if found:
                        first = np.array([f["first"] for f in found], np.int64)
                        masks = np.array([f["mask"] & (2**64 - 1) for f in found], np.uint64)
                        bits = np.unpackbits(masks.astype("<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
                        run, nth = np.nonzero(bits)
                        change = np.zeros(n + 1, np.int64)
                        np.add.at(change, first[run] + nth, 1)
                        np.add.at(change, first[run] + nth + WINDOW, -1)
                        gone = np.cumsum(change)[:-1] > 0
                        edge = np.flatnonzero(np.diff(np.r_[False, gone, False].astype(np.int8)))
                        intervals = [{"first": a, "end": b} for a, b in edge.reshape(-1, 2).tolist()]
                        words = [w for w, g in zip(words, gone.tolist(), strict=True) if not g]
                    for name, value in zip(out, (doc_id, n, n - len(words), intervals, b" ".join(words).decode("utf-8", "surrogatepass")), strict=True):
                        out[name].append(value)
                yield pa.RecordBatch.from_arrays([pa.array(v, schema.field(k).type) for k, v in out.items()], schema=schema)

    joined = rows.join(spans, (F.col("file") == F.col("_file")) & (F.col("row") == F.col("_row")), "left").select("doc_id", "text", "spans")
    return joined.mapInArrow(remove, KEPT)


def op2_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = remove_repeats(documents(spark, sf_dir))
    return found.select("doc_id", "n_words", "n_removed", F.sha2(F.col("kept").cast("binary"), 256).alias("kept_sha256"))


OP2_SQL = r"""
with w as (select doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') as ws from documents),
win as (select doc_id, s, sha256(array_to_string(ws[s:s + 34], ' ')) as h from (select doc_id, ws, unnest(range(1, len(ws) - 33)) as s from w where len(ws) >= 35)),
hit as (select doc_id, s from win where h in (select h from win group by h having count(*) > 1)),
gone as (select distinct doc_id, s + k as p from hit, (select unnest(range(0, 35)) as k)),
word as (select doc_id, unnest(ws) as x, generate_subscripts(ws, 1) as p from w),
kept as (select word.doc_id, string_agg(x, ' ' order by word.p) as t, count(*) as n from word left join gone on gone.doc_id = word.doc_id and gone.p = word.p where gone.p is null group by 1)
select w.doc_id, len(ws) as n_words, len(ws) - coalesce(n, 0) as n_removed, sha256(coalesce(t, '')) as kept_sha256 from w left join kept using (doc_id)
"""
