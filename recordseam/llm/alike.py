"""Near copies by the likeness of their shingles: all pairs whose sets of five-word shingles have a Jaccard similarity of 0.8 or more.

Links of SimHash come first: documents whose fingerprints (simhash.py) differ in 4 bits or fewer, found by multi-index hashing, are held
against one of their component. At 0.8 most fingerprints differ in more bits, so further
candidates come from banded MinHash: 25 bands of 4 least hashes each, of which a pair at 0.8 misses all with a chance of 2e-6 and
a more similar one with less. Within each bucket of a band every pair that can reach 0.8 and isn't linked through others yet
is compared on the shingles themselves, so no link rests on an estimate.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .components import components
from .shared import settle
from .simhash import bits_of, linked
from .text import release, slices, spread, utf8, words_of

SHINGLE, SEED, BANDS, ROWS = 5, 42, 25, 4
EACH, BLOCK, SLOW = 1_000, 1 << 18, 0.7  # nodes held against one in a task, shingles of a block, share left over by a turn that settles few
_RANDOM = np.random.default_rng(SEED)
_FLIP = _RANDOM.integers(0, 1 << 64, BANDS * ROWS, np.uint64)
_TIMES = _RANDOM.integers(0, 1 << 64, BANDS * ROWS, np.uint64) | np.uint64(1)


def shingles_of(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The different shingles (XXH64) of each text of a LargeString array, one text after the other, and how many each has.

    A text of fewer words is one shingle, also that of no word.
    """
    words, counts = words_of(texts, lower=True)
    offsets = np.frombuffer(words.buffers()[1], np.int64)
    size = np.diff(offsets)
    start = offsets[:-1] + np.arange(len(size))
    spaced = np.full(int(offsets[-1]) + len(size), 32, np.uint8)
    spaced[spread(start, size)] = np.frombuffer(words.buffers()[2] or b"", np.uint8)
    n = np.where(counts > 0, np.maximum(counts - SHINGLE + 1, 1), 0)
    first = spread(np.cumsum(counts) - counts, n)
    last = first + np.repeat(np.minimum(counts, SHINGLE), n) - 1
    data, digest = memoryview(spaced.tobytes()), xxhash.xxh64_intdigest
    hashes = np.fromiter((digest(data[a:b], SEED) for a, b in zip(start[first].tolist(), (start + size)[last].tolist(), strict=True)), np.uint64, len(first))
    ends = np.cumsum(n)
    sets = [np.unique(hashes[b - k : b]) if k else np.array([digest(b"", SEED)], np.uint64) for b, k in zip(ends.tolist(), n.tolist(), strict=True)]
    return np.concatenate([*sets, np.zeros(0, np.uint64)]), np.fromiter(map(len, sets), np.int64, len(sets))


def band_keys(flat: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """A row of BANDS keys for each set."""
    begins, keys = np.cumsum(sizes) - sizes, np.zeros((len(sizes), BANDS), np.uint64)
    for k in range(BANDS * ROWS if len(sizes) else 0):
        band = k // ROWS
        keys[:, band] = (keys[:, band] ^ np.minimum.reduceat((flat ^ _FLIP[k]) * _TIMES[k], begins)) * _TIMES[band] + _FLIP[band]
    return keys


def _prints(docs: DataFrame) -> DataFrame:
    """doc_id, node (a digest of the set), fingerprint, keys and shingles of every document."""

    names = ["doc_id", "node", "fingerprint", "keys", "shingles"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch, "text", 1 << 20):
                flat, sizes = shingles_of(utf8(part.column("text")))
                ends = np.cumsum(sizes)
                node = np.fromiter((xxhash.xxh64_intdigest(flat[b - k : b].tobytes(), SEED) for b, k in zip(ends.tolist(), sizes.tolist(), strict=True)), np.uint64, len(sizes))
                lists = lambda at, values: pa.ListArray.from_arrays(pa.array(at, pa.int32()), pa.array(values.view(np.int64)))
                keys = lists(np.arange(len(sizes) + 1) * BANDS, band_keys(flat, sizes).ravel())
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), pa.array(node.view(np.int64)), pa.array(bits_of(flat, sizes).view(np.int64)), keys, lists(np.r_[0, ends], flat)], names)
        release()

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, "doc_id long, node long, fingerprint long, keys array<long>, shingles array<long>")


def roots_of(sets: list[np.ndarray], label: np.ndarray) -> np.ndarray:
    """``label`` of each set, with the labels made one that links of similarity 0.8 or more lead between.

    Shingles are ordered from rare to common. Sets of that similarity share one of the first fifth of either, so only such pairs
    are compared, and of these only those whose labels differ.
    """
    size, label = np.array([len(s) for s in sets]), label.copy()
    _, index, seen = np.unique(np.concatenate(sets), return_inverse=True, return_counts=True)
    rank = np.empty(len(seen), np.int64)
    rank[np.argsort(seen, kind="stable")] = np.arange(len(seen))
    places: dict[int, list[int]] = {}
    coded = [np.sort(rank[x]) for x in np.split(index, np.cumsum(size)[:-1])]
    alone = int((seen == 1).sum())  # the ranks below belong to one set only
    for i, codes in enumerate(coded):
        early = codes[: len(codes) - (4 * len(codes) + 4) // 5 + 1]
        early = early[early >= alone].tolist()
        if met := [places[c] for c in early if c in places]:
            other = np.unique(np.concatenate([np.array(x) for x in met]))
            other = other[(5 * size[other] >= 4 * size[i]) & (5 * size[i] >= 4 * size[other])]
            while len(other := other[label[other] != label[i]]):
                j, other = other[0], other[1:]
                common = len(np.intersect1d(codes, coded[j], assume_unique=True))
                if 5 * common >= 4 * (size[i] + size[j] - common):
                    low, high = sorted((label[i], label[j]))
                    label[label == high] = low
        for c in early:
            places.setdefault(c, []).append(i)
    return label


def _buckets(prints: DataFrame) -> DataFrame:
    """key, node, size: the buckets of the bands that hold several nodes; of buckets with the same nodes one."""
    rows = prints.select("node", F.size("shingles").alias("size"), F.explode("keys").alias("key"))
    shared = rows.groupBy("key").agg(F.count(F.lit(1)).alias("n"), F.sum(F.xxhash64("node").cast("decimal(38,0)")).alias("who")).filter("n > 1")
    shared = shared.groupBy("n", "who").agg(F.min("key").alias("key")).select("key")
    return settle(rows.join(shared, "key"), "buckets")


def _open(rows: DataFrame, turn: int) -> DataFrame:
    """For each bucket of several labels: its commonest label, a node of that label drawn anew each turn, shingles under it and under the rest."""
    drawn = F.min_by(F.struct("node", "size"), F.xxhash64("node", F.lit(turn)))
    each = rows.groupBy("key", "label").agg(F.count(F.lit(1)).alias("n"), F.sum("size").alias("total"), drawn.alias("pivot"))
    top = F.max_by(F.struct("label", "total", "pivot"), F.struct("n", "label"))
    found = each.groupBy("key").agg(top.alias("top"), F.sum("total").alias("total"), F.count(F.lit(1)).alias("labels"), F.sum("n").alias("nodes")).filter("labels > 1")
    return found.select(
        "key", "nodes", F.col("top.label").alias("main"), F.col("top.pivot.node").alias("pivot"), F.col("top.pivot.size").alias("pivot_size"),
        F.col("top.total").alias("main_total"), (F.col("total") - F.col("top.total")).alias("rest_total"),
    )


def _linked(pairs: DataFrame, sets: DataFrame) -> DataFrame:
    """Labels (a, b) of the pairs (node, pivot, label, main) with a similarity of 0.8 or more. Pivots of many nodes are dealt over several tasks."""
    pairs = settle(pairs, "pairs")
    hot = pairs.groupBy("pivot").agg(F.ceil(F.count(F.lit(1)) / EACH).cast("long").alias("parts")).filter("parts > 1")
    part = F.pmod(F.xxhash64("node"), F.coalesce("parts", F.lit(1))).alias("part")
    pairs = pairs.join(hot, "pivot", "left").select("node", "pivot", "label", "main", part).join(sets, "node")
    parts = F.explode(F.sequence(F.lit(0).cast("long"), F.coalesce("parts", F.lit(1)) - 1)).alias("part")
    pivots = sets.withColumnsRenamed({"node": "pivot", "shingles": "others"}).join(hot, "pivot", "left").select("pivot", "others", parts)
    common, both = F.size(F.array_intersect("shingles", "others")), F.size("shingles") + F.size("others")
    return pairs.join(pivots, ["pivot", "part"]).filter(5 * common >= 4 * (both - common)).select(F.col("label").alias("a"), F.col("main").alias("b"))


def _joined(rows: DataFrame, links: DataFrame) -> DataFrame:
    """rows with the labels made one that links lead between."""
    roots = components(links)
    return rows.join(roots.withColumnsRenamed({"node": "label", "root": "to"}), "label", "left").withColumn("label", F.coalesce("to", "label")).drop("to")


def _in_blocks(rows: DataFrame, sets: DataFrame) -> DataFrame:
    """Links (a, b) between labels of all buckets' nodes, each rest against itself and the commonest label, in blocks of about BLOCK shingles."""
    found = rows.join(_open(rows, 0).filter("nodes > 2"), "key")
    blocks = lambda name: F.ceil(F.col(name) / BLOCK).cast("long")
    dealt = lambda n: F.pmod(F.xxhash64("node", F.lit(1)), n)
    r, m = blocks("rest_total"), blocks("main_total")
    i, j = dealt(r), r + dealt(m)
    others = F.filter(F.sequence(F.lit(0).cast("long"), r - 1), lambda x: x != i)
    rest = F.concat(
        F.transform(others, lambda x: F.struct(F.least(x, i).alias("i"), F.greatest(x, i).alias("j"))),
        F.transform(F.sequence(r, r + m - 1), lambda x: F.struct(i.alias("i"), x.alias("j"))),
    )
    main = F.transform(F.sequence(F.lit(0).cast("long"), r - 1), lambda x: F.struct(x.alias("i"), j.alias("j")))
    placed = found.select("key", "node", "label", F.explode(F.when(F.col("label") == F.col("main"), main).otherwise(rest)).alias("at"))

    def run(table: pa.Table) -> pa.Table:
        table = table.combine_chunks()
        labels, lists = table.column("label").to_numpy(), table.column("shingles").combine_chunks()
        flat, at = lists.values.to_numpy().view(np.uint64), lists.offsets.to_numpy()
        now = roots_of([flat[a:b] for a, b in zip(at[:-1], at[1:], strict=True)], labels)
        return pa.table({"a": labels[now != labels], "b": now[now != labels]})

    return placed.select("key", "node", "label", "at.i", "at.j").join(sets, "node").groupBy("key", "i", "j").applyInArrow(run, "a long, b long")


def _unsettled(labels: DataFrame, rest: DataFrame, sets: DataFrame) -> DataFrame:
    """key, node, size, label of the nodes whose labels share buckets: buckets that do are one, so no two nodes meet once a band."""
    roots = components(rest.select(F.col("label").alias("a"), F.col("main").alias("b")))
    roots = settle(roots.unionByName(roots.select(F.col("root").alias("node"), "root").distinct()), "unsettled")
    sizes = sets.select("node", F.size("shingles").alias("size"))
    return labels.join(roots.withColumnsRenamed({"node": "label", "root": "key"}), "label").join(sizes, "node")


def _by_simhash(prints: DataFrame) -> DataFrame:
    """node, label (the node), pivot, main (a node of its component of fingerprints) of the nodes that SimHash links to others."""
    distinct = settle(prints.select("fingerprint").distinct(), "distinct")
    roots = components(linked(distinct)).withColumnsRenamed({"node": "fingerprint"})
    groups = prints.select("node", "fingerprint").join(roots, "fingerprint", "left").select("node", F.coalesce("root", "fingerprint").alias("root"))
    pivots = groups.groupBy("root").agg(F.min("node").alias("pivot"), F.count(F.lit(1)).alias("n")).filter("n > 1")
    pairs = groups.join(pivots, "root").filter("node != pivot")
    return settle(pairs.select("node", "pivot", F.col("node").alias("label"), F.col("pivot").alias("main")), "simhash")


def _labels(prints: DataFrame) -> DataFrame:
    """node and label of the nodes in shared buckets: nodes have one label if links of similarity 0.8 or more lead between them.

    What SimHash links is settled first. Each turn then holds the nodes of a bucket that don't have its commonest label against one node that has it. Once a turn settles few of
    them, the rest meet all nodes that buckets lead to, in blocks. So large groups cost about a comparison a node, and no group is one task.
    """
    buckets = _buckets(prints)
    first = _by_simhash(prints)
    nodes = settle(buckets.select("node").union(first.select("node")).union(first.select("pivot")).distinct(), "met")
    sets = settle(prints.select("node", "shingles").join(nodes, "node", "left_semi"), "sets")
    labels = nodes.select("node", F.col("node").alias("label"))
    labels, turn, before = settle(_joined(labels, _linked(first, sets)).select("node", "label"), "labels"), 0, None
    while True:
        rows = settle(buckets.join(labels, "node"), "rows")
        rest = rows.join(_open(rows, turn).filter("nodes > 2" if turn else "true"), "key").filter("label != main")
        rest = settle(rest.select("node", "size", "label", "main", "pivot", "pivot_size").dropDuplicates(["node", "pivot"]), "rest")
        now = rest.count()
        if not now:
            return labels
        if before is not None and now > SLOW * before:
            break
        near = rest.filter("5 * least(size, pivot_size) >= 4 * greatest(size, pivot_size)").drop("size", "pivot_size")
        labels = settle(_joined(labels, _linked(near, sets)).select("node", "label"), "labels")
        turn, before = turn + 1, now
    return settle(_joined(labels, _in_blocks(_unsettled(labels, rest, sets), sets)).select("node", "label"), "labels")


def alike_groups(docs: DataFrame) -> DataFrame:
    """doc_id and component_id (smallest doc_id reachable over links) of every document of docs (doc_id, text).

    Documents with the same shingles are one node of the graph. Defined cases: a null text has no words, and texts without words
    are alike; null doc_ids are ignored in the minimum; an empty table gives an empty table; only doc_id and text are read.
    """
    prints = settle(_prints(docs), "shingles")
    labels = _labels(prints.dropDuplicates(["node"]))
    least = prints.groupBy("node").agg(F.min("doc_id").alias("least"))
    nodes = settle(least.join(labels, "node", "left").select("node", "least", F.coalesce("label", "node").alias("root")), "nodes")
    named = nodes.groupBy("root").agg(F.min("least").alias("component_id"))
    named = settle(nodes.select("node", "root").join(named, "root").select("node", "component_id"), "named")
    return prints.join(named, "node").select("doc_id", "component_id")


def keep_one(docs: DataFrame) -> DataFrame:
    """The documents whose doc_id is the smallest of their group, columns as given; of rows with the same doc_id all stay."""
    stays = alike_groups(docs).filter(F.col("doc_id").eqNullSafe(F.col("component_id"))).select(F.col("doc_id").alias("_stays")).distinct()
    return docs.join(stays, F.col("doc_id").eqNullSafe(F.col("_stays")), "left_semi")
