"""Connected components of a graph given by its links, as rounds of joins."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .shared import settle
from .text import release

HELD = 500_000


def forest(pairs: DataFrame) -> DataFrame:
    """Within each task, links (a, b) become links (node, root) of a forest with the same components.

    What leaves a task is at most a row per node and ``HELD`` nodes seen, however many links it read.
    """

    def join_up(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        parent: dict[int, int] = {}

        def root(x: int) -> int:
            top = x
            while (up := parent.setdefault(top, top)) != top:
                top = up
            while (up := parent[x]) != top:
                parent[x], x = top, up
            return top

        def out() -> pa.RecordBatch:
            both = np.array([(x, root(x)) for x in list(parent)], np.int64).reshape(-1, 2)
            both = both[both[:, 0] != both[:, 1]]
            return pa.RecordBatch.from_arrays([pa.array(both[:, 0]), pa.array(both[:, 1])], ["a", "b"])

        for batch in batches:
            for a, b in zip(batch.column("a").to_pylist(), batch.column("b").to_pylist(), strict=True):
                a, b = root(a), root(b)
                if a != b:
                    parent[max(a, b)] = min(a, b)
            if len(parent) > HELD:
                yield out()
                parent.clear()
        yield out()
        parent.clear()
        release()

    return pairs.select("a", "b").mapInArrow(join_up, "a long, b long")


def _mark(links: DataFrame) -> tuple[int, int]:
    row = links.agg(F.count(F.lit(1)).alias("n"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)")).alias("s")).first()
    return row.n, int(row.s or 0)


def components(pairs: DataFrame) -> DataFrame:
    """node and root, the smallest node of its component, for every node with a link to another.

    Each round hangs a node's larger neighbours, then its smaller ones, on the smallest of them,
    until nothing changes: rounds grow with the logarithm of the longest path. Hubs cost no more
    than others, as minima are summed before the shuffle and joins on a hub can be split.
    """
    links = settle(forest(pairs).select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct(), "links")
    mark = _mark(links)
    while mark[0]:
        both = links.unionByName(links.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
        large = both.filter("b > a").join(least, "a").select(F.col("b").alias("a"), F.col("m").alias("b")).distinct()
        large = large.filter("a != b")
        lower = large.groupBy("a").agg(F.min("b").alias("m"))
        hung = large.join(lower, "a").select(F.col("b").alias("a"), F.col("m").alias("b")).filter("a != b")
        links = settle(hung.unionByName(lower.select("a", F.col("m").alias("b"))).distinct(), "links")
        before, mark = mark, _mark(links)
        if mark == before:
            break
    return links.select(F.col("a").alias("node"), F.col("b").alias("root"))
