"""Packing token ids into windows of fixed length by best-fit decreasing.

Documents longer than a window are first cut into full windows; these need no company. What is
left of each document is placed, longest first, in the open window with the least room that
still takes it, found by descending a segment tree over the rooms 0..length.

Pieces are dealt into blocks of about ``BLOCK`` pieces and each block is packed alone: the work
and memory of a task stay the same at every input size, and a block leaves only its last few
windows part filled.

Defined cases: null text is the empty text, that is, its end id alone; equal or null doc_ids are
packed as separate documents; an empty table gives an empty table; other columns are not read.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .shared import documents, settle
from .text import release, slices, utf8, word_tokenizer

LENGTH, END_ID, BLOCK = 2048, 1, 4096
PIECE = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long"


class RoomTree:
    """Open windows by remaining room. A node counts the windows below it."""

    def __init__(self, length: int):
        self.leaves = 1 << length.bit_length()
        self.counts = [0] * (2 * self.leaves)
        self.windows: list[list[int]] = [[] for _ in range(length + 1)]

    def put(self, window: int, room: int) -> None:
        self.windows[room].append(window)
        self._add(room, 1)

    def _add(self, room: int, by: int) -> None:
        node = self.leaves + room
        while node:
            self.counts[node] += by
            node >>= 1

    def take(self, need: int) -> tuple[int, int] | None:
        """The window with the least room of at least ``need``, and that room; it leaves the tree."""
        counts, node = self.counts, self.leaves + need
        while not counts[node]:
            while node & 1:  # a right child has nothing to its right below its parent
                node >>= 1
            if not node:
                return None
            node += 1
        while node < self.leaves:
            node <<= 1
            node += not counts[node]
        room = node - self.leaves
        self._add(room, -1)
        return self.windows[room].pop(), room


def best_fit_decreasing(lengths: np.ndarray, length: int = LENGTH) -> tuple[np.ndarray, np.ndarray]:
    """Window and offset of each piece; windows count from 0."""
    tree, window_of, offset_of, used = RoomTree(length), np.zeros(len(lengths), np.int64), np.zeros(len(lengths), np.int64), 0
    for i in np.argsort(-lengths, kind="stable").tolist():
        n = int(lengths[i])
        if n == length:
            window, room, used = used, length, used + 1
        elif found := tree.take(n):
            window, room = found
        else:
            window, room, used = used, length, used + 1
        window_of[i], offset_of[i] = window, length - room
        if room > n:
            tree.put(window, room - n)
    return window_of, offset_of


def pieces(docs: DataFrame, vocabulary: str, length: int = LENGTH, end_id: int = END_ID, keep_ids: bool = True) -> DataFrame:
    """doc_id, start, length, ids_crc32, doc_tokens (and ids, uint32): full windows, then the rest of each document."""

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tokenizer = word_tokenizer(vocabulary)
        for batch in batches:
            for part in slices(batch, "text", 1 << 20):
                ids, per_doc = tokenizer.encode(utf8(part.column("text")), end_id)
                ids = ids.astype("<u4")
                n = -(-per_doc // length)
                doc = np.repeat(np.arange(len(n)), n)
                start = (np.arange(len(doc)) - np.repeat(np.cumsum(n) - n, n)) * length
                at = start + (np.cumsum(per_doc) - per_doc)[doc]
                size = np.minimum(length, per_doc[doc] - start)
                runs = [ids[a : a + k].tobytes() for a, k in zip(at.tolist(), size.tolist(), strict=True)]
                out = [part.column("doc_id").cast(pa.int64()).take(pa.array(doc)), pa.array(start), pa.array(size), pa.array([zlib.crc32(x) for x in runs], pa.int64()), pa.array(per_doc[doc])]
                names = ["doc_id", "start", "length", "ids_crc32", "doc_tokens"]
                yield pa.RecordBatch.from_arrays(out + [pa.array(runs, pa.binary())] * keep_ids, names + ["ids"] * keep_ids)
        release()

    return docs.select("doc_id", "text").mapInArrow(cut, PIECE + ", ids binary" * keep_ids)


def pack(docs: DataFrame, vocabulary: str, length: int = LENGTH, end_id: int = END_ID, keep_ids: bool = True, block: int = BLOCK) -> DataFrame:
    """The pieces with sequence_id and offset."""
    cut = settle(pieces(docs, vocabulary, length, end_id, keep_ids), "pieces")
    blocks = max(1, -(-cut.count() // block))

    def place(table: pa.Table) -> pa.Table:
        if not table.num_rows:
            return table.append_column("sequence_id", pa.array([], pa.int64())).append_column("offset", pa.array([], pa.int64()))
        table = table.sort_by([("length", "descending"), ("doc_id", "ascending"), ("start", "ascending"), ("ids_crc32", "ascending")])
        window, offset = best_fit_decreasing(table.column("length").to_numpy(), length)
        first = (table.column("_block")[0].as_py()) << 40
        return table.drop_columns(["_block"]).append_column("sequence_id", pa.array(window + first)).append_column("offset", pa.array(offset))

    dealt = cut.withColumn("_block", F.pmod(F.xxhash64(F.monotonically_increasing_id()), F.lit(blocks)))
    return dealt.groupBy("_block").applyInArrow(place, PIECE + ", ids binary" * keep_ids + ", sequence_id long, offset long")


def windows(packed: DataFrame, length: int = LENGTH, pad_id: int = 0) -> DataFrame:
    """sequence_id, n_pieces, n_tokens, ids (length ids as little-endian uint32, the rest pad_id), ends (where each piece ends) of
    pieces that hold their ids."""
    piece = F.sort_array(F.collect_list(F.struct("offset", "length", "ids")))  # a window has at most ``length`` ids
    whole = packed.groupBy("sequence_id").agg(piece.alias("_p"))
    filled = F.aggregate("_p", F.lit(b""), lambda a, p: F.concat(a, p["ids"]))
    pad = F.unhex(F.repeat(F.lit((pad_id).to_bytes(4, "little").hex()), length))
    used = F.aggregate("_p", F.lit(0).cast("long"), lambda a, p: a + p["length"])
    return whole.select("sequence_id", F.size("_p").cast("long").alias("n_pieces"), used.alias("n_tokens"), F.substring(F.concat(filled, pad), 1, 4 * length).alias("ids"), F.transform("_p", lambda p: p["offset"] + p["length"]).alias("ends"))


def packed_windows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The windows of all documents, each as it would be trained on, with the digest of its padded ids."""
    found = windows(pack(documents(spark, sf_dir), default_vocabulary()))
    return found.select("sequence_id", "n_pieces", "n_tokens", (F.length("ids") / 4).cast("long").alias("n_ids"), F.crc32("ids").alias("ids_crc32"))


def default_vocabulary() -> str:
    from recordseam import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


def op10_pack(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack(documents(spark, sf_dir), default_vocabulary(), keep_ids=False)
