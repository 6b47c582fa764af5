"""Sorted-string-table files of token ids, and lookups in them.

A file (all numbers little-endian)::

    block*  filter  index  footer

* block: entries with rising keys, ``varint shared | varint rest | key bytes after the shared ones |
  varint value length | value``; every ``RESTART``-th entry shares nothing; then the restart offsets
  (uint32 each) and their number. Blocks are zstd frames of about ``BLOCK_BYTES`` before compression.
* filter: a Bloom filter over the different keys, ``BITS`` bits a key and ``PROBES`` probes, by double hashing.
* index: for each block its last key, offset and length, as a block of the same kind.
* footer: ``FOOTER``, fixed length: where filter and index are, rows, ids, bits, the magic number.

A key is the doc_id as 8 bytes, most significant first, with the sign bit flipped, so that bytes
sort as the numbers do; a null doc_id is one zero byte before them all (it sorts first). Equal
keys stand side by side. A value is ``uint32 crc of the ids as uint32`` and the ids in 2 bytes each
where all fit, else in 4 (told by the first byte).

Rows come in order of doc_id, dealt by ranges, so that file after file holds all ids in order.
Task attempts write to names of their own and rename at the end; only files in the manifest
that the job returns are read, so a lost or repeated task leaves nothing that counts.
"""

from __future__ import annotations

import struct
import uuid
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
import zstandard
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .shared import documents, fresh, partitions, settle
from .text import slices, utf8, word_tokenizer

BLOCK_BYTES, RESTART, BITS, PROBES, FILE_BYTES = 64 << 10, 16, 10, 7, 16 << 20
FOOTER = struct.Struct("<QQQQQQQ8s")  # filter at, index at, index length, rows, ids, filter bits, raw bytes, magic
MAGIC = b"idtable1"
LEVEL = 3


def key_of(doc_id: int | None) -> bytes:
    return b"\0" if doc_id is None else b"\1" + struct.pack(">Q", (doc_id + (1 << 63)) & (2**64 - 1))


def id_of(key: bytes) -> int | None:
    return None if key == b"\0" else struct.unpack(">Q", key[1:])[0] - (1 << 63)


def _varint(n: int) -> bytes:
    out = bytearray()
    while n > 127:
        out.append(n & 127 | 128)
        n >>= 7
    out.append(n)
    return bytes(out)


def _read_varint(data: bytes, at: int) -> tuple[int, int]:
    n = shift = 0
    while True:
        b = data[at]
        at += 1
        n |= (b & 127) << shift
        if b < 128:
            return n, at
        shift += 7


def value_of(ids: np.ndarray) -> bytes:
    crc = zlib.crc32(ids.astype("<u4").tobytes())
    wide = bool(len(ids)) and int(ids.max()) > 0xFFFF
    return struct.pack("<BI", wide, crc) + ids.astype("<u4" if wide else "<u2").tobytes()


def ids_of(value: bytes) -> np.ndarray:
    """The ids; raises if they are not those that were written."""
    wide, crc = struct.unpack_from("<BI", value)
    ids = np.frombuffer(value, "<u4" if wide else "<u2", offset=5).astype("<u4")
    if zlib.crc32(ids.tobytes()) != crc:
        raise ValueError("damaged value")
    return ids


class _Block:
    def __init__(self):
        self.parts, self.size, self.n, self.last, self.restarts = [], 0, 0, b"", []

    def add(self, key: bytes, value: bytes) -> None:
        shared = 0
        if self.n % RESTART == 0:
            self.restarts.append(self.size)
        else:
            while shared < min(len(key), len(self.last)) and key[shared] == self.last[shared]:
                shared += 1
        entry = _varint(shared) + _varint(len(key) - shared) + key[shared:] + _varint(len(value))
        self.parts += [entry, value]
        self.size += len(entry) + len(value)
        self.n, self.last = self.n + 1, key

    def close(self) -> bytes:
        tail = struct.pack(f"<{len(self.restarts)}I", *self.restarts) + struct.pack("<I", len(self.restarts))
        return b"".join(self.parts) + tail


def _restarts(block: bytes) -> tuple[int, ...]:
    n = struct.unpack_from("<I", block, len(block) - 4)[0]
    return struct.unpack_from(f"<{n}I", block, len(block) - 4 - 4 * n)


def _entries(block: bytes, at: int = 0) -> Iterator[tuple[bytes, bytes]]:
    end, last = len(block) - 4 - 4 * struct.unpack_from("<I", block, len(block) - 4)[0], b""
    while at < end:
        shared, at = _read_varint(block, at)
        rest, at = _read_varint(block, at)
        last = last[:shared] + block[at : at + rest]
        size, at = _read_varint(block, at + rest)
        yield last, block[at : at + size]
        at += size


def _from_key(block: bytes, key: bytes) -> Iterator[tuple[bytes, bytes]]:
    """Entries from the last restart whose key is below the wanted one: binary search, then a short scan."""
    restarts, low, high = _restarts(block), 0, 0
    high = len(restarts)
    while high - low > 1:
        mid = (low + high) // 2
        if next(_entries(block, restarts[mid]))[0] < key:
            low = mid
        else:
            high = mid
    return _entries(block, restarts[low] if restarts else 0)


def _probes(key: bytes, bits: int) -> list[int]:
    h = xxhash.xxh3_128_intdigest(key)
    a, b = h & (2**64 - 1), h >> 64 | 1
    return [(a + i * b) % bits for i in range(PROBES)]


class TableWriter:
    """Writes one file. add() takes rising keys."""

    def __init__(self, sink):
        self.sink, self.at, self.block, self.index = sink, 0, _Block(), _Block()
        self.keys: list[bytes] = []
        self.rows = self.ids = self.raw = 0
        self.zip = zstandard.ZstdCompressor(level=LEVEL)

    def _put(self, data: bytes) -> tuple[int, int]:
        self.sink.write(data)
        self.at += len(data)
        return self.at - len(data), len(data)

    def _flush(self) -> None:
        if self.block.n:
            self.raw += self.block.size
            self.index.add(self.block.last, struct.pack("<QQ", *self._put(self.zip.compress(self.block.close()))))
            self.block = _Block()

    def add(self, key: bytes, ids: np.ndarray) -> None:
        self.block.add(key, value_of(ids))
        if not self.keys or self.keys[-1] != key:
            self.keys.append(key)
        self.rows, self.ids = self.rows + 1, self.ids + len(ids)
        if self.block.size >= BLOCK_BYTES:
            self._flush()

    def close(self) -> None:
        self._flush()
        bits = max(64, BITS * len(self.keys) + 7 & ~7)
        filled = np.zeros(bits, np.uint8)
        for key in self.keys:
            filled[_probes(key, bits)] = 1
        at_filter = self._put(np.packbits(filled, bitorder="little").tobytes())[0]
        at_index, length = self._put(self.index.close())
        self._put(FOOTER.pack(at_filter, at_index, length, self.rows, self.ids, bits, self.raw, MAGIC))


class TableReader:
    """Reads one file given as bytes or as any source with read_at(length, offset) and a size."""

    def __init__(self, data):
        self.read = (lambda n, at: data[at : at + n]) if isinstance(data, bytes) else lambda n, at: data.read_at(n, at)
        size = len(data) if isinstance(data, bytes) else data.size()
        self.at_filter, at_index, length, self.rows, self.n_ids, self.bits, _, magic = FOOTER.unpack(self.read(FOOTER.size, size - FOOTER.size))
        if magic != MAGIC:
            raise ValueError("not a table file")
        self.index = self.read(length, at_index)
        self.filter = self.read(self.bits // 8, self.at_filter)
        self.unzip = zstandard.ZstdDecompressor()

    def _block(self, place: bytes) -> bytes:
        at, n = struct.unpack("<QQ", place)
        return self.unzip.decompress(self.read(n, at))

    def __iter__(self) -> Iterator[tuple[int | None, np.ndarray]]:
        for _, place in _entries(self.index):
            for key, value in _entries(self._block(place)):
                yield id_of(key), ids_of(value)

    def get(self, doc_id: int | None) -> list[np.ndarray]:
        """The ids of every row with this doc_id: Bloom filter, binary search in the index, then in the block."""
        key = key_of(doc_id)
        if not all(self.filter[p >> 3] >> (p & 7) & 1 for p in _probes(key, self.bits)):
            return []
        found = []
        for last, place in _from_key(self.index, key):
            if last < key:
                continue
            past = False
            for k, value in _from_key(self._block(place), key):
                if k == key:
                    found.append(ids_of(value))
                past = past or k > key
                if past:
                    break
            if past:
                break
        return found


def _filesystem(uri: str):
    from pyarrow import fs

    return fs.FileSystem.from_uri(uri if "://" in uri or uri.startswith(("file:", "/")) else f"/{uri}")


MANIFEST = "part int, file int, name string, n_rows long, n_ids long"


def _file_writer(folder: str, vocabulary: str, end_id: int, file_bytes: int):
    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        part, tokenizer, files = TaskContext.get().partitionId(), word_tokenizer(vocabulary), 0
        system, root = _filesystem(folder)
        writer = out = own = None

        def close():
            nonlocal writer, files
            writer.close()
            out.close()
            name = f"part-{part:06d}-{files:05d}.ids"
            system.move(own, f"{root}/{name}")
            done = pa.RecordBatch.from_pydict({"part": pa.array([part], pa.int32()), "file": pa.array([files], pa.int32()), "name": [name], "n_rows": [writer.rows], "n_ids": [writer.ids]})
            files, writer = files + 1, None
            return done

        for batch in batches:
            for piece in slices(batch, "text"):
                ids, lengths = tokenizer.encode(utf8(piece.column("text")), end_id)
                ends = np.cumsum(lengths)
                for doc_id, a, b in zip(piece.column("doc_id").to_pylist(), (ends - lengths).tolist(), ends.tolist(), strict=True):
                    if writer is None:
                        own = f"{root}/.{uuid.uuid4().hex}"
                        writer = TableWriter(out := system.open_output_stream(own))
                    writer.add(key_of(doc_id), ids[a:b])
                    if writer.at >= file_bytes:
                        yield close()
        if writer is not None:
            yield close()

    return write


def write_token_tables(docs: DataFrame, folder: str, vocabulary: str, end_id: int = 1, file_bytes: int = FILE_BYTES) -> DataFrame:
    """Tokenize docs (doc_id, text) into table files in ``folder`` of the shared store; returns the manifest, a row per file.

    The vocabulary must be one that never joins across white space (see WordTokenizer). Null text
    is the empty text; null doc_ids come first; rows with equal doc_id all stay. An empty table
    gives no file. Files close at ``file_bytes``, so neither a task nor a reader holds more.
    """
    spark = docs.sparkSession
    system, root = _filesystem(folder)
    system.create_dir(root, recursive=True)
    order = [F.col("doc_id").asc_nulls_first(), F.col("_tie").asc()]  # rows of one doc_id may fill several files
    tied = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text", F.xxhash64("text").alias("_tie"))
    ordered = tied.repartitionByRange(partitions(spark), *order).sortWithinPartitions(*order).drop("_tie")
    return settle(ordered.mapInArrow(_file_writer(folder, vocabulary, end_id, file_bytes), MANIFEST), "manifest")


def read_token_tables(spark: SparkSession, folder: str, manifest: DataFrame) -> DataFrame:
    """doc_id, start (ids of all documents before it), n_tokens, ids of every document, read back from the files."""

    def decode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(batch.num_rows):
                rows = {"doc_id": [], "at": [], "n_tokens": [], "ids": []}
                at = held = 0

                def full():
                    return pa.RecordBatch.from_arrays([pa.array([names[i]] * len(rows["at"])), pa.array(rows["doc_id"], pa.int64()), pa.array(rows["at"], pa.int64()), pa.array(rows["n_tokens"], pa.int64()), pa.array(rows["ids"], pa.binary())], ["name", "doc_id", "at", "n_tokens", "ids"])

                names = batch.column("name").to_pylist()
                for doc_id, ids in TableReader(batch.column("content")[i].as_py()):
                    rows["doc_id"].append(doc_id)
                    rows["at"].append(at)
                    rows["n_tokens"].append(len(ids))
                    rows["ids"].append(ids.tobytes())
                    at, held = at + len(ids), held + 4 * len(ids)
                    if held > 4 << 20:
                        yield full()
                        rows, held = {k: [] for k in rows}, 0
                yield full()

    files = spark.read.format("binaryFile").schema("path string, modificationTime timestamp, length long, content binary").option("pathGlobFilter", "part-*.ids").load(folder)
    files = files.select(F.element_at(F.split("path", "/"), -1).alias("name"), "content")
    parts = manifest.groupBy("part").agg(F.sum("n_ids").alias("_ids"))
    parts = parts.select("part", F.coalesce(F.sum("_ids").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("_part_at"))
    within = F.coalesce(F.sum("n_ids").over(Window.partitionBy("part").orderBy("file").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    places = manifest.withColumn("_in_part", within).join(parts, "part").select(F.col("name").alias("_name"), (F.col("_in_part") + F.col("_part_at")).alias("_file_at"))
    rows = files.mapInArrow(decode, "name string, doc_id long, at long, n_tokens long, ids binary")
    return rows.join(places, F.col("name") == F.col("_name")).select("doc_id", (F.col("at") + F.col("_file_at")).alias("start"), "n_tokens", "ids")


def op3_token_tables(spark: SparkSession, sf_dir: str, vocabulary: str | None = None) -> DataFrame:
    if vocabulary is None:
        from recordseam import _tokenizer_assets

        vocabulary = _tokenizer_assets.path("word_bpe_49k.json")
    folder = fresh(spark, "id-tables")
    manifest = write_token_tables(documents(spark, sf_dir), folder, vocabulary)
    return read_token_tables(spark, folder, manifest).select("doc_id", "start", "n_tokens", F.crc32("ids").alias("ids_crc32"))
