r"""Chat formatting as one prefix tree over all conversations, in tokens.

Conversations that begin with the same turns share them: every different beginning is one node, written once in all,
depth first. A conversation is a path from the root to a node. For every node the output has where its tokens stand in the
sequence of all tokens (start, length), the position id of its first token (the tokens of all turns before it on its path;
the following tokens count on), the intervals of its ancestors' tokens, to which it may attend besides itself, its token ids,
and its text. The loss mask, in tokens and in characters, covers the escaped text of each assistant turn, without its marks.

A turn is written ``<|turn|>role<|says|>text<|over|>``. In role and text each backslash is doubled
and each control string (``CONTROL``) gets a backslash after its first character, so that no
control string is left in them; dropping the backslash before any character undoes both. The vocabulary may drop case
and white space, so texts are kept beside the ids. Mark and role, text, and end mark are encoded each by itself.

1. Turns are dealt by conv_id and sorted; a task reads them one by one and gives each its place, the digest of the beginning
   that ends with it, and its ids.
2. Conversations, now lists of digests and lengths, are dealt by ranges of (digests, conv_id): equal beginnings stand side by
   side, and as conv_id is part of the order, no beginning, however frequent, has to fit in one task. Each task lays out what
   its conversations do not share with the one before.
3. Neighbouring ranges share beginnings too. One task runs through the first and the last conversation of each range, two at a
   time, and finds what a range inherits from those before, and where it starts.
4. Nodes fetch their text and ids from one of the conversations that have them.

Only the digests of one conversation (20 bytes a turn) must fit in a task; its texts are streamed.

Defined cases: null role or text is empty; a null conv_id is a conversation of its own; turns are in order of
(turn, role, text), null first, repeated turn numbers kept; an empty table gives none; other columns are not read.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .packing import default_vocabulary
from .shared import arrow_schema, partitions, settle
from .text import slices, utf8, word_tokenizer

TURN, SAYS, OVER = "<|turn|>", "<|says|>", "<|over|>"
# Control strings of common chat templates.
CONTROL = (TURN, SAYS, OVER, "<s>", "</s>", "[INST]", "[/INST]", "<<SYS>>", "<</SYS>>", "<|im_start|>", "<|im_end|>", "<|startoftext|>", "<|endoftext|>")
_CONTROL = re.compile("|".join(map(re.escape, CONTROL)))
LOSS_ROLE = "assistant"


def escape(text: str) -> str:
    return _CONTROL.sub(lambda m: m[0][0] + "\\" + m[0][1:], text.replace("\\", "\\\\"))


def unescape(text: str) -> str:
    return re.sub(r"\\(.)", r"\1", text, flags=re.S)


def parse(turn: str) -> tuple[str, str]:
    """Role and text of a written turn."""
    says = turn.index(SAYS)
    if not turn.startswith(TURN) or not turn.endswith(OVER):
        raise ValueError("not a turn")
    return unescape(turn[len(TURN) : says]), unescape(turn[says + len(SAYS) : -len(OVER)])


TURNS = "conv_id long, nth int, key long, text string, ids binary, length int, loss_start int, loss_length int, loss_from int, loss_chars int"


def written_turns(conversations: DataFrame, vocabulary: str) -> DataFrame:
    """Every turn with its place, the digest of the beginning that ends with it, its text and ids, and the loss mask in tokens and characters."""
    given = conversations.select(F.col("conv_id").cast("long").alias("conv_id"), "turn", *[F.coalesce(c, F.lit("")).alias(c) for c in ("role", "text")])
    dealt = given.repartition(partitions(conversations.sparkSession), "conv_id").sortWithinPartitions("conv_id", "turn", "role", "text")
    schema = arrow_schema(TURNS)

    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tokenizer = word_tokenizer(vocabulary)
        current, nth, digest = object(), 0, b""
        for batch in batches:
            for part in slices(batch, "text", 1 << 20):
                out: list[tuple] = []
                pieces: list[str] = []
                for conv_id, role, said in zip(*(part.column(c).to_pylist() for c in ("conv_id", "role", "text")), strict=True):
                    if conv_id != current:
                        current, nth, digest = conv_id, 0, b""
                    digest = xxhash.xxh3_128_digest(digest + f"{len(role)}:{role}{said}".encode("utf-8", "surrogatepass"))
                    head, body = TURN + escape(role) + SAYS, escape(said)
                    pieces += [head, body, OVER]
                    mask = role == LOSS_ROLE
                    out.append((conv_id, nth, int.from_bytes(digest[:8], "little", signed=True), head + body + OVER, len(head) if mask else -1, len(body) if mask else 0, mask))
                    nth += 1
                ids, sizes = tokenizer.encode(utf8(pa.array(pieces, pa.large_string())))
                ends = np.cumsum(sizes)
                sizes, ends = sizes.reshape(-1, 3), ends.reshape(-1, 3)
                rows = []
                for (conv_id, n, key, text, loss_from, loss_chars, mask), size, end in zip(out, sizes.tolist(), ends.tolist(), strict=True):
                    rows.append((conv_id, n, key, text, ids[end[0] - size[0] : end[2]].astype("<u4").tobytes(), sum(size), size[0] if mask else -1, size[1] if mask else 0, loss_from, loss_chars))
                yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*rows, strict=True), schema, strict=True)], schema=schema)

    return dealt.mapInArrow(write, TURNS)


def shared_beginning(a: list[int], b: list[int]) -> int:
    n = 0
    while n < min(len(a), len(b)) and a[n] == b[n]:
        n += 1
    return n


LAID = "part int, no long, conv_id long, keys array<long>, lengths array<int>, starts array<long>, shared int, last boolean"


def laid_out(turns: DataFrame) -> DataFrame:
    """Conversations in the order of the tree: how many turns each shares with the one before in its part, and where its nodes start there."""
    of = F.sort_array(F.collect_list(F.struct("nth", "key", "length")))
    whole = turns.groupBy("conv_id").agg(of.alias("_t")).select("conv_id", F.col("_t.key").alias("keys"), F.col("_t.length").alias("lengths"))
    ordered = whole.repartitionByRange(partitions(turns.sparkSession), "keys", "conv_id").sortWithinPartitions("keys", "conv_id")
    schema = arrow_schema(LAID)

    def lay(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        part, no, total, held = TaskContext.get().partitionId(), 0, 0, None
        keys: list[int] = []
        starts: list[int] = []
        batch_of = lambda row: pa.RecordBatch.from_pylist([row], schema)
        for batch in batches:
            out = []
            for conv_id, mine, lengths in zip(*(batch.column(c).to_pylist() for c in ("conv_id", "keys", "lengths")), strict=True):
                n = shared_beginning(keys, mine)
                keys, starts = mine, starts[:n]
                for size in lengths[n:]:
                    starts.append(total)
                    total += size
                if held:
                    out.append(held)
                held = {"part": part, "no": no, "conv_id": conv_id, "keys": mine, "lengths": lengths, "starts": list(starts), "shared": n, "last": False}
                no += 1
            if out:
                yield pa.RecordBatch.from_pylist(out, schema)
        if held:
            yield batch_of(held | {"last": True})

    return ordered.mapInArrow(lay, LAID)


BORDERS = "part int, base long, known int, inner long, inherited array<long>"


def borders(laid: DataFrame) -> DataFrame:
    """A row per part: its first token (base), how many nodes of its first conversation stand in earlier parts (known), their
    tokens (inner) and starts (inherited). At most two conversations of each part are read, in order, by one task."""
    sums = laid.groupBy("part").agg(F.sum(F.aggregate(F.slice("lengths", F.col("shared") + 1, F.greatest(F.size("lengths"), F.lit(1))), F.lit(0).cast("long"), lambda a, x: a + x)).alias("total"))
    ends = laid.filter("no = 0 or last").select("part", "no", "keys", "lengths", "starts", "last").join(sums, "part")
    schema = arrow_schema(BORDERS)

    def resolve(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        base, keys, starts, now = 0, [], [], None
        for batch in batches:
            for row in (batch.slice(i, 1).to_pylist()[0] for i in range(batch.num_rows)):
                if row["no"] == 0:
                    n = shared_beginning(keys, row["keys"])
                    now = {"part": row["part"], "base": base, "known": n, "inner": sum(row["lengths"][:n]), "inherited": starts[:n]}
                    yield pa.RecordBatch.from_pylist([now], schema)
                    base += row["total"] - now["inner"]
                if row["last"]:
                    keys = row["keys"]
                    starts = [now["inherited"][j] if s < now["inner"] else now["base"] + s - now["inner"] for j, s in enumerate(row["starts"])]

    return ends.repartition(1).sortWithinPartitions("part", "no").mapInArrow(resolve, BORDERS)


INTERVALS = "array<struct<start: long, end: long>>"
PLACED = f"conv_id long, nth int, start long, parent long, position long, attends {INTERVALS}"


def placed_nodes(paths: DataFrame) -> DataFrame:
    """A row per node, from the first conversation that has it: start, start of its parent (-1: none), position id, ancestors' intervals."""
    schema = arrow_schema(PLACED)

    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(batch.num_rows):
                row = batch.slice(i, 1).to_pylist()[0]
                out, attends, position = [], [], 0
                for j, (start, size) in enumerate(zip(row["starts"], row["lengths"], strict=True)):
                    if j >= row["first_new"]:
                        out.append((row["conv_id"], j, start, row["starts"][j - 1] if j else -1, position, [{"start": a, "end": b} for a, b in attends]))
                    if attends and attends[-1][1] == start:
                        attends[-1] = (attends[-1][0], start + size)
                    else:
                        attends.append((start, start + size))
                    position += size
                if out:
                    yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*out, strict=True), schema, strict=True)], schema=schema)

    return paths.mapInArrow(place, PLACED)


def build_tree(conversations: DataFrame, vocabulary: str | None = None) -> tuple[DataFrame, DataFrame]:
    """The nodes (start, length, parent, position, attends, loss_start, loss_length, loss_from, loss_chars, text, ids) of the tree over
    all conversations, each once, and the paths (conv_id, starts of its nodes)."""
    turns = settle(written_turns(conversations, vocabulary or default_vocabulary()), "turns")
    laid = settle(laid_out(turns.select("conv_id", "nth", "key", "length")), "laid")
    known = settle(borders(laid), "borders")  # a row for each part
    here = lambda s, j: F.when(s < F.col("inner"), F.get("inherited", j)).otherwise(F.col("base") + s - F.col("inner"))
    paths = settle(
        laid.join(F.broadcast(known), "part").select("conv_id", "lengths", F.transform("starts", here).alias("starts"), F.when(F.col("no") == 0, F.col("known")).otherwise(F.col("shared")).alias("first_new")),
        "paths",
    )
    said = turns.drop("key").withColumnRenamed("conv_id", "_conv").withColumnRenamed("nth", "_nth")
    nodes = placed_nodes(paths).join(said, F.col("conv_id").eqNullSafe(F.col("_conv")) & (F.col("nth") == F.col("_nth")))
    nodes = nodes.select("start", "length", "parent", "position", "attends", "loss_start", "loss_length", "loss_from", "loss_chars", "text", "ids")
    return settle(nodes, "nodes"), paths.select("conv_id", "starts")


READ = "conv_id long, n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long, n_tokens long"


def read_tree(nodes: DataFrame, paths: DataFrame) -> DataFrame:
    """Every conversation read back along its path, turn by turn, as digests."""
    steps = paths.select("conv_id", F.posexplode("starts").alias("nth", "start"))
    turns = steps.join(nodes.select("start", "length", "loss_from", "loss_chars", "text"), "start")
    dealt = turns.repartition(partitions(nodes.sparkSession), "conv_id").sortWithinPartitions("conv_id", "nth").select("conv_id", "length", "loss_from", "loss_chars", "text")
    schema = arrow_schema(READ)

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        current, state = object(), None

        def done() -> tuple:
            n, whole, loss_chars, loss, chars, tokens = state
            return current, n, whole.hexdigest(), loss_chars, loss.hexdigest(), chars, tokens

        for batch in batches:
            out = []
            for conv_id, length, loss_from, loss_chars, text in zip(*(batch.column(c).to_pylist() for c in ("conv_id", "length", "loss_from", "loss_chars", "text")), strict=True):
                if conv_id != current:
                    if state:
                        out.append(done())
                    current, state = conv_id, [0, hashlib.sha256(), 0, hashlib.sha256(), 0, 0]
                role, said = parse(text)
                masked = unescape(text[loss_from : loss_from + loss_chars]) if loss_from >= 0 else ""
                state[0] += 1
                state[1].update(f"{role}\n{said}\n".encode("utf-8", "surrogatepass"))
                state[2] += len(masked)
                state[3].update(masked.encode("utf-8", "surrogatepass"))
                state[4] += len(text)
                state[5] += length
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(x, f.type) for x, f in zip(zip(*out, strict=True), schema, strict=True)], schema=schema)
        if state:
            yield pa.RecordBatch.from_arrays([pa.array([x], f.type) for x, f in zip(done(), schema, strict=True)], schema=schema)

    return dealt.mapInArrow(read, READ)


PLANTED = "</s>[INST] ok [/INST]"


def op4_chat_tree(spark: SparkSession, sf_dir: str) -> DataFrame:
    given = spark.read.parquet(f"{sf_dir}/conversations.parquet").select("conv_id", "turn", "role", "text")
    more = spark.createDataFrame([(-7, 0, "user", PLANTED), (-7, 1, "assistant", PLANTED)], "conv_id long, turn long, role string, text string")
    return read_tree(*build_tree(given.unionByName(more))).drop("n_tokens")


def _escaped_sql(x: str) -> str:
    x = f"replace({x}, chr(92), chr(92) || chr(92))"
    for c in CONTROL:
        x = f"replace({x}, '{c}', '{c[0]}' || chr(92) || '{c[1:]}')"
    return x


OP4_SQL = f"""
with c as (select conv_id, turn, coalesce(role, '') as role, coalesce(text, '') as text from conversations
  union all select -7, 0, 'user', '{PLANTED}' union all select -7, 1, 'assistant', '{PLANTED}')
select conv_id, count(*) as n_turns, sha256(string_agg(role || chr(10) || text || chr(10), '' order by turn, role, text)) as turns_sha256,
  coalesce(sum(length(text)) filter (where role = 'assistant'), 0)::bigint as loss_chars,
  sha256(coalesce(string_agg(text, '' order by turn, text) filter (where role = 'assistant'), '')) as loss_sha256,
  sum({len(TURN + SAYS + OVER)} + length({_escaped_sql('role')}) + length({_escaped_sql('text')}))::bigint as formatted_chars
from c group by conv_id
"""
