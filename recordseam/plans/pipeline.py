"""The miner as one stage per page: repair, ids, node table, filters, regions, records.

Nothing crosses pages, so no shuffle is needed; only what survives leaves the Python worker. Pages of any
length are mined: only nodes of at most ``max_len`` ids are ever built, so time and memory grow with the page.
Callers that set max_seq_len have longer pages left out; ``oversized`` lists them.
"""

from __future__ import annotations

import re
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from recordseam.functions.markup import _SPACE, Element, decoded, elements, numbered
from recordseam.functions.sequences import Node, Trace, measured, occurrences, places_of, records, refine, select_regions
from recordseam.operators.dom import host_of, page_sequence, per_row
from recordseam.operators.workloads import first_of_hosts
from recordseam.options import RAW_TEXT, MinerOptions
from recordseam.sources.scratch import kept

DEFAULT = MinerOptions()
REGIONS = "page_id long, region_id int, pattern array<int>, paths array<string>, start_pos int, end_pos int, n_records int, valid_rate double, text_len long"
FIELDS = "array<struct<path: string, text: string, attrs: map<string,string>>>"
RECORDS = f"page_id long, region_id int, record_no int, match_kind string, usability double, start_pos int, end_pos int, fields {FIELDS}"


def mined(found: list[Element], opts: MinerOptions = DEFAULT, trace: Trace | None = None) -> tuple[list[int], list[str], list[Node]]:
    """Sequence, paths by id, and the regions of one page."""
    seq, ids = numbered([e.path for e in found])
    paths = list(ids)
    if opts.max_seq_len is not None and len(seq) > opts.max_seq_len:
        return seq, paths, []
    return seq, paths, select_regions(refine(seq, opts, paths, trace), opts.max_regions)


def region_rows(page_id: int, page: str, opts: MinerOptions) -> Iterator[tuple]:
    found = elements(page, opts)
    seq, paths, nodes = mined(found, opts)
    for n, x in enumerate(nodes, 1):
        text = sum(len(found[p - 1].text) for r in records(seq, x, opts) for p in range(r.start, r.start + r.size))
        yield page_id, n, list(x.ids), [paths[i - 1] for i in x.ids], x.real_starts[0], x.end, x.real_occ, x.valid_rate, text


def fields(found: list[Element], start: int, size: int) -> list[tuple]:
    return [(e.path, e.text, list(e.attrs.items())) for e in found[start - 1 : start - 1 + size]]


def record_rows(page_id: int, page: str, opts: MinerOptions) -> Iterator[tuple]:
    found = elements(page, opts)
    seq, _, nodes = mined(found, opts)
    for n, x in enumerate(nodes, 1):
        for k, r in enumerate(records(seq, x, opts), 1):
            yield page_id, n, k, r.kind, r.score, r.start, r.start + r.size - 1, fields(found, r.start, r.size)


def mine_regions(pages: DataFrame, opts: MinerOptions = DEFAULT) -> DataFrame:
    """A row per region."""
    return per_row(pages, REGIONS, lambda i, h: region_rows(i, h, opts), "page_id", "html")


def extract_records(pages: DataFrame, opts: MinerOptions = DEFAULT) -> DataFrame:
    """A row per record of every region, with its fields."""
    return per_row(pages, RECORDS, lambda i, h: record_rows(i, h, opts), "page_id", "html")


_TAG = r"</?[a-zA-Z][a-zA-Z0-9:-]*(?:[^<>\"']|\"[^\"<>]*\"|'[^'<>]*')*>"
_UNEVEN = r"[^\x21-\x25\x27-\x7e ]|^ | $|  "  # texts that may change when trimmed and spaced evenly
_MARK, _BYTES, _KNOWN = "\ue000", 4 << 20, 2_000  # bytes of pages taken at a time, markups kept by a task


@dataclass
class Markup:
    """What all pages of the same tags have in common: their records, and which texts each field has."""

    tags: int
    head: list[tuple]  # region_id, record_no, match_kind, usability, start_pos, end_pos
    sizes: np.ndarray  # fields of each record
    paths: list[str]  # of each field, as are those below
    attrs: list[list[tuple[str, str]]]
    texts: list[list[int]]


def _markup(skeleton: str, opts: MinerOptions) -> Markup | None:
    """None where tags alone don't say what is text."""
    tags = re.findall(_TAG, skeleton)
    if any(re.match(rf"<({'|'.join(RAW_TEXT)})\b", t, re.I) for t in tags):
        return None
    found = elements("".join(f"{t}{_MARK}{k}{_MARK}" for k, t in enumerate(tags, 1)), opts)
    seq, _, nodes = mined(found, opts)
    rows = [(n, k, r.kind, r.score, r.start, r.start + r.size - 1) for n, x in enumerate(nodes, 1) for k, r in enumerate(records(seq, x, opts), 1)]
    parts = [e for r in rows for e in found[r[4] - 1 : r[5]]]
    texts = [[int(x) for x in e.text.replace(_MARK, " ").split()] for e in parts]
    return Markup(len(tags), rows, np.array([r[5] - r[4] + 1 for r in rows], np.int64), [e.path for e in parts], [list(e.attrs.items()) for e in parts], texts)


def _replaced(texts: pa.Array, where: pa.Array, by: Callable[[str], str]) -> pa.Array:
    if not pc.any(where).as_py():
        return texts
    return pc.replace_with_mask(texts, where, pa.array([by(x) for x in texts.filter(where).to_pylist()], texts.type))


def _filled(ids: pa.Array, rows: np.ndarray, first: np.ndarray, texts: pa.Array, said: np.ndarray, m: Markup, schema: pa.Schema) -> pa.RecordBatch:
    """Records of the pages at ``rows``, all of markup m: the text after tag k of a page is ``texts[first + k]``, not blank where ``said``."""
    joined, at = [""], np.empty((len(rows), len(m.texts)), np.int64)
    for f, several in enumerate(m.texts):
        places = first[rows, None] + np.array(several, np.int64)
        some = said[places]
        n = some.sum(axis=1)
        at[:, f] = np.where(n > 0, places[np.arange(len(rows)), some.argmax(axis=1)], len(texts)) if several else len(texts)
        for i in np.flatnonzero(n > 1).tolist():
            at[i, f] = len(texts) + len(joined)
            joined.append(" ".join(texts[k].as_py() for k in places[i, some[i]].tolist()))
    pool = [texts, pa.array(joined, texts.type)]
    text = pa.concat_arrays(pool).take(pa.array(at.ravel())).cast(pa.string())
    text = _replaced(text, pc.match_substring(text, "&"), decoded)
    n, tiled = len(rows), lambda x, kind: pa.array(list(x), kind).take(pa.array(np.tile(np.arange(len(x)), len(rows))))
    listed = schema.field("fields").type
    struct = listed.value_type
    kind = struct.field("attrs").type
    pairs = [p for x in m.attrs for p in x]
    ends = lambda sizes: pa.array(np.r_[0, np.cumsum(np.tile(sizes, n))], pa.int32())
    attrs = pa.MapArray.from_arrays(ends(np.array([len(x) for x in m.attrs], np.int64)), tiled([k for k, _ in pairs], pa.string()), tiled([v for _, v in pairs], pa.string()), type=kind)
    parts = pa.StructArray.from_arrays([tiled(m.paths, pa.string()), text, attrs], fields=[struct.field(i) for i in range(3)])
    heads = [tiled(x, schema.field(i).type) for i, x in enumerate(zip(*m.head, strict=True), 1)]
    return pa.RecordBatch.from_arrays([ids.take(pa.array(np.repeat(rows, len(m.head)))), *heads, pa.ListArray.from_arrays(ends(m.sizes), parts, type=listed)], schema=schema)


def by_markup(batches: Iterator[pa.RecordBatch], schema: pa.Schema, opts: MinerOptions = DEFAULT) -> Iterator[pa.RecordBatch]:
    """The kernel of extract_by_markup."""
    known: dict[str, Markup | None] = {}

    def plainly(ids: list, texts: list) -> pa.RecordBatch:
        out = [row for i, x in zip(ids, texts, strict=True) for row in record_rows(i, x, opts)]
        return pa.RecordBatch.from_arrays([pa.array(x, f.type) for x, f in zip(zip(*out, strict=True) if out else [[]] * len(schema), schema, strict=True)], schema=schema)

    for batch in batches:
        size = np.cumsum(pc.fill_null(pc.binary_length(batch.column("html")), 0).to_numpy(zero_copy_only=False).astype(np.int64)) // _BYTES
        cuts = [0, *(np.flatnonzero(np.diff(size)) + 1).tolist(), batch.num_rows]
        for a, b in zip(cuts[:-1], cuts[1:], strict=True):
            ids, html = batch.column("page_id").slice(a, b - a), pc.fill_null(batch.column("html").slice(a, b - a), "")
            pieces = pc.split_pattern_regex(html, _TAG)
            first, flat = pieces.offsets.to_numpy().astype(np.int64), pieces.values
            stray = np.r_[0, np.cumsum(pc.match_substring(flat, "<").to_numpy(zero_copy_only=False))]
            plain = stray[first[1:]] == stray[first[:-1]]
            spaced = _replaced(flat, pc.match_substring_regex(flat, _UNEVEN), lambda x: _SPACE.sub(" ", x.strip()))
            said = pc.greater(pc.binary_length(spaced), 0).to_numpy(zero_copy_only=False)
            coded = pc.replace_substring_regex(pc.replace_substring_regex(html, "^[^<]+", ""), ">[^<]+", ">").dictionary_encode()
            code = np.where(plain, coded.indices.to_numpy(), -1)
            rest = np.flatnonzero(code < 0).tolist()
            for c, skeleton in enumerate(coded.dictionary.to_pylist()):
                rows = np.flatnonzero(code == c)
                if not len(rows):
                    continue
                if skeleton not in known:
                    if len(known) >= _KNOWN:
                        known.clear()
                    known[skeleton] = _markup(skeleton, opts)
                m = known[skeleton]
                if m is None or (first[rows + 1] - first[rows] != m.tags + 1).any():
                    rest += rows.tolist()
                elif m.head:
                    yield _filled(ids, rows, first[:-1], spaced, said, m, schema)
            if rest:
                yield plainly(ids.take(pa.array(rest)).to_pylist(), html.take(pa.array(rest)).to_pylist())


def extract_by_markup(pages: DataFrame, opts: MinerOptions = DEFAULT) -> DataFrame:
    """The rows of extract_records, for pages that differ in their texts more than in their tags, as rendered tables do.

    Records depend on the tags only. Each different run of tags a task meets is mined once, and the texts of all its pages
    are filled in by columns. Pages with comments, raw text or stray angle brackets go the way of extract_records.
    """
    from pyspark.sql.pandas.types import to_arrow_schema

    schema = to_arrow_schema(StructType.fromDDL(RECORDS))
    return pages.select(F.col("page_id").cast("long").alias("page_id"), "html").mapInArrow(lambda batches: by_markup(batches, schema, opts), RECORDS)


def refined_patterns(seqs: DataFrame, opts: MinerOptions = DEFAULT, key: str = "page_id", key_type: str = "long") -> DataFrame:
    """key, node_seq, real_occ, valid_rate, starts of the patterns left by the filters, for sequences of any kind."""
    row = lambda k, s: ((k, list(x.ids), x.real_occ, x.valid_rate, list(x.real_starts)) for x in refine(s or [], opts))
    return per_row(seqs, f"{key} {key_type}, node_seq array<int>, real_occ int, valid_rate double, starts array<int>", row, key, "seq")


def filter_trace(seqs: DataFrame, opts: MinerOptions = DEFAULT) -> DataFrame:
    """stage, went: nodes that each filter took, over all sequences."""

    def of(seq):
        trace = Trace()
        refine(seq or [], opts, trace=trace)
        yield from trace.counts.items()

    return per_row(seqs, "stage string, n long", of, "seq").groupBy("stage").agg(F.sum("n").alias("n"))


def main_region(regions: DataFrame) -> DataFrame:
    """Of each page the region with most text."""
    order = F.struct("text_len", (-F.col("region_id")).alias("r"))
    return regions.groupBy("page_id").agg(F.max_by(F.struct(*[c for c in regions.columns if c != "page_id"]), order).alias("_r")).select("page_id", "_r.*")


def mine_distinct(pages: DataFrame, opts: MinerOptions = DEFAULT) -> DataFrame:
    """page_id, node_seq, real_occ, valid_rate, starts: each different sequence is mined once and its patterns joined back.

    Ids are numbered per page by first appearance, so pages of one template have the same sequence. Pages are parsed
    once: their narrow sequences are written to the shared folder. Joins are on the hash and the sequence itself.
    """
    seqs = kept(page_sequence(pages, opts).select("page_id", "seq_hash", "seq"), "sequences")
    once = seqs.select("seq_hash", "seq").dropDuplicates(["seq_hash", "seq"])
    row = lambda h, s: ((h, s, list(x.ids), x.real_occ, x.valid_rate, list(x.real_starts)) for x in select_regions(refine(s, opts), opts.max_regions))
    patterns = per_row(once, "seq_hash long, seq array<int>, node_seq array<int>, real_occ int, valid_rate double, starts array<int>", row, "seq_hash", "seq")
    return seqs.join(patterns, ["seq_hash", "seq"]).select("page_id", "node_seq", "real_occ", "valid_rate", "starts")


def site_templates(pages: DataFrame, opts: MinerOptions = DEFAULT, per_host: int = 1) -> DataFrame:
    """host, paths, seen: path patterns found on the first pages of each host. Only ids are dealt by host; html is joined on page_id."""
    first = first_of_hosts(pages, per_host).select("host", "page_id")
    found = mine_regions(pages.select("page_id", "html").join(first.select("page_id"), "page_id", "left_semi"), opts)
    return found.select("page_id", "paths").join(first, "page_id").groupBy("host", "paths").agg(F.count(F.lit(1)).alias("seen"))


TEMPLATE_BYTES = 64 << 20


def apply_templates(pages: DataFrame, templates: DataFrame, opts: MinerOptions = DEFAULT, most_bytes: int = TEMPLATE_BYTES) -> DataFrame:
    """Records of every page by the path patterns of its host, without mining it.

    Templates are broadcast if their measured size is at most most_bytes. Beyond that pages meet them in a join of
    (host, part), where each host's templates are repeated for PARTS parts of its pages, so that no host is one task.
    """
    named = pages.select("page_id", host_of(F.col("url")).alias("host"), "html")
    per_host = kept(templates.groupBy("host").agg(F.sort_array(F.collect_list("paths")).alias("templates")), "templates")
    size = per_host.agg(F.sum(F.length(F.to_json("templates")) + F.length("host"))).first()[0] or 0
    if size <= most_bytes:
        met = named.join(F.broadcast(per_host), "host")
    else:
        parts = per_host.withColumn("_part", F.explode(F.sequence(F.lit(0), F.lit(PARTS - 1))))
        met = named.withColumn("_part", F.pmod(F.xxhash64("page_id"), F.lit(PARTS)).cast("int")).join(parts, ["host", "_part"])

    def of(page_id, page, patterns):
        found = elements(page, opts)
        seq, ids = numbered([e.path for e in found])
        where = places_of(seq)
        for n, paths in enumerate(patterns, 1):
            pattern = tuple(ids.get(p, 0) for p in paths)
            if all(pattern) and (starts := occurrences(seq, pattern, where)):
                for k, r in enumerate(records(seq, measured(Node(pattern, starts)), opts), 1):
                    yield page_id, n, k, r.kind, r.score, r.start, r.start + r.size - 1, fields(found, r.start, r.size)

    return per_row(met, RECORDS, of, "page_id", "html", "templates")


PARTS = 64  # parts of a host's pages where templates are too large to broadcast


def oversized(pages: DataFrame, opts: MinerOptions = DEFAULT) -> DataFrame:
    """page_id and seq_len of the pages that are too long to mine."""
    return page_sequence(pages, opts).filter(F.col("seq_len") > F.lit(opts.max_seq_len).cast("long")).select("page_id", "seq_len")
