"""Markup to elements and page sequences."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from recordseam.functions.markup import Element, elements, numbered, tokens
from recordseam.options import CLOSES_P, RAW_TEXT, VOID, MinerOptions

ROWS = 64  # pages handled at a time in a Python worker


def per_row(df: DataFrame, schema: str, rows_of: Callable[..., Iterator[tuple]], *columns: str) -> DataFrame:
    """rows_of(values of columns) for every row, in one Arrow stage without a shuffle."""
    from pyspark.sql.pandas.types import to_arrow_schema

    arrow = to_arrow_schema(StructType.fromDDL(schema))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, ROWS):
                part = batch.slice(at, ROWS)
                out = [row for values in zip(*(part.column(c).to_pylist() for c in columns), strict=True) for row in rows_of(*values)]
                yield pa.RecordBatch.from_arrays([pa.array(x, f.type) for x, f in zip(zip(*out, strict=True) if out else [[]] * len(arrow), arrow, strict=True)], schema=arrow)

    return df.select(*columns).mapInArrow(run, schema)


def tokenize_html(pages: DataFrame) -> DataFrame:
    """A row per token: page_id, no, kind (start, end, text), tag, rest."""
    return per_row(pages, "page_id long, no int, kind string, tag string, rest string", lambda i, h: ((i, n, *t) for n, t in enumerate(tokens(h or ""), 1)), "page_id", "html")


NODES = "page_id long, pos int, depth int, tag string, path string, text string, attrs map<string,string>, leaf boolean"


def element_nodes(pages: DataFrame, opts: MinerOptions = MinerOptions()) -> DataFrame:  # noqa: B008
    """A row per element in document order."""
    return per_row(pages, NODES, lambda i, h: ((i, e.pos, e.depth, e.tag, e.path, e.text, list(e.attrs.items()), e.leaf) for e in elements(h, opts)), "page_id", "html")


def leaf_paths(pages: DataFrame, opts: MinerOptions = MinerOptions()) -> DataFrame:  # noqa: B008
    return element_nodes(pages, opts).filter("leaf")


def serialize(found: list[Element]) -> str:
    """Balanced markup of the elements."""
    out: list[str] = []
    open_: list[Element] = []
    for e in found:
        while open_ and open_[-1].depth >= e.depth:
            out.append(f"</{open_.pop().tag}>")
        out.append(f"<{e.tag}{''.join(f' {k}={chr(34)}{v}{chr(34)}' for k, v in e.attrs.items())}>{e.text}")
        open_.append(e)
    return "".join(out) + "".join(f"</{e.tag}>" for e in reversed(open_))


def repair(pages: DataFrame, opts: MinerOptions = MinerOptions()) -> DataFrame:  # noqa: B008
    """page_id and the page as balanced markup, an element's own text gathered after its start tag."""
    return per_row(pages, "page_id long, html string", lambda i, h: [(i, serialize(elements(h, opts)))], "page_id", "html")


SEQUENCES = "page_id long, host string, seq array<int>, paths array<string>"


def with_text(seqs: DataFrame) -> DataFrame:
    """Adds seq_len, seq_text (a private-use character per id) and seq_hash to a table with seq."""
    letter = lambda i: F.decode(F.unhex(F.lpad(F.hex(i + 57344), 4, "0")), "UTF-16BE")
    return seqs.withColumns({"seq_len": F.size("seq"), "seq_text": F.array_join(F.transform("seq", letter), ""), "seq_hash": F.xxhash64("seq")})


def host_of(url: Column) -> Column:
    return F.parse_url(url, F.lit("HOST"))


def page_sequence(pages: DataFrame, opts: MinerOptions = MinerOptions()) -> DataFrame:  # noqa: B008
    """page_id, host, seq, paths (path of id i at place i), seq_len, seq_text, seq_hash; a row per page."""

    def of(page_id, host, page):
        seq, ids = numbered([e.path for e in elements(page, opts)])
        yield page_id, host, seq, list(ids)

    return with_text(per_row(pages.select("page_id", host_of(F.col("url")).alias("host"), "html"), SEQUENCES, of, "page_id", "host", "html"))


def page_sequence_catalyst(pages: DataFrame) -> DataFrame:
    """page_id and seq by SQL functions only: tags are folded over a stack. The rules are those of plain block markup (see CLOSES_P)."""
    clean = F.regexp_replace(F.regexp_replace("html", r"(?s)<!--.*?-->", ""), r"(?is)<(%s)([^>]*)>.*?</\1\s*>" % "|".join(RAW_TEXT), "<$1></$1>")
    tags = F.transform(F.regexp_extract_all(clean, F.lit(r"</?[a-zA-Z][a-zA-Z0-9]*"), F.lit(0)), lambda t: F.lower(F.substring(t, 2, 100)))
    known = F.filter(tags, lambda t: ~F.ltrim(t, F.lit("/")).isin(*MinerOptions().decorative_tags))
    some = lambda *x: F.array(*map(F.lit, x))
    none = F.array().cast("array<string>")

    def fold(state: Column, tag: Column) -> Column:
        stack, name = state["stack"], F.ltrim(tag, F.lit("/"))
        at = lambda what: F.size(stack) - F.array_position(F.reverse(stack), what)  # noqa: E731  elements before its last place
        closed = F.when(F.array_contains(some(*CLOSES_P), tag) & F.array_contains(stack, "p"), F.slice(stack, 1, at(F.lit("p")).cast("int"))).otherwise(stack)
        path = F.array_join(F.concat(closed, F.array(tag)), "/")
        pushed = F.when(F.array_contains(some(*VOID), tag), closed).otherwise(F.concat(closed, F.array(tag)))
        popped = F.when(F.array_contains(stack, name), F.slice(stack, 1, at(name).cast("int"))).otherwise(stack)
        is_end = tag.startswith("/")
        return F.struct(F.when(is_end, popped).otherwise(pushed).alias("stack"), F.when(is_end, state["paths"]).otherwise(F.concat(state["paths"], F.array(path))).alias("paths"))

    paths = F.aggregate(known, F.struct(none.alias("stack"), none.alias("paths")), fold, lambda s: s["paths"])
    listed = pages.select("page_id", paths.alias("_paths")).withColumn("_known", F.array_distinct("_paths"))
    return listed.select("page_id", F.transform("_paths", lambda p: F.array_position("_known", p).cast("int")).alias("seq"))
