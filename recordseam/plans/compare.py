"""The miner and its rivals side by side: every page is parsed once, each method answers, and all answers are scored alike.

A method gives regions; the region with most text is its answer for the page (the first of equal ones). Every record
has a key: href|text of its first link, or else its place (#start-end), which no truth has, so that a record without
a link counts as wrong.
"""

from __future__ import annotations

from collections.abc import Callable, Sequence
from dataclasses import replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from recordseam.functions import baselines
from recordseam.functions.baselines import Region
from recordseam.functions.markup import Element, elements, numbered
from recordseam.functions.sequences import pattern_similarity, records, refine, select_regions
from recordseam.operators.dom import per_row
from recordseam.options import MinerOptions

Method = Callable[[Sequence[Element], Sequence[int], Sequence[str]], list[Region]]
DEFAULT = MinerOptions()
RULES = ("all", "main", "similar")


def miner(opts: MinerOptions = DEFAULT) -> Method:
    def regions(found: Sequence[Element], seq: Sequence[int], paths: Sequence[str]) -> list[Region]:
        out = []
        for x in select_regions(refine(seq, opts, paths), opts.max_regions):
            spans = tuple((r.start, r.size) for r in records(seq, x, opts))
            out.append(Region(x.ids, spans, sum(len(found[p - 1].text) for start, size in spans for p in range(start, start + size))))
        return out

    return regions


METHODS: dict[str, Method] = {
    "miner": miner(),
    "miner, edges": miner(replace(DEFAULT, edges=True)),
    "miner, strict": miner(replace(DEFAULT, strict=True, tolerant=False)),
    "clustering": lambda found, seq, paths: baselines.cluster_regions(found, seq),
    "segments": lambda found, seq, paths: baselines.segment_regions(found, seq),
}
RIVALS = ("miner", "clustering", "segments")


def key_of(found: Sequence[Element], start: int, size: int) -> str:
    for e in found[start - 1 : start - 1 + size]:
        if e.path.endswith("/a") and "href" in e.attrs:
            return f"{e.attrs['href']}|{e.text}"
    return f"#{start}-{start + size - 1}"


COMPARED = "page_id long, method string, region_id int, pattern array<int>, text_len long, main boolean, similarity double, keys array<string>"


def compare(pages: DataFrame, methods: dict[str, Method], standard: Sequence[str], *carry: str, opts: MinerOptions = DEFAULT) -> DataFrame:
    """A row per page, method and region (region_id 0 if there is none), with the keys of its records, and the columns named in carry.

    similarity: of the pattern to the ids of the paths in standard (null on pages without them).
    """

    def of(page_id, page, *rest):
        found = elements(page, opts)
        seq, ids = numbered([e.path for e in found])
        wanted, paths = sorted(ids[p] for p in standard if p in ids), list(ids)
        for name, method in methods.items():
            regions = method(found, seq, paths) or [Region((), (), 0)]
            best = max(range(len(regions)), key=lambda i: (regions[i].text_len, -i))
            for i, r in enumerate(regions):
                keys = [key_of(found, start, size) for start, size in r.spans]
                alike = pattern_similarity(wanted, r.pattern) if wanted else None
                yield page_id, name, i + 1 if r.spans else 0, list(r.pattern), r.text_len, i == best, alike, keys, *rest

    schema = COMPARED + "".join(f", {c} {pages.schema[c].dataType.simpleString()}" for c in carry)
    return per_row(pages, schema, of, "page_id", "html", *carry)


def confusion(compared: DataFrame, truth: DataFrame, methods: Sequence[str], *carry: str, ts: float = DEFAULT.pattern_ts) -> DataFrame:
    """page_id, carry, method, records, tp, fp, fn of every page.

    records: "all" (of all regions), "main" (of the answer) or "similar" (of the answer if its pattern is similar enough).
    truth: page_id, carry and record_key. Keys count as often as they occur on both sides.
    """
    by = ["page_id", *carry, "method", "records", "record_key"]
    rules = F.array_compact(F.array(F.lit("all"), F.when(F.col("main"), "main"), F.when(F.col("main") & (F.col("similarity") >= ts), "similar")))
    found = compared.select("page_id", *carry, "method", F.explode(rules).alias("records"), "keys").withColumn("record_key", F.explode("keys"))
    one, none = F.lit(1).cast("long"), F.lit(0).cast("long")
    wanted = truth.withColumn("method", F.explode(F.array(*map(F.lit, methods)))).withColumn("records", F.explode(F.array(*map(F.lit, RULES))))
    both = found.select(*by, one.alias("f"), none.alias("t")).unionByName(wanted.select(*by, none.alias("f"), one.alias("t")))
    counted = both.groupBy(*by).agg(F.sum("f").alias("f"), F.sum("t").alias("t"))
    over = lambda a, b: F.sum(F.greatest(F.col(a) - F.col(b), none))
    return counted.groupBy(*by[:-1]).agg(F.sum(F.least("f", "t")).alias("tp"), over("f", "t").alias("fp"), over("t", "f").alias("fn"))
