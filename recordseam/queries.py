"""Queries of the methods, baselines, measures and workloads, with the SQL they are held against.

Each takes (spark, sf_dir) and returns scalars and strings only; id lists are joined by commas and ratios rounded to 6 places.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import replace

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from recordseam.functions import sequences
from recordseam.functions.markup import elements, numbered
from recordseam.operators import baselines, dom, extract, measures, refine, sequence, suffix, workloads
from recordseam.options import MinerOptions
from recordseam.plans import compare, pipeline, sql_twin
from recordseam.sources.tables import table, usable_pages

OPTS = MinerOptions()
QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def keep(f: Callable[[SparkSession, str], DataFrame]):
        QUERIES[name] = f
        if sql:
            SQL[name] = sql
        return f

    return keep


def ids(x: str | Column) -> Column:
    return F.array_join(x, ",")


def ids_with(x: str, mark: str) -> Column:
    return F.array_join(x, mark)


def pages(spark: SparkSession, d: str) -> DataFrame:
    return usable_pages(table(spark, d, "pages", "page_id", "url", "html"))


def seqs(spark: SparkSession, d: str) -> DataFrame:
    return dom.page_sequence(pages(spark, d)).select("page_id", "host", "seq", "paths")


S = sql_twin.chain(sql_twin.sequences())
N = sql_twin.chain(sql_twin.sequences(), sql_twin.nodes())
R = sql_twin.chain(sql_twin.sequences(), sql_twin.nodes(), sql_twin.refined())
M = sql_twin.mined()
JOIN = "array_to_string({}, ',')".format


# --- pages to sequences


@query("html_tags", sql_twin.chain(sql_twin.elements()) + "select tag, is_end, count(*) as n, count(distinct page_id) as pages from tg where tag <> '' group by all")
def html_tags(spark, d):
    tags = dom.tokenize_html(pages(spark, d)).filter("kind != 'text'")
    return tags.groupBy("tag", (F.col("kind") == "end").alias("is_end")).agg(F.count(F.lit(1)).alias("n"), F.count_distinct("page_id").alias("pages"))


@query("element_paths", sql_twin.chain(sql_twin.elements()) + "select el.page_id, pos, path, tag, coalesce(text, '') as text from el left join said using (page_id, pos)")
def element_paths(spark, d):
    return dom.element_nodes(pages(spark, d)).select("page_id", F.col("pos").cast("long").alias("pos"), "path", "tag", "text")


@query("leaf_paths", sql_twin.chain(sql_twin.elements()) + "select a.page_id, a.pos, a.path from el a where not exists (select 1 from el b where b.page_id = a.page_id and b.pos = a.pos + 1 and starts_with(b.path, a.path || '/'))")
def leaf_paths(spark, d):
    return dom.leaf_paths(pages(spark, d)).select("page_id", F.col("pos").cast("long").alias("pos"), "path")


@query("path_dictionary", S + "select page_id, path, path_id, first_pos, n from dict")
def path_dictionary(spark, d):
    found = sequence.path_dictionary(dom.element_nodes(pages(spark, d)))
    return found.select("page_id", "path", *[F.col(c).cast("long").alias(c) for c in ("path_id", "first_pos", "n")])


@query("corpus_path_dictionary", sql_twin.chain(sql_twin.elements()) + "select path, count(distinct page_id) as pages, count(*) as n from el group by path")
def corpus_path_dictionary(spark, d):
    return sequence.corpus_path_dictionary(dom.element_nodes(pages(spark, d))).select("path", "pages", "n")


SEQ = S + f"select page_id, len(seq) as seq_len, {JOIN('seq')} as seq from seqs"


def _sequence(df: DataFrame) -> DataFrame:
    return df.select("page_id", F.size("seq").cast("long").alias("seq_len"), ids("seq").alias("seq"))


@query("page_sequence", SEQ)
def page_sequence(spark, d):
    return _sequence(dom.page_sequence(pages(spark, d)))


@query("page_sequence_catalyst", SEQ)
def page_sequence_catalyst(spark, d):
    return _sequence(dom.page_sequence_catalyst(pages(spark, d)))


@query("page_sequence_relational", SEQ)
def page_sequence_relational(spark, d):
    return _sequence(sequence.sequences_from_nodes(dom.element_nodes(pages(spark, d))))


@query("visual_signals", S + f"select page_id, path_id, m, {JOIN('list(j order by j)')} as positions from (select page_id, len(seq) as m, unnest(seq) as path_id, generate_subscripts(seq, 1) as j from seqs) group by page_id, path_id, m")
def visual_signals(spark, d):
    found = sequence.visual_signals(seqs(spark, d))
    return found.select("page_id", F.col("path_id").cast("long").alias("path_id"), F.col("m").cast("long").alias("m"), ids("positions").alias("positions"))


@query("signal_matrix_view", S + "select page_id, p as path_id, array_to_string(list_transform(seq, lambda x: case when x = p then '#' else '.' end), '') as line from (select page_id, seq, unnest(list_distinct(seq)) as p from seqs)")
def signal_matrix_view(spark, d):
    found = sequence.signal_matrix_view(sequence.visual_signals(seqs(spark, d), dense=True))
    return found.select("page_id", F.col("path_id").cast("long").alias("path_id"), "line")


_SPREAD = "list_aggregate(list_transform(range(1, len({x}) + 2), lambda i: len(list_filter({y}, lambda p: p >= (list_prepend(0, {x}))[i] and (i > len({x}) or p < {x}[i])))), 'var_pop')"


@query(
    "signal_similarity",
    S + f""", sig as (select page_id, path_id, list(j order by j) as pos from (select page_id, unnest(seq) as path_id, generate_subscripts(seq, 1) as j from seqs) group by all),
    both_ as (select a.page_id, a.path_id as path_a, b.path_id as path_b, a.pos as x, b.pos as y from sig a join sig b on a.page_id = b.page_id and a.path_id < b.path_id),
    v as (select *, abs(list_avg(x) - list_avg(y)) as o, greatest({_SPREAD.format(x='x', y='y')}, {_SPREAD.format(x='y', y='x')}) as k from both_)
    select page_id, path_a, path_b, round(0.1 / (o * k + 0.1), 6) as sim from v""",
)
def signal_similarity(spark, d):
    found = sequence.signal_similarity(sequence.visual_signals(seqs(spark, d)))
    return found.select("page_id", F.col("path_a").cast("long").alias("path_a"), F.col("path_b").cast("long").alias("path_b"), F.round("sim", 6).alias("sim"))


# --- node tables and filters

NODE = N + f"select page_id, {JOIN('ns')} as node_seq, occ, {JOIN('starts')} as starts from nodes"


def _nodes(df: DataFrame) -> DataFrame:
    return df.select("page_id", ids("node_seq").alias("node_seq"), F.col("occ").cast("long").alias("occ"), ids("starts").alias("starts"))


@query("suffix_nodes", NODE)
def suffix_nodes(spark, d):
    return _nodes(suffix.node_table(seqs(spark, d), "array", OPTS.max_len))


@query("suffix_nodes_tree", NODE)
def suffix_nodes_tree(spark, d):
    return _nodes(suffix.node_table(seqs(spark, d), "tree", OPTS.max_len))


@query("suffix_nodes_windows", NODE)
def suffix_nodes_windows(spark, d):
    return _nodes(suffix.node_table(seqs(spark, d), "windows", OPTS.max_len))


@query("suffix_leaves", S + f"select page_id, s as start, {JOIN('seq[s:len(seq)]')} as suffix from (select page_id, seq, unnest(range(1, len(seq) + 1)) as s from seqs)")
def suffix_leaves(spark, d):
    return suffix.leaves(seqs(spark, d)).select("page_id", F.col("start").cast("long").alias("start"), ids("node_seq").alias("suffix"))


@query("suffixes", S + f"select page_id, s as start, {JOIN('seq[s:len(seq)]')} as suffix from (select page_id, seq, unnest(range(1, len(seq) + 1)) as s from seqs)")
def suffixes(spark, d):
    return suffix.suffixes(seqs(spark, d)).select("page_id", F.col("start").cast("long").alias("start"), ids("suffix").alias("suffix"))


@query(
    "generalized_nodes",
    S + """, cseq as (select page_id, url_host as host, list(substr(md5(path), 1, 8) order by pos) as seq from el join (select page_id, regexp_extract(url, '^[a-z]+://([^/]+)', 1) as url_host from src) using (page_id) group by all),
    cw as (select host, page_id, seq, s, unnest(range(1, least(40, len(seq) - s + 1) + 1)) as l from (select *, unnest(range(1, len(seq) + 1)) as s from cseq)),
    cn as (select host, array_to_string(seq[s:s + l - 1], ',') as node_seq, l as node_len, count(*) as occ, count(distinct page_id) as pages, count(distinct coalesce(seq[s + l], '')) as f from cw group by all)
    select host, node_len, node_seq, occ, pages from cn where occ > 1 and f > 1""",
)
def generalized_nodes(spark, d):
    """Nodes of one tree per host; an id is the first eight hex digits of the path's md5."""
    s = seqs(spark, d).select("page_id", "host", F.transform("seq", lambda i: F.substring(F.md5(F.element_at("paths", i)), 1, 8)).alias("seq"))
    found = suffix.generalized_node_table(s, "host", OPTS.max_len)
    return found.select("host", F.size("node_seq").cast("long").alias("node_len"), ids("node_seq").alias("node_seq"), "occ", "pages")


def _candidates(spark, d) -> DataFrame:
    return refine.node_filter(suffix.node_table(seqs(spark, d), "array"))


@query("node_filter", R + f"select page_id, {JOIN('ns')} as node_seq, occ, {JOIN('starts')} as starts from f_node")
def node_filter(spark, d):
    return _nodes(_candidates(spark, d))


@query("node_filter_prunes", N + "select count(*) as nodes, count(*) filter (len(list_distinct(ns)) >= 2) as distinct_ok, count(*) filter (occ >= 3) as three_ok, count(*) filter (len(ns) <= 10) as short_ok, count(*) filter (len(ns) <= 39) as under_forty from nodes")
def node_filter_prunes(spark, d):
    n = suffix.node_table(seqs(spark, d), "array", OPTS.max_len)
    size = F.size("node_seq")
    return n.agg(F.count(F.lit(1)).alias("nodes"), F.count_if(F.col("n_distinct") >= 2).alias("distinct_ok"), F.count_if(F.col("occ") >= 3).alias("three_ok"), F.count_if(size <= 10).alias("short_ok"), F.count_if(size <= 39).alias("under_forty"))


@query("real_occurrences", R + f"select page_id, {JOIN('ns')} as node_seq, real_occ, {JOIN('real_starts')} as real_starts from f_meas")
def real_occurrences(spark, d):
    found = refine.real_occurrences(_candidates(spark, d))
    return found.select("page_id", ids("node_seq").alias("node_seq"), F.col("real_occ").cast("long").alias("real_occ"), ids("real_starts").alias("real_starts"))


@query("repeat_counts", R + "select count(*) as nodes, sum(f.occ)::bigint as occ, sum(real_occ)::bigint as real_occ, count(*) filter (f.occ > real_occ) as overlapping from f_meas join f_node f using (page_id, ns)")
def repeat_counts(spark, d):
    return measures.repeat_counts(refine.real_occurrences(_candidates(spark, d)))


def _rated(spark, d) -> DataFrame:
    return refine.valid_rate(refine.gaps(refine.real_occurrences(_candidates(spark, d)).filter("real_occ >= 2")))


@query("valid_rate", R + f"select page_id, {JOIN('ns')} as node_seq, n_gaps, round(valid_rate, 6) as valid_rate from f_real")
def valid_rate(spark, d):
    return _rated(spark, d).select("page_id", ids("node_seq").alias("node_seq"), F.size("gaps").cast("long").alias("n_gaps"), F.round("valid_rate", 6).alias("valid_rate"))


@query("gap_filter", R + f"select page_id, {JOIN('ns')} as node_seq, real_occ from f_gap")
def gap_filter(spark, d):
    return refine.gap_filter(_rated(spark, d)).select("page_id", ids("node_seq").alias("node_seq"), F.col("real_occ").cast("long").alias("real_occ"))


@query("gap_filter_strict", sql_twin.chain(sql_twin.sequences(), sql_twin.nodes(), sql_twin.refined(strict=True)) + f"select page_id, {JOIN('ns')} as node_seq, real_occ from f_gap")
def gap_filter_strict(spark, d):
    return refine.gap_filter(_rated(spark, d), strict=True).select("page_id", ids("node_seq").alias("node_seq"), F.col("real_occ").cast("long").alias("real_occ"))


@query("repeating_filter", R + f"select page_id, {JOIN('ns')} as node_seq, real_occ from f_rep")
def repeating_filter(spark, d):
    return refine.repeating_filter(refine.gap_filter(_rated(spark, d))).select("page_id", ids("node_seq").alias("node_seq"), F.col("real_occ").cast("long").alias("real_occ"))


PATTERN = R + f"select page_id, {JOIN('ns')} as node_seq, real_occ, {JOIN('real_starts')} as starts, round(valid_rate, 6) as valid_rate from f_tree"


def _patterns(df: DataFrame, starts: str = "starts") -> DataFrame:
    return df.select("page_id", ids("node_seq").alias("node_seq"), F.col("real_occ").cast("long").alias("real_occ"), ids(starts).alias("starts"), F.round("valid_rate", 6).alias("valid_rate"))


@query("tree_filter", PATTERN)
def tree_filter(spark, d):
    s = seqs(spark, d)
    return _patterns(refine.refine(suffix.node_table(s, "array"), s), "real_starts")


@query("refined_patterns", PATTERN)
def refined_patterns(spark, d):
    return _patterns(pipeline.refined_patterns(seqs(spark, d)))


@query("refined_patterns_tree_engine", PATTERN)
def refined_patterns_tree_engine(spark, d):
    return _patterns(pipeline.refined_patterns(seqs(spark, d), replace(OPTS, engine="tree")))


@query("refined_patterns_by_paths", PATTERN)
def refined_patterns_by_paths(spark, d):
    """Rotation decided by the paths' own order; on whole pages the ids say the same, as parents are numbered first."""
    opts = replace(OPTS, rotation_form="paths")
    row = lambda i, s, p: ((i, list(x.ids), x.real_occ, x.valid_rate, list(x.real_starts)) for x in sequences.refine(s, opts, p))
    found = dom.per_row(seqs(spark, d), "page_id long, node_seq array<int>, real_occ int, valid_rate double, starts array<int>", row, "page_id", "seq", "paths")
    return _patterns(found)


@query("refined_patterns_best_anchor")
def refined_patterns_best_anchor(spark, d):
    """Of the rotations that need none the one with most matches; tests hold it against trying them all."""
    return _patterns(pipeline.refined_patterns(dom.page_sequence(noisy_pages(spark, d)), replace(OPTS, anchor="best")))


@query("refined_patterns_gap_ids", sql_twin.chain(sql_twin.sequences(), sql_twin.nodes(), sql_twin.refined(gap_weight="ids")) + f"select page_id, {JOIN('ns')} as node_seq, real_occ, {JOIN('real_starts')} as starts, round(valid_rate, 6) as valid_rate from f_tree")
def refined_patterns_gap_ids(spark, d):
    """A gap counts by its length."""
    return _patterns(pipeline.refined_patterns(seqs(spark, d), replace(OPTS, gap_weight="ids")))


@query(
    "filter_trace",
    R.replace("least(40, len(seq) - s + 1)", "len(seq) - s + 1")
    + """select 'nodes' as stage, (select count(*) from nodes) as n union all select 'node', (select count(*) from nodes) - (select count(*) from f_node)
    union all select 'real', (select count(*) from f_node) - (select count(*) from f_real) union all select 'gap', (select count(*) from f_real) - (select count(*) from f_gap)
    union all select 'repeating', (select count(*) from f_gap) - (select count(*) from f_rep) union all select 'tree', (select count(*) from f_rep) - (select count(*) from f_tree)
    union all select 'left', (select count(*) from f_tree)""",
)
def filter_trace(spark, d):
    return pipeline.filter_trace(seqs(spark, d))


# --- regions and records

REGION = M + f"select page_id, region_id, {JOIN('ns')} as pattern, start_pos, end_pos, real_occ as n_records, round(valid_rate, 6) as valid_rate from regions"


@query("regions", REGION)
def regions(spark, d):
    found = pipeline.mine_regions(pages(spark, d))
    return found.select("page_id", F.col("region_id").cast("long").alias("region_id"), ids("pattern").alias("pattern"), *[F.col(c).cast("long").alias(c) for c in ("start_pos", "end_pos", "n_records")], F.round("valid_rate", 6).alias("valid_rate"))


@query("region_bounds", R + f"select page_id, {JOIN('ns')} as node_seq, real_starts[1] as start_pos, real_starts[-1] + len(ns) - 1 as end_pos from f_tree")
def region_bounds(spark, d):
    found = extract.region_bounds(pipeline.refined_patterns(seqs(spark, d)))
    return found.select("page_id", ids("node_seq").alias("node_seq"), F.col("start_pos").cast("long").alias("start_pos"), F.col("end_pos").cast("long").alias("end_pos"))


@query("exact_records", R + f"select page_id, {JOIN('ns')} as node_seq, record_no, real_starts[record_no] as start_pos, real_starts[record_no] + len(ns) - 1 as end_pos from (select *, unnest(range(1, real_occ + 1)) as record_no from f_tree)")
def exact_records(spark, d):
    found = extract.exact_records(pipeline.refined_patterns(seqs(spark, d)))
    return found.select("page_id", ids("node_seq").alias("node_seq"), *[F.col(c).cast("long").alias(c) for c in ("record_no", "start_pos", "end_pos")])


NOISY = """
cut as (select *, string_split(html, '</li>') as parts from {source} where html is not null),
drawn as (select cut.*, list_transform(range(0, len(parts)), lambda i: [{one}, {two}]) as luck from cut),
noisy as (select page_id, url, case when not ({where}) then html else array_to_string(list_transform(range(1, len(parts) + 1), lambda i:
  case when i = len(parts) then parts[i] when luck[i][1] >= {rate} then parts[i] || '</li>'
    when luck[i][2] % 5 = 3 then regexp_replace(parts[i], '<a [^>]*>([^<]*)</a>$', '\\1') || '</li>'
    when luck[i][2] % 5 = 4 then regexp_replace(parts[i], '(<a [^>]*>[^<]*</a>)$', '\\1\\1') || '</li>'
    else parts[i] || '</li>' || ({kinds})[luck[i][2] % 5 + 1] end), '') end as html from drawn)"""


def _draw(salt: int, seed: int = 1) -> str:
    x = f"((page_id * 7919 + i * 104729 + {seed * 1299709 + salt * 15485863}) % 1000003)"
    return f"((({x} * {x} + 12345 * {x} + 6789) % 1000003) % 1000)"


def noisy_sql(rate: float, seed: int = 1, source: str = "pages", where: str = "true") -> str:
    kinds = "[" + ", ".join(f"'{n}'" for n in workloads.NOISE) + "]"
    return NOISY.format(source=source, where=where, one=_draw(1, seed), two=_draw(2, seed), rate=int(rate * 1000), kinds=kinds)


def noisy_mined(rate: float) -> str:
    return sql_twin.chain(noisy_sql(rate), sql_twin.sequences("noisy"), sql_twin.nodes(), sql_twin.refined(), sql_twin.REGIONS, sql_twin.GAPS, sql_twin.RECORDS)


NOISE_RATE = 0.2


def noisy_pages(spark, d, rate: float = NOISE_RATE) -> DataFrame:
    return workloads.inject_noise(pages(spark, d), rate)


@query("noisy_pages", sql_twin.chain(noisy_sql(NOISE_RATE)) + "select page_id, length(html) as chars, md5(html) as digest from noisy")
def noisy(spark, d):
    return noisy_pages(spark, d).select("page_id", F.char_length("html").cast("long").alias("chars"), F.md5("html").alias("digest"))


@query("gap_usability", noisy_mined(NOISE_RATE) + f"select page_id, {JOIN('ns')} as pattern, start_pos, size, round(usability, 6) as usability from scored")
def gap_usability(spark, d):
    s = dom.page_sequence(noisy_pages(spark, d)).select("page_id", "seq")
    found = extract.gap_stretches(pipeline.mine_regions(noisy_pages(spark, d)).select("page_id", F.col("pattern").alias("node_seq")).join(pipeline.refined_patterns(s), ["page_id", "node_seq"]), s)
    return found.select("page_id", ids("node_seq").alias("pattern"), F.col("start_pos").cast("long").alias("start_pos"), F.size("gap").cast("long").alias("size"), F.round(extract.usability(F.col("gap"), F.col("node_seq")), 6).alias("usability"))


def noisy_chain(rate: float, *parts: str) -> str:
    return sql_twin.chain(noisy_sql(rate), sql_twin.sequences("noisy"), sql_twin.nodes(), sql_twin.refined(), sql_twin.REGIONS, *parts)


@query("gap_usability_substring", noisy_chain(NOISE_RATE, sql_twin.BETWEEN, sql_twin.SCORED_BY_RUNS) + f"select page_id, {JOIN('ns')} as pattern, start_pos, size, round(usability, 6) as usability from scored")
def gap_usability_substring(spark, d):
    """The stretches' scores where common ids have to follow each other."""

    def of(page_id, page):
        seq, _, nodes = pipeline.mined(elements(page))
        for x in nodes:
            for start, size in x.gaps:
                yield page_id, list(x.ids), start, size, sequences.usability(seq[start - 1 : start - 1 + size], x.ids, "substring")

    found = dom.per_row(noisy_pages(spark, d), "page_id long, pattern array<int>, start_pos long, size long, usability double", of, "page_id", "html")
    return found.withColumns({"pattern": ids("pattern"), "usability": F.round("usability", 6)})


RECORD = "select page_id, region_id, record_no, match_kind, round(usability, 6) as usability, start_pos, end_pos from records"


def _records(df: DataFrame) -> DataFrame:
    return df.select("page_id", F.col("region_id").cast("long").alias("region_id"), F.col("record_no").cast("long").alias("record_no"), "match_kind", F.round("usability", 6).alias("usability"), F.col("start_pos").cast("long").alias("start_pos"), F.col("end_pos").cast("long").alias("end_pos"))


@query("extract_records", M + RECORD)
def extract_records(spark, d):
    return _records(pipeline.extract_records(pages(spark, d)))


@query("tolerant_records", noisy_mined(NOISE_RATE) + RECORD)
def tolerant_records(spark, d):
    return _records(pipeline.extract_records(noisy_pages(spark, d)))


@query("tolerant_records_edges", noisy_chain(NOISE_RATE, sql_twin.BETWEEN_AND_EDGES, sql_twin.FOLDED, sql_twin.RECORDS) + RECORD)
def tolerant_records_edges(spark, d):
    """Stretches before the first and after the last match are scored too."""
    return _records(pipeline.extract_records(noisy_pages(spark, d), replace(OPTS, edges=True)))


@query(
    "tolerant_records_relational",
    noisy_mined(NOISE_RATE) + f"select r.page_id, {JOIN('g.ns')} as pattern, match_kind, round(usability, 6) as usability, r.start_pos, r.end_pos from records r join regions g using (page_id, region_id)",
)
def tolerant_records_relational(spark, d):
    p = noisy_pages(spark, d)
    s = dom.page_sequence(p).select("page_id", "seq")
    chosen = pipeline.refined_patterns(s).join(pipeline.mine_regions(p).select("page_id", F.col("pattern").alias("node_seq")), ["page_id", "node_seq"])
    found = extract.tolerant_records(chosen, s)
    return found.select("page_id", ids("node_seq").alias("pattern"), "match_kind", F.round("usability", 6).alias("usability"), F.col("start_pos").cast("long").alias("start_pos"), F.col("end_pos").cast("long").alias("end_pos"))


@query(
    "record_fields",
    M + f"select r.page_id, region_id, record_no, el.pos - r.start_pos + 1 as field_no, el.path, coalesce(said.text, '') as text, case when el.head like '% href=%' then {sql_twin.decoded(chr(114) + 'egexp_extract(el.head, ' + chr(39) + 'href=' + chr(34) + '([^' + chr(34) + ']*)' + chr(34) + chr(39) + ', 1)')} end as href"
    " from records r join el on el.page_id = r.page_id and el.pos between r.start_pos and r.end_pos left join said on said.page_id = el.page_id and said.pos = el.pos",
)
def record_fields(spark, d):
    found = extract.record_fields(pipeline.extract_records(pages(spark, d)))
    return found.select("page_id", *[F.col(c).cast("long").alias(c) for c in ("region_id", "record_no", "field_no")], "path", "text", "href")


FIRST_FIELDS = 6


@query(
    "records_wide",
    M + ", cell as (select r.page_id, r.region_id, r.record_no, el.pos - r.start_pos + 1 as k, coalesce(text, '') as t from records r join el on el.page_id = r.page_id and el.pos between r.start_pos and r.end_pos left join said on said.page_id = el.page_id and said.pos = el.pos)"
    f" select page_id, region_id, record_no, {', '.join(f'max(t) filter (k = {k}) as field_{k}' for k in range(1, FIRST_FIELDS + 1))}, coalesce(string_agg(t, '|' order by k) filter (k > {FIRST_FIELDS}), '') as more from cell group by all",
)
def records_wide(spark, d):
    """A column for each of the first places, and the rest of the record in one."""
    found = extract.to_wide(pipeline.extract_records(pages(spark, d)), FIRST_FIELDS)
    return found.withColumns({"region_id": F.col("region_id").cast("long"), "record_no": F.col("record_no").cast("long"), "more": ids_with("more", "|")})


@query(
    "main_region",
    M + f""", sized as (select r.page_id, r.region_id, sum(length(coalesce(text, '')))::bigint as text_len from records r join el on el.page_id = r.page_id and el.pos between r.start_pos and r.end_pos left join said on said.page_id = el.page_id and said.pos = el.pos group by all)
    select page_id, region_id, text_len, {JOIN('ns')} as pattern from sized join regions using (page_id, region_id) qualify row_number() over (partition by page_id order by text_len desc, region_id) = 1""",
)
def main_region(spark, d):
    found = pipeline.main_region(pipeline.mine_regions(pages(spark, d)))
    return found.select("page_id", F.col("region_id").cast("long").alias("region_id"), "text_len", ids("pattern").alias("pattern"))


@query("distinct_sequences", R + f"select page_id, {JOIN('ns')} as node_seq, real_occ, {JOIN('real_starts')} as starts, round(valid_rate, 6) as valid_rate from (select * from f_tree)")
def distinct_sequences(spark, d):
    return _patterns(pipeline.mine_distinct(pages(spark, d)))


@query("sequence_repeats", S + "select count(*) as pages, count(distinct seq) as sequences, max(len(seq)) as longest, sum(len(seq))::bigint as ids from seqs")
def sequence_repeats(spark, d):
    return dom.page_sequence(pages(spark, d)).agg(F.count(F.lit(1)).alias("pages"), F.count_distinct("seq").alias("sequences"), F.max("seq_len").cast("long").alias("longest"), F.sum("seq_len").alias("ids"))


HOST = "regexp_extract(url, '^[a-z]+://([^/:]+)', 1)"


@query(
    "site_templates",
    M + f""", named as (select page_id, {HOST} as host from src), first as (select host, min(page_id) as page_id from named group by host),
    names as (select page_id, path_id, path from dict)
    select f.host, (select string_agg(n.path, '|' order by k) from (select unnest(g.ns) as p, generate_subscripts(g.ns, 1) as k) x join names n on n.page_id = f.page_id and n.path_id = x.p) as paths, count(*) as seen from first f join regions g using (page_id) group by all""",
)
def site_templates(spark, d):
    return pipeline.site_templates(pages(spark, d)).select("host", F.array_join("paths", "|").alias("paths"), "seen")


@query(
    "template_records",
    M + f""", named as (select page_id, {HOST} as host from src), first as (select host, min(page_id) as page_id from named group by host),
    tmpl as (select distinct f.host, list_transform(g.ns, lambda i: names.paths[i]) as paths from first f join regions g using (page_id) join (select page_id, list(path order by path_id) as paths from dict group by page_id) names using (page_id)),
    numbered as (select host, paths, row_number() over (partition by host order by paths) as no from tmpl),
    here as (select n.page_id, t.no, list_transform(t.paths, lambda p: list_position(k.paths, p)::bigint) as ns from named n join numbered t using (host) join (select page_id, list(path order by path_id) as paths from dict group by page_id) k using (page_id)),
    known as (select * from here where len(list_filter(ns, lambda x: x is null)) = 0),{sql_twin._measured("met", "known")},
    t_regions as (select m.*, k.no as region_id, real_starts[1] as start_pos, real_starts[-1] + len(m.ns) - 1 as end_pos from met m join known k on k.page_id = m.page_id and k.ns = m.ns where real_occ > 0),
    """ + ",".join(x.replace("stretch", "t_stretch").replace("folded", "t_folded").replace("scored", "t_scored").replace("record0", "t_record0").replace("records as", "t_records as").replace("from regions", "from t_regions") for x in (sql_twin.BETWEEN, sql_twin.FOLDED, sql_twin.RECORDS))
    + "select page_id, region_id, record_no, match_kind, round(usability, 6) as usability, start_pos, end_pos from t_records",
)
def template_records(spark, d):
    p = pages(spark, d)
    return _records(pipeline.apply_templates(p, pipeline.site_templates(p)))


# --- accuracy


def keys_sql(pages_: str) -> str:
    """CTEs truth (page_id, record_key), found (page_id, records, record_key), answer_of (page_id, region_id) and confusion after records.

    A record without a link has its place for a key; records is all, or main for the region with most text.
    """
    text, href = sql_twin.decoded(sql_twin.trimmed("regexp_extract(x, '\">([^<]*)</a>', 1)")), sql_twin.decoded("regexp_extract({}, 'href=\"([^\"]*)\"', 1)")
    return f"""
truth as (select page_id, {href.format('x')} || '|' || {text} as record_key from (select page_id, unnest(regexp_extract_all(html, '<li><a href="[^"]*">[^<]*</a>')) as x from {pages_})),
links as (select r.page_id, r.region_id, r.record_no, arg_min({href.format('el.head')} || '|' || coalesce(said.text, ''), el.pos) as record_key from records r
  join el on el.page_id = r.page_id and el.pos between r.start_pos and r.end_pos and el.path like '%/a' and el.head like '% href=%'
  left join said on said.page_id = el.page_id and said.pos = el.pos group by all),
sized as (select r.page_id, r.region_id, sum(length(coalesce(said.text, '')))::bigint as text_len from records r join el on el.page_id = r.page_id and el.pos between r.start_pos and r.end_pos
  left join said on said.page_id = el.page_id and said.pos = el.pos group by all),
answer_of as (select page_id, region_id from sized qualify row_number() over (partition by page_id order by text_len desc, region_id) = 1),
keyed as (select r.page_id, r.region_id, coalesce(l.record_key, '#' || r.start_pos || '-' || r.end_pos) as record_key from records r left join links l using (page_id, region_id, record_no)),
found as (select page_id, 'all' as records, record_key from keyed union all select page_id, 'main', record_key from keyed join answer_of using (page_id, region_id)),
both_sides as (select page_id, records, record_key, sum(f) as f, sum(t) as t from
  (select page_id, records, record_key, 1 as f, 0 as t from found union all select page_id, records, record_key, 0, 1 from truth, (select unnest(['all', 'main']) as records)) group by all),
confusion as (select page_id, records, sum(least(f, t))::bigint as tp, sum(greatest(f - t, 0))::bigint as fp, sum(greatest(t - f, 0))::bigint as fn from both_sides group by all)"""


SCORE = """sum(tp)::bigint as tp, sum(fp)::bigint as fp, sum(fn)::bigint as fn, round(sum(tp) / nullif(sum(tp) + sum(fp), 0), 6) as precision, round(sum(tp) / nullif(sum(tp) + sum(fn), 0), 6) as recall,
  round(case when sum(tp) > 0 then 2 * sum(tp) / (2 * sum(tp) + sum(fp) + sum(fn)) end, 6) as f1, round(avg(tp / nullif(tp + fp, 0)), 6) as macro_precision, round(avg(tp / nullif(tp + fn, 0)), 6) as macro_recall"""
LIST_PATHS = ("html/body/nav/ul/li", "html/body/nav/ul/li/a")


def scored(confusion: DataFrame, *by: str) -> DataFrame:
    """tp, fp, fn, and precision, recall, f1 over all records and the means of precision and recall over pages."""
    out = measures.precision_recall(confusion, *by)
    return out.select(*by, "tp", "fp", "fn", *[F.round(c, 6).alias(c) for c in ("precision", "recall", "f1", "macro_precision", "macro_recall")])


def confusion_of(p: DataFrame, methods: dict[str, compare.Method], *carry: str) -> DataFrame:
    """page_id, carry, method, records, tp, fp, fn: pages are parsed once for all methods."""
    return compare.confusion(compare.compare(p, methods, LIST_PATHS, *carry), workloads.truth_records(p, *carry), list(methods), *carry)


def only(*names: str) -> dict[str, compare.Method]:
    return {n: compare.METHODS[n] for n in names}


def miner_confusion(p: DataFrame, *carry: str) -> DataFrame:
    return confusion_of(p, only("miner"), *carry).filter("records != 'similar'")


def noisy_scored(rate: float, select: str) -> str:
    return noisy_chain(rate, sql_twin.GAPS, sql_twin.RECORDS, keys_sql("noisy")) + select


BY_RULE = f"select records, {SCORE} from confusion group by records"


@query("precision_recall_clean", sql_twin.mined()[:-1] + "," + keys_sql("pages") + BY_RULE)
def precision_recall_clean(spark, d):
    return scored(miner_confusion(pages(spark, d)), "records")


@query("precision_recall", noisy_scored(NOISE_RATE, BY_RULE))
def precision_recall(spark, d):
    return scored(miner_confusion(noisy_pages(spark, d)), "records")


SITE = f"""
named as (select page_id, url, regexp_replace(html, '(?s)<article>.*</article>', '') as html, {HOST} as host from pages),
paged as (select *, row_number() over (partition by host order by page_id) as page_rank from named),
hosts as (select host, row_number() over (order by count(*) desc, host) as host_rank from named group by host),
site as (select * from paged join hosts using (host) where host_rank between {{0}} and {{1}} and page_rank <= 5)"""


def site_scored(select: str, where: str = "page_rank = 1", first: int = 1, last: int = 15, rate: float = NOISE_RATE) -> str:
    return sql_twin.chain(SITE.format(first, last), noisy_sql(rate, source="site", where=where), sql_twin.sequences("noisy"), sql_twin.nodes(), sql_twin.refined(), sql_twin.REGIONS, sql_twin.GAPS, sql_twin.RECORDS, keys_sql("noisy")) + select


def site_pages(spark, d, first: int = 1, last: int = 15, everywhere: bool = False, rate: float = NOISE_RATE, most_rank: int = 5) -> DataFrame:
    """The listings of 15 hosts of 5 pages, noisy on their first pages or everywhere."""
    chosen = workloads.listings(workloads.site_pages(pages(spark, d), first, last, most_rank))
    noisy_ = workloads.inject_noise(chosen, rate, where=None if everywhere else F.col("page_rank") == 1)
    return noisy_.withColumn("page_rank", F.col("page_rank").cast("long"))


def up_to(confusion: DataFrame) -> DataFrame:
    """A page of rank r counts for each k from r to 5."""
    return confusion.withColumn("k", F.explode(F.sequence("page_rank", F.lit(5).cast("long"))))


TOP = "select k, records, " + SCORE + " from confusion join site using (page_id), (select unnest(range(1, 6)) as k) where page_rank <= k group by k, records"


@query("precision_recall_topk", site_scored(TOP))
def precision_recall_topk(spark, d):
    return scored(up_to(miner_confusion(site_pages(spark, d), "page_rank")), "k", "records")


@query("precision_recall_topk_noisy_everywhere", site_scored(TOP, "true", 16, 30))
def precision_recall_topk_noisy_everywhere(spark, d):
    return scored(up_to(miner_confusion(site_pages(spark, d, 16, 30, True), "page_rank")), "k", "records")


@query("precision_recall_by_rank", site_scored("select page_rank, records, " + SCORE + " from confusion join site using (page_id) group by page_rank, records"))
def precision_recall_by_rank(spark, d):
    return scored(miner_confusion(site_pages(spark, d), "page_rank"), "page_rank", "records")


BARS = "select host, records, sum(tp)::bigint as tp, sum(fp)::bigint as fp, sum(fn)::bigint as fn from confusion join site using (page_id) where page_rank = 1 group by host, records"


@query("confusion_by_host", site_scored(BARS))
def confusion_by_host(spark, d):
    return scored(miner_confusion(site_pages(spark, d, most_rank=1), "host"), "host", "records").select("host", "records", "tp", "fp", "fn")


@query("confusion_by_host_noisy_everywhere", site_scored(BARS, "true", 16, 30))
def confusion_by_host_noisy_everywhere(spark, d):
    return scored(miner_confusion(site_pages(spark, d, 16, 30, True, most_rank=1), "host"), "host", "records").select("host", "records", "tp", "fp", "fn")


def _baseline(f):
    return lambda spark, d: _records(f(pages(spark, d)))


query("baseline_segments")(_baseline(baselines.baseline_segments))
query("baseline_clustering")(_baseline(baselines.baseline_clustering))


@query(
    "baseline_segments_span_1",
    sql_twin.chain(sql_twin.sequences()) + """, kid as (select e.page_id, e.pos, e.path, regexp_replace(e.path, '/[^/]*$', '') as up, (select max(p.pos) from el p where p.page_id = e.page_id and p.pos < e.pos and p.path = regexp_replace(e.path, '/[^/]*$', '')) as parent,
      coalesce((select min(n.pos) from el n where n.page_id = e.page_id and n.pos > e.pos and len(string_split(n.path, '/')) <= len(string_split(e.path, '/'))), (select max(pos) + 1 from el m where m.page_id = e.page_id)) as stop from el e where e.path like '%/%'),
    seg as (select k.*, array_to_string(list_transform(q.seq[k.pos:k.stop - 1], lambda v: chr((33 + v)::int)), '') as t from kid k join seqs q using (page_id)),
    near as (select *, lead(pos) over w as next_pos, lead(t) over w as after from seg window w as (partition by page_id, parent order by pos))
    select page_id, pos, next_pos, levenshtein(t, after) as distance, greatest(length(t), length(after)) as longest from near where after is not null""",
)
def baseline_segments_span_1(spark, d):
    """Neighbouring siblings with the edit distance of their subtrees, the comparison the segment baseline rests on."""
    from recordseam.functions.baselines import children

    def of(page_id, page):
        found = elements(page)
        seq, _ = numbered([e.path for e in found])
        below, ends = children(found)
        for up, kids in below.items():
            for a, b in zip(kids, kids[1:], strict=False) if up else ():
                x, y = seq[a - 1 : ends[a]], seq[b - 1 : ends[b]]
                yield page_id, a, b, sequences.edit_distance(x, y), max(len(x), len(y))

    return dom.per_row(pages(spark, d), "page_id long, pos long, next_pos long, distance long, longest long", of, "page_id", "html")


STANDARD = "select page_id, list(path_id order by first_pos) as std from dict where path in ('html/body/nav/ul/li', 'html/body/nav/ul/li/a') group by page_id"
SIMILAR = f""", std as ({STANDARD}),
 answer as (select s.page_id, s.std, coalesce(g.ns, []) as ns from std s left join answer_of using (page_id) left join regions g using (page_id, region_id)),
 sim as (select page_id, round((len(std) - levenshtein({sql_twin.short_text("std")}, {sql_twin.short_text("ns")})) / len(std), 6) as similarity from answer)"""
FIRST = site_scored("", "true", 1, 30).replace("page_rank <= 5", "page_rank <= 1").rstrip()


def first_pages(spark, d, rate: float = NOISE_RATE) -> DataFrame:
    """The listings of the first pages of 30 hosts, noisy."""
    return site_pages(spark, d, 1, 30, True, rate, 1)


def answers(p: DataFrame, methods: dict[str, compare.Method], *carry: str) -> DataFrame:
    """page_id, carry, method, pattern, similarity of each page's answer to the ids of the list's items and links."""
    return compare.compare(p, methods, LIST_PATHS, *carry).filter("main and similarity is not null")


def labelled(frames: dict[str, DataFrame], name: str = "workload") -> DataFrame:
    """One table of several sets of pages, with the name of the set."""
    out = None
    for label, p in frames.items():
        some = p.select("page_id", "html", F.lit(label).alias(name))
        out = some if out is None else out.unionByName(some)
    return out


def by_workload(frames: dict[str, DataFrame], methods: dict[str, compare.Method], name: str = "workload") -> DataFrame:
    """page_id, workload, method, records, tp, fp, fn; pages of different sets may share ids."""
    return compare.confusion(
        compare.compare(labelled(frames, name), methods, LIST_PATHS, name),
        labelled(frames, name).transform(lambda p: workloads.truth_records(p, name)), list(methods), name,
    )


@query("table_of_methods")
def table_of_methods(spark, d):
    """Methods on all pages with some noise, on their listings, and on the noisy first listings of sites; see compare.confusion for the rules."""
    some = noisy_pages(spark, d, 0.05)
    frames = {"all pages": some, "all listings": workloads.listings(some), "first listings": first_pages(spark, d)}
    return scored(by_workload(frames, compare.METHODS), "workload", "records", "method")


def _methods_up_to(p: DataFrame) -> DataFrame:
    return scored(up_to(confusion_of(p, only(*compare.RIVALS), "page_rank")), "k", "records", "method")


@query("methods_topk")
def methods_topk(spark, d):
    """Sites that are noisy on their first pages: scores over the first k pages."""
    return _methods_up_to(site_pages(spark, d))


@query("methods_topk_noisy_everywhere")
def methods_topk_noisy_everywhere(spark, d):
    return _methods_up_to(site_pages(spark, d, 16, 30, True))


@query("methods_by_rank")
def methods_by_rank(spark, d):
    return scored(confusion_of(site_pages(spark, d), only(*compare.RIVALS), "page_rank"), "page_rank", "records", "method")


@query("methods_by_host")
def methods_by_host(spark, d):
    """True and false positives of each site's first page, both sets."""
    both = {"noisy first": (1, 15), "noisy everywhere": (16, 30)}
    out = None
    for name, (first, last) in both.items():
        c = confusion_of(site_pages(spark, d, first, last, True, most_rank=1), only(*compare.RIVALS), "host")
        some = scored(c, "host", "records", "method").select(F.lit(name).alias("workload"), "host", "records", "method", "tp", "fp", "fn")
        out = some if out is None else out.unionByName(some)
    return out


RATES = (0.0, 0.1, 0.2, 0.3, 0.4)


@query("methods_by_noise")
def methods_by_noise(spark, d):
    """First listings against the share of noisy items."""
    frames = {str(r): first_pages(spark, d, r) for r in RATES}
    return scored(by_workload(frames, only(*compare.RIVALS), "rate"), "rate", "records", "method")


@query("pattern_similarity", FIRST + SIMILAR + "\nselect page_id, similarity from sim")
def pattern_similarity(spark, d):
    return answers(first_pages(spark, d), only("miner")).select("page_id", F.round("similarity", 6).alias("similarity"))


@query("pattern_similarity_by_method")
def pattern_similarity_by_method(spark, d):
    """Page by page for the miner and its rivals."""
    return answers(first_pages(spark, d), only(*compare.RIVALS)).select("page_id", "method", ids("pattern").alias("pattern"), F.round("similarity", 6).alias("similarity"))


@query("pattern_ok_share", FIRST + SIMILAR + "\nselect count(*) as pages, count(*) filter (similarity >= 0.5) as ok, count(*) filter (similarity < 0.5) as below_half, count(*) filter (similarity > 0.75) as above_three_quarters from sim")
def pattern_ok_share(spark, d):
    return measures.pattern_ok(answers(first_pages(spark, d), only("miner")))


@query("pattern_ok_by_method")
def pattern_ok_by_method(spark, d):
    """Similar patterns against the share of noisy items and the threshold that calls them similar."""
    frames = {str(r): first_pages(spark, d, r) for r in RATES}
    found = answers(labelled(frames, "rate"), only(*compare.RIVALS), "rate")
    out = None
    for ts in (0.25, 0.5, 0.75, 1.0):
        some = measures.pattern_ok(found, "rate", "method", ts=ts).withColumn("ts", F.lit(ts))
        out = some if out is None else out.unionByName(some)
    return out


RESULT_ROWS = "page_id long, method string, pattern string, records long, standard string, similarity double"


@query("noisy_first_page")
def noisy_first_page(spark, d):
    """One noisy page of results, the first given pages, whose standard pattern has seven ids: what each method takes for the pattern."""
    page = workloads.result_pages(table(spark, d, "pages", "page_id", "url"))
    found = page.transform(lambda p: compare.compare(p, compare.METHODS, ())).filter("main")
    standard = F.array(*map(F.lit, workloads.RESULT_PATTERN))
    alike = measures.pattern_similarity(found.select("page_id", "method", F.col("pattern").alias("found"), F.size("keys").cast("long").alias("records"), standard.alias("standard")))
    return alike.select("page_id", "method", ids("found").alias("pattern"), "records", ids("standard").alias("standard"), F.round("similarity", 6).alias("similarity"))


@query("noisy_first_page_signals", sql_twin.chain(f"shown as ({workloads.result_pages_sql()})", sql_twin.sequences("shown")) + "select page_id, p as path_id, array_to_string(list_transform(seq, lambda x: case when x = p then '#' else '.' end), '') as line from (select page_id, seq, unnest(list_distinct(seq)) as p from seqs)")
def noisy_first_page_signals(spark, d):
    """Its signals as a picture."""
    page = workloads.result_pages(table(spark, d, "pages", "page_id", "url"))
    found = sequence.signal_matrix_view(sequence.visual_signals(dom.page_sequence(page).select("page_id", "seq"), dense=True))
    return found.select("page_id", F.col("path_id").cast("long").alias("path_id"), "line")


SWEEP = (0.0, 0.2, 0.4, 0.6)


@query("noise_sweep", " union all ".join(f"select '{r}' as rate, * from ({noisy_scored(r, BY_RULE)})" for r in SWEEP))
def noise_sweep(spark, d):
    frames = {str(r): noisy_pages(spark, d, r) for r in SWEEP}
    return scored(by_workload(frames, only("miner"), "rate").filter("records != 'similar'"), "rate", "records")


GRID = [("valid_rate", v) for v in (0.5, 0.6, 0.75, 0.9, 1.0)] + [("usability", v) for v in (0.3, 0.5, 0.7, 0.9)] + [("max_len", v) for v in (10, 20, 39, 40)]


def _variant(name: str, v: float) -> str:
    kept = sql_twin.refined(**({"rate": v} if name == "valid_rate" else {"max_len": v} if name == "max_len" else {}))
    rows = sql_twin.RECORDS.replace("usability >= 0.5", f"usability >= {v}") if name == "usability" else sql_twin.RECORDS
    chain = sql_twin.chain(noisy_sql(NOISE_RATE), sql_twin.sequences("noisy"), sql_twin.nodes(), kept, sql_twin.REGIONS, sql_twin.GAPS, rows, keys_sql("noisy"))
    return f"select '{name}' as option, {float(v)}::double as value, * from ({chain} {BY_RULE})"


@query("threshold_sweep", " union all ".join(_variant(*x) for x in GRID))
def threshold_sweep(spark, d):
    """Records against the valid rate, the usability threshold and the longest pattern; every variant reads the same parse."""
    variants = {f"{name}={v}": compare.miner(replace(OPTS, **{name: v})) for name, v in GRID}
    found = scored(confusion_of(noisy_pages(spark, d), variants).filter("records != 'similar'"), "method", "records")
    name = F.split("method", "=")
    return found.withColumns({"option": F.get(name, F.lit(0)), "value": F.get(name, F.lit(1)).cast("double")}).drop("method")


@query("ablation_scores")
def ablation_scores(spark, d):
    """Precision and recall without each filter, with touching matches only, and without tolerated records."""
    drop = lambda name: replace(OPTS, filters=tuple(f for f in OPTS.filters if f != name))
    variants = {"all": OPTS, **{f"without {f}": drop(f) for f in ("gap", "repeating", "tree")}, "strict": replace(OPTS, strict=True), "exact records only": replace(OPTS, tolerant=False)}
    return scored(confusion_of(noisy_pages(spark, d), {k: compare.miner(o) for k, o in variants.items()}), "method", "records")


def _left(**kw) -> str:
    return "select count(*) from (" + sql_twin.chain(sql_twin.sequences(), sql_twin.nodes(), sql_twin.refined(**kw)) + "select * from {0})"


@query(
    "filter_ablation",
    f"select 'all' as variant, ({_left().format('f_tree')}) as patterns union all select 'without gap', ({_left(rate=0.0).format('f_tree')}) union all select 'without tree', ({_left().format('f_rep')})"
    f" union all select 'without repeating', ({_left(repeating=False).format('f_tree')}) union all select 'strict', ({_left(strict=True).format('f_tree')}) union all select 'three', ({_left(min_occ=3).format('f_tree')})",
)
def filter_ablation(spark, d):
    s, out = seqs(spark, d), None
    drop = lambda name: replace(OPTS, filters=tuple(f for f in OPTS.filters if f != name))
    for name, opts in {"all": OPTS, "without gap": drop("gap"), "without tree": drop("tree"), "without repeating": drop("repeating"), "strict": replace(OPTS, strict=True), "three": replace(OPTS, min_occ=3)}.items():
        row = pipeline.refined_patterns(s, opts).agg(F.count(F.lit(1)).alias("patterns")).select(F.lit(name).alias("variant"), "patterns")
        out = row if out is None else out.unionByName(row)
    return out


@query(
    "observation_report",
    M + """select (select count(*) from src) as pages, count(distinct page_id) as pages_with_regions, (select max(n) from (select count(*) as n from regions group by page_id)) as most_regions, count(*) as regions, min(real_occ) as least_records,
    min(len(list_distinct(ns))) as least_distinct, max(len(ns)) as longest, (select count(*) from regions a where exists (select 1 from regions b where b.page_id = a.page_id and b.region_id > a.region_id and a.start_pos <= b.end_pos and b.start_pos <= a.end_pos)) as meeting, round(avg((end_pos - start_pos + 1 - real_occ * len(ns)) / (end_pos - start_pos + 1)), 6) as mean_noise from regions""",
)
def observation_report(spark, d):
    p = pages(spark, d)
    found = measures.observation_report(pipeline.mine_regions(p), p)
    return found.select(*[F.col(c).cast("long").alias(c) for c in ("pages", "pages_with_regions", "most_regions", "regions", "least_records", "least_distinct", "longest", "meeting")], "mean_noise")


@query("cost_profile", N + """select count(*) as pages, max(n) as longest, sum(nodes)::bigint as nodes, sum(starts)::bigint as starts, round(regr_slope(nodes, n), 6) as nodes_slope, round(regr_slope(starts, n), 6) as starts_slope, round(corr(starts, n), 6) as starts_corr
    from (select page_id, count(*) as nodes, sum(occ) as starts from nodes group by page_id) join (select page_id, len(seq) as n from seqs) using (page_id)""")
def cost_profile(spark, d):
    s = seqs(spark, d)
    found = measures.cost_profile(s, suffix.node_table(s, "array", OPTS.max_len))
    return found.select("pages", F.col("longest").cast("long").alias("longest"), "nodes", "starts", "nodes_slope", "starts_slope", "starts_corr")


SIZES = [2**k for k in range(4, 15)]


@query("deep_listing", f"select n as page_id, n as n_records, n * 3 as covered from (select unnest({SIZES})::bigint as n)")
def deep_listing(spark, d):
    """Listings of growing length: every record is found whatever their number."""
    found = pipeline.mine_regions(workloads.deep_listing(table(spark, d, "lineitem", "l_orderkey"), SIZES))
    return found.select("page_id", F.col("n_records").cast("long").alias("n_records"), (F.col("end_pos") - F.col("start_pos") + 1).cast("long").alias("covered"))


@query("miner_cost")
def miner_cost(spark, d):
    """Seconds and peak memory of parsing and of mining against the length of the page, in each engine, one page after the other."""
    import time
    import tracemalloc

    def of(n, page):
        began = time.perf_counter()
        found = elements(page)
        seq, found_ids = numbered([e.path for e in found])
        parsed = time.perf_counter() - began
        for engine in ("array", "tree"):
            opts = replace(OPTS, engine=engine)
            began = time.perf_counter()
            regions = sequences.select_regions(sequences.refine(seq, opts, list(found_ids)))
            seconds = time.perf_counter() - began
            tracemalloc.start()
            sequences.select_regions(sequences.refine(seq, opts, list(found_ids)))
            peak = tracemalloc.get_traced_memory()[1]
            tracemalloc.stop()
            yield n, engine, len(seq), len(regions), parsed, seconds, peak / 2**20

    listing = workloads.deep_listing(table(spark, d, "lineitem", "l_orderkey"), SIZES).coalesce(1)
    return dom.per_row(listing, "n_records long, engine string, ids long, regions long, parse_seconds double, mine_seconds double, mine_mb double", of, "page_id", "html")


# --- other sequences and rendered pages


def first_seen(source: str, key: str, order: str, symbol: str) -> str:
    """CTE seqs (page_id, seq) with symbols numbered by first appearance."""
    return f"""
listed as (select {key} as page_id, list({symbol} order by {order}) as l from {source} group by {key}),
known as (select page_id, l, list_transform(list_sort(list_transform(list_distinct(l), lambda x: list_position(l, x))), lambda p: l[p]) as k from listed),
seqs as (select page_id, list_transform(l, lambda x: list_position(k, x)::bigint) as seq from known)"""


@query("event_sequences_nodes", sql_twin.chain(first_seen("events", "user_id", "ts, event_id", "event_type"), sql_twin.nodes(), recursive=False) + f"select page_id as user_id, {JOIN('ns')} as node_seq, occ from nodes")
def event_sequences_nodes(spark, d):
    s = workloads.event_sequences(table(spark, d, "events", "user_id", "ts", "event_id", "event_type"))
    found = suffix.node_table(s, "array", OPTS.max_len, "user_id")
    return found.select("user_id", ids("node_seq").alias("node_seq"), F.col("occ").cast("long").alias("occ"))


def _sequence_patterns(spark, s: DataFrame, key: str) -> DataFrame:
    found = pipeline.refined_patterns(s, OPTS, key)
    return found.select(key, ids("node_seq").alias("node_seq"), F.col("real_occ").cast("long").alias("real_occ"))


@query("order_flag_sequences", sql_twin.chain(first_seen("lineitem", "l_orderkey", "l_linenumber, l_returnflag", "l_returnflag"), sql_twin.nodes(), sql_twin.refined(), recursive=False) + f"select page_id as l_orderkey, {JOIN('ns')} as node_seq, real_occ from f_tree")
def order_flag_sequences(spark, d):
    return _sequence_patterns(spark, workloads.order_flag_sequences(table(spark, d, "lineitem", "l_orderkey", "l_linenumber", "l_returnflag")), "l_orderkey")


@query("conversation_role_patterns", sql_twin.chain(first_seen("conversations", "conv_id", "turn", "role"), sql_twin.nodes(), sql_twin.refined(), recursive=False) + f"select page_id as conv_id, {JOIN('ns')} as node_seq, real_occ from f_tree")
def conversation_role_patterns(spark, d):
    return _sequence_patterns(spark, workloads.conversation_role_sequences(table(spark, d, "conversations", "conv_id", "turn", "role")), "conv_id")


@query("document_repeated_lines", "select doc_id, line, count(*) as n from (select doc_id, trim(unnest(string_split(text, chr(10)))) as line from documents) where line <> '' group by all having count(*) > 1")
def document_repeated_lines(spark, d):
    s = workloads.document_line_sequences(table(spark, d, "documents", "doc_id", "text"))
    hits = s.select("doc_id", "lines", F.explode("seq").alias("i")).groupBy("doc_id", "i").agg(F.first(F.element_at("lines", F.col("i"))).alias("line"), F.count(F.lit(1)).alias("n"))
    return hits.filter("n > 1").select("doc_id", "line", "n")


@query("rendered_orders_records", "select l_orderkey as page_id, concat_ws('|', l_linenumber, p_name, l_quantity::int, l_returnflag) as cells from lineitem join part on l_partkey = p_partkey qualify count(*) over (partition by l_orderkey) > 1")
def rendered_orders_records(spark, d):
    p = workloads.render_orders(table(spark, d, "orders"), table(spark, d, "lineitem"), table(spark, d, "part"))
    rows = pipeline.extract_by_markup(p).filter(F.get("fields", F.lit(0))["path"].endswith("/tr"))
    return rows.select("page_id", F.array_join(F.filter("fields.text", lambda x: x != ""), "|").alias("cells"))


@query("rendered_conversation_records", f"select conv_id as page_id, role || '|' || {sql_twin.trimmed('text')} as said from conversations qualify count(*) over (partition by conv_id) > 1")
def rendered_conversation_records(spark, d):
    rows = pipeline.extract_records(workloads.render_conversations(table(spark, d, "conversations"))).filter(F.get("fields", F.lit(0))["path"].endswith("/div"))
    return rows.select("page_id", F.array_join(F.slice("fields.text", 2, 2), "|").alias("said"))
