"""Relational operators around the methods: choosing pages before, joining and grouping candidates between, scoring after.

OPS maps a key to a query (spark, sf_dir); SQL has what each is held against.
"""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.types import StringType

from recordseam import queries
from recordseam.functions.sequences import nodes_of
from recordseam.operators import dom, suffix
from recordseam.plans import pipeline, sql_functions, sql_twin
from recordseam.sources.tables import register, table, usable_pages

OPS: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}
HOST = "regexp_extract(url, '^[a-z]+://([^/:]+)', 1)"


def op(sql: str | None = None):
    def keep(f: Callable[[SparkSession, str], DataFrame]):
        OPS[f.__name__] = f
        if sql:
            SQL[f.__name__] = sql
        return f

    return keep


def host():
    return dom.host_of(F.col("url"))


def n():
    return F.count(F.lit(1)).alias("n")


# --- scans, filters, projections


@op(f"select page_id, {HOST} as host from pages")
def scan_pages_pruned(s, d):
    return table(s, d, "pages", "page_id", "url").select("page_id", host().alias("host"))


@op(f"select page_id, url from pages where {HOST} like 't%' or {HOST} in ('of.example.com', 'and.example.com')")
def filter_pages_by_host(s, d):
    return table(s, d, "pages", "page_id", "url").filter(host().rlike("^t") | host().isin("of.example.com", "and.example.com"))


@op("select count(*) as usable, count(*) filter (length(html) > 10000) as large from pages where html is not null and length(trim(html)) > 0")
def filter_null_blank(s, d):
    return usable_pages(table(s, d, "pages", "html")).agg(F.count(F.lit(1)).alias("usable"), F.count_if(F.length("html") > 10000).alias("large"))


@op("select count(*) as n, round(sum(l_quantity), 6) as qty from lineitem where l_shipdate between timestamp '1995-01-01' and timestamp '1995-12-31'")
def filter_between_dates(s, d):
    return table(s, d, "lineitem", "l_shipdate", "l_quantity").filter("l_shipdate between timestamp'1995-01-01' and timestamp'1995-12-31'").agg(n(), F.round(F.sum("l_quantity"), 6).alias("qty"))


@op("select page_id, case when length(html) < 5000 then 'small' when length(html) < 15000 then 'medium' else 'large' end as size from pages")
def project_case_when(s, d):
    size = F.length("html")
    return table(s, d, "pages", "page_id", "html").select("page_id", F.when(size < 5000, "small").when(size < 15000, "medium").otherwise("large").alias("size"))


@op("select count(*) as n from (select o_orderkey, nullif(o_custkey % 7, 0) as k from orders) a join (select unnest([1, 2, null]) as k) b on a.k is not distinct from b.k")
def null_safe_equal(s, d):
    a = table(s, d, "orders", "o_orderkey", "o_custkey").select("o_orderkey", F.nullif(F.col("o_custkey") % 7, F.lit(0)).alias("k"))
    b = s.createDataFrame([(1,), (2,), (None,)], "k long").withColumnRenamed("k", "k2")
    return a.join(F.broadcast(b), F.col("k").eqNullSafe(F.col("k2"))).agg(n())


# --- joins


@op(sql_twin.chain(sql_twin.sequences()) + "select el.page_id, pos, path_id from el join dict using (page_id, path)")
def join_inner_hash(s, d):
    from recordseam.operators.sequence import path_dictionary

    nodes = dom.element_nodes(usable_pages(table(s, d, "pages", "page_id", "html"))).select("page_id", "path", "pos")
    both = nodes.join(path_dictionary(nodes).hint("shuffle_hash"), ["page_id", "path"])
    return both.select("page_id", F.col("pos").cast("long").alias("pos"), F.col("path_id").cast("long").alias("path_id"))


@op("select p_brand, count(*) as n from lineitem join part on l_partkey = p_partkey group by p_brand")
def join_broadcast(s, d):
    return table(s, d, "lineitem", "l_partkey").join(F.broadcast(table(s, d, "part", "p_partkey", "p_brand")), F.col("l_partkey") == F.col("p_partkey")).groupBy("p_brand").agg(n())


@op("select o_orderpriority, count(*) as n from orders join lineitem on o_orderkey = l_orderkey group by 1")
def join_sort_merge(s, d):
    return table(s, d, "orders", "o_orderkey", "o_orderpriority").hint("merge").join(table(s, d, "lineitem", "l_orderkey"), F.col("o_orderkey") == F.col("l_orderkey")).groupBy("o_orderpriority").agg(n())


def _outer(how: str):
    """Users by kind of event against customers: some customers have no event, and some users are no customer."""

    def run(s, d):
        users = table(s, d, "events", "user_id", "event_type").distinct()
        customers = table(s, d, "customer", "c_custkey", "c_mktsegment")
        return users.join(customers, F.col("user_id") == F.col("c_custkey"), how).groupBy("event_type", "c_mktsegment").agg(n())

    return run


for _how in ("left", "right", "full"):
    OPS[f"join_{_how}"] = _outer(_how)
    SQL[f"join_{_how}"] = f"select event_type, c_mktsegment, count(*) as n from (select distinct user_id, event_type from events) {_how} join customer on user_id = c_custkey group by all"


@op(sql_twin.mined() + "select page_id from src where page_id in (select page_id from regions where real_occ >= 6)")
def join_semi(s, d):
    p = usable_pages(table(s, d, "pages", "page_id", "html"))
    return p.select("page_id").join(pipeline.mine_regions(p).filter("n_records >= 6"), "page_id", "left_semi")


@op(sql_twin.mined() + "select page_id from src where page_id not in (select page_id from regions where real_occ >= 6)")
def join_anti(s, d):
    p = usable_pages(table(s, d, "pages", "page_id", "html"))
    return p.select("page_id").join(pipeline.mine_regions(p).filter("n_records >= 6"), "page_id", "left_anti")


@op("select event_type, t as threshold from (select distinct event_type from events), (select unnest([0.5, 0.75]) as t)")
def join_cross_grid(s, d):
    kinds = table(s, d, "events", "event_type").distinct()
    return kinds.crossJoin(s.range(1).select(F.explode(F.array(F.lit(0.5), F.lit(0.75)).cast("array<decimal(3,2)>")).alias("threshold")))


@op(sql_twin.chain(sql_twin.sequences()) + "select a.page_id, count(*) as pairs from dict a join dict b on a.page_id = b.page_id and a.path_id < b.path_id group by 1")
def join_theta_pairs(s, d):
    from recordseam.operators.sequence import path_dictionary

    x = path_dictionary(dom.element_nodes(usable_pages(table(s, d, "pages", "page_id", "html")))).select("page_id", "path_id")
    return x.alias("a").join(x.alias("b"), F.expr("a.page_id = b.page_id and a.path_id < b.path_id")).groupBy("a.page_id").agg(F.count(F.lit(1)).alias("pairs"))


@op("select a.e as a, b.e as b from (select event_id as e, floor(epoch(ts))::bigint as t, floor(epoch(ts))::bigint + event_id % 600 as u from events) a join (select event_id as e, floor(epoch(ts))::bigint as t, floor(epoch(ts))::bigint + event_id % 600 as u from events) b on a.e < b.e and a.t <= b.u and b.t <= a.u")
def join_interval_overlap(s, d):
    """Overlapping intervals through buckets as wide as the longest: each interval stands in the buckets it meets, so no two are compared that are far apart."""
    width = 600
    e = table(s, d, "events", "event_id", "ts").select(F.col("event_id").alias("e"), F.unix_timestamp("ts").alias("t"), (F.unix_timestamp("ts") + F.col("event_id") % 600).alias("u"))
    e = e.withColumn("bucket", F.explode(F.sequence(F.floor(F.col("t") / width), F.floor(F.col("u") / width))))
    both = e.alias("a").join(e.alias("b"), F.expr("a.bucket = b.bucket and a.e < b.e and a.t <= b.u and b.t <= a.u"))
    first = F.floor(F.greatest("a.t", "b.t") / width)  # the pair counts in the first bucket they share
    return both.filter(first == F.col("a.bucket")).select(F.col("a.e").alias("a"), F.col("b.e").alias("b"))


@op("select count(*) as n from orders join lineitem on o_orderkey = l_orderkey and l_shipdate between o_orderdate and o_orderdate + interval 30 day")
def join_range_dates(s, d):
    return table(s, d, "orders", "o_orderkey", "o_orderdate").join(table(s, d, "lineitem", "l_orderkey", "l_shipdate"), F.expr("o_orderkey = l_orderkey and l_shipdate between o_orderdate and o_orderdate + interval 30 days")).agg(n())


@op("select c.event_id, e.event_id as last_error from (select * from events where event_type = 'click') c asof left join (select * from events where event_type = 'error') e on c.user_id = e.user_id and c.ts >= e.ts")
def join_asof_events(s, d):
    """The last error before each click of a user, by one sort per user instead of a join."""
    e = table(s, d, "events", "event_id", "ts", "user_id", "event_type").filter("event_type in ('click', 'error')")
    w = Window.partitionBy("user_id").orderBy("ts", F.col("event_type").desc(), "event_id").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return e.withColumn("last_error", F.last(F.when(F.col("event_type") == "error", F.col("event_id")), ignorenulls=True).over(w)).filter("event_type = 'click'").select("event_id", "last_error")


@op("select page_id, unnest(regexp_extract_all(html, '<(h1|p|li)>', 1)) as tag from pages")
def join_lateral_explode(s, d):
    return table(s, d, "pages", "page_id", "html").select("page_id", F.explode(F.regexp_extract_all("html", F.lit("<(h1|p|li)>"), F.lit(1))).alias("tag"))


@op("select event_id, lead(event_type) over (partition by user_id order by ts, event_id) as next_type from events")
def join_self_next(s, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return table(s, d, "events", "event_id", "ts", "user_id", "event_type").select("event_id", F.lead("event_type").over(w).alias("next_type"))


# --- aggregates


@op("select page_id, len(regexp_extract_all(html, '<[a-z]')) as n from pages")
def agg_hash(s, d):
    return table(s, d, "pages", "page_id", "html").select("page_id", F.explode(F.regexp_extract_all("html", F.lit("<[a-z]"), F.lit(0)))).groupBy("page_id").agg(n())


@op("select user_id, array_to_string(list(event_type order by ts, event_id), ',') as types from events group by 1")
def agg_sort_ordered_list(s, d):
    return table(s, d, "events", "user_id", "ts", "event_id", "event_type").groupBy("user_id").agg(F.array_join(F.sort_array(F.collect_list(F.struct("ts", "event_id", "event_type")))["event_type"], ",").alias("types"))


@op("select l_returnflag, l_linestatus, sum(l_quantity) as qty, count(*) as n, round(avg(l_discount), 6) as discount from lineitem group by 1, 2")
def agg_partial_final(s, d):
    return table(s, d, "lineitem", "l_returnflag", "l_linestatus", "l_quantity", "l_discount").groupBy("l_returnflag", "l_linestatus").agg(F.sum("l_quantity").alias("qty"), n(), F.round(F.avg("l_discount"), 6).alias("discount"))


@op(sql_twin.chain(sql_twin.elements()) + "select page_id, count(distinct path) as paths from el group by 1")
def agg_count_distinct(s, d):
    return dom.element_nodes(usable_pages(table(s, d, "pages", "page_id", "html"))).groupBy("page_id").agg(F.count_distinct("path").alias("paths"))


@op(f"select abs(count(distinct {HOST}) - count(distinct {HOST})) <= 3 as close from pages")
def agg_approx_distinct(s, d):
    return table(s, d, "pages", "url").agg((F.abs(F.approx_count_distinct(host(), 0.01) - F.count_distinct(host())) <= 3).alias("close"))


@op(sql_twin.chain(sql_twin.sequences()) + "select quantile_cont(len(seq), 0.5) as median, quantile_cont(len(seq), 0.9) as p90, max(len(seq)) as longest from seqs")
def agg_percentile(s, d):
    return dom.page_sequence(usable_pages(table(s, d, "pages", "page_id", "url", "html"))).agg(F.percentile("seq_len", 0.5).alias("median"), F.percentile("seq_len", 0.9).alias("p90"), F.max("seq_len").cast("long").alias("longest"))


@op(f"select {HOST} as host, arg_max(page_id, length(html) * 1000000 + page_id) as longest from pages group by 1")
def agg_max_by(s, d):
    return table(s, d, "pages", "page_id", "url", "html").groupBy(host().alias("host")).agg(F.max_by("page_id", F.struct(F.length("html"), "page_id")).alias("longest"))


@op("select count(*) filter (quality = 1) as good, bool_and(quality in (0, 1)) as valid, bool_or(toxic = 1) as some_toxic from labels")
def agg_bool_count_if(s, d):
    return table(s, d, "labels", "quality", "toxic").agg(F.count_if(F.col("quality") == 1).alias("good"), F.bool_and(F.col("quality").isin(0, 1)).alias("valid"), F.bool_or(F.col("toxic") == 1).alias("some_toxic"))


@op("select r_name, string_agg(n_name, ',' order by n_name) as nations from nation join region on n_regionkey = r_regionkey group by 1")
def agg_collect_listagg(s, d):
    both = table(s, d, "nation", "n_name", "n_regionkey").join(F.broadcast(table(s, d, "region")), F.col("n_regionkey") == F.col("r_regionkey"))
    return both.groupBy("r_name").agg(F.array_join(F.sort_array(F.collect_list("n_name")), ",").alias("nations"))


_GROUPS = "select lang, source, count(*) as n, sum(n_chars)::bigint as chars from documents group by "


def _documents(s, d):
    return table(s, d, "documents", "lang", "source", "n_chars")


@op(_GROUPS + "rollup(lang, source)")
def agg_rollup(s, d):
    return _documents(s, d).rollup("lang", "source").agg(n(), F.sum("n_chars").alias("chars"))


@op(_GROUPS + "cube(lang, source)")
def agg_cube(s, d):
    return _documents(s, d).cube("lang", "source").agg(n(), F.sum("n_chars").alias("chars"))


@op("select lang, source, grouping(lang, source)::bigint as gid, count(*) as n from documents group by grouping sets ((lang), (source), ())")
def agg_grouping_sets(s, d):
    return _documents(s, d).groupingSets([["lang"], ["source"], []], "lang", "source").agg(F.grouping_id().alias("gid"), n())


@op("select user_id, count(*) filter (event_type = 'click') as click, count(*) filter (event_type = 'view') as view from events group by 1")
def agg_pivot(s, d):
    return table(s, d, "events", "user_id", "event_type").groupBy("user_id").pivot("event_type", ["click", "view"]).agg(F.count(F.lit(1))).fillna(0)


@op("select doc_id, 'quality' as label, quality as value from labels union all select doc_id, 'toxic', toxic from labels")
def agg_unpivot(s, d):
    return table(s, d, "labels").unpivot("doc_id", ["quality", "toxic"], "label", "value")


@op("select o_custkey, count(*) as n from orders group by 1 having count(*) >= 15")
def agg_having(s, d):
    return table(s, d, "orders", "o_custkey").groupBy("o_custkey").agg(n()).filter("n >= 15")


@op("select round(regr_slope(l_extendedprice, l_quantity), 4) as slope, round(corr(l_extendedprice, l_quantity), 6) as r from lineitem")
def agg_regr_slope(s, d):
    return table(s, d, "lineitem", "l_extendedprice", "l_quantity").agg(F.round(F.regr_slope("l_extendedprice", "l_quantity"), 4).alias("slope"), F.round(F.corr("l_extendedprice", "l_quantity"), 6).alias("r"))


# --- windows


@op(f"select page_id, row_number() over (partition by {HOST} order by page_id) as page_rank from pages")
def win_row_number(s, d):
    return table(s, d, "pages", "page_id", "url").select("page_id", F.row_number().over(Window.partitionBy(host()).orderBy("page_id")).cast("long").alias("page_rank"))


@op(f"with h as (select {HOST} as host, count(*) as n from pages group by 1) select host, n, rank() over w as r, dense_rank() over w as dr, ntile(4) over (order by n desc, host) as q, round(percent_rank() over w, 6) as pr, round(cume_dist() over w, 6) as cd from h window w as (order by n desc)")
def win_rank_dense_ntile(s, d):
    h = table(s, d, "pages", "url").groupBy(host().alias("host")).agg(n())
    w = Window.orderBy(F.col("n").desc())
    return h.select("host", "n", *[f.cast("long").alias(c) for c, f in (("r", F.rank().over(w)), ("dr", F.dense_rank().over(w)), ("q", F.ntile(4).over(Window.orderBy(F.col("n").desc(), "host"))))], F.round(F.percent_rank().over(w), 6).alias("pr"), F.round(F.cume_dist().over(w), 6).alias("cd"))


@op("select event_id, floor(epoch(ts))::bigint - floor(epoch(lag(ts) over (partition by user_id order by ts, event_id)))::bigint as gap from events")
def win_lag_lead(s, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return table(s, d, "events", "event_id", "ts", "user_id").select("event_id", (F.unix_timestamp("ts") - F.unix_timestamp(F.lag("ts").over(w))).alias("gap"))


@op("select event_id, count(*) over (partition by user_id order by ts, event_id rows unbounded preceding) as so_far from events")
def win_running_sum(s, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, 0)
    return table(s, d, "events", "event_id", "ts", "user_id").select("event_id", F.count(F.lit(1)).over(w).alias("so_far"))


@op("select event_id, round(avg(value) over (partition by user_id order by ts, event_id rows 2 preceding), 6) as mean from events")
def win_sliding_avg(s, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(-2, 0)
    return table(s, d, "events", "event_id", "ts", "user_id", "value").select("event_id", F.round(F.avg("value").over(w), 6).alias("mean"))


@op("select event_id, count(*) over (partition by user_id order by floor(epoch(ts))::bigint range between 3600 preceding and current row) as hour from events")
def win_range_frame(s, d):
    w = Window.partitionBy("user_id").orderBy(F.unix_timestamp("ts")).rangeBetween(-3600, 0)
    return table(s, d, "events", "event_id", "ts", "user_id").select("event_id", F.count(F.lit(1)).over(w).alias("hour"))


@op("select distinct user_id, first_value(event_id) over w as first_id, last_value(event_id) over w as last_id, nth_value(event_id, 2) over w as second_id from events window w as (partition by user_id order by ts, event_id rows between unbounded preceding and unbounded following)")
def win_first_last_nth(s, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return table(s, d, "events", "event_id", "ts", "user_id").select("user_id", F.first("event_id").over(w).alias("first_id"), F.last("event_id").over(w).alias("last_id"), F.nth_value("event_id", 2).over(w).alias("second_id")).distinct()


# --- order, limits, sets


@op("select page_id, length(html) as chars from pages order by chars desc, page_id")
def sort_global(s, d):
    return table(s, d, "pages", "page_id", "html").select("page_id", F.length("html").cast("long").alias("chars")).orderBy(F.desc("chars"), "page_id")


@op("select page_id, length(html) as chars from pages")
def sort_within(s, d):
    return table(s, d, "pages", "page_id", "html").select("page_id", F.length("html").cast("long").alias("chars")).repartition(4, "page_id").sortWithinPartitions("chars")


@op("select page_id, length(html) as chars from pages order by chars desc, page_id limit 10")
def topk_global(s, d):
    return sort_global(s, d).limit(10)


@op(f"select page_id from pages qualify row_number() over (partition by {HOST} order by page_id) <= 5")
def topk_per_host(s, d):
    ranked = table(s, d, "pages", "page_id", "url").withColumn("r", F.row_number().over(Window.partitionBy(host()).orderBy("page_id")))
    return ranked.filter("r <= 5").select("page_id")


@op("select page_id from pages order by page_id limit 20 offset 40")
def limit_offset(s, d):
    return table(s, d, "pages", "page_id").orderBy("page_id").offset(40).limit(20)


def _sources(s, d):
    x = table(s, d, "documents", "source", "lang")
    return x.filter("lang = 'en'").select("source"), x.filter("lang = 'de'").select("source")


_EN, _DE = "select source from documents where lang = 'en'", "select source from documents where lang = 'de'"
for _name, _sql, _f in (
    ("set_union", "union", lambda a, b: a.unionByName(b).distinct()),
    ("set_union_all", "union all", lambda a, b: a.unionByName(b)),
    ("set_intersect", "intersect", lambda a, b: a.intersect(b)),
    ("set_intersect_all", "intersect all", lambda a, b: a.intersectAll(b)),
    ("set_except", "except", lambda a, b: a.subtract(b)),
    ("set_except_all", "except all", lambda a, b: a.exceptAll(b)),
):
    OPS[_name] = lambda s, d, f=_f: f(*_sources(s, d))
    SQL[_name] = f"{_EN} {_sql} {_DE}"


@op("select distinct lang, source from documents")
def set_distinct(s, d):
    return table(s, d, "documents", "lang", "source").dropDuplicates(["lang", "source"])


# --- strings, dates, arrays, maps, json, xml, vectors


@op("select page_id, len(regexp_extract_all(html, '<p>')) as p, len(regexp_extract_all(html, '<li>')) as li from pages")
def str_regex_tags(s, d):
    return table(s, d, "pages", "page_id", "html").select("page_id", F.regexp_count("html", F.lit("<p>")).cast("long").alias("p"), F.regexp_count("html", F.lit("<li>")).cast("long").alias("li"))


@op("select page_id, length(regexp_replace(regexp_replace(html, '(?is)<(script|style)[^>]*>.*?</(script|style)>', '', 'g'), '<[^>]*>', '', 'g')) as visible from pages")
def str_strip_markup(s, d):
    text = F.regexp_replace(F.regexp_replace("html", "(?is)<(script|style)[^>]*>.*?</(script|style)>", ""), "<[^>]*>", "")
    return table(s, d, "pages", "page_id", "html").select("page_id", F.length(text).cast("long").alias("visible"))


@op("select page_id, replace(replace(replace(regexp_extract(html, '<footer>([^<]*)', 1), '&copy;', '©'), '&middot;', '·'), '&amp;', '&') as footer from pages")
def str_entities(s, d):
    x = F.regexp_extract("html", "<footer>([^<]*)", 1)
    for name, char in (("&copy;", "©"), ("&middot;", "·"), ("&amp;", "&")):
        x = F.replace(x, F.lit(name), F.lit(char))
    return table(s, d, "pages", "page_id", "html").select("page_id", x.alias("footer"))


@op(f"select page_id, {HOST} as host, regexp_extract(url, '^[a-z]+://[^/]+(/[^?#]*)', 1) as path, split_part({HOST}, '.', 1) as site from pages")
def str_url_parts(s, d):
    return table(s, d, "pages", "page_id", "url").select("page_id", host().alias("host"), F.parse_url("url", F.lit("PATH")).alias("path"), F.split_part(host(), F.lit("."), F.lit(1)).alias("site"))


@op("select a.n_name as a, b.n_name as b, levenshtein(a.n_name, b.n_name) as distance from nation a join nation b on a.n_regionkey = b.n_regionkey and a.n_nationkey < b.n_nationkey")
def str_levenshtein(s, d):
    x = table(s, d, "nation")
    return x.alias("a").join(x.alias("b"), F.expr("a.n_regionkey = b.n_regionkey and a.n_nationkey < b.n_nationkey")).select(F.col("a.n_name").alias("a"), F.col("b.n_name").alias("b"), F.levenshtein("a.n_name", "b.n_name").cast("long").alias("distance"))


@op("select doc_id, (length(text) - length(replace(text, ' the ', ''))) // 5 as hits, len(string_split(text, ' the ')) - 1 as again from documents where text is not null")
def str_split_replace_count(s, d):
    t = table(s, d, "documents", "doc_id", "text").filter("text is not null")
    return t.select("doc_id", F.expr("(char_length(text) - char_length(replace(text, ' the ', ''))) div 5").alias("hits"), (F.size(F.split("text", " the ")) - 1).cast("long").alias("again"))


@op("select date_trunc('hour', ts) as hour, count(*) as n from events group by 1")
def date_trunc_counts(s, d):
    return table(s, d, "events", "ts").groupBy(F.date_trunc("hour", "ts").cast("timestamp_ntz").alias("hour")).agg(n())


@op("select l_returnflag, round(count(*) filter (l_linestatus = 'O') / nullif(count(*) filter (l_linestatus = 'F'), 0), 6) as ratio from lineitem group by 1")
def math_ratio(s, d):
    return table(s, d, "lineitem", "l_returnflag", "l_linestatus").groupBy("l_returnflag").agg(F.round(F.try_divide(F.count_if(F.col("l_linestatus") == "O"), F.count_if(F.col("l_linestatus") == "F")), 6).alias("ratio"))


@op(sql_twin.chain(sql_twin.sequences()) + "select page_id, sum(least(40, len(seq) - s + 1))::bigint as windows from (select page_id, seq, unnest(range(1, len(seq) + 1)) as s from seqs) group by 1")
def arr_windows(s, d):
    q = dom.page_sequence(usable_pages(table(s, d, "pages", "page_id", "url", "html")))
    size = F.size("seq")
    cuts = F.flatten(F.transform(F.sequence(F.lit(1), size), lambda i: F.transform(F.sequence(F.lit(1), F.least(F.lit(40), size - i + 1)), lambda k: F.slice("seq", i, k))))
    return q.select("page_id", F.size(cuts).cast("long").alias("windows"))


@op("select vec_id, round(list_sum(list_filter(embedding, lambda x: x > 0))::double, 3) as positive, len(list_filter(embedding, lambda x: x > 2)) > 0 as big from embeddings")
def arr_hof(s, d):
    up = F.aggregate(F.filter("embedding", lambda x: x > 0), F.lit(0.0), lambda a, x: a + x)
    return table(s, d, "embeddings", "vec_id", "embedding").select("vec_id", F.round(up, 3).alias("positive"), F.exists("embedding", lambda x: x > 2).alias("big"))


@op("select user_id, len(list_distinct(l)) as kinds, list_min(l) as first_kind, list_position(l, 'click') as first_click from (select user_id, list(event_type order by ts, event_id) as l from events group by 1)")
def arr_distinct_min_pos(s, d):
    x = table(s, d, "events", "user_id", "ts", "event_id", "event_type").groupBy("user_id").agg(F.sort_array(F.collect_list(F.struct("ts", "event_id", "event_type")))["event_type"].alias("l"))
    return x.select("user_id", F.size(F.array_distinct("l")).cast("long").alias("kinds"), F.array_min("l").alias("first_kind"), F.nullif(F.array_position("l", "click"), F.lit(0)).alias("first_click"))


@op("select user_id, string_agg(event_type || '=' || n, ',' order by event_type) as counts from (select user_id, event_type, count(*) as n from events group by all) group by 1")
def map_ops(s, d):
    x = table(s, d, "events", "user_id", "event_type").groupBy("user_id", "event_type").agg(n())
    x = x.groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m"))
    return x.select("user_id", F.array_join(F.transform(F.sort_array(F.map_keys("m")), lambda k: F.concat(k, F.lit("="), F.element_at("m", k).cast("string"))), ",").alias("counts"))


@op("select l_orderkey, l_linenumber, l_quantity from lineitem where l_quantity > 49")
def struct_nested(s, d):
    x = table(s, d, "lineitem", "l_orderkey", "l_linenumber", "l_quantity").groupBy("l_orderkey").agg(F.collect_list(F.struct("l_linenumber", "l_quantity")).alias("items"))
    return x.select("l_orderkey", F.inline(F.filter("items", lambda i: i["l_quantity"] > 49)))


@op("select event_id, (props::json->>'k')::bigint as k, json_valid(props) as valid from events")
def json_props(s, d):
    x = table(s, d, "events", "event_id", "props")
    return x.select("event_id", F.from_json("props", "k bigint")["k"].alias("k"), F.get_json_object("props", "$").isNotNull().alias("valid"))


@op("select event_id, (props::json->>'k')::bigint as k from events")
def json_variant(s, d):
    return table(s, d, "events", "event_id", "props").select("event_id", F.variant_get(F.parse_json("props"), "$.k", "bigint").alias("k"))


@op("select page_id, len(regexp_extract_all(html, '<li><a href=\"[^\"]*\">')) as links from pages where length(trim(html)) > 0")
def xml_xpath(s, d):
    """Links of the items of all lists of the repaired pages."""
    p = dom.repair(usable_pages(table(s, d, "pages", "page_id", "html")))
    lists = F.concat(F.lit("<r>"), F.array_join(F.regexp_extract_all("html", F.lit("(?s)<ul>.*?</ul>"), F.lit(0)), ""), F.lit("</r>"))
    safe = F.replace(F.replace(lists, F.lit("&"), F.lit("&amp;")), F.lit("&amp;amp;"), F.lit("&amp;"))
    return p.select("page_id", F.size(F.xpath(safe, F.lit("r/ul/li/a/@href"))).cast("long").alias("links"))


QUERY_BLOCK = 4096  # vectors of a block of queries


def nearest(rows, queries, k: int = 3, block: int = QUERY_BLOCK):
    """vec_id, near, cosine: the k nearest rows of each query vector (vec_id, embedding), equal ones by id, itself left out.

    Queries are taken in blocks; each block, whose size is bounded, goes to all tasks, which keep its k best of their rows
    before anything is shuffled. Null and zero vectors are near to nothing.
    """
    blocks = -(-queries.count() // block) or 1
    out = None
    for b in range(blocks):
        some = queries.filter(F.pmod(F.xxhash64("vec_id"), F.lit(blocks)) == b).filter("embedding is not null").collect()
        wanted = np.array([r.vec_id for r in some], np.int64)
        unit = _unit(np.array([r.embedding for r in some], np.float64).reshape(len(some), -1))

        def best(batches, wanted=wanted, unit=unit):
            held_id, held = np.zeros((len(wanted), 0), np.int64), np.zeros((len(wanted), 0))
            for batch in batches:
                batch = batch.filter(pc.is_valid(batch.column("embedding")))
                if not batch.num_rows or not len(wanted):
                    continue
                ids = batch.column("vec_id").to_numpy()
                cosine = unit @ _unit(np.array(batch.column("embedding").to_pylist(), np.float64)).T
                cosine[np.isnan(cosine) | (wanted[:, None] == ids)] = -np.inf
                held_id, held = np.c_[held_id, np.broadcast_to(ids, cosine.shape)], np.c_[held, cosine]
                order = np.lexsort((held_id, -held), axis=1)[:, :k]
                held_id, held = np.take_along_axis(held_id, order, 1), np.take_along_axis(held, order, 1)
            real = held > -np.inf
            yield pa.RecordBatch.from_arrays([pa.array(np.broadcast_to(wanted[:, None], held.shape)[real]), pa.array(held_id[real]), pa.array(held[real])], ["vec_id", "near", "cosine"])

        found = rows.select("vec_id", "embedding").mapInArrow(best, "vec_id long, near long, cosine double")
        out = found if out is None else out.unionByName(found)
    return out.withColumn("r", F.row_number().over(Window.partitionBy("vec_id").orderBy(F.desc("cosine"), "near"))).filter(F.col("r") <= k).drop("r")


def _unit(x):
    with np.errstate(invalid="ignore", divide="ignore"):
        return x / np.linalg.norm(x, axis=1, keepdims=True)


@op("select a.vec_id, b.vec_id as near, round(list_cosine_similarity(a.embedding::double[], b.embedding::double[])::double, 4) as cosine from (select * from embeddings where vec_id % 20 = 0) a join embeddings b on a.vec_id <> b.vec_id qualify row_number() over (partition by a.vec_id order by list_cosine_similarity(a.embedding::double[], b.embedding::double[]) desc, b.vec_id) <= 3")
def vec_cosine_topk(s, d):
    """The three nearest of all vectors for every vector whose id is divisible by 20."""
    e = table(s, d, "embeddings", "vec_id", "embedding")
    return nearest(e, e.filter("vec_id % 20 = 0")).withColumn("cosine", F.round("cosine", 4))


# --- SQL forms

_SUBQUERIES = {
    "subq_scalar": "select o_orderkey from orders where o_totalprice > (select avg(o_totalprice) * 1.5 from orders)",
    "subq_exists": "select c_custkey from customer c where exists (select 1 from orders o where o.o_custkey = c.c_custkey and o.o_totalprice > 300000)",
    "subq_in": "select s_suppkey from supplier where s_nationkey in (select n_nationkey from nation where n_name like 'A%' or n_nationkey < 5)",
    "cte": "with big as (select o_custkey, sum(o_totalprice) as total from orders group by o_custkey) select count(*) as n from big where total > 1000000",
    "cte_recursive": "with recursive years as (select cast(year(o_orderdate) as int) as y, count(*) as n from orders group by 1), steps(k, v) as (select y, n from years where y = (select min(y) from years) union all select k + 1, v + n from steps join years on y = k + 1) select k, v from steps",
}
for _name, _text in _SUBQUERIES.items():

    def _sql(s, d, text=_text):
        register(s, d, ["orders", "customer", "supplier", "nation"])
        return s.sql(text)

    OPS[_name], SQL[_name] = _sql, _text


@op(f"select page_id from pages where (page_id * 7919 + 12345) % 1000003 % 10 < 1 + length({HOST}) % 5")
def sample_by_host(s, d):
    """A share of each host's pages that depends on the host; which pages, on the page alone. sampleBy(host, fractions, seed) is the random form."""
    share = 1 + F.length(host()) % 5
    return table(s, d, "pages", "page_id", "url").filter((F.col("page_id") * 7919 + 12345) % 1000003 % 10 < share).select("page_id")


# --- functions of one's own


HALVES = sql_twin.chain(sql_twin.sequences(), f"stretch as (select page_id, 1 as region_id, seq[9:16] as ns, {sql_twin._text('seq[1:8]')} as g, 1 as start_pos, 8 as size, len(seq) as n from seqs where len(seq) >= 16)", sql_twin.FOLDED)


@op(HALVES + "select page_id, round(usability, 6) as score from scored")
def udf_scalar_arrow(s, d):
    """Common part of the first eight ids of a page and the next eight."""
    from recordseam.operators.extract import usability_udf

    q = dom.page_sequence(usable_pages(table(s, d, "pages", "page_id", "url", "html"))).filter("seq_len >= 16")
    return q.select("page_id", F.round(usability_udf(F.slice("seq", 1, 8), F.slice("seq", 9, 8)), 6).alias("score"))


@F.pandas_udf(StringType())
def common_prefix(x: pd.Series) -> str:
    import os

    return os.path.commonprefix(sorted(x))


@op("with c as (select n_regionkey, min(n_name) as a, max(n_name) as b from nation group by 1) select n_regionkey, (select coalesce(max(substring(a, 1, k)), '') from (select unnest(range(1, 30)) as k) where substring(a, 1, k) = substring(b, 1, k) and k <= length(a)) as prefix from c")
def udaf_grouped(s, d):
    return table(s, d, "nation", "n_regionkey", "n_name").groupBy("n_regionkey").agg(common_prefix("n_name").alias("prefix"))


@op(sql_twin.mined() + "select page_id, region_id, array_to_string(ns, ',') as pattern, real_occ as n_records from regions")
def udtf_mine(s, d):
    sql_functions.register(s)
    register(s, d, ["pages"])
    return s.sql("select p.page_id, cast(r.region_id as bigint) as region_id, r.pattern, cast(r.n_records as bigint) as n_records from pages p, lateral mine_regions(p.html) r where p.html is not null")


@op(HALVES + f"select page_id, round(usability, 6) as usability, round((8 - levenshtein({sql_twin.short_text('ids')}, {sql_twin.short_text('ns')})) / 8, 6) as similarity, round(n / (n + 2), 6) as rate from scored")
def udf_registered_sql(s, d):
    sql_functions.register(s)
    dom.page_sequence(usable_pages(table(s, d, "pages", "page_id", "url", "html"))).createOrReplaceTempView("page_sequences")
    halves = "slice(seq, 1, 8), slice(seq, 9, 8)"
    return s.sql(f"select page_id, round(usability({halves}), 6) as usability, round(pattern_similarity({halves}), 6) as similarity, round(valid_rate(seq_len, 2), 6) as rate from page_sequences where seq_len >= 16")


@op(sql_twin.mined() + "select page_id, count(*) as regions, sum(real_occ)::bigint as records from regions group by 1")
def map_in_arrow_kernel(s, d):
    return pipeline.mine_regions(usable_pages(table(s, d, "pages", "page_id", "html"))).groupBy("page_id").agg(F.count(F.lit(1)).alias("regions"), F.sum("n_records").alias("records"))


def host_tree(key: tuple, group: pd.DataFrame) -> pd.DataFrame:
    """The branching nodes of one tree over the different sequences of a host, each with its number of pages."""
    known: dict[str, int] = {}
    text, weight, of = [], [], []
    for k, (seq, pages) in enumerate(zip(group.seq, group.n_pages, strict=True)):
        text += [known.setdefault(x, len(known)) for x in seq] + [-1 - k]  # an end mark of its own
        of += [k] * (len(seq) + 1)
        weight.append(int(pages))
    names = list(known)
    rows = []
    for x in nodes_of(text, max_len=40):
        ends = [t - 1 + len(x.ids) for t in x.starts]
        seen = {of[t - 1] for t in x.starts}
        if len({max(text[e], -1) for e in ends}) > 1:
            rows.append((key[0], len(x.ids), ",".join(names[i] for i in x.ids), sum(weight[of[t - 1]] for t in x.starts), sum(weight[k] for k in seen)))
    return pd.DataFrame(rows, columns=["host", "node_len", "node_seq", "occ", "pages"])


@op(queries.SQL["generalized_nodes"])
def apply_grouped(s, d):
    """One tree per host by a grouped function over its different sequences, which are few; for hosts of any width see suffix.generalized_node_table."""
    q = dom.page_sequence(usable_pages(table(s, d, "pages", "page_id", "url", "html")))
    some = q.select("host", F.transform("seq", lambda i: F.substring(F.md5(F.element_at("paths", i)), 1, 8)).alias("seq"))
    once = some.groupBy("host", "seq").agg(F.count(F.lit(1)).alias("n_pages"))
    return once.groupBy("host").applyInPandas(host_tree, "host string, node_len long, node_seq string, occ long, pages long")


@op(sql_twin.chain(sql_twin.sequences(), sql_twin.nodes()) + "select page_id, count(*) as nodes from nodes group by 1")
def nodes_per_page(s, d):
    q = dom.page_sequence(usable_pages(table(s, d, "pages", "page_id", "url", "html"))).select("page_id", "seq")
    return suffix.node_table(q, "windows", 40).groupBy("page_id").agg(F.count(F.lit(1)).alias("nodes"))
