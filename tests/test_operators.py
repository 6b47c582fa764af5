"""Operators on hand-made tables: nulls, empty tables, plans, measures, workloads, sources."""

from dataclasses import replace

import pyarrow as pa
import pytest
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_schema
from pyspark.sql.types import StructType

from recordseam.functions import sequences
from recordseam.operators import dom, extract, measures, refine, sequence, suffix, workloads
from recordseam.options import MinerOptions
from recordseam.plans import pipeline
from recordseam.sources import tables
from recordseam.streaming import pages as streams
from tests.conftest import SMALL

OPTS = MinerOptions()
PAGE = "<html><body><ul>" + "".join(f'<li><a href="/{i}">item {i}</a></li>' for i in range(4)) + "</ul></body></html>"


def seqs(spark, *rows):
    return spark.createDataFrame([(i, list(r)) for i, r in enumerate(rows)], "page_id long, seq array<int>")


def pages(spark, *rows):
    return spark.createDataFrame([(i, f"http://h{i % 2}.example.com/{i}", r) for i, r in enumerate(rows)], "page_id long, url string, html string")


def given(spark):
    return tables.table(spark, SMALL, "pages", "page_id", "url", "html")


def test_null_blank_and_empty_pages(spark):
    p = pages(spark, None, "", "no markup", PAGE)
    assert [r.seq for r in dom.page_sequence(p).orderBy("page_id").collect()] == [[], [], [], [1, 2, 3] + [4, 5] * 4]
    assert pipeline.mine_regions(p).select("page_id").collect() == [(3,)]
    none = p.filter("false")
    assert pipeline.extract_records(none).count() == dom.element_nodes(none).count() == pipeline.mine_distinct(none).count() == 0


def test_engines_agree(spark):
    s = seqs(spark, (), (1,), (1, 1, 1, 1), (1, 2, 3, 4, 5, 6, 5, 6), (1, 2, 3, 4, 2, 3, 4, 2), tuple(range(60)), (1, 2, 1, 2, 3) * 4)
    rows = lambda engine: sorted((r.page_id, tuple(r.node_seq), r.occ, tuple(r.starts)) for r in suffix.node_table(s, engine, 40).collect())
    assert rows("array") == rows("tree") == rows("windows")


def test_relational_filters_equal_the_kernel(spark):
    import random

    random.seed(5)
    s = seqs(spark, *[[random.randint(1, 4) for _ in range(random.randint(0, 50))] for _ in range(40)]).cache()
    by_sql = {(r.page_id, tuple(r.node_seq)): (tuple(r.real_starts), round(r.valid_rate, 9)) for r in refine.refine(suffix.node_table(s, "array"), s).collect()}
    by_kernel = {(r.page_id, tuple(r.node_seq)): (tuple(r.starts), round(r.valid_rate, 9)) for r in pipeline.refined_patterns(s).collect()}
    assert by_sql == by_kernel and by_sql


def test_common_subsequence_in_sql(spark):
    cases = [([1, 2, 9], [1, 2, 3, 4]), ([], [1, 2]), ([3, 1, 2], [1, 2, 3]), ([1, 2, 3], [1, 2, 3])]
    df = spark.createDataFrame(cases, "a array<int>, b array<int>")
    got = df.select(F.coalesce(extract.usability(F.col("a"), F.col("b")), F.lit(0.0)), extract.usability_udf("a", "b")).collect()
    assert [tuple(r) for r in got] == [(sequences.usability(a, b),) * 2 for a, b in cases]


def test_rotation_in_sql(spark):
    lists = [[3, 4, 2], [1, 2, 3], [2, 1, 3, 1], [5]]
    df = spark.createDataFrame([(x,) for x in lists], "p array<int>")
    got = df.select(refine.qualified(F.col("p")).alias("q"), refine.rotate_right(F.col("p"), F.lit(1)).alias("r"), refine.is_power("p").alias("w")).collect()
    assert [tuple(r.q) for r in got] == [sequences.qualified(tuple(x)) for x in lists]
    assert [tuple(r.r) for r in got] == [sequences.rotate_right(tuple(x), 1) for x in lists]
    assert not any(r.w for r in got)


def test_path_rules(spark):
    df = spark.createDataFrame([([2, 3], ["html", "table/tr/td", "table/tr"])], "node_seq array<int>, paths array<string>")
    assert refine.needs_rotation_paths(df).first().needs_rotation


def test_generalized_tree_sees_patterns_across_pages(spark):
    s = spark.createDataFrame([("h", 1, [1, 2, 3]), ("h", 2, [1, 2, 4]), ("g", 3, [1, 2])], "host string, page_id long, seq array<long>")
    found = {(r.host, tuple(r.node_seq)): (r.occ, r.pages) for r in suffix.generalized_node_table(s).collect()}
    assert found == {("h", (1, 2)): (2, 2), ("h", (2,)): (2, 2)}


def test_confusion_counts_repeated_keys(spark):
    make = lambda *rows: spark.createDataFrame(list(rows), "page_id long, record_key string")
    found = measures.record_confusion(make((1, "a"), (1, "a"), (1, "b")), make((1, "a"), (1, "c"), (2, "d"))).orderBy("page_id").collect()
    assert [tuple(r) for r in found] == [(1, 1, 1, 2), (2, 0, 1, 0)]
    score = measures.precision_recall(spark.createDataFrame([(0, 0, 3)], "tp long, fp long, fn long")).first()
    assert score.precision is None and score.recall == 0.0 and score.f1 is None


def test_clean_pages_are_read_whole(spark):
    p = given(spark)
    score = lambda p: measures.precision_recall(measures.record_confusion(workloads.truth_records(p), extract.record_key(pipeline.extract_records(p)))).first()
    assert score(p).recall == 1.0 and score(p).precision < 1.0  # some articles repeat too, and their records count
    assert (score(workloads.listings(p)).precision, score(workloads.listings(p)).recall) == (1.0, 1.0)
    assert pipeline.mine_regions(p).filter("concat_ws(',', pattern) = '10,11'").count() == 50


@pytest.mark.parametrize("change", [workloads.decorate, workloads.break_markup, workloads.wrap])
def test_changes_that_do_not_matter(spark, change):
    p = change(given(spark).limit(20))
    # Records without a link are known by their place, which moves with elements added before them.
    keys = lambda df: sorted((r.page_id, r.record_key if r.record_key[0] != "#" else "#") for r in extract.record_key(df).collect())
    assert keys(pipeline.extract_records(p)) == keys(pipeline.extract_records(given(spark).limit(20)))


def test_distinct_mining_equals_mining(spark):
    p = given(spark)
    direct = {(r.page_id, tuple(r.pattern), r.n_records) for r in pipeline.mine_regions(p).collect()}
    assert {(r.page_id, tuple(r.node_seq), r.real_occ) for r in pipeline.mine_distinct(p).collect()} == direct


def test_options_that_loosen_never_lose(spark):
    p = workloads.inject_noise(given(spark), 0.3)
    keys = lambda **kw: {(r.page_id, r.start_pos) for r in pipeline.extract_records(p, replace(OPTS, max_regions=10, **kw)).filter("match_kind = 'exact'").collect()}
    assert pipeline.extract_records(p, replace(OPTS, usability=0.3)).count() >= pipeline.extract_records(p).count()
    assert keys(valid_rate=0.75)


def test_shape_of_the_comparison(spark):
    """Miner and clustering are alike on clean pages, the miner is ahead on noisy first pages, segments trail."""
    from recordseam import queries

    rows = {(r.workload, r.records, r.method): r for r in queries.table_of_methods(spark, "/root/testdata/sf0.01").collect()}
    first = {m: rows["first listings", "similar", m] for m in ("miner", "clustering", "segments")}
    assert first["miner"].recall > first["clustering"].recall > first["segments"].recall
    assert rows["all pages", "similar", "miner"].recall >= rows["all pages", "similar", "clustering"].recall


def test_no_shuffle_in_the_kernel_and_pruned_scan(spark):
    plan = pipeline.extract_records(given(spark))._jdf.queryExecution().toString()
    assert "Exchange" not in plan and "MapInArrow" in plan
    pruned = tables.table(spark, SMALL, "pages", "page_id", "url").filter("page_id > 3")._jdf.queryExecution().toString()
    assert "html" not in pruned.split("ReadSchema")[1] and "PushedFilters: [IsNotNull(page_id), GreaterThan(page_id,3)]" in pruned


def test_top_k_per_host_is_limited_before_the_shuffle(spark):
    from recordseam.operators.relational import OPS

    assert "WindowGroupLimit" in OPS["topk_per_host"](spark, SMALL)._jdf.queryExecution().toString()


def test_templates_carry_over(spark):
    p = pages(spark, PAGE, PAGE, PAGE, PAGE)
    found = pipeline.apply_templates(p, pipeline.site_templates(p))
    assert found.count() == 16


def test_long_pages_are_set_aside(spark):
    opts = replace(OPTS, max_seq_len=5)
    p = pages(spark, PAGE, "<p>x</p>")
    assert pipeline.oversized(p, opts).collect() == [(0, 11)] and pipeline.mine_regions(p, opts).count() == 0


def test_dictionary_forms_agree(spark):
    p = given(spark)
    nodes = dom.element_nodes(p)
    a = {r.page_id: r.seq for r in sequence.sequences_from_nodes(nodes).collect()}
    assert a == {r.page_id: r.seq for r in dom.page_sequence(p).collect()} == {r.page_id: r.seq for r in dom.page_sequence_catalyst(p).collect()}
    assert sequence.corpus_path_dictionary(nodes).count() == 17


def test_sources_and_sinks(spark, tmp_path):
    p = given(spark).limit(6)
    for kind in ("parquet", "json", "orc"):
        p.write.format(kind).save(f"{tmp_path}/{kind}")
        assert tables.read_any(spark, kind, f"{tmp_path}/{kind}").count() == 6
    (tmp_path / "raw").mkdir()
    (tmp_path / "raw" / "a.html").write_text(PAGE)
    assert pipeline.mine_regions(tables.pages_from_files(spark, f"{tmp_path}/raw")).count() == 1
    assert tables.read_any(spark, "text", f"{tmp_path}/raw").count() == 1
    records = pipeline.extract_records(p)
    for _ in range(2):
        tables.write_records(records, f"{tmp_path}/out", 4)
    assert spark.read.parquet(f"{tmp_path}/out").count() == records.count()
    tables.save_bucketed(p.select("page_id", "url"), "bucketed_pages", 4)
    assert spark.table("bucketed_pages").count() == 6


def test_late_events_are_dropped(spark, tmp_path):
    schema = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"
    write = lambda n, *rows: spark.createDataFrame([(i, *r) for i, r in enumerate(rows)], "event_id long, ts string, user_id long, event_type string, value double, props string").withColumn("ts", F.to_timestamp("ts")).write.parquet(f"{tmp_path}/in/{n}")
    stream = lambda: spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(f"{tmp_path}/in/*")
    kept = []
    run = lambda: streams.windowed_counts(stream(), late="10 minutes").writeStream.outputMode("append").foreachBatch(lambda b, n: kept.extend(map(tuple, b.collect()))).option("checkpointLocation", f"{tmp_path}/c").trigger(availableNow=True).start().awaitTermination()
    write(1, ("2024-01-01 00:05:00", 1, "click", 1.0, ""))
    run()
    write(2, ("2024-01-01 05:00:00", 1, "click", 1.0, ""))
    run()
    write(3, ("2024-01-01 00:06:00", 1, "click", 1.0, ""), ("2024-01-01 09:00:00", 1, "click", 1.0, ""))
    run()
    assert [(r[0].hour, r[2]) for r in kept] == [(0, 1), (5, 1)]


def test_upsert_is_idempotent(spark, tmp_path):
    upsert = streams.upsert_into(f"{tmp_path}/u", "k")
    first, second = spark.createDataFrame([("a", 1), ("b", 1)], "k string, v int"), spark.createDataFrame([("a", 2)], "k string, v int")
    for batch, n in ((first, 0), (second, 1), (second, 1)):
        upsert(batch, n)
    assert sorted(map(tuple, upsert.read(spark).collect())) == [("a", 2), ("b", 1)]


def test_power_iteration_clusters(spark):
    from recordseam.operators.baselines import corpus_path_clusters

    edges = spark.createDataFrame([(0, 1, 1.0), (1, 2, 1.0), (0, 2, 1.0), (3, 4, 1.0), (4, 5, 1.0), (3, 5, 1.0), (2, 3, 0.01)], "path_a long, path_b long, sim double")
    assert corpus_path_clusters(edges, 2).count() == 6


def test_queries_work_without_the_training_data_folder(spark):
    import subprocess
    import sys

    code = "import sys; sys.modules['recordseam.llm'] = None; sys.modules['corpus_pipeline'] = None; import __spark_entry__ as e; assert 'extract_records' in e.queries() and not any(q.startswith('op1_') for q in e.queries())"
    from tests.conftest import ROOT

    assert subprocess.run([sys.executable, "-c", code], cwd=ROOT).returncode == 0


def test_archive_source(spark, tmp_path):
    from recordseam.sources.archive import PageArchive

    def record(kind, uri, body):
        return f"WARC/1.0\r\nWARC-Type: {kind}\r\nWARC-Target-URI: {uri}\r\nContent-Length: {len(body.encode())}\r\n\r\n{body}\r\n\r\n"

    (tmp_path / "a.warc").write_bytes((record("warcinfo", "x", "nothing") + record("response", "http://h/1", "HTTP/1.1 200 OK\r\n\r\n" + PAGE) + record("response", "http://h/2", "HTTP/1.1 200 OK\r\nX: é\r\n\r\n<p>é</p>")).encode())
    spark.dataSource.register(PageArchive)
    found = spark.read.format("page_archive").load(f"file://{tmp_path}")
    assert sorted((r.url, r.html) for r in found.collect()) == [("http://h/1", PAGE), ("http://h/2", "<p>é</p>")]
    assert pipeline.mine_regions(found).count() == 1


ODD_PAGES = [
    "<ul><li>a</li><li> b  c </li><li>\u00a0d&amp;e&amp</li></ul>", "<ul><li>x</li><li>y</li><li></li></ul>", "lead <ul><li>x</li><li>1 > 0</li><li>&lt;z</li></ul> tail",
    "<table><tr><td>1<i>i</i>2<td>3<tr><td> <i> </i>4<td>&#1;<i>k</i></table>", "<div><a href='/1' title=\"x &amp; y\">p</a><p>q</div><div><a href='/2'>r</a><p>s</div>" * 3,
    "<ul><li>a < b</li><li>c</li></ul>", "<ul><!-- <li>no</li> --><li>e</li><li>f</li></ul>", "<ul><li>g</li><li><script>'<li>'</script>h</li></ul>", "<ul><li title='a>b'>m</li><li title='a>b'>n</li></ul>", "", None, "no tags", "<br/><p/>t<p>u<br>v</p>" * 4,
]


def test_records_by_markup_are_those_of_each_page(spark):
    odd = spark.createDataFrame(list(enumerate(ODD_PAGES * 2)), "page_id long, html string")
    pages = given(spark).select("page_id", "html").withColumn("page_id", F.col("page_id") + 100).unionByName(odd).coalesce(1)
    seen = lambda df: sorted(map(repr, df.collect()))
    want = seen(pipeline.extract_records(pages))
    assert len(want) > 100 and seen(pipeline.extract_by_markup(pages)) == want
    assert seen(pipeline.extract_by_markup(pages, replace(OPTS, noncontent_tags=("td", "script"), edges=True))) == seen(pipeline.extract_records(pages, replace(OPTS, noncontent_tags=("td", "script"), edges=True)))


def test_a_markup_is_mined_once(monkeypatch):
    calls = []
    monkeypatch.setattr(pipeline, "refine", lambda *a, f=pipeline.refine: calls.append(1) or f(*a))
    schema = to_arrow_schema(StructType.fromDDL(pipeline.RECORDS))
    batch = pa.RecordBatch.from_pydict({"page_id": list(range(500)), "html": [f"<ul><li><b>x</b><p>{i}</p></li><li><p>{i}</p></li></ul>" for i in range(500)]})
    assert sum(b.num_rows for b in pipeline.by_markup(iter([batch, batch]), schema)) == 2000 and len(calls) == 1
