"""The rivals against plain versions of themselves, and the comparison against counting by hand."""

import collections
import itertools
import random
import statistics

import numpy as np
import pytest
from pyspark.sql import functions as F

from recordseam import queries
from recordseam.functions import baselines
from recordseam.functions.markup import elements, numbered
from recordseam.functions.sequences import Node, edit_distance, measured, needs_rotation, nodes_of, occurrences, pattern_similarity, places_of, refine, rotations, select_regions
from recordseam.operators import workloads
from recordseam.operators.relational import nearest
from recordseam.options import MinerOptions
from recordseam.plans import compare, pipeline
from tests.conftest import SMALL


def tree(r, depth=0):
    """Random markup with runs of like siblings."""
    out = []
    for _ in range(r.randint(1, 4)):
        tag = r.choice(["div", "ul", "section", "table"]) if depth < 3 else r.choice(["span", "a"])
        inside = tree(r, depth + 1) if depth < 3 and r.random() < 0.7 else f"w{r.randint(0, 99)}"
        out += [f"<{tag}>{inside}</{tag}>"] * r.choice([1, 1, 2, 5])
    return "".join(out)


def parsed(page):
    found = elements(page)
    return found, numbered([e.path for e in found])[0]


def plain_segments(found, seq, max_span=5, max_dist=0.3):
    """Runs of like segments by comparing all neighbours in full."""
    parent, open_ = {}, []
    for e in found:
        while open_ and open_[-1].depth >= e.depth:
            open_.pop()
        parent[e.pos] = open_[-1].pos if open_ else 0
        open_.append(e)
    end = {e.pos: max([x.pos for x in found if x.pos >= e.pos and all(y.depth > e.depth for y in found[e.pos : x.pos])], default=e.pos) for e in found}
    runs = []
    for up in set(parent.values()):
        kids = [p for p in sorted(parent) if parent[p] == up]
        for span in range(1, max_span + 1):
            for offset in range(span):
                parts = [kids[i : i + span] for i in range(offset, len(kids), span)]
                parts = [(g[0], end[g[-1]]) for g in parts if len(g) == span]
                like = []
                for a, b in itertools.pairwise(parts):
                    x, y = seq[a[0] - 1 : a[1]], seq[b[0] - 1 : b[1]]
                    like.append(edit_distance(x, y) <= max_dist * max(len(x), len(y)))
                at = 0
                for same, group in itertools.groupby(like):
                    n = len(list(group))
                    if same:
                        run = parts[at : at + n + 1]
                        text = sum(len(found[p - 1].text) for p in range(run[0][0], run[-1][1] + 1))
                        runs.append((text, run, tuple(seq[run[0][0] - 1 : run[0][1]])))
                    at += n
    taken = []
    for text, run, pattern in sorted(runs, key=lambda r: (-r[0], r[1][0][0], len(r[2]))):
        if len(taken) < 10 and all(run[-1][1] < o[1][0][0] or o[1][-1][1] < run[0][0] for o in taken):
            taken.append((text, run, pattern))
    return [(pattern, tuple((a, b - a + 1) for a, b in run), text) for text, run, pattern in taken]


def test_segments_equal_the_plain_version():
    r = random.Random(3)
    for _ in range(60):
        found, seq = parsed("<html><body>" + tree(r) + "</body></html>")
        assert [(x.pattern, x.spans, x.text_len) for x in baselines.segment_regions(found, seq)] == plain_segments(found, seq)


def plain_similarity(x, y, eps=0.1):
    def spread(a, b):
        edges = [0, *a, 10**9]
        return statistics.pvariance([sum(lo <= p < hi for p in b) for lo, hi in itertools.pairwise(edges)])

    return eps / (abs(statistics.fmean(x) - statistics.fmean(y)) * max(spread(x, y), spread(y, x)) + eps)


def test_clustering_equals_the_plain_version():
    r = random.Random(4)
    for _ in range(40):
        found, seq = parsed("<html><body>" + tree(r) + "</body></html>")
        where = {i: [p for p, x in enumerate(seq, 1) if x == i] for i in sorted(set(seq))}
        plain = np.array([[1.0 if a == b else plain_similarity(where[a], where[b]) for b in where] for a in where])
        assert np.allclose(baselines.similarity_matrix(list(where.values())), plain)
        label = baselines.spectral_clusters(baselines.similarity_matrix(list(where.values())))
        want = []
        for c in sorted(set(label)):
            members = [i for i, x in zip(where, label, strict=True) if x == c]
            heads = where[members[0]]
            if len(members) < 2 or len(heads) < 2:
                continue
            hits = sorted(itertools.chain(*(where[i] for i in members)))
            spans = [(h, max(p for p in hits if p >= h and not any(h < g <= p for g in heads)) - h + 1) for h in heads]
            want.append((tuple(members), tuple(spans), sum(len(found[p - 1].text) for p in hits)))
        got = [(x.pattern, x.spans, x.text_len) for x in baselines.cluster_regions(found, seq)]
        assert sorted(got) == sorted(want) and [g[2] for g in got] == sorted((g[2] for g in got), reverse=True)


def test_clusters_are_parted_as_two_blocks_ask():
    block = np.full((6, 6), 0.01)
    block[:3, :3] = block[3:, 3:] = 0.9
    np.fill_diagonal(block, 1.0)
    label = baselines.spectral_clusters(block)
    assert len(set(label[:3])) == len(set(label[3:])) == 1 and label[0] != label[3]


def test_best_anchor_is_the_best_of_all():
    r = random.Random(5)
    opts = MinerOptions(anchor="best", valid_rate=0.3)
    turned = 0
    for _ in range(200):
        seq = [r.randint(1, 3) for _ in range(r.randint(4, 40))]
        for x in refine(seq, opts):
            fair = [measured(Node(t, occurrences(seq, t))) for t in rotations(x.ids) if not needs_rotation(t)]
            assert x.real_occ == max(m.real_occ for m in fair)
            turned += len(fair) > 1
    assert turned


def test_gap_weight_counts_ids():
    node = Node((1, 2), (1, 5, 7))
    assert measured(node, "ids").valid_rate == 3 / 5 and measured(node, "runs").valid_rate == 3 / 4


def test_occurrences_and_regions_equal_plain_search():
    r = random.Random(6)
    for _ in range(100):
        seq = [r.randint(1, 4) for _ in range(r.randint(0, 60))]
        nodes = nodes_of(seq)
        for x in nodes[:20]:
            plain = tuple(i + 1 for i in range(len(seq)) if tuple(seq[i : i + len(x.ids)]) == x.ids)
            assert occurrences(seq, x.ids, places_of(seq)) == plain == x.starts
        some = [measured(x) for x in nodes]
        out = []
        for x in sorted(some, key=lambda x: (-x.real_occ * len(x.ids), -x.valid_rate, len(x.ids), x.real_starts[0], x.ids)):
            if all(x.end < y.real_starts[0] or y.end < x.real_starts[0] for y in out):
                out.append(x)
        assert select_regions(some) == out


# --- the comparison


def plain_comparison(pages, methods, standard):
    """(page, method, rule) -> tp, fp, fn"""
    out = {}
    for i, page, truth in pages:
        found, seq = parsed(page)
        paths = list(numbered([e.path for e in found])[1])
        wanted = [paths.index(p) + 1 for p in standard if p in paths]
        for m, method in methods.items():
            regions = method(found, seq, paths)
            keyed = [[next((f"{e.attrs['href']}|{e.text}" for e in found[a - 1 : a - 1 + n] if e.path.endswith("/a") and "href" in e.attrs), f"#{a}-{a + n - 1}") for a, n in r.spans] for r in regions]
            best = max(range(len(regions)), key=lambda k: (regions[k].text_len, -k)) if regions else None
            main = keyed[best] if regions else []
            similar = main if regions and wanted and pattern_similarity(sorted(wanted), regions[best].pattern) >= 0.5 else []
            for rule, keys in (("all", sum(keyed, [])), ("main", main), ("similar", similar)):
                a, b = collections.Counter(keys), collections.Counter(truth)
                out[i, m, rule] = (sum((a & b).values()), sum((a - b).values()), sum((b - a).values()))
    return {k: v for k, v in out.items() if any(v)}


@pytest.mark.parametrize("rate", [0.0, 0.3])
def test_comparison_equals_counting_by_hand(spark, rate):
    p = workloads.inject_noise(queries.pages(spark, SMALL).filter("page_id < 25"), rate)
    truth = collections.defaultdict(list)
    for r in workloads.truth_records(p).collect():
        truth[r.page_id].append(r.record_key)
    want = plain_comparison([(r.page_id, r.html, truth[r.page_id]) for r in p.collect()], compare.METHODS, queries.LIST_PATHS)
    got = {(r.page_id, r.method, r.records): (r.tp, r.fp, r.fn) for r in queries.confusion_of(p, compare.METHODS).collect()}
    assert got == want and any(v[1] for v in want.values())


def test_methods_answer_like_their_own_queries(spark):
    p = queries.noisy_pages(spark, SMALL).filter("page_id < 20")
    from recordseam.operators import baselines as by_method

    own = {"miner": pipeline.extract_records, "clustering": by_method.baseline_clustering, "segments": by_method.baseline_segments}
    found = compare.compare(p, {m: compare.METHODS[m] for m in own}, ()).filter("region_id > 0").select("page_id", "method", "region_id", F.size("keys").alias("n"))
    for m, of in own.items():
        rows = of(p).groupBy("page_id", "region_id").agg(F.count(F.lit(1)).alias("n")).collect()
        assert sorted(map(tuple, rows)) == sorted((r.page_id, r.region_id, r.n) for r in found.filter(F.col("method") == m).collect())


def test_the_order_of_methods_on_noisy_first_pages(spark):
    rows = {(r.workload, r.records, r.method): r for r in queries.table_of_methods(spark, "/root/testdata/sf0.01").collect()}
    f1 = lambda m, rule="similar": rows["first listings", rule, m].f1
    assert f1("miner") > f1("clustering") > f1("segments") and f1("miner", "main") > f1("clustering", "main") > f1("segments", "main")
    assert rows["first listings", "main", "miner"].precision > rows["first listings", "main", "clustering"].precision


def test_the_page_with_seven_ids():
    found, seq = parsed(workloads.result_page())
    paths = list(numbered([e.path for e in found])[1])
    best = lambda m: max(compare.METHODS[m](found, seq, paths), key=lambda r: r.text_len)
    assert best("miner").pattern == workloads.RESULT_PATTERN and len(best("miner").spans) == 8
    assert pattern_similarity(workloads.RESULT_PATTERN, best("clustering").pattern) < 0.5


def test_deep_pages_need_little(spark):
    rows = sorted(queries.miner_cost(spark, SMALL).collect(), key=lambda r: r.ids)
    assert all(r.regions == 1 for r in rows) and rows[-1].ids > 49_000
    assert max(r.mine_mb for r in rows) < 300 and max(r.mine_seconds for r in rows) < 10


def test_nearest_in_blocks_equals_all_at_once(spark):
    r = np.random.default_rng(1)
    x = r.normal(size=(200, 5)).round(1)
    x[7] = x[3]
    e = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)] + [(900, None), (901, [0.0] * 5)], "vec_id long, embedding array<double>").repartition(3)
    q = e.filter("vec_id % 20 in (0, 3)")
    unit = x / np.linalg.norm(x, axis=1, keepdims=True)
    want = {}
    for i in [i for i in range(200) if i % 20 in (0, 3)]:
        c = unit @ unit[i]
        want[i] = sorted((j for j in range(200) if j != i), key=lambda j: (-round(c[j], 9), j))[:3]
    for block in (4, 4096):
        got = collections.defaultdict(list)
        for row in sorted(nearest(e, q, block=block).collect(), key=lambda r: (r.vec_id, -round(r.cosine, 9), r.near)):
            got[row.vec_id].append(row.near)
        assert {k: v for k, v in got.items() if k < 900} == want


def test_templates_too_large_to_broadcast(spark):
    p = queries.pages(spark, SMALL)
    t = pipeline.site_templates(p)
    rows = [sorted((r.page_id, r.region_id, r.record_no, r.start_pos) for r in pipeline.apply_templates(p, t, most_bytes=b).collect()) for b in (0, 1 << 20)]
    assert rows[0] == rows[1] and rows[0]


def test_scratch_tables_can_be_cleared(spark):
    import os

    from recordseam.sources import scratch

    path = scratch.scratch(spark, "x")
    spark.range(3).write.parquet(path)
    assert os.path.isdir(path) and scratch.clear(spark) >= 1 and not os.path.isdir(path)
