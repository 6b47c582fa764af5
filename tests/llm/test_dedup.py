import collections
import hashlib

import pyarrow as pa
import pytest
import xxhash
from pyspark.sql import functions as F

from recordseam.llm import exact_dedup, fm_index, simhash, substring_dedup
from recordseam.llm.components import components
from tests.conftest import SMALL, same
from tests.llm import rough


def lower(t):
    return "".join(c.lower() if "A" <= c <= "Z" else c for c in t or "")


# --- exact


def check_exact(found):
    groups = collections.defaultdict(list)
    for r in rough.rows():
        groups[lower(r[1])].append(r[0])
    by_digest = {hashlib.sha256(t.encode()).digest(): ids for t, ids in groups.items()}
    rows = found.collect()
    assert len(rows) == len(rough.rows())
    for r in rows:
        ids = by_digest[bytes(r.digest)]
        assert r.group_size == len(ids) and r.keep_id == max((i for i in ids if i is not None), default=None)
    assert sum(r.kept for r in rows) == len(groups)


@pytest.mark.parametrize("stream", [{}, {"batch_files": 1}])
def test_exact_dedup_on_rough_rows(spark, stream):
    check_exact(exact_dedup.dedupe(rough.frame(spark).repartition(3), **stream))


def test_exact_dedup_checks_full_bytes(spark):
    weak = lambda text: F.unhex(F.sha2(F.substring(text, 1, 1).cast("binary"), 256))  # noqa: E731  most texts collide
    found = exact_dedup.dedupe(rough.frame(spark), digest=weak).collect()
    groups = collections.Counter(lower(r[1]) for r in rough.rows())
    assert sorted(r.group_size for r in found) == sorted(n for n in groups.values() for _ in range(n))
    assert sum(r.kept for r in found) == len(groups)


def test_exact_dedup_of_nothing_and_as_a_filter(spark):
    assert exact_dedup.dedupe(rough.empty(spark)).count() == 0
    kept = exact_dedup.keep_one(rough.frame(spark))
    assert kept.columns == rough.frame(spark).columns and kept.count() == len({lower(r[1]) for r in rough.rows()})


def derived(spark, folder):
    """Frames whose rows are not rows of one file each, read from files all the same."""
    rough.frame(spark).repartition(2).write.parquet(f"{folder}/a")
    read = spark.read.parquet(f"{folder}/a")
    return {
        "bare": read,
        "filtered": read.filter("doc_id is null or doc_id != 7").select("doc_id", "text"),
        "exploded": read.select("doc_id", F.explode(F.array("text", "text", F.concat("text", F.lit(" x")))).alias("text")),
        "united": read.unionByName(read),
        "joined": read.join(spark.range(2).withColumnRenamed("id", "twice")).select("doc_id", "text"),
        "limited": read.orderBy("doc_id").limit(9),
    }


@pytest.mark.parametrize("kind", ["bare", "filtered", "exploded", "united", "joined", "limited"])
def test_one_of_each_text_stays_wherever_rows_come_from(spark, tmp_path, kind):
    docs = derived(spark, tmp_path)[kind]
    texts = [lower(r.text) for r in docs.select("text").collect()]
    kept = exact_dedup.keep_one(docs)
    assert sorted(lower(r.text) for r in kept.select("text").collect()) == sorted(set(texts))
    rows = substring_dedup.remove_repeats(docs).collect()
    want = removed(dict(enumerate(r.text for r in docs.select("text").collect())))
    assert sorted((r.n_words, r.n_removed, r.kept) for r in rows) == sorted(want.values())


def test_a_growing_table_continues_its_state(spark, tmp_path):
    table, home = f"{tmp_path}/docs", f"{tmp_path}/home"
    half = rough.frame(spark).withColumn("half", F.pmod(F.xxhash64("doc_id", "text"), F.lit(2)))
    seen = []
    for k in (0, 1):
        half.filter(F.col("half") == k).drop("half").write.mode("append").parquet(table)
        found = exact_dedup.dedupe(spark.read.parquet(table), home=home)
        seen.append(len(list((tmp_path / "home" / "checkpoint" / "commits").glob("[0-9]*"))))
        again = exact_dedup.dedupe(spark.read.parquet(table))
        order = lambda df: sorted(((r.doc_id or -99, r.keep_id or -99, r.group_size, bytes(r.digest)) for r in df.collect()))
        assert order(found) == order(again) and found.filter("kept").count() == again.filter("kept").count()
    assert 0 < seen[0] < seen[1]  # the second call went on from the first one's batches
    check_exact(found)
    with pytest.raises(ValueError):
        exact_dedup.dedupe(rough.frame(spark), home=home)


def test_exact_dedup_query(spark, duck):
    same(exact_dedup.op5_exact_dedup(spark, SMALL), exact_dedup.OP5_SQL, duck)


# --- simhash


def fingerprint(text):
    w = lower(text).encode().split()
    shingles = [b" ".join(w[i : i + 4]) for i in range(len(w) - 3)] if len(w) >= 4 else ([b" ".join(w)] if w else [])
    h = [xxhash.xxh64_intdigest(s, 42) for s in shingles]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def grouped(prints):
    """Smallest id reachable over links of at most 4 bits."""
    ids = list(prints)
    parent = {i: i for i in ids}

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for i in ids:
        for j in ids:
            if (prints[i] ^ prints[j]).bit_count() <= 4:
                a, b = root(i), root(j)
                parent[max(a, b)] = min(a, b)
    return {i: root(i) for i in ids}


def test_simhash_on_rough_rows(spark):
    rows = simhash.near_groups(rough.frame(spark)).collect()
    assert len(rows) == len(rough.rows())
    prints = {r[0]: fingerprint(r[1]) for r in rough.rows() if r[0] is not None}
    want = grouped(prints)
    for r in rows:
        if r.doc_id is not None:
            assert r.fingerprint & (2**64 - 1) == prints[r.doc_id] and r.component_id == want[r.doc_id]
    assert simhash.near_groups(rough.empty(spark)).count() == 0


def test_simhash_query_against_brute_force(spark):
    docs = {r.doc_id: r.text for r in spark.read.parquet(f"{SMALL}/documents.parquet").collect()}
    prints = {i: fingerprint(t) for i, t in docs.items()}
    want = grouped(prints)
    rows = simhash.op6_simhash(spark, SMALL).collect()
    assert {(r.doc_id, r.fingerprint, r.component_id) for r in rows} == {(i, f"{p:016x}", want[i]) for i, p in prints.items()}


def test_links_within_four_bits_are_found_once(spark):
    import random

    r = random.Random(1)
    base = [r.getrandbits(64) for _ in range(60)]
    near = [b ^ sum(1 << i for i in r.sample(range(64), k)) for b in base for k in (1, 2, 3, 4, 5)]
    values = sorted({v - (1 << 64) if v >> 63 else v for v in base + near + [0, 15, 2**64 - 1]})
    got = sorted(map(tuple, simhash.linked(spark.createDataFrame([(v,) for v in values], "fingerprint long")).collect()))
    want = sorted((a, b) for i, a in enumerate(values) for b in values[i + 1 :] if ((a ^ b) & (2**64 - 1)).bit_count() <= 4)
    assert got == want


def test_no_side_of_the_links_is_sent_to_the_driver(spark, tmp_path):
    spark.range(1000).select(F.xxhash64("id").alias("fingerprint")).write.parquet(f"{tmp_path}/distinct")
    links = simhash.linked(spark.read.parquet(f"{tmp_path}/distinct"))
    plan = links._jdf.queryExecution().executedPlan().toString()
    assert "SortMergeJoin" in plan and "Broadcast" not in plan


def test_components_of_chains_stars_and_nothing(spark):
    chain = [(i, i + 1) for i in range(0, 40)]
    star = [(1000, 1000 + i) for i in range(1, 50)]
    found = components(spark.createDataFrame([(b, a) for a, b in chain] + star, "a long, b long").repartition(7))
    roots = {r.node: r.root for r in found.collect()}
    assert roots == {i: 0 for i in range(1, 41)} | {1000 + i: 1000 for i in range(1, 50)}
    assert components(spark.createDataFrame([], "a long, b long")).count() == 0


def test_simhash_filter_keeps_one_of_a_group(spark):
    docs = rough.frame(spark).filter("doc_id is not null and doc_id != 19")
    kept = simhash.keep_one(docs)
    groups = grouped({r.doc_id: fingerprint(r.text) for r in docs.collect()})
    assert sorted(r.doc_id for r in kept.collect()) == sorted(set(groups.values())) and kept.columns == docs.columns


# --- substrings


def removed(texts, window=35):
    split = {k: (t or "").encode().split() for k, t in texts.items()}
    seen = collections.Counter(tuple(w[j : j + window]) for w in split.values() for j in range(len(w) - window + 1))
    out = {}
    for k, w in split.items():
        gone = [False] * len(w)
        for j in range(len(w) - window + 1):
            if seen[tuple(w[j : j + window])] > 1:
                gone[j : j + window] = [True] * window
        out[k] = (len(w), sum(gone), b" ".join(x for x, g in zip(w, gone, strict=True) if not g).decode())
    return out


@pytest.mark.parametrize("hot", [256, 1])
def test_substring_dedup_on_rough_rows(spark, hot, monkeypatch):
    monkeypatch.setattr(substring_dedup.repeated_runs, "__defaults__", (hot,))
    rows = substring_dedup.remove_repeats(rough.frame(spark).repartition(3)).collect()
    want = removed({k: r[1] for k, r in enumerate(rough.rows())})
    assert sorted((r.n_words, r.n_removed, r.kept) for r in rows) == sorted(want.values())
    assert all(sum(i["end"] - i["first"] for i in r.removed) == r.n_removed for r in rows)


def test_substring_dedup_of_nothing(spark):
    assert substring_dedup.remove_repeats(rough.empty(spark)).count() == 0


def test_substring_dedup_query_against_brute_force(spark):
    docs = {r.doc_id: r.text for r in spark.read.parquet(f"{SMALL}/documents.parquet").collect()}
    want = {(i, n, g, hashlib.sha256(k.encode()).hexdigest()) for i, (n, g, k) in removed(docs).items()}
    assert set(map(tuple, substring_dedup.op2_substring_dedup(spark, SMALL).collect())) == want


def test_index_counts_windows():
    import numpy as np

    r = np.random.default_rng(4)
    base = r.integers(1, 9, 400)
    pieces = [base[a : a + n] for a, n in zip(r.integers(0, 300, 50), r.integers(5, 40, 50), strict=True)]
    weights = r.integers(1, 4, 50)
    seen = collections.Counter()
    for p, w in zip(pieces, weights.tolist(), strict=True):
        for j in range(len(p) - 4):
            seen[tuple(p[j : j + 5])] += w
    index = fm_index.Index(np.concatenate(pieces), np.array([len(p) for p in pieces]), weights, 10, 5)
    for p, counts in zip(pieces, index.occurrences(), strict=True):
        assert counts.tolist() == [seen[tuple(p[j : j + 5])] for j in range(len(p) - 4)]


def test_runs_cover_every_window_once():
    texts = [rough.words(300, 1), "same " * 200, "", rough.words(34, 2), rough.words(35, 3)]
    found = substring_dedup.runs_of(pa.array(texts, pa.large_string()))
    windows = collections.Counter()
    for t, first, n in zip(found["text"], found["first"], found["n"], strict=True):
        windows.update((int(t), int(first) + j) for j in range(n))
    assert windows == collections.Counter({(i, j): 1 for i, t in enumerate(texts) for j in range(len(t.split()) - 34)})
