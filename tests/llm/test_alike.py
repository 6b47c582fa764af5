"""Near copies by exact shingle similarity, against brute force."""

import random

import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from recordseam.llm import alike
from tests.conftest import SMALL
from tests.llm import rough
from tests.llm.test_dedup import lower


def shingles(text):
    w = lower(text).split()
    return {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))}


def brute(texts):
    """Smallest id reachable over links of similarity 0.8 or more."""
    sets, parent = {i: shingles(t) for i, t in texts.items()}, {i: i for i in texts}

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for i in texts:
        for j in texts:
            if i < j and 5 * len(sets[i] & sets[j]) >= 4 * len(sets[i] | sets[j]):
                a, b = root(i), root(j)
                parent[max(a, b)] = min(a, b)
    return {i: root(i) for i in texts}


def planted():
    """Texts of 60 to 400 words, each with a copy of which some words are changed: similarities about 0.75 to 0.95."""
    r, texts = random.Random(3), {}
    for i in range(150):
        words = [f"w{r.randrange(5000)}" for _ in range(r.randrange(60, 400))]
        texts[2 * i] = " ".join(words)
        for _ in range(max(1, len(words) // r.choice((70, 50, 38)))):
            words[r.randrange(len(words))] = "changed"
        texts[2 * i + 1] = " ".join(words)
    return texts


def test_pipeline_stage_finds_planted_copies_between_08_and_09(spark):
    texts = planted()
    want = brute(texts)
    like = [len(shingles(texts[i]) & shingles(texts[i + 1])) / len(shingles(texts[i]) | shingles(texts[i + 1])) for i in range(0, 300, 2)]
    assert sum(0.8 <= x < 0.9 for x in like) > 50 and sum(x < 0.8 for x in like) > 5
    docs = spark.createDataFrame(list(texts.items()), "doc_id long, text string").repartition(5)
    kept = {r.doc_id for r in corpus_pipeline.near(spark, docs, SMALL).collect()}
    assert kept == set(want.values())


def test_groups_against_brute_force(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    texts = {r.doc_id: r.text for r in docs.collect()}
    assert {r.doc_id: r.component_id for r in alike.alike_groups(docs).collect()} == brute(texts)


def test_rough_rows_and_nothing(spark):
    rows = alike.alike_groups(rough.frame(spark)).collect()
    assert len(rows) == len(rough.rows())
    assert alike.alike_groups(rough.empty(spark)).count() == 0


def large_group():
    """A template and 160 copies of it with few or many words changed, another template like the first, and texts of their own."""
    r, texts = random.Random(8), {}
    base = [f"w{r.randrange(5000)}" for _ in range(150)]
    other = base[:110] + [f"v{r.randrange(5000)}" for _ in range(40)]
    for i in range(200):
        words = list(base if i < 120 else other if i < 160 else [f"u{r.randrange(900)}" for _ in range(60)])
        for _ in range(r.choice((0, 1, 2, 3, 5))):
            words[r.randrange(len(words))] = f"x{r.randrange(10**6)}"
        texts[i] = " ".join(words)
    return texts


@pytest.mark.parametrize("slow", [0.0, 1.0])
def test_large_groups_in_small_blocks(spark, monkeypatch, slow):
    """Blocks right after the first turn, and turns as long as they settle anything; hot pivots over several tasks."""
    monkeypatch.setattr(alike, "EACH", 10)
    monkeypatch.setattr(alike, "BLOCK", 1000)
    monkeypatch.setattr(alike, "SLOW", slow)
    texts = large_group()
    docs = spark.createDataFrame(list(texts.items()), "doc_id long, text string")
    want = brute(texts)
    assert 1 < len(set(want.values())) < 120
    assert {r.doc_id: r.component_id for r in alike.alike_groups(docs).collect()} == want


def test_blocks_meet_all_pairs_of_different_labels(spark, monkeypatch):
    """Without a turn before, each node with a label of its own: the blocks alone find all links."""
    monkeypatch.setattr(alike, "BLOCK", 700)
    texts = large_group()
    docs = spark.createDataFrame(list(texts.items()), "doc_id long, text string")
    prints = alike._prints(docs).dropDuplicates(["node"]).cache()
    rows = alike._buckets(prints).withColumn("label", F.col("node"))
    found = alike._in_blocks(rows, prints.select("node", "shingles"))
    label = dict(alike._joined(prints.select("node", F.col("node").alias("label")), found).select("node", "label").collect())
    groups, want = {}, {}
    for r in prints.select("doc_id", "node").collect():
        groups.setdefault(label[r.node], set()).add(r.doc_id)
    kept = {r.doc_id for r in prints.select("doc_id").collect()}
    for i, root in brute({i: t for i, t in texts.items() if i in kept}).items():
        want.setdefault(root, set()).add(i)
    large = [g for g in want.values() if len(g) > 2]
    assert large and all(g in groups.values() for g in large)


def test_simhash_links_are_settled_first_and_held_against_the_shingles(spark):
    words = [f"w{i}" for i in range(400)]
    texts = {1: " ".join(words), 2: " ".join([*words[:-1], "end"]), 3: " ".join(words[::-1]), 4: "", 5: None}
    prints = alike._prints(spark.createDataFrame(list(texts.items()), "doc_id long, text string")).cache()
    node = {r.doc_id: r.node for r in prints.collect()}
    once = prints.dropDuplicates(["node"])
    pairs = alike._by_simhash(once)
    assert [{r.node, r.pivot} for r in pairs.collect()] == [{node[1], node[2]}]
    assert alike._linked(pairs, once.select("node", "shingles")).count() == 1
    far = pairs.withColumn("pivot", F.lit(node[3]))
    assert alike._linked(far, once.select("node", "shingles")).count() == 0
