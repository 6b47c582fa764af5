import collections
import hashlib
import itertools
import math
import re

import numpy as np
import pyarrow as pa
import pytest
import xxhash
from pyspark.sql import functions as F

from recordseam.llm import mixing, paragraph_sketch, personal_data, quality
from recordseam.llm.text import utf8
from tests.conftest import SMALL
from tests.llm import rough

WORD = re.compile("[^\x20\x09-\x0d]+")


def size(text):
    return len(WORD.findall(text or ""))


# --- mixing


def water(sizes, weights, share=1.5, most=2.0):
    """Targets by sharing out again and again."""
    total, full, target = share * sum(sizes.values()), set(), {}
    while True:
        rest = total - sum(most * sizes[s] for s in full)
        open_ = [s for s in sizes if s not in full]
        level = rest / sum(weights[s] for s in open_) if open_ else 0
        target = {s: most * sizes[s] if s in full else level * weights[s] for s in sizes}
        above = {s for s in open_ if target[s] > most * sizes[s]}
        if not above:
            return target
        full |= above


def check_mix(rows, docs):
    """docs: (doc_id, source, size)"""
    sizes = collections.Counter()
    for _, s, n in docs:
        sizes[s] += n
    order = sorted(sizes, key=lambda s: (s is None, s or ""))
    target = water(sizes, {s: (5.0, 2.0, 1.0)[k % 3] for k, s in enumerate(order)})
    assert collections.Counter((r.doc_id, r.size, r.source_size) for r in rows) == collections.Counter((i, n, sizes[s]) for i, s, n in docs)
    source = collections.defaultdict(set)
    for i, s, n in docs:
        source[i, n, sizes[s]].add(target[s])
    taken = collections.Counter()
    for r in rows:
        assert any(r.target == pytest.approx(t) for t in source[r.doc_id, r.size, r.source_size])
        assert 0 <= r.taken <= 2 * r.size
        taken[round(r.target, 3)] += r.taken
    return taken


def test_mixing_rough_rows(spark):
    docs = [(r[0], r[3], size(r[1])) for r in rough.rows()]
    check_mix(mixing.mix(rough.frame(spark)).collect(), docs)
    assert mixing.mix(rough.empty(spark)).count() == 0
    a, b = (sorted(map(tuple, mixing.mix(rough.frame(spark).repartition(n)).select("doc_id", "size", "taken").fillna(-99).collect())) for n in (1, 5))
    assert a == b
    emitted = mixing.emit(mixing.mix(rough.frame(spark)))
    assert set(emitted.columns) == set(rough.frame(spark).columns) - {"size"}


def test_mixing_query(spark):
    docs = spark.read.parquet(f"{SMALL}/documents.parquet").collect()
    rows = mixing.op1_mix_sources(spark, SMALL).collect()
    check_mix(rows, [(r.doc_id, r.source, size(r.text)) for r in docs])
    assert sum(r.taken for r in rows) == pytest.approx(1.5 * sum(size(r.text) for r in docs), rel=0.05)


def test_mixing_comes_near_its_targets(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").withColumn("source", F.concat(F.lit("s"), F.col("doc_id") % 3))
    rows = mixing.mix(docs).groupBy("source").agg(F.sum("taken").alias("taken"), F.first("target").alias("target"), F.max("size").alias("most")).collect()
    assert all(abs(r.taken - r.target) <= max(0.01 * r.target, 2 * r.most) for r in rows)


def test_mixing_splits_what_is_alike(spark, monkeypatch):
    """One source, one size and one doc_id for two thirds of the rows; blocks of few rows."""
    monkeypatch.setattr(mixing, "BLOCK_ROWS", 2)
    rows = [(5 if k % 3 else k, "s" if k % 3 else f"t{k % 2}", rough.words(10, k)) for k in range(900)]
    docs = spark.createDataFrame(rows, "doc_id long, source string, text string")
    taken = check_mix(mixing.mix(docs).collect(), [(i, s, size(t)) for i, s, t in rows])
    assert all(abs(n - t) <= max(0.01 * t, 20) for t, n in taken.items())
    blocks = docs.select(mixing._block(F.lit(10).cast("long"), F.md5(F.concat(F.lit("17:5:"), F.md5("text"))), 448).alias("b")).groupBy("b").count()
    assert blocks.agg(F.max("count")).first()[0] < 30


def test_targets_of_a_table_of_weights(spark):
    w = spark.createDataFrame([("s1", 1.0), ("s2", 3.0), (None, 1.0), ("é", 1.0)], "source string, weight double")
    assert mixing.mix(rough.frame(spark), w).count() == len(rough.rows())


# --- sketches


def pieces(text):
    return collections.Counter(re.findall(r"(?:[^ \n]+ *){1,24}\n*", text))


def like(a, b):
    a, b = pieces(a), pieces(b)
    n = sum(a.values()) + sum(b.values())
    return 1 - (sum((a - b).values()) + sum((b - a).values())) / n if n else 1.0


def check_sketches(rows, texts):
    ids = sorted(texts, reverse=True)
    rows = {r.doc_id: r for r in rows}
    assert sorted(rows, reverse=True) == ids
    for k, i in enumerate(ids):
        t, following = texts[i], texts[ids[(k + 1) % len(ids)]]
        e = t[: len(t) - len(t) // 2] + following[: len(t) // 2]
        r = rows[i]
        assert (r.n_chars, r.edited_sha256) == (len(t), hashlib.sha256(e.encode()).hexdigest())
        assert r.near_edited == pytest.approx(like(t, e)) and r.near_next == pytest.approx(like(t, following))
        assert all((a == b) <= (rows[j].fingerprint == r.fingerprint) for j in ids[:30] for a, b in [(texts[j], t)])


def test_sketch_query(spark):
    texts = {r.doc_id: r.text or "" for r in spark.read.parquet(f"{SMALL}/documents.parquet").collect()}
    check_sketches(paragraph_sketch.op7_paragraph_sketch(spark, SMALL).collect(), texts)


@pytest.mark.parametrize("which", ["rough", "one", "none"])
def test_sketches_of_rough_rows(spark, tmp_path, which):
    docs = rough.frame(spark).filter("doc_id is not null").dropDuplicates(["doc_id"])
    docs = docs.filter("doc_id = 7") if which == "one" else docs.filter("false") if which == "none" else docs
    docs.write.parquet(f"{tmp_path}/documents.parquet")
    check_sketches(paragraph_sketch.op7_paragraph_sketch(spark, str(tmp_path)).collect(), {r.doc_id: r.text or "" for r in docs.collect()})


def followers(rows):
    """(text, following text) of (doc_id, text) rows by falling id and hash of the text, null ids last."""
    signed = lambda t: (lambda h: h - (1 << 64) if h >> 63 else h)(xxhash.xxh64_intdigest(t.encode(), 42))
    order = sorted(((-(1 << 63) if i is None else i, signed(t), t) for i, t in rows), reverse=True)
    return [(t, order[(k + 1) % len(order)][2]) for k, (_, _, t) in enumerate(order)]


@pytest.mark.parametrize("repeated", [0, 300])
def test_sketches_of_repeated_and_null_ids(spark, tmp_path, repeated):
    docs = rough.frame(spark).select("doc_id", "text")
    if repeated:  # one id, and null, hold most rows
        texts = [(5 if k % 3 else None, rough.words(30, k)) for k in range(repeated)]
        docs = docs.unionByName(spark.createDataFrame(texts, docs.schema))
    docs.write.parquet(f"{tmp_path}/documents.parquet")
    want = collections.Counter()
    for t, following in followers([(r.doc_id, r.text or "") for r in docs.collect()]):
        edited = t[: len(t) - len(t) // 2] + following[: len(t) // 2]
        want[len(t), hashlib.sha256(edited.encode()).hexdigest(), round(like(t, edited), 9), round(like(t, following), 9)] += 1
    rows = paragraph_sketch.op7_paragraph_sketch(spark, str(tmp_path)).collect()
    assert collections.Counter((r.n_chars, r.edited_sha256, round(r.near_edited, 9), round(r.near_next, 9)) for r in rows) == want


def test_a_hot_id_is_split(spark):
    docs = spark.createDataFrame([(5 if k % 3 else k, f"t{k}") for k in range(900)], "doc_id long, text string")
    sizes = [r["count"] for r in paragraph_sketch.followed(docs).groupBy("_range").count().collect()]
    assert sum(sizes) == 900 and max(sizes) < 300


def test_sketches_that_never_come_apart_are_compared_key_by_key(spark):
    texts = [(k, rough.words(600, k), rough.words(600, k + (k % 3))) for k in range(20)]
    keys = [paragraph_sketch.keys_of(F.col(c)).alias(c) for c in ("a", "b")]
    table = spark.createDataFrame([(0, *t) for t in texts], "_range long, _nth int, a string, b string").select("_range", "_nth", *keys)
    rows = [sorted(map(tuple, paragraph_sketch.differing(table, [("a", "b")], bits=1, tries=t).collect())) for t in (1, 5)]
    assert rows[0] == rows[1] and len(rows[0]) == 13


# --- personal data

EMAIL = re.compile(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+")
IP = re.compile(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)")
CARD = re.compile(r"[0-9]([\x20-]?[0-9])+")
PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")


def plain(text):
    def luhn(d):
        return sum(sum(divmod(int(c) * (1 + k % 2), 10)) for k, c in enumerate(reversed(d))) % 10 == 0

    digits = lambda s: re.sub("[^0-9]", "", s)
    out = [(0, *m.span()) for m in EMAIL.finditer(text)]
    out += [(1, *m.span()) for m in IP.finditer(text) if all(int(p) <= 255 for p in m[0].split("."))]
    out += [(2, *m.span()) for m in CARD.finditer(text) if 16 <= len(digits(m[0])) <= 19 and luhn(digits(m[0]))]
    return out + [(3, *m.span()) for m in PHONE.finditer(text) if 8 <= len(digits(m[0])) <= 15]


TRICKY = ["a@b.c@d.e", "a@b.c_d@e.f", "@@x@y", "x@y.", "1.2.3.4.5.6.7.8", "999.1.1.1 1.1.1.1", "0001.2.3.4", "4111-1111-1111-1111 1", "4111 1111 1111 1111", "+1 (555) 010-9999", "+12+3456789", "é a@b.co 日 +49 30 123456", "", "+1", "1" * 5000, "a" * 3000 + "@b.c"]


def test_patterns_equal_the_plain_ones():
    import random

    r = random.Random(2)
    texts = TRICKY + ["".join(r.choice("ab1 2.@+-()_é4") for _ in range(80)) for _ in range(600)]
    for t in texts:
        assert personal_data.base_spans(t) == plain(t), t


def test_nodes_are_words_with_digits_or_at():
    texts = ["é a1 b\tc@d", "", "x", "9 日2"]
    n = personal_data.nodes_of(utf8(pa.array(texts)))
    assert [(int(d), texts[d][a:b]) for d, a, b in zip(n.doc, n.start, n.end, strict=True)] == [(0, "a1"), (0, "c@d"), (3, "9"), (3, "日2")]


def test_the_field_carries_evidence_to_similar_words():
    mail = [f"user{k}.x{k}@mail{k % 7}.example.com" for k in range(60)]
    texts = [f"write to {m} or room 12 at 7 today item {k * 3} again {m}" for k, m in enumerate(mail)] + [f"call +1 (555) 010-{1000 + k} now order {k}" for k in range(60)]
    column = utf8(pa.array(texts))
    nodes, base = personal_data.nodes_of(column), [personal_data.base_spans(t) for t in texts]
    field = personal_data.fit(personal_data.feature_table(nodes), personal_data.covered(nodes, base), *personal_data.edges_of(nodes))
    seen = ["mail user3.x3@mail3.example.com again user3.x3@mail3-example-com and 12 things", "plain 12 words 7"]
    column = utf8(pa.array(seen))
    nodes, base = personal_data.nodes_of(column), [personal_data.base_spans(t) for t in seen]
    spans = personal_data.added_spans(seen, nodes, base, field, 0.6)
    assert [(k, seen[0][a:b]) for k, a, b in spans[0]] == [(0, "user3.x3@mail3-example-com")] and spans[1] == []
    unary = field.unary(personal_data.feature_table(nodes))
    lone = field.beliefs(unary, *[np.zeros(0, int)] * 3)
    joint = field.beliefs(unary, *personal_data.edges_of(nodes))
    assert joint[1, 1] > lone[1, 1]


def exact_marginals(unary, pair, edges):
    """By summing over all labellings."""
    n, labels = unary.shape
    out = np.zeros_like(unary)
    for y in itertools.product(range(labels), repeat=n):
        weight = np.exp(sum(unary[i, y[i]] for i in range(n)) + sum(pair[k, y[i], y[j]] for i, j, k in edges))
        for i in range(n):
            out[i, y[i]] += weight
    return out / out.sum(1, keepdims=True)


@pytest.mark.parametrize(("edges", "slack"), [([(0, 1, 0), (1, 2, 0), (2, 3, 0)], 1e-6), ([(0, 1, 0), (0, 2, 1), (2, 3, 0), (2, 4, 1)], 1e-6), ([(0, 1, 0), (1, 2, 0), (0, 2, 1), (2, 3, 0), (1, 3, 1)], 0.1)])
def test_beliefs_are_the_marginals(edges, slack):
    """Exactly so on trees, nearly on small graphs with loops."""
    r = np.random.default_rng(3)
    for _ in range(5):
        n, labels = 1 + max(max(e[:2]) for e in edges), 3
        field = personal_data.Field(np.zeros((1, labels)), r.normal(size=(2, labels, labels)) * 0.7)
        unary = r.normal(size=(n, labels))
        a, b, kind = np.array(edges).T
        got = field.beliefs(unary, a, b, kind, rounds=80)
        assert np.abs(got - exact_marginals(unary, field.pair, edges)).max() < slack


def planted(r, k, plain=False):
    """A text with a mention that a pattern finds and, far from it, one it can't (or the same again), and the second's kind and spelling."""
    digits = lambda n: "".join(r.choice("0123456789") for _ in range(n))
    filler = lambda n: " ".join(f"{r.choice('abcdefgh')}{r.choice('ijkl')}o" if r.random() < 0.9 else str(r.randint(1, 99)) for _ in range(n))
    card = next(c for c in iter(lambda: "4" + digits(15), None) if personal_data._luhn(c))
    user, host = f"us{digits(3)}er{k}", f"mail{r.randint(1, 9)}"
    ip = ".".join(str(r.randint(1, 255)) for _ in range(4))
    right, wrong, kind = [(f"{user}@{host}.example.com", f"{user}@{host}-example-com", "email"), (card, f"{card[:4]}.{card[4:8]}.{card[8:12]}.{card[12:]}", "card"), (ip, ip.replace(".", ","), "ip")][k % 3]
    return f"{filler(20)} {right} {filler(40)} {right if plain else wrong} {filler(20)}", kind, wrong


def test_mentions_that_patterns_miss():
    """Damaged repetitions of a mention are found by their links, ordinary numbers left alone."""
    import random

    r = random.Random(8)
    column = utf8(pa.array([t for t, _, _ in (planted(r, k, k % 2 == 0) for k in range(600))]))
    nodes = personal_data.nodes_of(column)
    label = personal_data.covered(nodes, [personal_data.learned_spans(t) for t in column.to_pylist()])
    field = personal_data.fit(personal_data.feature_table(nodes), label, *personal_data.edges_of(nodes))
    seen = [planted(r, k) for k in range(300)]
    texts = [t for t, _, _ in seen]
    nodes = personal_data.nodes_of(utf8(pa.array(texts)))
    spans = personal_data.added_spans(texts, nodes, [personal_data.base_spans(t) for t in texts], field)
    found = sum((personal_data.KINDS.index(kind), wrong) in [(k, t[a:b]) for k, a, b in s] for (t, kind, wrong), s in zip(seen, spans, strict=True))
    added = sum(map(len, spans))
    print(f"planted 300, found {found}, added {added}")
    assert found >= 240 and added - found <= 15


def test_secrets_are_added(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "text")
    rows = {r.doc_id: r for r in personal_data.find(docs, personal_data.train(docs)).collect()}
    hit = missed = wrong = 0
    for d in docs.collect():
        tokens = [m.span(1) for m in re.finditer(r'token = "([0-9a-f]+)"', d.text or "")]
        got = [tuple(map(int, x.split(":")[1:])) for x in rows[d.doc_id].spans.split(",") if x.startswith("secret:")]
        hit, missed, wrong = hit + len(set(tokens) & set(got)), missed + len(set(tokens) - set(got)), wrong + len(set(got) - set(tokens))
    print(f"secrets found {hit}, missed {missed}, wrong {wrong}")
    assert hit >= 10 and missed <= 1 and wrong <= 1


def test_personal_data_of_rough_rows_and_nothing(spark):
    docs = rough.frame(spark)
    found = personal_data.find(docs, personal_data.train(docs)).collect()
    want = collections.Counter((r[0], personal_data.spans_text(plain(r[1] or ""))) for r in rough.rows())
    for r in found:  # what the patterns find stays among the spans
        base = [personal_data.spans_text(plain(t or "")) for i, t in [x[:2] for x in rough.rows()] if i == r.doc_id]
        assert any(set(filter(None, b.split(","))) <= set(r.spans.split(",")) and hashlib.sha256(b.encode()).hexdigest() == r.base_sha256 for b in base)
    assert collections.Counter((r.doc_id, r.base_sha256) for r in found) == collections.Counter({(i, hashlib.sha256(t.encode()).hexdigest()): n for (i, t), n in want.items()})
    none = rough.empty(spark)
    assert personal_data.find(none, personal_data.train(none)).count() == 0


def test_personal_data_query(spark):
    texts = {r.doc_id: r.text or "" for r in spark.read.parquet(f"{SMALL}/documents.parquet").collect()}
    rows = personal_data.op8_personal_data(spark, SMALL).collect()
    assert len(rows) == len(texts)
    for r in rows:
        base = plain(texts[r.doc_id])
        assert r.base_sha256 == hashlib.sha256(personal_data.spans_text(base).encode()).hexdigest()
        assert [r.n_email, r.n_ip, r.n_card, r.n_phone] == [sum(k == kind for k, _, _ in base) for kind in range(4)]
        assert set(filter(None, personal_data.spans_text(base).split(","))) <= set(r.spans.split(","))


# --- quality


def test_quality_on_held_out_ratings(spark):
    d = "/root/testdata/sf0.1"
    docs, labels = spark.read.parquet(f"{d}/documents.parquet").select("doc_id", "text"), spark.read.parquet(f"{d}/labels.parquet")
    model = quality.train(docs, labels.filter("doc_id % 4 != 0"))
    assert model.thresholds[0] < model.thresholds[1]
    rows = quality.score(docs.join(labels.filter("doc_id % 4 = 0"), "doc_id"), model).collect()
    toxic, poor, good = [r for r in rows if r.toxic], [r for r in rows if not r.toxic and not r.quality], [r for r in rows if not r.toxic and r.quality]
    share = lambda x: sum(r.kept for r in x) / len(x)
    assert share(good) > 0.98 and share(toxic) < 0.15 and share(poor) < 0.2
    assert np.mean([r.expected_grade for r in toxic]) < np.mean([r.expected_grade for r in poor]) < np.mean([r.expected_grade for r in good])


def plain_loss(weights, cuts, features, grade, penalty):
    """Minus the mean log likelihood of ordered grades, row by row, and the penalty."""
    total = 0.0
    for f, g in zip(features, grade, strict=True):
        s = sum(weights.get(x, 0.0) for x in f.tolist())
        below = [0.0, *[1 / (1 + math.exp(-(c - s))) for c in cuts], 1.0]
        total -= math.log(below[g + 1] - below[g])
    return total / len(grade) + penalty / 2 * sum(w * w for w in weights.values())


def test_quality_fit_is_where_the_likelihood_is_flat():
    r = np.random.default_rng(6)
    truth = {1: 2.0, 2: -1.5, 3: 1.0, 4: -0.5, 5: 0.0}
    features = [np.array([f for f in truth if r.random() < 0.5], np.int64) for _ in range(120)]
    grade = np.array([int(np.searchsorted([-1.0, 1.0], sum(truth[x] for x in f.tolist()) + r.logistic())) for f in features])
    penalty = 0.01
    model = quality.fit(features, grade, penalty=penalty, steps=4000, rate=0.02, least=1)
    weights, cuts = {f: float(model.weights[f]) for f in truth}, model.thresholds.tolist()
    best, h = plain_loss(weights, cuts, features, grade, penalty), 1e-4
    slopes = [(plain_loss(weights | {f: weights[f] + h}, cuts, features, grade, penalty) - plain_loss(weights | {f: weights[f] - h}, cuts, features, grade, penalty)) / (2 * h) for f in weights]
    for k in range(2):
        up, down = ([c + d * (i == k) for i, c in enumerate(cuts)] for d in (h, -h))
        slopes.append((plain_loss(weights, up, features, grade, penalty) - plain_loss(weights, down, features, grade, penalty)) / (2 * h))
    assert max(map(abs, slopes)) < 2e-3, slopes
    for _ in range(50):
        moved = {f: w + r.normal() * 0.3 for f, w in weights.items()}
        assert plain_loss(moved, cuts, features, grade, penalty) > best
    tails = model.tails(np.array([0.3]))[0]
    assert tails == pytest.approx([1 - 1 / (1 + math.exp(-(c - 0.3))) for c in cuts])


def test_a_repeated_label_gives_one_training_row(spark):
    docs = spark.createDataFrame([(1, f"text {k}") for k in range(50)] + [(2, "other")], "doc_id long, text string")
    labels = spark.createDataFrame([(1, 1, 0), (1, 0, 0), (2, 1, 0)], "doc_id long, quality int, toxic int")
    assert quality.training_rows(docs, labels, most=1).count() == 1 and quality.training_rows(docs, labels).count() == 2


def test_quality_of_rough_rows(spark):
    docs = rough.frame(spark)
    labels = spark.createDataFrame([(7, 1, 0), (10, 0, 0), (11, 1, 1), (11, 1, 0), (None, 1, 0), (12, None, None), (99, 1, 0)], "doc_id long, quality int, toxic int")
    scored = quality.score(docs, quality.train(docs, labels))
    assert scored.count() == len(rough.rows()) and scored.filter("score is null or expected_grade is null or kept is null").count() == 0
    assert quality.keep_good(docs, labels.filter("false")).count() == len(rough.rows())
    assert quality.keep_good(rough.empty(spark), labels).count() == 0 and quality.keep_good(docs, labels).columns == docs.columns


def test_features_are_seen_once_per_text():
    doc, feature = quality.text_features(utf8(pa.array(["the the THE", None, "the"])))
    assert len(set(zip(doc.tolist(), feature.tolist(), strict=True))) == len(doc)
    assert len(set(feature[doc == 0]) & set(feature[doc == 2])) >= 1


def test_intermediate_tables_can_be_cleared(spark):
    import os

    from recordseam.llm import shared

    path = shared.fresh(spark, "x")
    spark.range(3).write.parquet(path)
    assert os.path.isdir(path) and shared.clear(spark) >= 1 and not os.path.isdir(path)
