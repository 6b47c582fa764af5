import collections
import hashlib
import zlib

import numpy as np
from recordseam import _tokenizer_assets
import pyarrow as pa
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from tokenizers import Tokenizer

from pyspark.sql import functions as F

from recordseam.llm import chat_tree, packing, table_files
from recordseam.llm.shared import fresh
from recordseam.llm.text import WordTokenizer, utf8, words_of
from tests.conftest import SMALL
from tests.llm import rough

VOCABULARY = _tokenizer_assets.path("word_bpe_49k.json")
PLAIN, OWN = Tokenizer.from_file(VOCABULARY), WordTokenizer(VOCABULARY)


def encoded(text):
    return PLAIN.encode(text or "", add_special_tokens=False).ids + [1]


def crc(ids):
    return zlib.crc32(np.array(ids, "<u4").tobytes())


@given(st.lists(st.text(st.characters(exclude_categories=["Cs"]), max_size=40) | st.text("aAbB'stI.,!*<|> \t\n\x1c é́ß9", max_size=30), max_size=6))
@settings(max_examples=300, deadline=None)
def test_tokens_by_word_are_tokens_of_the_text(texts):
    ids, lengths = OWN.encode(utf8(pa.array(texts, pa.string())), 1)
    want = [encoded(t) for t in texts]
    assert lengths.tolist() == [len(w) for w in want] and ids.tolist() == [i for w in want for i in w]


def test_other_vocabularies_fall_back():
    assert OWN.cut and OWN.lower and OWN.ends is not None
    words, counts = words_of(utf8(pa.array([" a b", None, "c"])))
    assert words.to_pylist() == ["a", "b", "c"] and counts.tolist() == [2, 0, 1]


# --- table files


def test_tables_hold_all_documents_in_order(spark):
    folder = fresh(spark, "t")
    manifest = table_files.write_token_tables(rough.frame(spark), folder, VOCABULARY, file_bytes=2000)
    rows = table_files.read_token_tables(spark, folder, manifest).collect()
    rows.sort(key=lambda r: r.start)
    ids = [r.doc_id for r in rows]
    assert ids == sorted(ids, key=lambda i: (i is not None, i)) and len(ids) == len(rough.rows())
    assert [r.start for r in rows] == [0, *np.cumsum([r.n_tokens for r in rows])[:-1].tolist()]
    assert collections.Counter((r.doc_id, tuple(np.frombuffer(r.ids, "<u4"))) for r in rows) == collections.Counter((i, tuple(encoded(t))) for i, t, *_ in rough.rows())
    assert manifest.count() >= 2


def test_rows_of_one_id_fill_several_parts(spark):
    docs = spark.createDataFrame([(5 if k % 3 else None, rough.words(20, k)) for k in range(600)], "doc_id long, text string").repartition(6)
    folder = fresh(spark, "t")
    manifest = table_files.write_token_tables(docs, folder, VOCABULARY)
    assert max(r["count"] for r in table_files.read_token_tables(spark, folder, manifest).groupBy("doc_id").count().collect()) == 400
    sizes = [r.n_rows for r in manifest.groupBy("part").agg(F.sum("n_rows").alias("n_rows")).collect()] if "n_rows" in manifest.columns else []
    assert manifest.select("part").distinct().count() >= 3 and all(n < 400 for n in sizes)
    rows = sorted(table_files.read_token_tables(spark, folder, manifest).collect(), key=lambda r: r.start)
    assert [r.start for r in rows] == [0, *np.cumsum([r.n_tokens for r in rows])[:-1].tolist()]
    assert [r.doc_id for r in rows] == [None] * 200 + [5] * 400
    assert collections.Counter(tuple(np.frombuffer(r.ids, "<u4")) for r in rows) == collections.Counter(tuple(encoded(rough.words(20, k))) for k in range(600))


def test_lookup(tmp_path):
    path, keys = tmp_path / "x", [None, -7, 0, 3, 3, *range(10, 4000, 3)]
    with path.open("wb") as f:
        w = table_files.TableWriter(f)
        for n, k in enumerate(keys):
            w.add(table_files.key_of(k), np.array([n, 70_000 + n] if n % 5 == 0 else [n]))
        w.close()
    reader = table_files.TableReader(path.read_bytes())
    assert reader.rows == len(keys) and [k for k, _ in reader] == keys
    assert [x.tolist() for x in reader.get(3)] == [[3], [4]]
    for n, k in enumerate(keys):
        if k != 3:
            assert [x[0] for x in reader.get(k)] == [n]
    assert all(reader.get(k) == [] for k in (11, 5000, -8, 1))


def test_damage_is_noticed():
    value = table_files.value_of(np.array([1, 2, 3]))
    with pytest.raises(ValueError):
        table_files.ids_of(value[:-1] + b"\xff")
    with pytest.raises(ValueError):
        table_files.TableReader(b"\0" * 100)


def test_tables_of_nothing(spark):
    folder = fresh(spark, "t")
    manifest = table_files.write_token_tables(rough.empty(spark), folder, VOCABULARY)
    assert table_files.read_token_tables(spark, folder, manifest).count() == 0


def test_token_query(spark):
    docs = sorted((r.doc_id, r.text) for r in spark.read.parquet(f"{SMALL}/documents.parquet").collect())
    want, at = set(), 0
    for i, t in docs:
        ids = encoded(t)
        want.add((i, at, len(ids), crc(ids)))
        at += len(ids)
    assert set(map(tuple, table_files.op3_token_tables(spark, SMALL).collect())) == want


# --- packing


def test_windows_hold_every_id(spark):
    docs = rough.frame(spark)
    rows = packing.windows(packing.pack(docs, VOCABULARY, length=64), length=64, pad_id=9).collect()
    ids = collections.Counter()
    for r in rows:
        window = np.frombuffer(r.ids, "<u4").tolist()
        assert len(window) == 64 and set(window[r.n_tokens :]) <= {9} and r.ends[-1] == r.n_tokens and len(r.ends) == r.n_pieces
        ids.update(window[: r.n_tokens])
    want = collections.Counter()
    for _, t, *_ in rough.rows():
        want.update(encoded(t))
    assert ids == want


def check_packed(rows, docs, length=2048):
    pieces = collections.defaultdict(list)
    for r in rows:
        pieces[r.sequence_id].append(r)
    for p in pieces.values():
        p.sort(key=lambda r: r.offset)
        assert [r.offset for r in p] == [0, *np.cumsum([r.length for r in p])[:-1].tolist()] and sum(r.length for r in p) <= length
    want = collections.Counter()
    for i, t in docs:
        ids = encoded(t)
        want.update((i, a, len(ids[a : a + length]), crc(ids[a : a + length]), len(ids)) for a in range(0, len(ids), length))
    assert collections.Counter((r.doc_id, r.start, r.length, r.ids_crc32, r.doc_tokens) for r in rows) == want
    return 1 - sum(r.length for r in rows) / (length * len(pieces))


def test_packing(spark):
    docs = [(r[0], r[1]) for r in rough.rows()]
    check_packed(packing.pack(rough.frame(spark), VOCABULARY).collect(), docs)
    check_packed(packing.pack(rough.frame(spark), VOCABULARY, block=5).collect(), docs)
    kept = packing.pack(rough.frame(spark), VOCABULARY).filter("doc_id = 10 and start = 0").first()
    assert np.frombuffer(kept.ids, "<u4").tolist() == encoded(rough.words(3000, 2))[:2048]
    assert packing.pack(rough.empty(spark), VOCABULARY).count() == 0


def test_packing_query_pads_little(spark):
    docs = [(r.doc_id, r.text) for r in spark.read.parquet(f"{SMALL}/documents.parquet").collect()]
    assert check_packed(packing.op10_pack(spark, SMALL).collect(), docs) < 0.02


@given(st.lists(st.integers(1, 50), max_size=60))
@settings(deadline=None)
def test_best_fit_takes_the_tightest_window(lengths):
    window, offset = packing.best_fit_decreasing(np.array(lengths, int), 50)
    rooms, want = [], {}
    for i in sorted(range(len(lengths)), key=lambda i: -lengths[i]):
        fits = [r for r in rooms if r >= lengths[i]]
        room = min(fits) if fits else 50
        if fits:
            rooms.remove(room)
        want[i] = 50 - room
        rooms.append(room - lengths[i])
    assert offset.tolist() == [want[i] for i in range(len(lengths))]


# --- chat


@given(st.text("<|>s/[INST]\\ok turnay\n", max_size=60))
def test_escaping_is_reversible_and_leaves_no_control_string(text):
    written = chat_tree.escape(text)
    assert chat_tree.unescape(written) == text and not any(c in written for c in chat_tree.CONTROL)
    assert chat_tree.parse(chat_tree.TURN + chat_tree.escape("r" + text) + chat_tree.SAYS + written + chat_tree.OVER) == ("r" + text, text)


ROUGH = [
    (1, 0, "user", "a"), (1, 1, "assistant", "b"), (2, 1, "assistant", "c"), (2, 0, "user", "a"), (3, 0, "user", "a"), (4, 0, None, None), (5, 0, "user", "a"), (5, 1, "assistant", "b"),
    (5, 2, "user", "\\ </s>"), (5, 3, "assistant", "[/INST]"), (None, 0, "assistant", "alone"), (6, None, "user", "first"), (6, 0, "assistant", "x"), (6, 0, "assistant", "x"), (7, 0, "user", "a"), (7, 1, "assistant", ""),
]


def digests(rows):
    talks = collections.defaultdict(list)
    for c, t, r, x in rows:
        talks[c].append((t is not None, t, r or "", x or ""))
    out = set()
    sha = lambda s: hashlib.sha256(s.encode()).hexdigest()
    for c, turns in talks.items():
        turns = [(r, x) for *_, r, x in sorted(turns, key=lambda v: (v[0], v[1] or 0, v[2], v[3]))]
        said = "".join(x for r, x in turns if r == "assistant")
        out.add((c, len(turns), sha("".join(f"{r}\n{x}\n" for r, x in turns)), len(said), sha(said)))
    return out


def beginnings(rows):
    """Every different beginning of a conversation, as a tuple of (role, text)."""
    talks = collections.defaultdict(list)
    for c, t, r, x, *_ in rows:
        talks[c].append((t is not None, t or 0, r or "", x or ""))
    return {tuple((r, x) for *_, r, x in sorted(turns)[: n + 1]) for turns in talks.values() for n in range(len(turns))}


MANY = [(100 + k, n, "assistant" if n % 2 else "user", "hello there" if n < 1 + k % 4 else f"turn {n} of {k // (1 + n)}") for k in range(400) for n in range(1 + k % 7)]


@pytest.mark.parametrize("rows", [ROUGH, MANY])
def test_each_turn_stands_once_and_sees_its_ancestors(spark, rows):
    df = spark.createDataFrame([(*r, "x") for r in rows], "conv_id long, turn long, role string, text string, nodes string").repartition(5)
    found, paths = chat_tree.build_tree(df)
    assert {tuple(r)[:5] for r in chat_tree.read_tree(found, paths).collect()} == digests(rows)
    nodes = {r.start: r for r in found.collect()}
    assert found.count() == len(nodes) == len(beginnings(rows))  # over all partitions
    starts = sorted(nodes)
    assert starts == [0, *np.cumsum([nodes[s].length for s in starts])[:-1].tolist()]  # no gap, no overlap
    for x in nodes.values():
        chain, at = [], x.parent
        while at >= 0:
            assert at < x.start  # depth first: what comes before stands before
            chain.append(nodes[at])
            at = nodes[at].parent
        assert x.position == sum(y.length for y in chain) == sum(a.end - a.start for a in x.attends)
        assert {t for a in x.attends for t in range(a.start, a.end)} == {t for y in chain for t in range(y.start, y.start + y.length)}
        role, said = chat_tree.parse(x.text)
        head, body = chat_tree.TURN + chat_tree.escape(role) + chat_tree.SAYS, chat_tree.escape(said)
        ids = [PLAIN.encode(t, add_special_tokens=False).ids for t in (head, body, chat_tree.OVER)]
        assert np.frombuffer(x.ids, "<u4").tolist() == sum(ids, []) and x.length == len(sum(ids, []))
        assert (x.loss_start, x.loss_length) == ((len(ids[0]), len(ids[1])) if role == "assistant" else (-1, 0))
    for start in starts:  # a subtree is one stretch
        below = {t for t, x in nodes.items() for a in x.attends if a.start <= start < a.end}
        after = [t for t in starts if t > start][: len(below)]
        assert sorted(below) == after


def test_chat_query(spark):
    rows = [tuple(r) for r in spark.read.parquet(f"{SMALL}/conversations.parquet").select("conv_id", "turn", "role", "text").collect()]
    rows += [(-7, 0, "user", chat_tree.PLANTED), (-7, 1, "assistant", chat_tree.PLANTED)]
    assert {tuple(r)[:5] for r in chat_tree.op4_chat_tree(spark, SMALL).collect()} == digests(rows)
    found, paths = chat_tree.build_tree(spark.createDataFrame([], "conv_id long, turn long, role string, text string"))
    assert found.count() == paths.count() == chat_tree.read_tree(found, paths).count() == 0
