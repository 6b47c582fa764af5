"""Worked examples and properties of the plain functions."""

import random
from dataclasses import replace

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from recordseam.functions.sequences import (
    Node, SuffixTree, Trace, edit_distance, measured, needs_rotation, nodes_by_array, occurrences, pattern_similarity, power_root, qualified, records, refine, rotations, select_regions, usability,
)
from recordseam.options import MinerOptions

OPTS = MinerOptions()
ids = st.lists(st.integers(1, 4), max_size=40)


def found(seq, **kw):
    return {x.ids: x.real_starts for x in refine(seq, replace(OPTS, **kw))}


def brute(seq):
    at = {}
    for n in range(1, len(seq) + 1):
        for i in range(len(seq) - n + 1):
            at.setdefault(tuple(seq[i : i + n]), []).append(i)
    return {(k, tuple(i + 1 for i in v)) for k, v in at.items() if len(v) > 1 and len({seq[i + len(k)] if i + len(k) < len(seq) else None for i in v}) > 1}


@given(ids)
@settings(max_examples=150, deadline=None)
def test_engines_agree_with_brute_force(seq):
    want = brute(seq)
    assert {(x.ids, x.starts) for x in nodes_by_array(seq)} == want
    assert {(x.ids, x.starts) for x in SuffixTree(seq).nodes()} == want


def test_leaves_are_the_suffixes():
    seq = (1, 2, 3, 4, 5, 6, 5, 6)
    assert sorted(x.ids for x in SuffixTree(seq).nodes(leaves=True)) == sorted(seq[i:] for i in range(8))


def test_page_of_two_records():
    seq = (1, 2, 3, 4, 5, 6, 5, 6)
    assert {x.ids: x.occ for x in nodes_by_array(seq)} == {(5, 6): 2, (6,): 2}
    assert found(seq) == {(5, 6): (5, 7)}


def test_adjacent_matches_pass_the_gap_filter():
    assert found((1, 2, 3, 4, 2, 3, 4)) == {(2, 3, 4): (2, 5)}


def test_overlaps_do_not_count():
    seq = (1, 2, 1, 2, 1, 2)
    twice = measured(Node((1, 2, 1, 2), occurrences(seq, (1, 2, 1, 2))))
    assert (twice.occ, twice.real_occ) == (2, 1)
    assert found(seq) == {(1, 2): (1, 3, 5)}


def test_powers_go():
    assert power_root((1, 2, 3, 1, 2, 3)) == (1, 2, 3)
    assert power_root((1, 2, 3)) == (1, 2, 3)
    assert (1, 2, 1, 2) not in found((9, 1, 2, 1, 2, 7, 1, 2, 1, 2, 8), valid_rate=0.0)


def test_rotation_finds_the_start_of_the_record():
    assert found((1, 2, 3, 4, 2, 3, 4, 2)) == {(2, 3, 4): (2, 5)}
    assert rotations((1, 2, 3, 4, 5, 6, 7))[1:3] == [(7, 1, 2, 3, 4, 5, 6), (6, 7, 1, 2, 3, 4, 5)]


def test_rules_on_paths():
    paths = ["html", "table/tr/td", "table/tr"]
    assert needs_rotation((2, 3), paths) and qualified((2, 3), paths) == (3, 2)
    assert not needs_rotation((22, 23, 24, 31, 32, 38, 33))


@given(st.lists(st.integers(1, 9), min_size=1, max_size=12))
def test_rotation_is_cyclic_and_least_first(seq):
    out = qualified(tuple(seq))
    assert out in rotations(tuple(seq)) and out[0] == min(seq)


@pytest.mark.parametrize("g,kept", [(0, True), (1, True), (2, True), (3, False)])
def test_valid_rate_allows_a_third_of_gaps(g, kept):
    seq = [1]
    for i in range(6):
        seq += [2, 3] + ([10 + i] if i < g else [])
    assert ((2, 3) in found([*seq, 9])) == kept


def test_usability():
    assert usability((1, 2, 9), (1, 2, 3, 4)) == 0.5
    assert usability((1, 2, 9, 9, 9, 9, 9, 9, 9), (1, 2, 3, 4)) < 0.5
    assert usability((1, 9, 2), (1, 2, 3), "substring") == pytest.approx(1 / 3)
    assert usability((), (1,)) == 0.0


def test_tolerated_records_stand_between_exact_ones():
    seq = (1, 2, 3, 4, 2, 3, 9, 2, 3, 4, 2, 3, 4, 2, 3, 4)
    node = next(x for x in refine(seq, replace(OPTS, min_distinct=2)) if x.ids == (2, 3, 4))
    assert [(r.kind, r.start) for r in records(seq, node)] == [("exact", 2), ("tolerated", 5), ("exact", 8), ("exact", 11), ("exact", 14)]
    assert all(r.kind == "exact" for r in records(seq, node, replace(OPTS, tolerant=False)))


def test_edges_take_cut_records():
    seq = (3, 4, 2, 3, 4, 2, 3, 4, 2, 3)
    node = measured(Node((2, 3, 4), occurrences(seq, (2, 3, 4))))
    assert [r.start for r in records(seq, node, replace(OPTS, edges=True))] == [1, 3, 6, 9]


def test_similarity():
    assert pattern_similarity((22, 23, 24, 31, 32, 38, 33), (23, 31, 32)) == pytest.approx(3 / 7)
    assert pattern_similarity((1, 2), (3, 4, 5, 6, 7)) < 0 == pattern_similarity((1, 2), (3, 4, 5, 6, 7), clamp=True)
    assert edit_distance((), (1, 2)) == 2


def test_degenerate_sequences():
    long = [0, *([*range(1, 42)] * 2)]
    for seq in ([], [1], [1] * 20, list(range(300))):
        assert refine(seq) == []
    assert all(len(x.ids) <= 40 for x in refine(long))


@given(ids)
@settings(max_examples=80, deadline=None)
def test_filters_only_take_away_and_regions_stay_apart(seq):
    loose, strict = found(seq, valid_rate=0.5), found(seq, strict=True)
    assert set(found(seq)) <= set(loose) and set(strict) <= set(loose)
    chosen = select_regions(refine(seq))
    spans = sorted((x.real_starts[0], x.end) for x in chosen)
    assert all(a[1] < b[0] for a, b in zip(spans, spans[1:], strict=False))
    assert {x.ids for x in refine(seq, replace(OPTS, engine="tree"))} == set(found(seq))


def test_trace_adds_up():
    random.seed(3)
    seq = [random.randint(1, 4) for _ in range(200)]
    trace = Trace()
    refine(seq, OPTS, trace=trace)
    c = trace.counts
    assert c["nodes"] == sum(c[k] for k in ("node", "real", "gap", "repeating", "tree", "left"))


def test_repeating_modes():
    seq = (9, 1, 2, 1, 2, 7, 1, 2, 1, 2, 8)
    assert (1, 2) in found(seq, valid_rate=0.5, repeating_mode="reduce")
    assert set(found(seq, valid_rate=0.9, repeating_mode="require_base_survives")) >= set(found(seq, valid_rate=0.9))
