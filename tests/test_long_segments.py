"""The segment baseline on records of any length."""

import random

import pytest

from recordseam.functions.baselines import segment_regions
from recordseam.functions.markup import elements, numbered
from recordseam.functions.sequences import edit_distance, within
from recordseam.options import MinerOptions


def test_within_equals_the_edit_distance():
    r = random.Random(5)
    for _ in range(1500):
        a = [r.randrange(4) for _ in range(r.randrange(12))]
        b = [r.randrange(4) for _ in range(r.randrange(12))] if r.random() < 0.5 else [x for x in a if r.random() < 0.8]
        for most in range(13):
            assert within(a, b, most) == (edit_distance(a, b) <= most), (a, b, most)


@pytest.mark.parametrize("n", [50, 119, 200])
def test_a_list_of_large_records_is_found(n):
    page = "<html><body><ul>" + "".join(f"<li>{'<span>x</span>' * (n + k)}</li>" for k in range(4)) + "</ul></body></html>"
    found = elements(page, MinerOptions())
    seq, _ = numbered([e.path for e in found])
    best = segment_regions(found, seq, max_span=1)[0]
    assert [size for _, size in best.spans] == [n + k + 1 for k in range(4)]
