"""Pages of any length and with any number of lists are mined."""

from recordseam.functions.markup import Element, elements
from recordseam.options import MinerOptions
from recordseam.plans.pipeline import mined


def test_a_page_of_more_than_200_000_ids_is_mined():
    paths = ["ul", *["ul/li", "ul/li/a"] * 100_001]
    seq, _, found = mined([Element(i, 1, "x", p, "", {}) for i, p in enumerate(paths, 1)])
    assert len(seq) == 200_003 and [(x.ids, x.real_occ) for x in found] == [((2, 3), 100_001)]


def test_all_lists_of_a_page_are_regions():
    page = "<html><body>" + "".join(f"<div class='x'><h{1 + k % 6}>t</h{1 + k % 6}><{tag}>{f'<{item}><a>x</a></{item}>' * 4}</{tag}></div>" for k, (tag, item) in enumerate((f"t{j}", f"i{j}") for j in range(14))) + "</body></html>"
    found = elements(page, MinerOptions())
    assert len(mined(found)[2]) > len(mined(found, MinerOptions(max_regions=10))[2]) == 10
