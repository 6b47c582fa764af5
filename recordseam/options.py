"""All choices of the miner in one place."""

from __future__ import annotations

from dataclasses import dataclass

# Element names by role, shared by the kernel, the Catalyst twin and the SQL twin.
VOID = ("area", "base", "br", "col", "embed", "hr", "img", "input", "link", "meta", "source", "track", "wbr")
RAW_TEXT = ("script", "style")
DECORATIVE = ("b", "em", "font", "i", "u")
DECORATIVE_MORE = (*DECORATIVE, "big", "s", "small", "strike", "strong", "sub", "sup", "tt")
NON_CONTENT = ("script", "style", "meta", "noscript")
CLOSES_P = ("article", "aside", "div", "dl", "fieldset", "footer", "form", "h1", "h2", "h3", "h4", "h5", "h6", "header", "hr", "main", "nav", "ol", "p", "pre", "section", "table", "ul")
P_SCOPE = ("td", "th", "li", "div")
# tag: (closes these if open, unless one of those lies between)
CLOSES_OWN_KIND = {
    "li": (("li",), ("ul", "ol")),
    "dt": (("dt", "dd"), ("dl",)),
    "dd": (("dt", "dd"), ("dl",)),
    "option": (("option",), ("select",)),
    "td": (("td", "th"), ("tr", "table")),
    "th": (("td", "th"), ("tr", "table")),
    "tr": (("tr",), ("table", "thead", "tbody", "tfoot")),
    "thead": (("thead", "tbody", "tfoot"), ("table",)),
    "tbody": (("thead", "tbody", "tfoot"), ("table",)),
    "tfoot": (("thead", "tbody", "tfoot"), ("table",)),
}


@dataclass(frozen=True)
class MinerOptions:
    repair_policy: str = "implied"  # or "none": trust the markup
    decorative_tags: tuple[str, ...] = DECORATIVE
    noncontent_tags: tuple[str, ...] = ()
    max_len: int = 40
    min_occ: int = 2
    min_distinct: int = 2
    valid_rate: float = 0.75
    strict: bool = False  # matches must touch
    gap_weight: str = "runs"  # or "ids": a gap counts by its length
    repeating_mode: str = "drop"  # or "require_base_survives", "reduce"
    rotation_form: str = "ids"  # or "paths"
    anchor: str = "first"  # or "best": the rotation with most matches
    filters: tuple[str, ...] = ("node", "gap", "repeating", "tree")
    max_regions: int | None = None  # the best so many; None: all
    usability: float = 0.5
    usability_measure: str = "lcs"  # or "substring"
    tolerant: bool = True
    edges: bool = False  # score the stretches before the first and after the last match too
    pattern_ts: float = 0.5
    engine: str = "array"  # or "tree"
    max_seq_len: int | None = None  # longer pages are left out; None: none
