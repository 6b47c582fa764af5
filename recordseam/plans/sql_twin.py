"""The miner once more as plain SQL, for checking on small data: tags by regular expressions, a stack in a recursive query,
all windows of every sequence, and the filters as list expressions. Rules are those of plain block markup."""

from __future__ import annotations

from recordseam.options import CLOSES_P, DECORATIVE, VOID


def _in(names: tuple[str, ...]) -> str:
    return "(" + ", ".join(f"'{n}'" for n in names) + ")"


def _last(what: str) -> str:
    return f"(len(stack) - list_position(list_reverse(stack), {what}))"


_ENTITIES = [("&quot;", '"'), ("&copy;", "©"), ("&middot;", "·"), ("&lt;", "<"), ("&gt;", ">"), ("&nbsp;", " "), ("&amp;", "&")]


def decoded(x: str) -> str:
    for name, char in _ENTITIES:
        x = f"replace({x}, '{name}', '{char}')"
    return x


def trimmed(x: str) -> str:
    return rf"regexp_replace(regexp_replace({x}, '^\s+|\s+$', '', 'g'), '\s+', ' ', 'g')"


def elements(pages: str = "pages") -> str:
    """CTEs up to el (page_id, pos, path, tag, head) and said (page_id, pos, text)."""
    return rf"""
src as (select page_id, url, regexp_replace(regexp_replace(html, '(?s)<!--.*?-->', '', 'g'), '(?is)<(script|style)([^>]*)>.*?</(script|style)\s*>', '<\1></\1>', 'g') as h
  from {pages} where html is not null and length(trim(html)) > 0),
tok0 as (select page_id, regexp_extract_all(h, '<[^>]*>[^<]*') as l from src),
tok as (select page_id, unnest(l) as t, generate_subscripts(l, 1) as i from tok0),
tg as (select page_id, i, lower(regexp_extract(t, '^</?([a-zA-Z][a-zA-Z0-9]*)', 1)) as tag, starts_with(t, '</') as is_end, regexp_extract(t, '^<[^>]*>') as head, regexp_replace(t, '^<[^>]*>', '') as txt from tok),
step as (
  select page_id, 0::bigint as i, []::varchar[] as stack, []::bigint[] as pst, 0::bigint as n, false as is_el, ''::varchar as path, ''::varchar as tag, ''::varchar as head, ''::varchar as txt from src
  union all
  select page_id, i, stack[1:k] || case when is_el and tag not in {_in(VOID)} then [tag] else [] end,
    pst[1:k] || case when is_el and tag not in {_in(VOID)} then [n + 1] else [] end,
    n + is_el::int, is_el, case when is_el then array_to_string(stack[1:k] || [tag], '/') else '' end, tag, head, txt
  from (select g.page_id, g.i, s.stack, s.pst, s.n, g.tag, g.head, g.txt, (not g.is_end and g.tag <> '' and g.tag not in {_in(DECORATIVE)}) as is_el,
      case when g.tag = '' or g.tag in {_in(DECORATIVE)} then len(stack)
        when g.is_end and list_contains(stack, g.tag) then {_last("g.tag")}
        when g.is_end then len(stack)
        when g.tag in {_in(CLOSES_P)} and list_contains(stack, 'p') then {_last("'p'")}
        else len(stack) end as k
    from step s join tg g on g.page_id = s.page_id and g.i = s.i + 1)),
el as (select page_id, n as pos, path, tag, head from step where is_el),
said as (select page_id, pst[-1] as pos, {decoded(trimmed("string_agg(" + trimmed("txt") + ", ' ' order by i)"))} as text from step where {trimmed("txt")} <> '' and len(pst) > 0 group by page_id, pst[-1])"""


def sequences(pages: str = "pages") -> str:
    """CTEs up to dict (page_id, path, path_id, first_pos, n) and seqs (page_id, seq)."""
    return elements(pages) + """,
seen as (select page_id, path, min(pos) as first_pos, count(*) as n from el group by page_id, path),
dict as (select page_id, path, first_pos, n, row_number() over (partition by page_id order by first_pos) as path_id from seen),
seqs as (select e.page_id, list(d.path_id order by e.pos) as seq from el e join dict d using (page_id, path) group by e.page_id)"""


def nodes(of: str = "seqs", max_len: int = 40) -> str:
    """CTE nodes (page_id, ns, occ, starts) of a table or CTE (page_id, seq)."""
    return f"""
win as (select page_id, seq, s, unnest(range(1, least({max_len}, len(seq) - s + 1) + 1)) as l from (select page_id, seq, unnest(range(1, len(seq) + 1)) as s from {of})),
nodes as (select page_id, seq[s:s + l - 1] as ns, count(*) as occ, list(s order by s) as starts from win
  group by page_id, seq[s:s + l - 1] having count(*) > 1 and count(distinct coalesce(seq[s + l], -1)) > 1)"""


def _text(x: str) -> str:
    return f"array_to_string(list_transform({x}, lambda v: chr((57344 + v)::int)), '')"


def short_text(x: str) -> str:
    """Ids below 94 as one byte each, for functions that count bytes."""
    return f"array_to_string(list_transform({x}, lambda v: chr((33 + v)::int)), '')"


def _measured(name: str, of: str, seqs: str = "seqs", gap_weight: str = "runs") -> str:
    """CTE with real_occ, real_starts, gap texts and valid rate of (page_id, ns)."""
    noise = "len(list_filter(pc[2:len(pc) - 1], lambda x: x <> ''))" if gap_weight == "runs" else "coalesce(list_sum(list_transform(pc[2:len(pc) - 1], lambda x: length(x))), 0)"
    return f"""
{name}0 as (select c.page_id, c.ns, string_split({_text("q.seq")}, {_text("c.ns")}) as pc from {of} c join {seqs} q using (page_id)),
{name} as (select page_id, ns, pc, len(pc) - 1 as real_occ,
  list_transform(range(1, len(pc)), lambda j: list_sum(list_transform(pc[1:j], lambda x: length(x)))::bigint + (j - 1) * len(ns) + 1) as real_starts,
  len(list_filter(pc[2:len(pc) - 1], lambda x: x <> '')) as n_gaps,
  (len(pc) - 1) / (len(pc) - 1 + {noise}) as valid_rate from {name}0)"""


def refined(seqs: str = "seqs", rate: float = 0.75, strict: bool = False, min_occ: int = 2, repeating: bool = True, max_len: int = 40, gap_weight: str = "runs") -> str:
    """CTEs f_node, f_real, f_gap, f_rep, f_tree after nodes: what each filter leaves."""
    gap = "n_gaps = 0" if strict else f"valid_rate >= {rate}"
    return f"""
f_node as (select * from nodes where occ >= {min_occ} and len(list_distinct(ns)) >= 2 and len(ns) <= {max_len}),{_measured("f_meas", "f_node", seqs, gap_weight)},
f_real as (select * from f_meas where real_occ >= {min_occ}),
f_gap as (select * from f_real where {gap}),
f_rep as (select * from f_gap where len(list_filter(range(1, len(ns) // 2 + 1), lambda d: len(ns) % d = 0 and ns[1:len(ns) - d] = ns[d + 1:len(ns)])) = 0 or {not repeating}),
f_turn as (select distinct page_id, case when ns[1] = list_min(ns) then ns else ns[len(ns) - list_position(list_reverse(ns), list_min(ns)) + 1:len(ns)] || ns[1:len(ns) - list_position(list_reverse(ns), list_min(ns))] end as ns from f_rep),{_measured("f_again", "f_turn", seqs, gap_weight)},
f_tree as (select * from f_again where real_occ >= {min_occ})"""


REGIONS = """
ranked as (select *, real_starts[1] as start_pos, real_starts[-1] + len(ns) - 1 as end_pos,
  row_number() over (partition by page_id order by -real_occ * len(ns), -valid_rate, len(ns), real_starts[1], ns) as rk from f_tree),
picked0 as (select page_id, list_reduce(list_prepend([]::bigint[], list([start_pos, end_pos, rk]::bigint[] order by rk)), lambda acc, x:
  case when len(acc) < 30 and len(list_filter(range(0, len(acc) // 3), lambda k: acc[3 * k + 1] <= x[2] and x[1] <= acc[3 * k + 2])) = 0 then acc || x else acc end) as acc from ranked group by page_id),
picked as (select page_id, unnest(range(1, len(acc) // 3 + 1)) as region_id, acc from picked0),
regions as (select r.*, p.region_id from ranked r join picked p on r.page_id = p.page_id and r.rk = p.acc[3 * p.region_id])"""

BETWEEN = """
stretch as (select page_id, region_id, ns, pc[k] as g, real_starts[k - 1] + len(ns) as start_pos, length(pc[k]) as size
  from (select *, unnest(range(2, len(pc))) as k from regions where len(pc) > 2) where pc[k] <> '')"""

#: The same and the stretches, as long as the pattern at most, before the first and after the last match.
BETWEEN_AND_EDGES = BETWEEN.replace("stretch as (", "stretch as (", 1)[:-1] + """
  union all select page_id, region_id, ns, substring(pc[1], greatest(1, length(pc[1]) - len(ns) + 1), len(ns)), greatest(1, real_starts[1] - len(ns)), least(len(ns), length(pc[1])) from regions where pc[1] <> ''
  union all select page_id, region_id, ns, substring(pc[-1], 1, len(ns)), end_pos + 1, least(len(ns), length(pc[-1])) from regions where pc[-1] <> '')"""

#: Longest common subsequence of stretches and patterns by a fold over rows of the usual table.
FOLDED = """
folded as (select s.*, list_transform(range(1, size + 1), lambda i: unicode(substring(g, i, 1)) - 57344) as ids from stretch s),
scored as (select *, list_reduce(
    list_prepend(list_transform(range(0, len(ns) + 1), lambda z: 0::bigint), list_transform(ids, lambda x: [x::bigint])),
    lambda above, x: list_reduce(list_prepend([0::bigint], list_transform(range(1, len(ns) + 1), lambda j: [j::bigint])),
      lambda done, j: done || [case when ns[j[1]] = x[1] then above[j[1]] + 1 else greatest(above[j[1] + 1], done[-1]) end]))[-1] / greatest(size, len(ns)) as usability from folded)"""

GAPS = BETWEEN + "," + FOLDED

#: The same with the longest common run of ids.
SCORED_BY_RUNS = f"""
scored as (select *, list_max(list_transform(range(1, size + 1), lambda i: list_max(list_transform(range(0, size - i + 2), lambda l: case when contains({_text("ns")}, substring(g, i, l)) then l else 0 end)))) / greatest(size, len(ns)) as usability from stretch)"""

RECORDS = """
record0 as (select page_id, region_id, 'exact' as match_kind, 1.0::double as usability, unnest(real_starts) as start_pos, len(ns) as size from regions
  union all select page_id, region_id, 'tolerated', usability, start_pos, size from scored where usability >= 0.5),
records as (select *, start_pos + size - 1 as end_pos, row_number() over (partition by page_id, region_id order by start_pos) as record_no from record0)"""


def chain(*parts: str, recursive: bool = True) -> str:
    return ("with recursive " if recursive else "with ") + ",".join(parts) + "\n"


def mined(pages: str = "pages") -> str:
    """Everything up to records."""
    return chain(sequences(pages), nodes(), refined(), REGIONS, GAPS, RECORDS)
