"""Repeated parts of one sequence of ids: node table, filters, regions and records. Positions count from 1."""

from __future__ import annotations

from bisect import bisect
from collections.abc import Iterator, Sequence
from dataclasses import dataclass, field, replace

import numpy as np

from recordseam.options import MinerOptions

Ids = tuple[int, ...]


@dataclass(frozen=True)
class Node:
    """A branching node of the suffix tree: its label, where it occurs, and what the filters found."""

    ids: Ids
    starts: tuple[int, ...]
    real_starts: tuple[int, ...] = ()
    gaps: tuple[tuple[int, int], ...] = ()  # (start, length) of the stretches between real matches
    valid_rate: float = 0.0

    @property
    def occ(self) -> int:
        return len(self.starts)

    @property
    def real_occ(self) -> int:
        return len(self.real_starts)

    @property
    def end(self) -> int:
        return self.real_starts[-1] + len(self.ids) - 1


def suffix_array(seq: Sequence[int], depth: int | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Starts (from 0) of all suffixes in order, and the common prefix of each with the one before.

    depth: only so many ids are looked at; suffixes that agree in all of them stay in order of their starts.
    """
    n = len(seq)
    depth = n if depth is None else min(depth, n)
    text = np.asarray(seq, np.int64)
    rank = np.unique(text, return_inverse=True)[1].astype(np.int64) + 1
    order, h = np.argsort(rank, kind="stable"), 1
    while n and h < depth:
        later = np.r_[rank[h:], np.zeros(min(h, n), np.int64)]
        key = rank * (n + 2) + later
        order = np.argsort(key, kind="stable")
        rank = np.empty(n, np.int64)
        rank[order] = np.r_[1, 1 + np.cumsum(np.diff(key[order]) != 0)]
        if rank[order[-1]] == n:
            break
        h *= 2
    return order, _common(text, order, depth)


def _common(text: np.ndarray, order: np.ndarray, depth: int) -> np.ndarray:
    """Common prefixes of neighbours in order: id by id for all that still agree, while that is less work than going through the starts one by one."""
    n = len(order)
    common = np.zeros(n, np.int64)
    a, b, at = order[:-1], order[1:], np.arange(1, n)
    for k in range(min(depth, 64)):
        near = np.maximum(a, b) + k < n
        a, b, at = a[near], b[near], at[near]
        same = text[a + k] == text[b + k]
        a, b, at = a[same], b[same], at[same]
        if not len(at):
            return common
        common[at] += 1
    if depth <= 64:
        return common
    place, values, k = np.empty(n, np.int64), text.tolist(), 0
    place[order] = np.arange(n)
    starts = order.tolist()
    for i, r in enumerate(place.tolist()):
        if r == 0:
            k = 0
            continue
        j = starts[r - 1]
        while i + k < n and j + k < n and values[i + k] == values[j + k]:
            k += 1
        common[r] = k
        k = max(0, k - 1)
    return common


def intervals_by_array(seq: Sequence[int], max_len: int | None = None, count_all: bool = True) -> tuple[np.ndarray, list[tuple[int, int, int]], int]:
    """Starts in order, (length, left, right) of the branching nodes of at most max_len ids, and how many longer ones there are (if counted)."""
    order, common = suffix_array(seq, None if count_all or max_len is None else max_len + 1)
    out, stack, longer = [], [(0, 0)], 0  # (length, left end)
    lengths = [*common.tolist(), 0]
    for i in range(1, len(seq) + 1):
        left, here = i - 1, lengths[i]
        while stack[-1][0] > here:
            size, left = stack.pop()
            if max_len is None or size <= max_len:
                out.append((size, left, i))
            else:
                longer += 1
        if stack[-1][0] < here:
            stack.append((here, left))
    return order, out, longer


def nodes_by_array(seq: Sequence[int], max_len: int | None = None) -> list[Node]:
    """Branching nodes as intervals of equal common prefixes."""
    order, found, _ = intervals_by_array(seq, max_len, count_all=False)
    return [_node(seq, size, order[left:right]) for size, left, right in found]


def _node(seq: Sequence[int], size: int, starts: np.ndarray) -> Node:
    first = np.sort(starts)
    return Node(tuple(seq[first[0] : first[0] + size]), tuple((first + 1).tolist()))


class SuffixTree:
    """An online suffix tree: symbols are appended one at a time, an end mark makes every suffix explicit."""

    def __init__(self, seq: Sequence[int]):
        self.text: list[int] = []
        self.next: list[dict[int, int]] = [{}]
        self.start, self.stop, self.link = [0], [0], [0]
        node = edge = length = pending = 0
        for at, symbol in enumerate([*seq, -1]):
            self.text.append(symbol)
            pending, waiting = pending + 1, 0
            while pending:
                if not length:
                    edge = at
                child = self.next[node].get(self.text[edge])
                if child is None:
                    self.next[node][self.text[edge]] = self._new(at, None)
                    self._linked(waiting, node)
                    waiting = 0
                else:
                    size = (at + 1 if self.stop[child] is None else self.stop[child]) - self.start[child]
                    if length >= size:
                        node, edge, length = child, edge + size, length - size
                        continue
                    if self.text[self.start[child] + length] == symbol:
                        self._linked(waiting, node)
                        length += 1
                        break
                    middle = self._new(self.start[child], self.start[child] + length)
                    self.next[node][self.text[edge]] = middle
                    self.start[child] += length
                    self.next[middle][self.text[self.start[child]]] = child
                    self.next[middle][symbol] = self._new(at, None)
                    self._linked(waiting, middle)
                    waiting = middle
                pending -= 1
                if node == 0 and length:
                    edge, length = at - pending + 1, length - 1
                else:
                    node = self.link[node]

    def _new(self, start: int, stop: int | None) -> int:
        self.next.append({})
        self.start.append(start)
        self.stop.append(stop)
        self.link.append(0)
        return len(self.next) - 1

    def _linked(self, waiting: int, to: int) -> None:
        if waiting:
            self.link[waiting] = to

    def intervals(self) -> tuple[list[int], list[tuple[int, int, int]], list[int]]:
        """Starts of the leaves from left to right, (length, left, right) of every branching node, and the leaves' lengths."""
        n, starts, sizes, out = len(self.text), [], [], []
        walk: list[tuple[int, int, int]] = [(0, 0, -1)]  # node, depth, leaves before it once it was entered
        while walk:
            x, depth, left = walk.pop()
            if left >= 0:
                out.append((depth, left, len(starts)))
            elif not self.next[x]:
                starts.append(n - depth)
                sizes.append(depth)
            else:
                if x:
                    walk.append((x, depth, len(starts)))
                walk += [(c, depth + (n if self.stop[c] is None else self.stop[c]) - self.start[c], -1) for c in self.next[x].values()]
        return starts, out, sizes

    def nodes(self, max_len: int | None = None, leaves: bool = False) -> list[Node]:
        """Branching nodes (or leaves), each with all starts below it."""
        starts, found, _ = self.intervals()
        if leaves:
            end = len(self.text) - 1
            return [Node(tuple(self.text[t:end]), (t + 1,)) for t in starts if t < end and (max_len is None or end - t <= max_len)]
        order = np.array(starts, np.int64)
        return [_node(self.text, size, order[left:right]) for size, left, right in found if max_len is None or size <= max_len]


def nodes_of(seq: Sequence[int], engine: str = "array", max_len: int | None = None) -> list[Node]:
    return SuffixTree(seq).nodes(max_len) if engine == "tree" else nodes_by_array(seq, max_len)


def count_longer(seq: Sequence[int], max_len: int, engine: str = "array") -> int:
    """How many branching nodes have more than max_len ids; none is built."""
    if engine == "tree":
        return sum(size > max_len for size, _, _ in SuffixTree(seq).intervals()[1])
    return intervals_by_array(seq, max_len)[2]


def real_starts(starts: Sequence[int], size: int) -> tuple[int, ...]:
    """Matches taken from the left so that none overlap."""
    out, free = [], 0
    for s in starts:
        if s >= free:
            out.append(s)
            free = s + size
    return tuple(out)


def places_of(seq: Sequence[int]) -> dict[int, list[int]]:
    """Positions of each id."""
    out: dict[int, list[int]] = {}
    for i, x in enumerate(seq, 1):
        out.setdefault(x, []).append(i)
    return out


def occurrences(seq: Sequence[int], ids: Ids, where: dict[int, list[int]] | None = None) -> tuple[int, ...]:
    """Starts of ids in seq. where: places_of(seq), so that only the places of the rarest id are looked at."""
    n = len(ids)
    where = places_of(seq) if where is None else where
    k = min(range(n), key=lambda j: len(where.get(ids[j], ())))
    return tuple(p - k for p in where.get(ids[k], ()) if p > k and tuple(seq[p - k - 1 : p - k - 1 + n]) == ids)


def measured(node: Node, gap_weight: str = "runs") -> Node:
    """The node with its real matches, the gaps between them and its valid rate."""
    n, real = len(node.ids), real_starts(node.starts, len(node.ids))
    gaps = tuple((a + n, b - a - n) for a, b in zip(real, real[1:], strict=False) if b > a + n)
    noise = len(gaps) if gap_weight == "runs" else sum(size for _, size in gaps)
    return replace(node, real_starts=real, gaps=gaps, valid_rate=len(real) / max(1, len(real) + noise))


def power_root(ids: Ids) -> Ids:
    """The shortest list of which ids is a repetition (ids itself if there is none)."""
    n = len(ids)
    return next((ids[:d] for d in range(1, n // 2 + 1) if n % d == 0 and ids[d:] == ids[:-d]), ids)


def is_ancestor(above: str, path: str) -> bool:
    """By whole steps."""
    return path.startswith(above.rstrip("/") + "/")


def needs_rotation(ids: Ids, paths: Sequence[str] | None = None) -> bool:
    """Whether the first id is not where a record begins.

    By paths (paths[i] belongs to id i + 1): a later id's path is above the first one's, or parallel to it with a smaller id.
    By ids: the first is not the smallest, which is the same as parents are numbered before their children.
    """
    if paths is None:
        return ids[0] > min(ids)
    first = paths[ids[0] - 1]
    return any(is_ancestor(p, first) or (i < ids[0] and not is_ancestor(first, p) and p != first) for i, p in ((i, paths[i - 1]) for i in ids[1:]))


def rotate_right(ids: Ids, k: int = 1) -> Ids:
    k %= len(ids)
    return ids[-k:] + ids[:-k] if k else ids


def rotations(ids: Ids) -> list[Ids]:
    return [rotate_right(ids, k) for k in range(len(ids))]


def qualified(ids: Ids, paths: Sequence[str] | None = None) -> Ids:
    """The first right rotation that needs none."""
    return next((r for r in rotations(ids) if not needs_rotation(r, paths)), ids)


@dataclass
class Trace:
    """At which stage each branching node went."""

    counts: dict[str, int] = field(default_factory=dict)

    def went(self, stage: str, n: int = 1) -> None:
        self.counts[stage] = self.counts.get(stage, 0) + n


def refine(seq: Sequence[int], opts: MinerOptions = MinerOptions(), paths: Sequence[str] | None = None, trace: Trace | None = None) -> list[Node]:  # noqa: B008
    """The patterns left by the filters, in the order given by opts.filters."""
    limit = opts.max_len if "node" in opts.filters else None  # longer nodes are at most counted, never built
    kept = nodes_of(seq, opts.engine, limit)
    longer = count_longer(seq, limit, opts.engine) if trace is not None and limit is not None else 0
    trace = Trace() if trace is None else trace
    trace.went("nodes", len(kept) + longer)
    if "node" in opts.filters:
        some = [x for x in kept if x.occ >= opts.min_occ and len(set(x.ids)) >= opts.min_distinct]
        trace.went("node", len(kept) + longer - len(some))
        kept = some
    some = [m for x in kept if (m := measured(x, opts.gap_weight)).real_occ >= opts.min_occ]
    trace.went("real", len(kept) - len(some))
    kept = some
    if "gap" in opts.filters:
        some = [x for x in kept if not x.gaps] if opts.strict else [x for x in kept if x.valid_rate >= opts.valid_rate]
        trace.went("gap", len(kept) - len(some))
        kept = some
    where = places_of(seq)
    again = lambda ids: measured(Node(ids, occurrences(seq, ids, where)), opts.gap_weight)
    if "repeating" in opts.filters:
        known, some = {x.ids for x in kept}, {}
        for x in kept:
            root = power_root(x.ids)
            if root == x.ids or (opts.repeating_mode == "require_base_survives" and root not in known):
                some[x.ids] = x
            elif opts.repeating_mode == "reduce" and len(set(root)) >= opts.min_distinct:
                some.setdefault(root, again(root))
        trace.went("repeating", len(kept) - len(some))
        kept = list(some.values())
    if "tree" in opts.filters:
        some = {}
        for x in kept:
            ids = qualified(x.ids, paths if opts.rotation_form == "paths" else None)
            if opts.anchor == "best":
                ids = max((again(r) for r in rotations(ids) if not needs_rotation(r)), key=lambda m: (m.real_occ, -m.starts[0] if m.starts else 0)).ids
            turned = x if ids == x.ids else again(ids)
            if turned.real_occ >= opts.min_occ:
                some.setdefault(ids, turned)
        trace.went("tree", len(kept) - len(some))
        kept = list(some.values())
    trace.went("left", len(kept))
    return kept


def select_regions(nodes: list[Node], most: int | None = None) -> list[Node]:
    """Patterns whose spans do not meet, best first: most ids covered, then valid rate, then shortest, then earliest."""
    out: list[Node] = []
    firsts: list[int] = []  # spans taken so far, in order
    lasts: list[int] = []
    for x in sorted(nodes, key=lambda x: (-x.real_occ * len(x.ids), -x.valid_rate, len(x.ids), x.real_starts[0], x.ids)):
        if most is not None and len(out) >= most:
            break
        first, last = x.real_starts[0], x.end
        k = bisect(firsts, first)
        if (k == 0 or lasts[k - 1] < first) and (k == len(firsts) or last < firsts[k]):
            firsts.insert(k, first)
            lasts.insert(k, last)
            out.append(x)
    return out


def common_subsequence(a: Sequence[int], b: Sequence[int]) -> int:
    row = [0] * (len(b) + 1)
    for x in a:
        diagonal = 0
        for j, y in enumerate(b, 1):
            diagonal, row[j] = row[j], diagonal + 1 if x == y else max(row[j], row[j - 1])
    return row[-1]


def common_substring(a: Sequence[int], b: Sequence[int]) -> int:
    row, best = [0] * (len(b) + 1), 0
    for x in a:
        row = [0] + [row[j] + 1 if x == y else 0 for j, y in enumerate(b)]
        best = max(best, *row)
    return best


def usability(gap: Sequence[int], ids: Sequence[int], measure: str = "lcs") -> float:
    """Common part of a stretch and the pattern, by the longer of the two; 0 for an empty stretch."""
    if not gap or not ids:
        return 0.0
    return (common_substring if measure == "substring" else common_subsequence)(gap, ids) / max(len(gap), len(ids))


@dataclass(frozen=True)
class Record:
    kind: str  # exact or tolerated
    score: float
    start: int
    size: int


def records(seq: Sequence[int], node: Node, opts: MinerOptions = MinerOptions()) -> list[Record]:  # noqa: B008
    """All exact matches and the stretches between them that are useful enough, in order."""
    n = len(node.ids)
    out = [Record("exact", 1.0, s, n) for s in node.real_starts]
    stretches: Iterator[tuple[int, int]] = iter(node.gaps if opts.tolerant else ())
    if opts.edges and opts.tolerant:
        before, after = max(1, node.real_starts[0] - n), node.end + 1
        stretches = iter([*node.gaps, (before, node.real_starts[0] - before), (after, min(n, len(seq) - node.end))])
    for start, size in stretches:
        if size and min(size, n) / max(size, n) >= opts.usability:  # no stretch of another length can score more than this
            score = usability(seq[start - 1 : start - 1 + size], node.ids, opts.usability_measure)
            if score >= opts.usability:
                out.append(Record("tolerated", score, start, size))
    return sorted(out, key=lambda r: r.start)


def edit_distance(a: Sequence[int], b: Sequence[int]) -> int:
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        diagonal, row[0] = row[0], i
        for j, y in enumerate(b, 1):
            diagonal, row[j] = row[j], min(row[j] + 1, row[j - 1] + 1, diagonal + (x != y))
    return row[-1]


def within(a: Sequence[int], b: Sequence[int], most: int) -> bool:
    """Whether the edit distance is at most ``most``: only cells that near the diagonal are filled, until none is left at or below it."""
    if abs(len(a) - len(b)) > most:
        return False
    over = most + 1
    row = [min(j, over) for j in range(len(b) + 1)]
    for i, x in enumerate(a, 1):
        low, high = max(1, i - most), min(len(b), i + most)
        diagonal, row[low - 1] = row[low - 1], i if low == 1 else over
        if high == i + most:
            row[high] = over
        for j in range(low, high + 1):
            diagonal, row[j] = row[j], min(row[j] + 1, row[j - 1] + 1, diagonal + (x != b[j - 1]))
        if min(row[low - 1 : high + 1]) > most:
            return False
    return row[-1] <= most


def pattern_similarity(standard: Sequence[int], found: Sequence[int], clamp: bool = False) -> float:
    value = (len(standard) - edit_distance(standard, found)) / len(standard)
    return max(0.0, value) if clamp else value
