"""The two methods the miner is compared with, over one page. Positions count from 1."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass

import numpy as np

from recordseam.functions.markup import Element
from recordseam.functions.sequences import within


@dataclass(frozen=True)
class Region:
    pattern: tuple[int, ...]
    spans: tuple[tuple[int, int], ...]  # (start, size) of each record
    text_len: int


def children(elements: Sequence[Element]) -> tuple[dict[int, list[int]], list[int]]:
    """Children of each element by position (0: the roots), and where each element's subtree ends."""
    below: dict[int, list[int]] = {}
    ends, open_ = [0] * (len(elements) + 1), []
    for e in elements:
        while open_ and open_[-1].depth >= e.depth:
            ends[open_.pop().pos] = e.pos - 1
        below.setdefault(open_[-1].pos if open_ else 0, []).append(e.pos)
        open_.append(e)
    for e in open_:
        ends[e.pos] = len(elements)
    return below, ends


def segment_regions(elements: Sequence[Element], seq: Sequence[int], max_span: int = 5, max_dist: float = 0.3, most: int = 10) -> list[Region]:
    """Runs of like segments: each parent's children are cut into segments of 1..max_span and neighbours compared pair by pair.

    A run is extended greedily while the edit distance of neighbours, by the longer one, is at most max_dist.
    Runs are taken by text, then by earlier start, if they do not meet one taken before.
    """
    below, ends = children(elements)
    text = np.cumsum([0, *(len(e.text) for e in elements)])
    found = []
    for kids in below.values():
        for span in range(1, min(max_span, len(kids) // 2) + 1):
            for offset in range(span):
                cuts = [(kids[i], ends[kids[i + span - 1]]) for i in range(offset, len(kids) - span + 1, span)]
                run = cuts[:1]
                for a, b in zip(cuts, [*cuts[1:], None], strict=True):
                    x = seq[a[0] - 1 : a[1]]
                    y = seq[b[0] - 1 : b[1]] if b else ()
                    near = b and within(x, y, int(max_dist * max(len(x), len(y))))
                    if near:
                        run.append(b)
                        continue
                    if len(run) > 1:
                        found.append(Region(tuple(seq[run[0][0] - 1 : run[0][1]]), tuple((s, e - s + 1) for s, e in run), int(text[run[-1][1]] - text[run[0][0] - 1])))
                    run = [b] if b else []
    out: list[Region] = []
    for r in sorted(found, key=lambda r: (-r.text_len, r.spans[0][0], len(r.pattern))):
        first, last = r.spans[0][0], sum(r.spans[-1]) - 1
        if len(out) < most and all(last < o.spans[0][0] or sum(o.spans[-1]) - 1 < first for o in out):
            out.append(r)
    return out


def signals(seq: Sequence[int]) -> dict[int, list[int]]:
    """Positions of each id."""
    out: dict[int, list[int]] = {}
    for i, x in enumerate(seq, 1):
        out.setdefault(x, []).append(i)
    return out


def signal_similarity(a: Sequence[int], b: Sequence[int], eps: float = 0.1) -> float:
    """eps / (offset * interleave + eps): offset is the distance of mean positions, interleave the larger variance of how many
    hits of one signal lie between successive hits of the other."""
    offset = abs(sum(a) / len(a) - sum(b) / len(b))

    def spread(x: Sequence[int], y: Sequence[int]) -> float:
        cuts = np.searchsorted(y, [0, *x, 1 << 60])
        return float(np.var(np.diff(cuts)))

    return eps / (offset * max(spread(a, b), spread(b, a)) + eps)


def similarity_matrix(positions: list[list[int]], eps: float = 0.1) -> np.ndarray:
    """signal_similarity of all pairs, by one search of all hits a signal."""
    n = len(positions)
    sizes = [len(p) for p in positions]
    hits, owner = np.concatenate([np.asarray(p, np.int64) for p in positions]), np.repeat(np.arange(n), sizes)
    spread = np.empty((n, n))
    for i, p in enumerate(positions):
        between = np.searchsorted(p, hits)  # how many hits of signal i come before each hit
        spread[i] = np.bincount(owner * (sizes[i] + 1) + between, minlength=n * (sizes[i] + 1)).reshape(n, -1).var(axis=1)
    mean = np.array([sum(p) / len(p) for p in positions])
    out = eps / (np.abs(mean[:, None] - mean) * np.maximum(spread, spread.T) + eps)
    np.fill_diagonal(out, 1.0)
    return out


def spectral_clusters(matrix: np.ndarray, most: int = 10, rounds: int = 50) -> np.ndarray:
    """Labels by the normalised Laplacian, as many clusters as the widest gap of its eigenvalues says, and k-means from far points."""
    n = len(matrix)
    if n < 3:
        return np.zeros(n, int)
    root = 1 / np.sqrt(matrix.sum(1))
    values, vectors = np.linalg.eigh(np.eye(n) - root[:, None] * matrix * root)
    top = min(most, n - 1)
    k = 2 + int(np.argmax(np.diff(values)[1:top])) if top > 1 else 2
    rows = vectors[:, :k]
    rows = rows / np.maximum(np.linalg.norm(rows, axis=1, keepdims=True), 1e-12)
    centres = [0]
    while len(centres) < k:
        centres.append(int(np.argmax(np.min([((rows - rows[c]) ** 2).sum(1) for c in centres], axis=0))))
    middle = rows[centres]
    for _ in range(rounds):
        label = ((rows[:, None] - middle) ** 2).sum(2).argmin(1)
        new = np.array([rows[label == c].mean(0) if (label == c).any() else middle[c] for c in range(k)])
        if np.allclose(new, middle):
            break
        middle = new
    return label


def cluster_regions(elements: Sequence[Element], seq: Sequence[int], eps: float = 0.1, min_paths: int = 2, most: int = 10) -> list[Region]:
    """Clusters of paths whose signals are alike, most text first; a record begins where a cluster's first path occurs."""
    where = signals(seq)
    ids = sorted(where)
    if not ids:
        return []
    label = spectral_clusters(similarity_matrix([where[i] for i in ids], eps), most)
    out = []
    for c in range(label.max() + 1):
        pattern = tuple(i for i, x in zip(ids, label, strict=True) if x == c)
        if len(pattern) < min_paths:
            continue
        hits = sorted(p for i in pattern for p in where[i])
        heads = where[pattern[0]]
        if len(heads) < 2:
            continue
        spans = []
        for a, b in zip(heads, [*heads[1:], 1 << 60], strict=True):
            last = max(p for p in hits if a <= p < b)
            spans.append((a, last - a + 1))
        out.append(Region(pattern, tuple(spans), sum(len(elements[p - 1].text) for p in hits)))
    return sorted(out, key=lambda r: -r.text_len)
