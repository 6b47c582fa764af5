"""Personal data: fixed patterns, and a skip-chain conditional random field that adds to them.

Patterns (``base_spans``) find e-mail addresses, IP addresses, card and phone numbers. The field's nodes are the words of a
document that hold a digit or an @; every other word is ordinary, and enters by the features of its neighbours. A node's
features are its shape, counts and check digit, and the words before and after it. Nodes next to each other in the text share a
chain potential. A node and the next one with the same core (letters and digits only), the same last ``TAIL`` digits, or the
same first or last ``GRAM`` letters and digits share a skip potential, however far apart, so that evidence for one mention
reaches others that look like it. Loopy sum-product message passing, damped, gives beliefs; words whose belief in a kind is
``SURE`` or more and that no pattern covers become further spans. Besides the patterns' kinds the field knows secrets
(access tokens and keys), which no pattern of the base reports.

The field is fitted by pseudo-likelihood on one text of each of at most ``MOST_DOCS`` doc_ids (the first by a hash among those
with nodes) and ``MOST_NODES`` nodes of each. Labels are the patterns' hits and, for secrets, long hexadecimal words. So that it
does not only learn to repeat them, a share ``HIDDEN`` of the labelled nodes is shown without the features that the patterns
decide by, and a share of neighbours without their labels: context and links have to explain these. Words without a label that are linked to
a labelled one are left out, since they may be what the patterns miss.
Occurrences are linked to the next one only, so edges grow with the nodes. Only numbers of features, labels and edges reach
the driver, at most ``MOST_DOCS * MOST_NODES`` rows of fixed size.

Defined cases: null text is the empty text; an empty table gives an empty table; with no document to
learn from the field adds nothing; repeated rows are treated alike; only doc_id and text are read; words are taken whole.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .shared import arrow_schema, documents
from .text import slices, utf8

KINDS = ("email", "ip", "card", "phone")
NAMES = (*KINDS, "secret")
LABELS = len(NAMES) + 1  # 0: none
BITS, TAIL, GRAM, SURE, MOST_DOCS, MOST_NODES, ROUNDS, DAMP, HIDDEN = 14, 7, 8, 0.8, 2000, 200, 12, 0.3, 0.5
EDGES = 2  # kinds of edges: chain, skip

# The patterns' parts, whose meaning the results depend on.
LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
DOMAIN = re.compile(r"[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+")
IP = re.compile(r"(?<![0-9])[0-9]++(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)")  # a match never begins inside a number
CARD = re.compile(r"[0-9]([\x20-]?[0-9])+")
PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
DIGIT = re.compile("[0-9]")
SECRET = re.compile(r"(?<![0-9A-Za-z])[0-9A-Fa-f]{24,}(?![0-9A-Za-z])")  # for learning only
ENDS = ".,;:!?\"'[]{}<>$%&*#|"


def _emails(text: str) -> Iterator[tuple[int, int]]:
    """Leftmost matches of local part, @ and domain; each @ looks back over its own local part only."""
    done, at = 0, text.find("@")
    while at >= 0:
        start = at
        while start > done and text[start - 1] in LOCAL:
            start -= 1
        if start < at and (m := DOMAIN.match(text, at + 1)):
            yield start, m.end()
            done = m.end()
        at = text.find("@", max(at + 1, done))


def _luhn(digits: str) -> bool:
    total = sum(map(int, digits[-1::-2])) + sum(sum(divmod(2 * int(d), 10)) for d in digits[-2::-2])
    return total % 10 == 0


def base_spans(text: str) -> list[tuple[int, int, int]]:
    """(kind, start, end) in code points, by kind as listed, then start."""
    out = [(0, a, b) for a, b in _emails(text)] if "@" in text else []
    if DIGIT.search(text):
        out += [(1, *m.span()) for m in IP.finditer(text) if all(len(p.lstrip("0")) <= 3 and int(p) <= 255 for p in m[0].split("."))]
        for m in CARD.finditer(text):
            if 16 <= m.end() - m.start() and 16 <= len(d := m[0].replace(" ", "").replace("-", "")) <= 19 and _luhn(d):
                out.append((2, *m.span()))
        if "+" in text:
            out += [(3, *m.span()) for m in PHONE.finditer(text) if 8 <= sum(c.isdigit() for c in m[0]) <= 15]
    return out


def spans_text(spans: list[tuple[int, int, int]]) -> str:
    return ",".join(f"{NAMES[k]}:{a}:{b}" for k, a, b in sorted(spans))


def learned_spans(text: str) -> list[tuple[int, int, int]]:
    """What the field learns from: the patterns' spans, and long hexadecimal words with letters and digits."""
    return base_spans(text) + [(len(KINDS), *m.span()) for m in SECRET.finditer(text) if not m[0].isdigit() and not m[0].isalpha()]


@dataclass
class Nodes:
    """Words with a digit or an @ of some texts, in order."""

    doc: np.ndarray
    place: np.ndarray  # number of the word among all words of its text
    start: np.ndarray  # code points
    end: np.ndarray
    words: list[str]
    before: list[str]  # the words next to each, empty at the ends of a text
    after: list[str]


def nodes_of(texts: pa.Array) -> Nodes:
    offsets = np.frombuffer(texts.buffers()[1], np.int64)[texts.offset : texts.offset + len(texts) + 1] if len(texts) else np.zeros(1, np.int64)
    data = np.frombuffer(texts.buffers()[2] or b"", np.uint8)[offsets[0] : offsets[-1]]
    offsets = offsets - offsets[0]
    inside = (data != 32) & ((data < 9) | (data > 13))
    edge = np.zeros(len(data), bool)
    edge[offsets[:-1][offsets[:-1] < len(data)]] = True
    before = np.r_[False, inside[:-1]] if len(data) else inside
    first = np.flatnonzero(inside & (~before | edge))
    after = np.r_[inside[1:], False] if len(data) else inside
    last = np.flatnonzero(inside & (~after | np.r_[edge[1:], True])) + 1 if len(data) else first
    wanted = np.zeros(len(data) + 1, np.int32)
    np.cumsum((data == 64) | ((data >= 48) & (data <= 57)), out=wanted[1:])
    has = wanted[last] > wanted[first]
    doc_of = np.searchsorted(offsets, first, side="right") - 1
    place = np.arange(len(first)) - np.searchsorted(first, offsets[:-1])[doc_of]
    chars = np.zeros(len(data) + 1, np.int32)
    np.cumsum((data & 0xC0) != 0x80, out=chars[1:])
    raw, at = data.tobytes(), np.flatnonzero(has)

    def said(shift: int) -> list[str]:
        k = at + shift
        there = (k >= 0) & (k < len(first))
        k = np.where(there, k, 0)
        there &= doc_of[k] == doc_of[at] if len(at) else there
        return [raw[a:b].decode("utf-8", "replace") if t else "" for a, b, t in zip(first[k].tolist(), last[k].tolist(), there.tolist(), strict=True)]

    base = chars[offsets[:-1]][doc_of[at]] if len(at) else np.zeros(0, np.int64)
    return Nodes(doc_of[at], place[at], chars[first[at]] - base, chars[last[at]] - base, said(0), said(-1), said(1))


def _shape(word: str) -> str:
    """Letters as a, digits as 0, runs drawn together."""
    return re.sub(r"(.)\1+", r"\1", re.sub(r"[0-9]", "0", re.sub(r"[^\W\d_]", "a", word)))


def _check(digits: str) -> str:
    return ("right" if _luhn(digits) else "wrong") if 16 <= len(digits) <= 19 else "none"


N_OWN, N_FEATURES = 11, 15  # the first N_OWN features say what the patterns decide by


def features(word: str, before: str = "", after: str = "") -> list[int]:
    core = word.strip(ENDS + "()")
    numerals = "".join(DIGIT.findall(core))
    digits, parts, shape = len(numerals), core.split("."), _shape(core)
    hexa = len(core) >= 16 and all(c in "0123456789abcdefABCDEF" for c in core) and digits < len(core)
    near = lambda w: w.strip(ENDS + "()").lower()
    facts = (
        f"shape:{shape}", f"digits:{min(digits, 24)}", f"length:{min(len(core), 40) // 2}", f"dots:{min(len(parts), 6)}", f"plus:{word[:1] == '+'}", f"paren:{word[:1] == '('}",
        f"byte:{all(p.isdigit() and len(p) < 4 and int(p) < 256 for p in parts)}", f"shape:{shape}:{min(digits, 24)}", f"check:{_check(numerals)}", f"hex:{hexa}:{min(len(core) // 8, 8)}", f"shape:{shape}:{_check(numerals)}",
        "bias", f"at:{core.count('@')}", f"before:{near(before)}", f"after:{near(after)}",
    )
    return [xxhash.xxh32_intdigest(f) & ((1 << BITS) - 1) for f in facts]


def feature_table(nodes: Nodes) -> np.ndarray:
    return np.array([features(*x) for x in zip(nodes.words, nodes.before, nodes.after, strict=True)], np.int64).reshape(-1, N_FEATURES)


def link_keys(word: str) -> set[tuple[str, str]]:
    """What two words must share one of to be linked."""
    core = "".join(c for c in word.lower() if c.isalnum())
    digits = "".join(DIGIT.findall(core))
    out = {("core", core)}
    if len(digits) >= TAIL:
        out.add(("tail", digits[-TAIL:]))
    if len(core) >= GRAM:
        out |= {("first", core[:GRAM]), ("last", core[-GRAM:])}
    return out


def edges_of(nodes: Nodes) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Ends and kind (0 chain, 1 skip) of every edge; ends rise."""
    n = len(nodes.doc)
    chain = np.flatnonzero((nodes.doc[1:] == nodes.doc[:-1]) & (nodes.place[1:] == nodes.place[:-1] + 1)) if n else np.zeros(0, np.int64)
    seen: dict[tuple, int] = {}
    skip = set()
    for i, (d, w) in enumerate(zip(nodes.doc.tolist(), nodes.words, strict=True)):
        keys = {(d, *k) for k in link_keys(w)}
        skip |= {(j, i) for k in keys if (j := seen.get(k)) is not None}
        seen.update(dict.fromkeys(keys, i))
    skips = np.array(sorted(skip), np.int64).reshape(-1, 2)
    return np.r_[chain, skips[:, 0]], np.r_[chain + 1, skips[:, 1]], np.r_[np.zeros(len(chain), np.int64), np.ones(len(skips), np.int64)]


def covered(nodes: Nodes, spans: list[list[tuple[int, int, int]]]) -> np.ndarray:
    """The label of each node whose word meets a span of its text."""
    label = np.zeros(len(nodes.doc), np.int64)
    cuts = np.searchsorted(nodes.doc, np.arange(len(spans) + 1))
    for d, found in enumerate(spans):
        lo, hi = cuts[d], cuts[d + 1]
        for kind, a, b in found:
            i, j = np.searchsorted(nodes.end[lo:hi], a, side="right"), np.searchsorted(nodes.start[lo:hi], b)
            label[lo + i : lo + j] = kind + 1
    return label


@dataclass
class Field:
    weights: np.ndarray  # features x labels
    pair: np.ndarray  # edge kind x label x label, log potentials

    def unary(self, at: np.ndarray) -> np.ndarray:
        return self.weights[at].sum(1)

    def beliefs(self, unary: np.ndarray, a: np.ndarray, b: np.ndarray, kind: np.ndarray, rounds: int = ROUNDS) -> np.ndarray:
        """Marginals by loopy message passing, all edges at once, both ways."""
        labels = unary.shape[1]
        source, target = np.r_[a, b], np.r_[b, a]
        potential = np.concatenate([self.pair[kind], self.pair[kind].transpose(0, 2, 1)])
        message, back = np.zeros((len(source), labels)), np.r_[np.arange(len(a)) + len(a), np.arange(len(a))]
        incoming = lambda m: np.stack([np.bincount(target, m[:, k], len(unary)) for k in range(labels)], 1) if len(m) else np.zeros_like(unary)
        for _ in range(rounds if len(a) else 0):
            held = (unary + incoming(message))[source] - message[back]
            new = np.logaddexp.reduce(held[:, :, None] + potential, axis=1)
            new -= np.logaddexp.reduce(new, axis=1, keepdims=True)
            message = DAMP * message + (1 - DAMP) * new
        total = unary + incoming(message)
        return np.exp(total - np.logaddexp.reduce(total, axis=1, keepdims=True))


def fit(at: np.ndarray, label: np.ndarray, a: np.ndarray, b: np.ndarray, kind: np.ndarray, hidden: float = HIDDEN, steps: int = 200, rate: float = 0.1, penalty: float = 1e-4, seed: int = 5) -> Field:
    """Maximum pseudo-likelihood: each node given its neighbours' labels, both partly hidden; by Adam. at: feature_table of the nodes.

    A node without a label that is linked to one with a label may be a mention the patterns miss: it counts neither way.
    """
    n, size = len(at), 1 << BITS
    if not n:
        weights = np.zeros((size, LABELS))
        weights[:, 0] = 50.0
        return Field(weights, np.zeros((EDGES, LABELS, LABELS)))
    draw = np.random.default_rng(seed)
    at = at.copy()
    unknown = np.zeros(n, bool)
    for x, y in ((a, b), (b, a)):
        unknown[x[(kind == 1) & (label[x] == 0) & (label[y] > 0)]] = True
    dark = (label > 0) & (draw.random(n) < hidden)
    at[dark, :N_OWN] = size  # a feature without weight
    pairs = np.zeros((n, EDGES * LABELS))  # for each node the labels next to it that are shown, by kind of edge
    for x, y in ((a, b), (b, a)):
        shown = (draw.random(len(x)) >= hidden / 2) & ~unknown[y]
        np.add.at(pairs, (x[shown], kind[shown] * LABELS + label[y[shown]]), 1)
    w, t = np.zeros((size + 1, LABELS)), np.zeros((EDGES, LABELS, LABELS))
    moments = [[np.zeros_like(p), np.zeros_like(p)] for p in (w, t)]
    for step in range(1, steps + 1):
        score = w[at].sum(1) + pairs @ t.reshape(EDGES * LABELS, LABELS)
        error = np.exp(score - np.logaddexp.reduce(score, axis=1, keepdims=True))
        error[np.arange(n), label] -= 1
        error[unknown] = 0
        error /= n
        g = np.stack([np.bincount(at.ravel(), np.repeat(error[:, k], N_FEATURES), size + 1) for k in range(LABELS)], 1) + penalty * w
        g[size] = 0
        h = (pairs.T @ error).reshape(t.shape)
        h = h + h.transpose(0, 2, 1) + penalty * t
        for p, grad, (m, v) in zip((w, t), (g, h), moments, strict=True):
            m[:], v[:] = 0.9 * m + 0.1 * grad, 0.999 * v + 0.001 * grad**2
            p -= rate * (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.999**step)) + 1e-8)
    return Field(w[:size], t)


def added_spans(texts: list[str], nodes: Nodes, base: list[list[tuple[int, int, int]]], field: Field, sure: float = SURE) -> list[list[tuple[int, int, int]]]:
    """For each text the spans that the field adds: runs of sure words that no base span meets."""
    out: list[list[tuple[int, int, int]]] = [[] for _ in texts]
    if not nodes.words:
        return out
    label = covered(nodes, base)
    unary = field.unary(feature_table(nodes))
    known = np.flatnonzero(label)
    unary[known, label[known]] += 20.0  # what the patterns found is certain
    belief = field.beliefs(unary, *edges_of(nodes))
    kind = belief.argmax(1)
    new = (label == 0) & (kind > 0) & (belief.max(1) >= sure)
    previous = -2
    for i in np.flatnonzero(new).tolist():
        d, k = int(nodes.doc[i]), int(kind[i]) - 1
        word = nodes.words[i]
        left, right = len(word) - len(word.lstrip(ENDS)), len(word) - len(word.rstrip(ENDS))
        a, b = int(nodes.start[i]) + left, int(nodes.end[i]) - right
        if a >= b:
            continue
        part = NAMES[k] == "phone" or NAMES[k] == "card" and max(len(DIGIT.findall(word)), len(DIGIT.findall(nodes.words[i - 1]))) < 12  # written in several words
        if part and previous == i - 1 and nodes.doc[i - 1] == d and nodes.place[i - 1] + 1 == nodes.place[i] and out[d] and out[d][-1][0] == k:
            out[d][-1] = (k, out[d][-1][1], b)
        else:
            out[d].append((k, a, b))
        previous = i
    return out


LEARNED = "doc_id long, nth long, label long, features array<long>, chain boolean, skips array<long>"


def train(docs: DataFrame, most: int = MOST_DOCS) -> Field:
    """Fits the field on a bounded sample; features, labels and edges reach the driver, texts and words do not."""
    some = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").filter(F.col("text").rlike("[0-9@]"))
    sample = some.select("doc_id").distinct().orderBy(F.xxhash64("doc_id"), "doc_id").limit(most).select(F.col("doc_id").alias("_id"))  # at most ``most`` rows
    met = some.join(F.broadcast(sample), F.col("doc_id").eqNullSafe(F.col("_id")))
    texts = met.groupBy("doc_id").agg(F.min_by("text", F.xxhash64("text")).alias("text"))  # one of rows with one doc_id
    schema = arrow_schema(LEARNED)

    def label(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch, "text", 1 << 20):
                column = utf8(part.column("text"))
                nodes = nodes_of(column)
                found = covered(nodes, [learned_spans(t) for t in column.to_pylist()])
                at = feature_table(nodes)
                head = np.searchsorted(nodes.doc, nodes.doc) if len(nodes.doc) else np.zeros(0, np.int64)
                nth = np.arange(len(nodes.doc)) - head
                a, b, kind = edges_of(nodes)
                chain = np.zeros(len(nth), bool)
                chain[b[kind == 0]] = True
                skips: list[list[int]] = [[] for _ in nth]
                for j, i in zip(a[kind == 1].tolist(), b[kind == 1].tolist(), strict=True):
                    skips[i].append(int(nth[j]))
                keep = np.flatnonzero(nth < MOST_NODES)
                ids = part.column("doc_id").take(pa.array(nodes.doc[keep]))
                columns = [ids, nth[keep], found[keep], at[keep].tolist(), chain[keep], [skips[i] for i in keep]]
                yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(columns, schema, strict=True)], schema=schema)

    rows = sorted((tuple(r) for r in texts.mapInArrow(label, LEARNED).collect()), key=lambda r: (r[0] is not None, r[0] or 0, r[1]))
    place = {(r[0], r[1]): i for i, r in enumerate(rows)}
    edges = [(i - 1, i, 0) for i, r in enumerate(rows) if r[4]] + [(place[r[0], j], i, 1) for i, r in enumerate(rows) for j in r[5]]
    a, b, kind = np.array(edges, np.int64).reshape(-1, 3).T
    return fit(np.array([r[3] for r in rows], np.int64).reshape(-1, N_FEATURES), np.array([r[2] for r in rows], np.int64), a, b, kind)


FOUND = "doc_id long, n_email long, n_ip long, n_card long, n_phone long, base_sha256 string, spans string, added long, n_spans long"


def find(docs: DataFrame, field: Field) -> DataFrame:
    """doc_id, counts and digest of the patterns' spans, all spans as text (kind:start:end), how many the field added, and how many there are."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch, "text", 1 << 20):
                column = utf8(part.column("text"))
                texts = column.to_pylist()
                base = [base_spans(t) for t in texts]
                more = added_spans(texts, nodes_of(column), base, field)
                counts = [[sum(k == kind for k, _, _ in b) for b in base] for kind in range(len(KINDS))]
                digests = [hashlib.sha256(spans_text(b).encode()).hexdigest() for b in base]
                spans = [spans_text(b + m) for b, m in zip(base, more, strict=True)]
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), *[pa.array(c, pa.int64()) for c in counts], pa.array(digests), pa.array(spans), pa.array(list(map(len, more)), pa.int64()), pa.array([len(b) + len(m) for b, m in zip(base, more, strict=True)], pa.int64())], ["doc_id", *[f"n_{k}" for k in KINDS], "base_sha256", "spans", "added", "n_spans"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, FOUND)


def op8_personal_data(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir).select("doc_id", "text")
    return find(docs, train(docs))
