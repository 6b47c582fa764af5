"""Quality classifier: cumulative-link (proportional odds) regression on graded ratings.

Grades: 0 toxic, 1 poor, 2 good. One weight vector over hashed text features gives a score s; the
chance of a grade of at most k is logistic(theta_k - s) with rising thresholds. Out come the expected grade and
the tail chances P(grade >= 1) and P(grade >= 2); a document is kept where the latter is ``KEEP`` or more.

Features (present or not): each different word of a text in lower case; its first four, five and six
bytes, for words that begin alike; runs of marks; and a few steps of whole-text figures (shares of capitals,
of marks, of marked words, of different words; size). They are hashed to ``BITS`` bits. Only features that
occur in at least ``LEAST`` training texts get a weight.

The model is fitted on at most ``MOST_TRAIN`` labelled documents, the first by a hash of doc_id: this bound is a
parameter, and what the driver holds is a few kB each. Every document is scored over its whole text.

Defined cases: null text is the empty text; a doc_id rated more than once takes its lowest grade; null
ratings count as not poor and not toxic; without labels nothing is known and all is kept; an
empty table gives an empty table; columns named like ours are replaced, all others stay.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .shared import documents
from .text import MARKS, coded, release, slices, spread, utf8, words_of

BITS, LEAST, MOST_TRAIN, KEEP, GRADES, PREFIXES = 20, 8, 5000, 0.5, 3, (4, 5, 6)
OWN = ("score", "expected_grade", "p_at_least_1", "p_at_least_2", "kept")
_PRIME = 0x9FB21C651E98DF25
_MARK = np.zeros(256, bool)
_MARK[list(MARKS)] = True


def _hashes(data: np.ndarray, starts: np.ndarray, lengths: np.ndarray, salt: int) -> np.ndarray:
    """Features of the byte strings at starts, hashed with a salt."""
    if not len(starts):
        return np.zeros(0, np.int64)
    at = spread(starts, lengths)
    inside = at - np.repeat(starts, lengths)
    powers = np.multiply.accumulate(np.full(int(lengths.max()) + 1, _PRIME, np.uint64))
    total = np.zeros(len(starts), np.uint64)
    some = lengths > 0
    total[some] = np.add.reduceat((data[at].astype(np.uint64) + np.uint64(1)) * powers[inside], (np.cumsum(lengths) - lengths)[some])
    total = (total ^ np.uint64(salt * 0x9E3779B9)) * np.uint64(_PRIME)
    return (total >> np.uint64(64 - BITS)).astype(np.int64)


def text_features(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(text, feature) pairs, each once, sorted by text."""
    n = len(texts)
    words, counts = words_of(texts, cut=True, lower=True)
    index, values = coded(words)
    offsets, data = np.frombuffer(values.buffers()[1], np.int64)[values.offset : values.offset + len(values) + 1], np.frombuffer(values.buffers()[2] or b"\0", np.uint8)
    starts, lengths = offsets[:-1], np.diff(offsets)
    mark = _MARK[data[starts]] if len(starts) else np.zeros(0, bool)
    kinds = [np.where(mark, _hashes(data, starts, np.minimum(lengths, 4), 1), _hashes(data, starts, lengths, 2))]
    kinds += [np.where(~mark & (lengths > k), _hashes(data, starts, np.minimum(lengths, k), k), -1) for k in PREFIXES]
    doc, per, width = np.repeat(np.arange(n), counts), np.maximum(counts, 1), max(1, len(values))
    once = np.unique(doc * width + index)
    of, which = once // width, once % width
    ends = np.frombuffer(texts.buffers()[1], np.int64)[texts.offset : texts.offset + n + 1] if n else np.zeros(1, np.int64)
    raw = np.frombuffer(texts.buffers()[2] or b"", np.uint8)[ends[0] : ends[-1]]
    share = lambda what: np.diff(np.r_[0, np.cumsum(what, dtype=np.int64)][ends - ends[0]]) / np.maximum(np.diff(ends), 1)
    marked = np.bincount(doc, (mark & (lengths > 1))[index], n) / per if len(doc) else np.zeros(n)
    figures = [share((raw >= 65) & (raw <= 90)) * 20, share(_MARK[raw]) * 20, marked * 20, np.bincount(of, minlength=n) / per * 20, np.log2(per) * 2]
    facts = np.stack([(i * 64 + np.minimum(v, 63).astype(np.int64) + 1) * 7919 & ((1 << BITS) - 1) for i, v in enumerate(figures)], 1)
    features = np.concatenate([*(k[which] for k in kinds), facts.ravel()])
    doc_of = np.concatenate([np.tile(of, len(kinds)), np.repeat(np.arange(n), len(figures))])
    pair = np.unique((doc_of << BITS | features)[features >= 0])
    return pair >> BITS, pair & ((1 << BITS) - 1)


def _logistic(x: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(x, -50, 50)))


@dataclass
class Ordinal:
    weights: np.ndarray  # a score per feature
    thresholds: np.ndarray  # rising

    def tails(self, score: np.ndarray) -> np.ndarray:
        """P(grade >= k) for k = 1, 2, ..., a column each."""
        return _logistic(score[:, None] - self.thresholds)

    def scores(self, doc: np.ndarray, feature: np.ndarray, n: int) -> np.ndarray:
        return np.bincount(doc, self.weights[feature], n)


def fit(features: list[np.ndarray], grade: np.ndarray, penalty: float = 3e-4, steps: int = 250, rate: float = 0.05, least: int = LEAST) -> Ordinal:
    """Maximum penalised likelihood by Adam over all rows; the gaps between thresholds stay positive as exponents."""
    weights, n = np.zeros(1 << BITS), len(features)
    if not n:
        return Ordinal(weights, np.full(GRADES - 1, -50.0))
    doc, feature = np.repeat(np.arange(n, dtype=np.int32), [len(f) for f in features]), np.concatenate(features)
    count = np.bincount(feature, minlength=1 << BITS)
    used = np.flatnonzero((count >= min(least, max(1, n // 20))) & (count < n))
    place = np.full(1 << BITS, -1)
    place[used] = np.arange(len(used))
    keep = place[feature] >= 0
    doc, feature = doc[keep].astype(np.int64), place[feature[keep]]
    del features, keep
    params, rows = np.zeros(len(used) + GRADES - 1), np.arange(n)
    params[len(used)] = -1.0
    first, second = np.zeros_like(params), np.zeros_like(params)
    for step in range(1, steps + 1):
        w, t = params[: len(used)], params[len(used) :]
        cuts = np.cumsum(np.r_[t[0], np.exp(t[1:])])
        below = _logistic(np.c_[np.full(n, -np.inf), cuts - np.bincount(doc, w[feature], n)[:, None], np.full(n, np.inf)])
        low, high = below[rows, grade], below[rows, grade + 1]
        p = np.maximum(high - low, 1e-12)
        d_high, d_low = high * (1 - high) / p, -low * (1 - low) / p  # of log p by the cut above and the cut below
        by_cut = np.array([d_high[grade == k].sum() + d_low[grade == k + 1].sum() for k in range(GRADES - 1)])
        grad = np.r_[np.bincount(feature, (d_high + d_low)[doc], len(used)), np.zeros(GRADES - 1)] / n  # of minus log likelihood
        grad[: len(used)] += penalty * w
        after = np.cumsum(by_cut[::-1])[::-1]
        grad[len(used) :] = -np.r_[after[0], after[1:] * np.exp(t[1:])] / n
        first, second = 0.9 * first + 0.1 * grad, 0.999 * second + 0.001 * grad**2
        params -= rate * (first / (1 - 0.9**step)) / (np.sqrt(second / (1 - 0.999**step)) + 1e-8)
    weights[used] = params[: len(used)]
    t = params[len(used) :]
    return Ordinal(weights, np.cumsum(np.r_[t[0], np.exp(t[1:])]))


def training_rows(docs: DataFrame, labels: DataFrame, most: int = MOST_TRAIN) -> DataFrame:
    """doc_id, grade and features of at most ``most`` labelled documents."""
    grade = F.when(F.coalesce("toxic", F.lit(0)) == 1, 0).when(F.coalesce("quality", F.lit(1)) == 0, 1).otherwise(2)
    rated = labels.select(F.col("doc_id").cast("long").alias("doc_id"), grade.alias("grade")).dropna().groupBy("doc_id").agg(F.min("grade").alias("grade"))
    sample = rated.orderBy(F.xxhash64("doc_id"), "doc_id").limit(most)  # the bound that makes this side small enough to broadcast
    met = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").join(F.broadcast(sample), "doc_id")
    texts = met.groupBy("doc_id", "grade").agg(F.min_by("text", F.xxhash64("text")).alias("text")).select("doc_id", "text", "grade")  # one of rows with one doc_id

    def featurise(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch, "text", 1 << 20):
                doc, feature = text_features(utf8(part.column("text")))
                cuts = np.searchsorted(doc, np.arange(part.num_rows + 1))
                rows = [feature[a:b].astype("<i4").tobytes() for a, b in zip(cuts[:-1], cuts[1:], strict=True)]
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), part.column("grade"), pa.array(rows, pa.binary())], ["doc_id", "grade", "features"])

    return texts.mapInArrow(featurise, "doc_id long, grade int, features binary")


def train(docs: DataFrame, labels: DataFrame, most: int = MOST_TRAIN) -> Ordinal:
    rows = sorted(training_rows(docs, labels, most).collect())[:most]
    return fit([np.frombuffer(r.features, "<i4") for r in rows], np.array([r.grade for r in rows], np.int64))


def score(docs: DataFrame, model: Ordinal, keep: float = KEEP) -> DataFrame:
    """docs with score, expected_grade, p_at_least_1, p_at_least_2 and kept."""
    docs = docs.drop(*OWN)
    weights, thresholds = model.weights.astype(np.float32), model.thresholds

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ordinal = Ordinal(weights, thresholds)
        for batch in batches:
            for part in slices(batch, "text", 1 << 20):
                s = ordinal.scores(*text_features(utf8(part.column("text"))), part.num_rows)
                tails = ordinal.tails(s)
                more = [pa.array(x) for x in (s, tails.sum(1), *tails.T, tails[:, -1] >= keep)]
                yield pa.RecordBatch.from_arrays([*part.columns, *more], [*part.schema.names, *OWN])
        release()

    from pyspark.sql.types import BooleanType, DoubleType, StructField, StructType

    own = [StructField(c, BooleanType() if c == "kept" else DoubleType()) for c in OWN]
    return docs.mapInArrow(run, StructType([*docs.schema.fields, *own]))


def keep_good(docs: DataFrame, labels: DataFrame, keep: float = KEEP) -> DataFrame:
    """The documents that the model keeps, columns as given."""
    model = train(docs, labels)
    weights, thresholds = model.weights.astype(np.float32), model.thresholds

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ordinal = Ordinal(weights, thresholds)
        for batch in batches:
            for part in slices(batch, "text", 1 << 20):
                tails = ordinal.tails(ordinal.scores(*text_features(utf8(part.column("text"))), part.num_rows))
                yield part.filter(pa.array(tails[:, -1] >= keep))
        release()

    return docs.mapInArrow(run, docs.schema)


def op9_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, labels = documents(spark, sf_dir).select("doc_id", "text"), spark.read.parquet(f"{sf_dir}/labels.parquet")
    return score(docs, train(docs, labels)).drop("text")
