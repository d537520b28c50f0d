"""Toxic passages by maximum-scoring segment search over token log-odds.

Fit: tokens are words and the first ``PREFIX`` letters of longer words. For each token, the log-odds of the documents that
hold it in the toxic against the clean class, with a Dirichlet prior proportional to the token's overall share; a token
counts with the part of its log-odds that exceeds ``Z`` of its standard errors, less a small drift, so that ordinary text
has a negative mean score. A word scores the better of its own and its beginning's weight. As weights are learnt from
presence, a repeat only drifts, but within one candidate segment only: where the drift has used up all that was scored, the
next word begins a new candidate and scores in full whatever stood before. Scan: one linear pass finds all
maximal scoring segments of a text. Calibration: for a text of n tokens the chance that clean text holds a segment of
score S is 1 - exp(-K n exp(-lambda S)); lambda is the positive root of E[exp(lambda s)] = 1 over clean tokens, and K is its
maximum-likelihood value over clean documents. The sum of -ln p over a text's significant segments (its best one
always) becomes a probability by logistic regression. All significant segments are found and returned; to the sum
each adds, best first, the share of its score that comes from words of no better one, as the same words again are no new evidence.

Only the fit reads labels. It takes at most about ``TRAIN_DOCS`` labelled documents, chosen by a hash of the id; token
counts stay distributed, and the weights that come to the driver are those of tokens of these documents that are sure. Calibration
never scores a text with weights that it gave itself: the documents are in ``FOLDS`` parts by hash, each scored with the weights of
the others (with fewer than ``FEW`` toxic ones, where parts would tell little, with those of all).

Defined results: a null text is an empty one and gets the score of a text without evidence; repeated labels of a
document count as toxic if any does; labels that are null are not used; without toxic or without clean training rows every text
gets the share of toxic rows (0.0 without any rows); an empty table gives an empty table. Texts are scanned whole.
"""

from __future__ import annotations

import math
import re
from collections.abc import Iterator
from dataclasses import dataclass
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import bounded_batches, held_out, materialize, read, sampled, text_columns

#: Labelled documents that the fit takes at most (expected number).
TRAIN_DOCS = 50_000
#: Parts for calibration, and toxic training documents from which on there are any.
FOLDS = 4
FEW = 16
#: Weight of the Dirichlet prior, as a multiple of the counted tokens.
PRIOR = 1.0
#: Standard errors that a token's log-odds must exceed.
Z = 2.0
#: Letters of a word's beginning that are a token of their own, marked by ``^``.
PREFIX = 5
#: Word weights that a worker remembers at most.
MEMO = 200_000
#: Taken from every token's weight; tokens without one have minus this.
DRIFT = 0.1
SIGNIFICANT = 0.05

WORD = re.compile(r"\w+")


@dataclass
class Segment:
    start: int
    end: int
    score: float


def maximal_segments(s: np.ndarray) -> list[Segment]:
    """All maximal scoring runs [start, end) of ``s`` in linear time, left to right."""
    hot = np.flatnonzero(s > 0)
    if not len(hot):
        return []
    total = np.concatenate([[0.0], np.cumsum(s)])
    cuts = np.flatnonzero(np.diff(hot) > 1)
    begins, ends = hot[np.concatenate([[0], cuts + 1])], hot[np.append(cuts, len(hot) - 1)] + 1
    # each candidate: start, end, sum before it, sum at its end, and the nearest earlier one with a lesser sum before
    held: list[tuple[int, int, float, float, int]] = []
    for a, b, low, high in zip(begins.tolist(), ends.tolist(), total[begins].tolist(), total[ends].tolist(), strict=True):
        while True:
            j = len(held) - 1
            while j >= 0 and held[j][2] >= low:
                j = held[j][4]
            if j < 0 or held[j][3] >= high:
                held.append((a, b, low, high, j))
                break
            a, low = held[j][0], held[j][2]
            del held[j:]
    return [Segment(a, b, high - low) for a, b, low, high, _ in held]


class _Known(dict):
    """Weights of the words met so far: the better of the word's and its beginning's weight, minus the drift if neither has one."""

    def __init__(self, weights: dict[str, float]):
        super().__init__()
        self.weights = weights

    def __missing__(self, word: str) -> float:
        w = self.weights.get(word, -DRIFT)
        if len(word) > PREFIX:
            w = max(w, self.weights.get("^" + word[:PREFIX], -DRIFT))
        self[word] = w
        return w


@dataclass
class Model:
    weights: dict[str, float]
    rate: float  # lambda
    k: float
    slope: float
    offset: float
    base: float  # the answer where nothing could be learnt
    known: _Known | None = None

    def __getstate__(self):
        return self.__dict__ | {"known": None}

    def scores(self, words: list[str]) -> np.ndarray:
        if self.known is None or len(self.known) > MEMO:
            self.known = _Known(self.weights)
        s = np.fromiter(map(self.known.__getitem__, words), dtype=np.float64, count=len(words))
        hot = np.flatnonzero(s > 0)
        total = np.concatenate([[0.0], np.cumsum(np.minimum(s, 0))])
        fall = np.diff(total[hot], prepend=0.0)
        seen, left = set(), 0.0  # words of the candidate segment, and what is left of their score
        for i, gain, down in zip(hot.tolist(), s[hot].tolist(), fall.tolist(), strict=True):
            left += down
            if left <= 0:
                seen.clear()
                left = 0.0
            if words[i] in seen:
                s[i] = -DRIFT
                left -= DRIFT
            else:
                seen.add(words[i])
                left += gain
        return s

    def p_value(self, score: float, n: int) -> float:
        return -math.expm1(-self.k * n * math.exp(-self.rate * score))

    def evidence(self, text: str | None) -> tuple[float, list[tuple[Segment, float]], list[str]]:
        """-ln p summed over the significant segments and the best one by what is new in them; those segments with their p; the words."""
        words = WORD.findall((text or "").lower())
        s = self.scores(words)
        found = maximal_segments(s)
        if not found:
            return 0.0, [], words
        best = max(found, key=lambda x: x.score)
        kept = [(x, p) for x in found if (p := self.p_value(x.score, len(words))) < SIGNIFICANT or x is best]
        total, seen = 0.0, set()
        for x, p in sorted(kept, key=lambda x: -x[0].score):
            gains = {words[i]: s[i] for i in range(x.start, x.end) if s[i] > 0}
            total += -math.log(max(p, 1e-300)) * sum(g for w, g in gains.items() if w not in seen) / sum(gains.values())
            seen |= gains.keys()
        return float(total), [x for x in kept if x[1] < SIGNIFICANT], words

    def probability(self, evidence: float) -> float:
        if not self.weights:
            return self.base
        return 1 / (1 + math.exp(-max(-500.0, min(500.0, self.slope * evidence + self.offset))))


def _token_counts(train: DataFrame) -> DataFrame:
    """(token, toxic, clean): by part, documents of each class that hold the token; one partial row for each batch and token."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            counts: dict[str, list[int]] = {}
            for text, label, fold in zip(batch.column(0), batch.column(1).to_pylist(), batch.column(2).to_pylist(), strict=True):
                words = set(WORD.findall((text.as_py() or "").lower()))
                for t in words | {"^" + w[:PREFIX] for w in words if len(w) > PREFIX}:
                    counts.setdefault(t, [0] * (2 * FOLDS))[FOLDS * label + fold] += 1
            n = np.array(list(counts.values()), dtype=np.int64).reshape(-1, 2 * FOLDS)
            yield pa.RecordBatch.from_arrays([pa.array(counts, pa.string()), *map(pa.array, n.T)], ["token", *names])

    names = [f"{kind}{k}" for kind in ("clean", "toxic") for k in range(FOLDS)]
    found = train.select("text", "label", "fold").mapInArrow(run, "token string, " + ", ".join(f"{x} long" for x in names)).groupBy("token").agg(*(F.sum(x).alias(x) for x in names))
    return found.select("token", *(F.array(*(f"{kind}{k}" for k in range(FOLDS))).alias(kind) for kind in ("toxic", "clean")))


def _sum(parts: Column, without: int | None) -> Column:
    return reduce(lambda a, b: a + b, (parts[k] for k in range(FOLDS) if k != without))


def _weights(counts: DataFrame) -> list[dict[str, float]]:
    """Token weights of all documents, then of all but each part."""
    sides = [None, *range(FOLDS)]
    totals = counts.agg(*(F.coalesce(F.sum(_sum(F.col(kind), k)), F.lit(0)).alias(f"{kind}{i}") for i, k in enumerate(sides) for kind in ("toxic", "clean"))).first()
    each = F.array(*(F.struct(_sum(F.col("toxic"), k).alias("t"), _sum(F.col("clean"), k).alias("c"), F.lit(totals[f"toxic{i}"]).alias("nt"), F.lit(totals[f"clean{i}"]).alias("nc")) for i, k in enumerate(sides)))

    def weight(x: Column) -> Column:
        prior = F.lit(PRIOR) * (x["t"] + x["c"])
        strength = F.lit(PRIOR) * (x["nt"] + x["nc"])
        odds = F.log((x["t"] + prior) / (x["nt"] + strength - x["t"] - prior)) - F.log((x["c"] + prior) / (x["nc"] + strength - x["c"] - prior))
        error = F.sqrt(1 / (x["t"] + prior) + 1 / (x["c"] + prior))
        sure = F.signum(odds) * F.greatest(F.lit(0.0), F.abs(odds) - Z * error)
        # a token that the part's others do not have, or a class that they do not have, tells nothing
        return F.when((x["t"] + x["c"] > 0) & (x["nt"] > 0) & (x["nc"] > 0), sure).otherwise(0.0)

    rows = counts.select("token", F.transform(each, weight).alias("w")).where(F.exists("w", lambda w: w != 0)).collect()
    return [{r.token: r.w[i] - DRIFT for r in rows if r.w[i]} for i in range(len(sides))]


def _rate(weights: np.ndarray, share: np.ndarray, rest: float) -> float:
    """Positive root of the mean of exp(rate * s) over clean tokens; ``rest`` is the share of tokens without a weight."""
    mean = lambda x: float(share @ np.exp(x * weights)) + rest * math.exp(-x * DRIFT) - 1
    low, high = 1e-3, 1e-3
    while mean(high) < 0 and high < 50:
        low, high = high, 2 * high
    for _ in range(60):
        mid = (low + high) / 2
        low, high = (mid, high) if mean(mid) < 0 else (low, mid)
    return high


def _logistic(x: np.ndarray, y: np.ndarray) -> tuple[float, float]:
    """Slope and offset by Newton steps with a weak pull to zero."""
    a = np.column_stack([x, np.ones_like(x)])
    w = np.zeros(2)
    pull = np.diag([1e-2, 1e-3])
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(a @ w, -30, 30)))
        step = np.linalg.solve((a * (p * (1 - p))[:, None]).T @ a + pull, a.T @ (y - p) - pull @ w)
        w = w + step
        if np.abs(step).max() < 1e-8:
            break
    return float(w[0]), float(w[1])


def training_rows(docs: DataFrame, labels: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", label_col: str = "toxic", bound: int = TRAIN_DOCS) -> DataFrame:
    """(text, label, fold) of at most about ``bound`` labelled documents that are not held out."""
    rows = labels.select(F.col(id_col).alias("doc_id"), F.col(label_col).cast("int").alias("label")).where(F.col("doc_id").isNotNull() & F.col("label").isin(0, 1) & ~held_out(F.col("doc_id")))
    chosen = sampled(rows.groupBy("doc_id").agg(F.max("label").alias("label")), bound, F.col("doc_id"))
    # the bound on the rows bounds what is broadcast
    fold = F.pmod(F.xxhash64(F.col("doc_id").cast("long"), F.lit(23)), F.lit(FOLDS)).cast("int").alias("fold")
    return text_columns(docs, id_col, text_col).join(F.broadcast(chosen), "doc_id").select("text", "label", fold)


def fit(docs: DataFrame, labels: DataFrame, **names) -> Model:
    train = materialize(training_rows(docs, labels, **names), "toxic-train")
    sizes = {r.label: r.n for r in train.groupBy("label").agg(F.count("*").alias("n")).collect()}
    base = sizes.get(1, 0) / max(1, sum(sizes.values()))
    nothing = Model({}, 1.0, 1.0, 0.0, 0.0, base)
    if not sizes.get(0) or not sizes.get(1):
        return nothing
    weights = _weights(materialize(_token_counts(train), "toxic-counts"))
    if not any(w > 0 for w in weights[0].values()):
        return nothing
    model = Model(weights[0], 1.0, 1.0, 0.0, 0.0, base)
    others = [Model(w, 1.0, 1.0, 0.0, 0.0, base) for w in weights[1:]] if sizes[1] >= FEW else [model] * FOLDS
    scored = _clean_scores(train, others).collect()  # one row for each weight that occurs
    total = sum(r.n for r in scored)
    known = [r for r in scored if r.score != -DRIFT]
    rate = _rate(np.array([r.score for r in known]), np.array([r.n for r in known]) / max(1, total), 1 - sum(r.n for r in known) / max(1, total))
    best = _best_segments(train, others).collect()  # three numbers for each of the bounded training rows
    clean = [(r.n, r.score) for r in best if not r.label and r.n]
    k = max(1e-12, len(clean) / sum(n * math.exp(-rate * s) for n, s in clean)) if clean else 1.0
    for m in (model, *others):
        m.rate, m.k = rate, k
    rows = _evidence(train, others).collect()
    model.slope, model.offset = _logistic(np.array([r.evidence for r in rows]), np.array([r.label for r in rows], dtype=float))
    return model


def _clean_scores(train: DataFrame, models: list[Model]) -> DataFrame:
    """(score, n): how often each word score occurs in clean texts, each scored with its part's model."""
    shared = train.sparkSession.sparkContext.broadcast(models)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            s = [shared.value[k].scores(WORD.findall((x.as_py() or "").lower())) for x, k in zip(batch.column(0), batch.column(2).to_pylist(), strict=True)]
            values, n = np.unique(np.concatenate([np.zeros(0), *s]), return_counts=True)
            yield pa.RecordBatch.from_arrays([pa.array(values), pa.array(n.astype(np.int64))], ["score", "n"])

    return train.where("label = 0").mapInArrow(run, "score double, n long").groupBy("score").agg(F.sum("n").alias("n"))


def _best_segments(train: DataFrame, models: list[Model]) -> DataFrame:
    shared = train.sparkSession.sparkContext.broadcast(models)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            n, best = [], []
            for text, k in zip(batch.column(0), batch.column(2).to_pylist(), strict=True):
                words = WORD.findall((text.as_py() or "").lower())
                n.append(len(words))
                best.append(max((x.score for x in maximal_segments(shared.value[k].scores(words))), default=0.0))
            yield pa.RecordBatch.from_arrays([batch.column(1), pa.array(n, pa.int64()), pa.array(best, pa.float64())], ["label", "n", "score"])

    return train.mapInArrow(run, "label int, n long, score double")


def _evidence(train: DataFrame, models: list[Model]) -> DataFrame:
    shared = train.sparkSession.sparkContext.broadcast(models)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = [shared.value[k].evidence(x.as_py())[0] for x, k in zip(batch.column(0), batch.column(2).to_pylist(), strict=True)]
            yield pa.RecordBatch.from_arrays([batch.column(1), pa.array(found, pa.float64())], ["label", "evidence"])

    return train.mapInArrow(run, "label int, evidence double")


SCHEMA = "doc_id long, score double, segments array<struct<start:int,end:int,score:double,p_value:double>>"
_SEGMENTS = pa.list_(pa.struct([("start", pa.int32()), ("end", pa.int32()), ("score", pa.float64()), ("p_value", pa.float64())]))


def score_documents(docs: DataFrame, model: Model, *, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, score, segments): probability and the significant passages as ranges of words, of every whole text."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            scores, spans = [], []
            for text in batch.column(1):
                evidence, found, _ = shared.value.evidence(text.as_py())
                scores.append(shared.value.probability(evidence))
                spans.append([{"start": x.start, "end": x.end, "score": x.score, "p_value": p} for x, p in found])
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(scores, pa.float64()), pa.array(spans, _SEGMENTS)], ["doc_id", "score", "segments"])

    return text_columns(docs, id_col, text_col).mapInArrow(run, SCHEMA)


def clean_rows(docs: DataFrame, model: Model, *, text_col: str = "text") -> DataFrame:
    """Rows of ``docs`` whose text scores under 0.5, with their own columns, in one pass and without a join."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    @F.pandas_udf("boolean")
    def clean(texts):
        m = shared.value
        return texts.map(lambda x: m.probability(m.evidence(x)[0]) < 0.5)

    return bounded_batches(docs).where(clean(F.col(text_col).cast("string")))


def op8_toxicity_max_segments(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read(spark, sf_dir, "documents")
    out = score_documents(docs, fit(docs, read(spark, sf_dir, "labels")))
    return out.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"), F.size("segments").alias("n_segments"))
