"""Quality scores from weak labels: heuristic labellers, their accuracies by EM, and a hashed linear scorer.

Ten labellers vote good, bad or nothing on each text. The vote patterns are counted over all documents; there are at most
3^10 of them whatever the corpus size, so EM runs exactly on the driver over (pattern, count). Each labeller has a table
P(vote | class); not to vote says nothing about the class. EM begins with doubt for each
vote of bad and gives each pattern its posterior.
A logistic scorer on hashed character-shape n-grams then learns the posteriors of at most about ``TRAIN_DOCS`` documents,
chosen by a hash of the id; it generalises over what the labellers see and scores every text. The bound is on the rows that a classifier of
``DIMS`` weights is fitted on, about five a weight; ``bound`` raises it (the README has the agreement with given labels for twice as many).

Defined results: a null text is an empty one; empty texts get the score of the features of an empty text (the offset
only) and the votes that empty text gets; with no rows the scorer answers 0.5. Repeated rows count each. Texts are whole.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import pieces, read, sampled, segment_sums, text_columns

TRAIN_DOCS = 10_000
DIMS = 2048
GRAMS = (1, 2, 4)
GOOD, BAD, NONE = 2, 0, 1

LABELLERS = ("ordinary", "symbols", "marked_words", "capitals", "exclamations", "separators", "distinct_words", "repeats", "sentences", "digits")

# Character classes by byte: letter small, letter capital, digit, blank, line end, sentence end, other punctuation, symbol.
_CLASS = np.full(256, 7, dtype=np.uint8)
_CLASS[97:123] = 0
_CLASS[128:] = 0  # parts of letters past ASCII
_CLASS[65:91] = 1
_CLASS[48:58] = 2
_CLASS[[32, 9]] = 3
_CLASS[[10, 13]] = 4
_CLASS[[46, 63, 33]] = 5
_CLASS[[44, 59, 58, 39, 34, 45, 40, 41]] = 6
_CHAIN = re.compile(r"(?:^|\s)(\S+)(?:\s+\1){4}(?!\S)")


def _shape(text: str) -> bytes:
    return text.encode("utf-8", "replace")


def _rates(texts: list[str]) -> np.ndarray:
    """By text: the shares and counts that the labellers look at, from whole texts."""
    raw = [_shape(x) for x in texts]
    size = np.fromiter(map(len, raw), dtype=np.int64, count=len(raw))
    code = np.frombuffer(b"".join(raw), dtype=np.uint8)
    kind = _CLASS[code]
    count = np.stack([segment_sums(kind == k, size) for k in range(8)], axis=1).astype(float)
    marks = segment_sums(code == 33, size)
    bars = segment_sums(code == 124, size)
    words = [x.split() for x in texts]
    n = np.array([len(w) for w in words], dtype=float)
    distinct = np.array([len(set(w)) for w in words], dtype=float)
    chain = np.array([bool(_CHAIN.search(x)) if d < 0.6 * m else False for x, d, m in zip(texts, distinct, n, strict=True)])
    # a symbol or "!" next to another one or to a letter marks a word
    odd = (kind == 7) | (code == 33)
    marked = segment_sums(odd & np.concatenate([[False], (kind[:-1] < 2) | odd[:-1]])[: len(odd)] if len(odd) else odd, size)
    letters = np.maximum(1, count[:, 0] + count[:, 1])
    total, per = np.maximum(1, size), np.maximum(1, n)
    plain = (count[:, 0] + count[:, 2] + np.minimum(count[:, 1], n) + count[:, 3] + count[:, 4] + count[:, 6] + np.minimum(count[:, 5], n / 2)) / total
    return np.stack([plain, count[:, 7] / total, marked / per, count[:, 1] / letters, marks / per, bars / per, distinct / per, chain, n / np.maximum(1, count[:, 5]), count[:, 2] / total, n], axis=1)


def _votes(texts: list[str]) -> np.ndarray:
    """By text and labeller: GOOD, BAD or NONE. Most only warn; what they do not see is no sign of good."""
    plain, symbols, marked, capitals, marks, bars, distinct, chain, sentence, digits, n = _rates(texts).T
    no = n < 0
    bad = [plain < 0.9, symbols > 0.05, marked > 0.5, capitals > 0.4, marks > 0.2, bars > 0.1, (distinct < 0.3) & (n >= 20), chain > 0, sentence > 60, digits > 0.2]
    good = [plain > 0.96, no, no, no, no, no, (distinct > 0.4) & (n >= 20), no, (sentence >= 2) & (sentence <= 30), no]
    out = np.full((len(texts), len(bad)), NONE, dtype=np.int64)
    for k, (b, g) in enumerate(zip(bad, good, strict=True)):
        out[g, k] = GOOD
        out[b, k] = BAD
    return out


_POWERS = 3 ** np.arange(len(LABELLERS))


def features(texts: list[str]) -> np.ndarray:
    """Square roots of the shares of hashed shape n-grams: letters and digits by their class, other bytes as they are.

    The first two places hold the shares of words that repeat the word before them, and any word before them.
    """
    raw = [_shape(x) for x in texts]
    size = np.fromiter(map(len, raw), dtype=np.int64, count=len(raw))
    code = np.frombuffer(b"".join(raw), dtype=np.uint8)
    kind = _CLASS[code]
    shape = np.where(kind < 3, kind, code).astype(np.uint32)
    ends = np.cumsum(size)
    out = np.zeros((len(texts), DIMS), dtype=np.float32)
    for n in GRAMS:
        if len(shape) < n:
            continue
        h = np.full(len(shape) - n + 1, n, dtype=np.uint32)
        for k in range(n):
            h = (h ^ shape[k : k + len(h)]) * np.uint32(0x01000193)
        h = ((h ^ (h >> np.uint32(15))) * np.uint32(0x2C1B3C6D) >> np.uint32(21)).astype(np.int64)
        for i, (a, b) in enumerate(zip((ends - size).tolist(), ends.tolist(), strict=True)):
            if b - n + 1 > a:
                out[i] += np.bincount(h[a : b - n + 1], minlength=DIMS)
    out = np.sqrt(out / np.maximum(1, out.sum(axis=1, keepdims=True)))
    words = [x.split() for x in texts]
    out[:, 0] = [sum(map(str.__eq__, w, w[1:])) / max(1, len(w)) for w in words]
    out[:, 1] = [1 - len(set(w)) / max(1, len(w)) for w in words]
    return out


@dataclass
class LabelModel:
    prior: float  # share of good texts
    table: np.ndarray  # labeller, class (bad, good), vote

    def posterior(self, votes: np.ndarray) -> np.ndarray:
        """Probability of good for rows of votes."""
        logs = np.log(self.table)
        logs[:, :, NONE] = 0
        odds = np.log(self.prior / (1 - self.prior)) + sum(logs[k, 1, votes[:, k]] - logs[k, 0, votes[:, k]] for k in range(votes.shape[1]))
        return 1 / (1 + np.exp(-np.clip(odds, -500, 500)))


def unpack(pattern: np.ndarray) -> np.ndarray:
    return pattern[:, None] // _POWERS % 3


def expectation_maximisation(pattern: np.ndarray, count: np.ndarray, rounds: int = 200) -> LabelModel:
    """Fit over vote patterns and their counts."""
    votes = unpack(np.asarray(pattern, dtype=np.int64))
    weight = np.asarray(count, dtype=float)
    good, bad = (votes == GOOD).sum(axis=1), (votes == BAD).sum(axis=1)
    p = np.where(bad >= 1, 0.5 ** bad, (good + 0.5) / (good + 1))  # one bad vote is a reason to doubt
    model = LabelModel(0.5, np.full((votes.shape[1], 2, 3), 1 / 2))
    for _ in range(rounds):
        # kept in its role: a labeller may be useless but not perverse, else the classes could change places
        share = np.stack([[[(weight * q * (votes[:, k] == v)).sum() + 0.5 for v in range(3)] for q in (1 - p, p)] for k in range(votes.shape[1])])
        table = share / share.sum(axis=2, keepdims=True)
        both = share.sum(axis=1) / share.sum(axis=(1, 2))[:, None]
        for v, right in ((BAD, 0), (GOOD, 1)):
            perverse = table[:, right, v] < table[:, 1 - right, v]
            table[perverse, :, v] = both[perverse, None, v]
        model = LabelModel(float(np.clip((weight * p).sum() / max(1.0, weight.sum()), 1e-6, 1 - 1e-6)), table)
        new = model.posterior(votes)
        if np.abs(new - p).max(initial=0) < 1e-9:
            break
        p = new
    return model


@dataclass
class Scorer:
    weights: np.ndarray
    offset: float

    def score(self, texts: list[str]) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(features(texts) @ self.weights + self.offset, -500, 500)))


def fit_scorer(x: np.ndarray, p: np.ndarray, rounds: int = 300, pull: float = 1e-5) -> Scorer:
    """Logistic regression on soft labels by Adam over the whole sample."""
    w, b = np.zeros(DIMS, dtype=np.float32), 0.0
    if not len(x):
        return Scorer(w, b)
    m, v = np.zeros(DIMS + 1), np.zeros(DIMS + 1)
    for t in range(1, rounds + 1):
        e = (1 / (1 + np.exp(-np.clip(x @ w + b, -30, 30))) - p).astype(np.float32)
        g = np.append(x.T @ e / len(x) + pull * w, e.mean())
        m, v = 0.9 * m + 0.1 * g, 0.99 * v + 0.01 * g * g
        step = 0.3 * (m / (1 - 0.9**t)) / (np.sqrt(v / (1 - 0.99**t)) + 1e-8)
        w, b = (w - step[:-1]).astype(np.float32), b - float(step[-1])
    return Scorer(w, b)


def votes(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, pattern): the votes of all labellers in base 3."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = [(_votes(part) * _POWERS).sum(axis=1) for _, part in pieces(batch.column(1).to_pylist())]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(np.concatenate([np.zeros(0, np.int64), *found]))], ["doc_id", "pattern"])

    return text_columns(docs, id_col, text_col).mapInArrow(run, "doc_id long, pattern long")


def fit(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", bound: int = TRAIN_DOCS) -> tuple[LabelModel, Scorer]:
    counts = votes(docs, id_col=id_col, text_col=text_col).groupBy("pattern").count().collect()  # at most 3^10 rows
    model = expectation_maximisation(np.array([r["pattern"] for r in counts], dtype=np.int64), np.array([r["count"] for r in counts]))
    rows = text_columns(docs, id_col, text_col)
    train = sampled(rows, bound, F.coalesce(F.col("doc_id").cast("string"), F.col("text"), F.lit("")))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for _, part in pieces(batch.column(1).to_pylist(), 300_000):
                yield pa.RecordBatch.from_arrays([pa.array([x.tobytes() for x in features(part).astype(np.float16)], pa.binary()), pa.array((_votes(part) * _POWERS).sum(axis=1))], ["x", "pattern"])

    # ordered by content, so that the sums of the fit do not depend on the tasks' order
    got = sorted((bytes(r.x), r.pattern) for r in train.mapInArrow(run, "x binary, pattern long").collect())
    x = np.frombuffer(b"".join(a for a, _ in got), dtype=np.float16).reshape(-1, DIMS).astype(np.float32)
    return model, fit_scorer(x, model.posterior(unpack(np.array([k for _, k in got], dtype=np.int64))))


def score_documents(docs: DataFrame, model: LabelModel, scorer: Scorer, *, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, score, posterior): the scorer's probability of good, and what the labellers alone say."""
    shared = docs.sparkSession.sparkContext.broadcast((model, scorer))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            labels, linear = shared.value
            s, q = [np.zeros(0)], [np.zeros(0)]
            for _, part in pieces(batch.column(1).to_pylist(), 300_000):
                s.append(linear.score(part).astype(float))
                q.append(labels.posterior(_votes(part)))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(np.concatenate(s)), pa.array(np.concatenate(q))], ["doc_id", "score", "posterior"])

    return text_columns(docs, id_col, text_col).mapInArrow(run, "doc_id long, score double, posterior double")


def op10_quality_weak_labels(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read(spark, sf_dir, "documents")
    out = score_documents(docs, *fit(docs))
    return out.select("doc_id", "score", "posterior", (F.col("score") >= 0.5).cast("int").alias("predicted"))
