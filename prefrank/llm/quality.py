"""A quality classifier learned from positive and unlabelled documents.

A text becomes a fixed vector of surface statistics (repetition, case, marks, line shape, word lengths). A small
network is fitted by minimising the non-negative unbiased risk: the positives' own loss, plus whatever negative loss
the unlabelled texts show beyond what their share of positives explains, never below zero. That share, the class
prior, is estimated first, from how rare the scores of positives are among the unlabelled.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from prefrank.llm.common import arrow_rows, slices, table
from prefrank.llm.language_id import held_out

TRAIN_POSITIVES = 20_000  # documented bounds on the rows a model is fitted on
TRAIN_UNLABELLED = 40_000
THRESHOLD = 0.3
HIDDEN = 16
MARKS = re.compile(r"[^\w\s]")
CAPITALS = re.compile(r"[A-ZÀ-ÖØ-Þ]")
DIGITS = re.compile(r"[0-9]")
WIDTH = 22


def features(text: str | None) -> list[float]:
    """The statistics of a whole text; all zero for an empty one."""
    text = text or ""
    words = text.split()
    if not words:
        return [0.0] * WIDTH
    n, chars = len(words), len(text)
    counts = Counter(words)
    lengths = np.fromiter(map(len, words), np.float64, n)
    lines = text.split("\n")
    full = [x for x in lines if x.strip()]
    marks = Counter(MARKS.findall(text))
    n_marks = sum(marks.values())
    letters = sum(map(str.isalpha, text)) if chars < 200 else chars - n_marks - n
    top = max(counts.values())
    same = sum(map(str.__eq__, words, words[1:]))
    pairs = len(set(zip(words, words[1:])))
    ends = sum(x.rstrip()[-1] in ".!?…\"'»”" for x in full)
    stops = marks["."] + marks["!"] + marks["?"]
    return [
        1.0, math.log1p(chars), math.log1p(n), len(counts) / n, sum(c == 1 for c in counts.values()) / n, top / n, same / n, pairs / max(1, n - 1), len(counts) / math.sqrt(n),
        len(CAPITALS.findall(text)) / max(1, letters), len(DIGITS.findall(text)) / chars, n_marks / chars, max(marks.values(), default=0) / n, (marks["!"] + marks["?"]) / n, (n_marks - stops - marks[","]) / n,
        stops / n, lengths.mean(), lengths.std(), lengths.max() / 20, len(set(full)) / max(1, len(full)), n / len(full), ends / len(full),
    ]


def scaled(x: np.ndarray, centre: np.ndarray, spread: np.ndarray) -> np.ndarray:
    return np.clip((x - centre) / spread, -6, 6)


@dataclass
class QualityModel:
    centre: np.ndarray
    spread: np.ndarray
    weights: list[np.ndarray]
    prior: float

    def score(self, x: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-forward(scaled(x, self.centre, self.spread), self.weights)[0]))


def forward(x: np.ndarray, weights: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    w1, b1, w2, direct, b2 = weights
    hidden = np.tanh(x @ w1 + b1)
    return hidden @ w2 + x @ direct + b2, hidden


def gradient(x: np.ndarray, hidden: np.ndarray, slope: np.ndarray, weights: list[np.ndarray]) -> list[np.ndarray]:
    """Of a sum whose derivative by each row's output is slope."""
    inner = np.outer(slope, weights[2]) * (1 - hidden**2)
    return [x.T @ inner, inner.sum(0), hidden.T @ slope, x.T @ slope, slope.sum()]


def sigmoid(z: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(z, -30, 30)))


def softplus(z: np.ndarray) -> np.ndarray:
    return np.logaddexp(0, z)


def minimise(positive: np.ndarray, unlabelled: np.ndarray, prior: float, steps: int = 1500, rate: float = 0.01, decay: float = 1e-4, seed: int = 7) -> list[np.ndarray]:
    """Weights of least non-negative unbiased risk, by Adam on batches. The two samples are drawn independently."""
    rng = np.random.default_rng(seed)
    d = positive.shape[1]
    weights = [rng.normal(0, 1 / math.sqrt(d), (d, HIDDEN)), np.zeros(HIDDEN), np.zeros(HIDDEN), np.zeros(d), np.zeros(())]
    first, second = [np.zeros_like(w) for w in weights], [np.zeros_like(w) for w in weights]
    for step in range(1, steps + 1):
        p, u = (x[rng.integers(len(x), size=min(len(x), 2048))] for x in (positive, unlabelled))
        zp, hp = forward(p, weights)
        zu, hu = forward(u, weights)
        negative = softplus(zu).mean() - prior * softplus(zp).mean()
        by_u = gradient(u, hu, sigmoid(zu) / len(u), weights)
        by_p = gradient(p, hp, prior * sigmoid(zp) / len(p), weights)
        own = gradient(p, hp, -prior * sigmoid(-zp) / len(p), weights)
        if negative >= 0:
            total = [a + b - c for a, b, c in zip(own, by_u, by_p)]
        else:  # the negative part has overshot: step back on it
            total = [c - b for b, c in zip(by_u, by_p)]
        for k, g in enumerate(total):
            g = g + decay * weights[k]
            first[k] = 0.9 * first[k] + 0.1 * g
            second[k] = 0.999 * second[k] + 0.001 * g * g
            weights[k] = weights[k] - rate * (first[k] / (1 - 0.9**step)) / (np.sqrt(second[k] / (1 - 0.999**step)) + 1e-8)
    return weights


def estimated_prior(positive: np.ndarray, unlabelled: np.ndarray) -> float:
    """The share of positives among the unlabelled: the least ratio of the two tails above any score, with a margin for chance.

    Scores come from telling the samples apart; half of each fits, the other half is compared.
    """
    fit_p, fit_u, rest_p, rest_u = positive[::2], unlabelled[::2], positive[1::2], unlabelled[1::2]
    weights = minimise(fit_p, fit_u, 0.5, steps=600)
    zp, zu = np.sort(forward(rest_p, weights)[0]), np.sort(forward(rest_u, weights)[0])
    cuts = np.quantile(zp, np.linspace(0.0, 0.9, 91))
    tail_p = 1 - np.searchsorted(zp, cuts) / max(1, len(zp))
    tail_u = 1 - np.searchsorted(zu, cuts) / max(1, len(zu))
    margin = math.sqrt(math.log(200) / 2) * (1 / math.sqrt(max(1, len(zu))) + 1 / math.sqrt(max(1, len(zp))))
    best = int(np.argmin((tail_u + margin) / np.maximum(tail_p, 1e-9)))
    return float(np.clip(tail_u[best] / max(tail_p[best], 1e-9), 0.05, 0.98))


def fit(positive: np.ndarray, unlabelled: np.ndarray, prior: float | None = None) -> QualityModel:
    if not len(positive) or not len(unlabelled):  # nothing to learn from: every text scores 1/2
        zero = [np.zeros((WIDTH, HIDDEN)), np.zeros(HIDDEN), np.zeros(HIDDEN), np.zeros(WIDTH), np.zeros(())]
        return QualityModel(np.zeros(WIDTH), np.ones(WIDTH), zero, 0.5)
    centre, spread = unlabelled.mean(0), unlabelled.std(0) + 1e-6
    p, u = scaled(positive, centre, spread), scaled(unlabelled, centre, spread)
    prior = estimated_prior(p, u) if prior is None else prior
    return QualityModel(centre, spread, minimise(p, u, prior), prior)


def sampled(df: DataFrame, limit: int, salt: int) -> DataFrame:
    """About `limit` rows of df at most, chosen by the hash of doc_id, so that the two samples are independent."""
    share = min(1.0, limit / max(1, df.count()))
    return df.where(F.pmod(F.xxhash64(F.lit(salt), "doc_id"), F.lit(1 << 20)) < int(share * (1 << 20)))


def feature_rows(docs: DataFrame) -> np.ndarray:
    """The vectors of a bounded sample, on the driver."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch):
                rows = [features(x) for x in part["text"].to_pylist()]
                yield pa.RecordBatch.from_arrays([pa.array(rows, pa.list_(pa.float64()))], ["x"])

    rows = arrow_rows(docs.select("text"), run, "x array<double>").toArrow()["x"].to_pylist()
    return np.array(rows, np.float64).reshape(-1, WIDTH)


def learn(docs: DataFrame, labels: DataFrame, positives: int = TRAIN_POSITIVES, unlabelled: int = TRAIN_UNLABELLED) -> QualityModel:
    """Fits on about so many trusted positives (quality 1) and unlabelled texts, none of them held out."""
    trusted = labels.where((F.col("quality") == 1) & ~held_out()).select("doc_id").distinct()
    trusted = F.broadcast(sampled(trusted, positives, 1))  # at most about `positives` ids
    open_ = docs.where(~held_out()).select("doc_id", "text")
    return fit(feature_rows(open_.join(trusted, "doc_id", "left_semi")), feature_rows(sampled(open_, unlabelled, 2)))


def score(docs: DataFrame, model: QualityModel, threshold: float = THRESHOLD) -> DataFrame:
    """doc_id, held_out, score, predicted for every row of docs (doc_id, text).

    Null, empty and white texts score as the zero vector. A null doc_id counts as held out. Repeated rows get equal
    results; other columns are not read; an empty table gives an empty result. Without a positive or an unlabelled
    text to learn from, every score is 1/2.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch):
                rows = np.array([features(x) for x in part["text"].to_pylist()], np.float64).reshape(-1, WIDTH)
                own = model.score(rows)
                yield pa.RecordBatch.from_arrays([part["doc_id"].cast(pa.int64()), part["held_out"], pa.array(own), pa.array((own >= threshold).astype(np.int32))], ["doc_id", "held_out", "score", "predicted"])

    return arrow_rows(docs.select("doc_id", held_out().alias("held_out"), "text"), run, "doc_id long, held_out boolean, score double, predicted int")


def op6_pu_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents", "doc_id", "text")
    return score(docs, learn(docs, table(spark, sf_dir, "labels", "doc_id", "quality")))
