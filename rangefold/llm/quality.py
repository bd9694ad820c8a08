"""Quality classification from positives and unlabelled text (non-negative unbiased risk)."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame, functions as F

from rangefold.llm.textstats import STATS, stats_of, with_stats

#: Bounds of the samples that the fit reads, in rows.
POSITIVES, UNLABELLED = 4000, 8000
#: Quantile steps of a feature; descent steps, rate and weight decay of the fit.
STEPS, ROUNDS, RATE, DECAY = 20, 400, 0.06, 1e-3
PREDICT_FROM = 0.7
FEATURES = 16


def features(stats: np.ndarray) -> np.ndarray:
    """Ratios of a text's counts."""
    s = {k: stats[:, i].astype(float) for i, k in enumerate(STATS)}
    words, chars, letters = np.maximum(s["n_words"], 1), np.maximum(s["word_chars"], 1), np.maximum(s["n_upper"] + s["n_lower"], 1)
    return np.stack([
        np.log1p(s["n_words"]), chars / words, s["n_symbols"] / words, s["n_bangs"] / words, s["n_pipes"] / words, s["n_upper"] / letters,
        s["n_digits"] / chars, s["n_stops"] / words, s["n_other_ascii"] / words, s["n_distinct_words"] / words, s["n_top_word"] / words,
        s["n_repeat_words"] / words, s["n_dup_lines"] / np.maximum(s["n_lines"], 1), s["n_words"] / np.maximum(s["n_lines"], 1), s["n_long_words"] / words, s["n_wide"] / chars,
    ], 1)


@dataclass
class Model:
    edges: list[np.ndarray]
    weights: np.ndarray
    bias: float
    prior: float

    def encode(self, x: np.ndarray) -> np.ndarray:
        """Cumulative indicators: one column for each edge that the feature exceeds."""
        return np.concatenate([x[:, [j]] > e[None, :] for j, e in enumerate(self.edges)], 1).astype(np.float64)

    def score(self, stats: np.ndarray) -> np.ndarray:
        z = self.encode(features(stats)) @ self.weights + self.bias if len(stats) else np.zeros(0)
        return 1 / (1 + np.exp(-np.clip(z, -60, 60)))


def fit(positive: np.ndarray, unlabelled: np.ndarray, prior: float) -> Model:
    """Minimise prior * R_p(+) + max(0, R_u(-) - prior * R_p(-)) of a logistic model over step functions of the features.

    When the negative part of the risk falls below zero, its gradient is reversed, which keeps the fit from learning the
    positives by heart. Without positives every score is the prior.
    """
    xp, xu = features(positive), features(unlabelled)
    pool = np.concatenate([xp, xu]) if len(xp) + len(xu) else np.zeros((1, FEATURES))
    grid = np.linspace(0, 1, STEPS + 1)[:-1]
    model = Model([np.unique(np.quantile(pool[:, j], grid)) for j in range(pool.shape[1])], np.zeros(0), 0.0, prior)
    p, u = model.encode(xp), model.encode(xu)
    model.weights = w = np.zeros(p.shape[1])
    model.bias = b = float(np.log(max(prior, 1e-3) / max(1 - prior, 1e-3)))
    if not len(p) or not len(u):
        return model
    theta, m, v = np.append(w, b), np.zeros(len(w) + 1), np.zeros(len(w) + 1)
    p, u = np.c_[p, np.ones(len(p))], np.c_[u, np.ones(len(u))]
    sigmoid = lambda z: 1 / (1 + np.exp(-np.clip(z, -60, 60)))
    for t in range(1, ROUNDS + 1):
        sp, su = sigmoid(p @ theta), sigmoid(u @ theta)
        positive_part = -prior * (p.T @ (1 - sp)) / len(p)
        negative_part = (u.T @ su) / len(u) - prior * (p.T @ sp) / len(p)
        risk = -np.log(1 - su + 1e-12).mean() + prior * np.log(1 - sp + 1e-12).mean()
        g = positive_part + negative_part if risk >= 0 else -negative_part
        g[:-1] += DECAY * theta[:-1]
        m, v = 0.9 * m + 0.1 * g, 0.999 * v + 0.001 * g * g
        theta = theta - RATE * (m / (1 - 0.9**t)) / (np.sqrt(v / (1 - 0.999**t)) + 1e-8)
    model.weights, model.bias = theta[:-1], float(theta[-1])
    return model


def sample(rows: DataFrame, id_col: str, limit: int, total: int) -> DataFrame:
    """About `limit` rows at most, chosen by a hash of the id."""
    h = F.pmod(F.xxhash64(F.col(id_col).cast("string"), F.lit("sample")), F.lit(1 << 30))
    return rows.where(h < int(min(1.0, limit / max(total, 1)) * (1 << 30)))


def labelled_stats(docs: DataFrame, labels: DataFrame, label_col: str, id_col: str, text_col: str, limit: int) -> tuple[np.ndarray, np.ndarray]:
    """STATS and label of a bounded sample of labelled rows (null labels and ids out; repeated rows count once each)."""
    known = labels.select(F.col(id_col), F.col(label_col).cast("int").alias("__label")).where(F.col(id_col).isNotNull() & F.col(label_col).isNotNull())
    picked = sample(known, id_col, limit, known.count())
    rows = with_stats(docs.select(F.col(id_col), F.col(text_col)).join(F.broadcast(picked), id_col), id_col, text_col, ("__label",)).orderBy(id_col, *STATS).toPandas()
    return rows[list(STATS)].to_numpy(np.int64), rows["__label"].to_numpy(np.int64)


def train(docs: DataFrame, labels: DataFrame, usable, label_col: str = "quality", id_col: str = "doc_id", text_col: str = "text", positives: int = POSITIVES, unlabelled: int = UNLABELLED) -> Model:
    """Fit on rows where `usable` (a condition on the id) holds. The class prior is the share of label 1 among them."""
    stats, y = labelled_stats(docs.where(usable), labels.where(usable), label_col, id_col, text_col, positives)
    rest = docs.where(usable)
    u = with_stats(sample(rest, id_col, unlabelled, rest.count()), id_col, text_col).orderBy(id_col, *STATS).select(*STATS).toPandas().to_numpy(np.int64)
    prior = float((y == 1).sum() + 1) / (len(y) + 2)
    return fit(stats[y == 1], u, prior)


def classify(docs: DataFrame, model: Model, id_col: str = "doc_id", text_col: str = "text", keep: tuple[str, ...] = ()) -> DataFrame:
    """(id, *keep, score, predicted) for every row; the score reads the text alone; null counts as empty. Repeated rows stay."""
    rows = docs.select(F.col(id_col), *keep, F.col(text_col).alias("__text"))
    kinds = dict(rows.dtypes)
    held = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator):
        import pyarrow as pa

        for batch in batches:
            *front, texts = batch.columns
            s = held.value.score(stats_of(texts.to_pylist()))
            yield pa.RecordBatch.from_arrays([*front, pa.array(s, pa.float64()), pa.array((s >= PREDICT_FROM).astype(np.int32), pa.int32())], names=[id_col, *keep, "score", "predicted"])

    return rows.mapInArrow(run, ", ".join(f"`{c}` {kinds[c]}" for c in (id_col, *keep)) + ", score double, predicted int")
