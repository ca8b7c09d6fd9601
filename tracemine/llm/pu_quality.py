"""Quality scores by positive-unlabelled learning.

Trusted positives are labelled documents of good quality; every other learning document is
unlabelled web text. A network minimises the non-negative unbiased risk: the unlabelled
loss less the positives' share of it never falls below zero, or the step is taken back. The
share of positives in unlabelled text (the class prior) is estimated first, as the least
ratio of unlabelled to positive mass above a score of a positive-against-unlabelled model.

Features are statistics of the whole text: byte shares and shapes of words, lines and
repeats. Labels, language, source and ids are no features. The learning sample is bounded
(``MAX_POSITIVE``, ``MAX_UNLABELLED`` rows, by hash of the id); scores cover all texts.

Edge cases: null and empty texts have zero features and still get a score; documents with
several label rows count as positive if any row says so, null labels say nothing; without
positives or unlabelled rows the score is the constant prior.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tracemine.llm import textkit as tk
from tracemine.llm.common import stage, texts

MAX_POSITIVE = 6_000
MAX_UNLABELLED = 12_000
HIDDEN = 24
SHAPES = 12
FEATURES = 129 + SHAPES


def features(data: np.ndarray, at: np.ndarray) -> np.ndarray:
    """One row of features for each text of a slice."""
    n = len(at) - 1
    size = np.maximum(np.diff(at), 1).astype(float)
    byte_row = np.repeat(np.arange(n), np.diff(at))
    folded = np.minimum(data, 128)
    share = np.bincount(byte_row * 129 + folded, minlength=n * 129).reshape(n, 129) / size[:, None]
    start, end, row = tk.words(data, at)
    count = np.maximum(np.bincount(row, minlength=n), 1).astype(float)
    length = (end - start).astype(float)
    h = tk.word_hashes(data, start, end, fold=True)
    mean = np.bincount(row, weights=length, minlength=n) / count
    spread = np.sqrt(np.maximum(np.bincount(row, weights=length**2, minlength=n) / count - mean**2, 0))
    out = np.zeros((n, SHAPES))
    out[:, 0] = np.log1p(np.bincount(row, minlength=n))
    out[:, 1], out[:, 2] = mean, spread
    if len(row) > 1:
        near = (row[1:] == row[:-1]) & (h[1:] == h[:-1])
        out[:, 3] = np.bincount(row[1:], weights=near, minlength=n) / count
    if len(row) > 2:
        two = (row[2:] == row[:-2]) & (h[2:] == h[:-2])
        out[:, 4] = np.bincount(row[2:], weights=two, minlength=n) / count
    order = np.lexsort((h, row))
    if len(row):
        fresh = np.r_[True, (h[order][1:] != h[order][:-1]) | (row[order][1:] != row[order][:-1])]
        out[:, 5] = np.bincount(row[order], weights=fresh, minlength=n) / count
        run = np.diff(np.append(np.flatnonzero(fresh), len(row)))
        top = np.zeros(n)
        np.maximum.at(top, row[order][fresh], run)
        out[:, 6] = top / count
        first, last = data[start], data[end - 1]
        upper = (first >= 65) & (first <= 90)
        out[:, 7] = np.bincount(row, weights=upper, minlength=n) / count
        shout = upper & (data[np.minimum(start + 1, end - 1)] >= 65) & (data[np.minimum(start + 1, end - 1)] <= 90)
        out[:, 8] = np.bincount(row, weights=shout, minlength=n) / count
        plain = ((last | 32) >= 97) & ((last | 32) <= 122) | (last >= 128)
        out[:, 9] = np.bincount(row, weights=plain, minlength=n) / count
        out[:, 10] = np.bincount(row, weights=length <= 3, minlength=n) / count
    lines = np.bincount(byte_row[data == 10], minlength=n) if len(data) else np.zeros(n)
    out[:, 11] = np.log1p(count / (lines + 1))
    return np.concatenate([np.sqrt(share), out], axis=1).astype(np.float32)


@dataclass
class Model:
    mean: np.ndarray
    scale: np.ndarray
    layers: list[np.ndarray]
    prior: float

    def score(self, x: np.ndarray) -> np.ndarray:
        z = np.clip((x - self.mean) / self.scale, -6, 6)
        return 1 / (1 + np.exp(-np.clip(_forward(self.layers, z)[0], -30, 30)))


def _forward(layers: list[np.ndarray], x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    w, b, v, c = layers
    h = np.maximum(x @ w + b, 0)
    return h @ v + c[0], h


def _backward(layers: list[np.ndarray], x: np.ndarray, h: np.ndarray, g: np.ndarray) -> list[np.ndarray]:
    """Gradients for the output gradients ``g``."""
    w, b, v, c = layers
    back = np.outer(g, v) * (h > 0)
    return [x.T @ back, back.sum(axis=0), h.T @ g, np.array([g.sum()])]


class _Adam:
    def __init__(self, layers: list[np.ndarray], rate: float, decay: float):
        self.m = [np.zeros_like(p) for p in layers]
        self.v = [np.zeros_like(p) for p in layers]
        self.rate, self.decay, self.t = rate, decay, 0

    def step(self, layers: list[np.ndarray], grads: list[np.ndarray]) -> None:
        self.t += 1
        for i, (p, g) in enumerate(zip(layers, grads, strict=True)):
            g = g + self.decay * p
            self.m[i] = 0.9 * self.m[i] + 0.1 * g
            self.v[i] = 0.999 * self.v[i] + 0.001 * g * g
            p -= self.rate * (self.m[i] / (1 - 0.9**self.t)) / (np.sqrt(self.v[i] / (1 - 0.999**self.t)) + 1e-8)


def _sigmoid(f: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(f, -30, 30)))


def _train(positive: np.ndarray, unlabelled: np.ndarray, prior: float | None, epochs: int, seed: int) -> list[np.ndarray]:
    """``prior`` None: positives against unlabelled. Else the non-negative risk with it."""
    rng = np.random.default_rng(seed)
    d = positive.shape[1]
    layers = [rng.normal(0, np.sqrt(2 / d), (d, HIDDEN)), np.zeros(HIDDEN), rng.normal(0, np.sqrt(2 / HIDDEN), HIDDEN), np.zeros(1)]
    opt = _Adam(layers, 3e-3, 1e-4)
    batches = max(1, len(unlabelled) // 512)
    for _ in range(epochs):
        ps, us = rng.permutation(len(positive)), rng.permutation(len(unlabelled))
        for p_at, u_at in zip(np.array_split(np.resize(ps, max(len(ps), batches)), batches), np.array_split(us, batches), strict=True):
            xp, xu = positive[p_at], unlabelled[u_at]
            fp, hp = _forward(layers, xp)
            fu, hu = _forward(layers, xu)
            # Logistic loss: for the positive class log(1 + e^-f), for the negative log(1 + e^f).
            if prior is None:
                grads = [a + b for a, b in zip(_backward(layers, xp, hp, (_sigmoid(fp) - 1) / len(fp)), _backward(layers, xu, hu, _sigmoid(fu) / len(fu)), strict=True)]
            else:
                negative = np.logaddexp(0, fu).mean() - prior * np.logaddexp(0, fp).mean()
                g_neg_u = _backward(layers, xu, hu, _sigmoid(fu) / len(fu))
                g_neg_p = _backward(layers, xp, hp, -prior * _sigmoid(fp) / len(fp))
                if negative >= 0:
                    g_pos = _backward(layers, xp, hp, prior * (_sigmoid(fp) - 1) / len(fp))
                    grads = [a + b + c for a, b, c in zip(g_pos, g_neg_u, g_neg_p, strict=True)]
                else:
                    grads = [-(a + b) for a, b in zip(g_neg_u, g_neg_p, strict=True)]
            opt.step(layers, grads)
    return layers


def estimate_prior(positive: np.ndarray, unlabelled: np.ndarray, confidence: float = 0.1) -> float:
    """The least upper bound on the ratio of unlabelled to positive mass in a top score range."""
    cut = np.sort(positive)[::-1]
    q_p = (np.arange(len(cut)) + 1) / len(cut)
    q_u = 1 - np.searchsorted(np.sort(unlabelled), cut, side="left") / len(unlabelled)
    slack = np.sqrt(np.log(4 / confidence) / 2) * (1 / np.sqrt(len(positive)) + 1 / np.sqrt(len(unlabelled)))
    at = int(np.argmin((q_u + slack) / q_p))
    return float(np.clip(q_u[at] / q_p[at], 0.05, 0.98))


def fit(positive: np.ndarray, unlabelled: np.ndarray, seed: int = 3) -> Model:
    both = np.concatenate([positive, unlabelled]) if len(positive) + len(unlabelled) else np.zeros((1, FEATURES), np.float32)
    mean, scale = both.mean(axis=0), both.std(axis=0) + 1e-3
    flat = [np.zeros((FEATURES, HIDDEN)), np.zeros(HIDDEN), np.zeros(HIDDEN), np.zeros(1)]
    if len(positive) < 2 or len(unlabelled) < 2:
        return Model(mean, scale, flat, 0.5)
    p, u = (np.clip((x - mean) / scale, -6, 6).astype(np.float64) for x in (positive, unlabelled))
    half_p, half_u = len(p) // 2, len(u) // 2
    apart = _train(p[:half_p], u[:half_u], None, 12, seed)
    prior = estimate_prior(_forward(apart, p[half_p:])[0], _forward(apart, u[half_u:])[0])
    rounds = int(np.clip(60_000 / max(len(u), 1), 20, 60))
    return Model(mean, scale, _train(p, u, prior, rounds, seed + 1), prior)


def held_out(doc_id: Column) -> Column:
    return F.coalesce(F.pmod(F.crc32(doc_id.cast("string")), F.lit(5)) == 0, F.lit(False))


def _collect_features(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        rows = [f for _, _, data, at in tk.slices(batch["text"]) for f in features(data, at)]
        yield pa.RecordBatch.from_arrays([batch["positive"], batch["order"], pa.array([f.tobytes() for f in rows], pa.binary())], names=["positive", "order", "x"])


def learning_sample(docs: DataFrame, labels: DataFrame) -> tuple[np.ndarray, np.ndarray]:
    """Features of the bounded samples of positives and of unlabelled documents."""
    known = labels.select(F.col("doc_id").cast("long").alias("doc_id"), "quality").groupBy("doc_id").agg(F.max("quality").alias("quality"))
    order = F.xxhash64(F.lit(17), "doc_id")
    split = texts(docs).where(F.col("doc_id").isNotNull() & ~held_out(F.col("doc_id")))
    ids = split.select("doc_id").join(known, "doc_id", "left").withColumn("order", order)
    # Texts known to be bad stay: the unlabelled sample has the corpus's mixture.
    ids = ids.withColumn("positive", F.coalesce(F.col("quality") == 1, F.lit(False)))
    count = {r["positive"]: r["n"] for r in ids.groupBy("positive").agg(F.count("*").alias("n")).collect()}
    keep = F.lit(False)
    for flag, bound in ((True, MAX_POSITIVE), (False, MAX_UNLABELLED)):
        part = min(1.0, bound / max(count.get(flag, 0), 1))
        keep = keep | ((F.col("positive") == F.lit(flag)) & (F.pmod("order", F.lit(1 << 30)) < int(part * (1 << 30))))
    chosen = ids.where(keep).select("doc_id", "positive", "order")
    # At most MAX_POSITIVE + MAX_UNLABELLED ids, up to the spread of the hash.
    rows = split.join(F.broadcast(chosen), "doc_id").select("positive", "order", "text")
    got = stage(rows, _collect_features, "positive boolean, order long, x binary").toArrow()
    # The same order whatever the partitions: training is repeatable.
    x = np.frombuffer(b"".join(got["x"].to_pylist()), np.float32).reshape(-1, FEATURES)
    at = np.argsort(got["order"].to_numpy(), kind="stable")
    flags = got["positive"].to_numpy(zero_copy_only=False).astype(bool)[at]
    return x[at][flags], x[at][~flags]


def _scorer(shared):
    def score(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = shared.value
        for batch in batches:
            found = [model.score(features(data, at)) for _, _, data, at in tk.slices(batch["text"])]
            out = np.concatenate(found) if found else np.zeros(0)
            yield pa.RecordBatch.from_arrays([batch["doc_id"], pa.array(out.astype(np.float64))], names=["doc_id", "score"])

    return score


def score_documents(docs: DataFrame, labels: DataFrame, threshold: float = 0.3) -> DataFrame:
    """doc_id, held_out, score (0 to 1) and predicted (1 if score >= threshold) of every document."""
    spark = docs.sparkSession
    model = fit(*learning_sample(docs, labels))
    shared = spark.sparkContext.broadcast(model)
    scored = stage(texts(docs), _scorer(shared), "doc_id long, score double")
    return scored.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"))
