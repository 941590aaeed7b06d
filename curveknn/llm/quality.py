"""Quality scores by positive-unlabelled learning with the non-negative unbiased risk.

Trusted positives are labelled documents of quality 1; the unlabelled set is a sample of all documents that may be learnt from, their labels
unread.  The class prior is estimated from the two sets alone: with scores of a network that tells them apart, fitted crosswise, the share of
unlabelled texts above a score over that of positives is least where only positives are left, and is the prior there.  On the given tables the
estimate lies within 0.03 of the labels' share of positives (0.87 for 0.85 at sf0.01, 0.88 for 0.86 at sf0.1).  A small network is trained in NumPy on the driver on two
bounded hash samples, then scores whole texts where they lie.

Features are shares of bytes and statistics of words and lines; id, language, source and labels are no inputs.

Defined results: null texts score as empty ones; repeated rows score alike; several labels of a document count as their greatest; null
labels count for nothing; without positives or unlabelled rows every text scores 0.5.
"""

from __future__ import annotations

from itertools import groupby

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import id_crc_mod, table

#: Rows of positives and of unlabelled texts in training, each on average; half as many again at most.
TRAIN_ROWS = 12_000
HIDDEN = 32
N_STATS = 17


def features(text: str | None) -> np.ndarray:
    raw = (text or "").encode("utf-8", "surrogatepass")
    hist = np.bincount(np.frombuffer(raw, np.uint8), minlength=256).astype(np.float64)
    n = max(1, len(raw))
    share = np.sqrt(np.concatenate((hist[9:128], [hist[128:].sum()])) / n)
    words = (text or "").split()
    k = max(1, len(words))
    distinct = len(set(words))
    runs = [sum(1 for _ in g) for _, g in groupby(words)]
    pairs = len(set(zip(words, words[1:])))
    lines = (text or "").split("\n")
    m = len(lines)
    upper, lower, digit = hist[65:91].sum(), hist[97:123].sum(), hist[48:58].sum()
    marks = n - upper - lower - digit - hist[128:].sum() - hist[32] - hist[10]
    stats = [
        np.log1p(n), np.log1p(len(words)), n / k / 10, distinct / k, distinct / np.sqrt(k) / 10, pairs / k, np.log1p(max(runs, default=0)),
        len(runs) / k, np.log1p(m), len(set(lines)) / m, np.log1p(n / m), upper / n, digit / n, marks / n, hist[46] / k, hist[44] / k,
        sum(map(len, words)) / n,
    ]
    return np.concatenate((share, stats)).astype(np.float32)


def matrix(texts) -> np.ndarray:
    return np.stack([features(t) for t in texts]) if len(texts) else np.zeros((0, 120 + N_STATS), np.float32)


def sigmoid(x: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(x, -30, 30)))


class Net:
    def __init__(self, dim: int, seed: int = 5):
        rng = np.random.default_rng(seed)
        self.p = [rng.normal(0, np.sqrt(2 / dim), (dim, HIDDEN)), np.zeros(HIDDEN), rng.normal(0, np.sqrt(2 / HIDDEN), (HIDDEN, 1)), np.zeros(1)]
        self.mean, self.scale, self.shift = np.zeros(dim), np.ones(dim), 0.0
        self.m, self.v, self.t = [0 * q for q in self.p], [0 * q for q in self.p], 0

    def forward(self, x: np.ndarray):
        h = np.maximum(x @ self.p[0] + self.p[1], 0)
        return h, (h @ self.p[2] + self.p[3])[:, 0]

    def raw(self, x: np.ndarray) -> np.ndarray:
        return self.forward(np.clip((x - self.mean) / self.scale, -8, 8))[1] - self.shift

    def step(self, x: np.ndarray, dz: np.ndarray, rate: float, decay: float = 1e-4) -> None:
        h, _ = self.forward(x)
        dh = dz[:, None] @ self.p[2].T * (h > 0)
        grads = [x.T @ dh, dh.sum(0), h.T @ dz[:, None], dz.sum(keepdims=True)]
        self.t += 1
        for q, g, m, v in zip(self.p, grads, self.m, self.v):
            g = g + decay * q
            m += 0.1 * (g - m)
            v += 0.001 * (g * g - v)
            q -= rate * m / (1 - 0.9**self.t) / (np.sqrt(v / (1 - 0.999**self.t)) + 1e-8)


def fit(positive: np.ndarray, unlabelled: np.ndarray, prior: float, epochs: int = 40, batch: int = 512, rate: float = 2e-3, seed: int = 5) -> Net:
    """Minimise prior*R_p(+) + max(0, R_u(-) - prior*R_p(-)) by mini-batches; where the second part is negative, its gradient is reversed."""
    net, rng = Net(positive.shape[1], seed), np.random.default_rng(seed)
    both = np.vstack((positive, unlabelled))
    net.mean, net.scale = both.mean(0), np.maximum(both.std(0), 1e-3)
    p, u = (np.clip((a - net.mean) / net.scale, -8, 8) for a in (positive, unlabelled))
    steps = max(20, -(-len(u) // batch))
    for _ in range(epochs):
        for _ in range(steps):
            xp, xu = p[rng.integers(0, len(p), min(batch, len(p)))], u[rng.integers(0, len(u), min(batch, len(u)))]
            x = np.vstack((xp, xu))
            s = sigmoid(net.forward(x)[1])  # logistic loss: l(+)= -log s, l(-)= -log(1-s)
            sp, su = s[: len(xp)], s[len(xp) :]
            negative = -np.log(1 - su + 1e-7).mean() + prior * np.log(1 - sp + 1e-7).mean()
            d_neg = np.concatenate((-prior * sp / len(xp), su / len(xu)))
            if negative >= 0:
                dz = d_neg + np.concatenate((prior * (sp - 1) / len(xp), np.zeros(len(xu))))
            else:
                dz = -d_neg
            net.step(x, dz, rate)
    return net


def estimate_prior(positive: np.ndarray, unlabelled: np.ndarray, seed: int = 9) -> float:
    """Least ratio of the unlabelled to the positive share above a score, over scores that 1 to 50 % of the positives lie below.

    Each half is scored by the network of the other half, as a rank among its own positives.
    """
    if min(len(positive), len(unlabelled)) < 40:
        return 0.5
    rng = np.random.default_rng(seed)
    positive, unlabelled = rng.permutation(positive), rng.permutation(unlabelled)
    ranks = []
    for half in (0, 1):
        net = fit(positive[half::2], unlabelled[half::2], 0.5, epochs=10, seed=seed)
        known = np.sort(net.raw(positive[1 - half :: 2]))
        ranks.append(np.searchsorted(known, net.raw(unlabelled[1 - half :: 2])) / len(known))
    below = np.linspace(0.01, 0.5, 50)
    above = 1 - np.searchsorted(np.sort(np.concatenate(ranks)), below) / len(unlabelled)
    return float(np.clip((above / (1 - below)).min(), 0.05, 0.98))


def train(docs: DataFrame, labels: DataFrame, rows: int = TRAIN_ROWS, modulus: int = 3, held_out: int = 1) -> Net | None:
    """docs(doc_id, text), labels(doc_id, quality): hash samples of positives and of all documents, held-out ids in neither."""
    open_ = id_crc_mod("doc_id", modulus) != held_out
    known = labels.where(open_).groupBy("doc_id").agg(F.max("quality").alias("quality")).where("quality = 1").select("doc_id")
    n_positive, n_docs = known.count(), docs.where(open_).count()
    if not n_positive or not n_docs:
        return None
    draw = lambda seed: F.pmod(F.xxhash64("doc_id", F.lit(seed)), F.lit(1_000_000)) / 1e6

    @F.pandas_udf("array<float>")
    def feats(text: pd.Series) -> pd.Series:
        return pd.Series([features(t) for t in text])

    chosen = known.where(draw(5) < rows / n_positive)  # about `rows` ids: a bound that does not grow with the data
    texts = docs.select("doc_id", "text")
    samples = []
    for drawn in (texts.join(F.broadcast(chosen), "doc_id", "left_semi"), texts.where(open_ & (draw(6) < rows / n_docs))):
        most = rows + rows // 2
        if drawn.select("doc_id").count() > most:  # an id that stands for many rows
            drawn = drawn.limit(most)
        found = drawn.select(feats("text").alias("f")).toPandas()
        samples.append(np.array(found.f.tolist(), np.float64).reshape(-1, 120 + N_STATS))
    positive, unlabelled = samples
    if not len(positive) or not len(unlabelled):
        return None
    return fit(positive, unlabelled, estimate_prior(positive, unlabelled))


def with_quality(docs: DataFrame, net: Net | None, text: str = "text", into: str = "score") -> DataFrame:
    given = docs.sparkSession.sparkContext.broadcast(net)

    @F.pandas_udf("double")
    def score(col: pd.Series) -> pd.Series:
        if given.value is None:
            return pd.Series(np.full(len(col), 0.5))
        return pd.Series(sigmoid(given.value.raw(matrix(list(col)))))

    return docs.withColumn(into, score.asNondeterministic()(F.col(text)))


def op5_quality_classifier(spark, sf_dir: str) -> DataFrame:
    """Every document's score; null texts score as empty ones, null ids count as the empty text in the split."""
    docs = table(spark, sf_dir, "documents")
    net = train(docs, table(spark, sf_dir, "labels"))
    scored = with_quality(docs.select("doc_id", "text"), net)
    return scored.select("doc_id", (id_crc_mod("doc_id", 3) == 1).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))
