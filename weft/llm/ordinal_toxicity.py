"""Toxicity as ordinal severity by a cumulative-link model (operator 2).

P(grade >= k) = sigmoid(score - threshold_k), with one weight vector for all grades and ordered
thresholds (the first one free, the others by positive steps). Features are the distinct words of a
text and the heads of its longer words (letters only, lower case, hashed to 2**18), of which the fit keeps those whose
presence in the sample is tied to some step of the grades (chi-square, enough documents). The output is the expected
severity: the least grade, and for each step its height times P(grade >= k).

Grades are those of the labels, as they are: any whole numbers, one threshold for each step between those that occur. The
given labels only tell toxic or not, so the registered query learns one threshold, and its severity is the probability
of being toxic; nothing in them says how severe a toxic text is, and no grade is made up. The fit uses a bounded sample of
labelled rows (``sample``); scoring is a map over all documents. The weights sent to the tasks are one array of fixed size.

Edge cases: null and blank texts have no features and the severity of the thresholds alone; repeated rows
get equal severity; a document with several labels has the greatest; a null doc_id is carried; other columns are ignored; an
empty table gives an empty result; without labels of two kinds no document is toxic.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from weft.llm.common import NOT_LETTERS, U64, blocks, heads, over_batches, words
from weft.llm.labelled import labelled_sample

BUCKETS = 1 << 18
#: Lengths in bytes of the word heads, for words with endings.
HEADS = (3, 4, 5, 6, 7, 8)


def presence(data: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(feature numbers, text numbers) of the distinct words and word heads of each text of a block."""
    h, counts, starts, ends = words(data, offs, breaks=NOT_LETTERS)
    text = np.repeat(np.arange(len(counts)), counts)
    every, texts = [h], [text]
    for size in HEADS:
        at, more = heads(data, starts, ends, size)
        every.append(more)
        texts.append(text[at])
    h, text = np.concatenate(every), np.concatenate(texts)
    pair = np.unique(text.astype(np.int64) * BUCKETS + (h % U64(BUCKETS)).astype(np.int64))
    return pair % BUCKETS, pair // BUCKETS


@dataclass
class Model:
    """``levels`` are the grades, ``thresholds`` one for each step between them."""

    weights: np.ndarray
    thresholds: np.ndarray
    levels: np.ndarray
    cut: float

    def severity(self, scores: np.ndarray) -> np.ndarray:
        above = 1 / (1 + np.exp(np.clip(self.thresholds[None, :] - scores[:, None], -50, 50)))
        return self.levels[0] + above @ np.diff(self.levels)

    def block(self, data: np.ndarray, offs: np.ndarray) -> np.ndarray:
        f, t = presence(data, offs)
        return self.severity(np.bincount(t, self.weights[f], len(offs) - 1))


def chi_square(feature: np.ndarray, row: np.ndarray, label: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(statistic signed by direction, documents with it) of each feature's presence against a 0/1 label."""
    n, pos = len(label), label.sum()
    df = np.bincount(feature, minlength=BUCKETS)
    a = np.bincount(feature, label[row], BUCKETS)
    expected = df * pos / max(n, 1)
    with np.errstate(divide="ignore", invalid="ignore"):
        chi = n * (a * (n - pos - (df - a)) - (df - a) * (pos - a)) ** 2 / (df * (n - df) * pos * (n - pos))
    return np.where(np.isfinite(chi), chi, 0.0) * np.sign(a - expected), df


def thresholds_of(params: np.ndarray, steps: int) -> np.ndarray:
    """The last ``steps`` parameters are the first threshold and the logarithms of the distances to the next ones."""
    own = params[len(params) - steps :]
    return own[0] + np.concatenate([[0.0], np.cumsum(np.exp(own[1:]))])


def likelihood(params: np.ndarray, feature: np.ndarray, row: np.ndarray, grade: np.ndarray, steps: int, l2: float) -> tuple[float, np.ndarray]:
    """(mean log-likelihood of grades 0 .. steps less the penalty of the weights, its gradient) of presence pairs."""
    many, n = len(params) - steps, len(grade)
    w, thresholds = params[:many], thresholds_of(params, steps)
    score = np.bincount(row, w[feature], n)
    p = 1 / (1 + np.exp(-np.clip(score[:, None] - thresholds[None, :], -50, 50)))
    # P(grade = k) as differences of the cumulative probabilities
    wide = np.concatenate([np.ones((n, 1)), p, np.zeros((n, 1))], axis=1)
    at = np.arange(n)
    up, down = wide[at, grade], wide[at, grade + 1]
    like = np.maximum(up - down, 1e-12)
    du, dd = up * (1 - up) / like, down * (1 - down) / like
    g_score = du - dd
    g_t = np.stack([np.where(grade == k + 1, -du, 0).sum() + np.where(grade == k, dd, 0).sum() for k in range(steps)])
    gaps = np.exp(params[many + 1 :])
    grad = np.concatenate([np.bincount(feature, g_score[row], many) - l2 * n * w, [g_t.sum()], [g_t[k + 1 :].sum() * gaps[k] for k in range(steps - 1)]]) / n
    return float(np.log(like).mean() - l2 / 2 * (w**2).sum()), grad


def fit(feature: np.ndarray, row: np.ndarray, grades: np.ndarray, least: int = 5, rounds: int = 400, l2: float = 1e-4, rate: float = 0.1) -> Model:
    """Fit to presence pairs (feature, row) with a grade for each row, by Adam on the likelihood."""
    weights = np.zeros(BUCKETS)
    levels, grade = np.unique(grades, return_inverse=True)
    if len(levels) < 2:
        return Model(weights, np.full(1, 30.0), np.array([0.0, 1.0]), 2.0)
    steps = len(levels) - 1
    tied, df = np.zeros(BUCKETS), None
    for k in range(1, steps + 1):
        chi, df = chi_square(feature, row, (grade >= k).astype(np.int64))
        tied = np.maximum(tied, np.abs(chi))
    telling = np.flatnonzero((tied > 30) & (df >= least))
    place = np.full(BUCKETS, -1)
    place[telling] = np.arange(len(telling))
    on = place[feature] >= 0
    f, r = place[feature[on]], row[on]
    params = np.concatenate([np.zeros(len(telling)), [2.0], np.zeros(steps - 1)])
    m, v = 0.0, 0.0
    for step in range(1, rounds + 1):
        _, grad = likelihood(params, f, r, grade, steps, l2)
        m, v = 0.9 * m + 0.1 * grad, 0.999 * v + 0.001 * grad**2
        params = params + rate * (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.999**step)) + 1e-8)
    weights[telling] = params[: len(telling)]
    model = Model(weights, thresholds_of(params, steps), levels.astype(float), 0.0)
    severity = model.severity(np.bincount(r, weights[telling][f], len(grade)))
    # the cut above the least grade with the most labelled rows on their side
    toxic = grade > 0
    order = np.argsort(severity)
    right = np.concatenate([[toxic.sum()], toxic.sum() + np.cumsum(np.where(toxic[order], -1, 1))])
    best = int(np.argmax(right))
    edges = np.concatenate([[severity[order[0]] - 1e-6], severity[order], [severity[order[-1]] + 1e-6]])
    model.cut = float((edges[best] + edges[best + 1]) / 2)
    return model


def train(docs: DataFrame, labels: DataFrame, sample: int = 12000, grade: str = "toxic") -> Model:
    """Model of the grades in a column of the labels."""
    rows = labelled_sample(docs, labels.select("doc_id", F.col(grade).alias("toxic")).where("toxic is not null"), sample)

    def run(batch):
        for i, j, data, offs in blocks(batch.column(0)):
            f, t = presence(data, offs)
            yield {"toxic": batch.column(1).slice(i, j - i), "features": np.split(f.astype(np.int32), np.flatnonzero(np.diff(t)) + 1) if len(np.unique(t)) == j - i else [f[t == k].astype(np.int32) for k in range(j - i)]}

    got = over_batches(rows.select("text", F.col("toxic").cast("int").alias("toxic")), run, "toxic int, features array<int>").toArrow()
    size = [len(x) for x in got.column("features").to_pylist()]
    flat = got.column("features").combine_chunks().values.to_numpy(zero_copy_only=False) if got.num_rows else np.zeros(0, np.int32)
    return fit(flat.astype(np.int64), np.repeat(np.arange(len(size)), size), got.column("toxic").to_numpy().astype(np.int64))


def score(docs: DataFrame, model: Model) -> DataFrame:
    """doc_id, severity (expected grade), toxic; one row per row of docs."""

    def run(batch):
        for i, j, data, offs in blocks(batch.column(1)):
            s = model.block(data, offs)
            yield {"doc_id": batch.column(0).slice(i, j - i), "severity": s, "toxic": s > model.cut}

    return over_batches(docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")), run, "doc_id long, severity double, toxic boolean")
