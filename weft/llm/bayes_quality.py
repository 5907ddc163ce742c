"""Quality by hierarchical empirical Bayes (operator 9).

A document classifier (logistic, over ratios of characters, words and lines, fitted on a bounded sample
of labelled rows) gives each text's evidence. Sites and their parts add what is known of their other
documents: the mean evidence of a host's other documents is shrunk towards the global mean, that of a path's other
documents within the host towards the host, each with the strength that the spread between groups calls for
(method of moments). A document's posterior odds are its evidence times the odds of its path against the global ones;
its own evidence counts once, so a document alone on its site has the global prior.

All statistics are grouped sums over all documents, combined before the shuffle; only three numbers a
level come to the driver. The table of hosts grows with the data and is joined, not broadcast by force.
For the documents table, the host is ``source`` and the path ``lang``.

Edge cases: null and blank texts get the features of an empty text and are rejected; null hosts and paths
are groups of their own; repeated rows count each; a null doc_id is carried; other columns are ignored; an
empty table gives an empty result; without labels of both kinds the evidence is even and all is kept.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from weft.llm.common import blocks, over_batches, shared_dir, stored, words
from weft.llm.labelled import labelled_sample

_KIND = np.zeros((5, 256))
_KIND[0, 65:91] = 1  # capitals
_KIND[1, 48:58] = 1  # digits
_KIND[2, [b for b in range(33, 127) if not chr(b).isalnum() and chr(b) not in ".,"]] = 1  # symbols
_KIND[3, 10] = 1  # line ends
_KIND[4, [46, 44]] = 1  # stops and commas
FEATURES = 12


def features(data: np.ndarray, offs: np.ndarray) -> np.ndarray:
    """Ratios that describe each text of a block, FEATURES a row."""
    size = np.diff(offs)
    n = len(size)
    x = np.zeros((n, FEATURES))
    if not len(data):
        return x
    some = np.flatnonzero(size)
    for k in range(5):
        x[some, k] = np.add.reduceat(_KIND[k][data], offs[some]) / size[some]
    h, counts, starts, ends = words(data, offs)
    text = np.repeat(np.arange(n), counts)
    full = np.maximum(counts, 1)
    letters = ends - starts
    x[:, 5] = np.bincount(text, letters, n) / full / 10
    x[:, 6] = np.bincount(text, letters > 20, n) / full
    once = np.zeros(n)
    if len(h):
        order = np.lexsort((h, text))
        new = np.concatenate([[True], (h[order][1:] != h[order][:-1]) | (text[order][1:] != text[order][:-1])])
        once = np.bincount(text[order], new, n)
    x[:, 7] = 1 - once / full
    x[:, 8] = np.log1p(counts) / 10
    x[:, 9] = (counts < 20) * 1.0
    # lines: share of repeated ones
    breaks = np.zeros(256, bool)
    breaks[10] = True
    lh, lcounts, _, _ = words(data, offs, breaks=breaks)
    ltext = np.repeat(np.arange(n), lcounts)
    if len(lh):
        order = np.lexsort((lh, ltext))
        new = np.concatenate([[True], (lh[order][1:] != lh[order][:-1]) | (ltext[order][1:] != ltext[order][:-1])])
        x[:, 10] = 1 - np.bincount(ltext[order], new, n) / np.maximum(lcounts, 1)
    x[:, 11] = np.bincount(text, _KIND[2][data[ends - 1]], n) / full if len(h) else 0
    return x


@dataclass
class Classifier:
    weights: np.ndarray
    bias: float
    mean: np.ndarray
    scale: np.ndarray

    def evidence(self, x: np.ndarray) -> np.ndarray:
        return np.clip((x - self.mean) / self.scale @ self.weights + self.bias, -20, 20)


def fit(x: np.ndarray, good: np.ndarray, steps: int = 500, l2: float = 1e-3) -> Classifier:
    """Logistic regression with squares of the features, by Newton steps."""
    x = np.concatenate([x, x**2], axis=1) if len(x) else np.zeros((0, 2 * FEATURES))
    if not len(good) or good.min() == good.max():
        return Classifier(np.zeros(2 * FEATURES), 0.0, np.zeros(2 * FEATURES), np.ones(2 * FEATURES))
    mean, scale = x.mean(axis=0), x.std(axis=0) + 1e-3
    z = np.concatenate([(x - mean) / scale, np.ones((len(x), 1))], axis=1)
    w = np.zeros(z.shape[1])
    ridge = np.full(len(w), l2 * len(x))
    ridge[-1] = 1e-6
    for _ in range(min(steps, 30)):
        p = 1 / (1 + np.exp(-np.clip(z @ w, -30, 30)))
        g = z.T @ (good - p) - ridge * w
        hess = (z * (p * (1 - p))[:, None]).T @ z + np.diag(ridge)
        step = np.linalg.solve(hess, g)
        w = w + step * min(1.0, 5.0 / (np.abs(step).max() + 1e-9))
        if np.abs(step).max() < 1e-6:
            break
    return Classifier(w[:-1], float(w[-1]), mean, scale)


def train(docs: DataFrame, labels: DataFrame, sample: int = 8000) -> Classifier:
    rows = labelled_sample(docs, labels.select("doc_id", "quality").where("quality is not null"), sample)

    def run(batch):
        for i, j, data, offs in blocks(batch.column(0)):
            yield {"quality": batch.column(1).slice(i, j - i), "x": list(features(data, offs))}

    got = over_batches(rows.select("text", F.col("quality").cast("int").alias("quality")), run, "quality int, x array<double>").toArrow()
    x = got.column("x").combine_chunks().values.to_numpy(zero_copy_only=False).reshape(-1, FEATURES) if got.num_rows else np.zeros((0, FEATURES))
    return fit(x, got.column("quality").to_numpy().astype(float))


def evidence(docs: DataFrame, model: Classifier, host: str = "source", path: str = "lang", keys: tuple[str, ...] = ()) -> DataFrame:
    """doc_id, host, path, evidence (log odds), p of every document, and the string columns in keys; an empty text has the
    least evidence."""

    def run(batch):
        for i, j, data, offs in blocks(batch.column(3)):
            x = features(data, offs)
            e = model.evidence(np.concatenate([x, x**2], axis=1))
            if model.weights.any():
                e[x[:, 8] == 0] = -20
            yield {"doc_id": batch.column(0).slice(i, j - i), "host": batch.column(1).slice(i, j - i), "path": batch.column(2).slice(i, j - i), "evidence": e, "p": 1 / (1 + np.exp(-e))} | {c: batch.column(4 + k).slice(i, j - i) for k, c in enumerate(keys)}

    cols = [F.col("doc_id").cast("long").alias("doc_id"), *[F.coalesce(F.col(c).cast("string"), F.lit("")).alias(n) for c, n in ((host, "host"), (path, "path"))], F.col("text").cast("string").alias("text")]
    return over_batches(docs.select(*cols, *keys), run, "doc_id long, host string, path string, evidence double, p double" + "".join(f", {c} string" for c in keys))


def _strength(groups: DataFrame, centre) -> float:
    """Prior weight by the method of moments: how much group means spread beyond their sampling error. groups: n, k, centre."""
    r = groups.where("n > 1").agg(F.sum("n").alias("n"), F.sum(F.col("n") * (F.col("k") / F.col("n") - centre) ** 2).alias("ss"), F.count("*").alias("g"), F.sum(centre * (1 - centre)).alias("v")).first()
    if not r.g or not r.n:
        return 1e6
    v = max(r.v / r.g, 1e-6)
    between = max((r.ss - r.g * v) / r.n, 1e-6)
    return float(min(max(v / between - 1, 1.0), 1e6))


def posterior(scored: DataFrame) -> DataFrame:
    """scored and site_p, path_p, posterior, keep."""
    whole = scored.agg(F.count("*").alias("n"), F.sum("p").alias("k")).first()
    mu = min(max((whole.k or 0.0) / whole.n if whole.n else 0.5, 1e-6), 1 - 1e-6)
    paths = scored.groupBy("host", "path").agg(F.count("*").alias("n"), F.sum("p").alias("k"))
    hosts = paths.groupBy("host").agg(F.sum("n").alias("n"), F.sum("k").alias("k"))
    a = _strength(hosts, F.lit(mu))
    mean = lambda n, k, prior, weight: (k + weight * prior) / (n + weight)
    inner = paths.join(hosts.select("host", F.col("n").alias("host_n"), F.col("k").alias("host_k")), "host")
    b = _strength(inner.withColumn("site", mean(F.col("host_n"), F.col("host_k"), mu, a)), F.col("site"))
    out = scored.join(inner, ["host", "path"])
    # without the document itself
    site = mean(F.col("host_n") - 1, F.col("host_k") - F.col("p"), mu, a)
    out = out.withColumn("site_p", site).withColumn("path_p", mean(F.col("n") - 1, F.col("k") - F.col("p"), F.col("site_p"), b)).drop("host_n", "host_k", "n", "k")
    odds = lambda c: F.ln(F.least(F.greatest(c, F.lit(1e-6)), F.lit(1 - 1e-6)) / (1 - F.least(F.greatest(c, F.lit(1e-6)), F.lit(1 - 1e-6))))
    total = F.col("evidence") + odds(F.col("path_p")) - odds(F.lit(mu))
    return out.withColumn("posterior", 1 / (1 + F.exp(-total))).withColumn("keep", F.col("posterior") >= 0.5)


def quality(docs: DataFrame, labels: DataFrame, sample: int = 8000, host: str = "source", path: str = "lang", keys: tuple[str, ...] = ()) -> DataFrame:
    """doc_id, host, path, evidence, p, site_p, path_p, posterior, keep, and the string columns in keys; one row per row of docs."""
    scored = stored(evidence(docs, train(docs, labels, sample), host, path, keys), "evidence", shared_dir(docs.sparkSession))
    return posterior(scored)
