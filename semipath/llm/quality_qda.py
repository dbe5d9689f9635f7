"""Quality classifier: regularised quadratic discriminant over transformed document statistics.

Each text gives a vector of counts and ratios, squeezed by logarithms and square roots. Training
needs only the number, sum and outer-product sum of the vectors of each class, which tasks add up
before anything leaves them; so all labelled rows take part at any size and the driver sees one
small matrix a task. Class covariances are shrunk towards the pooled one and that towards its
mean variance. Scores are posteriors from the difference of the two log-densities, with Mahalanobis
distances by triangular solves with Cholesky factors kept with the model.

Defined cases: a null or empty text has the vector of an empty text; ids and labels may repeat (a
repeated label counts again); labels other than 0 and 1 are left out; with labels of one class only
every score is that class; without labels every score is 0.5; other columns are ignored.
"""

from __future__ import annotations

import math
import re
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..runtime import cut
from .common import by_batch, pick

STATISTICS = (
    "log_chars", "log_words", "word_length", "symbols", "bangs", "pipes", "upper", "digits", "marks", "distinct_words",
    "same_neighbours", "distinct_windows", "dup_lines", "log_line_words", "long_words", "short_words",
)
#: Character groups that the statistics count.
SYMBOLS, MARKS = "#*$%&<>", ".,;:?"
UPPER = re.compile("[A-ZÀ-ÖØ-Þ]")
DIGITS = re.compile("[0-9]")


def statistics(text: str | None) -> list[float]:
    """The transformed statistics of a text."""
    text = text or ""
    n = len(text)
    words = text.split()
    m = len(words)
    if not m:
        return [math.log1p(n)] + [0.0] * (len(STATISTICS) - 1)
    lines = [x for x in text.split("\n") if x.strip()]
    lengths = [len(w) for w in words]
    share = lambda k, of: math.sqrt(k / of)
    return [
        math.log1p(n), math.log1p(m), math.log1p(sum(lengths) / m),
        share(sum(map(text.count, SYMBOLS)), n), share(text.count("!"), n), share(text.count("|"), n),
        share(len(UPPER.findall(text)), n), share(len(DIGITS.findall(text)), n), share(sum(map(text.count, MARKS)), n),
        len(set(words)) / m, share(sum(a == b for a, b in zip(words, words[1:])), m),
        len(set(zip(words, words[1:], words[2:]))) / max(1, m - 2), share(len(lines) - len(set(lines)), len(lines)), math.log1p(m / max(1, len(lines))),
        share(sum(k > 12 for k in lengths), m), share(sum(k < 4 for k in lengths), m),
    ]


def measure(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, x): the vector of every text."""
    work = lambda ids, texts: {"doc_id": ids, "x": [statistics(t) for t in texts]}
    return by_batch(pick(docs, doc_id=id_col, text=text_col), "doc_id long, x array<double>", work, "doc_id", "text")


def inverted(factor: np.ndarray) -> np.ndarray:
    """The inverse of a lower triangular matrix, row by row."""
    out = np.zeros_like(factor)
    for k, row in enumerate(factor):
        out[k] = -row[:k] @ out[:k]
        out[k, k] += 1.0
        out[k] /= row[k]
    return out


@dataclass
class Discriminant:
    """Means, inverted Cholesky factors (found once by forward substitution) and log-determinants of both classes."""

    mean: np.ndarray
    whiten: np.ndarray
    log_det: np.ndarray
    log_prior: np.ndarray
    scale: np.ndarray

    @classmethod
    def fit(cls, n: np.ndarray, total: np.ndarray, outer: np.ndarray, to_pooled: float, to_sphere: float) -> Discriminant:
        p = total.shape[1]
        mean = total / n[:, None]
        scatter = outer - n[:, None, None] * mean[:, :, None] * mean[:, None, :]
        pooled = scatter.sum(axis=0) / n.sum()
        scale = np.sqrt(np.maximum(np.diagonal(pooled), 1e-8))
        scatter = scatter / n[:, None, None] / np.outer(scale, scale)
        pooled = pooled / np.outer(scale, scale)
        shrunk = (1 - to_pooled) * scatter + to_pooled * pooled
        shrunk = (1 - to_sphere) * shrunk + to_sphere * np.trace(pooled) / p * np.eye(p)
        factor = np.linalg.cholesky(shrunk)
        return cls(mean / scale, np.stack([inverted(f) for f in factor]), 2 * np.log(np.diagonal(factor, axis1=1, axis2=2)).sum(axis=1), np.log(n / n.sum()), scale)

    def scores(self, x: np.ndarray) -> np.ndarray:
        """Posterior of class 1."""
        log = []
        for c in (0, 1):
            z = (x / self.scale - self.mean[c]) @ self.whiten[c].T
            log.append(self.log_prior[c] - 0.5 * (self.log_det[c] + (z * z).sum(axis=1)))
        return 1 / (1 + np.exp(np.clip(log[0] - log[1], -500, 500)))


def class_sums(rows: DataFrame) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Counts, sums and outer products by class of ``rows(x, label)``: one row a class from each task."""
    p = len(STATISTICS)

    def add(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        n, total, outer = np.zeros(2), np.zeros((2, p)), np.zeros((2, p, p))
        for pdf in batches:
            if len(pdf):
                x, label = np.stack(pdf["x"].to_numpy()), pdf["label"].to_numpy()
                for c in (0, 1):
                    own = x[label == c]
                    n[c] += len(own)
                    total[c] += own.sum(axis=0)
                    outer[c] += own.T @ own
        yield pd.DataFrame({"label": [0, 1], "n": n, "sums": [np.concatenate([total[c], outer[c].ravel()]) for c in (0, 1)]})

    parts = rows.mapInPandas(add, "label int, n double, sums array<double>")
    each = parts.select("label", "n", F.posexplode("sums").alias("k", "v")).groupBy("label", "k").agg(F.sum("n").alias("n"), F.sum("v").alias("v")).collect()  # 2 p (p + 1) rows
    n, flat = np.zeros(2), np.zeros((2, p + p * p))
    for r in each:
        n[r["label"]] = r["n"]
        flat[r["label"], r["k"]] = r["v"]
    return n, flat[:, :p], flat[:, p:].reshape(2, p, p)


def held_out(doc_id: Column, folds: int = 5) -> Column:
    return F.crc32(doc_id.cast("string").cast("binary")) % folds == 0


def classify(
    docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality", folds: int = 5, cutoff: float = 0.3, to_pooled: float = 0.1, to_sphere: float = 0.05
) -> DataFrame:
    """(doc_id, held_out, score, predicted); labels of the held-out fold are not read for training."""
    measured = cut(measure(docs, id_col, text_col), "statistics")
    labels = pick(labels, doc_id=id_col, label=label_col).filter(F.col("label").isin(0, 1) & ~held_out(F.col("doc_id"), folds))
    n, total, outer = class_sums(measured.join(labels.select("doc_id", F.col("label").cast("int").alias("label")), "doc_id").select("x", "label"))
    model = Discriminant.fit(n, total, outer, to_pooled, to_sphere) if n.min() > 0 else None
    constant = 0.5 if n.sum() == 0 else float(n[1] > 0)

    def score(ids: list, xs: list) -> dict:
        s = model.scores(np.array(xs)) if model else np.full(len(ids), constant)
        return {"doc_id": ids, "score": s.tolist(), "predicted": (s >= cutoff).astype(int).tolist()}

    scored = by_batch(measured, "doc_id long, score double, predicted int", score, "doc_id", "x")
    return scored.select("doc_id", held_out(F.col("doc_id"), folds).alias("held_out"), "score", "predicted")
