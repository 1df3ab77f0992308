"""Quality by regularised quadratic discriminant analysis of document statistics.

A text becomes a vector of transformed statistics (``describe``), always in Arrow batches on the executors: the
driver sees the numbers of the sample, never its texts. For each class a mean and a
covariance are estimated on a sample of labelled rows (``SAMPLE_PER_CLASS`` of either class) and
the covariance is shrunk, first towards the pooled covariance and then towards its own mean
variance. The lower Cholesky factors, their log-determinants and the means are computed once and
sent with the tasks; the score of a document is the difference of the two Mahalanobis
log-densities, turned into a probability by a logistic curve that is fitted on the sample. Rows of the
sample are weighted by the labelled documents they stand for, so a score means the same at every size.

Defined results: a null text counts as empty and is scored like one; with no usable labels of one
of the classes every score is the share of the other (0.5 without any); very long texts are described whole;
empty tables give no rows; repeated rows each give their row, equal texts equal scores; labels, language, source
and id are never part of a vector, and other columns are never read. ``keep_good`` returns the columns of its
input as they are, whatever their names.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame

from braidstream.llm.common import crc_of_id, map_batches
from braidstream.llm.labelled import sample

SAMPLE_PER_CLASS = 4_000
#: Weight of the pooled covariance, and of the scaled identity, in a class's covariance.
POOLED, ROUND = 0.1, 0.02
FOLDS, HELD = 4, 2
GOOD_FROM = 0.7

SYMBOLS = re.compile(r"[^\w\s.,;:'\"()?-]")
UPPER_WORD = re.compile(r"\b[^\W\d_a-zß-öø-ÿ]{2,}\b")


def describe(text: str | None) -> list[float]:
    """The statistics of a text, transformed towards symmetry."""
    text = text or ""
    words = text.split()
    n, size = len(words), max(len(text), 1)
    if not n:
        return [0.0] * WIDTH
    letters = sum(map(len, words))
    counts = Counter(words)
    pairs = len(set(zip(words, words[1:])))
    lines = [line for line in text.split("\n") if line.strip()]
    lone = sum(c for w, c in counts.items() if len(w) == 1 and not w.isalnum())
    lengths = sum(len(w) * len(w) * c for w, c in counts.items())
    return [
        math.log1p(n),
        math.log(letters / n),
        math.sqrt(max(0.0, lengths / n - (letters / n) ** 2)),
        math.sqrt(len(SYMBOLS.findall(text)) / size),
        math.sqrt(sum(map(len, UPPER_WORD.findall(text))) / size),
        math.sqrt(sum(map(text.count, "0123456789")) / size),
        math.log1p(n / len(counts)),
        math.log1p(n / max(pairs, 1)),
        math.sqrt(1 - len(set(lines)) / len(lines)),
        math.sqrt(max(counts.values()) / n),
        math.sqrt(lone / n),
        math.log1p(n / len(lines)),
        math.sqrt((text.count(".") + text.count(",")) / n),
        math.sqrt(text.count("!") / size),
    ]


WIDTH = 14


@dataclass
class Discriminant:
    """Per class: mean, inverse Cholesky factor and log-determinant; then the logistic curve."""

    scale: np.ndarray
    means: np.ndarray
    roots: np.ndarray
    logdets: np.ndarray
    curve: tuple[float, float]

    def difference(self, x: np.ndarray) -> np.ndarray:
        """Log-density under class 1 less that under class 0."""
        z = x / self.scale
        dense = []
        for mean, root, logdet in zip(self.means, self.roots, self.logdets):
            dense.append(-0.5 * (np.square((z - mean) @ root.T).sum(axis=1) + logdet))
        return dense[1] - dense[0]

    def score(self, x: np.ndarray) -> np.ndarray:
        slope, shift = self.curve
        return 1 / (1 + np.exp(-np.clip(slope * squashed(self.difference(x)) + shift, -30, 30)))


def squashed(d: np.ndarray) -> np.ndarray:
    """Signed logarithm: far tails of a density say little."""
    return np.sign(d) * np.log1p(np.abs(d))


def logistic(d: np.ndarray, y: np.ndarray, weight: np.ndarray) -> tuple[float, float]:
    """Slope and shift of a logistic curve for weighted rows by Newton steps with a small ridge."""
    x, w = np.c_[d, np.ones(len(d))], np.array([1.0, 0.0])
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        gradient = x.T @ (weight * (y - p)) - 1e-3 * w
        step = np.linalg.solve((x.T * (weight * p * (1 - p))) @ x + 1e-3 * np.eye(2), gradient)
        w = w + step
        if np.abs(step).max() < 1e-9:
            break
    return float(w[0]), float(w[1])


def fit(x: np.ndarray, y: np.ndarray, weight: np.ndarray | None = None) -> Discriminant | float:
    """The discriminant of rows ``x`` with classes ``y``, or the share of class 1 if one class is absent.

    A row's weight is how many labelled documents of its class it stands for.
    """
    weight = np.ones(len(y)) if weight is None else np.asarray(weight, float)
    if len(y) == 0 or y.min() == y.max() or min(np.bincount(y)) < 2:
        return float(np.average(y, weights=weight)) if len(y) else 0.5
    weight = weight / weight.mean()
    centre = np.average(x, axis=0, weights=weight)
    scale = np.maximum(np.sqrt(np.average(np.square(x - centre), axis=0, weights=weight)), 1e-6)
    z = x / scale
    means = np.array([z[y == c].mean(axis=0) for c in (0, 1)])
    own = [np.cov(z[y == c], rowvar=False, bias=True) for c in (0, 1)]
    pooled = sum(np.average(y == c, weights=weight) * own[c] for c in (0, 1))
    roots, logdets = [], []
    for covariance in own:
        mixed = (1 - POOLED) * covariance + POOLED * pooled
        mixed = (1 - ROUND) * mixed + ROUND * np.trace(mixed) / len(mixed) * np.eye(len(mixed))
        lower = np.linalg.cholesky(mixed + 1e-9 * np.eye(len(mixed)))
        roots.append(np.linalg.inv(lower))
        logdets.append(2 * np.log(np.diag(lower)).sum())
    model = Discriminant(scale, means, np.array(roots), np.array(logdets), (1.0, 0.0))
    model.curve = logistic(squashed(model.difference(x)), y, weight)
    return model


def train(docs: DataFrame, labels: DataFrame, usable=None) -> Discriminant | float:
    """Fit on a sample of the labelled documents that ``usable`` admits."""
    usable = crc_of_id(FOLDS) != HELD if usable is None else usable
    names = [f"x{i}" for i in range(WIDTH)]

    def make():
        def work(rows: dict[str, list]) -> dict[str, list]:
            columns = np.array([describe(t) for t in rows["text"]]).reshape(-1, WIDTH).T
            return {n: rows[n] for n in ("doc_id", "label", "weight")} | dict(zip(names, columns))

        return work

    schema = "doc_id long, label int, weight double, " + ", ".join(f"{n} double" for n in names)
    drawn = sample(docs, labels, "quality", SAMPLE_PER_CLASS, usable)
    rows = map_batches(drawn, ["doc_id", "text", "label", "weight"], schema, make).toArrow().sort_by([(n, "ascending") for n in ("doc_id", *names)])
    x = np.column_stack([rows[n].to_numpy() for n in names]).reshape(-1, WIDTH)
    return fit(x, rows["label"].to_numpy().astype(int), rows["weight"].to_numpy())


def score(docs: DataFrame, model: Discriminant | float, id_column: str = "doc_id", text_column: str = "text") -> DataFrame:
    """``doc_id, held_out, score, predicted`` for every document."""

    def make():
        def work(rows: dict[str, list]) -> dict[str, list]:
            x = np.array([describe(t) for t in rows[text_column]])
            values = np.full(len(x), model) if isinstance(model, float) else model.score(x)
            return {"doc_id": rows[id_column], "score": values, "predicted": (values >= GOOD_FROM).astype(np.int32)}

        return work

    out = map_batches(docs, [id_column, text_column], "doc_id long, score double, predicted int", make)
    return out.select("doc_id", (crc_of_id(FOLDS) == HELD).alias("held_out"), "score", "predicted")


def keep_good(docs: DataFrame, model: Discriminant | float, text_column: str = "text") -> DataFrame:
    """``docs`` without the documents that the classifier rejects."""
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema.fields)

    def make():
        def work(rows: dict[str, list]) -> dict[str, list]:
            x = np.array([describe(t) for t in rows[text_column]])
            values = np.full(len(x), model) if isinstance(model, float) else model.score(x)
            kept = np.flatnonzero(values >= GOOD_FROM).tolist()
            return {name: [column[i] for i in kept] for name, column in rows.items()}

        return work

    return map_batches(docs, docs.columns, schema, make)
