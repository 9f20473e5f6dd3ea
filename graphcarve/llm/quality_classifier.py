"""Quality classifier: regularised quadratic discriminant analysis over transformed document statistics.

Each class has a mean and a covariance, shrunk towards the pooled covariance and towards a multiple of the identity. The score is the
logistic of a calibrated difference of Gaussian log densities, from Mahalanobis distances by Cholesky factors that are computed once
and kept in the model.

Defined cases: null and empty texts have the statistics of a text without words and are scored like any other; texts of any length are measured whole; a score of exactly the threshold is kept; repeated rows are scored
each on its own; without labels of both classes every score is the smoothed share of good rows; other columns are not read.
"""

from __future__ import annotations

import operator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphcarve.llm.common import batch_of, documents, map_batches, tune
from graphcarve.llm.labelled import class_sizes, held_out, sample
from graphcarve.llm.quality_rules import STOP_WORDS

THRESHOLD = 0.3
_STOP = frozenset(w.encode() for w in STOP_WORDS)
_UPPER, _DIGIT = slice(65, 91), slice(48, 58)
_SYMBOL = [ord(c) for c in "#*$%&|<>@^~=+_{}[]\\/"]
_COMMON = [ord(c) for c in ".,;:'\"-?()"]
NAMES = (
    "log_words", "word_bytes", "upper", "digits", "symbols", "bangs", "common_marks", "high_bytes", "stop_words", "repeats_next", "new_words",
    "new_lines", "line_words", "line_spread", "worst_line_symbols", "worst_line_upper",
)


def statistics(text: str | None) -> tuple[float, ...]:
    """Transformed statistics of a whole text: ratios by square root, sizes by logarithm, so that a Gaussian fits better."""
    raw = (text or "").encode("utf-8", "surrogatepass")
    ws, h = raw.split(), np.bincount(np.frombuffer(raw, np.uint8), minlength=256)
    n = len(ws)
    size = max(1, n)
    low = raw.lower().split()
    inked = max(1, int(h[33:].sum()))
    root = lambda a, b: (a / b) ** 0.5
    lines = [x for x in raw.split(b"\n") if x and not x.isspace()]
    per_line = np.array([x.count(b" ") + 1 for x in lines] or [0], float)
    marks = [len(x) - len(x.translate(None, b"#*$%&|<>!")) for x in lines] or [0]
    tall = [len(x) - len(x.translate(None, b"ABCDEFGHIJKLMNOPQRSTUVWXYZ")) for x in lines] or [0]
    worst = lambda xs: max((root(min(x / w, 4.0), 1.0) for x, w in zip(xs, per_line, strict=True) if w >= 5), default=0.0)
    return (
        float(np.log1p(n)), float(np.log1p(inked / size)), root(int(h[_UPPER].sum()), inked), root(int(h[_DIGIT].sum()), inked), root(int(h[_SYMBOL].sum()), inked), root(int(h[33]), inked),
        root(int(h[_COMMON].sum()), inked), root(int(h[128:].sum()), inked), root(sum(map(_STOP.__contains__, low)), size), root(sum(map(operator.eq, low[1:], low)), size),
        root(len(set(low)), size), root(len(set(lines)), max(1, len(lines))), float(np.log1p(per_line.mean())), float(np.log1p(per_line.std())), worst(marks), worst(tall),
    )


@dataclass
class Model:
    """centre, scale: of the statistics; means, factors, logdets: by class, factors the inverses of lower Cholesky factors; slope, offset: of the calibration."""

    centre: np.ndarray
    scale: np.ndarray
    means: np.ndarray
    factors: np.ndarray
    logdets: np.ndarray
    slope: float = 1.0
    offset: float = 0.0
    prior: float | None = None

    def difference(self, x: np.ndarray) -> np.ndarray:
        """Log density of the good class less that of the bad."""
        z = np.clip((x - self.centre) / self.scale, -8, 8)
        far = [(((z - m) @ f.T) ** 2).sum(axis=1) for m, f in zip(self.means, self.factors, strict=True)]
        return 0.5 * (far[0] - far[1] + self.logdets[0] - self.logdets[1])

    def score(self, x: np.ndarray) -> np.ndarray:
        if self.prior is not None:
            return np.full(len(x), self.prior)
        return 1 / (1 + np.exp(-np.clip(self.slope * self.difference(x) + self.offset, -40, 40)))


def discriminant(x: np.ndarray, y: np.ndarray, to_pooled: float, to_identity: float) -> Model:
    centre, scale = x.mean(axis=0), x.std(axis=0) + 1e-6
    z = np.clip((x - centre) / scale, -8, 8)
    parts = [z[y == k] for k in (0, 1)]
    covs = [np.cov(p.T, bias=True) if len(p) > 1 else np.eye(z.shape[1]) for p in parts]
    pooled = sum(len(p) * c for p, c in zip(parts, covs, strict=True)) / len(z)
    means, factors, logdets = [], [], []
    for p, c in zip(parts, covs, strict=True):
        c = (1 - to_pooled) * c + to_pooled * pooled
        c = (1 - to_identity) * c + to_identity * (np.trace(c) / len(c) + 1e-3) * np.eye(len(c))
        low = np.linalg.cholesky(c)
        means.append(p.mean(axis=0))
        factors.append(np.linalg.inv(low))
        logdets.append(2 * np.log(np.diag(low)).sum())
    return Model(centre, scale, np.array(means), np.array(factors), np.array(logdets))


def calibrate(d: np.ndarray, y: np.ndarray, weight: np.ndarray, rounds: int = 50) -> tuple[float, float]:
    """Weighted logistic regression of y on d by Newton steps, lightly penalised."""
    design = np.stack([d, np.ones_like(d)], axis=1)
    b = np.array([0.1, 0.0])
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(design @ b, -30, 30)))
        grad = design.T @ (weight * (y - p)) - np.array([1e-2, 1e-2]) * b
        hess = (design * (weight * p * (1 - p))[:, None]).T @ design + 1e-2 * np.eye(2)
        b = b + np.linalg.solve(hess, grad)
    return float(max(b[0], 1e-3)), float(b[1])


def fit(x: np.ndarray, y: np.ndarray, sizes: dict[int, int], folds: int = 5) -> Model:
    """Shrinkage by cross-validated log loss; the held-out differences of the best one calibrate the score with the true class shares."""
    weight = np.where(y == 1, sizes[1] / max(1, (y == 1).sum()), sizes[0] / max(1, (y == 0).sum()))
    weight = weight / weight.mean()
    order = np.argsort(np.argsort(np.random.default_rng(7).random(len(y)) + 2 * y))  # folds that hold both classes
    best = None
    for a in (0.05, 0.2, 0.5):
        for b in (0.01, 0.05, 0.2):
            d = np.zeros(len(y))
            for f in range(folds):
                out = order % folds == f
                if len(set(y[~out])) == 2:
                    d[out] = discriminant(x[~out], y[~out], a, b).difference(x[out])
            d = np.clip(d, -200, 200)
            slope, offset = calibrate(d, y, weight)
            p = np.clip(1 / (1 + np.exp(-np.clip(slope * d + offset, -30, 30))), 1e-9, 1 - 1e-9)
            loss = -(weight * (y * np.log(p) + (1 - y) * np.log(1 - p))).sum()
            if best is None or loss < best[0]:
                best = (loss, a, b, slope, offset)
    model = discriminant(x, y, best[1], best[2])
    model.slope, model.offset = best[3], best[4]
    return model


def train(docs: DataFrame, labels: DataFrame, label: str = "quality", modulus: int = 5, remainder: int = 0) -> Model:
    """Only the statistics of the bounded sample come to the driver, not its texts."""

    def make():
        def step(batch: pa.RecordBatch):
            yield batch_of(x=pa.array([statistics(t) for t in batch.column(0).to_pylist()], pa.list_(pa.float64())), y=batch.column(1))

        return step

    sizes = class_sizes(labels, label, modulus, remainder)
    none = Model(*[np.zeros(0)] * 5, prior=(sizes[1] + 1) / (sizes[0] + sizes[1] + 2))
    if not (sizes[0] and sizes[1]):
        return none
    got = map_batches(sample(docs, labels, label, modulus, remainder), make, "x array<double>, y int").toArrow().to_pydict()
    x, y = np.array(got["x"], float), np.array(got["y"], int)
    return fit(x, y, sizes) if len(y) and 0 < y.sum() < len(y) else none


def score(docs: DataFrame, model: Model, key: str = "doc_id", text: str = "text") -> DataFrame:
    tune(docs.sparkSession)

    def make():
        def step(batch: pa.RecordBatch):
            x = np.array([statistics(t) for t in batch.column(1).to_pylist()], float).reshape(-1, len(NAMES))
            yield batch_of(_key=batch.column(0), score=pa.array(model.score(x), pa.float64()))

        return step

    kind = docs.schema[key].dataType.simpleString()
    return map_batches(docs.select(F.col(key).alias("_key"), text), make, f"_key {kind}, score double").withColumnRenamed("_key", key)


def keep(docs: DataFrame, model: Model, threshold: float = THRESHOLD, text: str = "text") -> DataFrame:
    """The rows scored at or above the threshold, with their own columns."""
    tune(docs.sparkSession)
    at = docs.columns.index(text)

    def make():
        def step(batch: pa.RecordBatch):
            x = np.array([statistics(t) for t in batch.column(at).to_pylist()], float).reshape(-1, len(NAMES))
            yield batch.filter(pa.array(model.score(x) >= threshold))

        return step

    return map_batches(docs, make, docs.schema)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    tune(spark)
    docs = documents(spark, sf_dir)
    scored = score(docs, train(docs, documents(spark, sf_dir, "labels")))
    return scored.select("doc_id", held_out(5, 0).alias("held_out"), "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"))
