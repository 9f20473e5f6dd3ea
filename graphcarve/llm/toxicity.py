"""Toxicity by multiple-instance learning.

A document is a bag of sentences; only documents carry labels. A sentence's probability is logistic in the words and word beginnings that it
holds; the document's is their noisy-or, 1 - prod(1 - p). The likelihood of the document labels trains the sentence model, which then
also locates offending sentences.

The model has at most CANDIDATES weights, those of the features that mark toxic documents of the sample best; it is fitted to the bounded sample of `labelled`.

Defined cases: null and empty texts are one empty sentence; texts and words of any length are scored whole; features of equal gain are taken in their order as text; repeated rows are scored each on its own; without labels of both classes every
score is the smoothed share of toxic rows; an empty table gives an empty result; other columns are not read.
"""

from __future__ import annotations

import re
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphcarve.llm.common import batch_of, documents, map_batches, tune, written
from graphcarve.llm.labelled import class_sizes, held_out, sample

SENTENCE = re.compile(r"[.!?\n]+")
LETTERS = re.compile(r"[^\W\d_]+")
#: Lengths of word beginnings used as features, so that unseen endings of a known stem count.
BEGINNINGS = (4, 5, 6)
CANDIDATES = 4000
THRESHOLD = 0.3
#: Words whose weight a worker remembers before it starts anew.
REMEMBERED = 400_000


def features(word: str) -> list[str]:
    return [word, *(f"{word[:n]}-" for n in BEGINNINGS if len(word) >= n)]


@dataclass
class Model:
    bias: float
    weights: dict[str, float] = field(default_factory=dict)
    prior: float | None = None  # set if there was nothing to learn from
    _seen: dict[str, float] = field(default_factory=dict, repr=False)

    def __getstate__(self):
        return self.__dict__ | {"_seen": {}}

    def weight(self, word: str) -> float:
        got = self._seen.get(word)
        if got is None:
            if len(self._seen) >= REMEMBERED:
                self._seen.clear()
            got = sum(self.weights.get(f, 0.0) for f in features(word))
            if len(word) <= 64:  # longer ones are weighed anew each time
                self._seen[word] = got
        return got

    def sentences(self, text: str | None) -> list[tuple[str, float]]:
        """Each sentence with its probability."""
        return [(s, sigmoid(self.bias + sum(map(self.weight, LETTERS.findall(s.lower()))))) for s in SENTENCE.split(text or "")]

    def score(self, text: str | None) -> float:
        if self.prior is not None:
            return self.prior
        low = (text or "").lower()
        if not any(map(self.weight, LETTERS.findall(low))):  # no sentence differs from the empty one
            n = sum(1 for _ in SENTENCE.finditer(low)) + 1
            return 1.0 - (1.0 - sigmoid(self.bias)) ** n
        clean = 1.0
        for s in SENTENCE.split(low):
            clean *= 1.0 - sigmoid(self.bias + sum(map(self.weight, LETTERS.findall(s))))
        return 1.0 - clean


def sigmoid(x: float) -> float:
    return float(1.0 / (1.0 + np.exp(-min(max(x, -40.0), 40.0))))


def candidates(texts: DataFrame, n: int = CANDIDATES) -> list[str]:
    """Features that mark toxic documents best, by the likelihood ratio of their document counts."""

    def make():
        def step(batch: pa.RecordBatch):
            seen: dict[str, list[int]] = {}
            for text, y in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                for f in {f for w in set(LETTERS.findall(text.lower())) for f in features(w)}:
                    seen.setdefault(f, [0, 0])[y] += 1
            yield batch_of(f=pa.array(list(seen), pa.string()), n0=pa.array([v[0] for v in seen.values()], pa.int64()), n1=pa.array([v[1] for v in seen.values()], pa.int64()))

        return step

    totals = {r["y"]: r["count"] for r in texts.groupBy("y").count().collect()}
    t0, t1 = totals.get(0, 0), totals.get(1, 0)
    counts = map_batches(texts, make, "f string, n0 long, n1 long").groupBy("f").agg(F.sum("n0").alias("n0"), F.sum("n1").alias("n1"))
    rate0, rate1 = (F.col("n0") + 0.5) / (t0 + 1), (F.col("n1") + 0.5) / (t1 + 1)
    gain = F.col("n1") * F.log(rate1 / rate0)
    top = counts.where((F.col("n1") >= 2) & (rate1 > 4 * rate0)).select("f", gain.alias("gain")).orderBy(F.desc("gain"), "f").limit(n)
    return [r["f"] for r in top.collect()]


def bags(texts: DataFrame, names: list[str]) -> tuple[np.ndarray, ...]:
    """Of the sample: labels, plain sentences per document, and (document, sentence, feature) triples of the other sentences."""
    place = {f: i for i, f in enumerate(names)}

    def make():
        def step(batch: pa.RecordBatch):
            ys, plain, held = [], [], []
            for text, y in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                found = [[place[f] for w in LETTERS.findall(s) for f in features(w) if f in place] for s in SENTENCE.split(text.lower())]
                ys.append(y)
                plain.append(sum(not x for x in found))
                held.append([x for x in found if x])
            yield batch_of(y=pa.array(ys, pa.int32()), plain=pa.array(plain, pa.int64()), held=pa.array(held, pa.list_(pa.list_(pa.int32()))))

        return step

    rows = map_batches(texts, make, "y int, plain long, held array<array<int>>").toArrow().to_pydict()
    doc, sent, feat, k = [], [], [], 0
    for d, held in enumerate(rows["held"]):
        for s in held:
            doc.append(d)
            sent.extend([k] * len(s))
            feat.extend(s)
            k += 1
    return tuple(np.array(x, np.int64) for x in (rows["y"], rows["plain"], doc, sent, feat))


def fit(y, plain, doc, sent, feat, names: list[str], steps: int = 400, decay: float = 1e-3, rate: float = 0.1) -> Model:
    """Maximum likelihood of the noisy-or by Adam over all documents at once, with an L2 penalty."""
    n, k, p = len(y), len(doc), len(names)
    theta = np.append(np.full(p, 1.0), -7.0)
    m, v = np.zeros(p + 1), np.zeros(p + 1)
    for t in range(1, steps + 1):
        z = theta[-1] + np.bincount(sent, weights=theta[feat], minlength=k)[:k]
        q, q0 = 1 / (1 + np.exp(-np.clip(z, -30, 30))), 1 / (1 + np.exp(-np.clip(theta[-1], -30, 30)))
        clean = np.bincount(doc, weights=np.log1p(-np.minimum(q, 1 - 1e-12)), minlength=n)[:n] + plain * np.log1p(-q0)
        pull = np.where(y == 1, np.exp(clean) / np.maximum(-np.expm1(clean), 1e-9), -1.0)  # d loss / d clean
        dz = -q * pull[doc]
        grad = np.append(np.bincount(feat, weights=dz[sent], minlength=p)[:p] / n + decay * theta[:-1] / p, (dz.sum() - (q0 * plain * pull).sum()) / n)
        m, v = 0.9 * m + 0.1 * grad, 0.999 * v + 0.001 * grad**2
        theta = theta - rate * (m / (1 - 0.9**t)) / (np.sqrt(v / (1 - 0.999**t)) + 1e-9)
    return Model(float(theta[-1]), {f: float(w) for f, w in zip(names, theta, strict=False) if abs(w) > 1e-3})


def train(docs: DataFrame, labels: DataFrame, label: str = "toxic", modulus: int = 4, remainder: int = 2) -> Model:
    sizes = class_sizes(labels, label, modulus, remainder)
    prior = (sizes[1] + 1) / (sizes[0] + sizes[1] + 2)
    if not (sizes[0] and sizes[1]):
        return Model(0.0, prior=prior)
    texts = written(sample(docs, labels, label, modulus, remainder), "toxicity-sample")
    names = candidates(texts)
    y, plain, *rest = bags(texts, names)
    if not names or not len(y) or y.min() == y.max():
        return Model(0.0, prior=prior)
    return fit(y, plain, *rest, names)


def score(docs: DataFrame, model: Model, key: str = "doc_id", text: str = "text") -> DataFrame:
    spark = docs.sparkSession
    shared = tune(spark).sparkContext.broadcast(model)  # at most CANDIDATES weights

    def make():
        model = shared.value

        def step(batch: pa.RecordBatch):
            yield batch_of(_key=batch.column(0), score=pa.array([model.score(t) for t in batch.column(1).to_pylist()], pa.float64()))

        return step

    kind = docs.schema[key].dataType.simpleString()
    return map_batches(docs.select(F.col(key).alias("_key"), text), make, f"_key {kind}, score double").withColumnRenamed("_key", key)


def locate(docs: DataFrame, model: Model, threshold: float = THRESHOLD, key: str = "doc_id", text: str = "text") -> DataFrame:
    """(key, place, sentence, p): the sentences at or above the threshold."""
    kind = docs.schema[key].dataType.simpleString()
    tune(docs.sparkSession)

    def make():
        def step(batch: pa.RecordBatch):
            rows = [
                (k, i, s, p)
                for k, t in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True)
                for i, (s, p) in enumerate(model.sentences(t))
                if p >= threshold
            ]
            k, i, s, p = zip(*rows, strict=True) if rows else ((), (), (), ())
            yield batch_of(_key=pa.array(k, batch.schema.field(0).type), place=pa.array(i, pa.int32()), sentence=pa.array(s, pa.string()), p=pa.array(p, pa.float64()))

        return step

    return map_batches(docs.select(F.col(key).alias("_key"), text), make, f"_key {kind}, place int, sentence string, p double").withColumnRenamed("_key", key)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    tune(spark)
    docs = documents(spark, sf_dir)
    scored = score(docs, train(docs, documents(spark, sf_dir, "labels")))
    return scored.select("doc_id", held_out(4, 2).alias("held_out"), "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"))
