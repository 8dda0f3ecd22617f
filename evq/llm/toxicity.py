"""Toxicity: a linear classifier of character n-grams whose features are scaled by naive Bayes log-count ratios.

Training takes a bounded sample of labelled rows (``SAMPLE`` a class, in the order of a hash of the id; weights give the
classes their true shares). n-grams are counted by class on the executors; the ``FEATURES`` that tell the classes apart
best are kept, with r = log of the ratio of their smoothed shares. A logistic regression with an L2 penalty over presence
times r gives the weights. Scoring hashes all n-grams of whole texts in numpy and looks the few kept ones up.

Letters A-Z count as a-z; a text's borders count as spaces. Null and empty texts have no n-gram but the border's and get a
score all the same. Without labelled rows of both classes every score is the share of toxic ones (0.5 without any).
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from evq.llm.shared import importable, mixed, pieces, written

#: Labelled rows of a class that training takes at most.
SAMPLE = 5000
#: n-grams that the model keeps.
FEATURES = 2000
#: Lengths of the n-grams, in code points.
ORDERS = (3, 4, 5)
#: Texts of a class that must contain an n-gram for it to be kept.
LEAST = 4
_STEP = np.uint64(0x100000001B3)
_PROBE = 20


def grams(data: np.ndarray, at: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """For each order: hashes of all n-grams, and the text of each."""
    text = data.tobytes().decode("utf-8", errors="replace")
    lead = np.r_[0, np.cumsum((data & 0xC0) != 0x80)]
    codes = np.frombuffer(text.encode("utf-32-le"), np.uint32)
    at = lead[at]
    # one space before and after each text
    padded = np.full(len(codes) + 2 * (len(at) - 1), 32, np.uint32)
    owner = np.repeat(np.arange(len(at) - 1), np.diff(at) + 2)
    padded[np.arange(len(codes)) + 2 * np.repeat(np.arange(len(at) - 1), np.diff(at)) + 1] = codes
    padded[(padded >= 65) & (padded <= 90)] += 32
    padded[(padded >= 9) & (padded <= 13)] = 32
    hashed, low = padded.astype(np.uint64), padded.astype(np.uint64)
    for n in range(2, max(ORDERS) + 1):
        if len(padded) < n:
            return
        hashed = hashed[:-1] * _STEP + low[n - 1:]
        if n in ORDERS:
            same = owner[:len(hashed)] == owner[n - 1:]
            yield mixed(hashed + np.uint64(n))[same], owner[:len(hashed)][same]


@dataclass
class Model:
    keys: np.ndarray  # sorted hashes of the n-grams kept
    weights: np.ndarray
    bias: float

    def __post_init__(self):
        self.probe = np.zeros(1 << _PROBE, bool)
        self.probe[(self.keys >> np.uint64(64 - _PROBE)).astype(np.int64)] = True

    def present(self, data: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Distinct (text, feature) of some texts."""
        n, found = len(self.keys), []
        if n:
            for hashes, owner in grams(data, at):
                hit = np.flatnonzero(self.probe[(hashes >> np.uint64(64 - _PROBE)).astype(np.int64)])
                some = hashes[hit]
                where = np.minimum(np.searchsorted(self.keys, some), n - 1)
                ok = self.keys[where] == some
                found.append(np.unique(owner[hit][ok] * n + where[ok]))
        both = np.unique(np.concatenate(found)) if found else np.zeros(0, np.int64)
        return both // max(n, 1), both % max(n, 1)

    def scores(self, data: np.ndarray, at: np.ndarray) -> np.ndarray:
        text, feature = self.present(data, at)
        return 1 / (1 + np.exp(-np.clip(self.bias + np.bincount(text, self.weights[feature], len(at) - 1), -40, 40)))


def logistic(text: np.ndarray, feature: np.ndarray, values: np.ndarray, y: np.ndarray, weight: np.ndarray, n: int, penalty: float, rounds: int = 250) -> tuple[np.ndarray, float]:
    """Accelerated gradient descent on the mean logistic loss plus ``penalty`` times half the squared weights."""
    weight = weight / weight.sum()
    # the step is one over a bound of the curvature: a power iteration on the weighted features
    u = np.ones(n)
    for _ in range(12):
        v = np.bincount(text, values * u[feature], len(y)) + 1
        u = np.bincount(feature, (weight * v)[text] * values, n)
        top = np.linalg.norm(u) or 1.0
        u /= top
    step = 1 / (0.25 * (top + 1) * 1.2 + penalty)
    w, b = np.zeros(n), float(np.log((weight[y == 1].sum() + 1e-9) / (weight[y == 0].sum() + 1e-9)))
    zw, zb, t = w.copy(), b, 1.0
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(zb + np.bincount(text, values * zw[feature], len(y)), -40, 40)))
        g = weight * (p - y)
        nw, nb = zw - step * (np.bincount(feature, g[text] * values, n) + penalty * zw), zb - step * g.sum()
        t_next = (1 + (1 + 4 * t * t) ** 0.5) / 2
        zw, zb = nw + (t - 1) / t_next * (nw - w), nb + (t - 1) / t_next * (nb - b)
        w, b, t = nw, nb, t_next
    return w, b


def sampled(labels: DataFrame, label: str, most: int) -> DataFrame:
    """(doc_id, y, weight): at most ``most`` labelled rows of each class, and how many rows each stands for."""
    known = labels.where(F.col(label).isin(0, 1) & F.col("doc_id").isNotNull()).groupBy("doc_id").agg(F.max(label).alias("y"))
    total = {r.y: r["n"] for r in known.groupBy("y").agg(F.count("*").alias("n")).collect()}
    part = lambda y: known.where(F.col("y") == y).orderBy(F.xxhash64("doc_id"), "doc_id").limit(most).withColumn("weight", F.lit(max(1.0, total.get(y, 0) / most)))
    return part(0).unionByName(part(1))


def trained(docs: DataFrame, labels: DataFrame, label: str = "toxic", sample: int = SAMPLE, features: int = FEATURES, penalty: float = 3e-4) -> Model:
    """A model from the texts of ``docs`` that ``labels`` marks; ``labels`` must hold training rows only."""
    importable(docs.sparkSession)
    chosen = F.broadcast(sampled(labels, label, sample))  # at most 2 * sample rows
    rows = written(docs.select("doc_id", "text").join(chosen, "doc_id"), "labelled")

    def counts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            y = batch.column("y").to_numpy(zero_copy_only=False)
            for low, high, data, at in pieces(batch.column("text")):
                own = y[low:high]
                for hashes, owner in grams(data, at):
                    # each n-gram once a text
                    order = np.lexsort((hashes, owner))
                    h, o = hashes[order], owner[order]
                    once = np.r_[True, (h[1:] != h[:-1]) | (o[1:] != o[:-1])] if len(h) else np.zeros(0, bool)
                    keys, where = np.unique(h[once], return_inverse=True)
                    bad = np.bincount(where, own[o[once]], len(keys)).astype(np.int64)
                    yield pa.RecordBatch.from_arrays([pa.array(keys.view(np.int64)), pa.array(bad), pa.array(np.bincount(where, minlength=len(keys)) - bad)], names=["key", "bad", "good"])

    n = {r.y: r["n"] for r in rows.groupBy("y").agg(F.count("*").alias("n")).collect()}
    if not n.get(0) or not n.get(1):
        share = n.get(1, 0) / sum(n.values()) if n else 0.5
        return Model(np.zeros(0, np.uint64), np.zeros(0), float(np.log((share + 1e-9) / (1 - share + 1e-9))))
    by_class = rows.select("text", F.col("y").cast("long").alias("y")).mapInArrow(counts, "key long, bad long, good long").groupBy("key").agg(F.sum("bad").alias("bad"), F.sum("good").alias("good"))
    bad, good = (F.col("bad") + 0.5) / (n[1] + 1.0), (F.col("good") + 0.5) / (n[0] + 1.0)
    tells = F.abs(bad - good) / F.sqrt((F.col("bad") + F.col("good") + 1.0) / float(n[0] + n[1]))
    best = by_class.where(F.greatest("bad", "good") >= LEAST).select("key", F.log(bad / good).alias("r"), tells.alias("tells")).orderBy(F.desc("tells"), "key").limit(features).toPandas()
    keys = best["key"].to_numpy(np.int64).view(np.uint64)
    order = np.argsort(keys)
    model = Model(keys[order], np.zeros(len(keys)), 0.0)
    ratio = best["r"].to_numpy(float)[order]

    def chosen_features(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = []
            for low, high, data, at in pieces(batch.column("text")):
                text, feature = model.present(data, at)
                found += [x.tolist() for x in np.split(feature, np.cumsum(np.bincount(text, minlength=high - low))[:-1])]
            yield pa.RecordBatch.from_arrays([batch.column("y"), batch.column("weight"), pa.array(found, pa.list_(pa.int32()))], names=["y", "weight", "features"])

    got = rows.select("text", F.col("y").cast("long").alias("y"), "weight").mapInArrow(chosen_features, "y long, weight double, features array<int>").toArrow()
    lists = got.column("features").combine_chunks()
    size = np.diff(lists.offsets.to_numpy())
    text, feature = np.repeat(np.arange(len(size)), size), lists.flatten().to_numpy(zero_copy_only=False).astype(np.int64)
    y, weight = got.column("y").to_numpy().astype(float), got.column("weight").to_numpy()
    model.weights, model.bias = logistic(text, feature, ratio[feature], y, weight, len(keys), penalty)
    model.weights = model.weights * ratio
    return model


def scored(docs: DataFrame, model: Model, name: str = "score") -> DataFrame:
    """Every row of ``docs``, all its columns as they are, and a column ``name`` with the score of its text."""
    importable(docs.sparkSession)
    if name in docs.columns:
        raise ValueError(f"the input has a column {name} already")
    schema = T.StructType([*docs.schema.fields, T.StructField(name, T.DoubleType())])

    def of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            done = [model.scores(data, at) for _, _, data, at in pieces(batch.column("text"))]
            score = np.concatenate(done) if done else np.zeros(0)
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(score, pa.float64())], names=[*batch.schema.names, name])

    return docs.mapInArrow(of, schema)


def kept(docs: DataFrame, labels: DataFrame, threshold: float = 0.7, training: Column | None = None) -> DataFrame:
    """The rows of ``docs`` that score below ``threshold``, all columns as they are."""
    model = trained(docs, labels if training is None else labels.where(training))
    return scored(docs, model, "evq_toxic_score").where(F.col("evq_toxic_score") < threshold).drop("evq_toxic_score")
