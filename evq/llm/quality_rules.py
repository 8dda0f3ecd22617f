"""Quality: a sparse ensemble of rules over statistics of a text, compiled into Spark columns.

Statistics are shares and counts of bytes, words and lines, computed in numpy. Boosted shallow trees are grown on a
bounded sample of labelled rows (``SAMPLE``); every path from a root to a node is a rule, a conjunction of thresholds. A
logistic regression with a lasso penalty picks and weighs rules (and winsorised statistics); the picked ones become one
Spark column expression that scores all rows inside the JVM.

Null and empty texts have all statistics zero and are scored like any other. Without labelled rows of both classes every
score is the share of good rows (0.5 without any).
"""

from __future__ import annotations

import functools
import operator
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from evq.llm.shared import LOWER, importable, pieces, span_hashes, spans
from evq.llm.toxicity import sampled

#: Labelled rows of a class that training takes at most.
SAMPLE = 10_000
TREES, DEPTH, SHRINK, BINS = 60, 3, 0.15, 32
#: Classes of bytes whose share of a text is a statistic (fixed values).
CLASSES = {
    "upper": b"ABCDEFGHIJKLMNOPQRSTUVWXYZ", "lower": b"abcdefghijklmnopqrstuvwxyz", "digit": b"0123456789", "blank": b" \t\r\n\x0b\x0c",
    "stop": b".?", "comma": b",;:", "shout": b"!", "pipe": b"|", "junk": b"#$%&*^~", "bracket": b"<>{}[]()", "at": b"@/\\=_+", "quote": b"\"'-",
}
STATISTICS = [
    "log_bytes", "log_words", "log_lines", *(f"{c}_share" for c in CLASSES), "wide_share", "word_length", "long_words", "short_words", "distinct_words",
    "top_word", "capital_words", "shouted_words", "line_length", "repeated_lines", "repeated_words", "odd_word_ends", "words_a_stop",
]
_CLASS = np.zeros(256, np.uint8)
for _k, _bytes in enumerate(CLASSES.values(), 1):
    _CLASS[list(_bytes)] = _k
_CLASS[128:] = len(CLASSES) + 1


def _summed(values: np.ndarray, at: np.ndarray) -> np.ndarray:
    total = np.r_[0, np.cumsum(values, dtype=np.int64)]
    return (total[at[1:]] - total[at[:-1]]).astype(float)


def _runs(own: np.ndarray, keys: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """For each text, how many distinct keys it has and how often the most frequent one occurs."""
    if not len(keys):
        return np.zeros(n), np.zeros(n)
    order = np.lexsort((keys, own))
    o, k = own[order], keys[order]
    first = np.flatnonzero(np.r_[True, (o[1:] != o[:-1]) | (k[1:] != k[:-1])])
    size = np.diff(np.r_[first, len(k)])
    most = np.zeros(n)
    np.maximum.at(most, o[first], size)
    return np.bincount(o[first], minlength=n).astype(float), most


def statistics(data: np.ndarray, at: np.ndarray) -> np.ndarray:
    """A row for each text, a column for each of ``STATISTICS``."""
    n = len(at) - 1
    size = np.diff(at).astype(float)
    some = np.maximum(size, 1)
    kind = _CLASS[data]
    starts, ends, words_at = spans(data, at, "space")
    own = np.repeat(np.arange(n), np.diff(words_at))
    words = np.diff(words_at).astype(float)
    many = np.maximum(words, 1)
    length = ends - starts
    hashes = span_hashes(LOWER[data], starts, ends)
    distinct, top = _runs(own, hashes, n)
    upper = np.r_[0, np.cumsum(kind == 1, dtype=np.int64)]
    lower = np.r_[0, np.cumsum(kind == 2, dtype=np.int64)]
    ups, lows = upper[ends] - upper[starts], lower[ends] - lower[starts]
    last = kind[ends - 1] if len(ends) else np.zeros(0, np.uint8)
    breaks = np.flatnonzero(data == 10)
    break_own = np.searchsorted(at, breaks, side="right") - 1
    begin = np.sort(np.r_[at[:-1], breaks + 1])
    line_own = np.sort(np.r_[np.arange(n), break_own])
    stop = np.r_[begin[1:], len(data)]
    stop = np.where(np.r_[line_own[1:] == line_own[:-1], False], stop - 1, at[line_own + 1])
    full = stop > begin
    lines = np.bincount(line_own[full], minlength=n).astype(float)
    line_kinds, _ = _runs(line_own[full], span_hashes(data, begin[full], stop[full]), n)
    again = np.r_[False, (hashes[1:] == hashes[:-1]) & (own[1:] == own[:-1])] if len(hashes) else np.zeros(0, bool)
    junk = list(CLASSES).index
    shares = [_summed(kind == k, at) / some for k in range(1, len(CLASSES) + 2)]
    odd = np.isin(last, [1 + junk("shout"), 1 + junk("pipe"), 1 + junk("junk")])
    stops = _summed(kind == 1 + junk("stop"), at)
    columns = [
        np.log1p(size), np.log1p(words), np.log1p(lines), *shares, _summed(length, words_at) / many, _summed(length > 12, words_at) / many, _summed(length <= 2, words_at) / many,
        distinct / many, top / many, _summed((ups == 1) & (lows > 0), words_at) / many, _summed((ups > 1) & (lows == 0), words_at) / many, size / np.maximum(lines, 1),
        1 - line_kinds / np.maximum(lines, 1), _summed(again, words_at) / many, _summed(odd, words_at) / many, words / (1 + stops),
    ]
    out = np.stack(columns, axis=1)
    out[size == 0] = 0
    return out


def with_statistics(docs: DataFrame) -> DataFrame:
    """Every row of ``docs`` (doc_id, text and other columns but text are kept), with one double column a statistic."""
    importable(docs.sparkSession)
    others = [c for c in docs.columns if c != "text"]
    if clash := set(others) & set(STATISTICS):
        raise ValueError(f"columns of the input have names of statistics: {sorted(clash)}")
    schema = ", ".join([f"`{c}` {docs.schema[c].dataType.simpleString()}" for c in others] + [f"{s} double" for s in STATISTICS])

    def of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            done = [statistics(data, at) for _, _, data, at in pieces(batch.column("text"))]
            table = np.concatenate(done) if done else np.zeros((0, len(STATISTICS)))
            yield pa.RecordBatch.from_arrays([batch.column(c) for c in others] + [pa.array(x) for x in table.T], names=others + STATISTICS)

    return docs.select(*others, "text").mapInArrow(of, schema)


@dataclass(frozen=True)
class Rule:
    """A conjunction of (statistic, is it above, threshold)."""

    tests: tuple[tuple[int, bool, float], ...]

    def holds(self, x: np.ndarray) -> np.ndarray:
        out = np.ones(len(x), bool)
        for k, above, limit in self.tests:
            out &= x[:, k] > limit if above else x[:, k] <= limit
        return out

    def column(self) -> Column:
        return functools.reduce(operator.and_, (F.col(STATISTICS[k]) > limit if above else F.col(STATISTICS[k]) <= limit for k, above, limit in self.tests))


@dataclass
class Ensemble:
    bias: float
    rules: list[tuple[Rule, float]] = field(default_factory=list)
    linear: list[tuple[int, float, float, float]] = field(default_factory=list)  # statistic, low, high, weight

    def column(self) -> Column:
        """The score as an expression over the statistics' columns."""
        total = F.lit(self.bias)
        for rule, weight in self.rules:
            total = total + F.when(rule.column(), F.lit(weight)).otherwise(F.lit(0.0))
        for k, low, high, weight in self.linear:
            total = total + F.least(F.greatest(F.col(STATISTICS[k]), F.lit(low)), F.lit(high)) * F.lit(weight)
        return 1.0 / (1.0 + F.exp(-F.least(F.greatest(total, F.lit(-40.0)), F.lit(40.0))))

    def scores(self, x: np.ndarray) -> np.ndarray:
        total = np.full(len(x), self.bias)
        for rule, weight in self.rules:
            total += weight * rule.holds(x)
        for k, low, high, weight in self.linear:
            total += weight * np.clip(x[:, k], low, high)
        return 1 / (1 + np.exp(-np.clip(total, -40, 40)))


def tree_rules(x: np.ndarray, y: np.ndarray, weight: np.ndarray, seed: int = 7) -> list[Rule]:
    """Rules of all nodes of boosted trees, each grown on half of the rows."""
    rng = np.random.default_rng(seed)
    edges = [np.unique(np.quantile(x[:, k], np.linspace(0, 1, BINS + 1)[1:-1])) for k in range(x.shape[1])]
    binned = np.stack([np.searchsorted(e, x[:, k], side="left") for k, e in enumerate(edges)], axis=1)
    raw = np.full(len(y), np.log((weight @ y + 1) / (weight @ (1 - y) + 1)))
    rules: dict[Rule, None] = {}
    for _ in range(TREES):
        p = 1 / (1 + np.exp(-raw))
        gradient, curve = weight * (y - p), weight * p * (1 - p)
        drawn = rng.random(len(y)) < 0.5
        nodes = [((), np.ones(len(y), bool))]
        for level in range(DEPTH + 1):
            following = []
            for tests, inside in nodes:
                mine = inside & drawn
                g, h = gradient[mine].sum(), curve[mine].sum()
                split = None
                if level < DEPTH and mine.sum() >= 20:
                    best = 1e-3
                    for k, e in enumerate(edges):
                        if not len(e):
                            continue
                        gs = np.cumsum(np.bincount(binned[mine, k], gradient[mine], len(e) + 1))[:-1]
                        hs = np.cumsum(np.bincount(binned[mine, k], curve[mine], len(e) + 1))[:-1]
                        gain = gs**2 / (hs + 1) + (g - gs) ** 2 / (h - hs + 1) - g**2 / (h + 1)
                        j = int(np.argmax(gain))
                        if gain[j] > best:
                            best, split = gain[j], (k, j)
                if split is None:
                    raw[inside] += SHRINK * g / (h + 1)
                    continue
                k, j = split
                for above in (False, True):
                    test = (*tests, (k, above, float(edges[k][j])))
                    rules[Rule(test)] = None
                    following.append((test, inside & ((binned[:, k] > j) == above)))
            nodes = following
    return list(rules)


def lasso(features: np.ndarray, y: np.ndarray, weight: np.ndarray, penalty: float, rounds: int = 300) -> tuple[np.ndarray, float]:
    """Logistic regression with an L1 penalty, by accelerated proximal gradient; the intercept is free."""
    weight = weight / weight.sum()
    u = np.ones(features.shape[1]) / max(1, features.shape[1]) ** 0.5
    top = 1.0
    for _ in range(10):
        u = features.T @ (weight * (features @ u + 1))
        top = np.linalg.norm(u) or 1.0
        u = u / top
    step = 1 / (0.25 * (top + 1) * 1.5)
    w, b = np.zeros(features.shape[1]), 0.0
    zw, zb, t = w, b, 1.0
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(features @ zw + zb, -40, 40)))
        g = weight * (p - y)
        moved = zw - step * (features.T @ g)
        nw, nb = np.sign(moved) * np.maximum(np.abs(moved) - step * penalty, 0), zb - step * g.sum()
        t_next = (1 + (1 + 4 * t * t) ** 0.5) / 2
        zw, zb = nw + (t - 1) / t_next * (nw - w), nb + (t - 1) / t_next * (nb - b)
        w, b, t = nw, nb, t_next
    return w, b


def fitted(x: np.ndarray, y: np.ndarray, weight: np.ndarray, penalty: float = 1.5e-3) -> Ensemble:
    """Rules and winsorised statistics that the lasso keeps."""
    if not len(y) or y.min() == y.max():
        share = float(y.mean()) if len(y) else 0.5
        return Ensemble(float(np.log((share + 1e-9) / (1 - share + 1e-9))))
    weight = weight * len(y) / weight.sum()
    rules = tree_rules(x, y, weight)
    marks = np.stack([r.holds(x) for r in rules], axis=1).astype(np.float32) if rules else np.zeros((len(y), 0), np.float32)
    low, high = np.quantile(x, 0.025, axis=0), np.quantile(x, 0.975, axis=0)
    linear = np.clip(x, low, high)
    spread = linear.std(axis=0)
    use = np.flatnonzero(spread > 1e-9)
    linear = (0.4 * linear[:, use] / spread[use]).astype(np.float32)
    linear_mean = linear.mean(axis=0)
    w, b = lasso(np.concatenate([marks, linear - linear_mean], axis=1), y, weight, penalty)
    wr, wl = w[:len(rules)], w[len(rules):]
    return Ensemble(
        float(b - wl @ linear_mean), [(r, float(v)) for r, v in zip(rules, wr, strict=True) if v],
        [(int(k), float(low[k]), float(high[k]), float(0.4 * v / spread[k])) for k, v in zip(use, wl, strict=True) if v])


def trained(docs: DataFrame, labels: DataFrame, label: str = "quality", sample: int = SAMPLE) -> Ensemble:
    """An ensemble from the texts of ``docs`` that ``labels`` marks; ``labels`` must hold training rows only."""
    chosen = F.broadcast(sampled(labels, label, sample))  # at most 2 * sample rows
    got = with_statistics(docs.select("doc_id", "text").join(chosen, "doc_id").select("y", "weight", "text")).toPandas()
    x = got[STATISTICS].to_numpy(float)
    order = np.lexsort([*x.T, got["y"].to_numpy()])  # whatever order the rows came in
    return fitted(x[order], got["y"].to_numpy(float)[order], got["weight"].to_numpy(float)[order])


def scored(docs: DataFrame, model: Ensemble) -> DataFrame:
    """doc_id, score and the statistics of every row of ``docs``."""
    return with_statistics(docs.select("doc_id", "text")).withColumn("score", model.column())
