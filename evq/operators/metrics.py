"""Measures of runs and answers."""

from __future__ import annotations

import math
import statistics
import time
from collections.abc import Callable, Iterable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from evq.query import Query, canonical


def timed(run: Callable[[], object], repeats: int = 5) -> dict[str, float]:
    """Mean, spread and bounds of the seconds of several runs."""
    seconds = []
    for _ in range(repeats):
        began = time.perf_counter()
        run()
        seconds.append(time.perf_counter() - began)
    return {"mean": statistics.fmean(seconds), "stddev": statistics.stdev(seconds) if repeats > 1 else 0.0, "min": min(seconds), "max": max(seconds), "runs": repeats}


def speedup(slow: float, fast: float) -> dict[str, float]:
    return {"ratio": slow / fast, "orders": math.log10(slow / fast)}


def relative(values: list[float]) -> list[float]:
    """Each value as a share of the first."""
    return [v / values[0] if values[0] else math.nan for v in values]


def quality(found: Iterable[Query], truth: Iterable[Query]) -> dict[str, float]:
    """Descriptive queries, how many of them were found, and how many found ones are not descriptive."""
    f, t = set(map(canonical, found)), set(map(canonical, truth))
    hit = len(f & t)
    return {"descriptive": len(t), "found": hit, "not_descriptive": len(f - t), "recall": hit / len(t) if t else 1.0, "precision": hit / len(f) if f else 1.0}


def quality_frame(found: DataFrame, truth: DataFrame) -> DataFrame:
    """The counts of ``quality`` for two result tables, by joins on the query text."""
    f, t = found.select("query").distinct(), truth.select("query").distinct()
    hit, miss = f.join(t, "query", "left_semi"), f.join(t, "query", "left_anti")
    one = lambda df, name: df.agg(F.count("*").alias(name))
    return one(t, "descriptive").crossJoin(one(hit, "found")).crossJoin(one(miss, "not_descriptive"))


def limit_length(build: Callable[[int], object], solve: Callable[[object], bool], lengths: Iterable[int]) -> tuple[int | None, int | None]:
    """The longest of ascending lengths that is solved within the budget, and the first that isn't."""
    last = None
    for n in lengths:
        if not solve(build(n)):
            return last, n
        last = n
    return last, None


def trend(df: DataFrame, x: str, y: str) -> DataFrame:
    """Slope and correlation of a measure over a parameter."""
    return df.agg(F.regr_slope(F.col(y).cast("double"), F.col(x).cast("double")).alias("slope"), F.corr(F.col(x).cast("double"), F.col(y).cast("double")).alias("correlation"))


def rank_correlation(xs: list[float], ys: list[float]) -> float:
    """Spearman's, ties by mean rank."""
    def ranks(v: list[float]) -> list[float]:
        order = sorted(v)
        return [statistics.fmean([i for i, y in enumerate(order) if y == x]) for x in v]

    a, b = ranks(xs), ranks(ys)
    return statistics.correlation(a, b) if len(set(a)) > 1 and len(set(b)) > 1 else math.nan
