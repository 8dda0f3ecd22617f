"""Queries and discovery from SQL: functions over query texts, and table functions."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf

from evq import query as Q
from evq.combine import overlays
from evq.grow import children
from evq.order import is_stricter, strictest
from evq.plans.search import Problem
from evq.scratch import importable
from evq.stream import Stream


def _kind(text: pd.Series) -> pd.Series:
    return text.map(lambda t: None if t is None else Q.kind(Q.parse(t)))


def _canonical(text: pd.Series) -> pd.Series:
    return text.map(lambda t: None if t is None else Q.format(Q.canonical(Q.parse(t))))


def _stricter(q: pd.Series, p: pd.Series) -> pd.Series:
    return pd.Series([is_stricter(Q.parse(a), Q.parse(b)) for a, b in zip(q, p, strict=True)])


def _match(events: pd.Series, text: pd.Series) -> pd.Series:
    """Events: an array of events, each an array with a string for each attribute."""
    return pd.Series([Stream([tuple(e) for e in es]).matches(Q.parse(t)) for es, t in zip(events, text, strict=True)])


def _support(events: pd.Series, text: pd.Series) -> int:
    return int(_match(events, text).sum())


class Children:
    """Children of a query; the alphabet as arrays of values, one for each attribute."""

    def eval(self, query: str, alphabet: list[list[str]], max_vars: int) -> Iterator[tuple[str]]:
        for c in children(Q.parse(query), [list(a) for a in alphabet], [max_vars] * len(alphabet)):
            yield (Q.format(c),)


class Overlays:
    """Overlays of two queries."""

    def eval(self, a: str, b: str) -> Iterator[tuple[str]]:
        for m in overlays(Q.parse(a), Q.parse(b)):
            yield (Q.format(m),)


class Discover:
    """Descriptive queries of a small database: rows (db_id, stream_id, pos, event: array of strings), partitioned by db_id."""

    def __init__(self):
        self.db, self.rows = None, {}

    def eval(self, row) -> None:
        self.db = row["db_id"]
        self.rows.setdefault(row["stream_id"], []).append((row["pos"], tuple(row["event"])))

    def terminate(self) -> Iterator[tuple[str, str, int]]:
        streams = sorted(([e for _, e in sorted(r, key=lambda x: x[0])] for r in self.rows.values()), key=len)
        if not streams:
            return
        built = [Stream(s) for s in streams]
        n = len(streams[0][0])
        alphabet = [sorted(set.intersection(*(set(s.counts[j]) for s in built))) for j in range(n)]
        most = [min(sum(c // 2 for c in s.counts[j].values()) for s in built) for j in range(n)]
        problem, found, stack = Problem(streams, alphabet, most, len(streams[0])), [], [()]
        while stack:
            q = stack.pop()
            good = [c for c in problem.children(q) if problem.supported(c)]
            stack += good
            if not good and q:
                found.append(q)
        for q in sorted(strictest(found), key=Q.format):
            yield str(self.db), Q.format(q), len(streams)


def register(spark: SparkSession) -> None:
    """evq_kind, evq_canonical, evq_stricter, evq_match, evq_support; tables evq_children, evq_overlay, evq_discover."""
    importable(spark)
    for name, f, kind in (("evq_kind", _kind, "string"), ("evq_canonical", _canonical, "string"), ("evq_stricter", _stricter, "boolean"), ("evq_match", _match, "boolean"), ("evq_support", _support, "long")):
        spark.udf.register(name, pandas_udf(f, kind))
    for name, f, kind in (("evq_children", Children, "query: string"), ("evq_overlay", Overlays, "query: string"), ("evq_discover", Discover, "db_id: string, query: string, support: bigint")):
        spark.udtf.register(name, F.udtf(f, returnType=kind))
