"""Discovered queries over live streams, databases from them, and upkeep of the answer as streams come in."""

from __future__ import annotations

import json
from collections.abc import Iterator, Sequence

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from evq import query as Q
from evq.order import strictest
from evq.query import Query
from evq.scratch import importable
from evq.stream import Stream


def advance(queries: Sequence[Query], partial: list[list], event: tuple, at: int, window: int) -> tuple[list[list], list[tuple[int, int]]]:
    """Partial matches [query, terms met, binding, begin] after an event, and (query, begin) of the matches it ends.

    Of partial matches with the same query, terms and binding only the latest to begin is kept: what ends one ends the other,
    and it lasts longest. Those that began longer ago than the window are dropped.
    """
    best: dict[tuple, int] = {(q, n, tuple(map(tuple, b))): begin for q, n, b, begin in partial if at - begin <= window}
    done: dict[tuple[int, int], None] = {}
    grown = dict(best)
    for (q, n, bound), begin in [*best.items(), *(((q, 0, ()), at) for q in range(len(queries)))]:
        held, ok = dict(bound), True
        for j, s in enumerate(queries[q][n]):
            if s is not None and ok:
                v = event[j]
                ok = v is not None and (v == s if isinstance(s, str) else held.setdefault(s, v) == v)
        if not ok:
            continue
        if n + 1 == len(queries[q]):
            done[q, begin] = None
        else:
            key = q, n + 1, tuple(sorted(held.items()))
            grown[key] = max(begin, grown.get(key, begin))
    return [[q, n, [list(x) for x in b], begin] for (q, n, b), begin in grown.items()], sorted(done)


def evaluate(stream: DataFrame, queries: Sequence[Query], key: str, ts: str, attributes: Sequence[str], window_us: int, late: str = "1 hour") -> DataFrame:
    """(key, query, begin_us, end_us) whenever an event of a key ends a match no longer than the window.

    ``stream`` (streaming) is watermarked by ``ts``; events of a micro-batch are worked on in time order; those before what their key has seen already
    are late and skipped. A key's state is dropped once the watermark has passed its window.
    """
    importable(stream.sparkSession)
    texts = [Q.format(q) for q in queries]
    kind = stream.schema[key].dataType.simpleString()

    def of(name: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        partial, seen = (json.loads(state.get[0]), state.get[1]) if state.exists else ([], -(1 << 62))
        out = []
        rows = pd.concat(list(batches)).sort_values(["evq_us", *attributes], kind="stable")
        for event in rows[["evq_us", *attributes]].itertuples(index=False, name=None):
            if event[0] < seen:
                continue
            seen = event[0]
            partial, done = advance(queries, partial, tuple(None if pd.isna(v) else v for v in event[1:]), seen, window_us)
            out += [(name[0], texts[q], begin, seen) for q, begin in done]
        state.update((json.dumps(partial), seen))
        state.setTimeoutTimestamp(max(seen + window_us, state.getCurrentWatermarkMs() * 1000 + 1000) // 1000 + 1)
        yield pd.DataFrame(out, columns=["key", "query", "begin_us", "end_us"])

    plain = stream.withColumn("evq_ts", F.col(ts).cast("timestamp")).withWatermark("evq_ts", late).select(
        F.col(key).alias("key"), "evq_ts", F.unix_micros("evq_ts").alias("evq_us"), *(F.col(a).cast("string").alias(a) for a in attributes))
    return plain.groupBy("key").applyInPandasWithState(of, f"key {kind}, query string, begin_us long, end_us long", "partial string, seen long", "append", GroupStateTimeout.EventTimeTimeout)


def evaluate_batch(df: DataFrame, queries: Sequence[Query], key: str, ts_us: str, attributes: Sequence[str], window_us: int) -> DataFrame:
    """The same over a finished table (``ts_us``: microseconds), key by key."""
    importable(df.sparkSession)
    texts, kind = [Q.format(q) for q in queries], df.schema[key].dataType.simpleString()

    def of(rows: pd.DataFrame) -> pd.DataFrame:
        partial, out = [], []
        for name, at, *event in rows.sort_values(["at", *attributes], kind="stable")[["key", "at", *attributes]].itertuples(index=False, name=None):
            partial, done = advance(queries, partial, tuple(None if pd.isna(v) else v for v in event), at, window_us)
            out += [(name, texts[q], begin, at) for q, begin in done]
        return pd.DataFrame(out, columns=["key", "query", "begin_us", "end_us"])

    plain = df.select(F.col(key).alias("key"), F.col(ts_us).alias("at"), *(F.col(a).cast("string").alias(a) for a in attributes))
    return plain.groupBy("key").applyInPandas(of, f"key {kind}, query string, begin_us long, end_us long")


def windows(stream: DataFrame, key: str, ts: str, attributes: Sequence[str], size: str, slide: str | None = None, late: str = "1 hour") -> DataFrame:
    """(key, start, events): a packed stream for each key and tumbling or sliding window, when the watermark closes it."""
    packed = F.sort_array(F.collect_list(F.struct("evq_ts", *attributes))).alias("events")
    marked = stream.withColumn("evq_ts", F.col(ts).cast("timestamp")).withWatermark("evq_ts", late)
    return marked.groupBy(F.col(key).alias("key"), F.window("evq_ts", size, slide) if slide else F.window("evq_ts", size)).agg(packed).select("key", F.col("window.start").alias("start"), "events")


def sessions(stream: DataFrame, key: str, ts: str, attributes: Sequence[str], gap: str, late: str = "1 hour") -> DataFrame:
    """The same for sessions between pauses."""
    packed = F.sort_array(F.collect_list(F.struct("evq_ts", *attributes))).alias("events")
    marked = stream.withColumn("evq_ts", F.col(ts).cast("timestamp")).withWatermark("evq_ts", late)
    return marked.groupBy(F.col(key).alias("key"), F.session_window("evq_ts", gap)).agg(packed).select("key", F.col("session_window.start").alias("start"), "events")


class Upkeep:
    """The supported queries of a growing database. A new stream can only take queries away, so only the held ones are tested."""

    def __init__(self, supported: Sequence[Query]):
        self.supported = list(supported)

    def add(self, events: Sequence[tuple]) -> None:
        stream = Stream(events)
        self.supported = [q for q in self.supported if stream.matches(q)]

    def add_batch(self, packed: DataFrame, attributes: Sequence[str]) -> None:
        """For foreachBatch: streams as rows with an array of events; tested where they lie, only failures come back."""
        held = list(self.supported)

        def of(batches):
            bad: set[int] = set()
            for pdf in batches:
                for events in pdf["events"]:
                    stream = Stream([tuple(e[a] for a in attributes) for e in events])
                    bad |= {i for i, q in enumerate(held) if i not in bad and not stream.matches(q)}
            yield pd.DataFrame({"i": sorted(bad)}, dtype="int64")

        importable(packed.sparkSession)
        gone = {r["i"] for r in packed.select("events").mapInPandas(of, "i long").distinct().collect()}
        self.supported = [q for i, q in enumerate(held) if i not in gone]

    def descriptive(self) -> list[Query]:
        return sorted(strictest(self.supported), key=Q.format)
