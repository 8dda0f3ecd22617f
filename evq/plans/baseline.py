"""Baselines: a miner that enumerates from a stream without memory, its lossy form, brute force, and sequence mining."""

from __future__ import annotations

from bisect import bisect_right
from collections.abc import Iterator
from itertools import product

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from evq import query as Q
from evq.operators.match import event_rows
from evq.order import strictest
from evq.plans.search import Engine, OverBudget, result
from evq.query import Query, Slot, canonical
from evq.scratch import importable, stored
from evq.sources.streams import StreamDB, pack
from evq.stream import Stream


def _labels(values: tuple[str | None, ...], allowed: set[str]) -> Iterator[tuple[Slot, ...]]:
    """Every way to read one attribute of some events: open, constant, or a variable shared by two or more equal cells."""
    def walk(i: int, made: tuple[Slot, ...], groups: tuple[tuple[str, int], ...]) -> Iterator[tuple[Slot, ...]]:
        if i == len(values):
            if all(n > 1 for _, n in groups):
                yield made
            return
        yield from walk(i + 1, (*made, None), groups)
        v = values[i]
        if v is None:
            return
        if v in allowed:
            yield from walk(i + 1, (*made, v), groups)
        for x, (value, n) in enumerate(groups):
            if value == v:
                yield from walk(i + 1, (*made, x), (*groups[:x], (v, n + 1), *groups[x + 1:]))
        yield from walk(i + 1, (*made, len(groups)), (*groups, (v, 1)))

    return walk(0, (), ())


def subsequences(events: list[tuple], k: int) -> Iterator[tuple[tuple, ...]]:
    """The different subsequences of so many events, each once by its earliest places: a long stream of few different events has few."""
    places: dict[tuple, list[int]] = {}
    for p, e in enumerate(events):
        places.setdefault(e, []).append(p)

    def walk(made: tuple[tuple, ...], after: int) -> Iterator[tuple[tuple, ...]]:
        if len(made) == k:
            yield made
            return
        for e, at in places.items():
            if at[-1] > after:
                yield from walk((*made, e), at[bisect_right(at, after)])

    return walk((), -1)


def readings(events: list[tuple], alphabet: list[list[str]], max_terms: int) -> Iterator[Query]:
    """Every query of up to so many terms that a stream matches, each at least once."""
    n = len(alphabet)
    allowed = [set(a) for a in alphabet]
    for k in range(1, max_terms + 1):
        for picked in subsequences(events, k):
            columns = [list(_labels(tuple(e[j] for e in picked), allowed[j])) for j in range(n)]
            for pick in product(*columns):
                terms = tuple(tuple(None if pick[j][i] is None else pick[j][i] if isinstance(pick[j][i], str) else (j, pick[j][i]) for j in range(n)) for i in range(k))
                if all(any(s is not None for s in t) for t in terms):
                    names: dict[tuple, int] = {}
                    yield tuple(tuple(names.setdefault(s, len(names)) if isinstance(s, tuple) else s for s in t) for t in terms)


def has_constants(q: Query) -> bool:
    return all(any(isinstance(s, str) for s in t) for t in q)


def prior(db: StreamDB, mode: str = "extended", max_terms: int | None = None, parallel: str = "auto", candidates: int | None = None, seconds: float | None = None, engine: Engine | None = None) -> tuple[list[Query], Engine, bool]:
    """The strictest queries by enumerating the shortest stream's readings, with all of its values, and testing each from scratch.

    extended covers the whole query model. lossy (and default, the same restriction) has no term without a constant: it
    misses queries, and keeps some to which stricter ones exist outside its reach.
    """
    if mode not in ("extended", "lossy", "default"):
        raise ValueError("mode is extended, lossy or default")
    engine = engine or Engine(db, max_terms, parallel, remember=False, candidates=candidates, seconds=seconds)
    if not engine.n_streams:
        return [], engine, True
    room = engine.problem.max_terms
    first = db.df.where(F.col("stream_id") == F.lit(engine.first_id)).orderBy("pos").collect()  # one stream
    events = [tuple(r[a] for a in db.attributes) for r in first]
    values = [sorted({e[j] for e in events if e[j] is not None}) for j in range(len(db.attributes))]
    seen: set[Query] = set()
    complete = True
    good: list[Query] = []
    try:
        batch: list[Query] = []
        for q in readings(events, values, room):
            q = canonical(q)
            if q not in seen and (mode == "extended" or has_constants(q)):
                seen.add(q)
                batch.append(q)
                if len(batch) >= 5000:
                    good += engine.filter(batch)
                    batch = []
        good += engine.filter(batch)
    except OverBudget:
        complete, good = False, list(engine.supported - {()})
    return sorted(strictest(good), key=Q.format), engine, complete


def prior_frame(db: StreamDB, mode: str = "extended", **options) -> DataFrame:
    found, engine, complete = prior(db, mode, **options)
    return result(db.spark, found, engine.n_streams, complete, engine.bounded)


def brute_force(db: StreamDB, max_terms: int | None = None) -> set[Query]:
    """All supported queries of up to so many terms, by testing every reading of the shortest stream."""
    engine = Engine(db, max_terms, "driver", remember=False)
    if not engine.n_streams:
        return set()
    tries = {canonical(q) for q in readings(engine.problem.streams[0], engine.problem.alphabet, engine.problem.max_terms)}
    return set(engine.filter(sorted(tries, key=Q.format)))


def _itemsets(event: tuple) -> list[tuple]:
    """Every term without variables that an event meets."""
    return [t for t in product(*((None,) if v is None else (None, v) for v in event)) if any(v is not None for v in t)]


def common_sequences(db: StreamDB, max_terms: int = 10) -> list[Query]:
    """The strictest type queries by prefix-projected sequence mining at full support: an itemset for each event.

    A pass over the packed streams for each number of terms. A stream's projection by a prefix is what stands behind the prefix's earliest end, and an
    itemset extends the prefix there if the last event that has it does; no sequence of more than ``max_terms`` itemsets is looked at.
    """
    importable(db.spark)
    attributes = list(db.attributes)
    packed = stored(pack(db).select("events"), "sequences")
    n_streams = packed.count()
    prefixes: list[Query] = [()]
    found: list[Query] = []
    while n_streams and prefixes and len(prefixes[0]) < max_terms:
        sent = db.spark.sparkContext.broadcast(prefixes)  # the query lattice, never data

        def of(batches: Iterator[pa.RecordBatch], sent=sent) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                for events in event_rows(batch.column("events"), attributes):
                    stream, ends = Stream(events), {}
                    for e, k in {e: k for k, e in enumerate(events)}.items():  # its last place
                        for t in _itemsets(e):
                            ends[t] = max(ends.get(t, -1), k)
                    for i, prefix in enumerate(sent.value):
                        after = stream.end(Stream.substituted(prefix, ()))
                        terms = [Q.format((t,)) for t, k in ends.items() if k > after]
                        yield pa.RecordBatch.from_arrays([pa.array([i] * len(terms), pa.int32()), pa.array(terms, pa.string())], names=["prefix", "term"])

        rows = packed.mapInArrow(of, "prefix int, term string").groupBy("prefix", "term").agg(F.count("*").alias("d")).where(F.col("d") == n_streams).collect()
        prefixes = [(*prefixes[r["prefix"]], Q.parse(r["term"])[0]) for r in rows]
        found += prefixes
    return sorted(strictest(found), key=Q.format)
