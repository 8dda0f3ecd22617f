"""The discovery problem in memory, and engines that test candidates against a database on Spark."""

from __future__ import annotations

import copy
import time
from collections.abc import Iterator, Sequence
from dataclasses import dataclass, field, replace

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from evq import query as Q
from evq.grow import children
from evq.operators.carried import Carried
from evq.operators.match import event_rows
from evq.query import Query
from evq.scratch import importable, stored
from evq.sources.streams import StreamDB, alphabet, cells, compacted, pack
from evq.stream import Stream, Streams

#: Cells of a compacted database up to which it is sent to every task (about 100 bytes each there).
SENT_CELLS = 500_000
#: Streams that reject candidates before any job starts.
PILOTS = 3
#: Streams behind the pilots from which on they are tested together.
TOGETHER = 32
#: Candidates that are sent to the packed streams at once.
WAVE = 50_000
#: Queries that a task explores before it hands its open ones back to be dealt anew.
NODES_A_TASK = 20_000


@dataclass
class Problem:
    """Streams as tuples of events (pilots first), values and most variables by attribute, and a bound on terms."""

    streams: list[list[tuple]]
    alphabet: list[list[str]]
    max_vars: list[int]
    max_terms: int | None
    remember: bool = True
    _built: list[Stream | Streams] = field(default_factory=list)

    def __getstate__(self):
        return self.__dict__ | {"_built": []}

    @property
    def built(self) -> list[Stream | Streams]:
        if not self._built:
            alone, rest = (self.streams[:PILOTS], self.streams[PILOTS:]) if self.remember and len(self.streams) >= PILOTS + TOGETHER else (self.streams, [])
            self._built = [*(Stream(s, self.remember) for s in alone), *([Streams(rest)] if rest else [])]
        return self._built

    def supported(self, q: Query) -> bool:
        """Whether all streams match; the first that doesn't decides."""
        return all(s.matches(q) for s in self.built)

    def children(self, q: Query, values: bool = True, variables: bool = True, only: Sequence[int] | None = None) -> list[Query]:
        use = range(len(self.alphabet)) if only is None else only
        return list(children(q, [a if j in use else [] for j, a in enumerate(self.alphabet)], [m if j in use else 0 for j, m in enumerate(self.max_vars)], values, variables, self.max_terms))


class OverBudget(Exception):
    """Discovery has tested as many candidates, or taken as many seconds, as it may."""


class Engine:
    """Tells which candidates all streams support; counts them; stops at the budget."""

    def __init__(self, db: StreamDB, max_terms: int | None, parallel: str = "auto", remember: bool = True, candidates: int | None = None, seconds: float | None = None, var_bound: str = "repeats"):
        if var_bound not in ("repeats", "length"):
            raise ValueError("var_bound is repeats or length")
        self.spark: SparkSession = db.spark
        self.attributes = list(db.attributes)
        importable(self.spark)
        found = alphabet(db).collect()  # no longer than the shortest stream
        values = [sorted(r["value"] for r in found if r["attr"] == a) for a in self.attributes]
        small = compacted(db, dict(zip(self.attributes, values, strict=True)))
        packed = small.df.groupBy("stream_id").agg(F.sort_array(F.collect_list(F.struct("pos", *self.attributes))).alias("events"))
        every = db.df.select("stream_id").distinct()  # a stream may have lost all its events
        self.packed = stored(every.join(packed, "stream_id", "left").withColumn("events", F.coalesce("events", F.array().cast(packed.schema["events"].dataType))).withColumn("n", F.size("events")), "packed")
        size = self.packed.agg(F.count("*").alias("d"), F.sum("n").alias("n"), F.min("n").alias("low")).first()
        self.n_streams = size["d"]
        pairs = cells(db.with_df(self.packed.select("stream_id", F.inline("events")))).groupBy("stream_id", "attr", "value").agg(F.floor(F.count("*") / 2).alias("p")).groupBy("stream_id", "attr").agg(F.sum("p").alias("p"))
        most = {r["attr"]: r["p"] if r["d"] == self.n_streams else 0 for r in pairs.groupBy("attr").agg(F.min("p").alias("p"), F.count("*").alias("d")).collect()}
        cap = min(size["low"] or 0, max_terms) if max_terms else size["low"] or 0
        if var_bound == "length":  # half of the shortest stream's events, whatever repeats in it
            shortest = db.df.groupBy("stream_id").agg(F.count("*").alias("n")).agg(F.min("n")).first()[0] or 0
            most, cap = {a: shortest // 2 for a in self.attributes}, min(shortest, max_terms) if max_terms else shortest
        pilots = self.packed.orderBy("n", "stream_id").limit(PILOTS)
        fits = (size["n"] or 0) * len(self.attributes) <= SENT_CELLS
        if parallel == "auto":
            parallel = "search" if fits else "data"
        if parallel in ("search", "driver") and not fits:
            raise ValueError(f"over {SENT_CELLS} cells are too many to send to every task or to the driver; use parallel='data'")
        self.parallel = parallel
        rows = (self.packed.orderBy("n", "stream_id") if parallel in ("search", "driver") else pilots).select("stream_id", "events").collect()
        self.first_id = rows[0]["stream_id"] if rows else None
        streams = [[tuple(e[a] for a in self.attributes) for e in r["events"]] for r in rows]
        self.problem = Problem(streams, values, [int(most.get(a, 0)) for a in self.attributes], cap, remember)
        self.pilot = Problem(streams[:PILOTS], values, self.problem.max_vars, cap, remember)
        self.sent = self.spark.sparkContext.broadcast(self.problem) if parallel == "search" else None
        self.tested = self.past_pilots = self.jobs = self.far_bindings = 0
        self.supported: set[Query] = {()}
        self.bounded = max_terms is not None
        self.most, self.until = candidates, None if seconds is None else time.monotonic() + seconds
        self.slots = max(2, self.spark.sparkContext.defaultParallelism)
        self.carried: Carried | None = None

    def again(self) -> Engine:
        """The same database and limits with nothing remembered and all counters at zero."""
        other = copy.copy(self)
        other.problem, other.pilot = (replace(p, _built=[]) for p in (self.problem, self.pilot))
        other.tested = other.past_pilots = other.jobs = other.far_bindings = 0
        other.supported = {()}
        other.carried = None
        return other

    @property
    def bindings(self) -> int:
        """Bindings tried, here and in tasks."""
        return self.far_bindings + sum(x.tested for x in [*self.pilot.built, *self.problem.built])

    def _room(self) -> int | None:
        """How many more candidates may be tested; no number where there is no such bound. None are left once the time is over."""
        if self.until is not None and time.monotonic() > self.until:
            return 0
        return None if self.most is None else max(0, self.most - self.tested)

    def filter(self, candidates: Sequence[Query]) -> list[Query]:
        """Those that all streams support, in order. Of a wave beyond the budget the first ones are tested and kept, then the run ends."""
        room = self._room()
        wave = candidates if room is None else candidates[:room]
        self.tested += len(wave)
        good = self._tested(wave)
        self.supported.update(good)
        if len(wave) < len(candidates):
            raise OverBudget
        return good

    def _tested(self, candidates: Sequence[Query]) -> list[Query]:
        left = [q for q in candidates if self.pilot.supported(q)]
        self.past_pilots += len(left)
        if not left or self.n_streams <= len(self.pilot.streams) or not self.n_streams:
            return left if self.n_streams else []
        if self.parallel == "driver":
            return [q for q in left if self.problem.supported(q)]
        self.jobs += 1
        if self.parallel == "search":
            sent = self.sent

            def of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
                problem = sent.value
                for batch in batches:
                    before = sum(x.tested for x in problem.built)
                    ok = [problem.supported(Q.parse(t)) for t in batch.column("query").to_pylist()]
                    texts = [t for t, good in zip(batch.column("query").to_pylist(), ok, strict=True) if good]
                    yield pa.RecordBatch.from_pydict({"query": pa.array([*texts, None], pa.string()), "n": pa.array([*[0] * len(texts), sum(x.tested for x in problem.built) - before], pa.int64())})

            asked = self.spark.createDataFrame([(Q.format(q),) for q in left], "query string").repartition(min(self.slots, 1 + len(left) // 8))
            rows = asked.mapInArrow(of, "query string, n long").collect()
            self.far_bindings += sum(r["n"] for r in rows)
            good = {r["query"] for r in rows}
            return [q for q in left if Q.format(q) in good]
        if self.parallel == "carried":
            self.carried = self.carried or Carried(StreamDB(self.packed.select("stream_id", F.inline("events")), tuple(self.attributes)))
            good = set()
            for low in range(0, len(left), WAVE):
                counted = self.carried.supports(left[low:low + WAVE])
                good |= {r["query"] for r in counted.where(F.col("support") == self.n_streams).select("query").collect()}
            return [q for q in left if Q.format(q) in good]
        gone: set[int] = set()
        for low in range(0, len(left), WAVE):
            gone |= self._failing(left[low:low + WAVE], low)
        return [q for i, q in enumerate(left) if i not in gone]

    def _failing(self, wave: Sequence[Query], low: int) -> set[int]:
        """Numbers, from ``low``, of those that some packed stream does not match: one pass over the data."""
        sent, attributes, remember = self.spark.sparkContext.broadcast(wave), self.attributes, self.problem.remember

        def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            fails, tested = [False] * len(sent.value), 0
            for batch in batches:
                for events in event_rows(batch.column("events"), attributes):
                    stream = Stream(events, remember)
                    for i, q in enumerate(sent.value):
                        fails[i] = fails[i] or not stream.matches(q)
                    tested += stream.tested
            bad = [i for i, f in enumerate(fails) if f]
            yield pa.RecordBatch.from_arrays([pa.array([*bad, -1], pa.int32()), pa.array([*[0] * len(bad), tested], pa.int64())], names=["i", "n"])

        rows = self.packed.select("events").mapInArrow(count, "i int, n long").groupBy("i").agg(F.sum("n").alias("n")).collect()  # no more than the wave
        self.far_bindings += sum(r["n"] for r in rows)
        return {low + r["i"] for r in rows if r["i"] >= 0}

    def explore(self, roots: Sequence[Query], values: bool, variables: bool, only: Sequence[int] | None) -> tuple[set[Query], set[Query]]:
        """Depth-first from supported roots: (supported queries below and with them, those of them without a supported child)."""
        if self.parallel != "search":
            return self._waves(roots, values, variables, only)
        found: set[Query] = set(roots)
        leaves: set[Query] = set()
        stack = list(roots)
        sent = self.sent
        while stack:
            room, tasks = self._room(), min(4 * self.slots, len(stack))
            if room == 0:
                raise OverBudget
            limit = NODES_A_TASK if room is None else min(NODES_A_TASK, -(-room // tasks))
            seconds = None if self.until is None else self.until - time.monotonic()
            self.jobs += 1

            def of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
                problem, began = sent.value, time.monotonic()
                for batch in batches:
                    mine = [Q.parse(t) for t in batch.column("query").to_pylist()]
                    out, tested, before = [], 0, sum(x.tested for x in problem.built)
                    while mine and tested < limit and (seconds is None or time.monotonic() - began < seconds):
                        q = mine.pop()
                        tries = problem.children(q, values, variables, only)
                        tested += len(tries)
                        good = [c for c in tries if problem.supported(c)]
                        out.append((Q.format(q), "inner" if good else "leaf", 0))
                        mine += good[::-1]
                    out += [(Q.format(q), "open", 0) for q in mine] + [("", "tested", tested), ("", "bindings", sum(x.tested for x in problem.built) - before)]
                    text, state, n = zip(*out, strict=True)
                    yield pa.RecordBatch.from_pydict({"query": text, "state": state, "n": pa.array(n, pa.int64())})

            dealt = self.spark.createDataFrame([(Q.format(q),) for q in stack], "query string").repartition(tasks)
            stack = []
            for r in dealt.mapInArrow(of, "query string, state string, n long").collect():  # the query lattice, never data
                if r["state"] == "tested":
                    self.tested += r["n"]
                elif r["state"] == "bindings":
                    self.far_bindings += r["n"]
                else:
                    q = Q.parse(r["query"])
                    found.add(q)
                    if r["state"] == "leaf":
                        leaves.add(q)
                    elif r["state"] == "open":
                        stack.append(q)
            self.supported |= found
        return found, leaves

    def _waves(self, roots: Sequence[Query], values: bool, variables: bool, only: Sequence[int] | None) -> tuple[set[Query], set[Query]]:
        """The same with passes over the data, each for the children of as many open queries, the last pushed first, as fill a wave."""
        found, leaves, stack = set(roots), set(), list(roots)
        while stack:
            opened: list[tuple[Query, list[Query]]] = []
            size = 0
            while stack and size < WAVE:
                q = stack.pop()
                opened.append((q, self.problem.children(q, values, variables, only)))
                size += len(opened[-1][1])
            good = set(self.filter([c for _, cs in opened for c in cs]))
            found |= good
            leaves |= {q for q, cs in opened if not good.intersection(cs)}
            stack += [c for _, cs in reversed(opened) for c in reversed(cs) if c in good]
        return found, leaves


def result(spark: SparkSession, queries: Sequence[Query], support: int, complete: bool = True, bounded: bool = False) -> DataFrame:
    """``complete``: the search came to its end. ``bounded``: it was for queries up to some length; longer ones may be supported and stricter."""
    rows = [(Q.format(q), Q.kind(q), len(q), support, complete, bounded) for q in queries]
    return spark.createDataFrame(rows, "query string, kind string, n_terms int, support long, complete boolean, bounded boolean")


__all__ = ["Engine", "OverBudget", "Problem", "result", "pack"]
