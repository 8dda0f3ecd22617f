"""Discovery of the descriptive queries of a database, by any point of the design space.

Axes: direction (up, down), strategy (dfs, bfs), construction (unified: mixed queries at once; split: types and patterns
first, then merged) and attributes (joint; apart: each by itself, then merged). All points give the same answer.
"""

from __future__ import annotations

import time
from collections.abc import Callable, Iterable
from dataclasses import dataclass, field

from pyspark.sql import DataFrame

from evq import query as Q
from evq.combine import overlays
from evq.grow import generalisations
from evq.order import strictest
from evq.plans.search import Engine, OverBudget, result
from evq.query import Query, attr_part, blanked, canonical, kind, value_part, var_part
from evq.sources.streams import StreamDB

#: The four main variants: strategy, construction, attributes.
VARIANTS = {
    "dfs_joint": ("dfs", "unified", "joint"),
    "dfs_per_attr": ("dfs", "unified", "apart"),
    "bfs_split_joint": ("bfs", "split", "joint"),
    "bfs_split_per_attr": ("bfs", "split", "apart"),
}
#: Points kept for comparison.
ABLATIONS = {
    "bfs_unified_joint": ("bfs", "unified", "joint"),
    "bfs_unified_per_attr": ("bfs", "unified", "apart"),
    "dfs_split_joint": ("dfs", "split", "joint"),
    "dfs_split_per_attr": ("dfs", "split", "apart"),
}
#: Events of the shortest stream from which going down is refused.
MAX_START_EVENTS = 6


@dataclass
class Discovery:
    """What a run found, and what it took."""

    supported: set[Query]
    leaves: set[Query]
    complete: bool
    counters: dict[str, int] = field(default_factory=dict)
    seconds: float = 0.0
    bounded: bool = False

    def queries(self, emit: str = "descriptive") -> list[Query]:
        """supported: all; leaves: those without a supported child; descriptive: the strictest."""
        found = {"supported": self.supported, "leaves": self.leaves, "descriptive": self.leaves}[emit] - {()}
        return sorted(strictest(found) if emit == "descriptive" else found, key=Q.format)


def _levels(engine: Engine, values: bool, variables: bool, only: list[int] | None) -> tuple[set[Query], set[Query]]:
    """Breadth-first: the children of a whole level are one wave."""
    found: set[Query] = {()}
    leaves: set[Query] = set()
    level: list[Query] = [()]
    while level:
        by_parent = [(q, engine.problem.children(q, values, variables, only)) for q in level]
        good = set(engine.filter([c for _, cs in by_parent for c in cs]))
        leaves |= {q for q, cs in by_parent if not good.intersection(cs)}
        found |= good
        level = [c for _, cs in by_parent for c in cs if c in good]
    return found, leaves


def _merged(engine: Engine, parts: list[set[Query]], of: list[Callable[[Query], Query]], only: list[int] | None, how: str) -> set[Query]:
    """All supported queries whose part by each function is in (or empty, by) the set beside it.

    product: overlays of every pair. stepwise: both hierarchies from their roots; children of supported merged queries
    whose parts are known, level by level.
    """
    known = set().union(*parts)
    if how == "product":
        room = engine.problem.max_terms
        tries = {m for a in parts[0] for b in parts[1] if a and b for m in overlays(a, b, room)} - known
        return known | set(engine.filter(sorted(tries, key=Q.format)))
    found, level = set(known), sorted(known, key=Q.format)
    while level:
        tries = [c for q in level for c in engine.problem.children(q, only=only) if c not in known and all(f(c) in part for f, part in zip(of, parts, strict=True))]
        level = engine.filter(tries)
        found |= set(level)
    return found


def _leaves(engine: Engine, found: set[Query], only: list[int] | None = None) -> set[Query]:
    from evq.grow import parent

    return found - {parent(q) for q in found if q}


def _up(engine: Engine, strategy: str, construction: str, only: list[int] | None, merge: str) -> tuple[set[Query], set[Query]]:
    def search(values: bool, variables: bool) -> tuple[set[Query], set[Query]]:
        return _levels(engine, values, variables, only) if strategy == "bfs" else engine.explore([()], values, variables, only)

    if construction == "unified":
        return search(True, True)
    types, patterns = search(True, False)[0], search(False, True)[0]
    found = _merged(engine, [types, patterns], [value_part, var_part], only, merge)
    return found, _leaves(engine, found)


def _down(engine: Engine, strategy: str, construction: str, only: list[int], merge: str) -> set[Query]:
    """From the shortest stream to what all support; for merges also everything more general."""
    streams = engine.problem.streams
    if not streams:
        return {()}
    start = [tuple(v if j in only else None for j, v in enumerate(e)) for e in streams[0]]
    start = tuple(t for t in start if any(v is not None for v in t))
    if len(start) > MAX_START_EVENTS:
        raise ValueError(f"the shortest stream has {len(start)} events; going down is for {MAX_START_EVENTS} at most")
    room = engine.problem.max_terms

    def descend(first: Query, keep: Callable[[Query], bool]) -> set[Query]:
        seen, found, level = {first}, set(), [first]
        while level:
            if strategy == "bfs":
                size = max(map(Q.size, level))
                now, level = [q for q in level if Q.size(q) == size], [q for q in level if Q.size(q) < size]
            else:
                now, level = [level[-1]], level[:-1]
            good = set(engine.filter([q for q in now if len(q) <= room]))
            found |= good
            for q in now:
                for g in generalisations(q):
                    if g not in seen and keep(g):
                        seen.add(g)
                        level.append(g)
        return found | {()}

    if construction == "unified":
        return descend(canonical(start), lambda _: True)
    types = descend(canonical(start), lambda q: kind(q) in ("type", "empty"))
    groups: dict[tuple[int, str], int] = {}
    variables = tuple(tuple(None if v is None else groups.setdefault((j, v), len(groups)) for j, v in enumerate(t)) for t in start)
    lone = {x for x, where in Q.occurrences(variables).items() if len(where) < 2}
    patterns = descend(blanked(variables, lambda s, _: s in lone), lambda q: kind(q) in ("pattern", "empty"))
    return _merged(engine, [types, patterns], [value_part, var_part], only, merge)


def discover(db: StreamDB, direction: str = "up", strategy: str = "dfs", construction: str = "unified", attributes: str = "joint", *, max_terms: int | None = None,
             parallel: str = "auto", remember: bool = True, merge: str = "stepwise", candidates: int | None = None, seconds: float | None = None, var_bound: str = "repeats", engine: Engine | None = None) -> Discovery:
    """``engine``: one made for this database before, whose options then count. ``var_bound``: variables of an attribute are bounded by what repeats in every stream, or only by half the shortest length. ``max_terms`` bounds the answer to shorter queries; ``candidates`` and ``seconds`` end a run, which then has what it found so far and is not complete.

    parallel: search sends the database (checked to be small) to tasks that share the candidates; data sends candidates to the
    packed streams wherever they are; carried does so by joins that start from where the prefixes of earlier waves end; driver needs no job at all; auto picks one of the first two by size.
    """
    began = time.monotonic()
    engine = engine or Engine(db, max_terms, parallel if direction == "up" or parallel != "auto" else "search", remember, candidates, seconds, var_bound)
    every = list(range(len(db.attributes)))
    found: set[Query] = {()}
    leaves: set[Query] = {()}
    complete = True
    try:
        if direction == "down":
            one = lambda only: _down(engine, strategy, construction, only, merge)
        elif direction == "up":
            one = lambda only: _up(engine, strategy, construction, only, merge)[0]
        else:
            raise ValueError("direction is up or down")
        if attributes == "joint":
            found, leaves = _up(engine, strategy, construction, None, merge) if direction == "up" else ((f := one(every)), _leaves(engine, f))
        else:
            single = {j: one([j]) for j in every}
            order = sorted(every, key=lambda j: (len(single[j]), j))  # smallest first
            found, done = single[order[0]] if order else {()}, order[:1]
            for j in order[1:]:
                before = list(done)
                done.append(j)
                rest = lambda q, b=before: blanked(q, lambda _, k: k not in b)
                found = _merged(engine, [found, single[j]], [rest, lambda q, j=j: attr_part(q, j)], sorted(done), merge)
            leaves = _leaves(engine, found)
    except OverBudget:  # what is known to be supported so far
        complete, found = False, set(engine.supported)
        leaves = _leaves(engine, found)
    counters = {"candidates": engine.tested, "past_pilots": engine.past_pilots, "jobs": engine.jobs, "bindings": engine.bindings, "streams": engine.n_streams, "supported": len(found - {()})}
    if not engine.n_streams:
        found = leaves = set()
    return Discovery(found, leaves, complete, counters, time.monotonic() - began, engine.bounded)


def run(db: StreamDB, variant: str = "dfs_joint", emit: str = "descriptive", **options) -> DataFrame:
    """(query, kind, n_terms, support, complete, bounded) by a named variant (``VARIANTS``, ``ABLATIONS``, or down_ before any of these).

    A run that ends at its budget gives what it has found to be supported by then (the strictest of it), or a row with the empty query if that is nothing.
    """
    direction, name = ("down", variant.removeprefix("down_")) if variant.startswith("down_") else ("up", variant)
    strategy, construction, attributes = (VARIANTS | ABLATIONS)[name]
    found = discover(db, direction, strategy, construction, attributes, **options)
    queries = found.queries(emit)
    return result(db.spark, queries if queries or found.complete else [()], found.counters["streams"], found.complete, found.bounded)


def frame(db: StreamDB, queries: Iterable[Query], support: int, bounded: bool = True) -> DataFrame:
    return result(db.spark, sorted(queries, key=Q.format), support, bounded=bounded)
