"""Packed streams in memory, one or many at once: bindings and end positions of queries, remembered by query and by substituted prefix."""

from __future__ import annotations

from bisect import bisect_right
from collections import Counter, defaultdict
from collections.abc import Hashable, Sequence
from dataclasses import dataclass
from functools import lru_cache

import numpy as np

from evq.grow import last_group, parent
from evq.query import Query, occurrences

#: Entries that a stream remembers before it starts anew.
REMEMBERED = 200_000
#: Bindings, ends of prefixes and places that streams tested together remember before they start anew.
REMEMBERED_TOGETHER = 5_000_000
#: Queries whose last step is remembered for all streams; more than a wave has.
STEPS = 1 << 16
#: The bindings of a query without variables that a stream matches; one object, as a stream keeps some for every query.
_EMPTY = ((),)


@lru_cache(STEPS)
def _step(q: Query) -> tuple[Query, int | str, int, int, tuple | None]:
    """What no stream changes: parent, last symbol, its attribute and number of slots if it is a variable, and the terms of a query without variables."""
    symbol, slots = last_group(q)[1], occurrences(q)
    mine = slots[symbol] if isinstance(symbol, int) else ()
    return parent(q), symbol, mine[0][1] if mine else -1, len(mine), None if slots else Stream.substituted(q, ())


class Stream:
    """Events are tuples of hashable values, None where an attribute is not set (it equals nothing)."""

    def __init__(self, events: Sequence[tuple[Hashable | None, ...]], remember: bool = True):
        self.events, self.remember = list(events), remember
        self.at: dict[tuple[int, Hashable], list[int]] = defaultdict(list)
        for k, e in enumerate(self.events):
            for j, v in enumerate(e):
                if v is not None:
                    self.at[j, v].append(k)
        self.counts: dict[int, Counter] = defaultdict(Counter)
        for (j, v), where in self.at.items():
            self.counts[j][v] = len(where)
        self._ends: dict[tuple, int | None] = {}
        self._bindings: dict[Query, Sequence[tuple]] = {}
        self.tested = 0

    def end(self, terms: tuple[tuple[tuple[int, Hashable], ...], ...]) -> int | None:
        """Where the earliest match of a query without variables ends (-1: of no terms). Earliest prefixes are best, so terms follow greedily."""
        if not terms:
            return -1
        if terms in self._ends:
            return self._ends[terms]
        before = self.end(terms[:-1]) if len(terms) > 1 else -1
        found = None if before is None else self._next(before, terms[-1])
        if self.remember:
            if len(self._ends) > REMEMBERED:
                self._ends.clear()
            self._ends[terms] = found
        return found

    def _next(self, after: int, term: tuple[tuple[int, Hashable], ...]) -> int | None:
        where, rest = self.at.get(term[0], ()), term[1:]
        for i in range(bisect_right(where, after), len(where)):
            k = where[i]
            e = self.events[k]
            for j, v in rest:
                if e[j] != v:
                    break
            else:
                return k
        return None

    @staticmethod
    def substituted(q: Query, binding: tuple) -> tuple:
        return tuple(tuple((j, binding[s]) if isinstance(s, int) else (j, s) for j, s in enumerate(t) if s is not None) for t in q)

    def bindings(self, q: Query) -> Sequence[tuple]:
        """Values of the variables with which the stream matches; inherited from the parent's, a new variable tries what repeats often enough."""
        if not q:
            return _EMPTY
        known = self._bindings.get(q)
        if known is not None:
            return known
        before, symbol, attribute, n_slots, terms = _step(q)
        tries = self.bindings(before)
        if tries and n_slots:
            counts = self.counts[attribute]
            if n_slots == 2:
                often = [v for v, n in counts.items() if n >= 2]
                tries = [(*b, v) for b in tries for v in often]
            else:
                tries = [b for b in tries if counts[b[symbol]] >= n_slots]
        self.tested += len(tries)
        if terms is None:
            found = tuple(b for b in tries if self.end(self.substituted(q, b)) is not None)
        else:  # without variables the empty binding is all there is
            found = _EMPTY if tries and self.end(terms) is not None else ()
        if self.remember:
            if len(self._bindings) > REMEMBERED:
                self._bindings.clear()
            self._bindings[q] = found
        return found

    def matches(self, q: Query) -> bool:
        return bool(self.bindings(q))

    def ends(self, q: Query) -> dict[tuple, int]:
        return {b: self.end(self.substituted(q, b)) for b in self.bindings(q)}


@dataclass
class _Column:
    """One attribute of many streams. A group is the events of a stream with one value; groups are numbered by stream."""

    values: dict[Hashable, int]
    code: np.ndarray  # of each event, -1 where it is not set
    group: np.ndarray  # of each event, likewise
    count: np.ndarray  # events of each group
    often: np.ndarray  # groups of two events or more
    n_often: np.ndarray  # how many of them each stream has


@dataclass
class _Held:
    """Bindings of a query, a row each, ordered by stream: the stream, and the group of each variable."""

    of: np.ndarray
    bound: dict[int, np.ndarray]
    tries: np.ndarray  # bindings tried, by stream
    matched: np.ndarray  # bindings found, by stream
    counted: int = 0  # so many of the first streams have their tries in ``tested``


class Streams:
    """Many streams, tested together by columns. ``matches`` and ``tested`` are as if one after the other were asked, up to the first that doesn't match."""

    def __init__(self, streams: Sequence[Sequence[tuple[Hashable | None, ...]]]):
        self.events = [e for s in streams for e in s]
        self.n, self.size = len(streams), len(self.events)
        lengths = np.array([len(s) for s in streams], dtype=np.int64)
        self.stop = np.cumsum(lengths)
        self.start = self.stop - lengths
        self.stream = np.repeat(np.arange(self.n), lengths)  # of each event
        self.tested = 0
        self._columns: dict[int, _Column] = {}
        self._forget()

    def _forget(self) -> None:
        self._places: dict[tuple, tuple[np.ndarray, np.ndarray]] = {}
        self._held: dict[Query, _Held] = {}
        self._ends: dict[tuple, np.ndarray] = {}
        self._rows = 0

    def _remember(self, rows: int) -> None:
        """Makes room for what is remembered next."""
        if self._rows > REMEMBERED_TOGETHER:
            self._forget()
        self._rows += rows

    def _column(self, j: int) -> _Column:
        if j not in self._columns:
            values: dict[Hashable, int] = {}
            code = np.array([-1 if e[j] is None else values.setdefault(e[j], len(values)) for e in self.events], dtype=np.int64)
            is_set = np.flatnonzero(code >= 0)
            keys, mine, count = np.unique(self.stream[is_set] * len(values) + code[is_set], return_inverse=True, return_counts=True)
            group = np.full(self.size, -1, dtype=np.int64)
            group[is_set] = mine
            often = np.flatnonzero(count >= 2)
            self._columns[j] = _Column(values, code, group, count, often, np.bincount(keys[often] // max(1, len(values)), minlength=self.n))
        return self._columns[j]

    def _meeting(self, constants: tuple[tuple[int, Hashable], ...], by: int | None = None) -> tuple[np.ndarray, np.ndarray]:
        """Events with all the constants, in order; or by their groups of an attribute. With keys that searches go by."""
        known = self._places.get((constants, by))
        if known is None:
            ok = np.ones(self.size, dtype=bool)
            for j, v in constants:
                column = self._column(j)
                ok &= column.code == column.values.get(v, -2)
            if by is None:
                keys = places = np.flatnonzero(ok)
            else:
                group = self._column(by).group
                places = np.flatnonzero(ok & (group >= 0))
                places = places[np.argsort(group[places], kind="stable")]
                keys = group[places] * self.size + places
            self._remember(len(places))
            known = self._places[constants, by] = places, keys
        return known

    def _next(self, after: np.ndarray, of: np.ndarray, constants: tuple[tuple[int, Hashable], ...], bound: Sequence[tuple[int, np.ndarray]]) -> np.ndarray:
        """By row, the first event behind ``after`` in its stream that meets a term; ``size`` if none does."""
        if bound:
            (j, groups), *rest = bound
            places, keys = self._meeting(constants, j)
            at, end = np.searchsorted(keys, groups * self.size + after, "right"), np.searchsorted(keys, (groups + 1) * self.size)
        else:
            rest = []
            places, keys = self._meeting(constants)
            at, end = np.searchsorted(keys, after, "right"), np.searchsorted(keys, self.stop[of])
        found = np.full(len(after), self.size, dtype=np.int64)
        left = np.flatnonzero(at < end)
        while len(left):
            k = places[at[left]]
            ok = np.ones(len(left), dtype=bool)
            for j, groups in rest:
                ok &= self._column(j).group[k] == groups[left]
            found[left[ok]] = k[ok]
            left = left[~ok]
            at[left] += 1
            left = left[at[left] < end[left]]
        return found

    def _end(self, terms: tuple[tuple[tuple[int, Hashable], ...], ...]) -> np.ndarray:
        """By stream, where the earliest match of a query without variables ends; ``size`` if there is none."""
        if not terms:
            return self.start - 1
        found = self._ends.get(terms)
        if found is None:
            found = self._next(self._end(terms[:-1]), np.arange(self.n), terms[-1], [])
            self._remember(self.n)
            self._ends[terms] = found
        return found

    def _bindings(self, q: Query) -> _Held:
        if not q:
            once = np.ones(self.n, dtype=np.int64)
            return _Held(np.arange(self.n), {}, np.zeros(self.n, dtype=np.int64), once, self.n)
        if q in self._held:
            return self._held[q]
        before, symbol, attribute, n_slots, terms = _step(q)
        known = self._bindings(before)
        of, bound, tries = known.of, known.bound, known.matched
        if n_slots == 2:
            column = self._column(attribute)
            each = column.n_often[of]
            row = np.repeat(np.arange(len(of)), each)
            nth = np.arange(len(row)) - np.repeat(np.cumsum(each) - each, each)
            first = np.cumsum(column.n_often) - column.n_often
            of, bound = of[row], {x: g[row] for x, g in bound.items()} | {symbol: column.often[first[of[row]] + nth]}
        elif n_slots:
            enough = self._column(attribute).count[bound[symbol]] >= n_slots
            of, bound = of[enough], {x: g[enough] for x, g in bound.items()}
        if n_slots:
            tries = np.bincount(of, minlength=self.n)
        if terms is not None:  # a stream that matches matches the parent too
            ok = self._end(terms)[of] < self.size
        else:
            end = self.start[of] - 1
            for t in q:
                end = self._next(end, of, tuple((j, s) for j, s in enumerate(t) if isinstance(s, str)), [(j, bound[s]) for j, s in enumerate(t) if isinstance(s, int)])
            ok = end < self.size
        of, bound = of[ok], {x: g[ok] for x, g in bound.items()}
        self._remember(self.n + len(of) * (1 + len(bound)))
        self._held[q] = held = _Held(of, bound, tries, np.bincount(of, minlength=self.n))
        return held

    def matches(self, q: Query) -> bool:
        """Whether all streams match."""
        held = self._bindings(q)
        failing = np.flatnonzero(held.matched == 0)
        asked = int(failing[0]) + 1 if len(failing) else self.n
        while q and held.counted < asked:  # the parents of a query are asked with it, on the same streams
            self.tested += int(held.tries[held.counted:asked].sum())
            held.counted = asked
            q = _step(q)[0]
            held = self._bindings(q)
        return not len(failing)
