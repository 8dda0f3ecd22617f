"""Strictness of queries and the descriptive ones among them."""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterable, Iterator, Sequence

from evq.grow import place
from evq.query import Query, canonical, occurrences
from evq.stream import Stream


def frozen(q: Query) -> Stream:
    """The query as a stream: variables are constants of their own, open slots equal nothing."""
    return Stream([tuple(("x", s) if isinstance(s, int) else s for s in t) for t in q])


def implies(q: Query, p: Query) -> bool:
    """Whether every stream that matches q matches p."""
    return len(p) <= len(q) and frozen(q).matches(p)


def is_stricter(q: Query, p: Query) -> bool:
    return canonical(q) != canonical(p) and implies(q, p)


def _needs(q: Query) -> tuple[Counter, list[int]]:
    """Constants by attribute, and conditions by attribute: what a stricter query has at least."""
    constants: Counter = Counter()
    filled = [0] * (len(q[0]) if q else 0)
    for t in q:
        for j, s in enumerate(t):
            if s is not None:
                filled[j] += 1
                if isinstance(s, str):
                    constants[j, s] += 1
    return constants, filled


def strictest(queries: Iterable[Query]) -> list[Query]:
    """The queries to which no other one is stricter."""
    # a stricter query has more conditions, or as many and more constants, or as many of both and fewer variables
    rank = lambda q: (-sum(_needs(q)[1]), -sum(_needs(q)[0].values()), len(occurrences(q)), repr(q))
    rows = sorted({canonical(q) for q in queries}, key=rank)
    kept: list[tuple[Query, Stream, Counter, list[int]]] = []
    for q in rows:
        constants, filled = _needs(q)
        if not any(len(q) <= len(p) and all(a <= b for a, b in zip(filled, more, strict=False)) and all(have[c] >= n for c, n in constants.items()) and held.matches(q) for p, held, have, more in kept):
            kept.append((q, frozen(q), constants, filled))
    return [q for q, *_ in kept]


def covers(q: Query, alphabet: Sequence[Sequence[str]]) -> Iterator[Query]:
    """One step stricter: a constant, a pair of a new variable or an occurrence put in anywhere; a variable made a constant; two variables made one."""
    n, slots = len(alphabet), occurrences(q)
    for j in range(n):
        for a in alphabet[j]:
            for more, _ in place(q, None, j, a, n):
                yield canonical(more)
        for once, first in place(q, None, j, len(slots), n):
            for twice, _ in place(once, first, j, len(slots), n, later_term=True):
                yield canonical(twice)
    for x, where in slots.items():
        j = where[0][1]
        for more, _ in place(q, None, j, x, n):
            yield canonical(more)
        for a in alphabet[j]:
            yield canonical(tuple(tuple(a if s == x and isinstance(s, int) else s for s in t) for t in q))
        for y, other in slots.items():
            if y > x and other[0][1] == j:
                yield canonical(tuple(tuple(x if isinstance(s, int) and s == y else s for s in t) for t in q))


def check(answer: Iterable[Query], streams: Sequence[Stream], complete: Iterable[Query] | None = None) -> list[tuple[str, Query]]:
    """What is wrong with an answer: unsupported queries, queries implied by others, and, given the whole answer, missing ones."""
    answer = [canonical(q) for q in answer]
    wrong = [("unsupported", q) for q in answer if not all(s.matches(q) for s in streams)]
    wrong += [("not descriptive", p) for p in answer if any(is_stricter(q, p) for q in answer)]
    if complete is not None:
        wrong += [("missing", q) for q in map(canonical, complete) if q not in set(answer)]
    return wrong
