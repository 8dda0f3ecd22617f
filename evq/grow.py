"""Parents and children of queries.

Symbols form groups: a constant is one at its slot; all occurrences of a variable are one at the first of them. The parent of a
query lacks its last group, or only the last occurrence if that group is a variable of more than two. Children are the
inverse, so every query is generated once, from a parent that is more general.
"""

from __future__ import annotations

from collections.abc import Iterator, Sequence

from evq.query import Query, canonical, occurrences

Place = tuple[int, int]


def last_group(q: Query) -> tuple[Place, int | str] | None:
    """Place and symbol of the last group; None for the empty query."""
    seen: set[int] = set()
    found = None
    for i, t in enumerate(q):
        for j, s in enumerate(t):
            if isinstance(s, str) or isinstance(s, int) and s not in seen:
                found = (i, j), s
                if isinstance(s, int):
                    seen.add(s)
    return found


def _without(q: Query, places: set[Place]) -> Query:
    terms = (tuple(None if (i, j) in places else s for j, s in enumerate(t)) for i, t in enumerate(q))
    return tuple(t for t in terms if any(s is not None for s in t))


def parent(q: Query) -> Query:
    found = last_group(q)
    if found is None:
        raise ValueError("the empty query has no parent")
    place, symbol = found
    if isinstance(symbol, str):
        return _without(q, {place})
    slots = occurrences(q)[symbol]
    return _without(q, set(slots) if len(slots) == 2 else {slots[-1]})


def _put(q: Query, place: Place, symbol: int | str) -> Query:
    i, j = place
    return (*q[:i], (*q[i][:j], symbol, *q[i][j + 1:]), *q[i + 1:])


def _opened(q: Query, i: int, j: int, n: int, symbol: int | str) -> Query:
    return (*q[:i], tuple(symbol if k == j else None for k in range(n)), *q[i:])


def place(q: Query, after: Place | None, attribute: int, symbol: int | str, n: int, room: int | None = None, later_term: bool = False) -> Iterator[tuple[Query, Place]]:
    """``symbol`` put into each open slot of the attribute after ``after``, and into a new term in each gap from there on."""
    for i, t in enumerate(q):
        if t[attribute] is None and (after is None or (i > after[0] if later_term else (i, attribute) > after)):
            yield _put(q, (i, attribute), symbol), (i, attribute)
    if room is None or len(q) < room:
        for i in range(0 if after is None else after[0] + 1, len(q) + 1):
            yield _opened(q, i, attribute, n, symbol), (i, attribute)


def children(q: Query, alphabet: Sequence[Sequence[str]], max_vars: Sequence[int], values: bool = True, variables: bool = True, max_terms: int | None = None) -> Iterator[Query]:
    """All children; ``alphabet`` and ``max_vars`` by attribute."""
    n, found, slots = len(alphabet), last_group(q), occurrences(q)
    after = found[0] if found else None
    if variables:
        used = [0] * n
        for where in slots.values():
            used[where[0][1]] += 1
        for j in range(n):
            if used[j] < max_vars[j]:
                for once, first in place(q, after, j, len(slots), n, max_terms):
                    for twice, _ in place(once, first, j, len(slots), n, max_terms, later_term=True):
                        yield twice
        if found and isinstance(found[1], int):
            for more, _ in place(q, slots[found[1]][-1], slots[found[1]][0][1], found[1], n, max_terms, later_term=True):
                yield more
    if values:
        for j in range(n):
            for a in alphabet[j]:
                for more, _ in place(q, after, j, a, n, max_terms):
                    yield more


def generalisations(q: Query) -> Iterator[Query]:
    """One step towards the general: a constant or an occurrence dropped (of two, both), equal constants of an attribute made a variable (any two or more), a variable of four or more split in two."""
    n = len(q[0]) if q else 0
    by_value: dict[tuple[int, str], list[Place]] = {}
    for i, t in enumerate(q):
        for j, s in enumerate(t):
            if isinstance(s, str):
                by_value.setdefault((j, s), []).append((i, j))
                yield canonical(_without(q, {(i, j)}))
    slots = occurrences(q)
    for where in slots.values():
        if len(where) == 2:
            yield canonical(_without(q, set(where)))
        else:
            for p in where:
                yield canonical(_without(q, {p}))
    fresh = len(slots)
    for where in by_value.values():
        for pick in range(1, 1 << len(where)):
            chosen = [p for k, p in enumerate(where) if pick >> k & 1]
            if len(chosen) >= 2:
                out = q
                for p in chosen:
                    out = _put(out, p, fresh)
                yield canonical(out)
    for where in slots.values():
        if len(where) >= 4:
            for pick in range(1, 1 << (len(where) - 1)):
                chosen = [p for k, p in enumerate(where) if pick >> k & 1]
                if 2 <= len(chosen) <= len(where) - 2:
                    out = q
                    for p in chosen:
                        out = _put(out, p, fresh)
                    yield canonical(out)
    assert n >= 0
