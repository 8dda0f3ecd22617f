"""Merging queries: of constants with variables, and of single attributes."""

from __future__ import annotations

from collections.abc import Iterator
from math import comb

from evq.query import Query, Term, canonical, occurrences


def fuse(a: Term, b: Term) -> Term | None:
    """Both terms' conditions on one event, or None where both have one for an attribute."""
    if any(x is not None and y is not None for x, y in zip(a, b, strict=True)):
        return None
    return tuple(y if x is None else x for x, y in zip(a, b, strict=True))


def apart(a: Query, b: Query) -> Query:
    """``b`` with variables that ``a`` has not."""
    used = len(occurrences(a))
    return tuple(tuple(s + used if isinstance(s, int) else s for s in t) for t in b)


def overlays(a: Query, b: Query, room: int | None = None) -> Iterator[Query]:
    """Every query whose terms are those of both in order, some fused; each alignment once. ``room``: most terms."""
    b = apart(a, b)

    def walk(i: int, j: int, made: tuple[Term, ...]) -> Iterator[Query]:
        if room is not None and len(made) + max(len(a) - i, len(b) - j) > room:
            return
        if i == len(a) or j == len(b):
            yield canonical((*made, *a[i:], *b[j:]))
            return
        yield from walk(i + 1, j, (*made, a[i]))
        yield from walk(i, j + 1, (*made, b[j]))
        if (both := fuse(a[i], b[j])) is not None:
            yield from walk(i + 1, j + 1, (*made, both))

    return walk(0, 0, ())


def alignments(a: int, b: int) -> int:
    """How many overlays queries of so many terms have if all terms fuse."""
    return sum(comb(a, i) * comb(b, i) * 2**i for i in range(min(a, b) + 1))
