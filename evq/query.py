"""Event queries: terms, text, canonical form, parts and compilers.

A query is a tuple of terms, a term a tuple with one slot for each attribute. A slot is None (anything), an int (variable;
numbered by first slot in canonical form) or a str (constant). Text: ``(x0,_,low);(_,_,high)``; constants that contain one of
``, ; ( ) _ '`` or look like a variable stand in single quotes, quotes doubled. The empty query has no terms.
"""

from __future__ import annotations

import re
from collections import defaultdict

from pyspark.sql import Column
from pyspark.sql import functions as F

Slot = None | int | str
Term = tuple[Slot, ...]
Query = tuple[Term, ...]

_PLAIN = re.compile(r"(?!x\d+$)[^,;()_']+")
_TOKEN = re.compile(r"'((?:[^']|'')*)'|([^,;()']+)|([,;()])")


def quote(value: str) -> str:
    return value if _PLAIN.fullmatch(value) else "'" + value.replace("'", "''") + "'"


def format(q: Query) -> str:  # noqa: A001
    show = lambda s: "_" if s is None else f"x{s}" if isinstance(s, int) else quote(s)
    return ";".join("(" + ",".join(map(show, t)) + ")" for t in q)


def parse(text: str) -> Query:
    tokens = []
    place = 0
    while place < len(text):
        m = _TOKEN.match(text, place)
        if not m:
            raise ValueError(f"not a query: {text!r} at {place}")
        place = m.end()
        quoted, plain, mark = m.groups()
        tokens.append((mark, None) if mark else ("slot", quoted.replace("''", "'") if quoted is not None else None if plain == "_" else int(plain[1:]) if re.fullmatch(r"x\d+", plain) else plain))
    follows = {"": "(", "(": "slot", "slot": ",)", ",": "slot", ")": ";", ";": "("}
    terms: list[Term] = []
    now: list[Slot] = []
    last = ""
    for mark, slot in tokens:
        allowed = follows[last]
        if mark != allowed and (allowed == "slot" or mark not in allowed):
            raise ValueError(f"not a query: {text!r}, {mark} after {last or 'the start'}")
        if mark == "(":
            now = []
        elif mark == "slot":
            now.append(slot)
        elif mark == ")":
            terms.append(tuple(now))
        last = mark
    if last not in ("", ")"):
        raise ValueError(f"not a query: {text!r} ends early")
    return tuple(terms)


def canonical(q: Query) -> Query:
    """Variables renumbered by their first slots."""
    names: dict[int, int] = {}
    return tuple(tuple(names.setdefault(s, len(names)) if isinstance(s, int) else s for s in t) for t in q)


def occurrences(q: Query) -> dict[int, list[tuple[int, int]]]:
    """Slots (term, attribute) of each variable, in order."""
    found: dict[int, list[tuple[int, int]]] = defaultdict(list)
    for i, t in enumerate(q):
        for j, s in enumerate(t):
            if isinstance(s, int):
                found[s].append((i, j))
    return dict(found)


def validate(q: Query, n: int) -> None:
    """Raises unless each term has n slots, not all of them open, and each variable is in two terms of one attribute."""
    for t in q:
        if len(t) != n:
            raise ValueError(f"a term of {len(t)} slots; the schema has {n}")
        if all(s is None for s in t):
            raise ValueError("a term without a condition")
    for x, slots in occurrences(q).items():
        if len(slots) < 2:
            raise ValueError(f"x{x} occurs once")
        if len({j for _, j in slots}) > 1:
            raise ValueError(f"x{x} is used for several attributes")


def kind(q: Query) -> str:
    """empty, type (constants only), pattern (variables only) or mixed."""
    slots = [s for t in q for s in t if s is not None]
    constants, variables = any(isinstance(s, str) for s in slots), any(isinstance(s, int) for s in slots)
    return "mixed" if constants and variables else "type" if constants else "pattern" if variables else "empty"


def blanked(q: Query, gone) -> Query:
    """Slots for which ``gone(slot, attribute)`` holds are open; terms without a condition vanish."""
    terms = (tuple(None if s is None or gone(s, j) else s for j, s in enumerate(t)) for t in q)
    return canonical(tuple(t for t in terms if any(s is not None for s in t)))


def value_part(q: Query) -> Query:
    return blanked(q, lambda s, _: isinstance(s, int))


def var_part(q: Query) -> Query:
    return blanked(q, lambda s, _: isinstance(s, str))


def attr_part(q: Query, attribute: int) -> Query:
    return blanked(q, lambda _, j: j != attribute)


def size(q: Query) -> int:
    """Number of slots with a condition."""
    return sum(s is not None for t in q for s in t)


def to_pattern_text(q: Query, attributes: list[str]) -> str:
    """The query as a pattern of named events and conditions on them."""
    names = [f"e{i + 1}" for i in range(len(q))]
    conditions = [f"{names[i]}.{attributes[j]} = '{s}'" for i, t in enumerate(q) for j, s in enumerate(t) if isinstance(s, str)]
    for slots in occurrences(q).values():
        conditions += [f"{names[a]}.{attributes[j]} = {names[b]}.{attributes[j]}" for (a, j), (b, _) in zip(slots, slots[1:], strict=False)]
    return f"SEQ({', '.join(names)})" + (f" WHERE {' AND '.join(conditions)}" if conditions else "")


def _literal(value: str) -> str:
    return "'" + value.replace("\\", "\\\\").replace("'", "''") + "'"


def to_sql(q: Query, attributes: list[str], relation: str, distinct_streams: bool = True, literal=_literal) -> str:
    """SQL over a long stream table (stream_id, pos, attributes): matching streams, or every match's positions."""
    if not q:
        return f"SELECT DISTINCT stream_id FROM {relation}"
    froms, wheres = [], []
    for i, t in enumerate(q):
        froms.append(f"{relation} AS t{i}")
        if i:
            wheres += [f"t{i}.stream_id = t0.stream_id", f"t{i}.pos > t{i - 1}.pos"]
        wheres += [f"t{i}.{attributes[j]} = {literal(s)}" for j, s in enumerate(t) if isinstance(s, str)]
    for slots in occurrences(q).values():
        (first, j), *rest = slots
        wheres += [f"t{i}.{attributes[j]} = t{first}.{attributes[j]}" for i, _ in rest]
    what = "DISTINCT t0.stream_id" if distinct_streams else "t0.stream_id, " + ", ".join(f"t{i}.pos AS p{i}" for i in range(len(q)))
    return f"SELECT {what} FROM {', '.join(froms)}" + (f" WHERE {' AND '.join(wheres)}" if wheres else "")


def to_support_sql(q: Query, attributes: list[str], relation: str) -> str:
    """SQL for the matching streams, as ``to_sql``, without a row a match: term by term, a stream has one row for each binding of the
    variables that later terms use, with the least position at which the terms so far can end (a later end matches no more)."""
    if not q:
        return to_sql(q, attributes, relation)
    so_far, carried = None, set()
    for i, t in enumerate(q):
        tests, bound = [f"t.{attributes[j]} = {_literal(s)}" for j, s in enumerate(t) if isinstance(s, str)], {}
        for j, s in enumerate(t):
            if isinstance(s, int):
                other = f"e.x{s}" if s in carried else bound.setdefault(s, f"t.{attributes[j]}")
                if other != f"t.{attributes[j]}":
                    tests.append(f"t.{attributes[j]} = {other}")
        needed = {s for u in q[i + 1:] for s in u if isinstance(s, int)}
        kept = {s: f"e.x{s}" if s in carried else bound[s] for s in sorted(needed & (carried | set(bound)))}
        if so_far:
            tests = ["t.stream_id = e.stream_id", "t.pos > e.pos", *tests]
        so_far = (f"SELECT t.stream_id, min(t.pos) AS pos{''.join(f', {c} AS x{s}' for s, c in kept.items())} FROM {relation} AS t{f', ({so_far}) AS e' if so_far else ''}"
                  + (f" WHERE {' AND '.join(tests)}" if tests else "") + f" GROUP BY {', '.join(['t.stream_id', *kept.values()])}")
        carried = set(kept)
    return f"SELECT DISTINCT stream_id FROM ({so_far})"


def _terms_met(q: Query, attributes: list[str], events: Column, bound: dict[int, Column]) -> Column:
    """How many terms a greedy fold over the events meets, for values of the variables."""
    def step(met: Column, event: Column) -> Column:
        out = met
        for i, t in reversed(list(enumerate(q))):
            tests = [event[attributes[j]] == (bound[s] if isinstance(s, int) else F.lit(s)) for j, s in enumerate(t) if s is not None]
            ok = tests[0]
            for x in tests[1:]:
                ok = ok & x
            out = F.when((met == i) & ok, F.lit(i + 1)).otherwise(out)
        return out

    return F.aggregate(events, F.lit(0), step)


def to_column(q: Query, attributes: list[str], events: str = "events") -> Column:
    """Whether a packed stream (array of structs) matches: a fold for each binding of the variables, without any Python."""
    if not q:
        return F.lit(True)
    array, slots = F.col(events), occurrences(q)

    def with_bound(left: list[int], bound: dict[int, Column]) -> Column:
        if not left:
            return F.coalesce(_terms_met(q, attributes, array, bound) == len(q), F.lit(False))
        x, n, a = left[0], len(slots[left[0]]), attributes[slots[left[0]][0][1]]
        values = F.filter(F.array_distinct(F.transform(array, lambda e: e[a])), lambda v: v.isNotNull())
        often = F.filter(values, lambda v: F.size(F.filter(array, lambda e: e[a] == v)) >= n)
        return F.exists(often, lambda v: with_bound(left[1:], bound | {x: v}))

    return with_bound(sorted(slots), {})
