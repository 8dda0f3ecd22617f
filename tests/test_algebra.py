"""Queries, growth, strictness and merging, without Spark."""

import itertools
import random

import pytest

from evq import combine, grow, order
from evq import query as Q
from evq.registry import EXAMPLE
from evq.stream import Stream

RUNNING = Q.parse("(x0,_,_);(_,_,high);(x0,evict,_)")
STREAMS = [Stream(s) for s in EXAMPLE]


def random_query(rng, n, terms):
    q = [[rng.choice([None, "a", "b,'x0", "x1"]) for _ in range(n)] for _ in range(terms)]
    for x in range(rng.randrange(3)):
        j = rng.randrange(n)
        for i in rng.sample(range(terms), min(terms, rng.randrange(2, 4))):
            q[i][j] = x
    counts = {}
    for t in q:
        for s in t:
            counts[s] = counts.get(s, 0) + isinstance(s, int)
    q = [[None if isinstance(s, int) and counts[s] < 2 else s for s in t] for t in q]
    return Q.canonical(tuple(tuple(t) for t in q if any(s is not None for s in t)))


def test_text_round_trip():
    rng = random.Random(1)
    for _ in range(300):
        q = random_query(rng, rng.randrange(1, 4), rng.randrange(1, 5))
        assert Q.parse(Q.format(q)) == q
    assert Q.parse("") == () and Q.format(()) == ""
    for bad in ("(a", "a)", "(a)(b)", "(a;b)", ";(a)"):
        with pytest.raises(ValueError):
            Q.parse(bad)


def test_kinds_parts_and_validity():
    assert [Q.kind(Q.parse(t)) for t in ("", "(a,_)", "(x0,_);(x0,_)", "(x0,_);(x0,a)")] == ["empty", "type", "pattern", "mixed"]
    assert Q.format(Q.value_part(RUNNING)) == "(_,_,high);(_,evict,_)" and Q.format(Q.var_part(RUNNING)) == "(x0,_,_);(x0,_,_)"
    assert Q.format(Q.attr_part(RUNNING, 1)) == "(_,evict,_)"
    Q.validate(RUNNING, 3)
    for bad in (((None,),), ((0,),), ((0, None), (None, 0))):
        with pytest.raises(ValueError):
            Q.validate(bad, len(bad[0]))


def test_worked_example_matches_two_streams():
    assert [s.matches(RUNNING) for s in STREAMS] == [False, True, True]
    assert STREAMS[1].ends(RUNNING) == {("2",): 2} and STREAMS[2].ends(RUNNING) == {("5",): 4}


def test_worked_example_resumes_at_the_parents_end():
    parent = Q.parse("(x0,_,_);(_,_,high);(x0,_,_)")
    assert STREAMS[2].ends(parent)[("5",)] == 4 == STREAMS[2].ends(RUNNING)[("5",)]


def test_worked_example_has_nine_children():
    found = list(grow.children(RUNNING, [[], ["schedule"], ["high", "low"]], [9, 9, 9]))
    assert len(found) == len(set(found)) == 9 and sum(len(Q.occurrences(q)) == 2 for q in found) == 4


def test_every_query_is_generated_once_from_its_parent():
    alphabet, seen = [["a"], ["p", "q"]], {()}
    level = [()]
    while level:
        level = [c for q in level for c in grow.children(q, alphabet, [2, 2], max_terms=3) if Q.size(c) <= 4]
        for c in level:
            assert c not in seen and c == Q.canonical(c)
            Q.validate(c, 2)
            seen.add(c)
    for q in seen - {()}:
        assert grow.parent(q) in seen and order.implies(q, grow.parent(q))
    # and nothing is missing: all queries of two terms and at most four conditions
    slots = [[None, "a", 0, 1], [None, "p", "q", 2, 3], [None, "a", 0, 1], [None, "p", "q", 2, 3]]
    for a, b, c, d in itertools.product(*slots):
        q = Q.canonical(((a, b), (c, d)))
        try:
            Q.validate(q, 2)
        except ValueError:
            continue
        assert q in seen


def test_strictness_of_the_worked_pair():
    q1, q2 = Q.parse("(x0,schedule,low);(_,_,high);(x0,_,_)"), Q.parse("(x0,schedule,low);(x0,_,_)")
    assert all(s.matches(q) for s in STREAMS for q in (q1, q2))
    assert order.is_stricter(q1, q2) and not order.is_stricter(q2, q1) and not order.is_stricter(q1, q1)


def test_strictness_agrees_with_all_small_streams():
    rng = random.Random(3)
    values = ["a", "b", "c", "d", "e", "f"]
    streams = [Stream([(v,) for v in s]) for n in range(5) for s in itertools.product(values, repeat=n)]
    queries = {random_query(rng, 1, rng.randrange(1, 4)) for _ in range(40)}
    queries = [Q.parse(Q.format(q).replace("'b,''x0'", "b").replace("'x1'", "c")) for q in queries if q]
    for q in queries:
        for p in queries:
            assert order.implies(q, p) == all(s.matches(p) for s in streams if s.matches(q)), (q, p)


def test_covers_give_the_same_answer_as_the_filter():
    alphabet = [["a", "b"]]
    streams = [Stream([(v,) for v in s]) for s in ("aabxbx", "abyaby", "bazabz")]
    supported, level = {()}, [()]
    while level:
        level = [c for q in level for c in grow.children(q, alphabet, [3]) if all(s.matches(c) for s in streams)]
        supported |= set(level)
    by_cover = {q for q in supported - {()} if not any(c in supported for c in order.covers(q, alphabet))}
    assert by_cover == set(order.strictest(supported - {()}))
    assert order.check(by_cover, streams, by_cover) == []


def test_half_mixed_queries_are_not_in_the_answer():
    streams = [Stream([(v,) for v in s]) for s in ("aabb", "aabb")]
    found = {Q.parse(t) for t in ("(a);(a);(b);(b)", "(x0);(x0);(x1);(x1)", "(a);(a);(x0);(x0)", "(x0);(x0);(b);(b)")}
    assert all(s.matches(q) for s in streams for q in found) and order.strictest(found) == [Q.parse("(a);(a);(b);(b)")]


def test_overlays_are_alignments():
    a, b = Q.parse("(a,_);(b,_)"), Q.parse("(_,x0);(_,x0)")
    made = list(combine.overlays(a, b))
    assert len(made) == len(set(made)) == combine.alignments(2, 2) == 13
    assert all(Q.value_part(m) == a and Q.var_part(m) == b for m in made)
    assert list(combine.overlays(Q.parse("(a)"), Q.parse("(b)"))) == [Q.parse("(a);(b)"), Q.parse("(b);(a)")]


def test_generalisations_are_more_general():
    for g in grow.generalisations(Q.parse("(a,p);(a,p);(b,p)")):
        assert order.is_stricter(Q.parse("(a,p);(a,p);(b,p)"), g)


def test_pattern_text_and_sql():
    assert Q.to_pattern_text(RUNNING, ["job", "status", "prio"]) == "SEQ(e1, e2, e3) WHERE e2.prio = 'high' AND e3.status = 'evict' AND e1.job = e3.job"
    assert "t2.job = t0.job" in Q.to_sql(RUNNING, ["job", "status", "prio"], "db")
