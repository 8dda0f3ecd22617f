"""Databases, matching, discovery, baselines, guidance and streaming on Spark."""

import itertools
import random

import pytest
from pyspark.sql import functions as F

from evq import query as Q
from evq import registry
from evq.operators import abstract, match, metrics, profile, relational
from evq.operators.carried import Carried
from evq.order import check, strictest
from evq.plans import baseline, discover
from evq.sources import synth
from evq.sources.streams import alphabet, checked, compacted, decode, encode, from_arrays, from_literals, pack, sequenced, unpack
from evq.sources.workloads import DATABASES
from evq.stream import Stream


def texts(queries):
    return sorted(map(Q.format, queries))


def random_db(spark, rng, n):
    values = ["abc", "pq"]
    streams = [[tuple(rng.choice([*values[j], None]) for j in range(n)) for _ in range(rng.randrange(2, 5))] for _ in range(rng.randrange(1, 4))]
    return from_literals(spark, streams, [f"a{j}" for j in range(n)])


def test_worked_example(spark):
    db = registry.example(spark)
    assert {r.value for r in alphabet(db).collect()} == {"schedule", "high", "low"}
    assert profile.properties(db).first().asDict() == {"n_streams": 3, "min_len": 3, "n_attrs": 3, "n_supported": 3, "rho_s": 8, "rho_r": 6}
    found = discover.discover(db, parallel="driver")
    assert "(x0,schedule,low);(_,_,high);(x0,_,_)" in texts(found.queries())
    streams = [Stream(s) for s in registry.EXAMPLE]
    assert check(found.queries(), streams, found.queries()) == []
    assert found.supported - {()} == baseline.brute_force(db)


def test_all_variants_agree_and_are_complete(spark):
    rng = random.Random(7)
    for n in (1, 2):
        db = random_db(spark, rng, n)
        truth = baseline.brute_force(db)
        for v, (strategy, construction, attributes) in (discover.VARIANTS | discover.ABLATIONS).items():
            found = discover.discover(db, "up", strategy, construction, attributes, parallel="driver")
            assert found.supported - {()} == truth and found.complete, v
        for merge in ("product", "stepwise"):
            assert discover.discover(db, "down", "bfs", "split", "joint", parallel="driver", merge=merge).queries() == found.queries()
        assert discover.discover(db, "down", "dfs", "unified", "apart", parallel="driver").queries() == found.queries()


def test_physical_strategies_agree(spark, sf):
    db = DATABASES["docs"](spark, sf).stored()
    answers = [discover.discover(db, "up", s, "unified", "joint", max_terms=2, parallel=p, remember=m).queries() for s in ("dfs", "bfs") for p, m in (("search", True), ("data", True), ("driver", False))]
    assert all(a == answers[0] for a in answers) and answers[0]


def test_budget_keeps_what_was_found(spark, sf):
    db = DATABASES["docs"](spark, sf).stored()
    whole = discover.discover(db, max_terms=2, parallel="driver")
    assert whole.bounded and not discover.discover(registry.example(spark).stored(), parallel="driver").bounded
    for parallel in ("driver", "search", "data"):
        for v, (strategy, construction, attributes) in discover.VARIANTS.items():
            if parallel == "data" and v != "bfs_split_joint":
                continue
            part = discover.discover(db, "up", strategy, construction, attributes, max_terms=2, parallel=parallel, candidates=20)
            assert not part.complete and part.queries() and part.supported < whole.supported, (parallel, v)
            assert part.counters["candidates"] <= 20 or parallel == "search" and strategy == "dfs"
    rows = discover.run(db, "bfs_split_joint", max_terms=2, candidates=0).collect()
    assert [(r.query, r.complete, r.bounded) for r in rows] == [(Q.format(()), False, True)]
    found, engine, complete = baseline.prior(db, max_terms=2, parallel="driver", candidates=50)
    assert not complete and engine.tested == 50 and len(found) <= 50


def test_counters_are_those_of_the_tasks(spark, sf):
    db = DATABASES["docs"](spark, sf).stored()
    tried = {p: discover.discover(db, "up", "bfs", "unified", "joint", max_terms=2, parallel=p).counters["bindings"] for p in ("driver", "search", "data")}
    assert tried["search"] > 0 and tried["data"] > 0 and tried["driver"] > 0


def test_driver_mode_is_for_small_databases(spark, sf, monkeypatch):
    from evq.plans import search

    monkeypatch.setattr(search, "SENT_CELLS", 10)
    with pytest.raises(ValueError):
        discover.discover(DATABASES["docs"](spark, sf).stored(), parallel="driver")


def test_experiments_have_all_databases_and_variants(spark, sf):
    from evq.plans import experiments as E

    art = E.state_of_the_art(spark, sf, names=("g1",), repeats=1).collect()
    assert len(art) == 2 * 6 and all(r.not_descriptive == 0 and r.found == r.descriptive for r in art if r.variant != "prior_lossy")
    assert all(r.fewer_candidates > 1 for r in art if not r.variant.startswith("prior"))  # by a power of ten at least
    selected = E.selection(spark, sf, names=("f1", "g1"), repeats=2)
    rows = selected.collect()
    assert len(rows) == 8 and sum(r.chosen for r in rows) == 2 and all(len({r.answers for r in rows if r.database == n}) == 1 for n in ("f1", "g1"))
    assert E.relation(selected).count() == 4 * 4 * 2


def test_a_query_is_taken_apart_once_for_all_streams(monkeypatch):
    """Parents and last symbols depend on the query alone: testing a query on many streams works them out once."""
    import evq.stream

    rng, calls, plain = random.Random(37), [], evq.stream.last_group
    streams = [Stream([(rng.choice(["m1", "m2", None]), rng.choice(["n1", "n2"])) for _ in range(6)]) for _ in range(30)]
    queries = [Q.parse(t) for t in ("(m1,_)", "(m1,n1)", "(m1,n1);(_,n2)", "(x0,n1);(x0,_)", "(x0,_);(x0,_);(x0,_)", "(x0,x1);(x1,x0)", "(x0,x1);(x0,x1)")]
    monkeypatch.setattr(evq.stream, "last_group", lambda q: calls.append(q) or plain(q))
    brute = lambda s, q: any(all(all(c is None or e[j] is not None and (e[j] == c if isinstance(c, str) else bound.setdefault((j, c), e[j]) == e[j]) for j, c in enumerate(t)) for t, e in zip(q, pick, strict=True)) for pick in itertools.combinations(s.events, len(q)) for bound in [{}])
    for q in [q for q in queries if Q.format(q) != "(x0,x1);(x1,x0)"]:
        assert [s.matches(q) for s in streams] == [brute(s, q) for s in streams]
    assert calls and len(calls) == len(set(calls))


def test_many_streams_are_tested_together(monkeypatch):
    """Behind the pilots no stream is asked by itself; answers and bindings tried are as if each were, in any order of the queries."""
    import evq.stream
    from evq.grow import children
    from evq.plans.search import PILOTS, Problem

    asked, plain = [], Stream.matches
    monkeypatch.setattr(Stream, "matches", lambda s, q: asked.append(q) or plain(s, q))
    for seed in range(12):
        rng = random.Random(seed)
        width = 1 + seed % 3
        common = [tuple(rng.choice(["a", "b", None]) for _ in range(width)) for _ in range(3)]
        streams = [[tuple(rng.choice(["a", "b", "c'", None]) for _ in range(width)) for _ in range(rng.randrange(6))] + (common if rng.random() < 0.98 else []) for _ in range(80)]
        every = [()]
        for _ in range(5):
            for q in rng.sample(every, min(6, len(every))):
                found = list(children(q, [["a", "b"]] * width, [2] * width, max_terms=4))
                every += rng.sample(found, min(8, len(found)))
        queries = sorted(set(every) - {()}, key=lambda q: rng.random())  # parents after their children too
        problem, alone = Problem(streams, [["a", "b"]] * width, [2] * width, 4), [Stream(s) for s in streams]
        for q in queries:
            asked.clear()
            got = problem.supported(q)
            assert len(asked) <= PILOTS
            assert got == all(plain(s, q) for s in alone)
            assert sum(s.tested for s in problem.built) == sum(s.tested for s in alone)
    # what is remembered has a bound, and nothing is wrong without it
    monkeypatch.setattr(evq.stream, "REMEMBERED_TOGETHER", 10)
    short = Problem(streams, [["a", "b"]] * width, [2] * width, 4)
    assert [short.supported(q) for q in queries] == [all(plain(s, q) for s in alone) for q in queries]


def test_sql_matching_makes_no_row_a_match(spark, monkeypatch):
    """A long stream of few values has about the cube of its events as matches of three terms; SQL keeps a row a binding."""
    rng = random.Random(31)
    streams = [[("a", "x")] * 3000, *([(rng.choice("abc"), rng.choice(["x", "y", None])) for _ in range(rng.randrange(1, 9))] for _ in range(40))]
    db = from_literals(spark, streams, ["s", "t"]).stored()
    queries = [Q.parse(t) for t in ("(a,_)", "(_,x0);(_,x0);(a,_)", "(x0,x1);(x0,_);(_,x1)", "(x0,_);(x1,x2);(x1,_);(x0,x2)", "(b,_);(c,y)", "(x0,y);(x0,y)")]
    want = {(r.query, r.support) for r in match.supports(db, queries).collect()}
    monkeypatch.setattr(Q, "to_sql", lambda *a, **k: pytest.fail("a self-join with a row for each match"))
    assert {(r.query, r.support) for r in match.supports(db, queries, "sql").collect()} == want


def test_matchers_agree(spark, sf):
    db = DATABASES["f1"](spark, sf).stored()
    queries = [Q.parse(t) for t in registry.MATCHED["f1"]]
    got = [sorted(map(tuple, match.supports(db, queries, m).collect())) for m in match.METHODS]
    assert got[0] == got[1] == got[2] == got[3] == sorted(map(tuple, match.supports(db, queries, remember=False).collect()))


def test_carried_ends_are_those_of_the_streams(spark):
    """Nulls, variables of several attributes and terms that a second wave adds."""
    db = random_db(spark, random.Random(3), 2)
    streams = {}
    for r in db.df.orderBy("stream_id", "pos").collect():
        streams.setdefault(r["stream_id"], []).append((r["a0"], r["a1"]))
    carried = Carried(db)
    for wave in (["(abc,_)", "(x0,_);(x0,_)"], ["(x0,_);(x0,x1);(_,x1)", "(abc,_);(_,pq)", "(x0,x1);(x0,x1)"]):
        queries = [Q.parse(t) for t in wave]
        got = {(r["query"], r["stream_id"], tuple(r["binding"]), r["end_pos"]) for r in carried.ends(queries).collect()}
        assert got == {(r["query"], r["stream_id"], tuple(r["binding"]), r["end_pos"]) for r in match.ends(db, queries).collect()}
        assert sorted(map(tuple, carried.supports(queries).collect())) == sorted(
            (t, n := sum(Stream(s).matches(q) for s in streams.values()), n == len(streams)) for t, q in zip(wave, queries, strict=True))
    assert carried.joins == 5  # one and two terms, then one (both values bound), two and three


def test_passes_over_the_data_are_few_depth_first_too(spark, sf):
    db = DATABASES["docs"](spark, sf).stored()
    deep = discover.discover(db, "up", "dfs", "unified", "joint", max_terms=2, parallel="data")
    assert deep.counters["jobs"] <= 2 + max(map(Q.size, deep.supported))
    carried = discover.discover(db, "up", "bfs", "unified", "joint", max_terms=2, parallel="carried")
    assert carried.queries() == deep.queries() and carried.counters["candidates"] == deep.counters["candidates"]


def test_coding_round_trip(spark):
    db = from_literals(spark, [[("b", None), ("a", "z")], [("b", "y")]], ["k", "v"])
    coded, codes = encode(db)
    assert sorted(map(tuple, codes.collect())) == [("k", "a", 1), ("k", "b", 0), ("v", "y", 0), ("v", "z", 1)]
    assert sorted(map(tuple, decode(coded, codes).df.collect()), key=repr) == sorted(map(tuple, db.df.collect()), key=repr)
    empty = from_literals(spark, [], ["k"])
    assert encode(empty)[0].df.count() == encode(empty)[1].count() == 0


def test_wide_and_long(spark):
    db = from_literals(spark, [[("a", None), ("a", "z")], [("c", "z")]], ["k", "v"])
    assert sorted(map(tuple, relational.counts_wide(db, "k", ["a", "b"]).collect())) == [(1, 2, 0), (2, 0, 0)]
    assert relational.cells_long(db).count() == 6


@pytest.mark.parametrize(("name", "streams"), [("f1", 199), ("f2", 186), ("f3", 250), ("g1", 103), ("g2", 1000), ("g3", 522), ("conv", 12), ("customers", 146), ("docs", 20)])
def test_sizes_of_databases(spark, sf, name, streams):
    db = DATABASES[name](spark, sf)
    assert db.df.select("stream_id").distinct().count() == streams


def test_compaction_changes_no_answer(spark, sf):
    db = DATABASES["docs"](spark, sf).stored()
    small = compacted(db)
    assert small.df.count() <= db.df.count() and {r.value for r in alphabet(small).collect()} == {r.value for r in alphabet(db).collect()}
    assert discover.discover(small, max_terms=2, parallel="driver").queries() == discover.discover(db, max_terms=2, parallel="driver").queries()


def test_packing_round_trip_and_arrays(spark):
    db = registry.example(spark)
    assert sorted(map(tuple, unpack(pack(db), db.attributes).df.collect())) == sorted(map(tuple, db.df.collect()))
    arrays = pack(db).select("stream_id", "events")
    assert sorted(map(tuple, from_arrays(arrays, db.attributes).df.collect())) == sorted(map(tuple, db.df.collect()))
    with pytest.raises(TypeError, match="posexplode"):
        checked(arrays.withColumn("pos", F.lit(1)), ["events"])


def test_global_numbers_need_no_single_partition(spark, sf):
    events = spark.read.parquet(f"{sf}/events.parquet").select("event_id", "ts")
    numbered = sequenced(events, ["ts", "event_id"])
    assert numbered.where(F.col("seq") != F.col("event_id") + 1).count() == 0
    assert "SinglePartition" not in numbered._jdf.queryExecution().toString()


def test_priority_ranges_make_answers(spark):
    db = from_literals(spark, [[("8",), ("3",), ("7",)], [("9",), ("5",), ("9",)]], ["prio"])
    assert discover.discover(db, parallel="driver").queries() == []
    coarse = abstract.ranges(db, "prio", [4, 7], ["medium", "medium_high", "high"])
    assert discover.discover(coarse, parallel="driver").queries() != []
    names = from_literals(spark, [[("high",), ("medium",), ("high",)], [("high",), ("high",), ("medium",)]], ["prio"])
    assert texts(discover.discover(names, parallel="driver").queries()) == ["(high);(high)", "(high);(medium)"]


@pytest.mark.parametrize(("streams", "answer"), [
    ([[("a",), ("b",)]], ["(a);(b)"]), ([[("a",)], [("a",)]], ["(a)"]), ([[("a",), ("b",)], [("c",), ("d",)]], []),
    ([[("a",), ("a",)], [("b",), ("b",), ("c",)]], ["(x0);(x0)"]), ([[(None,), ("a",)], [("a",), (None,)]], ["(a)"]), ([[(None,)], [(None,)]], []),
    ([[("a",), ("a",)], [("a",), ("a",)]], ["(a);(a)"])])
def test_edges(spark, streams, answer):
    db = from_literals(spark, streams, ["a"])
    for v in discover.VARIANTS:
        strategy, construction, attributes = discover.VARIANTS[v]
        assert texts(discover.discover(db, "up", strategy, construction, attributes, parallel="driver").queries()) == answer


def test_empty_database(spark):
    db = from_literals(spark, [], ["a"])
    assert discover.run(db).count() == 0 and baseline.prior(db)[0] == [] and alphabet(db).count() == 0


def test_baselines(spark, sf):
    db = DATABASES["docs"](spark, sf).stored()
    truth = discover.discover(db, max_terms=2, parallel="driver").queries()
    extended, _, complete = baseline.prior(db, "extended", max_terms=2, parallel="driver")
    assert complete and extended == truth
    lossy = baseline.prior(db, "lossy", max_terms=2, parallel="driver")[0]
    q = metrics.quality(lossy, truth)
    assert q["found"] + q["not_descriptive"] == len(lossy) and q["descriptive"] == len(truth)
    types = discover.discover(db, "up", "bfs", "split", "joint", max_terms=2, parallel="driver").supported
    assert texts(baseline.common_sequences(db, 2)) == texts(q for q in __import__("evq.order", fromlist=["x"]).strictest([t for t in types if Q.kind(t) == "type"]))


def test_readings_of_a_long_stream_of_few_different_events():
    events = [("a", "x"), ("b", None), ("a", "y")] * 3000
    tries = list(baseline.readings(events, [["a", "b"], ["x", "y"]], 2))
    assert len(tries) < 1000
    short = set(map(Q.canonical, baseline.readings(events[:12], [["a", "b"], ["x", "y"]], 2)))
    assert set(map(Q.canonical, tries)) == short
    assert sorted(baseline.subsequences("abca", 2)) == sorted({(a, b) for a, b in itertools.combinations("abca", 2)})


def test_common_sequences_look_at_no_more_terms_than_asked_for(spark):
    rng = random.Random(5)
    db = from_literals(spark, [[(rng.choice("ab"), rng.choice("pq")) for _ in range(60)] for _ in range(2)], ["a", "b"])
    want = {q for q in baseline.brute_force(db, 2) if Q.kind(q) == "type"}
    assert set(baseline.common_sequences(db, 2)) == set(strictest(want))


def test_lossy_loses(spark):
    db = from_literals(spark, [[("a", "1"), ("b", "1"), ("z", "9")], [("a", "2"), ("c", "8"), ("d", "2")]], ["k", "v"])
    truth = discover.discover(db, parallel="driver").queries()
    q = metrics.quality(baseline.prior(db, "lossy", parallel="driver")[0], truth)
    assert texts(truth) == ["(a,x0);(_,x0)"] and q["found"] == 0 and q["not_descriptive"] == 1


def test_growth_saves_candidates(spark, sf):
    """Growing from supported parents tests far fewer candidates than enumerating a stream's readings."""
    db = DATABASES["g1"](spark, sf).stored()
    ours = discover.discover(db, max_terms=2, parallel="driver").counters["candidates"]
    assert baseline.prior(db, "extended", max_terms=2, parallel="driver")[1].tested > 100 * ours


@pytest.mark.parametrize(("scenario", "size"), [("e1", 1), ("e1", 6), ("e2", 11), ("e3", 9), ("e3", 294), ("e4", 2), ("e4", 13)])
def test_generated_databases_have_the_properties_asked_for(spark, scenario, size):
    make, want = synth.SCENARIOS[scenario]
    assert profile.properties(make(spark, size)).first().asDict() == want(size)


def test_scaling_database(spark):
    p = profile.properties(synth.scaling(spark, 50, 30)).first()
    assert (p.n_streams, p.min_len, p.n_supported, p.rho_s, p.rho_r) == (50, 30, 2, 5, 5)


def test_alterations_move_their_property(spark, sf):
    db = DATABASES["g1"](spark, sf).stored()
    p = lambda x: profile.properties(x).first()
    base = p(db)
    assert p(synth.inject_common(db, 2)).n_supported > base.n_supported and p(synth.repeat_attributes(db, 2)).n_attrs == 2 * base.n_attrs
    assert p(synth.duplicate_event(db, 2)).rho_r > base.rho_r


#: rho_r, rho_s, attributes, supported values, and how the faster variants handled attributes (published runtimes; fixed values)
PUBLISHED = [(6, 11, 3, 2, "joint"), (5, 17, 3, 2, "joint"), (9, 15, 3, 6, "joint"), (10, 12, 4, 1, "joint"), (8, 10, 4, 1, "joint"), (8, 5, 4, 1, "per_attr")]


@pytest.mark.parametrize(("rho_r", "rho_s", "n", "g", "handling"), PUBLISHED)
def test_choice_follows_the_published_runtimes(rho_r, rho_s, n, g, handling):
    best, ranked, reasons = profile.choose(n, g, rho_s, rho_r)
    assert best.endswith(handling) and len(set(ranked)) == 4 and reasons


def test_choice_by_attributes_and_alphabet():
    assert profile.choose(50, 2, 5, 5)[0].startswith("dfs") and profile.choose(1, 91, 91, 0)[0] == "bfs_split_joint"


def test_exclusion_saves_candidates(spark, sf):
    db = DATABASES["f3_25"](spark, sf).stored()
    counts = [discover.discover(abstract.exclude_top(db, "typ", k), max_terms=2, parallel="driver").counters["candidates"] for k in range(4)]
    assert counts == sorted(counts, reverse=True) and counts[0] > counts[-1]


def test_advice(spark, sf):
    rows = {r.goal: r.attr for r in abstract.advice(DATABASES["g1"](spark, sf)).collect()}
    assert rows == {"less time": "status", "more answers": "job"}


def test_bins(spark, sf):
    db = DATABASES["f1_px"](spark, sf).stored()
    for binned in (abstract.bin_width(db, "px", 10), abstract.bin_count(db, "px", 10)):
        assert 2 <= binned.df.select("px").distinct().count() <= 10


def test_metrics():
    t = metrics.timed(lambda: None, 3)
    assert t["runs"] == 3 and t["min"] <= t["mean"] <= t["max"]
    assert metrics.speedup(1e5, 1)["orders"] == pytest.approx(5) and metrics.relative([4, 2]) == [1, 0.5]
    assert metrics.rank_correlation([1, 2, 3], [2, 4, 9]) == pytest.approx(1)
    assert metrics.limit_length(lambda n: n, lambda n: n < 3, range(1, 9)) == (2, 3)


def test_sql_functions(spark):
    from evq.functions.sqlapi import register

    register(spark)
    assert spark.sql("SELECT evq_kind('(x0);(x0)') AS k, evq_match(array(array('a'), array('b'), array('a')), '(x0);(b);(x0)') AS m").first().asDict() == {"k": "pattern", "m": True}
    assert spark.sql("SELECT count(*) AS n FROM evq_overlay('(a,_);(b,_)', '(_,x0);(_,x0)')").first().n == 13
    assert spark.sql("SELECT evq_support(e, '(a)') AS s FROM VALUES (array(array('a'))), (array(array('b'))) t(e)").first().s == 1


def test_live_evaluation_is_the_batch(spark, tmp_path):
    from evq.streaming import live

    rng = random.Random(4)
    rows = [(rng.randrange(3), 1_700_000_000 + 60 * k, rng.choice(["view", "click", "purchase"]), rng.choice("pq")) for k in range(120)]
    df = spark.createDataFrame(rows, "user long, s long, typ string, item string").withColumn("ts", F.timestamp_seconds("s")).withColumn("us", F.col("s") * 1_000_000)
    queries = [Q.parse("(view,x0);(purchase,x0)"), Q.parse("(click,_);(_,p);(click,_)")]
    for k in range(3):
        df.where((F.col("s") >= 1_700_000_000 + 2400 * k) & (F.col("s") < 1_700_000_000 + 2400 * (k + 1))).coalesce(1).write.parquet(str(tmp_path / f"in/part{k}"))
    stream = spark.readStream.schema(df.schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in/*"))
    out = live.evaluate(stream, queries, "user", "ts", ["typ", "item"], 1_800_000_000)
    run = out.writeStream.format("memory").queryName("evq_live").outputMode("append").option("checkpointLocation", str(tmp_path / "cp")).trigger(availableNow=True).start()
    run.awaitTermination(120)
    want = sorted(map(tuple, live.evaluate_batch(df, queries, "user", "us", ["typ", "item"], 1_800_000_000).collect()))
    assert sorted(map(tuple, spark.table("evq_live").collect())) == want and want


def test_live_databases(spark, tmp_path):
    from evq.streaming import live

    rows = [(u, 1_700_006_400 + 600 * k, "abc"[k % 3]) for u in (1, 2) for k in range(12)] + [(3, 1_700_090_000, "z")]
    spark.createDataFrame(rows, "user long, s long, typ string").withColumn("ts", F.timestamp_seconds("s")).coalesce(1).write.parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema("user long, s long, typ string, ts timestamp").parquet(str(tmp_path / "in"))
    for name, made in (("w", live.windows(stream, "user", "ts", ["typ"], "1 hour", late="0 seconds")), ("s", live.sessions(stream, "user", "ts", ["typ"], "20 minutes", late="0 seconds"))):
        run = made.writeStream.format("memory").queryName(f"evq_{name}").outputMode("append").option("checkpointLocation", str(tmp_path / name)).trigger(availableNow=True).start()
        run.awaitTermination(120)
        sizes = sorted(len(r.events) for r in spark.table(f"evq_{name}").collect())
        assert sizes == ([6, 6, 6, 6] if name == "w" else [12, 12])


def test_upkeep_follows_new_streams(spark):
    from evq.streaming.live import Upkeep

    first, more = from_literals(spark, registry.EXAMPLE[:2], ["job", "status", "prio"]), registry.EXAMPLE[2]
    held = Upkeep(list(discover.discover(first, parallel="driver").supported - {()}))
    batch = Upkeep(held.supported)
    held.add(more)
    batch.add_batch(pack(from_literals(spark, [more], ["job", "status", "prio"])), ["job", "status", "prio"])
    assert held.descriptive() == batch.descriptive() == discover.discover(registry.example(spark), parallel="driver").queries()


def test_plans_have_no_cartesian_product(spark, sf):
    db = DATABASES["g1"](spark, sf)
    for df in (db.df, alphabet(db), compacted(db).df):
        assert "CartesianProduct" not in df._jdf.queryExecution().toString()


def test_entry_points():
    import __spark_entry__ as entry

    names, oracles = entry.queries(), entry.oracle_sql()
    assert set(oracles) <= set(names) and len(registry.QUERIES) > 120


def test_files_round_trip(spark, tmp_path):
    from evq.sources import files

    db = registry.example(spark)
    for f in files.FORMATS:
        files.save(db, str(tmp_path / f), f)
        assert sorted(map(tuple, files.load(spark, str(tmp_path / f), db.attributes, f, "long").df.collect())) == sorted(map(tuple, db.df.collect()))
    found = discover.discover(db, parallel="driver").queries()
    for run in ("r1", "r1", "r2"):
        files.save_answer(discover.frame(db, found, 3), str(tmp_path / "runs"), run)
    assert texts(files.load_queries(spark, str(tmp_path / "runs"), "r1")) == texts(found) and spark.read.parquet(str(tmp_path / "runs")).count() == 2 * len(found)


def test_bounds_on_variables_change_work_not_answers(spark):
    db = synth.vary_attributes(spark, 3)
    tight, loose = (discover.discover(db, max_terms=2, parallel="driver", var_bound=b) for b in ("repeats", "length"))
    assert tight.queries() == loose.queries() and tight.counters["candidates"] < loose.counters["candidates"]


def test_registered_example_has_answers_of_more_than_two_terms(spark, sf):
    rows = registry.QUERIES["discover_example"](spark, sf).collect()
    assert max(r.n_terms for r in rows) > 2


TABLE_READERS = [
    "synth_e2_1",
    "synth_e2_11",
    "synth_e2_91",
    "synth_e1_1",
    "synth_e1_6",
    "synth_e1_101",
    "sql_functions",
    "sql_children",
    "props_example",
    "discover_example",
    "bounded_discover_example",
]


@pytest.mark.parametrize("name", TABLE_READERS)
def test_queries_read_a_given_table(spark, sf, tmp_path, name):
    assert registry.QUERIES[name](spark, sf).count()
    with pytest.raises(Exception, match="PATH_NOT_FOUND"):
        registry.QUERIES[name](spark, str(tmp_path)).count()
