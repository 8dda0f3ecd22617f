"""Everything that can be run by name: queries over the given tables, and SQL with the same rows."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from evq import oracle
from evq import query as Q
from evq.operators import abstract, match, metrics, profile, relational
from evq.plans import baseline, discover, experiments
from evq.sources import synth
from evq.sources.streams import StreamDB, alphabet, compacted, decode, encode, from_literals
from evq.sources.workloads import DATABASES, micros, table, trade_streams

Run = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Run] = {}
ORACLES: dict[str, str] = {}

#: Databases whose rows, properties and alphabets are registered, and those with bounded discovery by every main variant.
ROWS = ["f1", "f2", "f3", "g1", "g2", "g3", "conv", "customers", "orders", "docs", "hosts", "tokens", "vectors", "users", "sessions"]
PROFILED = ["f1", "f2", "f3", "g1", "g2", "g3", "conv", "customers", "docs"]
SOLVED = ["f1", "g1", "conv", "docs"]
#: Queries whose matches are counted (fixed values: the attributes' order is that of the database).
MATCHED = {
    "conv": ["(user)", "(user);(assistant)", "(assistant);(user);(assistant)", "(x0);(x0)", "(x0);(x1);(x0);(x1)", "(user);(x0);(x0)"],
    "f1": ["(purchase,_,_)", "(x0,_,_);(x0,_,_)", "(click,x0,_);(_,x0,_)", "(x0,_,x1);(x0,_,x1)", "(view,_,_);(x0,_,_);(x0,_,_);(click,_,_)"],
    "g1": ["(_,x0,_,_);(_,x0,_,_)", "(x0,_,R,_);(x0,_,A,_)", "(_,_,N,1)", "(_,_,x0,x1);(_,_,x0,x1)"],
    "docs": ["(en,1,_)", "(x0,_,0);(x0,_,0)", "(_,x0,_);(_,x0,_);(fr,_,_)"],
}
#: The worked example: three streams of jobs, states and priorities (fixed values).
EXAMPLE = [
    [("1", "schedule", "low"), ("1", "kill", "low"), ("1", "schedule", "high"), ("1", "update", "high")],
    [("2", "schedule", "low"), ("3", "schedule", "high"), ("2", "evict", "low")],
    [("4", "schedule", "high"), ("5", "schedule", "low"), ("4", "finish", "high"), ("6", "schedule", "low"), ("5", "evict", "low")],
]


def example(spark: SparkSession) -> StreamDB:
    return from_literals(spark, EXAMPLE, ["job", "status", "prio"])


def add(name: str, run: Run, sql: str | None = None) -> None:
    QUERIES[name] = run
    if sql is not None:
        ORACLES[name] = sql


def _long(db: StreamDB) -> DataFrame:
    return db.df.withColumn("pos", F.col("pos").cast("long"))


def _stored(name: str) -> Callable[[SparkSession, str], StreamDB]:
    return lambda s, d: DATABASES[name](s, d).stored(name)


# --- databases, alphabets, properties -------------------------------------------------------------------------------
for _n in ROWS:
    add(f"sdb_{_n}", lambda s, d, n=_n: _long(DATABASES[n](s, d)), oracle.streams(_n))
for _n in PROFILED:
    add(f"props_{_n}", lambda s, d, n=_n: profile.properties(_stored(n)(s, d)), oracle.properties(_n))
    add(f"alphabet_{_n}", lambda s, d, n=_n: alphabet(_stored(n)(s, d)), oracle.alphabet(_n))
for _n in ("f1", "g1", "conv", "docs"):
    add(f"compact_{_n}", lambda s, d, n=_n: _long(compacted(_stored(n)(s, d))), oracle.compacted(_n))
    add(f"choose_{_n}", lambda s, d, n=_n: profile.choice(_stored(n)(s, d)), oracle.choice(_n))
for _n in ("f1", "docs"):
    add(f"codes_{_n}", lambda s, d, n=_n: encode(_stored(n)(s, d))[1], f"WITH {oracle.codes(_n)} SELECT attr, value, code FROM codes")
    add(f"encode_{_n}", lambda s, d, n=_n: _long(encode(_stored(n)(s, d))[0]), oracle.coded(_n))
    add(f"decode_{_n}", lambda s, d, n=_n: _long(decode(*encode(_stored(n)(s, d)))), oracle.streams(_n))
add("props_example", lambda s, d: profile.properties(_stored("turns")(s, d)), oracle.properties("turns"))

# --- matching -------------------------------------------------------------------------------------------------------
for _n, _texts in MATCHED.items():
    for _m in match.METHODS:
        add(f"match_{_m}_{_n}", lambda s, d, n=_n, t=_texts, m=_m: match.supports(_stored(n)(s, d), [Q.parse(x) for x in t], m), oracle.supports(_n, _texts))
add("match_cold_f1", lambda s, d: match.supports(_stored("f1")(s, d), [Q.parse(x) for x in MATCHED["f1"]], remember=False), oracle.supports("f1", MATCHED["f1"]))
add("match_positions_conv", lambda s, d: match.enumerate_matches(_stored("conv")(s, d), Q.parse("(user);(x0);(x0)")), oracle.USER_THEN_SAME)
add("match_ends_conv", lambda s, d: match.ends(_stored("conv")(s, d), [Q.parse("(user);(assistant)")]).select("query", "stream_id", F.col("end_pos").cast("long").alias("end_pos")),
    oracle.ENDS_OF_ANSWERS)
add("match_bindings_f1", lambda s, d: match.ends(_stored("f1")(s, d), [Q.parse("(x0,_,_);(x0,_,_)")]).select("stream_id", F.col("binding")[0].alias("x0"), F.col("end_pos").cast("long").alias("end_pos")),
    f"WITH {oracle.DATABASES['f1'][0]} SELECT stream_id, typ AS x0, CAST(pos AS BIGINT) AS end_pos FROM (SELECT *, row_number() OVER (PARTITION BY stream_id, typ ORDER BY pos) AS k FROM db) WHERE k = 2 AND typ IS NOT NULL")
add("time_window", lambda s, d: match.time_window(table(s, d, "events"), "user_id", "ts"),
    "SELECT max(w) AS window_us FROM (SELECT epoch_us(max(ts)) - epoch_us(min(ts)) AS w FROM events GROUP BY user_id)")

# --- discovery ------------------------------------------------------------------------------------------------------
for _v in discover.VARIANTS:
    for _n in SOLVED:
        add(f"discover_{_v}_{_n}", lambda s, d, n=_n, v=_v: discover.run(_stored(n)(s, d), v, max_terms=2), oracle.two_terms(_n))
for _v in [*discover.ABLATIONS, *(f"down_{b}_{v}" for b in ("dfs", "bfs") for v in ("unified_joint", "unified_per_attr", "split_joint", "split_per_attr"))]:
    def _run(s: SparkSession, d: str, v: str = _v) -> DataFrame:
        name = v.removeprefix("down_")
        known = discover.VARIANTS | discover.ABLATIONS
        name = name if name in known else name.replace("dfs_unified", "dfs").replace("bfs_split", "bfs_split")
        return discover.run(_stored("conv")(s, d), ("down_" if v.startswith("down_") else "") + name, max_terms=2)

    add(f"discover_{_v}_conv", _run, oracle.two_terms("conv"))
for _n in ("f2", "f3", "f1_px", "f3_25", "g2", "g3", "customers"):
    add(f"discover_dfs_joint_{_n}", lambda s, d, n=_n: discover.run(_stored(n)(s, d), "dfs_joint", max_terms=2), oracle.two_terms(_n))
add("discover_data_parallel_f1", lambda s, d: discover.run(_stored("f1")(s, d), "bfs_split_joint", max_terms=2, parallel="data"), oracle.two_terms("f1"))
for _v in ("dfs_joint", "bfs_split_joint"):
    add(f"discover_carried_{_v}_docs", lambda s, d, v=_v: discover.run(_stored("docs")(s, d), v, max_terms=2, parallel="carried"), oracle.two_terms("docs"))
add("discover_data_parallel_dfs_docs", lambda s, d: discover.run(_stored("docs")(s, d), "dfs_joint", max_terms=2, parallel="data"), oracle.two_terms("docs"))
add("discover_merge_product_docs", lambda s, d: discover.run(_stored("docs")(s, d), "bfs_split_joint", max_terms=2, merge="product"), oracle.two_terms("docs"))
add("discover_cold_docs", lambda s, d: discover.run(_stored("docs")(s, d), "dfs_joint", max_terms=2, remember=False), oracle.two_terms("docs"))
add("supported_docs", lambda s, d: discover.run(_stored("docs")(s, d), "dfs_joint", emit="supported", max_terms=2), oracle.two_terms("docs", "supported"))
for _v in discover.VARIANTS:
    add(f"unbounded_{_v}_conv", lambda s, d, v=_v: discover.run(_stored("conv")(s, d), v))
    add(f"unbounded_{_v}_g1", lambda s, d, v=_v: discover.run(_stored("g1")(s, d), v))


def _part(s: SparkSession, db: StreamDB, values: bool) -> DataFrame:
    from evq.plans.search import Engine, result

    engine = Engine(db, 2)
    found, _ = discover._levels(engine, values, not values, None)
    return result(s, sorted(found - {()}, key=Q.format), engine.n_streams, bounded=True)


add("types_docs", lambda s, d: _part(s, _stored("docs")(s, d), True), oracle.two_terms("docs", "supported", "types"))
add("patterns_docs", lambda s, d: _part(s, _stored("docs")(s, d), False), oracle.two_terms("docs", "supported", "patterns"))


# answers of any length are out of SQL's reach; the bounded run is the one that SQL checks
add("discover_example", lambda s, d: discover.run(_stored("turns")(s, d), "dfs_joint"))
add("bounded_discover_example", lambda s, d: discover.run(_stored("turns")(s, d), "dfs_joint", max_terms=2), oracle.two_terms("turns"))

# --- baselines and quality ------------------------------------------------------------------------------------------
for _n in ("conv", "docs", "f1"):
    add(f"prior_extended_{_n}", lambda s, d, n=_n: baseline.prior_frame(_stored(n)(s, d), "extended", max_terms=2), oracle.two_terms(_n))
    add(f"prior_lossy_{_n}", lambda s, d, n=_n: baseline.prior_frame(_stored(n)(s, d), "lossy", max_terms=2), oracle.two_terms(_n, language="lossy"))
    add(f"quality_{_n}", lambda s, d, n=_n: (lambda db: metrics.quality_frame(baseline.prior_frame(db, "lossy", max_terms=2), discover.run(db, "dfs_joint", max_terms=2)))(_stored(n)(s, d)), oracle.quality(_n))


add("prior_default_conv", lambda s, d: baseline.prior_frame(_stored("conv")(s, d), "default", max_terms=2), oracle.two_terms("conv", language="lossy"))


def _brute(s: SparkSession, d: str) -> DataFrame:
    db = _stored("conv")(s, d)
    return discover.frame(db, baseline.brute_force(db, 2), db.df.select("stream_id").distinct().count())


add("brute_force_conv", _brute, oracle.two_terms("conv", "supported"))


def _sequences(s: SparkSession, d: str) -> DataFrame:
    db = _stored("docs")(s, d)
    return discover.frame(db, baseline.common_sequences(db, 2), db.df.select("stream_id").distinct().count())


add("common_sequences_docs", _sequences, oracle.two_terms("docs", language="types"))

# --- abstractions and advice ----------------------------------------------------------------------------------------
for _k in range(4):
    add(f"exclude_e{_k + 1}_f1", lambda s, d, k=_k: discover.run(abstract.exclude_top(_stored("f1")(s, d), "typ", k), "dfs_joint", max_terms=2), oracle.two_terms_of(*oracle.excluded("f1", "typ", _k)))
    add(f"exclude_e{_k + 1}_g1_props", lambda s, d, k=_k: profile.properties(abstract.exclude_top(_stored("g1")(s, d), "status", k).stored()), oracle.properties_of(*oracle.excluded("g1", "status", _k)))
for _c, _b in (("c2", 100), ("c3", 50)):
    add(f"cluster_{_c}_f1", lambda s, d, b=_b: discover.run(abstract.bin_width(_stored("f1_px")(s, d), "px", b).stored(), "dfs_joint", max_terms=2), oracle.two_terms_of(*oracle.bins_by_width("f1_px", "px", _b)))
    add(f"cluster_{_c}_count_f1", lambda s, d, b=_b: discover.run(abstract.bin_count(_stored("f1_px")(s, d), "px", b).stored(), "dfs_joint", max_terms=2), oracle.two_terms_of(*oracle.bins_by_count("f1_px", "px", _b)))
_GROUPS = {"c2": {"1": "high", "2": "high", "3": "mid", "4": "low", "5": "low"}, "c3": {"1": "high", "2": "high", "3": "high", "4": "low", "5": "low"}}
for _c, _g in _GROUPS.items():
    _case = "CASE prio " + " ".join(f"WHEN '{a}' THEN '{b}'" for a, b in _g.items()) + " ELSE prio END"
    add(f"cluster_{_c}_g1", lambda s, d, g=_g: discover.run(abstract.map_values(_stored("g1")(s, d), "prio", g), "dfs_joint", max_terms=2), oracle.two_terms_of(*oracle.changed("g1", "prio", _case)))
add("keep_events_f1", lambda s, d: _long(abstract.keep_events(_stored("f1")(s, d), F.col("typ") != "view")),
    f"WITH {oracle.DATABASES['f1'][0]} SELECT stream_id, row_number() OVER (PARTITION BY stream_id ORDER BY pos) AS pos, {', '.join(oracle.DATABASES['f1'][1])} FROM db WHERE typ <> 'view'")
add("drop_attribute_g1", lambda s, d: profile.properties(abstract.drop(_stored("g1")(s, d), "machine")), oracle.properties_of(oracle.DATABASES["g1"][0], [a for a in oracle.DATABASES["g1"][1] if a != "machine"]))
add("effect_exclusion_f1", lambda s, d: (lambda db: experiments.effect(db, abstract.exclude_top(db, "typ", 2).stored(), max_terms=2))(_stored("f1")(s, d)), oracle.effect(oracle.DATABASES["f1"], oracle.excluded("f1", "typ", 2)))
add("effect_groups_g1", lambda s, d: (lambda db: experiments.effect(db, abstract.map_values(db, "prio", _GROUPS["c2"]).stored(), max_terms=2))(_stored("g1")(s, d)),
    oracle.effect(oracle.DATABASES["g1"], oracle.changed("g1", "prio", "CASE prio " + " ".join(f"WHEN '{a}' THEN '{b}'" for a, b in _GROUPS["c2"].items()) + " ELSE prio END")))
add("advise_g1", lambda s, d: abstract.advice(_stored("g1")(s, d)), f"""WITH {oracle.DATABASES['g1'][0]}, n AS ({' UNION ALL '.join(f"SELECT '{a}' AS attr, count(DISTINCT {a}) AS n FROM db" for a in oracle.DATABASES['g1'][1])})
SELECT 'less time' AS goal, (SELECT attr FROM n ORDER BY n, attr LIMIT 1) AS attr, 'remove, or exclude frequent values' AS action
UNION ALL SELECT 'more answers', (SELECT attr FROM n ORDER BY n DESC, attr LIMIT 1), 'filter, generalise or discretise'""")

# --- generated databases --------------------------------------------------------------------------------------------
# e1 and e2 grow a real database: trades with so many attributes; 102 prices before a purchase and so many in common
for _k in (1, 6, 101):
    add(f"synth_e1_{_k}", lambda s, d, k=_k: profile.properties(synth.with_attributes(_stored("f1")(s, d), k).stored()), oracle.properties_of(*oracle.with_attributes("f1", _k)))
for _k in (1, 11, 91):
    add(f"synth_e2_{_k}", lambda s, d, k=_k: profile.properties(synth.inject_common(abstract.drop(abstract.drop(trade_streams(s, d, "f1", 102, "px"), "typ"), "vol").stored(), k).stored()), oracle.properties_of(*oracle.with_common(102, _k)))
for _s, _sizes in (("e3", (9, 24, 294)), ("e4", (2, 3, 13))):
    for _k in _sizes:
        _make, _want = synth.SCENARIOS[_s]
        add(f"synth_{_s}_{_k}", lambda s, _, make=_make, k=_k: profile.properties(make(s, k)), "SELECT " + ", ".join(f"CAST({v} AS BIGINT) AS {c}" for c, v in _want(_k).items()))
for _d, _l in ((2, 20), (1000, 20), (2, 900)):
    add(f"synth_scaling_{_d}_{_l}", lambda s, _, d=_d, n=_l: profile.properties(synth.scaling(s, d, n)),
        f"SELECT CAST({_d} AS BIGINT) AS n_streams, CAST({_l} AS BIGINT) AS min_len, CAST(3 AS BIGINT) AS n_attrs, CAST(2 AS BIGINT) AS n_supported, CAST(5 AS BIGINT) AS rho_s, CAST(5 AS BIGINT) AS rho_r")


add("exp_state_of_the_art", lambda s, d: experiments.state_of_the_art(s, d))
add("exp_scalability", lambda s, _: experiments.scalability(s))
add("exp_sensitivity", lambda s, _: experiments.sensitivity(s))
add("exp_selection", lambda s, d: experiments.selection(s, d))
add("exp_relation", lambda s, d: experiments.relation(experiments.selection(s, d)))
add("exp_altered", lambda s, d: experiments.altered(s, d))
add("exp_exclusion", lambda s, d: experiments.exclusion(s, d))
add("exp_clustering", lambda s, d: experiments.clustering(s, d))


def _altered(s: SparkSession, d: str) -> DataFrame:
    """Properties of a real database as it is altered in each of four ways."""
    db = _stored("g1")(s, d)
    out = profile.properties(db).withColumn("alteration", F.lit("none"))
    for name, other in (("alphabet", synth.inject_common(db, 2)), ("attributes", synth.repeat_attributes(db, 2)), ("supported cells", synth.copy_within(synth.inject_common(db, 2), 2)), ("repeats", synth.duplicate_event(db, 2))):
        out = out.unionByName(profile.properties(other.stored()).withColumn("alteration", F.lit(name)))
    return out


add("altered_g1", _altered)


# --- joins and summaries --------------------------------------------------------------------------------------------
def _micros_events(s: SparkSession, d: str) -> DataFrame:
    return table(s, d, "events").select("user_id", "event_id", micros("ts").alias("us"), "event_type", "value")


def _as_of(s: SparkSession, d: str) -> DataFrame:
    e = _micros_events(s, d)
    return relational.as_of(e.where("event_type = 'error'").select("user_id", "event_id", "us"), e.where("event_type = 'purchase'").select("user_id", "us", F.col("event_id").alias("purchase_id")), "user_id", "us", ["purchase_id"]).withColumn("purchase_id", F.coalesce("purchase_id", F.lit(-1)))


add("join_as_of", _as_of, """SELECT e.user_id, e.event_id, epoch_us(e.ts) AS us, coalesce((SELECT p.event_id FROM events p WHERE p.event_type = 'purchase' AND p.user_id = e.user_id AND p.ts <= e.ts ORDER BY p.ts DESC LIMIT 1), -1) AS purchase_id
FROM events e WHERE e.event_type = 'error'""")


def _interval(s: SparkSession, d: str) -> DataFrame:
    e = _micros_events(s, d)
    pairs = relational.within_before(e.where("event_type = 'purchase'").select("user_id", "event_id", "us"), e.where("event_type = 'click'"), "user_id", "us", 86_400_000_000)
    return pairs.groupBy("event_id").agg(F.count("*").alias("clicks"))


add("join_interval", _interval, """SELECT p.event_id, count(*) AS clicks FROM events p JOIN events c ON c.user_id = p.user_id AND c.event_type = 'click' AND epoch_us(c.ts) BETWEEN epoch_us(p.ts) - 86400000000 AND epoch_us(p.ts)
WHERE p.event_type = 'purchase' GROUP BY p.event_id""")
_F1_CELLS = f"WITH {oracle.DATABASES['f1'][0]}, {oracle._cells(oracle.DATABASES['f1'][1])}"
add("rollup_values_f1", lambda s, d: relational.profile_rollup(_stored("f1")(s, d)), f"{_F1_CELLS} SELECT attr, value, count(*) AS cells, count(DISTINCT stream_id) AS streams FROM cells GROUP BY ROLLUP (attr, value)")
add("top_values_f1", lambda s, d: relational.top_per_attribute(_stored("f1")(s, d), 3), f"""{_F1_CELLS}, n AS (SELECT attr, value, count(*) AS cells FROM cells GROUP BY ALL)
SELECT attr, place, value, cells FROM (SELECT *, row_number() OVER (PARTITION BY attr ORDER BY cells DESC, value) AS place FROM n) WHERE place <= 3""")


def _compared(s: SparkSession, d: str) -> DataFrame:
    db = _stored("docs")(s, d)
    return relational.answers_compared(discover.run(db, "dfs_joint", max_terms=2), baseline.prior_frame(db, "lossy", max_terms=2))


add("compare_answers_docs", _compared, f"""WITH a AS ({oracle.two_terms('docs')}), b AS ({oracle.two_terms('docs', language='lossy')})
SELECT (SELECT count(*) FROM a WHERE query IN (SELECT query FROM b)) AS both, (SELECT count(*) FROM a WHERE query NOT IN (SELECT query FROM b)) AS only_first, (SELECT count(*) FROM b WHERE query NOT IN (SELECT query FROM a)) AS only_second""")
add("pivot_conv", lambda s, d: relational.counts_wide(_stored("conv")(s, d), "role", ["user", "assistant"]),
    f"WITH {oracle.DATABASES['conv'][0]} SELECT stream_id, count(*) FILTER (role = 'user') AS user, count(*) FILTER (role = 'assistant') AS assistant FROM db GROUP BY stream_id")
add("unpivot_docs", lambda s, d: relational.cells_long(_stored("docs")(s, d)).withColumn("pos", F.col("pos").cast("long")),
    f"WITH {oracle.DATABASES['docs'][0]} " + " UNION ALL ".join(f"SELECT stream_id, CAST(pos AS BIGINT) AS pos, '{a}' AS attr, {a} AS value FROM db" for a in oracle.DATABASES["docs"][1]))
add("json_values", lambda s, d: table(s, d, "events").groupBy(F.get_json_object("props", "$.k").alias("k")).agg(F.count("*").alias("n")), "SELECT json_extract_string(props, '$.k') AS k, count(*) AS n FROM events GROUP BY 1")


# --- live queries and SQL -------------------------------------------------------------------------------------------
def _live(s: SparkSession, d: str) -> DataFrame:
    from evq.streaming.live import evaluate_batch

    events = table(s, d, "events").select("user_id", "event_id", micros("ts").alias("us"), F.col("event_type").alias("typ"))
    return evaluate_batch(events, [Q.parse("(click);(purchase)")], "user_id", "us", ["typ"], 86_400_000_000).select(F.col("key").alias("user_id"), "query", "begin_us", "end_us")


# the click that a purchase is matched with is the latest one before it, within a day
add("live_batch", _live, """SELECT user_id, '(click);(purchase)' AS query, c AS begin_us, us AS end_us FROM (
  SELECT user_id, event_type, epoch_us(ts) AS us, max(CASE WHEN event_type = 'click' THEN epoch_us(ts) END) OVER (PARTITION BY user_id ORDER BY ts ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS c FROM events)
WHERE event_type = 'purchase' AND us - c <= 86400000000""")


def _sql_functions(s: SparkSession, d: str) -> DataFrame:
    """The scalar functions on a mixed query, a type and a pattern for each status and priority of the orders."""
    from evq.functions.sqlapi import register

    register(s)
    kinds = table(s, d, "orders").selectExpr("o_orderstatus AS s", "left(o_orderpriority, 1) AS p").where("s is not null and p is not null").distinct()
    rows = kinds.selectExpr("explode(array(concat('(x0,_);(x0,', p, ')'), concat('(', s, ',_);(_,', p, ')'), concat('(x', p, ',_);(x', p, ',_)'))) AS query").distinct()
    return rows.selectExpr("query", "evq_kind(query) AS kind", "evq_canonical(query) AS canonical", "evq_stricter(query, '(_,1)') AS stricter")


add("sql_functions", _sql_functions, """WITH o AS (SELECT DISTINCT o_orderstatus AS s, left(o_orderpriority, 1) AS p FROM orders WHERE o_orderstatus IS NOT NULL AND o_orderpriority IS NOT NULL)
SELECT DISTINCT '(x0,_);(x0,' || p || ')' AS query, 'mixed' AS kind, '(x0,_);(x0,' || p || ')' AS canonical, p = '1' AS stricter FROM o
UNION ALL SELECT DISTINCT '(' || s || ',_);(_,' || p || ')', 'type', '(' || s || ',_);(_,' || p || ')', p = '1' FROM o
UNION ALL SELECT DISTINCT '(x' || p || ',_);(x' || p || ',_)', 'pattern', '(x0,_);(x0,_)', false FROM o""")


def _discover_table(s: SparkSession, d: str) -> DataFrame:
    """Many small databases at once: the conversations of each length are one."""
    from evq.functions.sqlapi import register

    register(s)
    db = _stored("conv")(s, d)
    sized = db.df.join(db.df.groupBy("stream_id").agg(F.count("*").alias("n")), "stream_id")
    sized.select(F.col("n").cast("string").alias("db_id"), "stream_id", "pos", F.array("role").alias("event")).createOrReplaceTempView("evq_databases")
    return s.sql("SELECT * FROM evq_discover(TABLE(evq_databases) PARTITION BY db_id)")


add("sql_discover", _discover_table)


def _children(s: SparkSession, d: str) -> DataFrame:
    """Children of a query over the orders: their statuses and priorities are the alphabet."""
    from evq.functions.sqlapi import register

    register(s)
    table(s, d, "orders").selectExpr("o_orderstatus AS status", "left(o_orderpriority, 1) AS prio").distinct().createOrReplaceTempView("evq_order_kinds")
    return s.sql("""SELECT c.query FROM (SELECT array(array(), sort_array(collect_set(status)), sort_array(collect_set(prio))) AS alphabet FROM evq_order_kinds),
        LATERAL evq_children('(x0,_,_);(_,_,1);(x0,F,_)', alphabet, 9) AS c""")


add("sql_children", _children, """WITH s AS (SELECT DISTINCT o_orderstatus AS v FROM orders WHERE o_orderstatus IS NOT NULL), p AS (SELECT DISTINCT left(o_orderpriority, 1) AS v FROM orders WHERE o_orderpriority IS NOT NULL),
tails(t) AS (VALUES ('F,x1);(_,_,x1)'), ('F,_);(x1,_,_);(x1,_,_)'), ('F,_);(_,x1,_);(_,x1,_)'), ('F,_);(_,_,x1);(_,_,x1)')
  UNION ALL SELECT 'F,' || v || ')' FROM p UNION ALL SELECT 'F,_);(_,' || v || ',_)' FROM s UNION ALL SELECT 'F,_);(_,_,' || v || ')' FROM p)
SELECT '(x0,_,_);(_,_,1);(x0,' || t AS query FROM tails""")


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All descriptive queries, of any length, of the conversations of four turns or more; shorter ones are no part of the workload."""
    return discover.run(_stored("conv")(spark, sf_dir), "bfs_split_joint")
