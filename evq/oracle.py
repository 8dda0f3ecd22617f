"""DuckDB SQL with the same rows as registered queries: databases, properties, matches and bounded discovery."""

from __future__ import annotations

from collections.abc import Sequence

_EVENTS = """ev AS (
  SELECT row_number() OVER (ORDER BY ts, event_id) AS seq, event_type AS typ, json_extract_string(props, '$.k') AS vol,
         CAST(CAST(floor(value) AS BIGINT) AS VARCHAR) AS px, CAST(CAST(floor(value / 50) AS BIGINT) AS VARCHAR) AS band FROM events)"""
_JOBS = """ev AS (
  SELECT row_number() OVER (ORDER BY l_shipdate, l_orderkey, l_linenumber, l_partkey, l_suppkey) AS seq, CAST(o_custkey AS VARCHAR) AS job,
         CAST(s_nationkey AS VARCHAR) AS machine, l_returnflag AS status, left(o_orderpriority, 1) AS prio
  FROM lineitem JOIN orders ON o_orderkey = l_orderkey JOIN supplier ON s_suppkey = l_suppkey)"""
_ANCHORS = {
    "f1": "SELECT seq FROM ev WHERE typ = 'purchase' AND seq < (SELECT max(seq) FROM ev WHERE typ = 'purchase')",
    "f2": "SELECT a.seq FROM ev a WHERE typ = 'view' AND EXISTS (SELECT 1 FROM ev b WHERE b.typ = 'click' AND b.seq > a.seq AND b.seq < (SELECT max(seq) FROM ev WHERE typ = 'purchase'))",
    "f3": "SELECT seq FROM (SELECT seq, row_number() OVER (PARTITION BY vol ORDER BY seq DESC) AS k FROM ev WHERE vol IS NOT NULL) WHERE k > 3",
    "g1": "SELECT seq FROM (SELECT seq, status, lead(status) OVER w AS s2, lead(status, 2) OVER w AS s3 FROM ev WINDOW w AS (PARTITION BY machine, job ORDER BY seq)) WHERE status = 'R' AND s2 = 'A' AND s3 = 'R'",
    "g2": "SELECT seq FROM (SELECT seq, row_number() OVER (PARTITION BY machine ORDER BY seq DESC) AS k FROM ev WHERE status = 'A') WHERE k > 3",
    "g3": """SELECT p.seq FROM (SELECT *, lead(status) OVER w AS s2, lead(seq) OVER w AS until FROM ev WINDOW w AS (PARTITION BY machine, job ORDER BY seq)) p
             WHERE p.status = 'N' AND p.s2 = 'R' AND EXISTS (SELECT 1 FROM ev o WHERE o.machine = p.machine AND o.job <> p.job AND o.status = 'A' AND o.seq > p.seq AND o.seq < p.until)""",
}


def _before(name: str, lookback: int, most: int, source: str, attributes: Sequence[str]) -> str:
    return f"""{source}, chosen AS (SELECT DISTINCT seq AS s FROM ({_ANCHORS[name]}) WHERE seq > {lookback} ORDER BY s LIMIT {most}),
db AS (SELECT s AS stream_id, seq - s + {lookback + 1} AS pos, {', '.join(attributes)} FROM chosen JOIN ev ON seq BETWEEN s - {lookback} AND s - 1)"""


def _keyed(source: str, key: str, order: str, attributes: dict[str, str], min_len: int = 1) -> str:
    listed = ", ".join(f"CAST({e} AS VARCHAR) AS {a}" for a, e in attributes.items())
    return f"""numbered AS (SELECT {key} AS stream_id, row_number() OVER (PARTITION BY {key} ORDER BY {order}) AS pos, count(*) OVER (PARTITION BY {key}) AS n, {listed} FROM {source} WHERE {key} IS NOT NULL),
db AS (SELECT stream_id, pos, {', '.join(attributes)} FROM numbered WHERE n >= {min_len})"""


_SESSIONS = """(SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS session FROM (
  SELECT *, CASE WHEN epoch_us(ts) - lag(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY ts, event_id) > 12 * 3600000000 THEN 1 ELSE 0 END AS fresh FROM events))"""
_CLICK = {"typ": "event_type", "vol": "json_extract_string(props, '$.k')"}

#: By database: the CTEs that end in db (stream_id, pos, attributes), and the attributes.
DATABASES: dict[str, tuple[str, list[str]]] = {
    **{f: (_before(f, 12, {"f3": 250}.get(f, 1000), _EVENTS, ["typ", "vol", "band"]), ["typ", "vol", "band"]) for f in ("f1", "f2", "f3")},
    "f1_px": (_before("f1", 12, 1000, _EVENTS, ["typ", "vol", "px"]), ["typ", "vol", "px"]),
    "f3_25": (_before("f3", 25, 250, _EVENTS, ["typ", "vol", "band"]), ["typ", "vol", "band"]),
    **{g: (_before(g, 7, 1000, _JOBS, ["job", "machine", "status", "prio"]), ["job", "machine", "status", "prio"]) for g in ("g1", "g2", "g3")},
    "conv": (_keyed("conversations", "conv_id", "turn", {"role": "role"}, 4), ["role"]),
    "turns": (_keyed("conversations", "conv_id", "turn", {"role": "role", "asks": "CASE WHEN contains(text, '?') THEN 'yes' ELSE 'no' END", "size": "CASE WHEN length(text) >= 100 THEN 'long' ELSE 'short' END"}, 4), ["role", "asks", "size"]),
    "customers": (_keyed("orders", "o_custkey", "o_orderdate, o_orderkey", {"status": "o_orderstatus", "prio": "left(o_orderpriority, 1)"}, 5), ["status", "prio"]),
    "orders": (_keyed("lineitem", "l_orderkey", "l_linenumber, l_partkey, l_suppkey", {"flag": "l_returnflag", "linestatus": "l_linestatus"}, 4), ["flag", "linestatus"]),
    "docs": (_keyed("(SELECT doc_id, lang, source, quality, toxic FROM documents LEFT JOIN labels USING (doc_id))", "source", "doc_id", {"lang": "lang", "quality": "quality", "toxic": "toxic"}), ["lang", "quality", "toxic"]),
    "hosts": (_keyed("pages", "regexp_extract(url, '^[a-z]+://([^/]+)', 1)", "page_id", {
        "segment": "nullif(regexp_extract(url, '^[a-z]+://[^/]+/([^/?#]*)', 1), '')", "depth": "len(string_split(regexp_extract(url, '^[a-z]+://[^/]+(.*)$', 1), '/'))"}, 2), ["segment", "depth"]),
    "tokens": (_keyed(r"(SELECT item_id, unnest(string_split_regex(text, '\s+')) AS word, generate_subscripts(string_split_regex(text, '\s+'), 1) AS i FROM benchmark)", "item_id", "i", {"word": "word", "length": "length(word)"}), ["word", "length"]),
    "vectors": (_keyed("embeddings", "CAST(floor(vec_id / 10) AS BIGINT)", "vec_id", {"label": "label", "signs": " || ".join(f"CASE WHEN embedding[{k}] >= 0 THEN '+' ELSE '-' END" for k in (1, 2, 3))}, 10), ["label", "signs"]),
    "users": (_keyed("events", "user_id || '@' || CAST(floor(epoch_us(ts) / (7 * 86400000000)) AS BIGINT)", "ts, event_id", _CLICK, 2), ["typ", "vol"]),
    "sessions": (_keyed(_SESSIONS, "user_id || '@' || CAST(session AS BIGINT)", "ts, event_id", _CLICK, 2), ["typ", "vol"]),
}


def streams(name: str) -> str:
    ctes, attributes = DATABASES[name]
    return f"WITH {ctes} SELECT stream_id, CAST(pos AS BIGINT) AS pos, {', '.join(attributes)} FROM db"


def _cells(attributes: Sequence[str], db: str = "db") -> str:
    return "cells AS (" + " UNION ALL ".join(f"SELECT stream_id, pos, '{a}' AS attr, {a} AS value FROM {db} WHERE {a} IS NOT NULL" for a in attributes) + ")"


_ALPHABET = "alpha AS (SELECT attr, value, count(*) AS cells FROM cells GROUP BY attr, value HAVING count(DISTINCT stream_id) = (SELECT count(DISTINCT stream_id) FROM db))"


def alphabet(name: str) -> str:
    ctes, attributes = DATABASES[name]
    return f"WITH {ctes}, {_cells(attributes)}, {_ALPHABET} SELECT attr, value, cells FROM alpha"


def properties_of(ctes: str, attributes: Sequence[str], db: str = "db") -> str:
    return f"""WITH {ctes}, {_cells(attributes, db)}, {_ALPHABET.replace('FROM db', f'FROM {db}')},
counted AS (SELECT stream_id, attr, value, count(*) AS c FROM cells GROUP BY ALL),
by_stream AS (SELECT stream_id, sum(CASE WHEN cells IS NOT NULL THEN c ELSE 0 END) AS s, sum(CASE WHEN c > 1 THEN c ELSE 0 END) AS r FROM counted LEFT JOIN alpha USING (attr, value) GROUP BY stream_id),
sizes AS (SELECT stream_id, count(*) AS n FROM {db} GROUP BY stream_id)
SELECT count(*) AS n_streams, min(n) AS min_len, CAST({len(attributes)} AS BIGINT) AS n_attrs, (SELECT count(*) FROM alpha) AS n_supported,
       CAST(max(coalesce(s, 0)) AS BIGINT) AS rho_s, CAST(min(coalesce(r, 0)) AS BIGINT) AS rho_r FROM sizes LEFT JOIN by_stream USING (stream_id)"""


def properties(name: str) -> str:
    return properties_of(*DATABASES[name])


def choice(name: str) -> str:
    return f"""WITH p AS ({properties(name)}) SELECT *,
  CASE WHEN n_attrs >= 10 AND n_supported < 20 THEN 'dfs' ELSE 'bfs_split' END || '_' ||
  CASE WHEN rho_s >= 10 THEN 'joint' WHEN rho_s <= 5 THEN 'per_attr' WHEN rho_r >= 10 THEN 'per_attr' ELSE 'joint' END AS variant FROM p"""


def compacted(name: str) -> str:
    ctes, attributes = DATABASES[name]
    kept = ", ".join(f"CASE WHEN count(*) OVER (PARTITION BY stream_id, {a}) > 1 OR {a} IN (SELECT value FROM alpha WHERE attr = '{a}') THEN {a} END AS {a}" for a in attributes)
    return f"WITH {ctes}, {_cells(attributes)}, {_ALPHABET}, small AS (SELECT stream_id, pos, {kept} FROM db) SELECT stream_id, CAST(pos AS BIGINT) AS pos, {', '.join(attributes)} FROM small WHERE coalesce({', '.join(attributes)}) IS NOT NULL"


#: By database and query: the same condition written by hand, independent of the library's own SQL.
BY_HAND: dict[str, dict[str, str]] = {
    "conv": {
        "(user)": "SELECT stream_id FROM db WHERE role = 'user'",
        "(user);(assistant)": "SELECT stream_id FROM db GROUP BY stream_id HAVING min(pos) FILTER (role = 'user') < max(pos) FILTER (role = 'assistant')",
        "(assistant);(user);(assistant)": "SELECT u.stream_id FROM db u WHERE u.role = 'user' AND EXISTS (FROM db a WHERE a.stream_id = u.stream_id AND a.role = 'assistant' AND a.pos < u.pos) AND EXISTS (FROM db a WHERE a.stream_id = u.stream_id AND a.role = 'assistant' AND a.pos > u.pos)",
        "(x0);(x0)": "SELECT stream_id FROM db WHERE role IS NOT NULL GROUP BY stream_id, role HAVING count(*) > 1",
        "(x0);(x1);(x0);(x1)": "SELECT a.stream_id FROM db a JOIN db b ON a.stream_id = b.stream_id AND a.pos < b.pos JOIN db c ON b.stream_id = c.stream_id AND b.pos < c.pos AND c.role = a.role JOIN db d ON c.stream_id = d.stream_id AND c.pos < d.pos AND d.role = b.role",
        "(user);(x0);(x0)": "SELECT r.stream_id FROM db r JOIN (SELECT stream_id, min(pos) AS p FROM db WHERE role = 'user' GROUP BY 1) u USING (stream_id) WHERE r.pos > u.p AND r.role IS NOT NULL GROUP BY r.stream_id, r.role HAVING count(*) > 1"},
    "f1": {
        "(purchase,_,_)": "SELECT stream_id FROM db WHERE typ = 'purchase'",
        "(x0,_,_);(x0,_,_)": "SELECT stream_id FROM db WHERE typ IS NOT NULL GROUP BY stream_id, typ HAVING count(*) > 1",
        "(click,x0,_);(_,x0,_)": "SELECT stream_id FROM db WHERE vol IS NOT NULL GROUP BY stream_id, vol HAVING min(pos) FILTER (typ = 'click') < max(pos)",
        "(x0,_,x1);(x0,_,x1)": "SELECT stream_id FROM db WHERE typ IS NOT NULL AND band IS NOT NULL GROUP BY stream_id, typ, band HAVING count(*) > 1",
        "(view,_,_);(x0,_,_);(x0,_,_);(click,_,_)": "SELECT m.stream_id FROM db m JOIN (SELECT stream_id, min(pos) FILTER (typ = 'view') AS low, max(pos) FILTER (typ = 'click') AS high FROM db GROUP BY 1) e USING (stream_id) WHERE m.pos > low AND m.pos < high AND m.typ IS NOT NULL GROUP BY m.stream_id, m.typ HAVING count(*) > 1"},
    "g1": {
        "(_,x0,_,_);(_,x0,_,_)": "SELECT stream_id FROM db WHERE machine IS NOT NULL GROUP BY stream_id, machine HAVING count(*) > 1",
        "(x0,_,R,_);(x0,_,A,_)": "SELECT stream_id FROM db WHERE job IS NOT NULL GROUP BY stream_id, job HAVING min(pos) FILTER (status = 'R') < max(pos) FILTER (status = 'A')",
        "(_,_,N,1)": "SELECT stream_id FROM db WHERE status = 'N' AND prio = '1'",
        "(_,_,x0,x1);(_,_,x0,x1)": "SELECT stream_id FROM db WHERE status IS NOT NULL AND prio IS NOT NULL GROUP BY stream_id, status, prio HAVING count(*) > 1"},
    "docs": {
        "(en,1,_)": "SELECT stream_id FROM db WHERE lang = 'en' AND quality = '1'",
        "(x0,_,0);(x0,_,0)": "SELECT stream_id FROM db WHERE lang IS NOT NULL AND toxic = '0' GROUP BY stream_id, lang HAVING count(*) > 1",
        "(_,x0,_);(_,x0,_);(fr,_,_)": "SELECT f.stream_id FROM db f JOIN db q ON q.stream_id = f.stream_id AND q.pos < f.pos WHERE f.lang = 'fr' AND q.quality IS NOT NULL GROUP BY f.stream_id, f.pos, q.quality HAVING count(*) > 1"},
}
#: Every match of (user);(x0);(x0), and the earliest ends of (user);(assistant), likewise by hand.
USER_THEN_SAME = f"""WITH {DATABASES['conv'][0]} SELECT u.stream_id, u.pos AS p0, first.pos AS p1, again.pos AS p2 FROM (SELECT * FROM db WHERE role = 'user') u
JOIN db first ON first.stream_id = u.stream_id AND u.pos < first.pos JOIN db again ON again.stream_id = u.stream_id AND first.pos < again.pos AND again.role = first.role"""
ENDS_OF_ANSWERS = f"""WITH {DATABASES['conv'][0]}, asked AS (SELECT stream_id, min(pos) AS p FROM db WHERE role = 'user' GROUP BY stream_id)
SELECT '(user);(assistant)' AS query, stream_id, CAST(min(pos) AS BIGINT) AS end_pos FROM db JOIN asked USING (stream_id) WHERE role = 'assistant' AND pos > p GROUP BY stream_id"""


def supports(name: str, queries: Sequence[str]) -> str:
    literal = lambda v: "'" + v.replace("'", "''") + "'"
    parts = [f"SELECT {literal(t)} AS query, count(DISTINCT stream_id) AS support FROM ({BY_HAND[name][t]})" for t in queries]
    return f"WITH {DATABASES[name][0]} SELECT query, support, support = (SELECT count(DISTINCT stream_id) FROM db) AS supported FROM ({' UNION ALL '.join(parts)})"


def _quoted(v: str) -> str:
    return f"CASE WHEN regexp_matches({v}, '[,;()_'']|^x[0-9]+$') THEN '''' || replace({v}, '''', '''''') || '''' ELSE {v} END"


def two_terms_of(ctes: str, attributes: Sequence[str], emit: str = "descriptive", keep: str = "true") -> str:
    """Supported or strictest queries of one term or two. Each attribute of a pair of events is open, constant on either side or both, or one variable.

    ``keep``: a condition on l0, r0, ... that restricts the language (of the candidates as well as of what is stricter).
    """
    n = range(len(attributes))
    options = [f"""CROSS JOIN LATERAL (SELECT unnest(list_filter([{{'l': '_', 'r': '_'}},
      CASE WHEN x.k{i} THEN {{'l': x.q{i}, 'r': '_'}} END, CASE WHEN y.k{i} THEN {{'l': '_', 'r': y.q{i}}} END,
      CASE WHEN x.k{i} AND y.k{i} THEN {{'l': x.q{i}, 'r': y.q{i}}} END, CASE WHEN x.{a} = y.{a} THEN {{'l': ' v', 'r': ' v'}} END], lambda e: e IS NOT NULL)) AS o{i}) AS u{i}""" for i, a in enumerate(attributes)]
    single = [f"CROSS JOIN LATERAL (SELECT unnest(list_filter(['_', CASE WHEN x.k{i} THEN x.q{i} END], lambda e: e IS NOT NULL)) AS o{i}) AS u{i}" for i in n]
    filled = lambda s: "(" + " OR ".join(f"{s}{i} <> '_'" for i in n) + ")"
    columns = ", ".join(f"l{i}, r{i}" for i in n)
    number = lambda i: " + ".join(["0", *(f"(l{k} = ' v')::INT" for k in range(i))])
    shown = lambda s, i: f"CASE WHEN {s}{i} = ' v' THEN 'x' || ({number(i)}) ELSE {s}{i} END"
    text = lambda s: "'(' || " + " || ',' || ".join(shown(s, i) for i in n) + " || ')'"
    # q implies p: two terms by two, one term by either of two, or one by one
    pair = " AND ".join(f"(p.l{i} = '_' AND p.r{i} = '_' OR p.l{i} = q.l{i} AND p.r{i} = q.r{i} OR p.l{i} = q.l{i} AND p.r{i} = '_' AND p.l{i} <> ' v' OR p.l{i} = '_' AND p.r{i} = q.r{i} AND p.r{i} <> ' v' OR p.l{i} = ' v' AND q.l{i} = q.r{i} AND q.l{i} <> '_')" for i in n)
    inside = lambda s: " AND ".join(f"(p.l{i} = '_' OR p.l{i} = q.{s}{i})" for i in n)
    different = " OR ".join(f"p.l{i} IS DISTINCT FROM q.l{i} OR p.r{i} IS DISTINCT FROM q.r{i}" for i in n)
    kinds = " OR ".join(f"l{i} = ' v'" for i in n)
    constants = " OR ".join(f"l{i} NOT IN ('_', ' v') OR coalesce(r{i} NOT IN ('_', ' v'), false)" for i in n)
    marked = ", ".join(f"{_quoted(a)} AS q{i}, {a} IN (SELECT value FROM alpha WHERE attr = '{a}') AS k{i}" for i, a in enumerate(attributes))
    strict = "" if emit == "supported" else f"""WHERE NOT EXISTS (SELECT 1 FROM supported q WHERE ({different}) AND
      CASE WHEN p.r0 IS NOT NULL THEN q.r0 IS NOT NULL AND {pair} WHEN q.r0 IS NOT NULL THEN ({inside('l')}) OR ({inside('r')}) ELSE {inside('l')} END)"""
    return f"""WITH {ctes}, {_cells(attributes)}, {_ALPHABET}, m AS (SELECT *, {marked} FROM db),
two AS (SELECT DISTINCT x.stream_id, {', '.join(f'o{i}.l AS l{i}, o{i}.r AS r{i}' for i in n)} FROM m x JOIN m y ON x.stream_id = y.stream_id AND y.pos > x.pos {' '.join(options)}),
one AS (SELECT DISTINCT x.stream_id, {', '.join(f'o{i} AS l{i}, CAST(NULL AS VARCHAR) AS r{i}' for i in n)} FROM m x {' '.join(single)}),
supported AS (SELECT {columns} FROM (SELECT * FROM two WHERE {filled('l')} AND {filled('r')} UNION ALL SELECT * FROM one WHERE {filled('l')}) WHERE {keep} GROUP BY ALL HAVING count(*) = (SELECT count(DISTINCT stream_id) FROM db)),
answer AS (SELECT p.* FROM supported p {strict})
SELECT {text('l')} || coalesce(';' || {text('r')}, '') AS query, CASE WHEN ({kinds}) AND ({constants}) THEN 'mixed' WHEN {kinds} THEN 'pattern' ELSE 'type' END AS kind,
  CAST(CASE WHEN r0 IS NULL THEN 1 ELSE 2 END AS INT) AS n_terms, (SELECT count(DISTINCT stream_id) FROM db) AS support, true AS complete, true AS bounded FROM answer"""


def two_terms(name: str, emit: str = "descriptive", language: str = "all") -> str:
    ctes, attributes = DATABASES[name]
    n = range(len(attributes))
    constant = lambda s: "(" + " OR ".join(f"{s}{i} NOT IN ('_', ' v')" for i in n) + ")"
    keep = {"all": "true", "lossy": f"{constant('l')} AND (r0 IS NULL OR {constant('r')})",
            "types": " AND ".join(f"l{i} <> ' v'" for i in n), "patterns": " AND ".join(f"l{i} IN ('_', ' v') AND coalesce(r{i} IN ('_', ' v'), true)" for i in n)}[language]
    return two_terms_of(ctes, attributes, emit, keep)


def quality(name: str) -> str:
    found, truth = two_terms(name, language="lossy"), two_terms(name)
    return f"""WITH f AS ({found}), t AS ({truth}) SELECT (SELECT count(*) FROM t) AS descriptive, (SELECT count(*) FROM f WHERE query IN (SELECT query FROM t)) AS found,
  (SELECT count(*) FROM f WHERE query NOT IN (SELECT query FROM t)) AS not_descriptive"""


def codes(name: str) -> str:
    ctes, attributes = DATABASES[name]
    return f"""{ctes}, {_cells(attributes)}, codes AS (SELECT attr, value, row_number() OVER (PARTITION BY attr ORDER BY n DESC, value) - 1 AS code FROM (SELECT attr, value, count(*) AS n FROM cells GROUP BY ALL))"""


def coded(name: str) -> str:
    each = ", ".join(f"CAST((SELECT code FROM codes WHERE attr = '{a}' AND value = {a}) AS VARCHAR) AS {a}" for a in DATABASES[name][1])
    return f"WITH {codes(name)} SELECT stream_id, CAST(pos AS BIGINT) AS pos, {each} FROM db"


def effect(before: tuple[str, list[str]], after: tuple[str, list[str]]) -> str:
    """Properties and number of answers of two databases."""
    parts = [f"SELECT '{v}' AS version, *, (SELECT count(*) FROM ({two_terms_of(*d)})) AS answers FROM ({properties_of(*d)})" for v, d in (("before", before), ("after", after))]
    return " UNION ALL ".join(parts)


def changed(name: str, attribute: str, expression: str, extra: str = "") -> tuple[str, list[str]]:
    """CTEs of a database with one attribute replaced; ``extra`` CTEs may come before."""
    ctes, attributes = DATABASES[name]
    ctes = ctes.replace("db AS (", "raw AS (", 1) if ctes.count("db AS (") == 1 else ctes
    columns = ", ".join(f"{expression} AS {a}" if a == attribute else a for a in attributes)
    return f"{ctes}{', ' + extra if extra else ''}, db AS (SELECT stream_id, pos, {columns} FROM raw)", attributes


def with_attributes(name: str, n: int) -> tuple[str, list[str]]:
    """CTEs of a database with so many attributes, its own in turn."""
    ctes, own = DATABASES[name]
    names = [f"a{k}" for k in range(n)]
    return f"{ctes.replace('db AS (', 'raw AS (', 1)}, db AS (SELECT stream_id, pos, {', '.join(f'{own[k % len(own)]} AS {a}' for k, a in enumerate(names))} FROM raw)", names


def with_common(lookback: int, m: int) -> tuple[str, list[str]]:
    """CTEs of the prices before purchases, and before all streams but the first the first m prices of that one."""
    return f"""{_before('f1', lookback, 1000, _EVENTS, ['px']).replace('db AS (', 'raw AS (', 1)}, one AS (SELECT * FROM raw WHERE stream_id = (SELECT min(stream_id) FROM raw) AND pos <= {m}),
db AS (SELECT * FROM raw UNION ALL SELECT o.stream_id, e.pos - {m}, e.px FROM (SELECT DISTINCT stream_id FROM raw) o, one e WHERE o.stream_id <> e.stream_id)""", ["px"]


def excluded(name: str, attribute: str, m: int) -> tuple[str, list[str]]:
    top = f"top AS (SELECT {attribute} AS v FROM raw WHERE {attribute} IS NOT NULL GROUP BY 1 ORDER BY count(*) DESC, v LIMIT {m})"
    return changed(name, attribute, f"CASE WHEN {attribute} NOT IN (SELECT v FROM top) THEN {attribute} END" if m else attribute, top)


def bins_by_width(name: str, attribute: str, bins: int) -> tuple[str, list[str]]:
    ends = f"ends AS (SELECT min(CAST({attribute} AS DOUBLE)) AS low, max(CAST({attribute} AS DOUBLE)) AS high FROM raw)"
    number = f"(CAST({attribute} AS DOUBLE) - (SELECT low FROM ends)) / ((SELECT high FROM ends) - (SELECT low FROM ends)) * {bins}"
    return changed(name, attribute, f"CAST(CAST(least(floor({number}), {bins - 1}) AS BIGINT) AS VARCHAR)", ends)


def bins_by_count(name: str, attribute: str, bins: int) -> tuple[str, list[str]]:
    """A cut is the value at a rank, the number of a bin how many cuts are not above the value."""
    ranked = f"ranked AS (SELECT CAST({attribute} AS DOUBLE) AS v, row_number() OVER (ORDER BY CAST({attribute} AS DOUBLE)) AS place, count(*) OVER () AS total FROM raw WHERE {attribute} IS NOT NULL)"
    cuts = f"cuts AS (SELECT DISTINCT v FROM ranked JOIN range(1, {bins}) AS k(k) ON place = greatest(1, ceil(k / {bins}::DOUBLE * total)))"
    number = f"CASE WHEN {attribute} IS NOT NULL THEN CAST((SELECT count(*) FROM cuts WHERE v <= CAST({attribute} AS DOUBLE)) AS VARCHAR) END"
    return changed(name, attribute, number, f"{ranked}, {cuts}")
