"""The experiments, as tables: comparison with the baselines, scalability, sensitivity, selection, and both abstractions.

Seconds are means of ``repeats`` searches (five, as published, unless told otherwise) with nothing remembered between them; the database is
prepared once. Databases that fit (counted first) are searched in the driver, as on the one machine of the published runs;
scalability takes whatever strategy the size asks for.
"""

from __future__ import annotations

import statistics
from collections.abc import Iterable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from evq.operators import abstract, metrics, profile
from evq.plans import baseline, discover
from evq.plans.search import Engine
from evq.sources import synth
from evq.sources.streams import StreamDB
from evq.sources.workloads import DATABASES, job_streams, trade_streams

NAMES = ("f1", "f2", "f3", "g1", "g2", "g3")
REPEATS = 5
_RUN = "database string, variant string, seconds double, stddev double, candidates long, bindings long, answers long, longest long, supported long, complete boolean, bounded boolean"
#: Sizes of each scenario: small ones for loose bounds, and the whole published ranges.
SMALL = {"e1": (1, 3, 6), "e2": (1, 6, 11), "e3": (9, 15, 21), "e4": (2, 4, 6)}
WHOLE = {"e1": (1, 6, 21, 41, 61, 81, 101), "e2": (1, 11, 31, 51, 71, 91), "e3": (9, 24, 84, 144, 204, 294), "e4": (2, 3, 5, 7, 9, 11, 13)}


def _runs(db: StreamDB, name: str, variants: Iterable[str] = tuple(discover.VARIANTS), merge: str = "stepwise", repeats: int = REPEATS, **options) -> list[tuple]:
    rows, engine = [], Engine(db, **options)
    for v in variants:
        strategy, construction, attributes = (discover.VARIANTS | discover.ABLATIONS)[v]
        runs = [discover.discover(db, "up", strategy, construction, attributes, merge=merge, engine=engine.again()) for _ in range(repeats)]
        d, seconds = runs[0], [r.seconds for r in runs]
        answer = d.queries()
        rows.append((name, v, statistics.fmean(seconds), statistics.stdev(seconds) if repeats > 1 else 0.0, d.counters["candidates"], d.counters["bindings"], len(answer), max(map(len, answer), default=0), d.counters["supported"], d.complete, d.bounded))
    return rows


def state_of_the_art(spark: SparkSession, sf_dir: str, max_terms: int = 2, names: Iterable[str] = NAMES, repeats: int = REPEATS) -> DataFrame:
    """Each variant, the extended miner and the lossy one (run once) on a and a + 1 events.

    Candidates, seconds, the quality of the answer, and beside the extended miner: how many times fewer candidates and seconds, as powers of ten;
    ratio: seconds of the lossy miner to this one's.
    """
    rows = []
    for name in names:
        for extra in (0, 1):
            label = f"{name}{'ab'[extra]}"
            db = (trade_streams(spark, sf_dir, name, 12 + extra) if name[0] == "f" else job_streams(spark, sf_dir, name, 7 + extra)).stored()
            truth = discover.discover(db, max_terms=max_terms, parallel="driver").queries()
            mine = [(r[1], r[2], r[3], r[4], r[6], r[6], 0, r[9]) for r in _runs(db, label, repeats=repeats, max_terms=max_terms, parallel="driver")]
            for mode in ("extended", "lossy"):
                engine, out = Engine(db, max_terms, "driver", remember=False), []
                t = metrics.timed(lambda db=db, mode=mode, engine=engine, out=out: out.append(baseline.prior(db, mode, engine=engine.again())), 1)  # some hundred times the others' work
                found, engine, complete = out[0]
                q = metrics.quality(found, truth)
                mine.append((f"prior_{mode}", t["mean"], t["stddev"], engine.tested, q["descriptive"], q["found"], q["not_descriptive"], complete))
            (_, slow, _, tested, *_), (_, lossy, *_) = mine[-2:]
            rows += [(label, *r, metrics.speedup(max(1, tested), max(1, r[3]))["orders"], metrics.speedup(slow, r[1])["orders"], lossy / r[1]) for r in mine]
    return spark.createDataFrame(rows, "database string, variant string, seconds double, stddev double, candidates long, descriptive long, found long, not_descriptive long, complete boolean, fewer_candidates double, fewer_seconds double, ratio double")


def scalability(spark: SparkSession, streams: Iterable[int] = (2, 100, 1000, 10_000, 90_000), lengths: Iterable[int] = (20, 100, 900, 9000), max_terms: int = 3, repeats: int = 1) -> DataFrame:
    """Generated databases of growing numbers of streams (20 events each), and of growing length (two streams); of the published sizes."""
    rows = []
    for d, n in [*((d, 20) for d in streams), *((2, n) for n in lengths)]:
        rows += [(d, n, *r[1:]) for r in _runs(synth.scaling(spark, d, n).stored(), "", repeats=repeats, max_terms=max_terms)]
    return spark.createDataFrame(rows, "n_streams long, length long, " + _RUN.split(", ", 1)[1])


def sensitivity(spark: SparkSession, sizes: dict[str, Iterable[int]] | None = None, max_terms: int = 3, var_bound: str = "length", merge: str = "product", repeats: int = 1) -> DataFrame:
    """Work of each variant as one property grows; by default with the loose bound on variables and merging by pairs, on small sizes."""
    rows = []
    for scenario, grown in (sizes or SMALL).items():
        for k in grown:
            db = synth.SCENARIOS[scenario][0](spark, k).stored()
            rows += [(scenario, k, *r[1:]) for r in _runs(db, "", repeats=repeats, max_terms=2 if scenario == "e2" else max_terms, parallel="driver", var_bound=var_bound, merge=merge)]
    return spark.createDataFrame(rows, "scenario string, size long, " + _RUN.split(", ", 1)[1])


def _with_properties(db: StreamDB, name: str, max_terms: int, repeats: int) -> list[tuple]:
    p = profile.properties(db).first()
    chosen = profile.choose(p.n_attrs, p.n_supported, p.rho_s, p.rho_r)[0]
    return [(*r, p.rho_r, p.rho_s, p.n_attrs, p.n_supported, r[1] == chosen) for r in _runs(db, name, repeats=repeats, max_terms=max_terms, parallel="driver")]


_SELECTION = _RUN + ", rho_r long, rho_s long, n_attrs long, n_supported long, chosen boolean"


def selection(spark: SparkSession, sf_dir: str, names: Iterable[str] = NAMES, max_terms: int = 2, repeats: int = REPEATS) -> DataFrame:
    """Properties, work of the variants, and the one that is chosen."""
    rows = [r for name in names for r in _with_properties(DATABASES[name](spark, sf_dir).stored(), name, max_terms, repeats)]
    return spark.createDataFrame(rows, _SELECTION)


def relation(selected: DataFrame) -> DataFrame:
    """(variant, property, measure, correlation, rank_correlation) over the databases of ``selection``: how work goes with each property."""
    rows = selected.collect()  # one a database and variant
    out = []
    for variant in sorted({r.variant for r in rows}):
        mine = [r for r in rows if r.variant == variant]
        for prop in ("rho_r", "rho_s", "n_attrs", "n_supported"):
            for measure in ("seconds", "candidates"):
                x, y = [float(r[prop]) for r in mine], [float(r[measure]) for r in mine]
                same = len(set(x)) < 2 or len(set(y)) < 2
                out.append((variant, prop, measure, None if same else statistics.correlation(x, y), None if same else metrics.rank_correlation(x, y)))
    return selected.sparkSession.createDataFrame(out, "variant string, property string, measure string, correlation double, rank_correlation double")


def altered(spark: SparkSession, sf_dir: str, names: Iterable[str] = ("g1", "g2", "g3"), max_terms: int = 2, repeats: int = REPEATS) -> DataFrame:
    """Real databases whose properties are raised one by one: work of each variant before and after."""
    rows = []
    for name in names:
        db = DATABASES[name](spark, sf_dir).stored()
        common = synth.inject_common(db, 2)
        for change, other in (("none", db), ("supported values", common), ("attributes", synth.repeat_attributes(db, 2)), ("supported cells", synth.copy_within(common, 2)), ("repeats", synth.duplicate_event(db, 2))):
            rows += [(change, *r) for r in _with_properties(other.stored(), name, max_terms, repeats)]
    return spark.createDataFrame(rows, "change string, " + _SELECTION)


def effect(before: StreamDB, after: StreamDB, **options) -> DataFrame:
    """Properties and number of answers of a database and of its abstraction, a row each."""
    parts = []
    for version, db in (("before", before), ("after", after)):
        answers = discover.run(db, "dfs_joint", **options).agg(F.count("*").alias("answers"))
        parts.append(profile.properties(db).crossJoin(answers).select(F.lit(version).alias("version"), "*"))  # one row and one
    return parts[0].unionByName(parts[1])


def exclusion(spark: SparkSession, sf_dir: str, max_terms: int = 2, repeats: int = REPEATS) -> DataFrame:
    """Levels E1 to E4: none to three of the most frequent values of the smallest domain left out; work relative to E1."""
    rows = []
    for name, attribute in (("f3_25", "typ"), ("g1", "status")):
        db = DATABASES[name](spark, sf_dir).stored()
        levels = [_runs(abstract.exclude_top(db, attribute, k).stored(), name, repeats=repeats, max_terms=max_terms, parallel="driver") for k in range(4)]
        for variant in zip(*levels, strict=True):
            shares = zip(metrics.relative([float(r[4]) for r in variant]), metrics.relative([r[2] for r in variant]), strict=True)
            rows += [(f"E{k + 1}", *r, *share) for k, (r, share) in enumerate(zip(variant, shares, strict=True))]
    return spark.createDataFrame(rows, "level string, " + _RUN + ", relative double, relative_seconds double")


def clustering(spark: SparkSession, sf_dir: str, max_terms: int = 2, repeats: int = REPEATS) -> DataFrame:
    """Levels C1 to C3: price as it is, in 100 and in 50 bins of equal width; priority in five, three and two groups."""
    groups = [{}, {"1": "high", "2": "high", "3": "mid", "4": "low", "5": "low"}, {"1": "high", "2": "high", "3": "high", "4": "low", "5": "low"}]
    trades, jobs = DATABASES["f1_px"](spark, sf_dir).stored(), DATABASES["g1"](spark, sf_dir).stored()
    rows = []
    for k, bins in enumerate((None, 100, 50)):
        for name, db in (("f1_px", abstract.bin_width(trades, "px", bins).stored() if bins else trades), ("g1", abstract.map_values(jobs, "prio", groups[k]).stored())):
            rows += [(f"C{k + 1}", *r) for r in _runs(db, name, repeats=repeats, max_terms=max_terms, parallel="driver")]
    return spark.createDataFrame(rows, "level string, " + _RUN)
