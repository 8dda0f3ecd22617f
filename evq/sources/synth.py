"""Generated stream databases with given properties, and alterations of real ones."""

from __future__ import annotations

import random

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from evq.sources.streams import StreamDB, from_literals


def base(n_streams: int, length: int, n_attrs: int) -> list[list[list[str]]]:
    """Streams without any value in common or repeated: they support no query."""
    return [[[f"s{i}e{k}a{j}" for j in range(n_attrs)] for k in range(length)] for i in range(n_streams)]


def _spread(stream: list[list[str]], attribute: int, values: list[str], rng: random.Random) -> None:
    """The values at random events of the stream, in random order."""
    free = [k for k, e in enumerate(stream) if e[attribute].startswith("s")]
    for k, v in zip(rng.sample(free, len(values)), values, strict=True):
        stream[k][attribute] = v


def _db(spark: SparkSession, streams: list[list[list[str]]], n_attrs: int) -> StreamDB:
    return from_literals(spark, streams, [f"a{j}" for j in range(n_attrs)])


def scaling(spark: SparkSession, d: int, length: int) -> StreamDB:
    """Three attributes, two supported values, five cells with them in each stream, all repeated. Made on the executors."""
    n = 3
    cell = lambda j: F.concat(F.lit("s"), F.col("stream_id"), F.lit("e"), F.col("pos"), F.lit(f"a{j}"))
    rows = spark.range(1, d + 1).select(F.col("id").alias("stream_id"), F.explode(F.sequence(F.lit(1), F.lit(length))).alias("pos"))
    # the places of the five cells: a rotation that differs from stream to stream
    turn = F.pmod(F.xxhash64("stream_id"), F.lit(length))
    at = F.pmod(F.col("pos") + turn, F.lit(length))
    a0 = F.when(at.isin(0, length // 3, 2 * length // 3), "g0").otherwise(cell(0))
    a1 = F.when(at.isin(1, length // 2), "g1").otherwise(cell(1))
    return StreamDB(rows.select("stream_id", "pos", a0.alias("a0"), a1.alias("a1"), cell(2).alias("a2")), tuple(f"a{j}" for j in range(n)))


def vary_attributes(spark: SparkSession, n: int, seed: int = 1) -> StreamDB:
    """Two streams of 20 events, n attributes, two supported values, five cells with them, all repeated."""
    rng, streams = random.Random(seed), base(2, 20, n)
    for s in streams:
        _spread(s, 0, ["g0"] * 3, rng)
        _spread(s, min(1, n - 1), ["g1"] * 2, rng)
    return _db(spark, streams, n)


def vary_alphabet(spark: SparkSession, g: int, seed: int = 1) -> StreamDB:
    """Two streams of 102 events, one attribute, g supported values, each once."""
    rng, streams = random.Random(seed), base(2, 102, 1)
    for s in streams:
        _spread(s, 0, [f"g{k}" for k in range(g)], rng)
    return _db(spark, streams, 1)


def vary_supported(spark: SparkSession, r: int, seed: int = 1) -> StreamDB:
    """Two streams, three attributes, three supported values; r cells with them in the second, which grows, six in the first."""
    rng = random.Random(seed)
    first, second = base(1, 20, 3)[0], [[v.replace("s0", "s1", 1) for v in e] for e in base(1, max(20, -(-r // 3)), 3)[0]]
    for j in range(3):
        _spread(first, j, [f"g{j}"] * 2, rng)
        _spread(second, j, [f"g{j}"] * (r // 3 + (j < r % 3)), rng)
    return _db(spark, [first, second], 3)


def vary_repeats(spark: SparkSession, r: int, seed: int = 1) -> StreamDB:
    """Two streams of 20 events, three attributes, nothing supported, r cells repeated in each."""
    rng, streams = random.Random(seed), base(2, 20, 3)
    for i, s in enumerate(streams):
        groups = [2] * (r // 2 - 1) + [2 + r % 2] if r >= 2 else []
        for k, size in enumerate(groups):
            _spread(s, k % 3, [f"r{i}x{k}"] * size, rng)
    return _db(spark, streams, 3)


SCENARIOS = {
    "e1": (vary_attributes, lambda n: {"n_streams": 2, "min_len": 20, "n_attrs": n, "n_supported": 2, "rho_s": 5, "rho_r": 5}),
    "e2": (vary_alphabet, lambda g: {"n_streams": 2, "min_len": 102, "n_attrs": 1, "n_supported": g, "rho_s": g, "rho_r": 0}),
    "e3": (vary_supported, lambda r: {"n_streams": 2, "min_len": 20, "n_attrs": 3, "n_supported": 3, "rho_s": r, "rho_r": 6}),
    "e4": (vary_repeats, lambda r: {"n_streams": 2, "min_len": 20, "n_attrs": 3, "n_supported": 0, "rho_s": 0, "rho_r": r}),
}


# --- alterations of real databases ----------------------------------------------------------------------------------

def inject_common(db: StreamDB, m: int) -> StreamDB:
    """The first m events of the stream with the least id are put before every other stream: more supported values."""
    first = db.df.agg(F.min("stream_id")).first()[0]
    events = db.df.where((F.col("stream_id") == F.lit(first)) & (F.col("pos") <= m)).select(F.col("pos").alias("p"), *db.attributes)
    others = db.df.select("stream_id").distinct().where(F.col("stream_id") != F.lit(first))
    put = others.crossJoin(F.broadcast(events)).select("stream_id", (F.col("p") - m).cast("int").alias("pos"), *db.attributes)
    return db.with_df(_renumbered(db.df.unionByName(put)))


def repeat_attributes(db: StreamDB, times: int) -> StreamDB:
    """Every attribute so many times."""
    names = [f"{a}_{k}" if k else a for k in range(times) for a in db.attributes]
    return StreamDB(db.df.select("stream_id", "pos", *(F.col(a).alias(f"{a}_{k}" if k else a) for k in range(times) for a in db.attributes)), tuple(names))


def with_attributes(db: StreamDB, n: int) -> StreamDB:
    """So many attributes, a0 and on: the database's own in turn."""
    names = tuple(f"a{k}" for k in range(n))
    return StreamDB(db.df.select("stream_id", "pos", *(F.col(db.attributes[k % len(db.attributes)]).alias(a) for k, a in enumerate(names))), names)


def copy_within(db: StreamDB, m: int, every: int = 2) -> StreamDB:
    """In each so many-th stream, its first m events once more at its end: more cells with supported values."""
    ends = Window.partitionBy("stream_id")
    tail = db.df.withColumn("last", F.max("pos").over(ends)).where((F.col("pos") <= m) & (F.pmod(F.xxhash64("stream_id"), F.lit(every)) == 0)).withColumn("pos", F.col("last") + F.col("pos")).select("stream_id", "pos", *db.attributes)
    return db.with_df(_renumbered(db.df.unionByName(tail)))


def duplicate_event(db: StreamDB, times: int = 1) -> StreamDB:
    """Each stream's first event so many times more at its end: more repeated cells."""
    ends = Window.partitionBy("stream_id")
    again = db.df.withColumn("last", F.max("pos").over(ends)).where("pos = 1").withColumn("k", F.explode(F.sequence(F.lit(1), F.lit(times)))).withColumn("pos", F.col("last") + F.col("k")).select("stream_id", F.col("pos").cast("int").alias("pos"), *db.attributes)
    return db.with_df(_renumbered(db.df.unionByName(again)))


def _renumbered(df: DataFrame) -> DataFrame:
    return df.withColumn("pos", F.row_number().over(Window.partitionBy("stream_id").orderBy("pos")))
