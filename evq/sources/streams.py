"""Stream databases: long tables (stream_id, pos, attributes as strings), one row an event."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from evq.scratch import stored


@dataclass(frozen=True)
class StreamDB:
    """``df`` has stream_id, pos (unique in a stream, ascending in time) and a string column for each attribute; null: not set."""

    df: DataFrame
    attributes: tuple[str, ...]

    @property
    def spark(self) -> SparkSession:
        return self.df.sparkSession

    def stored(self, name: str = "streams") -> StreamDB:
        return StreamDB(stored(self.df, name), self.attributes)

    def with_df(self, df: DataFrame) -> StreamDB:
        return StreamDB(df, self.attributes)


def checked(df: DataFrame, attributes: Sequence[str]) -> StreamDB:
    """The columns of the model, attributes as strings; arrays, maps and structs have to be flattened by the caller."""
    for a in attributes:
        kind = df.schema[a].dataType
        if isinstance(kind, T.ArrayType | T.MapType | T.StructType):
            how = "posexplode" if isinstance(kind, T.ArrayType) else "map_entries" if isinstance(kind, T.MapType) else "its fields"
            raise TypeError(f"{a} is a {kind.simpleString()}; flatten it by {how}")
    return StreamDB(df.select("stream_id", F.col("pos").cast("int").alias("pos"), *(F.col(a).cast("string").alias(a) for a in attributes)), tuple(attributes))


def from_keyed(df: DataFrame, key: str | Column, order_by: Sequence[str | Column], attributes: dict[str, str | Column], min_len: int = 1, max_len: int | None = None, last_n: int | None = None) -> StreamDB:
    """A stream for each key: its rows in the total order of ``order_by`` (name enough columns), as one window over the key."""
    key = F.col(key) if isinstance(key, str) else key
    order = [F.col(c) if isinstance(c, str) else c for c in order_by]
    plain = df.select(key.alias("stream_id"), *(c.alias(f"o{i}") for i, c in enumerate(order)), *((F.col(c) if isinstance(c, str) else c).cast("string").alias(a) for a, c in attributes.items())).where("stream_id is not null")
    by = Window.partitionBy("stream_id")
    out = plain.withColumn("pos", F.row_number().over(by.orderBy(*(f"o{i}" for i in range(len(order)))))).withColumn("n", F.count("*").over(by))
    out = out.where(F.col("n") >= min_len)
    if max_len is not None:
        out = out.where(F.col("n") <= max_len)
    if last_n is not None:
        out = out.where(F.col("pos") > F.col("n") - last_n).withColumn("pos", F.col("pos") - F.greatest(F.col("n") - last_n, F.lit(0)))
    return checked(out, list(attributes))


def sequenced(df: DataFrame, order_by: Sequence[str], name: str = "seq") -> DataFrame:
    """Rows numbered from 1 in the global order of ``order_by``: ranges are sorted apart, and only their sizes meet."""
    ranges = stored(df.repartitionByRange(*order_by).sortWithinPartitions(*order_by).withColumn("evq_part", F.spark_partition_id()), "ranges")
    local = ranges.withColumn("evq_at", F.row_number().over(Window.partitionBy("evq_part").orderBy(*order_by)))
    sizes = {r["evq_part"]: r["n"] for r in ranges.groupBy("evq_part").agg(F.count("*").alias("n")).collect()}  # a row a partition
    before, offsets = 0, []
    for part in sorted(sizes):
        offsets.append((part, before))
        before += sizes[part]
    starts = df.sparkSession.createDataFrame(offsets, "evq_part int, evq_start long")
    return local.join(F.broadcast(starts), "evq_part").withColumn(name, F.col("evq_start") + F.col("evq_at")).drop("evq_part", "evq_at", "evq_start")


def before_anchors(events: DataFrame, anchors: DataFrame, lookback: int, attributes: Sequence[str], most: int | None = 1000) -> StreamDB:
    """The ``lookback`` events before each anchor (seq); anchors with fewer are left out, the first ``most`` by seq stay.

    An equi-join on the sequence number: each anchor names the numbers it wants.
    """
    chosen = anchors.select("seq").distinct().where(F.col("seq") > lookback)
    if most is not None:
        chosen = chosen.orderBy("seq").limit(most)
    wanted = chosen.select(F.col("seq").alias("stream_id"), F.posexplode(F.sequence(F.col("seq") - lookback, F.col("seq") - 1)).alias("i", "seq"))
    return checked(wanted.join(events.select("seq", *attributes), "seq").withColumn("pos", F.col("i") + 1), list(attributes))


def sequence_anchors(events: DataFrame, steps: Sequence[Column]) -> DataFrame:
    """Events at which a match of the steps in order can begin: those of the first step before the last feasible second one."""
    limit = None
    for step in reversed(steps[1:]):
        feasible = events.where(step) if limit is None else events.where(step & (F.col("seq") < limit))
        limit = feasible.agg(F.max("seq")).first()[0]
        if limit is None:
            return events.where(F.lit(False)).select("seq")
    return events.where(steps[0] if limit is None else steps[0] & (F.col("seq") < limit)).select("seq")


def from_literals(spark: SparkSession, streams: Sequence[Sequence[Sequence[str | None]]], attributes: Sequence[str]) -> StreamDB:
    rows = [(i, k, *e) for i, s in enumerate(streams, 1) for k, e in enumerate(s, 1)]
    schema = "stream_id long, pos int" + "".join(f", `{a}` string" for a in attributes)
    return StreamDB(spark.createDataFrame(rows, schema), tuple(attributes))


def pack(db: StreamDB) -> DataFrame:
    """(stream_id, events: array of structs in the order of pos)."""
    return db.df.groupBy("stream_id").agg(F.sort_array(F.collect_list(F.struct("pos", *db.attributes))).alias("events"))


def unpack(packed: DataFrame, attributes: Sequence[str]) -> StreamDB:
    return StreamDB(packed.select("stream_id", F.inline("events")).select("stream_id", "pos", *attributes), tuple(attributes))


def from_arrays(packed: DataFrame, attributes: Sequence[str]) -> StreamDB:
    """From (stream_id, events: array of structs); positions are places in the array."""
    out = packed.select("stream_id", F.posexplode("events").alias("i", "e")).select("stream_id", (F.col("i") + 1).alias("pos"), *(F.col(f"e.{a}").alias(a) for a in attributes))
    return checked(out, list(attributes))


def cells(db: StreamDB) -> DataFrame:
    """(stream_id, pos, attr, value) of every cell that is set."""
    each = F.explode(F.array(*(F.struct(F.lit(a).alias("attr"), F.col(a).alias("value")) for a in db.attributes))).alias("c")
    return db.df.select("stream_id", "pos", each).select("stream_id", "pos", "c.attr", "c.value").where("value is not null")


def alphabet(db: StreamDB) -> DataFrame:
    """(attr, value, cells): values that occur in every stream. A value must be in the shortest stream, so only its values are counted."""
    sizes = db.df.groupBy("stream_id").agg(F.count("*").alias("n"))
    first = sizes.agg(F.min(F.struct("n", "stream_id")).alias("m"), F.count("*").alias("d")).first()
    if not first["d"]:
        return db.spark.createDataFrame([], "attr string, value string, cells long")
    every = cells(db)
    pilot = every.where(F.col("stream_id") == first["m"]["stream_id"]).select("attr", "value").distinct()
    per_stream = every.join(pilot, ["attr", "value"], "left_semi").groupBy("stream_id", "attr", "value").agg(F.count("*").alias("cells"))
    return per_stream.groupBy("attr", "value").agg(F.count("*").alias("d"), F.sum("cells").alias("cells")).where(F.col("d") == first["d"]).select("attr", "value", "cells")


def encode(db: StreamDB) -> tuple[StreamDB, DataFrame]:
    """Values as (texts of) numbers, from 0 for the most frequent one of an attribute (ties by value), and (attr, value, code).

    Numbers come from ranges that are sorted apart; no attribute's values meet in one task.
    """
    counted = cells(db).groupBy("attr", "value").agg((-F.count("*")).alias("evq_n"))
    ranked = stored(sequenced(counted, ["attr", "evq_n", "value"], "evq_seq"), "codes")
    first = ranked.groupBy("attr").agg(F.min("evq_seq").alias("evq_first"))  # a row for each attribute
    codes = ranked.join(F.broadcast(first), "attr").select("attr", "value", (F.col("evq_seq") - F.col("evq_first")).cast("long").alias("code"))
    return db.with_df(_translated(db, codes, "value", "code")), codes


def decode(coded: StreamDB, codes: DataFrame) -> StreamDB:
    """The values that ``encode`` has made numbers."""
    return coded.with_df(_translated(coded, codes, "code", "value"))


def _translated(db: StreamDB, codes: DataFrame, old: str, new: str) -> DataFrame:
    out = db.df
    for a in db.attributes:
        mine = codes.where(F.col("attr") == a).select(F.col(old).cast("string").alias("evq_old"), F.col(new).cast("string").alias("evq_new"))
        out = out.join(mine, F.col(a) == F.col("evq_old"), "left").withColumn(a, F.col("evq_new")).drop("evq_old", "evq_new")
    return out.select("stream_id", "pos", *db.attributes)


def compacted(db: StreamDB, supported: dict[str, list[str]] | None = None) -> StreamDB:
    """Without the cells that no supported query can use (neither supported nor repeated in their stream) and the events left without one; positions stay.

    One shuffle by stream serves the counts of all attributes, and whatever is grouped by stream afterwards.
    """
    if supported is None:
        supported = {a: [] for a in db.attributes}
        for r in alphabet(db).collect():  # no longer than the shortest stream
            supported[r["attr"]].append(r["value"])
    wide = db.df.repartition("stream_id")
    for a in db.attributes:
        again = F.count("*").over(Window.partitionBy("stream_id", a)) > 1
        wide = wide.withColumn("evq_again", again).withColumn(a, F.when(F.col("evq_again") | F.col(a).isin(supported[a]), F.col(a)) if supported[a] else F.when(F.col("evq_again"), F.col(a)))
    return db.with_df(wide.drop("evq_again").where(F.coalesce(*db.attributes).isNotNull()))
