"""Abstractions of a stream database, and advice on which to use."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from evq.sources.streams import StreamDB, cells


def keep_events(db: StreamDB, condition: Column) -> StreamDB:
    """Only events that meet the condition, positions renumbered."""
    pos = F.row_number().over(Window.partitionBy("stream_id").orderBy("pos"))
    return db.with_df(db.df.where(condition).withColumn("pos", pos))


def drop(db: StreamDB, attribute: str) -> StreamDB:
    rest = tuple(a for a in db.attributes if a != attribute)
    return StreamDB(db.df.select("stream_id", "pos", *rest), rest)


def top_values(db: StreamDB, attribute: str, m: int) -> DataFrame:
    """(value): the m most frequent values; ties by value."""
    return db.df.where(F.col(attribute).isNotNull()).groupBy(F.col(attribute).alias("value")).agg(F.count("*").alias("n")).orderBy(F.desc("n"), "value").limit(m).select("value")


def exclude_top(db: StreamDB, attribute: str, m: int) -> StreamDB:
    """The m most frequent values of an attribute count as not set (as making each of them unique does)."""
    top = F.broadcast(top_values(db, attribute, m).withColumnRenamed("value", "evq_top"))
    out = db.df.join(top, F.col(attribute) == F.col("evq_top"), "left").withColumn(attribute, F.when(F.col("evq_top").isNull(), F.col(attribute))).drop("evq_top")
    return db.with_df(out.select("stream_id", "pos", *db.attributes))


def map_values(db: StreamDB, attribute: str, mapping: dict[str, str]) -> StreamDB:
    """Values by a map; others stay."""
    column = F.col(attribute)
    for value, to in mapping.items():
        column = F.when(F.col(attribute) == value, F.lit(to)).otherwise(column)
    return db.with_df(db.df.withColumn(attribute, column))


def ranges(db: StreamDB, attribute: str, cuts: Sequence[float], names: Sequence[str] | None = None) -> StreamDB:
    """Numbers to the names (numbers from 0) of the ranges between ascending cuts; a cut belongs to the range above."""
    names = list(names or map(str, range(len(cuts) + 1)))
    column = F.when(F.col(attribute).isNotNull(), F.lit(names[-1]))
    number = F.col(attribute).cast("double")
    for cut, name in reversed(list(zip(cuts, names[:-1], strict=True))):
        column = F.when(number < cut, F.lit(name)).otherwise(column)
    return db.with_df(db.df.withColumn(attribute, column))


def bin_width(db: StreamDB, attribute: str, bins: int) -> StreamDB:
    """Numbers to equally wide bins between the least and the greatest value."""
    number = F.col(attribute).cast("double")
    low, high = db.df.agg(F.min(number), F.max(number)).first()
    if low is None or high == low:
        return db.with_df(db.df.withColumn(attribute, F.when(number.isNotNull(), F.lit("0"))))
    column = F.least(F.floor((number - low) / (high - low) * bins), F.lit(bins - 1)).cast("long").cast("string")
    return db.with_df(db.df.withColumn(attribute, column))


def bin_count(db: StreamDB, attribute: str, bins: int) -> StreamDB:
    """Numbers to bins of about equally many events: cuts at exact quantiles of the distinct-value counts."""
    number = F.col(attribute).cast("double")
    cuts = db.df.agg(F.percentile_approx(number, [k / bins for k in range(1, bins)], 100_000).alias("c")).first()["c"] or []
    return ranges(db, attribute, sorted(set(cuts)))


def domains(db: StreamDB) -> DataFrame:
    """(attr, n_values): the size of each attribute's domain as it occurs."""
    names = db.spark.createDataFrame([(a,) for a in db.attributes], "attr string")
    found = cells(db).groupBy("attr").agg(F.count_distinct("value").alias("n_values"))
    return names.join(found, "attr", "left").select("attr", F.coalesce("n_values", F.lit(0)).alias("n_values"))


def advice(db: StreamDB) -> DataFrame:
    """(goal, attr, action): what to coarsen for more answers and what to leave out for less time; ties by name."""
    d = domains(db)
    least, most = d.agg(F.min(F.struct("n_values", "attr")).alias("m")), d.agg(F.min(F.struct((-F.col("n_values")).alias("n_values"), "attr")).alias("m"))
    relief = least.select(F.lit("less time").alias("goal"), F.col("m.attr").alias("attr"), F.lit("remove, or exclude frequent values").alias("action"))
    enrich = most.select(F.lit("more answers").alias("goal"), F.col("m.attr").alias("attr"), F.lit("filter, generalise or discretise").alias("action"))
    return relief.unionByName(enrich)
