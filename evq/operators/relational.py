"""Joins and summaries that stream databases are made of and looked at with."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from evq.sources.streams import StreamDB, cells


def as_of(left: DataFrame, right: DataFrame, key: str, order: str, values: Sequence[str]) -> DataFrame:
    """``left`` with the values of the last row of ``right`` at or before it, by key: one window over the union of both."""
    both = left.withColumn("evq_side", F.lit(1)).unionByName(right.select(key, order, *values).withColumn("evq_side", F.lit(0)), allowMissingColumns=True)
    before = Window.partitionBy(key).orderBy(order, "evq_side").rowsBetween(Window.unboundedPreceding, 0)
    last = F.last(F.when(F.col("evq_side") == 0, F.struct(*values)), ignorenulls=True).over(before)
    filled = both.withColumn("evq_last", last).where("evq_side = 1")
    return filled.select(*left.columns, *(F.col(f"evq_last.{v}").alias(v) for v in values))


def within_before(left: DataFrame, right: DataFrame, key: str, order: str, reach: int) -> DataFrame:
    """Pairs of rows of one key, right at most ``reach`` before left and not after: an equi-join on buckets of the reach."""
    bucket = F.floor(F.col(order) / F.lit(reach))
    ask = left.withColumn("evq_bucket", F.explode(F.array(bucket, bucket - 1)))
    have = right.select(F.col(key).alias("evq_key"), F.col(order).alias("evq_order"), bucket.alias("evq_home"))
    on = (F.col(key) == F.col("evq_key")) & (F.col("evq_bucket") == F.col("evq_home")) & F.col("evq_order").between(F.col(order) - reach, F.col(order))
    return ask.join(have, on).drop("evq_bucket", "evq_key", "evq_home").withColumnRenamed("evq_order", f"{order}_before")


def profile_rollup(db: StreamDB) -> DataFrame:
    """(attr, value, cells, streams) for each value, each attribute (value null) and all (both null)."""
    return cells(db).rollup("attr", "value").agg(F.count("*").alias("cells"), F.count_distinct("stream_id").alias("streams"))


def top_per_attribute(db: StreamDB, k: int) -> DataFrame:
    """(attr, place, value, cells): the k most frequent values of each attribute, ties by value."""
    counted = cells(db).groupBy("attr", "value").agg(F.count("*").alias("cells"))
    place = F.row_number().over(Window.partitionBy("attr").orderBy(F.desc("cells"), "value"))
    return counted.withColumn("place", place.cast("long")).where(F.col("place") <= k).select("attr", "place", "value", "cells")


def counts_wide(db: StreamDB, attribute: str, values: Sequence[str]) -> DataFrame:
    """(stream_id, a column for each of the values): how many events of the stream have it."""
    wide = db.df.groupBy("stream_id").pivot(attribute, list(values)).agg(F.count(F.lit(1)))
    return wide.na.fill(0, subset=list(values))


def cells_long(db: StreamDB) -> DataFrame:
    """(stream_id, pos, attr, value) of all cells, those that are not set too."""
    return db.df.unpivot(["stream_id", "pos"], list(db.attributes), "attr", "value")


def answers_compared(a: DataFrame, b: DataFrame) -> DataFrame:
    """One row: queries in both answers, only in the first, only in the second."""
    x, y = a.select("query").distinct(), b.select("query").distinct()
    one = lambda df, name: df.agg(F.count("*").alias(name))
    return one(x.intersect(y), "both").crossJoin(one(x.exceptAll(y), "only_first")).crossJoin(one(y.exceptAll(x), "only_second"))
