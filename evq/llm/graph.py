"""Connected components of a link table, by alternating star contraction."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from evq.llm.shared import looked_up, remove, written, written_at


def _towards_least(links: DataFrame, strict: bool) -> DataFrame:
    """Each node's neighbours get a link to the least node around it: the larger ones (strict) or the smaller ones.

    A node with a large share of all links gets its least node by broadcast, so its links stay where they are.
    """
    if strict:
        near = links.unionByName(links.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = written(near.groupBy("a").agg(F.least(F.min("b"), F.first("a")).alias("low"), F.count("*").alias("n")), "least")
        return looked_up(near.where("b > a"), least, ["a"], "n").select(F.col("b").alias("a"), F.col("low").alias("b"))
    near = links.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b"))
    least = written(near.groupBy("a").agg(F.min("b").alias("low"), F.count("*").alias("n")), "least")
    return (looked_up(near, least, ["a"], "n").select(F.col("b").alias("a"), F.col("low").alias("b"))
            .unionByName(least.select("a", F.col("low").alias("b"))))


def components(links: DataFrame) -> DataFrame:
    """(node, root): every node of ``links`` (a, b: long) with the least node of its component.

    Each round's links are a table in the shared folder; the driver sees two numbers a round. Empty links: no rows.
    """
    spark = links.sparkSession
    now, path = written_at(links.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct(), "links")
    seen = None
    while True:
        mark = tuple(now.agg(F.count("*"), F.sum(F.xxhash64("a", "b") % F.lit(1 << 40))).first())
        if mark == seen or not mark[0]:
            break
        seen = mark
        step = _towards_least(written(_towards_least(now, strict=True), "large_star"), strict=False).where("a <> b").distinct()
        (now, fresh), old = written_at(step, "links"), path
        remove(spark, old)
        path = fresh
    return now.select(F.col("a").alias("node"), F.col("b").alias("root")).unionByName(
        now.select(F.col("b").alias("node"), F.col("b").alias("root")).distinct())
