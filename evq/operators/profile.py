"""Properties of a stream database and the choice of a discovery variant by them."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from evq.sources.streams import StreamDB, alphabet, cells


def properties(db: StreamDB) -> DataFrame:
    """One row: n_streams, min_len, n_attrs, n_supported, rho_s, rho_r.

    rho_s: most cells with supported values in a stream; rho_r: fewest cells whose value recurs in their stream and attribute.
    """
    lengths = db.df.groupBy("stream_id").agg(F.count("*").alias("n"))
    supported = alphabet(db)
    counted = cells(db).groupBy("stream_id", "attr", "value").agg(F.count("*").alias("c"))
    marked = counted.join(supported.select("attr", "value", F.lit(1).alias("s")), ["attr", "value"], "left")
    by_stream = marked.groupBy("stream_id").agg(F.sum(F.when(F.col("s") == 1, F.col("c")).otherwise(0)).alias("s"), F.sum(F.when(F.col("c") > 1, F.col("c")).otherwise(0)).alias("r"))
    whole = lengths.join(by_stream, "stream_id", "left").agg(
        F.count("*").alias("n_streams"), F.min("n").alias("min_len"), F.max(F.coalesce("s", F.lit(0))).alias("rho_s"), F.min(F.coalesce("r", F.lit(0))).alias("rho_r"))
    return whole.crossJoin(supported.agg(F.count("*").alias("n_supported"))).select(
        "n_streams", F.col("min_len").cast("long").alias("min_len"), F.lit(len(db.attributes)).cast("long").alias("n_attrs"), "n_supported", F.col("rho_s").cast("long").alias("rho_s"), F.col("rho_r").cast("long").alias("rho_r"))


@dataclass(frozen=True)
class Thresholds:
    """Bounds of the votes. rho_s from the published runtimes on real data; the others from where synthetic trends part."""

    many_attributes: int = 10
    many_supported: int = 20
    joint_from_rho_s: int = 10
    apart_to_rho_s: int = 5
    many_repeats: int = 10


def choose(n_attrs: int, n_supported: int, rho_s: int, rho_r: int, limits: Thresholds = Thresholds()) -> tuple[str, list[str], list[str]]:
    """(variant, all four from best to worst, reasons)."""
    reasons = []
    if n_attrs >= limits.many_attributes and n_supported < limits.many_supported:
        construction = "dfs"
        reasons.append(f"{n_attrs} attributes make merging types and patterns dear")
    elif n_supported >= limits.many_supported:
        construction = "bfs_split"
        reasons.append(f"{n_supported} supported values would extend every pattern")
    else:
        construction = "bfs_split"
        reasons.append("neither attributes nor supported values are many; split construction was faster more often")
    if rho_s >= limits.joint_from_rho_s:
        attributes = "joint"
        reasons.append(f"{rho_s} cells of supported values make merging attributes dear")
    elif rho_s <= limits.apart_to_rho_s:
        attributes = "per_attr"
        reasons.append(f"only {rho_s} cells of supported values; patterns are found attribute by attribute")
    else:
        attributes = "per_attr" if rho_r >= limits.many_repeats else "joint"
        reasons.append(f"{rho_s} cells of supported values don't decide; {rho_r} repeated cells do")
    other_c, other_a = "dfs" if construction == "bfs_split" else "bfs_split", "joint" if attributes == "per_attr" else "per_attr"
    ranked = [f"{c}_{a}" for a in (attributes, other_a) for c in (construction, other_c)]
    return ranked[0], ranked, reasons


def choice(db: StreamDB) -> DataFrame:
    """One row: the properties, the variant chosen, and why. The rules as columns, so that many databases can be rated in one plan."""
    limits = Thresholds()
    p = properties(db)
    split = F.when((F.col("n_attrs") >= limits.many_attributes) & (F.col("n_supported") < limits.many_supported), "dfs").otherwise("bfs_split")
    apart = F.when(F.col("rho_s") >= limits.joint_from_rho_s, "joint").when(F.col("rho_s") <= limits.apart_to_rho_s, "per_attr").when(F.col("rho_r") >= limits.many_repeats, "per_attr").otherwise("joint")
    return p.withColumn("variant", F.concat_ws("_", split, apart))
