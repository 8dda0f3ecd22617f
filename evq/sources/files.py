"""Stream databases and query sets in files."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from evq import query as Q
from evq.query import Query
from evq.sources.streams import StreamDB, checked

FORMATS = ("parquet", "json", "csv", "orc")


def save(db: StreamDB, path: str, format: str = "parquet") -> None:  # noqa: A002
    out = db.df.write.format(format)
    (out.option("header", True) if format == "csv" else out).save(path)


def load(spark: SparkSession, path: str, attributes: Sequence[str], format: str = "parquet", key: str = "string") -> StreamDB:  # noqa: A002
    """The schema is given, never inferred."""
    schema = f"stream_id {key}, pos int" + "".join(f", `{a}` string" for a in attributes)
    reader = spark.read.format(format).schema(schema)
    return checked((reader.option("header", True) if format == "csv" else reader).load(path), attributes)


def save_answer(answer: DataFrame, path: str, run_id: str) -> None:
    """An answer as a partition of a Parquet table of runs; writing a run again replaces it."""
    answer.withColumn("run_id", F.lit(run_id)).write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("run_id").parquet(path)


def load_queries(spark: SparkSession, path: str, run_id: str | None = None) -> list[Query]:
    df = spark.read.parquet(path)
    return [Q.parse(r["query"]) for r in (df if run_id is None else df.where(F.col("run_id") == run_id)).select("query").distinct().orderBy("query").collect()]
