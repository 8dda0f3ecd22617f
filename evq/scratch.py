"""Intermediate tables in the folder that the cluster names in spark.checkpoint.dir."""

from __future__ import annotations

import atexit
import os
import re
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def folder(spark: SparkSession) -> str:
    """The shared folder; where none is set on one machine (tests), a temporary one of our own. A cluster must name it."""
    known = spark.conf.get("spark.checkpoint.dir", None)
    if not known:
        held = spark.sparkContext._jsc.sc().getCheckpointDir()
        known = held.get() if held.isDefined() else None
    if not known and not re.fullmatch(r"local(\[[^]]*\])?", spark.sparkContext.master):
        raise ValueError("spark.checkpoint.dir is unset: intermediate tables need a folder that all executors share")
    if not known:
        known = tempfile.mkdtemp(prefix="evq-checkpoint-")
        spark.sparkContext.setCheckpointDir(known)
    return known.rstrip("/")


def _remove(spark: SparkSession, path: str) -> None:
    try:
        where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
        where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)
    except Exception:  # noqa: BLE001  the session has ended before us
        pass


def stored(df: DataFrame, name: str) -> DataFrame:
    """``df`` as a Parquet table there: its plan is cut, and a lost executor loses nothing of it."""
    spark = df.sparkSession
    path = f"{folder(spark)}/evq-{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    atexit.register(_remove, spark, path)
    return spark.read.schema(df.schema).parquet(path)


def importable(spark: SparkSession) -> None:
    """Lets Python workers import this package from where the driver has it."""
    root = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
    known = spark.sparkContext.environment.get("PYTHONPATH", "")
    if root not in known.split(os.pathsep):
        spark.sparkContext.environment["PYTHONPATH"] = os.pathsep.join(filter(None, [root, known]))
