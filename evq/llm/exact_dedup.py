"""Exact deduplication by a persistent digest index.

The index is a table bucketed and sorted by digest, partitioned by the batch that brought a text: one row for each text seen so
far. A new batch is reduced to one row a digest (map-side first), freed by a sort-merge anti-join of the digests that other
batches brought (no shuffle of the index), and written as its partition. Only digests, lengths and ids move; a text is
read once, where it lies.

A batch has a label. Adding it again writes the same partition once more, so a job that died after or while it wrote can be
repeated: the partition appears whole or not at all, and what other batches brought meanwhile is not its own. Which rows
stay is decided by what the index holds. ``compact`` rewrites all partitions as one, a file a bucket; a label that
has been compacted is known, and adding it again leaves the index as it is.

Texts are equal when they are identical without white space (space and tab to carriage return). The row with the most
code points stays, then the smallest doc_id (null last), then the first in the order of file and place, so that of repeated rows
one stays; of texts that an earlier batch brought none stays. Null counts as empty; empty texts are one group. An empty batch
gives no rows and leaves the index as it is. Other columns may have any names.
"""

from __future__ import annotations

import atexit
import uuid
from collections.abc import Iterable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from evq.llm.shared import free_name, looked_up, numbered, written

WHITE_SPACE = r"[\x20\x09-\x0D]+"
#: The partition of compacted batches.
COMPACTED = "compacted"
#: Code points from which a text goes into the first of the two batches of ``in_two_batches``.
LONG_TEXT = 1000


def digests(docs: DataFrame) -> DataFrame:
    """(row, doc_id, points, digest): what deduplication needs of each row."""
    text = F.coalesce(F.col("text"), F.lit(""))
    return numbered(docs.select("doc_id", "text")).select(
        F.col("evq_row").alias("row"), "doc_id", F.length(text).alias("points"),
        F.unhex(F.sha2(F.regexp_replace(text, WHITE_SPACE, ""), 256)).alias("digest"))


class DigestIndex:
    """A digest index in the session's warehouse (or at ``path``), kept between batches and sessions."""

    def __init__(self, spark: SparkSession, name: str, buckets: int | None = None, path: str | None = None):
        self.spark, self.name, self.path = spark, name, path
        self.buckets = buckets or int(spark.conf.get("spark.sql.shuffle.partitions"))

    def attach(self) -> None:
        """Makes the index, or one that an earlier session wrote at ``path``, known to this session."""
        if not self.spark.catalog.tableExists(self.name):
            self.spark.sql(
                f"CREATE TABLE {self.name} (digest BINARY, keep_row STRUCT<f: BIGINT, i: BIGINT>, keep_id BIGINT, group_size BIGINT, label STRING, part STRING) USING parquet "
                f"OPTIONS ('partitionOverwriteMode'='dynamic') PARTITIONED BY (part) CLUSTERED BY (digest) SORTED BY (digest) INTO {self.buckets} BUCKETS" + (f" LOCATION '{self.path}'" if self.path else ""))
            if self.path:
                where = self.spark.sparkContext._jvm.org.apache.hadoop.fs.Path(self.path)
                where.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).mkdirs(where)
                self.spark.sql(f"MSCK REPAIR TABLE {self.name}")

    def table(self) -> DataFrame:
        """(digest, keep_row, keep_id, group_size, label); a digest may come twice where ``compact`` was broken off, with equal rows."""
        return self.spark.table(self.name).drop("part")

    def drop(self) -> None:
        self.spark.sql(f"DROP TABLE IF EXISTS {self.name}")

    def drop_at_exit(self) -> None:
        try:
            self.drop()
        except Exception:  # noqa: BLE001  the session has ended before us
            pass

    def _write(self, rows: DataFrame) -> None:
        """Writes or replaces the partitions that ``rows`` belong to."""
        columns = ["digest", "keep_row", "keep_id", "group_size", "label", "part"]
        rows.select(columns).repartition(self.buckets, "digest").write.insertInto(self.name, overwrite=True)

    def add(self, batch: DataFrame, label: str) -> None:
        """Adds the digests of ``batch`` (as ``digests`` gives them) that no other batch brought; repeating it changes nothing."""
        if label == COMPACTED or not label:
            raise ValueError(f"a label is any text but {COMPACTED}")
        self.attach()
        if self.spark.table(self.name).where((F.col("part") == COMPACTED) & (F.col("label") == label)).limit(1).count():
            return
        first = F.min(F.struct((-F.col("points")).alias("p"), F.col("doc_id").isNull().alias("n"), "doc_id", "row"))
        fresh = batch.groupBy("digest").agg(first.alias("kept"), F.count("*").alias("group_size")).select(
            "digest", F.col("kept.row").alias("keep_row"), F.col("kept.doc_id").alias("keep_id"), "group_size", F.lit(label).alias("label"), F.lit(label).alias("part"))
        known = self.table().where(F.col("label") != label).select("digest")
        self._write(written(fresh.hint("merge").join(known, "digest", "left_anti"), "fresh"))

    def compact(self) -> None:
        """One partition, a file a bucket. If it is broken off, some rows are there twice until it runs again."""
        parts = [r["part"] for r in self.spark.table(self.name).select("part").distinct().collect()]  # a row a batch since the last time
        rows = self.table().dropDuplicates(["digest"]).withColumn("part", F.lit(COMPACTED))
        self._write(written(rows, "compacted"))
        for part in parts:
            if part != COMPACTED:
                name = part.replace("\\", "\\\\").replace("'", "\\'")
                self.spark.sql(f"ALTER TABLE {self.name} DROP IF EXISTS PARTITION (part='{name}')")
                if self.path:
                    self._remove_partition(part)

    def _remove_partition(self, part: str) -> None:
        """Files of a partition of a table that does not own its folder."""
        jvm = self.spark.sparkContext._jvm
        name = jvm.org.apache.spark.sql.catalyst.catalog.ExternalCatalogUtils.getPartitionPathString("part", part)
        where = jvm.org.apache.hadoop.fs.Path(self.path, name)
        where.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)

    def decide(self, batch: DataFrame, labels: Iterable[str]) -> DataFrame:
        """``batch`` with keep_row, keep_id, group_size and kept, once its rows are added under ``labels``.

        A row stays if one of these labels brought its digest and it came first. group_size counts the equal rows of this batch, and
        those of the batch that brought the text if that is another.
        """
        labels = list(labels)
        here = F.col("label").isin(labels)
        sizes = batch.groupBy("digest").agg(F.count("*").alias("n"))
        index = self.table().dropDuplicates(["digest"])
        table = sizes.join(index, "digest").select("digest", "keep_row", "keep_id", "n", (F.col("n") + F.when(here, 0).otherwise(F.col("group_size"))).alias("group_size"), here.alias("evq_here"))
        known = looked_up(batch, written(table, "decided"), ["digest"], "n")
        return known.withColumn("kept", F.col("evq_here") & (F.col("keep_row") == F.col("row"))).drop("n", "evq_here")


def deduplicate(docs: DataFrame, index: DigestIndex | None = None, label: str | None = None) -> DataFrame:
    """(row, doc_id, points, digest, keep_row, keep_id, group_size, kept) for every row of ``docs``.

    With an index, ``label`` names the batch: the same for a repeated run, another for another batch. The rows of a batch must be the
    same files when it is repeated (row names them). Without an index a new one is made, used and dropped at exit.
    """
    if index is None:
        return in_two_batches(docs)
    if label is None:
        raise ValueError("a batch that goes into a lasting index needs a label")
    batch = written(digests(docs), "digests")
    index.add(batch, label)
    return index.decide(batch, [label])


def in_two_batches(docs: DataFrame) -> DataFrame:
    """The same for a table by itself: long texts make up a new index, shorter ones are deduplicated against it and appended.

    Of equal texts the one with the most code points stays, so none of the second batch can take a place from the first.
    """
    batch = written(digests(docs), "digests")
    index = DigestIndex(docs.sparkSession, f"evq_digests_{uuid.uuid4().hex}")
    atexit.register(index.drop_at_exit)
    index.add(batch.where(F.col("points") >= LONG_TEXT), "long")
    index.add(batch.where(F.col("points") < LONG_TEXT), "short")
    return index.decide(batch, ["long", "short"])


def keepers(docs: DataFrame, index: DigestIndex | None = None, label: str | None = None) -> DataFrame:
    """The rows of ``docs`` that stay, all columns as they are."""
    name = free_name(docs)
    docs = numbered(docs, name)
    decided = deduplicate(docs.drop(name), index, label)
    gone = decided.where(~F.col("kept")).select(F.col("row").alias(name))
    return docs.join(gone, name, "left_anti").drop(name)
