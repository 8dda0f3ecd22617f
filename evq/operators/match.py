"""Matching queries against a stream database."""

from __future__ import annotations

import uuid
from collections.abc import Iterator, Sequence

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from evq import query as Q
from evq.operators.carried import Carried
from evq.query import Query
from evq.scratch import importable
from evq.sources.streams import StreamDB, pack
from evq.stream import Stream

METHODS = ("arrow", "native", "sql", "incremental")


def event_rows(events: pa.ListArray, fields: Sequence[str]) -> Iterator[list[tuple]]:
    """Tuples of the named fields for each packed stream, column by column instead of event by event."""
    flat = events.flatten()
    rows = list(zip(*(flat.field(flat.type.get_field_index(f)).to_pylist() for f in fields), strict=True))
    at = 0
    for n in events.value_lengths().to_pylist():
        yield rows[at:at + (n or 0)]
        at += n or 0


def streams_of(batches: Iterator[pa.RecordBatch], attributes: Sequence[str], remember: bool = True) -> Iterator[tuple[object, Stream, list[int]]]:
    """(stream_id, stream, positions) of packed rows."""
    for batch in batches:
        packed = event_rows(batch.column("events"), ["pos", *attributes])
        for key, rows in zip(batch.column("stream_id").to_pylist(), packed, strict=True):
            yield key, Stream([r[1:] for r in rows], remember), [r[0] for r in rows]


def _view(db: StreamDB) -> str:
    """The events under a name of their own, so that matches of two databases can be prepared at once."""
    view = f"evq_streams_{uuid.uuid4().hex}"
    db.df.createOrReplaceTempView(view)
    return view


def supports(db: StreamDB, queries: Sequence[Query], method: str = "arrow", remember: bool = True) -> DataFrame:
    """(query, support, supported): how many streams match, and whether all do.

    arrow: in Python workers on packed streams, one pass for all queries, only (query, count) leaves a task. native: one
    Boolean column a query over packed streams and one aggregation, no Python. sql: a join by stream for each term, with the least position of each binding.
    incremental: a join for each number of terms, from where the prefixes end (``Carried``, which also keeps them for later waves).
    """
    spark, attributes = db.spark, list(db.attributes)
    texts = [Q.format(q) for q in queries]
    if not queries:
        return spark.createDataFrame([], "query string, support long, supported boolean")
    if method == "incremental":
        return Carried(db).supports(queries)
    if method == "sql":
        view = _view(db)
        total = db.df.agg(F.count_distinct("stream_id").alias("d"))
        parts = [spark.sql(f"SELECT {Q._literal(t)} AS query, count(*) AS support FROM ({Q.to_support_sql(q, attributes, view)})") for q, t in zip(queries, texts, strict=True)]
        spark.catalog.dropTempView(view)  # the parts are analysed
        out = parts[0]
        for p in parts[1:]:
            out = out.unionByName(p)
        return out.crossJoin(total).select("query", "support", (F.col("support") == F.col("d")).alias("supported"))
    packed = pack(db)
    if method == "native":
        row = packed.agg(F.count("*").alias("d"), *(F.count_if(Q.to_column(q, attributes)).alias(f"q{i}") for i, q in enumerate(queries)))
        each = F.explode(F.array(*(F.struct(F.lit(t).alias("query"), F.col(f"q{i}").alias("support")) for i, t in enumerate(texts)))).alias("r")
        return row.select("d", each).select("r.query", "r.support", (F.col("r.support") == F.col("d")).alias("supported"))
    if method != "arrow":
        raise ValueError(f"method is one of {METHODS}")
    importable(spark)
    sent = spark.sparkContext.broadcast(list(queries))  # grows with the queries of a wave, not with the data

    def of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        count, d = [0] * len(sent.value), 0
        for _, stream, _ in streams_of(batches, attributes, remember):
            d += 1
            for i, q in enumerate(sent.value):
                count[i] += stream.matches(q)
        yield pa.RecordBatch.from_arrays([pa.array([*range(len(count)), -1], pa.int32()), pa.array([*count, d], pa.int64())], names=["i", "support"])

    counted = packed.mapInArrow(of, "i int, support long").groupBy("i").agg(F.sum("support").alias("support"))
    names = spark.createDataFrame(list(enumerate(texts)), "i int, query string")
    total = counted.where("i = -1").select(F.col("support").alias("d"))
    return counted.where("i >= 0").join(F.broadcast(names), "i").crossJoin(F.broadcast(total)).select("query", "support", (F.col("support") == F.col("d")).alias("supported"))


def ends(db: StreamDB, queries: Sequence[Query]) -> DataFrame:
    """(query, stream_id, binding, end_pos): for each binding with which a stream matches, where the earliest match ends."""
    importable(db.spark)
    attributes, key = list(db.attributes), db.df.schema["stream_id"].dataType.simpleString()

    def of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for name, stream, at in streams_of(batches, attributes):
            rows = [(Q.format(q), name, list(b), at[e] if e >= 0 else 0) for q in queries for b, e in sorted(stream.ends(q).items())]
            if rows:
                query, stream_id, binding, end = zip(*rows, strict=True)
                yield pa.RecordBatch.from_pydict({"query": query, "stream_id": stream_id, "binding": pa.array(binding, pa.list_(pa.string())), "end_pos": pa.array(end, pa.int32())})

    return pack(db).mapInArrow(of, f"query string, stream_id {key}, binding array<string>, end_pos int")


def enumerate_matches(db: StreamDB, q: Query) -> DataFrame:
    """(stream_id, p0, p1, ...): every match, by joins on the stream with ascending positions."""
    view = _view(db)
    out = db.spark.sql(Q.to_sql(q, list(db.attributes), view, distinct_streams=False))
    db.spark.catalog.dropTempView(view)
    return out


def time_window(df: DataFrame, key: str, ts: str) -> DataFrame:
    """One row: the longest time that a stream spans, in microseconds."""
    spans = df.groupBy(key).agg(F.expr(f"timestampdiff(MICROSECOND, min({ts}), max({ts}))").alias("span"))
    return spans.agg(F.max("span").alias("window_us"))
