"""Stream databases for the experiments, from the given tables."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from evq.sources.streams import StreamDB, before_anchors, from_keyed, sequence_anchors, sequenced


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


# --- trades ---------------------------------------------------------------------------------------------------------

def trades(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``events`` in global order with the attributes typ, vol, px and band."""
    plain = table(spark, sf_dir, "events").select(
        "event_id", "ts", "user_id", F.col("event_type").alias("typ"), F.get_json_object("props", "$.k").alias("vol"),
        F.floor("value").cast("string").alias("px"), F.floor(F.col("value") / 50).cast("string").alias("band"))
    return sequenced(plain, ["ts", "event_id"])


#: Streams at most, and what begins a match, by database.
F_MOST = {"f1": 1000, "f2": 1000, "f3": 250}


def trade_streams(spark: SparkSession, sf_dir: str, name: str, lookback: int = 12, price: str = "band") -> StreamDB:
    """The events before each match: two purchases (f1); view, click, purchase (f2); four of one volume (f3)."""
    events = trades(spark, sf_dir)
    is_ = lambda v: F.col("typ") == v
    if name == "f1":
        anchors = sequence_anchors(events, [is_("purchase"), is_("purchase")])
    elif name == "f2":
        anchors = sequence_anchors(events, [is_("view"), is_("click"), is_("purchase")])
    else:
        later = F.row_number().over(Window.partitionBy("vol").orderBy(F.desc("seq")))
        anchors = events.where("vol is not null").withColumn("later", later).where("later > 3").select("seq")
    return before_anchors(events, anchors, lookback, ["typ", "vol", price], F_MOST[name])


# --- jobs on machines -----------------------------------------------------------------------------------------------

def jobs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Order lines in global order with the attributes job, machine, status and prio."""
    lines, orders, suppliers = (table(spark, sf_dir, t) for t in ("lineitem", "orders", "supplier"))
    plain = lines.select("l_shipdate", "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", F.col("l_returnflag").alias("status")).join(
        orders.select(F.col("o_orderkey").alias("l_orderkey"), F.col("o_custkey").cast("string").alias("job"), F.substring("o_orderpriority", 1, 1).alias("prio")), "l_orderkey").join(
        suppliers.select(F.col("s_suppkey").alias("l_suppkey"), F.col("s_nationkey").cast("string").alias("machine")), "l_suppkey")
    return sequenced(plain, ["l_shipdate", "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey"])


def job_streams(spark: SparkSession, sf_dir: str, name: str, lookback: int = 7) -> StreamDB:
    """The events before each match: R, A, R of a job on a machine, one after the other (g1); four As of a machine (g2); N and
    next R of a job on a machine with an A of another job of the machine between them (g3)."""
    events = jobs(spark, sf_dir)
    own, machine = Window.partitionBy("machine", "job").orderBy("seq"), Window.partitionBy("machine").orderBy(F.desc("seq"))
    ahead = lambda c, k: F.lead(c, k).over(own)
    if name == "g1":
        anchors = events.withColumn("second", ahead("status", 1)).withColumn("third", ahead("status", 2)).where("status = 'R' and second = 'A' and third = 'R'")
    elif name == "g2":
        anchors = events.where("status = 'A'").withColumn("left", F.row_number().over(machine)).where("left > 3")
    else:
        pairs = events.withColumn("after", ahead("status", 1)).withColumn("until", ahead("seq", 1)).where("status = 'N' and after = 'R'")
        # how many As the machine, and how many the job on it, has had up to each event: As of others between two events
        count = lambda w: F.sum(F.when(F.col("status") == "A", 1).otherwise(0)).over(w.rowsBetween(Window.unboundedPreceding, 0))
        so_far = events.withColumn("a_machine", count(Window.partitionBy("machine").orderBy("seq"))).withColumn("a_own", count(own))
        others = so_far.select(F.col("seq").alias("at"), (F.col("a_machine") - F.col("a_own")).alias("a_others"))
        anchors = pairs.join(others.alias("x"), F.col("seq") == F.col("x.at")).join(others.alias("y"), F.col("until") == F.col("y.at"))
        # N at the start is no A, and R at the end is none; own As between them there are none
        anchors = anchors.where(F.col("y.a_others") > F.col("x.a_others"))
    return before_anchors(events, anchors.select("seq"), lookback, ["job", "machine", "status", "prio"])


# --- natural databases ----------------------------------------------------------------------------------------------

def conversation_streams(spark: SparkSession, sf_dir: str, min_len: int = 4) -> StreamDB:
    """Turns of a conversation: role."""
    return from_keyed(table(spark, sf_dir, "conversations"), "conv_id", ["turn"], {"role": "role"}, min_len=min_len)


def turn_streams(spark: SparkSession, sf_dir: str) -> StreamDB:
    """Turns of a conversation: role, whether the turn asks, and its size."""
    asks, size = F.when(F.contains("text", F.lit("?")), "yes").otherwise("no"), F.when(F.length("text") >= 100, "long").otherwise("short")
    return from_keyed(table(spark, sf_dir, "conversations"), "conv_id", ["turn"], {"role": "role", "asks": asks, "size": size}, min_len=4)


def customer_streams(spark: SparkSession, sf_dir: str) -> StreamDB:
    """Orders of a customer: status and priority."""
    return from_keyed(table(spark, sf_dir, "orders"), "o_custkey", ["o_orderdate", "o_orderkey"], {"status": "o_orderstatus", "prio": F.substring("o_orderpriority", 1, 1)}, min_len=5)


def order_streams(spark: SparkSession, sf_dir: str) -> StreamDB:
    """Lines of an order: return flag and line status."""
    return from_keyed(table(spark, sf_dir, "lineitem"), "l_orderkey", ["l_linenumber", "l_partkey", "l_suppkey"], {"flag": "l_returnflag", "linestatus": "l_linestatus"}, min_len=4)


def document_streams(spark: SparkSession, sf_dir: str) -> StreamDB:
    """Documents of a source: language, quality, toxicity; labels are not set where there are none."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "lang", "source").join(table(spark, sf_dir, "labels"), "doc_id", "left")
    return from_keyed(docs, "source", ["doc_id"], {"lang": "lang", "quality": "quality", "toxic": "toxic"})


def host_streams(spark: SparkSession, sf_dir: str) -> StreamDB:
    """Pages of a host: first and second segment of the path."""
    host, path = F.regexp_extract("url", r"^[a-z]+://([^/]+)", 1), F.regexp_extract("url", r"^[a-z]+://[^/]+/([^/?#]*)", 1)
    depth = F.size(F.split(F.regexp_extract("url", r"^[a-z]+://[^/]+(.*)$", 1), "/")).cast("string")
    return from_keyed(table(spark, sf_dir, "pages"), host, ["page_id"], {"segment": F.nullif(path, F.lit("")), "depth": depth}, min_len=2)


def token_streams(spark: SparkSession, sf_dir: str) -> StreamDB:
    """Words of a benchmark item: the word and its length."""
    words = table(spark, sf_dir, "benchmark").select("item_id", F.posexplode(F.split("text", r"\s+")).alias("i", "word"))
    return from_keyed(words, "item_id", ["i"], {"word": "word", "length": F.length("word")})


def vector_streams(spark: SparkSession, sf_dir: str, block: int = 10) -> StreamDB:
    """Blocks of vectors in the order of their ids: label, and the sign pattern of the first three numbers as an abstraction."""
    v = table(spark, sf_dir, "embeddings")
    signs = F.concat(*(F.when(F.element_at("embedding", k) >= 0, "+").otherwise("-") for k in (1, 2, 3)))
    return from_keyed(v, F.floor(F.col("vec_id") / block), ["vec_id"], {"label": "label", "signs": signs}, min_len=block)


def micros(ts: str) -> Column:
    """Microseconds since 1970 of a timestamp with or without a time zone (read as UTC)."""
    return F.expr(f"timestampdiff(MICROSECOND, timestamp_ntz'1970-01-01 00:00:00', cast({ts} AS timestamp_ntz))")


def _clicks(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "events").select("user_id", "ts", "event_id", micros("ts").alias("us"), F.col("event_type").alias("typ"), F.get_json_object("props", "$.k").alias("vol"))


def user_streams(spark: SparkSession, sf_dir: str, days: int = 7) -> StreamDB:
    """Events of a user in a tumbling window: type and volume."""
    key = F.concat_ws("@", F.col("user_id").cast("string"), F.floor(F.col("us") / F.lit(days * 86_400_000_000)).cast("string"))
    return from_keyed(_clicks(spark, sf_dir), key, ["ts", "event_id"], {"typ": "typ", "vol": "vol"}, min_len=2)


def session_streams(spark: SparkSession, sf_dir: str, gap_hours: int = 12) -> StreamDB:
    """Events of a user between pauses longer than the gap: type and volume."""
    own = Window.partitionBy("user_id").orderBy("ts", "event_id")
    pause = F.col("us") - F.lag("us").over(own)
    numbered = _clicks(spark, sf_dir).withColumn("new", F.when(pause > gap_hours * 3_600_000_000, 1).otherwise(0)).withColumn("session", F.sum("new").over(own))
    return from_keyed(numbered, F.concat_ws("@", F.col("user_id").cast("string"), F.col("session").cast("string")), ["ts", "event_id"], {"typ": "typ", "vol": "vol"}, min_len=2)


DATABASES: dict[str, Callable[[SparkSession, str], StreamDB]] = {
    **{f: lambda s, d, f=f: trade_streams(s, d, f) for f in F_MOST},
    "f1_px": lambda s, d: trade_streams(s, d, "f1", price="px"),
    "f3_25": lambda s, d: trade_streams(s, d, "f3", lookback=25),
    **{g: lambda s, d, g=g: job_streams(s, d, g) for g in ("g1", "g2", "g3")},
    "conv": conversation_streams, "turns": turn_streams, "customers": customer_streams, "orders": order_streams, "docs": document_streams, "hosts": host_streams,
    "tokens": token_streams, "vectors": vector_streams, "users": user_streams, "sessions": session_streams,
}
