"""Incremental matching as joins: where queries end is kept from wave to wave, and a longer query starts from where its prefix ends."""

from __future__ import annotations

from collections.abc import Iterable, Sequence
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from evq import query as Q
from evq.query import Query, canonical
from evq.scratch import stored
from evq.sources.streams import StreamDB


class Carried:
    """For each query seen so far, (stream_id, binding, end_pos): the earliest end for each binding of its variables.

    A wave is one join for each number of terms that is new: bindings of the prefixes, their next terms (broadcast: these grow with the
    wave's queries, not with the data) and the events behind them. Terms are data, so a plan has one size whatever the number of queries,
    and no Python is on the way. Streams that a prefix does not match have no rows and cost nothing further.
    """

    def __init__(self, db: StreamDB):
        self.db = db
        kind = db.df.schema["pos"].dataType.simpleString()
        root = db.df.select("stream_id").distinct().select(
            F.lit(Q.format(())).alias("query"), "stream_id", F.array().cast("array<string>").alias("binding"), F.lit(None).cast(kind).alias("end_pos"))
        self._tables: list[DataFrame] = [stored(root, "carried")]
        self._at: dict[Query, int] = {(): 0}
        #: Joins made so far.
        self.joins = 0

    def _held(self, queries: Iterable[Query]) -> DataFrame:
        """Rows of queries, each table read once."""
        by_table: dict[int, list[str]] = {}
        for q in queries:
            by_table.setdefault(self._at[q], []).append(Q.format(q))
        parts = []
        for t, texts in by_table.items():
            names = self.db.spark.createDataFrame([(x,) for x in texts], "query string")
            parts.append(self._tables[t].join(F.broadcast(names), "query", "left_semi"))
        return reduce(DataFrame.unionByName, parts)

    def _next_terms(self, wave: Sequence[Query]) -> DataFrame:
        """(query, child, c, o, n): for each attribute the constant, the number of the bound variable, and whether a variable is new."""
        rows = []
        for q in wave:
            bound = len(Q.occurrences(q[:-1]))
            const = [s if isinstance(s, str) else None for s in q[-1]]
            old = [s if isinstance(s, int) and s < bound else None for s in q[-1]]
            new = [isinstance(s, int) and s >= bound for s in q[-1]]
            rows.append((Q.format(q[:-1]), Q.format(q), const, old, new))
        return self.db.spark.createDataFrame(rows, "query string, child string, c array<string>, o array<int>, n array<boolean>")

    def _grown(self, wave: Sequence[Query]) -> DataFrame:
        """Ends of queries of one length whose prefixes are held."""
        values = [F.col(f"`{a}`") for a in self.db.attributes]
        meets = F.col("end_pos").isNull() | (F.col("pos") > F.col("end_pos"))
        for j, v in enumerate(values):
            old = F.col("o")[j]
            meets &= F.col("c")[j].isNull() | F.coalesce(F.col("c")[j] == v, F.lit(False))
            meets &= old.isNull() | F.coalesce(F.get("binding", old) == v, F.lit(False))
            meets &= ~F.col("n")[j] | v.isNotNull()
        added = F.filter(F.array(*(F.when(F.col("n")[j], v) for j, v in enumerate(values))), lambda x: x.isNotNull())
        asked = self._held({q[:-1] for q in wave}).join(F.broadcast(self._next_terms(wave)), "query")
        met = asked.join(self.db.df.select("stream_id", "pos", *values), "stream_id").where(meets)
        return met.select("stream_id", F.col("child").alias("query"), F.concat("binding", added).alias("binding"), "pos").groupBy("stream_id", "query", "binding").agg(
            F.min("pos").alias("end_pos")).select("query", "stream_id", "binding", "end_pos")

    def advance(self, queries: Iterable[Query]) -> None:
        """Holds the ends of these queries and of their prefixes."""
        new = {p for q in map(canonical, queries) for n in range(1, len(q) + 1) if (p := q[:n]) not in self._at}
        for n in sorted(set(map(len, new))):
            wave = sorted((q for q in new if len(q) == n), key=Q.format)
            self._tables.append(stored(self._grown(wave), "carried"))
            self._at |= dict.fromkeys(wave, len(self._tables) - 1)
            self.joins += 1

    def ends(self, queries: Sequence[Query]) -> DataFrame:
        """(query, stream_id, binding, end_pos), as ``match.ends`` has them for queries of one term or more."""
        self.advance(queries)
        return self._held(dict.fromkeys(map(canonical, queries)))

    def supports(self, queries: Sequence[Query]) -> DataFrame:
        """(query, support, supported), by the queries' texts as given."""
        names = self.db.spark.createDataFrame([(Q.format(canonical(q)), Q.format(q)) for q in queries], "query string, given string")
        counted = self.ends(queries).groupBy("query").agg(F.count_distinct("stream_id").alias("support"))
        total = self._tables[0].agg(F.count("*").alias("d"))
        support = F.coalesce("support", F.lit(0))
        return names.join(counted, "query", "left").crossJoin(F.broadcast(total)).select(F.col("given").alias("query"), support.alias("support"), (support == F.col("d")).alias("supported"))
