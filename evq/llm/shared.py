"""What the operators share: scratch tables in the cluster's shared folder, text as flat numpy arrays, held-out folds."""

from __future__ import annotations

import atexit
import gc
import os
import re
import tempfile
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.errors import AnalysisException
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Bytes of text that a numpy step works on at once; a longer text is one step by itself.
CHUNK_BYTES = 1 << 20
#: Bytes of a word up to which sums of powers tell words apart.
LONG_WORD = 64

LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32
_ODD = 0x9E3779B97F4A7C15 | 1
_ODD_INVERSE = pow(_ODD, -1, 1 << 64)
_tables: dict[str, np.ndarray] = {}
_CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


# --- scratch tables -------------------------------------------------------------------------------------------------

def shared_folder(spark: SparkSession) -> str:
    """spark.checkpoint.dir of the session; where it is unset on one machine (tests), a temporary folder of our own. A cluster must name it."""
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


def remove(spark: SparkSession, path: str) -> None:
    where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)


def _remove_at_exit(spark: SparkSession, path: str) -> None:
    try:
        remove(spark, path)
    except Exception:  # noqa: BLE001  the session has ended before us
        pass


def written(df: DataFrame, name: str) -> DataFrame:
    """``df`` as a Parquet table in the shared folder: cuts the lineage, and outlives any executor."""
    return written_at(df, name)[0]


@contextmanager
def shuffles_removed(spark: SparkSession) -> Iterator[None]:
    """Shuffle files of the jobs inside go when their query has ended; else they stay until the driver happens to collect its garbage."""
    before = spark.conf.get(_CLEANUP, "false")
    spark.conf.set(_CLEANUP, "true")
    try:
        yield
    finally:
        spark.conf.set(_CLEANUP, before)


def remove_old_shuffles(spark: SparkSession) -> None:
    """Shuffle files of queries that nothing refers to any more: Spark removes them after the driver has collected its garbage, which it has little cause for."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()


def written_at(df: DataFrame, name: str) -> tuple[DataFrame, str]:
    spark = df.sparkSession
    path = f"{shared_folder(spark)}/evq-{name}-{uuid.uuid4().hex}"
    with shuffles_removed(spark):
        df.write.parquet(path)
    atexit.register(_remove_at_exit, spark, path)
    return spark.read.schema(df.schema).parquet(path), path


def free_name(docs: DataFrame, name: str = "evq_row") -> str:
    """``name``, with as many underscores after it as make it differ from all columns of ``docs``."""
    taken = {c.lower() for c in docs.columns}
    while name.lower() in taken:
        name += "_"
    return name


def _read_once(plan) -> bool:
    """Whether an analysed plan is one scan of files under projections and filters, so that no row of a file comes twice."""
    while plan.nodeName() in ("Project", "Filter", "SubqueryAlias", "View") and plan.deterministic():
        plan = plan.children().head()
    if plan.nodeName() != "LogicalRelation" or not hasattr(plan.relation(), "location"):
        return False
    roots = sorted(p.toString().rstrip("/") + "/" for p in (plan.relation().location().rootPaths().apply(k) for k in range(plan.relation().location().rootPaths().size())))
    return not any(b.startswith(a) for a, b in zip(roots, roots[1:], strict=False))


def numbered(docs: DataFrame, name: str = "evq_row") -> DataFrame:
    """``docs`` with a column ``name`` that names each of its rows: the same however often and by whom it is read.

    The place of a row in its file is its name if the plan is one scan of Parquet files. Anything else (what makes several rows of
    one, unites or samples tables, or comes from elsewhere) is written first: ids made while reading would change with the cores.
    """
    def place(df: DataFrame) -> DataFrame:
        held = df.metadataColumn("_metadata")
        return df.select("*", F.struct(F.xxhash64(held["file_path"]).alias("f"), held["row_index"].alias("i")).alias(name))

    if name.lower() in (c.lower() for c in docs.columns):
        raise ValueError(f"the input has a column {name} already")
    if _read_once(docs._jdf.queryExecution().analyzed()):
        try:
            return place(docs)
        except AnalysisException:  # files without row numbers
            pass
    return place(written(docs, "numbered"))


# --- folds ----------------------------------------------------------------------------------------------------------

def fold(doc_id: Column, folds: int) -> Column:
    """crc32 of the id as text, modulo ``folds``; a null id is the empty text."""
    return F.crc32(F.coalesce(doc_id.cast("string"), F.lit("")).cast("binary")) % F.lit(folds)


# --- texts as flat arrays -------------------------------------------------------------------------------------------

def flat(column: pa.Array | pa.ChunkedArray) -> tuple[np.ndarray, np.ndarray]:
    """UTF-8 bytes of all texts and the n + 1 offsets into them; null is the empty text."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if column.null_count:
        column = pc.fill_null(column, "")
    column = column.cast(pa.large_string())
    _, offsets, data = column.buffers()
    at = np.frombuffer(offsets, dtype=np.int64, count=len(column) + 1 + column.offset)[column.offset:]
    if data is None or at[-1] == at[0]:
        return np.zeros(0, np.uint8), np.zeros(len(at), np.int64)
    return np.frombuffer(data, dtype=np.uint8, count=int(at[-1]))[at[0]:], at - at[0]


def pieces(column: pa.Array, most: int = CHUNK_BYTES) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """Runs of whole texts of about ``most`` bytes: first and last row, bytes, offsets."""
    data, at = flat(column)
    low, n = 0, len(at) - 1
    while low < n:
        high = max(low + 1, int(np.searchsorted(at, at[low] + most, side="right")) - 1)
        yield low, high, data[at[low]:at[high]], at[low:high + 1] - at[low]
        low = high


def word_table(kind: str) -> np.ndarray:
    """Which bytes of UTF-8 belong to a word. ``space``: all but white space; ``alnum``: ASCII letters, digits, non-ASCII."""
    if kind not in _tables:
        table = np.ones(256, dtype=bool)
        if kind == "space":
            table[[9, 10, 11, 12, 13, 32]] = False
        else:
            table[:128] = False
            table[48:58] = table[65:91] = table[97:123] = True
        _tables[kind] = table
    return _tables[kind]


def spans(data: np.ndarray, at: np.ndarray, kind: str) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Start and end of every word, and the n + 1 offsets of the texts' words. No word crosses the end of a text."""
    if not len(data):
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(len(at), np.int64)
    inside = word_table(kind)[data]
    first = inside.copy()
    first[1:] &= ~inside[:-1]
    edge = at[:-1][at[:-1] < len(data)]
    first[edge] = inside[edge]
    last = inside.copy()
    last[:-1] &= ~inside[1:] | first[1:]
    starts, ends = np.flatnonzero(first), np.flatnonzero(last) + 1
    return starts, ends, np.searchsorted(starts, at)


def mixed(x: np.ndarray) -> np.ndarray:
    """A bijective finaliser of 64-bit values."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x = x ^ (x >> np.uint64(27))
    x = x * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


_BYTE = mixed(np.arange(1, 257, dtype=np.uint64))


def _powers(base: int, n: int, name: str) -> np.ndarray:
    known = _tables.get(name)
    if known is None or len(known) < n:
        size = max(n, CHUNK_BYTES + 4096)
        known = np.empty(size, np.uint64)
        known[0] = 1
        done = 1
        while done < size:
            step = min(done, size - done)
            known[done:done + step] = known[:step] * np.uint64(pow(base, done, 1 << 64))
            done += step
        if size <= 8 * CHUNK_BYTES:
            _tables[name] = known
    return known[:n]


def span_hashes(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """A 64-bit hash of each span of bytes; equal bytes have equal hashes wherever they stand."""
    if not len(starts):
        return np.zeros(0, np.uint64)
    n = len(data)
    total = np.zeros(n + 1, np.uint64)
    np.cumsum(_BYTE[data] * _powers(_ODD, n, "powers"), out=total[1:])
    return mixed((total[ends] - total[starts]) * _powers(_ODD_INVERSE, n + 1, "inverse")[starts] + (ends - starts).astype(np.uint64))


def word_hashes(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """The same, but XXH64 for spans of over ``LONG_WORD`` bytes: long strings whose sums of powers collide are easy to make."""
    out = span_hashes(data, starts, ends)
    for k in np.flatnonzero(ends - starts > LONG_WORD).tolist():
        out[k] = xxhash.xxh64_intdigest(data[starts[k]:ends[k]].tobytes(), 42)
    return out


def hash_of(words: list[bytes]) -> np.ndarray:
    """The same hash of single words."""
    if not words:
        return np.zeros(0, np.uint64)
    ends = np.cumsum([len(w) for w in words])
    return word_hashes(np.frombuffer(b"".join(words), np.uint8), ends - np.array([len(w) for w in words]), ends)


def looked_up(rows_: DataFrame, table: DataFrame, key: list[str], weight: str) -> DataFrame:
    """Inner join of ``rows_`` with ``table``, which has one row a key and, in ``weight``, how many of the rows carry it.

    Keys with over a 1024th of the total weight are at most 1024, so that part of the table is broadcast and its rows
    never move; the others are joined by a shuffle in which no key is large.
    """
    total = table.agg(F.sum(weight)).first()[0] or 0
    heavy = F.col(weight) * F.lit(1024) > F.lit(total)
    hot, calm = table.where(heavy), table.where(~heavy)
    return (rows_.join(F.broadcast(hot), key)
            .unionByName(rows_.join(F.broadcast(hot.select(*key)), key, "left_anti").join(calm, key)))


def owners(at: np.ndarray) -> np.ndarray:
    """For n + 1 offsets, the text that each element belongs to."""
    return np.repeat(np.arange(len(at) - 1), np.diff(at))


def importable(spark: SparkSession) -> None:
    """Lets Python workers import this package from where the driver has it."""
    root = os.path.dirname(os.path.dirname(os.path.dirname(os.path.abspath(__file__))))
    known = spark.sparkContext.environment.get("PYTHONPATH", "")
    if root not in known.split(os.pathsep):
        spark.sparkContext.environment["PYTHONPATH"] = os.pathsep.join(filter(None, [root, known]))
