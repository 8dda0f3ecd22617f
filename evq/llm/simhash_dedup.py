"""Near-duplicates by SimHash fingerprints in a segment-popcount embedding.

A fingerprint's 64 bits are 32 segments of two; the vector of their bit counts is its embedding. Bit counts of a segment
differ by no more than its bits do, so the Manhattan distance of two embeddings never exceeds the Hamming distance of the
fingerprints. The vector is kept packed, two bits a coordinate, in one long.

Range join: if all 32 coordinates differ by 3 or less in sum, one of the two halves differs by 1 or less. Each half is a
cell of a grid of unit width over 16 coordinates; a fingerprint asks for its own cell and for those one step up (steps
down are steps up from the other side). Cells of different fingerprints differ widely, so buckets stay small; the join's
condition tests the Manhattan bound of the whole vector and then the exact Hamming distance. Only distinct fingerprints
take part: a group of copies is one row however large. The join is a merge join: a fingerprint's cells are many times what Spark takes
them for, and a table that it holds for small would be broadcast through the driver.

``similar_groups`` does the same for texts whose five-word shingles are similar (0.8 or more, exactly): fingerprints of these
shingles propose pairs by the same range join, and ``similarity`` verifies them on the texts. Similar texts may be up to twenty bits
apart, further than any such join is selective, so ``similarity`` also finds the pairs that the fingerprints leave out.

Every row takes part, null and empty texts with fingerprint zero. Of a group the row with the smallest doc_id (null last) stays,
then the first in the order of file and place. Only doc_id and text are read; other columns may have any names. No rows in, none out.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from evq.llm import similarity
from evq.llm.graph import components
from evq.llm.shared import free_name, importable, looked_up, numbered, remove_old_shuffles, written

RADIUS = 3
_FIELDS = 0x5555555555555555
_SHINGLES_AT_ONCE = 1 << 16


def shingle_hashes(text: bytes, size: int) -> list[int]:
    """XXH64 (seed 42) of each run of ``size`` words; of the whole sequence if it is shorter; nothing without words."""
    words, hashed = text.lower().split(), xxhash.xxh64_intdigest
    if len(words) <= size:
        return [hashed(b" ".join(words), 42)] if words else []
    return [hashed(b" ".join(run), 42) for run in zip(*(words[k:] for k in range(size)), strict=False)]


def bit_sums(hashes: np.ndarray, at: np.ndarray) -> np.ndarray:
    """For each text, in how many of its hashes each of the 64 bits is set (most significant bit first)."""
    out = np.zeros((len(at) - 1, 64), np.int64)
    owner = np.repeat(np.arange(len(at) - 1), np.diff(at))
    for low in range(0, len(hashes), _SHINGLES_AT_ONCE):
        part = hashes[low:low + _SHINGLES_AT_ONCE]
        bits = np.unpackbits(part.astype(">u8").view(np.uint8).reshape(-1, 8), axis=1)
        own = owner[low:low + len(part)]
        edge = np.flatnonzero(np.r_[True, own[1:] != own[:-1]])
        out[own[edge]] += np.add.reduceat(bits, edge, axis=0, dtype=np.int64)
    return out


def majority(sums: np.ndarray, n: np.ndarray) -> np.ndarray:
    """Fingerprints: a bit is set if it is in over half of the hashes."""
    return np.packbits(2 * sums > n[:, None], axis=1).view(">u8").reshape(-1).astype(np.uint64)


def fingerprint_texts(texts: list[str | None], size: int) -> np.ndarray:
    at, hashes = [0], []
    for text in texts:
        hashes += shingle_hashes((text or "").encode(), size)
        at.append(len(hashes))
    at = np.array(at)
    return majority(bit_sums(np.array(hashes, np.uint64), at), np.diff(at))


def fingerprints(docs: DataFrame, size: int = 3) -> DataFrame:
    """(row, doc_id, fp: long) for every row of ``docs``."""
    importable(docs.sparkSession)

    def of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = batch.column("text")
            done = [fingerprint_texts(texts.slice(low, 256).to_pylist(), size) for low in range(0, len(texts), 256)]
            fp = np.concatenate(done).view(np.int64) if done else np.zeros(0, np.int64)
            yield pa.RecordBatch.from_arrays([batch.column("row"), batch.column("doc_id"), pa.array(fp)], names=["row", "doc_id", "fp"])

    plain = numbered(docs.select("doc_id", "text")).select(F.col("evq_row").alias("row"), F.col("doc_id").cast("long").alias("doc_id"), "text")
    return plain.mapInArrow(of, "row struct<f:long,i:long>, doc_id long, fp long")


def embedding(fp: Column) -> Column:
    """Bit counts of the 32 segments, packed two bits each."""
    low, high = fp.bitwiseAND(F.lit(_FIELDS)), F.shiftrightunsigned(fp, 1).bitwiseAND(F.lit(_FIELDS))
    return low.bitwiseXOR(high).bitwiseOR(F.shiftleft(low.bitwiseAND(high), 1))


def manhattan(a: Column, b: Column) -> Column:
    """Manhattan distance of two packed embeddings: fields of their XOR are 0, 1, 2 (10) or 1 (11)."""
    apart = a.bitwiseXOR(b)
    low, high = apart.bitwiseAND(F.lit(_FIELDS)), F.shiftrightunsigned(apart, 1).bitwiseAND(F.lit(_FIELDS))
    return 2 * F.bit_count(high) + F.bit_count(low) - 2 * F.bit_count(low.bitwiseAND(high))


def links(distinct: DataFrame, radius: int = RADIUS) -> DataFrame:
    """(a, b) for fingerprints of ``distinct`` (fp: long, no repeats) at most ``radius`` (3 or less) bits apart; a pair may come twice."""
    if not 0 <= radius <= 3:
        raise ValueError("two halves guarantee a radius of 3 at most")
    half = lambda k: F.shiftrightunsigned(F.col("e"), 32 * k).bitwiseAND(F.lit(0xFFFFFFFF))
    tagged = distinct.select("fp", embedding(F.col("fp")).alias("e")).select(
        "fp", "e", F.explode(F.array(*(F.struct(half(k).alias("at"), F.lit(k << 32).cast("long").alias("tag")) for k in (0, 1)))).alias("h")
    ).select("fp", "e", F.col("h.at").alias("at"), F.col("h.tag").alias("tag"))
    field = lambda j: F.shiftright(F.col("at"), 2 * j).bitwiseAND(F.lit(3))
    up = [F.when(field(j) < 2, F.col("at") + F.lit(1 << (2 * j))) for j in range(16)]
    asking = tagged.select(F.col("fp").alias("a"), F.col("e").alias("ea"), "tag", F.col("at").alias("own"), F.explode(F.array("at", *up)).alias("cell")).where("cell is not null").select(
        "a", "ea", (F.col("cell") == F.col("own")).alias("same"), (F.col("cell") + F.col("tag")).alias("cell"))
    home = tagged.select(F.col("fp").alias("b"), F.col("e").alias("eb"), (F.col("at") + F.col("tag")).alias("cell"))
    once = ~F.col("same") | (F.col("a") < F.col("b"))
    close = (manhattan(F.col("ea"), F.col("eb")) <= radius) & (F.bit_count(F.col("a").bitwiseXOR(F.col("b"))) <= radius)
    return asking.alias("x").join(home.hint("merge").alias("y"), (F.col("x.cell") == F.col("y.cell")) & once & close).select("a", "b")


def groups(docs: DataFrame, size: int = 3, radius: int = RADIUS) -> DataFrame:
    """(row, doc_id, fp, component_id, first_row, copies): component_id is the smallest doc_id reachable over links."""
    return grouped(written(fingerprints(docs, size), "fingerprints"), lambda distinct: links(distinct, radius))


def grouped(found: DataFrame, linked_by: Callable[[DataFrame], DataFrame]) -> DataFrame:
    """The same for rows (row, doc_id, fp) by the links (a, b) that ``linked_by`` finds between distinct fp."""
    distinct = written(found.groupBy("fp").agg(F.min("doc_id").alias("low"), F.min("row").alias("low_row"), F.count("*").alias("copies")), "distinct")
    part = components(linked_by(distinct.select("fp")))
    linked = written(distinct.join(part, distinct.fp == part.node, "left").withColumn("root", F.coalesce("root", "fp")).drop("node"), "linked")
    whole = written(linked.groupBy("root").agg(F.min("low").alias("component_id"), F.min("low_row").alias("first_row"), F.count("*").alias("n")), "whole")
    named = written(looked_up(linked, whole, ["root"], "n").select("fp", "component_id", "first_row", "copies"), "named")
    return looked_up(found, named, ["fp"], "copies")


def print_pairs(found: DataFrame) -> DataFrame:
    """(a, b): nodes of ``found`` (fp, print) to test: of equal fingerprints each with the first, of fingerprints within the radius their first ones."""
    every = written(found.where("n > 0").select("fp", "print").distinct(), "prints")
    firsts = written(every.groupBy("print").agg(F.min("fp").alias("first"), F.count("*").alias("n")), "firsts")
    equal = looked_up(every, firsts, ["print"], "n").where("fp <> first").select(F.least("fp", "first").alias("a"), F.greatest("fp", "first").alias("b"))
    near = links(firsts.select(F.col("print").alias("fp")))
    for end in ("a", "b"):
        near = near.join(firsts.select(F.col("print").alias(end), F.col("first").alias(f"{end}_first")).hint("merge"), end)
    return equal.unionByName(near.select(F.least("a_first", "b_first").alias("a"), F.greatest("a_first", "b_first").alias("b")))


def similar_groups(docs: DataFrame, row: str) -> DataFrame:
    """(row, doc_id, fp, component_id, first_row, ...) of ``docs``, whose rows ``row`` names: groups of texts that are linked by a similarity of 0.8 or more."""
    remove_old_shuffles(docs.sparkSession)
    found = written(similarity.signatures(docs, row, lambda hashes, at: majority(bit_sums(hashes, at), np.diff(at))), "signatures")
    return grouped(found.select("row", "doc_id", "fp"), lambda _: similarity.links(docs, row, found, print_pairs(found)))


def keepers(docs: DataFrame, size: int = 3, radius: int = RADIUS, similar: bool = False) -> DataFrame:
    """One row of each group of ``docs``, the one with the smallest doc_id (null last), all columns as they are.

    ``similar``: groups of similar texts (``similar_groups``) instead of those of fingerprints of ``size`` words within ``radius`` bits.
    """
    name = free_name(docs)
    docs = numbered(docs, name)
    found = similar_groups(docs, name) if similar else groups(docs.drop(name), size, radius)
    best = F.min(F.struct(F.col("doc_id").isNull().alias("n"), "doc_id", "row"))
    kept = found.groupBy("first_row").agg(best.alias("k")).select(F.col("k.row").alias(name))
    return docs.join(kept, name, "left_semi").drop(name)
