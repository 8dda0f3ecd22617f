"""Near-duplicates by the exact Jaccard similarity of five-word shingles: all pairs of ``SIMILARITY`` or more, none missed.

Operator 3 (``simhash_dedup.similar_groups``) runs on this: its fingerprints of five-word shingles propose close pairs by the grid
range join, all pairs are verified here, and what the fingerprints leave out is searched for here. A text's words are split at
white space (A-Z as a-z); its set is the hashes of its runs of five words, of the whole sequence if it is shorter. At 0.8 two
64-bit fingerprints are some ten bits apart and up to twenty, which no division into blocks or segments makes selective; so
shared shingles pick the other candidates. Shingles have one order, rare ones first. Two sets of n and m shingles with
similarity s share s * max(n, m) at least, so the first shingle they share is among the first n - ceil(s * n) + 1 of each (its
prefix): texts that share no shingle of their prefixes need no test. Any order is right; a sample of the texts tells which
shingles are common, which only keeps buckets small.

A bucket holds the texts with one shingle in their prefixes, in the order of their sizes. Sizes, and the places of the shingle,
bound what two of them can share; so does a sketch, the parities of a set's shingles in ``CLASSES`` classes: sets that differ in d
shingles have sketches that differ in d classes at most, and similar sets of n and m differ in (n + m) / 9. First each text of a
bucket is tested against the next ones and the bucket's first, together with the pairs that the fingerprints propose; then,
across the components found so far, against those further off; last against all the rest of the bucket. A pair inside a component needs
no test. So a group of many copies costs its size, not its square, and the components are those of all links. Each round reads the texts
again and makes the sets of those that its pairs name, which are removed after it.

Texts of equal sets are one node; all texts without words are one. No rows in, none out.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from evq.llm.decontamination import shingles
from evq.llm.graph import components
from evq.llm.shared import LOWER, importable, mixed, owners, pieces, remove, shuffles_removed, spans, word_hashes, written, written_at

SHINGLE = 5
#: Similarity as a fraction: four fifths.
PART, WHOLE = 4, 5
#: Texts that tell which shingles are common, in how many of them a common one is, and how many are told apart.
SAMPLE, COMMON, MOST_COMMON = 20_000, 3, 500_000
#: Classes of a sketch.
CLASSES = 512
#: How far off in a bucket a text's partners are in each round; the last has no end.
ROUNDS = ((1, 3), (3, 129), (129, None))
#: Pairs of a bucket that are looked at at once.
PAIRS = 1 << 20
#: Bytes of sets that pairs carry from which they are verified in slices, and how many slices at most (62): each slice's shuffle is gone when the next begins.
SLICE_BYTES, MOST_SLICES = 64 << 20, 4
_NODE = np.uint64(0xA24BAED4963EE407)


def least(n):
    """How many shingles a set of ``n`` shares at least with a set that is similar."""
    return (PART * n + WHOLE - 1) // WHOLE


def shared_by(n, m):
    """How many shingles similar sets of ``n`` and ``m`` share at least."""
    return -(-PART * (n + m) // (PART + WHOLE))


def sets(data: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(text, shingle) of all texts, sorted, without repeats."""
    lower = LOWER[data]
    starts, ends, words_at = spans(lower, at, "space")
    words = word_hashes(lower, starts, ends)
    n, run = np.diff(words_at), shingles(words)
    inside = np.arange(len(run)) + SHINGLE <= np.repeat(words_at[1:], n)[:len(run)]
    own, found = [owners(words_at)[:len(run)][inside]], [run[inside]]
    few = np.flatnonzero((n > 0) & (n < SHINGLE))
    if len(few):
        whole = np.zeros(len(few), np.uint64)
        for k in range(SHINGLE - 1):
            has = n[few] > k
            whole[has] = mixed(whole[has] + words[words_at[few[has]] + k] + np.uint64(k + 1))
        own.append(few)
        found.append(whole)
    own, found = np.concatenate(own), np.concatenate(found)
    order = np.lexsort((found, own))
    own, found = own[order], found[order]
    first = np.r_[True, (own[1:] != own[:-1]) | (found[1:] != found[:-1])] if len(own) else np.zeros(0, bool)
    return own[first], found[first]


def nodes(own: np.ndarray, found: np.ndarray, n: int) -> np.ndarray:
    """A hash of each text's set."""
    out, edge = np.zeros(n, np.uint64), np.flatnonzero(np.r_[True, own[1:] != own[:-1]]) if len(own) else np.zeros(0, np.int64)
    if len(edge):
        out[own[edge]] = np.add.reduceat(mixed(found ^ _NODE), edge)
    return mixed(out).view(np.int64)


def sketches(own: np.ndarray, found: np.ndarray, n: int) -> pa.Array:
    """Each text's sketch, as bytes."""
    odd = np.bincount(own * CLASSES + (mixed(found) >> np.uint64(40)).astype(np.int64) % CLASSES, minlength=n * CLASSES).astype(np.uint8) & 1
    return pa.array([x.tobytes() for x in np.packbits(odd.reshape(n, CLASSES), axis=1)], pa.binary())


def common_shingles(docs: DataFrame, row: str) -> tuple[np.ndarray, np.ndarray]:
    """Shingles (sorted) of several sampled texts, and how many have them."""
    def of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for _, _, data, at in pieces(batch.column("text")):
                yield pa.RecordBatch.from_arrays([pa.array(sets(data, at)[1].view(np.int64))], names=["h"])

    total = max(1, docs.count())
    sample = docs.where(F.pmod(F.xxhash64(row), F.lit(1 << 40)) < F.lit(int(min(1.0, SAMPLE / total) * (1 << 40)))).select("text")
    counts = sample.mapInArrow(of, "h long").groupBy("h").agg(F.count("*").alias("c")).where(F.col("c") >= COMMON)
    with shuffles_removed(docs.sparkSession):
        got = counts.orderBy(F.desc("c"), "h").limit(MOST_COMMON).toArrow()
    h, c = got.column("h").to_numpy().view(np.uint64), got.column("c").to_numpy()
    order = np.argsort(h)
    return h[order], c[order].astype(np.int64)


def signatures(docs: DataFrame, row: str, simhash: Callable[[np.ndarray, np.ndarray], np.ndarray]) -> DataFrame:
    """(row, doc_id, fp, print, sketch, n, prefix): each text's node, the fingerprint that ``simhash`` makes of its shingles (hashes, offsets of the texts), the size of its set, and its prefix in order; a task tells a node's prefix about once."""
    importable(docs.sparkSession)
    sent = docs.sparkSession.sparkContext.broadcast(common_shingles(docs, row))

    def of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known, times = sent.value
        seen: set[int] = set()
        for batch in batches:
            rows, doc = batch.column("row"), batch.column("doc_id")
            for low, high, data, at in pieces(batch.column("text")):
                own, found = sets(data, at)
                count, fp = np.bincount(own, minlength=high - low), nodes(own, found, high - low)
                prints = simhash(found, np.r_[0, np.cumsum(count)]).view(np.int64)
                often = np.zeros(len(found), np.int64)
                if len(known):
                    place = np.minimum(np.searchsorted(known, found), len(known) - 1)
                    often = np.where(known[place] == found, times[place], 0)
                order = np.lexsort((found, often, own))
                own, found = own[order], found[order]
                new = np.array([h not in seen and not seen.add(h) for h in fp.tolist()], bool)
                if len(seen) > 1 << 20:
                    seen.clear()
                size = np.where(new & (count > 0), count - least(count) + 1, 0)
                use = np.arange(len(own)) - (np.cumsum(count) - count)[own] < size[own]
                prefix = pa.ListArray.from_arrays(pa.array(np.r_[0, np.cumsum(size)].astype(np.int32)), pa.array(found[use].view(np.int64)))
                yield pa.RecordBatch.from_arrays([rows.slice(low, high - low), doc.slice(low, high - low), pa.array(fp), pa.array(prints), sketches(own, found, high - low), pa.array(count.astype(np.int32)), prefix], names=["row", "doc_id", "fp", "print", "sketch", "n", "prefix"])

    plain = docs.select(F.col(row).alias("row"), F.col("doc_id").cast("long").alias("doc_id"), "text")
    return plain.mapInArrow(of, "row struct<f:long,i:long>, doc_id long, fp long, print long, sketch binary, n int, prefix array<long>")


def _runs(batches: Iterator[pa.RecordBatch], names: list[str]) -> Iterator[list[np.ndarray]]:
    """Columns of sorted rows, cut so that no bucket (the first column) is in two pieces; holds one batch and one bucket."""
    held: list[list[np.ndarray]] = []
    for batch in batches:
        now = [batch.column(c).to_numpy(zero_copy_only=False) for c in names]
        if not len(now[0]):
            continue
        cut = int(np.searchsorted(now[0], now[0][-1]))
        if held and (cut or now[0][0] != held[0][0][0]):
            done = cut if now[0][0] == held[0][0][0] else 0
            yield [np.concatenate(x) for x in zip(*held, [x[:done] for x in now], strict=True)]
            if done < cut:
                yield [x[:cut] for x in now]
            held = []
        elif cut:
            yield [x[:cut] for x in now]
        held.append([x[cut:] for x in now])
    if held:
        yield [np.concatenate(x) for x in zip(*held, strict=True)]


def buckets(found: DataFrame) -> DataFrame:
    """(key, fp, n, place): nodes that share a shingle of their prefixes with another."""
    keys = found.select("fp", "n", F.posexplode("prefix").alias("place", "key")).select("key", "n", "fp", "place")
    names = ["key", "n", "fp", "place"]

    def several(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for columns in _runs(batches, names):
            key, _, fp, _ = columns
            first = np.r_[True, (key[1:] != key[:-1]) | (fp[1:] != fp[:-1])]
            columns = [x[first] for x in columns]
            key = columns[0]
            alike = key[1:] == key[:-1]
            use = np.r_[False, alike] | np.r_[alike, False]
            if use.any():
                yield pa.RecordBatch.from_arrays([pa.array(x[use]) for x in columns], names=names)

    return keys.repartition("key").sortWithinPartitions("key", "n", "fp").mapInArrow(several, "key long, n int, fp long, place int")


def _possible(n: np.ndarray, place: np.ndarray, bits: np.ndarray, x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Which pairs can be similar: the shingle they share and those after it are enough, and their sketches are near enough."""
    a, b = n[x].astype(np.int64), n[y].astype(np.int64)
    need = shared_by(a, b)
    ok = np.minimum(a - place[x], b - place[y]) >= need
    some = np.flatnonzero(ok)
    ok[some] = np.bitwise_count(bits[x[some]] ^ bits[y[some]]).sum(axis=1) <= (a + b - 2 * need)[some]
    return ok


def candidate_pairs(rooted: DataFrame, low: int, high: int | None) -> DataFrame:
    """(a, b): of each bucket, all pairs that can be similar, have different roots and stand ``low`` to ``high`` places apart; ``low`` of 1: and each with the first."""
    def of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for key, n, fp, place, root, sketch in _runs(batches, ["key", "n", "fp", "place", "root", "sketch"]):
            edge = np.flatnonzero(np.r_[True, key[1:] != key[:-1]])
            end = np.r_[edge[1:], len(key)]
            bucket = np.repeat(np.arange(len(edge)), end - edge)
            several = (np.maximum.reduceat(root, edge) != np.minimum.reduceat(root, edge))[bucket]
            if not several.any():
                continue
            bits = np.frombuffer(b"".join(sketch.tolist()), np.uint64).reshape(len(key), -1)
            # sorted by size: a partner stands between a text and the last one that is not too large
            reach = np.minimum(end[bucket], np.searchsorted(bucket * (1 << 32) + n, bucket * (1 << 32) + n.astype(np.int64) * WHOLE // PART, side="right"))
            at = np.arange(len(key))
            if high is not None:
                reach = np.minimum(reach, at + high)
            many = np.where(several, np.maximum(0, reach - at - low), 0)
            done, now = np.r_[0, np.cumsum(many)], 0
            while now < len(key):
                to = max(now + 1, int(np.searchsorted(done, done[now] + PAIRS, side="right")) - 1)
                x = np.repeat(at[now:to], many[now:to])
                y = x + low + np.arange(len(x)) - (done[x] - done[now])
                if low == 1:
                    x, y = np.r_[edge[bucket[now:to]], x], np.r_[at[now:to], y]
                apart = root[x] != root[y]
                x, y = x[apart], y[apart]
                ok = _possible(n, place, bits, x, y)
                if ok.any():
                    a, b = np.minimum(fp[x[ok]], fp[y[ok]]), np.maximum(fp[x[ok]], fp[y[ok]])
                    order = np.lexsort((b, a))
                    a, b = a[order], b[order]
                    first = np.r_[True, (a[1:] != a[:-1]) | (b[1:] != b[:-1])]
                    yield pa.RecordBatch.from_arrays([pa.array(a[first]), pa.array(b[first])], names=["a", "b"])
                now = to

    return rooted.repartition("key").sortWithinPartitions("key", "n", "fp").mapInArrow(of, "a long, b long").distinct()


def _class_of(node: str) -> Column:
    """Which of ``MOST_SLICES`` classes a node is of; a slice has one of them or several whole ones."""
    return F.pmod(F.xxhash64(node), F.lit(MOST_SLICES))


def named_by(pairs: DataFrame) -> DataFrame:
    """(fp, partners): the nodes of ``pairs``, and as bits the classes of those nodes ``a`` that they are the ``b`` of."""
    own = pairs.select(F.col("a").alias("fp"), F.lit(0).cast("long").alias("bit"))
    other = pairs.select(F.col("b").alias("fp"), F.call_function("shiftleft", F.lit(1).cast("long"), _class_of("a").cast("int")).alias("bit"))
    return own.unionByName(other).groupBy("fp").agg(F.bit_or("bit").alias("partners"))


def shingle_sets(docs: DataFrame, row: str, found: DataFrame, wanted: DataFrame) -> DataFrame:
    """(fp, partners, shingles): the whole sets of the nodes ``wanted`` (fp, partners)."""
    rows = found.select("fp", "row").join(wanted, "fp").groupBy("fp").agg(F.min("row").alias(row), F.first("partners").alias("partners"))

    def of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            fp, partners = batch.column("fp"), batch.column("partners")
            for low, high, data, at in pieces(batch.column("text")):
                own, shingle = sets(data, at)
                cut = np.searchsorted(own, np.arange(high - low + 1)).astype(np.int32)
                whole = pa.ListArray.from_arrays(pa.array(cut), pa.array(shingle.view(np.int64)))
                yield pa.RecordBatch.from_arrays([fp.slice(low, high - low), partners.slice(low, high - low), whole], names=["fp", "partners", "shingles"])

    return docs.select(row, "text").join(rows.hint("merge"), row).select("fp", "partners", "text").mapInArrow(of, "fp long, partners long, shingles array<long>")


def verified(whole: DataFrame, pairs: DataFrame, whole_of_a: DataFrame | None = None) -> DataFrame:
    """Those of ``pairs`` whose sets (``whole``) are similar, by all their shingles; ``whole_of_a`` has those of the nodes ``a`` where they are fewer."""
    def test(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ok = np.zeros(len(batch), bool)
            for k, (x, y) in enumerate(zip(batch.column("x"), batch.column("y"), strict=True)):
                x, y = x.values.to_numpy(), y.values.to_numpy()
                ok[k] = len(np.intersect1d(x, y, assume_unique=True)) >= shared_by(len(x), len(y))
            yield batch.select(["a", "b"]).filter(pa.array(ok))

    both = pairs.join((whole if whole_of_a is None else whole_of_a).select(F.col("fp").alias("a"), F.col("shingles").alias("x")).hint("merge"), "a").join(whole.select(F.col("fp").alias("b"), F.col("shingles").alias("y")).hint("merge"), "b")
    return both.select("a", "b", "x", "y").mapInArrow(test, "a long, b long")


def verified_in_slices(whole: DataFrame, pairs: DataFrame, bytes_a_set: float) -> DataFrame:
    """``verified``, written, a slice of the nodes ``a`` at a time: every pair is in one slice. Where ``whole`` has ``partners``, a slice moves only the sets that its pairs name."""
    n = min(MOST_SLICES, max(1, -(-int(pairs.count() * bytes_a_set) // SLICE_BYTES)))
    out = None
    for k in range(n):
        mine = lambda c, k=k: F.pmod(_class_of(c), F.lit(n)) == k
        bits = sum(1 << c for c in range(k, MOST_SLICES, n))
        named = whole.where(F.col("partners").bitwiseAND(F.lit(bits)) != 0) if "partners" in whole.columns else whole
        now = written(verified(named, pairs.where(mine("a")), whole.where(mine("fp"))), "similar")
        out = now if out is None else out.unionByName(now)
    return out


def links(docs: DataFrame, row: str, found: DataFrame, close: DataFrame) -> DataFrame:
    """(a, b): links whose components are those of all pairs of nodes that are similar; ``close``: pairs to test first."""
    shared, close = written(buckets(found), "buckets"), written(close, "close")
    sketch = written(found.where(F.size("prefix") > 0).groupBy("fp").agg(F.first("sketch").alias("sketch")), "sketches")
    # sketches are the widest column: rows get theirs by the shuffle that tells their root, and carry it to their bucket only
    all_found, rooted = None, shared.withColumn("root", F.col("fp")).join(sketch.hint("merge"), "fp")
    for low, high in ROUNDS:
        tries = candidate_pairs(rooted, low, high)
        tries = written(tries if all_found is not None else tries.unionByName(close).distinct(), "pairs")
        # sets take more room than the texts: a round has those of the nodes that its pairs name, not of all that share a shingle
        whole, path = written_at(shingle_sets(docs, row, found, named_by(tries)), "sets")
        bytes_a_set = 8 * (whole.agg(F.avg(F.size("shingles"))).first()[0] or 0)
        now = verified_in_slices(whole, tries, bytes_a_set)
        remove(docs.sparkSession, path)
        all_found = now if all_found is None else all_found.unionByName(now)
        if high is not None:
            part = components(all_found).select(F.col("node").alias("fp"), "root")
            rooted = shared.join(part, "fp", "left").withColumn("root", F.coalesce("root", "fp")).join(sketch.hint("merge"), "fp")
    return all_found
