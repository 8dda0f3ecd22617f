"""Benchmark decontamination by SimHash over item-sized windows.

An item is its words (runs of ASCII letters, digits and non-ASCII characters, A-Z as a-z) and their five-word shingles, each
weighted by how often it occurs. A window of a document has the length of an item. A similar one shares so many shingles with the
item that 0.8 of the item's places are known shingles of items of that length; windows with fewer can't be similar to any, and get
no fingerprint. The others get a 64-bit SimHash of their shingles, from sums that slide along the text. Fingerprints of items are
indexed by ``RADIUS + 1`` blocks of bits: two fingerprints within the radius agree on one block at least, so looking each block up finds
every item within the radius. Candidates within it are verified by the exact weighted Jaccard similarity of their shingles (kept up to date along the
text by hashes, then confirmed on the words' bytes); 0.8 or more is a leak. The radius is 3.5 standard deviations above the
distance expected at 0.8. Blocks so narrow let most items of a length through: it is the count of known shingles that keeps windows few.

The benchmark is read in blocks of a bounded number of bytes, each broadcast in turn; documents are never shuffled.
Items under five words are too short to tell from everyday speech and match nothing; null and empty texts match nothing; a
document shorter than an item is one window. Repeated items are reported each. Columns of the documents may have any names, but for
doc_id and text; null ids are kept as they are.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from evq.llm.shared import LOWER, importable, mixed, pieces, spans, word_hashes

SHINGLE = 5
SIMILARITY = 0.8
RADIUS = 20
#: Bytes of benchmark text that are broadcast at once.
BLOCK_BYTES = 16 << 20
_STEP = np.uint64(0x9E3779B97F4A7C15)
_PROBE = 20
_WINDOWS_AT_ONCE = 1 << 15


def shingles(words: np.ndarray) -> np.ndarray:
    """Hashes of five consecutive word hashes; at most n - 4."""
    n = len(words) - SHINGLE + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    out = np.zeros(n, np.uint64)
    for k in range(SHINGLE):
        out = out * _STEP + words[k:k + n]
    return mixed(out)


def simhash(hashes: np.ndarray) -> np.uint64:
    """Fingerprint of some shingle hashes."""
    return sliding_simhash(hashes, np.zeros(1, np.int64), len(hashes))[0]


def sliding_simhash(hashes: np.ndarray, begin: np.ndarray, size: int) -> np.ndarray:
    """Fingerprints of the windows of ``size`` hashes that begin at the places ``begin`` (in order)."""
    out = np.zeros(len(begin), np.uint64)
    bits = lambda low, high: np.unpackbits(hashes[low:high].astype(">u8").view(np.uint8).reshape(-1, 8), axis=1)
    done = 0
    while done < len(begin):
        first = int(begin[done])
        to = int(np.searchsorted(begin, first + _WINDOWS_AT_ONCE))
        last = int(begin[to - 1])
        sums = np.zeros(64, np.int64)
        for low in range(first, first + size, _WINDOWS_AT_ONCE):
            sums += bits(low, min(low + _WINDOWS_AT_ONCE, first + size)).sum(axis=0, dtype=np.int64)
        moves = np.zeros((last - first + 1, 64), np.int64)
        moves[0] = sums
        moves[1:] = bits(first + size, last + size).astype(np.int8) - bits(first, last).astype(np.int8)
        ones = np.cumsum(moves, axis=0)[begin[done:to] - first]
        out[done:to] = np.packbits(2 * ones > size, axis=1).view(">u8").reshape(-1)
        done = to
    return out


def needed(size: int) -> int:
    """How many shingles a window shares at least with a similar item of ``size`` shingles."""
    return -(-4 * size // 5)


def dense_windows(hits: np.ndarray, low: np.ndarray, high: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Begin, length in shingles, and a hit inside, of every window of ``n`` words that holds enough of the shingle places ``hits``.

    ``low`` and ``high``: for each hit, where the words of its text begin and end. A shorter text is one window.
    """
    size, need = n - SHINGLE + 1, needed(n - SHINGLE + 1)
    first = np.arange(len(hits) - need + 1)
    if not len(first):
        return (np.zeros(0, np.int64),) * 3
    a, b = hits[first], hits[first + need - 1]
    ok = (low[first] == low[first + need - 1]) & (b - a < size)
    a, b, bottom, top, first = a[ok], b[ok], low[first][ok], high[first][ok], first[ok]
    begin = np.maximum(bottom, b - size + 1)
    end = np.minimum(a, np.maximum(bottom, top - n))  # of the begins, inclusive
    short = top - bottom < n
    begin, end = np.where(short, bottom, np.minimum(begin, end)), np.where(short, bottom, end)
    many = end - begin + 1
    begin = np.repeat(begin, many) + np.arange(many.sum()) - np.repeat(np.cumsum(many) - many, many)
    begin, index = np.unique(begin, return_index=True)
    some = np.repeat(first, many)[index]
    return begin, np.minimum(begin + n, high[some]) - begin - SHINGLE + 1, some


def weighted_jaccard(a: list[bytes], b: list[bytes]) -> float:
    """Of the five-word shingles of two sequences of words, each weighted by its number of occurrences."""
    x, y = (Counter(tuple(w[i:i + SHINGLE]) for i in range(len(w) - SHINGLE + 1)) for w in (a, b))
    both = sum((x & y).values())
    whole = sum(x.values()) + sum(y.values()) - both
    return both / whole if whole else 0.0


class Blocks:
    """Multi-index over fingerprints: for each block of bits, the items in the order of its value."""

    def __init__(self, prints: np.ndarray, radius: int = RADIUS):
        edges = np.linspace(0, 64, radius + 2).astype(int).tolist()
        self.prints, self.radius = prints, radius
        self.cuts = [(np.uint64(low), np.uint64((1 << (high - low)) - 1)) for low, high in zip(edges, edges[1:], strict=False)]
        self.blocks = []
        for low, mask in self.cuts:
            value = prints >> low & mask
            order = np.argsort(value, kind="stable")
            self.blocks.append((value[order], order))

    def within(self, asked: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(query, item) of all pairs at most ``radius`` bits apart."""
        found = []
        for (low, mask), (values, order) in zip(self.cuts, self.blocks, strict=True):
            want = asked >> low & mask
            first, last = np.searchsorted(values, want), np.searchsorted(values, want, side="right")
            n = last - first
            query = np.repeat(np.arange(len(asked)), n)
            place = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n) + np.repeat(first, n)
            item = order[place]
            near = np.bitwise_count(asked[query] ^ self.prints[item]) <= self.radius
            found.append(query[near] * len(self.prints) + item[near])
        both = np.unique(np.concatenate(found)) if found else np.zeros(0, np.int64)
        return both // max(1, len(self.prints)), both % max(1, len(self.prints))


class Benchmark:
    def __init__(self, ids: list[int], texts: list[str]):
        self.ids, self.words, self.counts, lengths, prints, own = [], [], [], [], [], {}
        for k, text in zip(ids, texts, strict=True):
            data = LOWER[np.frombuffer((text or "").encode(), np.uint8)]
            starts, ends, _ = spans(data, np.array([0, len(data)]), "alnum")
            if len(starts) < SHINGLE:
                continue
            hashes = shingles(word_hashes(data, starts, ends))
            self.counts.append(np.unique(hashes, return_counts=True))
            for h in self.counts[-1][0].tolist():
                own.setdefault(h, set()).add(len(starts))
            self.ids.append(k)
            self.words.append([bytes(data[s:e]) for s, e in zip(starts, ends, strict=True)])
            lengths.append(len(starts))
            prints.append(simhash(hashes))
        lengths = np.array(lengths, np.int64)
        self.keys = np.array(sorted(own), np.uint64)
        self.lengths = [sorted(own[k]) for k in self.keys.tolist()]
        self.probe = np.zeros(1 << _PROBE, bool)
        self.probe[(self.keys >> np.uint64(64 - _PROBE)).astype(np.int64)] = True
        self.by_length = {int(n): (np.flatnonzero(lengths == n), Blocks(np.array(prints, np.uint64)[lengths == n])) for n in np.unique(lengths)}

    def leaks(self, data: np.ndarray, at: np.ndarray) -> list[tuple[int, int, float, int, int]]:
        """(text, item_id, similarity, first word, bits apart): the best window of each text and item."""
        data = LOWER[data]
        starts, ends, words_at = spans(data, at, "alnum")
        if len(starts) < SHINGLE or not len(self.keys):
            return []
        hashes = shingles(word_hashes(data, starts, ends))
        hit = np.flatnonzero(self.probe[(hashes >> np.uint64(64 - _PROBE)).astype(np.int64)])
        where = np.minimum(np.searchsorted(self.keys, hashes[hit]), len(self.keys) - 1)
        ok = self.keys[where] == hashes[hit]
        hit, where = hit[ok], where[ok]
        own = np.searchsorted(words_at, hit, side="right") - 1
        ok = hit + SHINGLE <= words_at[own + 1]
        hit, where, own = hit[ok], where[ok], own[ok]
        by_length: dict[int, list[int]] = {}
        for j, w in enumerate(where.tolist()):
            for n in self.lengths[w]:
                by_length.setdefault(n, []).append(j)
        best: dict[tuple[int, int], tuple[float, int, int]] = {}
        for n, js in by_length.items():
            t = own[js]
            begin, size, some = dense_windows(hit[js], words_at[t], words_at[t + 1], n)
            if not len(begin):
                continue
            items, blocks = self.by_length[n]
            prints, text = np.zeros(len(begin), np.uint64), t[some]
            for m in np.unique(size).tolist():  # of short texts
                mine = np.flatnonzero(size == m)
                prints[mine] = sliding_simhash(hashes, begin[mine], m)
            query, item = blocks.within(prints)
            order = np.lexsort((query, text[query], item))
            query, item = query[order], item[order]
            edge = np.flatnonzero(np.r_[True, (item[1:] != item[:-1]) | (text[query[1:]] != text[query[:-1]])]) if len(query) else []
            for low, high in zip(edge, [*edge[1:], len(query)], strict=True):
                mine, which = query[low:high], int(items[item[low]])
                similar = self.similarities(hashes, begin[mine], size[mine], which)
                for k in np.argsort(-similar, kind="stable").tolist():
                    if similar[k] < SIMILARITY - 1e-12:
                        break
                    q = int(mine[k])
                    b, e = int(begin[q]), int(begin[q] + size[q] + SHINGLE - 1)
                    exact = weighted_jaccard([bytes(data[starts[i]:ends[i]]) for i in range(b, e)], self.words[which])
                    if exact >= SIMILARITY:
                        best[int(text[q]), which] = exact, b - int(words_at[text[q]]), int(np.bitwise_count(prints[q] ^ blocks.prints[item[low]]))
                        break
        return [(t, self.ids[item], *found) for (t, item), found in sorted(best.items())]

    def similarities(self, hashes: np.ndarray, begin: np.ndarray, size: np.ndarray, item: int) -> np.ndarray:
        """Weighted Jaccard similarity of an item and windows of one text, whose shared shingles are counted while they slide."""
        keys, count = self.counts[item]
        total, first, last = int(count.sum()), int(begin[0]), int((begin + size).max())
        part = hashes[first:last]
        where = np.minimum(np.searchsorted(keys, part), len(keys) - 1)
        known = np.where(keys[where] == part, where, -1).tolist()
        count, seen, shared, out = count.tolist(), [0] * len(keys), 0, np.zeros(len(begin))
        low = high = 0
        for j, (b, s) in enumerate(zip((begin - first).tolist(), size.tolist(), strict=True)):
            while low < b:
                if low < high and (k := known[low]) >= 0:
                    seen[k] -= 1
                    shared -= seen[k] < count[k]
                low += 1
            high = max(high, b)
            while high < b + s:
                if (k := known[high]) >= 0:
                    shared += seen[k] < count[k]
                    seen[k] += 1
                high += 1
            out[j] = shared / (total + s - shared)
        return out


def benchmark_blocks(benchmark: DataFrame, most: int = BLOCK_BYTES) -> Iterator[Benchmark]:
    """The benchmark in parts of about ``most`` bytes (one item at least), by a hash of the item."""
    plain = benchmark.select(F.col("item_id").cast("long").alias("item_id"), "text").where("text is not null")
    size = plain.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    n = 1 + 2 * size // most
    for k in range(n):
        part = plain.where(F.pmod(F.xxhash64("item_id", "text"), F.lit(n)) == k).orderBy("item_id", "text").collect()
        if part:
            yield Benchmark([r["item_id"] for r in part], [r["text"] for r in part])


def leaks(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """(doc_id, item_id, similarity, first_word, bits_apart) for each document and item it contains; no others."""
    spark = docs.sparkSession
    importable(spark)
    schema = f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, item_id long, similarity double, first_word long, bits_apart long"
    kind = T.StructType([docs.schema["doc_id"]])
    out = spark.createDataFrame([], schema)
    for held in benchmark_blocks(benchmark):
        sent = spark.sparkContext.broadcast(held)

        def of(batches: Iterator[pa.RecordBatch], sent=sent) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                ids = batch.column("doc_id")
                for low, _, data, at in pieces(batch.column("text")):
                    if found := sent.value.leaks(data, at):
                        text, item, similar, first, apart = zip(*found, strict=True)
                        yield pa.RecordBatch.from_arrays([ids.take(pa.array([low + t for t in text])), pa.array(item, pa.int64()), pa.array(similar, pa.float64()), pa.array(first, pa.int64()), pa.array(apart, pa.int64())], names=["doc_id", "item_id", "similarity", "first_word", "bits_apart"])

        out = out.unionByName(docs.select(kind.fieldNames()[0], "text").mapInArrow(of, schema))
    return out


def clean(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """The rows of ``docs`` that contain no item, all columns as they are."""
    spark = docs.sparkSession
    importable(spark)
    for held in benchmark_blocks(benchmark):
        sent = spark.sparkContext.broadcast(held)

        def of(batches: Iterator[pa.RecordBatch], sent=sent) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                stays = np.ones(batch.num_rows, bool)
                for low, _, data, at in pieces(batch.column("text")):
                    stays[[low + found[0] for found in sent.value.leaks(data, at)]] = False
                yield batch.filter(pa.array(stays))

        docs = docs.mapInArrow(of, docs.schema)
    return docs
