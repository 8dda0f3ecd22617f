"""Language-model scores by a probabilistic suffix tree over words.

Symbols are words (A-Z as a-z, split at white space) and one end a text. The root holds the smoothed unigram
shares (c + 1) / (N + V + 1) of all words of the training texts. A state is a context of one or two words that occurs
more than once, and whose next-symbol distribution diverges from that of its suffix by more than its
description costs (count times divergence above half the logarithm of N for each symbol it keeps). A state keeps the symbols
that follow it more than once, however large the corpus, takes ``DISCOUNT`` off each count, and gives what is left to its suffix,
so distributions sum to one. (A context that occurs once never pays for its description.) Suffixes of states are states. A symbol is scored in the state of the longest suffix before it.

Sizes: all that repeats is kept, which grows with the corpus, and no part of it passes through the driver. ``scored`` sends each place of each text
once, to the bucket of the word before it, where everything is that its tree needs: what follows the word, and what follows it after
each other word. A bucket counts its training places, builds its tree and scores its places; sums by text go back to the block that the texts came from. A
word of over ``HOT`` places has several buckets, by the word before it, and gets what follows it (counted before, by a shuffle of sums) in each; so has
a pair of words of over ``HOT`` places, whose places are dealt anyhow. Such a word is a state without being asked. Word counts are a table that grows with the corpus
and is never collected. Words of at least ``COMMON_SHARE`` (at most 1 / share) are broadcast; other words of a text go by a shuffle to their counts, and no such word
is frequent enough to make a hot key.

``trained`` makes the same tree as a model that can be looked into, cut by a context's last word into parts of about ``PART_PAIRS`` pairs, which the driver holds
one at a time; its pairs are counted by a shuffle (packed, a row a block and bucket). Where pairs must be so
frequent that blocks hide some, there are two passes: what is frequent in the corpus is frequent in a block of it, so blocks
propose and a second pass counts, or all pairs are counted where blocks would propose too much.

Null and empty texts are the end symbol alone. Without training texts every word has probability 1 over 1. Repeated rows are scored each;
only doc_id and text are read, so other columns may have any names. An empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from evq.llm.shared import LOWER, importable, mixed, numbered, owners, pieces, spans, word_hashes, written

COMMON_SHARE = 1e-7
#: Times that a pair, and a context, must occur.
LEAST = 2
#: Pairs of a part of the tree.
PART_PAIRS = 2_000_000
DISCOUNT = 0.75
#: Symbols of text that a block proposes frequent pairs from.
BLOCK = 1 << 21
#: Pairs of a bucket at most, as if no two were the same.
BUCKET_PAIRS = 1 << 20
#: Proposals beyond which pairs are counted by a shuffle of all of them instead.
PROPOSALS = 8_000_000
#: Places after a word, or a pair of words, from which it has several buckets; places of a bucket; rows of the input that a block of places may span.
HOT, BUCKET_PLACES, SPAN = 1 << 20, 1 << 21, 1 << 15
_SHIFT = np.int64(32)


def hashed_words(data: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all words, and the n + 1 offsets of the texts' words."""
    lower = LOWER[data]
    starts, ends, words_at = spans(lower, at, "space")
    return word_hashes(lower, starts, ends).view(np.int64), words_at


def _tally(found: list[tuple[np.ndarray, np.ndarray]]) -> list[tuple[np.ndarray, np.ndarray]]:
    """Several (keys, counts) as one."""
    keys, where = np.unique(np.concatenate([k for k, _ in found]), return_inverse=True)
    return [(keys, np.bincount(where, np.concatenate([c for _, c in found]), len(keys)).astype(np.int64))]


def word_counts(texts: DataFrame) -> DataFrame:
    """(h, c): how often each word occurs, by its hash. Each task sends a word about once."""
    importable(texts.sparkSession)

    def of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        found, size = [], 0
        send = lambda: pa.RecordBatch.from_arrays([pa.array(found[0][0]), pa.array(found[0][1])], names=["h", "c"])
        for batch in batches:
            for _, _, data, at in pieces(batch.column("text")):
                words, count = np.unique(hashed_words(data, at)[0], return_counts=True)
                found.append((words, count))
                size += len(words)
                if size > BLOCK:
                    found = _tally(found)
                    size = len(found[0][0])
                    if size > BLOCK:
                        yield send()
                        found, size = [], 0
        if found:
            found = _tally(found)
            yield send()

    return texts.select("text").mapInArrow(of, "h long, c long").groupBy("h").agg(F.sum("c").alias("c"))


@dataclass
class Words:
    """The common words, sorted by hash; a word's id is its place, the end symbol's is ``end``, others have -1."""

    hashes: np.ndarray
    counts: np.ndarray
    ends: int
    total: int
    distinct: int

    @property
    def end(self) -> int:
        return len(self.hashes)

    def ids(self, words: np.ndarray) -> np.ndarray:
        if not len(self.hashes):
            return np.full(len(words), -1, np.int64)
        at = np.minimum(np.searchsorted(self.hashes, words), len(self.hashes) - 1)
        return np.where(self.hashes[at] == words, at, -1)

    def shares(self) -> np.ndarray:
        return (np.r_[self.counts, self.ends] + 1) / (self.total + self.distinct + 1)

    def sequences(self, data: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Symbols of all texts with their ends, the n + 1 offsets, and the hashes of the words (0 for ends)."""
        words, words_at = hashed_words(data, at)
        n = len(at) - 1
        out_at = words_at + np.arange(n + 1)
        ids, hashes = np.full(out_at[-1], self.end, np.int64), np.zeros(out_at[-1], np.int64)
        place = np.arange(len(words)) + owners(words_at)
        ids[place], hashes[place] = self.ids(words), words
        return ids, out_at, hashes


def _before(ids: np.ndarray, end: int, steps: int) -> np.ndarray:
    """The symbol so many steps before each, -1 where the text has not so many."""
    out = np.full(len(ids), -1, np.int64)
    out[steps:] = ids[:-steps] if len(ids) > steps else ids[:0]
    for k in range(1, steps + 1):
        crossed = np.zeros(len(ids), bool)
        crossed[k:] = ids[:-k] == end
        out[crossed] = -1
    return out


def _grams(ids: np.ndarray, end: int, depth: int) -> tuple[np.ndarray, np.ndarray]:
    """(context, symbol) of every place whose context and symbol are common; contexts of one word or two, packed in a long."""
    one = _before(ids, end, 1)
    context, ok = (one, one >= 0) if depth == 1 else (_before(ids, end, 2) << _SHIFT | one, (one >= 0) & (_before(ids, end, 2) >= 0))
    ok &= ids >= 0
    return context[ok], ids[ok]


def _pairs(context: np.ndarray, symbol: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    order = np.lexsort((symbol, context))
    c, s = context[order], symbol[order]
    first = np.flatnonzero(np.r_[True, (c[1:] != c[:-1]) | (s[1:] != s[:-1])]) if len(c) else np.zeros(0, np.int64)
    return c[first], s[first], np.diff(np.r_[first, len(c)])


def _blocks(batches: Iterator[pa.RecordBatch], words: Words) -> Iterator[np.ndarray]:
    """The symbols of a task's texts in blocks, the last ones of about equal size: a small one would propose whatever it holds. Three blocks are held at most, and a piece."""
    held: list[np.ndarray] = []
    for batch in batches:
        for _, _, data, at in pieces(batch.column("text")):
            held.append(words.sequences(data, at)[0].astype(np.int32))
            if sum(map(len, held)) >= 3 * BLOCK:  # what stays makes a block or two
                n = max(1, int(np.searchsorted(np.cumsum([len(x) for x in held]), BLOCK)))
                yield np.concatenate(held[:n]).astype(np.int64)
                held = held[n:]
    done = np.cumsum([len(x) for x in held])
    if not len(done) or not done[-1]:
        return
    n = -(-int(done[-1]) // BLOCK)
    cut = np.searchsorted(done, done[-1] * np.arange(1, n + 1) / n, side="left") + 1
    for low, high in zip(np.r_[0, cut[:-1]].tolist(), cut.tolist(), strict=True):
        if low < high:
            yield np.concatenate(held[low:high]).astype(np.int64)


def frequent_pairs(texts: DataFrame, words: Words, least: float) -> DataFrame:
    """(depth, context, symbol, c): pairs that occur ``least`` times or more, with exact counts; at most N / least a depth."""
    spark = texts.sparkSession
    sent = spark.sparkContext.broadcast(words)
    share = least / max(1, words.total)

    def proposed(batches: Iterator[pa.RecordBatch], all_of_them: bool) -> Iterator[pa.RecordBatch]:
        """A row for each block and bucket, with the block's pairs of the bucket as arrays; bucket -1 has what the block may hide of a pair."""
        for ids in _blocks(batches, sent.value):
            need = 1 if all_of_them else max(1, int(np.ceil(share * len(ids))))
            found = []
            for depth in (1, 2):
                context, symbol = _grams(ids, sent.value.end, depth)
                names, count = np.unique(context, return_counts=True)
                if depth == 2:  # the context of a frequent pair is frequent in the block too
                    names = names[count >= need]
                    place = np.minimum(np.searchsorted(names, context), max(0, len(names) - 1))
                    ok = names[place] == context if len(names) else np.zeros(len(context), bool)
                    key = place[ok] << _SHIFT | symbol[ok]
                else:
                    key = np.searchsorted(names, context) << _SHIFT | symbol
                key.sort()
                first = np.flatnonzero(np.r_[True, key[1:] != key[:-1]]) if len(key) else np.zeros(0, np.int64)
                n = np.diff(np.r_[first, len(key)])
                key, n = key[first[n >= need]], n[n >= need]
                found.append((np.full(len(key), depth, np.int8), names[key >> _SHIFT], (key & np.int64(0xFFFFFFFF)).astype(np.int32), n.astype(np.int32)))
            columns = [np.concatenate(x) for x in zip(*found, strict=True)]
            bucket = (mixed(columns[1].view(np.uint64) ^ mixed(columns[2].astype(np.uint64))) % np.uint64(buckets)).astype(np.int64)
            order = np.argsort(bucket, kind="stable")
            cut = np.searchsorted(bucket[order], np.arange(buckets + 1)).astype(np.int32)
            full = np.flatnonzero(np.diff(cut))
            cut = np.r_[cut[full], cut[-1:]]
            arrays = [pa.ListArray.from_arrays(pa.array(np.r_[cut, cut[-1]]), pa.array(x[order])) for x in columns]
            yield pa.RecordBatch.from_arrays([pa.array(np.r_[full, -1].astype(np.int32)), pa.array(np.full(len(full) + 1, need - 1, np.int64)), *arrays], names=["bucket", "spare", "depth", "context", "symbol", "c"])

    def summed(key: tuple[pa.Scalar, ...], rows: pa.Table, hidden: int) -> pa.Table:
        """The pairs of a bucket that may be frequent: those counted, with what other blocks may hide."""
        each = [rows.column(k).combine_chunks() for k in ("depth", "context", "symbol", "c")]
        depth, context, symbol, c = (x.flatten().to_numpy(zero_copy_only=False).astype(np.int64) for x in each)
        spare = np.repeat(rows.column("spare").to_numpy(), np.diff(each[0].offsets.to_numpy()))
        order = np.lexsort((symbol, context, depth))
        d, x, s = depth[order], context[order], symbol[order]
        first = np.flatnonzero(np.r_[True, (d[1:] != d[:-1]) | (x[1:] != x[:-1]) | (s[1:] != s[:-1])]) if len(d) else np.zeros(0, np.int64)
        total = np.add.reduceat(c[order], first) if len(d) else np.zeros(0, np.int64)
        known = np.add.reduceat(spare[order], first) if len(d) else np.zeros(0, np.int64)
        ok = total + hidden - known >= least
        return pa.table({"depth": d[first][ok].astype(np.int32), "context": x[first][ok], "symbol": s[first][ok], "c": total[ok]})

    def packed_again(key: tuple[pa.Scalar, ...], rows: pa.Table) -> pa.Table:
        """The frequent pairs of a bucket, in one row."""
        found = summed(key, rows, 0)
        lists = {c: pa.ListArray.from_arrays(pa.array([0, len(found)], pa.int32()), found.column(c).combine_chunks()) for c in found.column_names}
        return pa.table({"bucket": pa.array([key[0].as_py()], pa.int32()), **lists})

    def counted(all_of_them: bool) -> tuple[DataFrame, int]:
        packed = texts.select("text").mapInArrow(lambda b: proposed(b, all_of_them), "bucket int, spare long, depth array<tinyint>, context array<long>, symbol array<int>, c array<int>")
        if all_of_them:  # nothing is hidden: what blocks hold is only shuffled, and what of it is frequent is written
            whole = written(packed.where("bucket >= 0").groupBy("bucket").applyInArrow(packed_again, "bucket int, depth array<int>, context array<long>, symbol array<long>, c array<long>"), "proposed")
            return whole.select(F.explode(F.arrays_zip("depth", "context", "symbol", "c")).alias("p")).select("p.depth", "p.context", "p.symbol", "p.c"), 0
        packed = written(packed, "proposed")
        hidden = packed.where("bucket = -1").agg(F.sum("spare")).first()[0] or 0
        return packed.where("bucket >= 0").groupBy("bucket").applyInArrow(lambda k, t: summed(k, t, hidden), "depth int, context long, symbol long, c long"), hidden

    # a group holds a bucket: as the corpus grows, buckets grow in number and not in size
    buckets = max(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-2 * words.total // BUCKET_PAIRS))
    if share * BLOCK <= 1:
        return counted(True)[0]
    maybe, hidden = counted(False)
    if hidden == 0:
        return maybe
    maybe = written(maybe, "maybe")
    if maybe.count() > PROPOSALS:
        return counted(True)[0]
    wanted = {}
    got = maybe.select("depth", "context", "symbol").toArrow()
    for depth in (1, 2):
        mine = got.column("depth").to_numpy() == depth
        context, symbol = got.column("context").to_numpy()[mine], got.column("symbol").to_numpy()[mine]
        contexts = np.unique(context)
        wanted[depth] = contexts, np.sort(np.searchsorted(contexts, context) << _SHIFT | symbol)
    asked = spark.sparkContext.broadcast(wanted)

    def exact(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = {d: np.zeros(len(k), np.int64) for d, (_, k) in asked.value.items()}
        for ids in _blocks(batches, sent.value):
            for d, (contexts, keys) in asked.value.items():
                if len(keys):
                    context, symbol = _grams(ids, sent.value.end, d)
                    at = np.minimum(np.searchsorted(contexts, context), len(contexts) - 1)
                    ok = contexts[at] == context
                    key = at[ok] << _SHIFT | symbol[ok]
                    at = np.minimum(np.searchsorted(keys, key), len(keys) - 1)
                    total[d] += np.bincount(at[keys[at] == key], minlength=len(keys))
        for d, (contexts, keys) in asked.value.items():
            some = np.flatnonzero(total[d])
            if len(some):
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(some), d, np.int32)), pa.array(contexts[keys[some] >> _SHIFT]), pa.array(keys[some] & np.int64(0xFFFFFFFF)), pa.array(total[d][some])], names=["depth", "context", "symbol", "c"])

    return texts.select("text").mapInArrow(exact, "depth int, context long, symbol long, c long").groupBy("depth", "context", "symbol").agg(F.sum("c").alias("c")).where(F.col("c") >= least)


@dataclass
class Level:
    """States of one depth: their contexts (sorted), the share they leave to their suffix, and their symbols' own shares."""

    contexts: np.ndarray
    left: np.ndarray
    keys: np.ndarray
    own: np.ndarray

    def states(self, context: np.ndarray) -> np.ndarray:
        if not len(self.contexts):
            return np.full(len(context), -1, np.int64)
        at = np.minimum(np.searchsorted(self.contexts, context), len(self.contexts) - 1)
        return np.where(self.contexts[at] == context, at, -1)

    def shares(self, state: np.ndarray, symbol: np.ndarray, below: np.ndarray) -> np.ndarray:
        """Probabilities in the states (where there is one), given those in their suffixes."""
        inside = np.flatnonzero(state >= 0)
        out = below.copy()
        if len(inside):
            s, key = state[inside], state[inside] << _SHIFT | (symbol[inside] & np.int64(0xFFFFFFFF))
            at = np.minimum(np.searchsorted(self.keys, key), len(self.keys) - 1)
            out[inside] = np.where((self.keys[at] == key) & (symbol[inside] >= 0), self.own[at], 0.0) + self.left[s] * below[inside]
        return out


def grown(words: Words, pairs: list[tuple[np.ndarray, np.ndarray, np.ndarray]], sizes: list[tuple[np.ndarray, np.ndarray]], hot: np.ndarray) -> list[Level]:
    """The tree. ``pairs``: by depth, contexts, symbols and counts; ``sizes``: by depth, sorted contexts that may be states and how often they occur; ``hot``: words that are states."""
    root, price = words.shares(), 0.5 * np.log(max(2, words.total))
    levels: list[Level] = []
    for depth, ((context, symbol, count), (may, size)) in enumerate(zip(pairs, sizes, strict=True), 1):
        at = np.minimum(np.searchsorted(may, context), len(may) - 1) if len(may) else np.zeros(len(context), np.int64)
        ok = may[at] == context if len(may) else np.zeros(len(context), bool)
        at, symbol, count = at[ok], symbol[ok], count[ok]
        below = root[symbol]
        if depth == 2:
            below = levels[0].shares(levels[0].states(may[at] & np.int64(0xFFFFFFFF)), symbol, below)
        total = size[at]
        ratio = np.bincount(at, count * np.log(count / total / below), len(may)).astype(float)
        kept = np.bincount(at, minlength=len(may))
        # what the symbols that are not kept lose or gain by the mass that is left for them
        rest, rest_below = size - np.bincount(at, count, len(may)), 1 - np.bincount(at, below, len(may))
        with np.errstate(divide="ignore", invalid="ignore"):
            ratio += np.where(rest > 0, rest * np.log(np.maximum(rest, 1e-12) / np.maximum(size, 1) / np.maximum(rest_below, 1e-12)), 0)
        state = (kept > 0) & ((ratio > price * (kept + 1)) | (depth == 1) & np.isin(may, hot))
        levels.append(_level(may, size, at, symbol, count, state))
        if depth == 2 and len(levels[1].contexts):  # suffixes of states are states
            suffix = np.unique(levels[1].contexts & np.int64(0xFFFFFFFF))
            missing = suffix[levels[0].states(suffix) < 0]
            if len(missing):
                context1, symbol1, count1 = pairs[0]
                may1, size1 = sizes[0]
                ok1 = np.isin(context1, may1)
                at1 = np.searchsorted(may1, context1[ok1])
                has = np.bincount(at1, minlength=len(may1)) > 0
                levels[0] = _level(may1, size1, at1, symbol1[ok1], count1[ok1], has & (np.isin(may1, missing) | np.isin(may1, levels[0].contexts)))
    return levels


def _level(may: np.ndarray, size: np.ndarray, at: np.ndarray, symbol: np.ndarray, count: np.ndarray, state: np.ndarray) -> Level:
    number = np.cumsum(state) - 1
    use = state[at]
    s, own = number[at[use]], (count[use] - DISCOUNT) / size[at[use]]
    key = s << _SHIFT | symbol[use]
    order = np.argsort(key)
    return Level(may[state], 1 - np.bincount(s, own, int(state.sum())), key[order], own[order])


@dataclass
class Tree:
    """The part of the tree whose contexts end in a word with the number ``part`` modulo ``parts``."""

    words: Words
    levels: list[Level]
    part: int = 0
    parts: int = 1

    def probabilities(self, ids: np.ndarray) -> np.ndarray:
        """Of each symbol after those before it; for words that aren't common, the factor of their unigram share. 1 where another part decides."""
        shares = self.words.shares()
        p = np.where(ids >= 0, shares[ids], 1.0)
        end = self.words.end
        one = _before(ids, end, 1)
        p = self.levels[0].shares(np.where(one >= 0, self.levels[0].states(one), -1), ids, p)
        two = _before(ids, end, 2)
        p = self.levels[1].shares(np.where((one >= 0) & (two >= 0), self.levels[1].states(two << _SHIFT | one), -1), ids, p)
        return p if self.parts == 1 else np.where(np.maximum(one, 0) % self.parts == self.part, p, 1.0)


@dataclass
class Model:
    """Words, the table of all word counts (h, c), and the frequent pairs that the tree is built from."""

    words: Words
    counts: DataFrame
    pairs: DataFrame
    least: float
    parts: int

    def tree(self, part: int) -> Tree:
        last = lambda c: F.pmod(F.col(c).bitwiseAND(F.lit(0xFFFFFFFF)), F.lit(self.parts)) == part
        found = self.pairs.where(last("context") | (F.col("depth") == 1) & last("symbol")).toArrow()
        depth, context, symbol, c = (found.column(k).to_numpy() for k in ("depth", "context", "symbol", "c"))
        mine = (context & np.int64(0xFFFFFFFF)) % self.parts == part
        pairs = [(context[mine & (depth == d)], symbol[mine & (depth == d)], c[mine & (depth == d)].astype(float)) for d in (1, 2)]
        often = np.flatnonzero((self.words.counts >= self.least) & (np.arange(self.words.end) % self.parts == part))
        two = (depth == 1) & (symbol != self.words.end) & (symbol % self.parts == part)
        contexts = context[two] << _SHIFT | symbol[two]
        order = np.argsort(contexts)
        sizes = [(often, self.words.counts[often].astype(float)), (contexts[order], c[two][order].astype(float))]
        return Tree(self.words, grown(self.words, pairs, sizes, np.flatnonzero(self.words.counts > HOT)), part, self.parts)


def common_words(texts: DataFrame) -> tuple[Words, DataFrame]:
    """The common words of all ``texts``, and the table of all word counts (h, c)."""
    counts = written(word_counts(texts), "words")
    ends = texts.count()
    n_words, distinct = counts.agg(F.coalesce(F.sum("c"), F.lit(0)), F.count("*")).first()
    total = n_words + ends
    common = counts.where(F.col("c") >= COMMON_SHARE * total).toArrow()  # at most 1 / COMMON_SHARE rows
    hashes, count = common.column("h").to_numpy(), common.column("c").to_numpy()
    order = np.argsort(hashes)
    return Words(hashes[order], count[order], ends, total, distinct + (ends > 0)), counts


def trained(texts: DataFrame) -> Model:
    """A model of all ``texts``."""
    words, counts = common_words(texts)
    pairs = written(frequent_pairs(texts, words, LEAST), "pairs")
    return Model(words, counts, pairs, LEAST, max(1, -(-pairs.count() // PART_PAIRS)))


@dataclass
class Hot:
    """Words of over ``HOT`` places with their first bucket and how many they have, and pairs of words of over ``HOT`` places with how often they occur."""

    words: np.ndarray
    first: np.ndarray
    many: np.ndarray
    pairs: np.ndarray
    sizes: np.ndarray
    calm: int

    def word(self, w: np.ndarray) -> np.ndarray:
        return _found(self.words, w)

    def pair(self, v: np.ndarray, w: np.ndarray) -> np.ndarray:
        return np.where(v >= 0, _found(self.pairs, v << _SHIFT | w), -1)

    def buckets(self, v: np.ndarray, w: np.ndarray, s: np.ndarray, doc: np.ndarray) -> np.ndarray:
        """The bucket of each place: word before the last, last word, symbol, text."""
        out = (mixed(w.astype(np.uint64)) % np.uint64(self.calm)).astype(np.int64)
        at = self.word(w)
        some = np.flatnonzero(at >= 0)
        if len(some):
            v, w, at = v[some], w[some], at[some]
            loose = (v < 0) | (self.pair(v, w) >= 0)  # what follows is counted before, so any bucket of the word will do
            deal = np.where(loose, s[some] << np.int64(20) ^ doc[some], v).view(np.uint64)
            out[some] = self.first[at] + (mixed(deal + np.uint64(1)) % self.many[at].astype(np.uint64)).astype(np.int64)
        return out


def _found(known: np.ndarray, asked: np.ndarray) -> np.ndarray:
    """The place of each in sorted ``known``, or -1."""
    if not len(known):
        return np.full(len(asked), -1, np.int64)
    at = np.minimum(np.searchsorted(known, asked), len(known) - 1)
    return np.where(known[at] == asked, at, -1)


def following(texts: DataFrame, words: Words, contexts: np.ndarray, depth: int) -> DataFrame:
    """(v, w, s, c): how often each symbol follows each of ``contexts`` (sorted; of one word: v is -1), from ``LEAST`` on."""
    sent = texts.sparkSession.sparkContext.broadcast((words, contexts))

    def of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words, contexts = sent.value
        for ids in _blocks(batches, words):
            context, symbol = _grams(ids, words.end, depth)
            at = _found(contexts, context)
            key, n = np.unique(at[at >= 0] << _SHIFT | symbol[at >= 0], return_counts=True)
            context = contexts[key >> _SHIFT]
            v = context >> _SHIFT if depth == 2 else np.full(len(key), -1, np.int64)
            columns = (v, context & np.int64(0xFFFFFFFF), key & np.int64(0xFFFFFFFF))
            yield pa.RecordBatch.from_arrays([*(pa.array(x.astype(np.int32)) for x in columns), pa.array(n)], names=["v", "w", "s", "c"])

    return texts.select("text").mapInArrow(of, "v int, w int, s int, c long").groupBy("v", "w", "s").agg(F.sum("c").alias("c")).where(F.col("c") >= LEAST)


PLACES = "bucket int, f long, base long, v array<int>, w array<int>, s array<int>, doc array<short>, c array<long>"


def hot_of(texts: DataFrame, words: Words) -> tuple[Hot, DataFrame | None]:
    """What is hot in ``texts``, and what follows it, packed (``PLACES``) for each bucket that needs it."""
    spark = texts.sparkSession
    hot = np.flatnonzero(words.counts > HOT)
    calm = max(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-2 * words.total // BUCKET_PLACES))
    many = -(-words.counts[hot] // HOT)
    plan = Hot(hot, calm + np.cumsum(many) - many, many, np.zeros(0, np.int64), np.zeros(0, np.int64), calm)
    if not len(hot):
        return plan, None
    after = written(following(texts, words, hot, 1), "following")
    often = after.where((F.col("c") > HOT) & (F.col("s") != words.end)).collect()  # a HOT-th of the corpus' places at most
    if often:
        pairs = np.array([r["w"] << 32 | r["s"] for r in often], np.int64)
        ok = np.isin(pairs & np.int64(0xFFFFFFFF), hot)
        order = np.argsort(pairs[ok])
        plan.pairs, plan.sizes = pairs[ok][order], np.array([r["c"] for r in often], np.int64)[ok][order]
        if len(plan.pairs):
            after = after.unionByName(written(following(texts, words, plan.pairs, 2), "following"))
    buckets = spark.createDataFrame(list(zip(hot.tolist(), plan.first.tolist(), many.tolist(), strict=True)), "w int, first int, many int")
    packed = after.join(F.broadcast(buckets), "w").groupBy("w", "first", "many", F.pmod(F.xxhash64("v", "s"), F.lit(64)).alias("p")).agg(*(F.collect_list(x).alias(f"{x}s") for x in ("v", "s", "c")))
    return plan, packed.select(
        F.explode(F.sequence(F.col("first"), F.col("first") + F.col("many") - 1)).alias("bucket"), F.lit(0).cast("long").alias("f"), F.lit(-1).cast("long").alias("base"), F.col("vs").alias("v"),
        F.transform("vs", lambda _: F.col("w")).alias("w"), F.col("ss").alias("s"), F.array().cast("array<short>").alias("doc"), F.col("cs").alias("c"))


def places(plain: DataFrame, words: Words, plan: Hot) -> DataFrame:
    """``PLACES``: a row for each block of texts and bucket, with the places of the texts whose word before is common, in order. A text is its row's offset, times two, and one more if it is learned from."""
    sent = plain.sparkSession.sparkContext.broadcast((words, plan))

    def packed(held: list[tuple[np.ndarray, np.ndarray]], f: int, base: int) -> pa.RecordBatch:
        words, plan = sent.value
        ids, doc = (np.concatenate(x) for x in zip(*held, strict=True))
        w, v = _before(ids, words.end, 1), _before(ids, words.end, 2)
        use = np.flatnonzero(w >= 0)
        v, w, s, doc = v[use], w[use], ids[use], doc[use]
        bucket = plan.buckets(v, w, s, doc)
        order = np.lexsort((s, v, w, bucket))
        bucket = bucket[order]
        first = np.flatnonzero(np.r_[True, bucket[1:] != bucket[:-1]]) if len(bucket) else np.zeros(0, np.int64)
        edges = pa.array(np.r_[first, len(bucket)].astype(np.int32))
        n = len(first)
        lists = [pa.ListArray.from_arrays(edges, pa.array(x[order].astype(np.int32))) for x in (v, w, s)]
        lists.append(pa.ListArray.from_arrays(edges, pa.array(doc[order].astype(np.uint16).view(np.int16))))
        none = pa.ListArray.from_arrays(pa.array(np.zeros(n + 1, np.int32)), pa.array(np.zeros(0, np.int64)))
        return pa.RecordBatch.from_arrays([pa.array(bucket[first].astype(np.int32)), pa.array(np.full(n, f, np.int64)), pa.array(np.full(n, base, np.int64)), *lists, none], names=["bucket", "f", "base", "v", "w", "s", "doc", "c"])

    def of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words, _ = sent.value
        held, size, f, base = [], 0, 0, 0
        for batch in batches:
            row = batch.column("row")
            files, place = (row.field(k).to_numpy() for k in (0, 1))
            learn = batch.column("learn").to_numpy(zero_copy_only=False).astype(np.int64)
            for low, high, data, at in pieces(batch.column("text")):
                ids, ids_at, _ = words.sequences(data, at)
                while low < high:  # texts of one file, near each other
                    if not held:
                        f, base = int(files[low]), int(place[low])
                    near = (files[low:high] == f) & (place[low:high] >= base) & (place[low:high] < base + SPAN)
                    to = high if near.all() else low + int(np.argmin(near))
                    if to > low:
                        n = np.diff(ids_at[:to - low + 1])
                        own = np.repeat((place[low:to] - base) * 2 + learn[low:to], n)
                        held.append((ids[:ids_at[to - low]], own))
                        size += len(own)
                        ids, ids_at, low = ids[ids_at[to - low]:], ids_at[to - low:] - ids_at[to - low], to
                    if size >= BLOCK or low < high:
                        yield packed(held, f, base)
                        held, size = [], 0
        if held:
            yield packed(held, f, base)

    return plain.select("row", "learn", "text").mapInArrow(of, PLACES)


def place_scores(packed: DataFrame, words: Words, plan: Hot) -> DataFrame:
    """(row, score): of each text with places in ``packed``, the sum of the log10 probabilities of its places, by the tree of those that are learned from."""
    sent = packed.sparkSession.sparkContext.broadcast((words, plan))

    def bucket(key: tuple[pa.Scalar, ...], rows: pa.Table) -> pa.Table:
        words, plan = sent.value
        flat = lambda name: rows.column(name).combine_chunks().flatten().to_numpy().astype(np.int64)
        v, w, s, c = flat("v"), flat("w"), flat("s"), flat("c")
        n = np.diff(rows.column("v").combine_chunks().offsets.to_numpy())
        base = rows.column("base").to_numpy()
        told = np.repeat(base < 0, n)
        given = tuple(x[told] for x in (v, w, s)) + (c,)
        v, w, s = v[~told], w[~told], s[~told]
        doc = rows.column("doc").combine_chunks().flatten().to_numpy().view(np.uint16).astype(np.int64)
        learn = doc % 2 == 1
        two = np.where(v >= 0, v << _SHIFT | w, -1)
        pairs, sizes = [], []
        for depth, context, counted in ((1, w, plan.word(w) >= 0), (2, two, (two < 0) | (plan.pair(v, w) >= 0))):
            mine = learn & ~counted
            x, y, many = _pairs(context[mine], s[mine])
            own = given[0] < 0 if depth == 1 else given[0] >= 0
            told_context = given[1][own] if depth == 1 else given[0][own] << _SHIFT | given[1][own]
            first = np.flatnonzero(np.r_[True, x[1:] != x[:-1]]) if len(x) else np.zeros(0, np.int64)
            may, size = x[first], np.add.reduceat(many, first) if len(first) else np.zeros(0, np.int64)
            more = np.unique(told_context)
            may, size = np.r_[may, more], np.r_[size, words.counts[more] if depth == 1 else plan.sizes[plan.pair(more >> _SHIFT, more & np.int64(0xFFFFFFFF))]]
            order = np.argsort(may)
            order = order[size[order] >= LEAST]
            sizes.append((may[order], size[order].astype(float)))
            ok = (many >= LEAST) & (y >= 0)
            pairs.append((np.r_[x[ok], told_context], np.r_[y[ok], given[2][own]], np.r_[many[ok], given[3][own]].astype(float)))
        levels = grown(words, pairs, sizes, plan.words)
        p = levels[0].shares(levels[0].states(w), s, np.where(s >= 0, words.shares()[s], 1.0))
        p = np.log10(levels[1].shares(np.where(two >= 0, levels[1].states(two), -1), s, p))
        at, docs, sums, cut, names = 0, [], [], [0], []
        for k in np.flatnonzero(base >= 0).tolist():
            text = doc[at:at + n[k]] >> 1
            total = np.bincount(text, p[at:at + n[k]])
            some = np.flatnonzero(np.bincount(text))
            docs.append(some.astype(np.int16))
            sums.append(total[some])
            cut.append(cut[-1] + len(some))
            names.append(k)
            at += n[k]
        lists = [pa.ListArray.from_arrays(pa.array(np.array(cut, np.int32)), pa.array(np.concatenate(x) if x else np.zeros(0, t))) for x, t in ((docs, np.int16), (sums, np.float64))]
        return pa.table({"f": rows.column("f").take(names), "base": rows.column("base").take(names), "doc": lists[0], "score": lists[1]})

    def block(key: tuple[pa.Scalar, ...], rows: pa.Table) -> pa.Table:
        f, base = (x.as_py() for x in key)
        text, score = (rows.column(x).combine_chunks().flatten().to_numpy() for x in ("doc", "score"))
        some = np.flatnonzero(np.bincount(text))
        row = pa.StructArray.from_arrays([pa.array(np.full(len(some), f, np.int64)), pa.array(some + base)], names=["f", "i"])
        return pa.table({"row": row, "score": np.bincount(text, score)[some]})

    back = packed.groupBy("bucket").applyInArrow(bucket, "f long, base long, doc array<short>, score array<double>")
    return back.groupBy("f", "base").applyInArrow(block, "row struct<f:long,i:long>, score double")


def scored(docs: DataFrame, training: Column) -> DataFrame:
    """For every row of ``docs``: doc_id, n_tokens, n_known, train_tokens, base_score and score (log10); learns from the rows that ``training`` marks."""
    spark = docs.sparkSession
    importable(spark)
    texts = docs.where(training).select("text")
    words, counts = common_words(texts)
    sent = spark.sparkContext.broadcast(words)
    kind = docs.schema["doc_id"].dataType.simpleString()

    def of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words = sent.value
        shares, end = np.log10(words.shares()), words.end
        for batch in batches:
            row, doc = batch.column("row"), batch.column("doc_id")
            for low, high, data, at in pieces(batch.column("text")):
                ids, ids_at, hashes = words.sequences(data, at)
                own, n = owners(ids_at), high - low
                known = ids >= 0
                each = np.where(known, shares[ids], 0.0)
                base = np.bincount(own, each, n)
                score = np.bincount(own, np.where(_before(ids, end, 1) < 0, each, 0.0), n)  # other places are scored in their buckets
                n_known = np.bincount(own, known & ((ids != end) | (words.ends > 0)), n).astype(np.int64)
                # each other word once a text
                rare = np.flatnonzero(~known)
                o, h, times = _pairs(own[rare], hashes[rare])
                cut = np.searchsorted(o, np.arange(n + 1)).astype(np.int32)
                lists = [pa.ListArray.from_arrays(pa.array(cut), pa.array(x)) for x in (h, times.astype(np.int64))]
                yield pa.RecordBatch.from_arrays([row.slice(low, n), doc.slice(low, n), pa.array(np.diff(ids_at)), pa.array(n_known), pa.array(base), pa.array(score), *lists], names=["row", "doc_id", "n_tokens", "n_known", "base", "score", "rare", "times"])

    schema = f"row struct<f:long,i:long>, doc_id {kind}, n_tokens long, n_known long, base double, score double, rare array<long>, times array<long>"
    plain = numbered(docs.select("doc_id", "text", F.coalesce(training, F.lit(False)).alias("learn"))).select(F.col("evq_row").alias("row"), "doc_id", "text", "learn")
    first = written(plain.select("row", "doc_id", "text").mapInArrow(of, schema), "scores")
    plan, told = hot_of(texts, words)
    packed = places(plain, words, plan)
    added = written(place_scores(packed if told is None else packed.unionByName(told), words, plan), "place_scores")
    spread = first.select("row", F.explode(F.arrays_zip("rare", "times")).alias("r")).select("row", F.col("r.rare").alias("h"), F.col("r.times").alias("times"))
    size = words.total + words.distinct + 1
    met = spread.join(counts, "h", "left").select("row", F.when(F.col("c") > 0, F.col("times")).otherwise(0).alias("n"), (F.col("times") * F.log10((F.coalesce("c", F.lit(0)) + 1) / F.lit(float(size)))).alias("s"))
    rest = met.groupBy("row").agg(F.sum("n").alias("rare_known"), F.sum("s").alias("rare_score"))
    zero = lambda c: F.coalesce(F.col(c), F.lit(0))
    return first.join(added.withColumnRenamed("score", "added"), "row", "left").join(rest, "row", "left").select(
        "doc_id", "n_tokens", (F.col("n_known") + zero("rare_known")).alias("n_known"), F.lit(words.total).cast("long").alias("train_tokens"),
        (F.col("base") + zero("rare_score")).alias("base_score"), (F.col("score") + zero("added") + zero("rare_score")).alias("score"))
