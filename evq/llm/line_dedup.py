"""Line deduplication: a segment-partition edit join.

Lines are linked when their edit distance (insert, delete, substitute a code point) is at most their threshold: one edit from 10
code points on, two from 20 on, then one for every ``EDIT_POINTS`` code points, but ``MOST_EDITS`` at most (eight; groups of near copies
have a link for every two of their lines, README has the figures); none below 10 (equal lines only). Of two lengths the shorter one's threshold counts. Lengths are dealt into bands of one threshold k each. A line's first
code points are cut into k + 1 segments whose size its band tells; a line within the threshold of it contains one of them
unchanged, at a place that the lengths and the edits before and after the segment confine (with i segments before it, exactly i edits
stand before the first such one). So each distinct line announces its segments and probes, for its own band and for the shorter one
beside it, the substrings that could be one; keys hold band, segment and content. Pairs that meet must agree on most of a sketch, the
parities of their bigrams in 64 classes (an edit changes four at most), and are then verified by bit-parallel edit distance, banded to
the threshold, for many pairs at once.

Only hashes and sketches meet, packed by key's block, in one shuffle; texts of lines move only for pairs that met. Blocks are worked
on one by one. A key that over ``HOT`` rows share is left to a second step, which deals its announcements and probes into tiles of
bounded size; all its pairs are looked at there, and none is lost. Equal lines take part as one. A line is named by 128 bits
of its bytes. Classes are the connected components of the links; of each class the line with the smallest document id (null last),
then row and number, stays.

Lines end at newlines (a carriage return before one is white space of the line). A null or empty text is one empty line, and
empty lines are never dropped. Documents of any length and repeated rows are worked on whole; only doc_id and text are read, other
columns may have any names. An empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from evq.llm.graph import components
from evq.llm.shared import free_name, importable, looked_up, mixed, numbered, pieces, span_hashes, written

#: Code points from which one edit and two edits are allowed; code points that allow one more, and the most edits.
ONE_EDIT, TWO_EDITS, EDIT_POINTS, MOST_EDITS = 10, 20, 64, 8
#: Where bands of lengths begin: wherever the threshold grows, and at lengths that widen by a fifth before and after that.
BANDS = [10, 12, 14, 17, 20, 24, 29, 35, 42, 52, 66, 84, 110, 150, *range(3 * EDIT_POINTS, (MOST_EDITS + 1) * EDIT_POINTS, EDIT_POINTS)]
while BANDS[-1] < 1 << 40:
    BANDS.append(BANDS[-1] * 6 // 5)
BANDS = np.array(BANDS, np.int64)
#: Lines that met up to which their hashes are broadcast to fetch their texts.
FEW = 1_000_000
#: Pairs of keys that are compared at once, and code points of pairs that are verified at once.
PAIRS, POINTS = 1 << 20, 1 << 21
#: Classes' parities that an edit changes at most: two bigrams go and two come.
FLIPS = 4
#: Rows of a block from which hot keys are looked for, rows that make a key hot, and rows of a tile's side.
BLOCK_ROWS, HOT, TILE = 1 << 20, 1 << 15, 1 << 14
#: Keys that a task holds before it sends them, and blocks of keys for each partition.
HELD_KEYS, BLOCKS = 1 << 19, 8


def threshold(n):
    n = np.asarray(n)
    return np.where(n >= TWO_EDITS, np.clip(n // EDIT_POINTS, 2, MOST_EDITS), np.where(n >= ONE_EDIT, 1, 0))


def lines_of(data: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Start and end of each line, and the text it belongs to."""
    breaks = np.flatnonzero(data == 10)
    begin = np.concatenate([at[:-1], breaks + 1])
    own = np.concatenate([np.arange(len(at) - 1), np.searchsorted(at, breaks, side="right") - 1])
    order = np.lexsort((begin, own))
    begin, own = begin[order], own[order]
    last = np.r_[own[1:] != own[:-1], True]
    end = np.where(last, at[own + 1], np.r_[begin[1:], 0] - 1)
    return begin, end, own


def line_keys(data: np.ndarray, begin: np.ndarray, end: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(line, key, role) of lines of ``ONE_EDIT`` or more code points that stand in flat UTF-8 bytes, and all lines' sketches.

    A role is twice the threshold, and one more for probes.
    """
    lead = np.flatnonzero((data & 0xC0) != 0x80)  # first byte of each code point
    place = np.r_[lead, len(data)]
    first, n = np.searchsorted(lead, begin), np.searchsorted(lead, end) - np.searchsorted(lead, begin)
    codes = np.frombuffer(data.tobytes().decode("utf-8", errors="replace").encode("utf-32-le"), np.uint32).astype(np.uint64)
    bits = np.uint64(1) << (mixed(codes[:-1] << np.uint64(32) | codes[1:]) >> np.uint64(58))
    sketches = np.zeros(len(begin), np.uint64)
    some = np.flatnonzero(n >= 2)
    if len(some):
        edges = np.stack([first[some], first[some] + n[some] - 1], axis=1).ravel()
        sketches[some] = np.bitwise_xor.reduceat(np.r_[bits, np.uint64(0)], edges)[::2]
    out = []

    def put(which: np.ndarray, band: np.ndarray, i: int, start: np.ndarray, size: np.ndarray, edits: np.ndarray, probing: bool) -> None:
        at = first[which] + start
        out.append((which, place[at], place[at + size], band * 16 + i, (2 * edits + probing).astype(np.int8)))

    lines = np.flatnonzero(n >= ONE_EDIT)
    own = np.searchsorted(BANDS, n[lines], side="right") - 1
    for back in (0, 1):
        band, which = own - back, lines
        use = band >= 0
        band, which = band[use], which[use]
        edits = threshold(BANDS[band])
        longest = BANDS[band + 1] - 1  # of the band
        use = n[which] - longest <= edits
        band, which, edits, longest = band[use], which[use], edits[use], longest[use]
        least, most = np.maximum(0, n[which] - longest), np.minimum(edits, n[which] - BANDS[band])  # how much shorter the other is
        size = BANDS[band] // (edits + 1)
        for i in range(MOST_EDITS + 1):
            has = edits >= i
            if not back:
                put(which[has], band[has], i, i * size[has], size[has], edits[has], False)
            for shift in range(-i, i + 1):
                start = i * size + shift
                ok = has & (shift >= least - (edits - i)) & (shift <= most + edits - i) & (start >= 0) & (start + size <= n[which])
                if ok.any():
                    put(which[ok], band[ok], i, start[ok], size[ok], edits[ok], True)
    which, s, e, tag, role = (np.concatenate(x) for x in zip(*out, strict=True))
    keys = mixed(span_hashes(data, s, e) + mixed(tag.astype(np.uint64) + np.uint64(1)))
    return which, keys.view(np.int64), role, sketches


def meeting(key: np.ndarray, line: np.ndarray, sketch: np.ndarray, role: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(a, b) of lines one of which probes for a segment of the other, with sketches near enough; a < b, without repeats in a piece."""
    probing = role % 2 == 1
    home = np.flatnonzero(~probing)
    home = home[np.argsort(key[home], kind="stable")]
    ask = np.flatnonzero(probing)
    low = np.searchsorted(key[home], key[ask])
    n = np.searchsorted(key[home], key[ask], side="right") - low
    ask, low, n = ask[n > 0], low[n > 0], n[n > 0]
    done = np.r_[0, np.cumsum(n)]
    at = 0
    while at < len(ask):
        to = max(at + 1, int(np.searchsorted(done, done[at] + PAIRS, side="right")) - 1)
        many = n[at:to]
        x = np.repeat(ask[at:to], many)
        y = home[np.arange(many.sum()) - np.repeat(np.cumsum(many) - many, many) + np.repeat(low[at:to], many)]
        near = (line[x] != line[y]) & (np.bitwise_count(sketch[x] ^ sketch[y]) <= FLIPS * (role[x] >> 1))
        x, y = line[x[near]], line[y[near]]
        a, b = np.minimum(x, y), np.maximum(x, y)
        order = np.lexsort((b, a))
        a, b = a[order], b[order]
        once = np.r_[True, (a[1:] != a[:-1]) | (b[1:] != b[:-1])] if len(a) else np.zeros(0, bool)
        if len(a):
            yield a[once], b[once]
        at = to


def _padded(codes: np.ndarray, start: np.ndarray, size: np.ndarray, width: int, margin: int) -> np.ndarray:
    """Rows of code points with ``margin`` blanks before and after."""
    place = np.arange(width)[None, :]
    out = np.zeros((len(start), width + 2 * margin), np.uint32)
    inside = place < size[:, None]
    out[:, margin:margin + width][inside] = codes[(start[:, None] + place)[inside]] + 1
    return out


def _close(x: np.ndarray, y: np.ndarray, nx: np.ndarray, ny: np.ndarray, most: int) -> np.ndarray:
    """Which rows of ``x`` (no longer ones) are within ``most`` edits of those of ``y``, both padded by ``most``.

    Bit d of reached[e] is the diagonal d - most of the edit graph with e edits; the diagonals in a band of 2 * most + 1 are one word.
    """
    full = np.uint32((1 << (2 * most + 1)) - 1)
    found = np.zeros(len(x), bool)
    rows, step = np.arange(len(x)), 0
    one = np.uint32(1)
    reached = [np.full(len(x), 1 << most, np.uint32)]
    for _ in range(most):
        reached.append(reached[-1] | reached[-1] << one & full)
    while len(rows):
        ended = nx[rows] == step
        if ended.any():
            found[rows[ended]] = reached[most][ended] >> (ny[rows[ended]] - nx[rows[ended]] + most).astype(np.uint32) & one
        alive = ~ended & (reached[most] != 0)
        if not alive.all():
            rows, reached = rows[alive], [r[alive] for r in reached]
        if not len(rows):
            break
        now, same = x[rows, most + step], np.zeros(len(rows), np.uint32)
        for d in range(2 * most + 1):
            same |= (y[rows, step + d] == now).astype(np.uint32) << np.uint32(d)
        before, reached = reached, []
        for e in range(most + 1):
            bits = before[e] & same
            if e:
                bits = bits | before[e - 1] | before[e - 1] >> one | reached[e - 1] << one
            reached.append(bits & full)
        step += 1
    return found


def within(a: list[str], b: list[str], most: np.ndarray) -> np.ndarray:
    """Which pairs of strings are at most ``most`` edits apart."""
    ok = np.zeros(len(a), bool)
    sizes = [np.array([len(x) for x in side], np.int64) for side in (a, b)]
    swap = sizes[0] > sizes[1]
    at, flat = [], []
    for side, n in zip((a, b), sizes, strict=True):
        at.append(np.cumsum(n) - n)
        flat.append(np.frombuffer("".join(side).encode("utf-32-le", errors="surrogatepass"), np.uint32))
    shift = len(flat[0])
    codes = np.concatenate(flat)
    at[1] = at[1] + shift
    x, y = np.where(swap, at[1], at[0]), np.where(swap, at[0], at[1])
    nx, ny = np.minimum(*sizes), np.maximum(*sizes)
    for k in np.unique(most).tolist():
        mine = np.flatnonzero((most == k) & (ny - nx <= k))
        mine = mine[np.argsort(ny[mine], kind="stable")]
        done = 0
        while done < len(mine):
            room = np.arange(1, len(mine) - done + 1) * (ny[mine[done:]] + 2 * k + 1)
            some = mine[done:done + max(1, int(np.searchsorted(room, POINTS, side="right")))]
            done += len(some)
            px, py, nxs, nys = x[some], y[some], nx[some], ny[some]
            width = int(nys.max()) + 1
            u, v = _padded(codes, px, nxs, width, 0), _padded(codes, py, nys, width, 0)
            lead = np.argmax(u != v, axis=1)  # both are blank behind their ends, so equal rows have no such place
            equal = (nxs == nys) & (u == v).all(axis=1)
            lead = np.where(equal, nxs, np.minimum(lead, nxs))
            # what both end with, behind what they begin with
            back = np.arange(width)[None, :]
            tail_u, tail_v = np.maximum(nxs[:, None] - 1 - back, 0), np.maximum(nys[:, None] - 1 - back, 0)
            differ = (codes[np.minimum(px[:, None] + tail_u, len(codes) - 1)] != codes[np.minimum(py[:, None] + tail_v, len(codes) - 1)]) | (back >= (nxs - lead)[:, None])
            tail = np.argmax(differ, axis=1)
            nxs, nys = nxs - lead - tail, nys - lead - tail
            wide = int(nys.max()) if len(nys) else 0
            ok[some] = _close(_padded(codes, px + lead, nxs, wide, k), _padded(codes, py + lead, nys, wide + k, k), nxs, nys, k)
    return ok


def line_id(line: Column) -> Column:
    """128 bits of the line's bytes."""
    return F.unhex(F.md5(line))


def lines(docs: DataFrame) -> DataFrame:
    """(row, doc_id, number, points, line): each line of each row, by a hash of its bytes."""
    text = F.posexplode(F.split(F.coalesce("text", F.lit("")), "\n", -1)).alias("number", "line")
    return numbered(docs.select("doc_id", "text")).select(F.col("evq_row").alias("row"), "doc_id", "text").select("row", "doc_id", text).select(
        "row", "doc_id", "number", F.length("line").alias("points"), line_id(F.col("line")).alias("line"))


def _distinct_lines(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]]:
    """Bytes, starts, ends and hashes (half of XXH3's 128 bits) of lines that may have neighbours, each about once a task."""
    seen: set[int] = set()
    for batch in batches:
        for _, _, data, at in pieces(batch.column("text")):
            begin, end, _ = lines_of(data, at)
            long = end - begin >= ONE_EDIT
            begin, end = begin[long], end[long]
            raw = data.tobytes()
            hashes = [xxhash.xxh3_128_intdigest(raw[s:e]) for s, e in zip(begin.tolist(), end.tolist(), strict=True)]
            new = [k for k, h in enumerate(hashes) if h not in seen and not seen.add(h)]
            if len(seen) > 1 << 20:
                seen.clear()
            yield data, begin[new], end[new], np.array([hashes[k] & 0xFFFFFFFFFFFFFFFF for k in new], np.uint64).view(np.int64)


PACKED = "block int, key array<long>, line array<long>, sketch array<long>, role array<tinyint>"
COLUMNS = ["key", "line", "sketch", "role"]


def _packed(columns: list[np.ndarray], blocks: int) -> pa.RecordBatch:
    """A row for each block of keys, with its rows as arrays."""
    block = (mixed(columns[0].view(np.uint64)) % np.uint64(blocks)).astype(np.int32)
    order = np.argsort(block, kind="stable")
    cut = np.searchsorted(block[order], np.arange(blocks + 1)).astype(np.int32)
    full = np.flatnonzero(np.diff(cut))
    edges = pa.array(np.r_[cut[full], cut[-1:]])
    return pa.RecordBatch.from_arrays([pa.array(full.astype(np.int32)), *(pa.ListArray.from_arrays(edges, pa.array(x[order])) for x in columns)], names=["block", *COLUMNS])


def _split_hot(held: list[list[np.ndarray]], hot: np.ndarray) -> tuple[list[np.ndarray], list[np.ndarray], np.ndarray]:
    """The rows of a block that are of no hot key, those that are, and the hot keys: ``hot`` and those with over ``HOT`` rows."""
    columns = [np.concatenate(x) for x in zip(*held, strict=True)]
    keys, n = np.unique(columns[0], return_counts=True)
    hot = np.union1d(hot, keys[n > HOT])
    is_hot = np.isin(columns[0], hot)
    return [x[~is_hot] for x in columns], [x[is_hot] for x in columns], hot


def met(docs: DataFrame) -> DataFrame:
    """(a, b): hashes of lines that share a segment and most of their sketches, each pair once."""
    spark = docs.sparkSession
    importable(spark)
    blocks = BLOCKS * int(spark.conf.get("spark.sql.shuffle.partitions"))

    def announce(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, size = [], 0
        for data, begin, end, hashes in _distinct_lines(batches):
            which, keys, role, sketches = line_keys(data, begin, end)
            held.append([keys, hashes[which], sketches.view(np.int64)[which], role])
            size += len(keys)
            if size > HELD_KEYS:
                yield _packed([np.concatenate(x) for x in zip(*held, strict=True)], blocks)
                held, size = [], 0
        if size:
            yield _packed([np.concatenate(x) for x in zip(*held, strict=True)], blocks)

    def met_in(columns: list[np.ndarray]) -> Iterator[pa.RecordBatch]:
        key, line, sketch, role = columns
        for a, b in meeting(key, line, sketch.view(np.uint64), role):
            none = pa.nulls(len(a), pa.int64())
            yield pa.RecordBatch.from_arrays([pa.array(a), pa.array(b), none, pa.nulls(len(a), pa.int8())], names=["a", "b", "key", "role"])

    def left_over(columns: list[np.ndarray]) -> Iterator[pa.RecordBatch]:
        key, line, sketch, role = columns
        if len(key):
            yield pa.RecordBatch.from_arrays([pa.array(line), pa.array(sketch), pa.array(key), pa.array(role)], names=["a", "b", "key", "role"])

    def meet(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Blocks come one after the other; rows of hot keys are handed back (a: line, b: sketch)."""
        now, held, size, hot, none = -1, [], 0, np.zeros(0, np.int64), np.zeros(0, np.int64)
        for batch in batches:
            for k, block in enumerate(batch.column("block").to_pylist()):
                if block != now:
                    if held:
                        calm, rest, _ = _split_hot(held, hot)
                        yield from left_over(rest)
                        yield from met_in(calm)
                    now, held, size, hot = block, [], 0, none
                held.append([batch.column(c)[k].values.to_numpy(zero_copy_only=False) for c in COLUMNS])
                size += len(held[-1][0])
                if size > BLOCK_ROWS:
                    calm, rest, hot = _split_hot(held, hot)
                    yield from left_over(rest)
                    held, size = [calm], max(0, len(calm[0]) - BLOCK_ROWS // 2)
        if held:
            calm, rest, _ = _split_hot(held, hot)
            yield from left_over(rest)
            yield from met_in(calm)

    packed = docs.select("text").mapInArrow(announce, PACKED)
    first = written(packed.repartition("block").sortWithinPartitions("block").mapInArrow(meet, "a long, b long, key long, role tinyint"), "meeting")
    pairs = first.where("key is null").select("a", "b")
    hot = first.where("key is not null").select("key", F.col("a").alias("line"), F.col("b").alias("sketch"), "role")
    sizes = hot.groupBy("key").agg(F.count("*").alias("n")).collect()  # a row for each hot key: at most a HOT-th of the rows
    if sizes:
        pairs = pairs.unionByName(_tiled(hot, spark.createDataFrame([(r["key"], -(-r["n"] // TILE)) for r in sizes], "key long, tiles int")))
    return pairs.distinct()


def _tiled(hot: DataFrame, sizes: DataFrame) -> DataFrame:
    """(a, b) that meet at hot keys: announcements and probes of a key are dealt into so many parts each, and every two of them are a tile."""
    def of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, held = None, []
        for batch in batches:
            tile, columns = batch.column("tile").to_numpy(zero_copy_only=False), [batch.column(c).to_numpy(zero_copy_only=False) for c in COLUMNS]
            edge = np.flatnonzero(np.r_[True, (tile[1:] != tile[:-1]) | (columns[0][1:] != columns[0][:-1])]) if len(tile) else []
            for low, high in zip(edge, [*edge[1:], len(tile)], strict=True):
                if (mark := (columns[0][low], tile[low])) != now:
                    yield from of_tile(held)
                    now, held = mark, []
                held.append([x[low:high] for x in columns])
        yield from of_tile(held)

    def of_tile(held: list[list[np.ndarray]]) -> Iterator[pa.RecordBatch]:
        if held:
            key, line, sketch, role = (np.concatenate(x) for x in zip(*held, strict=True))
            for a, b in meeting(key, line, sketch.view(np.uint64), role):
                yield pa.RecordBatch.from_arrays([pa.array(a), pa.array(b)], names=["a", "b"])

    probing = F.col("role") % 2 == 1
    own, other = F.pmod(F.xxhash64("line"), F.col("tiles")), F.col("other")
    dealt = hot.join(F.broadcast(sizes), "key").select("*", own.alias("own"), F.explode(F.sequence(F.lit(0), F.col("tiles") - 1)).alias("other"))
    tile = F.when(probing, other * F.col("tiles") + F.col("own")).otherwise(F.col("own") * F.col("tiles") + other)
    tiles = dealt.select("key", tile.cast("long").alias("tile"), "line", "sketch", "role")
    return tiles.repartition("key", "tile").sortWithinPartitions("key", "tile").mapInArrow(of, "a long, b long")


def links(docs: DataFrame) -> DataFrame:
    """(a, b): ids (``line_id``) of different lines within the threshold, each pair once."""
    spark = docs.sparkSession
    pairs = written(met(docs), "met")
    ends = pairs.select(F.explode(F.array("a", "b")).alias("h")).distinct()
    ends = written(ends, "ends")
    few = None
    if ends.count() <= FEW:
        few = spark.sparkContext.broadcast(np.sort(ends.toArrow().column("h").to_numpy()))

    def fetch(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for data, begin, end, hashes in _distinct_lines(batches):
            if few is not None:
                at = np.minimum(np.searchsorted(few.value, hashes), max(0, len(few.value) - 1))
                use = few.value[at] == hashes if len(few.value) else np.zeros(len(hashes), bool)
                begin, end, hashes = begin[use], end[use], hashes[use]
            raw = data.tobytes()
            yield pa.RecordBatch.from_arrays([pa.array(hashes), pa.array([raw[s:e].decode() for s, e in zip(begin.tolist(), end.tolist(), strict=True)], pa.string())], names=["h", "text"])

    texts = docs.select("text").mapInArrow(fetch, "h long, text string")
    if few is None:
        texts = texts.join(ends, "h", "left_semi")
    texts = written(texts.groupBy("h", line_id(F.col("text")).alias("line")).agg(F.first("text").alias("text")), "texts")

    def verify(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            x, y = batch.column("x").to_pylist(), batch.column("y").to_pylist()
            most = threshold([min(len(u), len(v)) for u, v in zip(x, y, strict=True)])
            yield batch.select(["a", "b"]).filter(pa.array(within(x, y, most), pa.bool_()))

    left = texts.select(F.col("h").alias("a"), F.col("line").alias("la"), F.col("text").alias("x"))
    right = texts.select(F.col("h").alias("b"), F.col("line").alias("lb"), F.col("text").alias("y"))
    met_texts = pairs.join(left, "a").join(right, "b").select(F.col("la").alias("a"), F.col("lb").alias("b"), "x", "y")
    return met_texts.mapInArrow(verify, "a binary, b binary").distinct()


def classes(docs: DataFrame) -> DataFrame:
    """(row, doc_id, number, points, line, class, links, kept): every line of every row; class is the number of its class, links how many other texts it is linked to."""
    every = written(lines(docs), "lines")
    found = written(links(docs), "line_links")
    first = F.min(F.struct(F.col("doc_id").isNull().alias("n"), "doc_id", "row", "number")).alias("first")
    distinct = every.groupBy("line").agg(first, F.count("*").alias("copies"))
    degree = found.select(F.explode(F.array("a", "b")).alias("line")).groupBy("line").agg(F.count("*").alias("links"))
    part = components(found).join(degree.withColumnRenamed("line", "node"), "node")
    named = distinct.join(part, distinct.line == part.node, "left").select("line", "first", "copies", F.coalesce("root", "line").alias("class"), F.coalesce("links", F.lit(0)).alias("links"))
    named = written(named, "line_classes")
    best = written(named.groupBy("class").agg(F.min("first").alias("best"), F.count("*").alias("n")), "best")
    known = written(looked_up(named, best, ["class"], "n").select("line", "class", "links", "copies", F.col("best.row").alias("best_row"), F.col("best.number").alias("best_number")), "line_keepers")
    kept = (F.col("points") == 0) | (F.col("row") == F.col("best_row")) & (F.col("number") == F.col("best_number"))
    return looked_up(every, known, ["line"], "copies").withColumn("kept", kept)


def summary(found: DataFrame) -> DataFrame:
    """For each document: its lines, those that stay, links of its lines to other texts, and its lines' classes (hexadecimal) in order."""
    return found.groupBy("row").agg(
        F.first("doc_id").alias("doc_id"), F.count("*").alias("n_lines"), F.sum(F.col("kept").cast("long")).alias("n_kept"), F.sum("links").alias("n_links"),
        F.sort_array(F.collect_list(F.struct("number", "class"))).alias("c")).select("doc_id", "n_lines", "n_kept", "n_links", F.transform("c.class", lambda x: F.lower(F.hex(x))).alias("classes"))


def deduplicated(docs: DataFrame) -> DataFrame:
    """``docs``, their texts without the lines that go; other columns as they are."""
    name, kept = free_name(docs), free_name(docs, "evq_stays")
    columns, docs = docs.columns, numbered(docs, name)
    stays = classes(docs.drop(name)).where("kept").groupBy("row").agg(F.collect_set("number").alias(kept)).withColumnRenamed("row", name)
    split = F.split(F.col("text"), "\n", -1)
    less = F.array_join(F.filter(split, lambda _, i: F.array_contains(F.coalesce(kept, F.array().cast("array<int>")), i)), "\n")
    return docs.join(stays, name, "left").select(*[F.when(F.col("text").isNotNull(), less).alias("text") if c == "text" else F.col(c) for c in columns])
