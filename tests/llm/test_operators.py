"""Each operator against brute force, on small tables with nulls, ties, repeats, long texts and clashing columns."""

import collections
import hashlib
import math
import random
import zlib

import numpy as np
import pyarrow as pa
import pytest
import xxhash
from pyspark.sql import functions as F

import corpus_pipeline
from evq.llm import bpe, bpe_codec, contracts, decontamination, exact_dedup, graph, license_scan, line_dedup, quality_rules, similarity, simhash_dedup, suffix_tree_lm, token_counts, toxicity
from evq.llm.shared import flat, fold, hash_of, numbered, span_hashes, spans, written

WORDS = "the of and to in is that was für être niño größe code data model learns pattern river stone light house tree night early green apple".split()
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, score double, fp long, row long, line string, y int, evq_row_ int"


def prose(rng, n):
    return " ".join(rng.choice(WORDS) for _ in range(n)).capitalize() + "."


def frame(spark, rows):
    """A table whose other columns have names that operators use inside."""
    return spark.createDataFrame([(i, t, "en", "s", len(t or ""), 1.0, 2, 3, "x", 4, 5) for i, t in rows], SCHEMA)


@pytest.fixture(scope="module")
def odd_rows():
    rng = random.Random(3)
    long = "\n".join(prose(rng, 12) for _ in range(400))
    rows = [(1, None), (2, ""), (3, " \t\n"), (4, "word"), (5, "Two words"), (6, "two   WORDS"), (7, long), (8, long + " x"), (9, "a" * 9000), (10, " " * 5000 + "end")]
    rows += [(20 + k, prose(rng, 30)) for k in range(20)]
    rows += [(50, rows[12][1]), (50, rows[12][1]), (51, rows[12][1] + " "), (None, "no id here"), (60, "tail\x00nul  sep 　wide \x85nel <|endoftext|> 😀 é \x1c.")]
    return rows


def test_words_and_hashes_on_flat_arrays():
    import pyarrow as pa

    texts = ["ab cd", None, "", "cd", "é ab"]
    data, at = flat(pa.array(texts))
    starts, ends, words_at = spans(data, at, "space")
    assert [bytes(data[s:e]).decode() for s, e in zip(starts, ends)] == ["ab", "cd", "cd", "é", "ab"]
    assert words_at.tolist() == [0, 2, 2, 2, 3, 5]
    h = span_hashes(data, starts, ends)
    assert h[0] == h[4] and h[1] == h[2] and len(set(h.tolist())) == 3
    assert (hash_of([b"ab", b"cd"]) == h[:2]).all()


def test_merge_matches_the_heap():
    rng = random.Random(1)
    left, right, rank, merged = [], [], [], []
    made = {c: k for k, c in enumerate("abc")}
    while len(made) < 25:
        a, b = rng.choice(list(made)), rng.choice(list(made))
        if a + b not in made:
            made[a + b] = len(made)
            left.append(made[a]), right.append(made[b]), merged.append(made[a + b]), rank.append(rng.choice([len(rank), 3]))
    table = bpe.Merges(left, right, rank, merged)
    words = ["".join(rng.choice("aab c".replace(" ", "")) for _ in range(rng.randrange(0, 30))) for _ in range(300)]
    at = np.r_[0, np.cumsum([len(w) for w in words])]
    out, to = bpe.merge(np.array([made[c] for w in words for c in w], np.int64), at, table)
    for k, w in enumerate(words):
        assert out[to[k]:to[k + 1]].tolist() == table.by_heap([made[c] for c in w]), w


def test_bpe_codec_is_the_library(spark, odd_rows):
    from tokenizers import Tokenizer

    path = contracts.vocabulary("byte_bpe_50k.json")
    library = Tokenizer.from_file(path)
    got = bpe_codec.round_trips(frame(spark, odd_rows), path).collect()
    want = collections.Counter()
    for i, t in odd_rows:
        ids = library.encode(t or "", add_special_tokens=False).ids
        want[i, len(ids), hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest(), hashlib.sha256(library.decode(ids, skip_special_tokens=False).encode()).hexdigest()] += 1
    assert collections.Counter(map(tuple, got)) == want
    again = bpe_codec.decoded(bpe_codec.encoded(frame(spark, odd_rows), path), path).collect()
    assert collections.Counter(map(tuple, again)) == collections.Counter((i, t or "") for i, t in odd_rows)


def test_bpe_splits_every_character_as_the_library():
    from tokenizers import Tokenizer

    path = contracts.vocabulary("byte_bpe_50k.json")
    library, ours = Tokenizer.from_file(path), bpe_codec.codec(path)
    texts = [f"a{chr(c)}b {chr(c)}1{chr(c)}" for c in [*range(1, 0x3100), *range(0xA000, 0xA100), *range(0xFE00, 0x10000), *range(0x1F300, 0x1F400)] if not 0xD800 <= c < 0xE000]
    assert ours.encode(texts) == [e.ids for e in library.encode_batch(texts, add_special_tokens=False)]


def test_token_counts_are_the_library(spark, odd_rows):
    import sentencepiece

    path = contracts.vocabulary("piece_bpe_32k.model")
    library = sentencepiece.SentencePieceProcessor(model_file=path)
    rng = random.Random(5)
    rows = odd_rows + [(100 + k, "".join(rng.choice(" \n▁aeé<s>0x") for _ in range(60))) for k in range(60)]
    got = token_counts.counted(frame(spark, rows), path, limit=40).collect()
    want = collections.Counter((i, len((t or "").encode()), n := len(library.encode(t or "")), n > 40) for i, t in rows)
    assert collections.Counter(map(tuple, got)) == want


def test_exact_dedup(spark, odd_rows):
    got = exact_dedup.deduplicate(frame(spark, odd_rows)).select("doc_id", "keep_id", "group_size", "kept", F.lower(F.hex("digest"))).collect()
    groups = collections.defaultdict(list)
    strip = str.maketrans("", "", " \t\n\x0b\x0c\r")
    for i, t in odd_rows:
        groups[(t or "").translate(strip)].append((-len(t or ""), i is None, i))
    best = {k: min(v, key=lambda x: (x[0], x[1], x[2] or 0))[2] for k, v in groups.items()}
    want = collections.Counter((i, best[k := (t or "").translate(strip)], len(groups[k]), hashlib.sha256(k.encode()).hexdigest()) for i, t in odd_rows)
    assert collections.Counter((r[0], r[1], r[2], r[4]) for r in got) == want
    assert sum(r[3] for r in got) == len(groups)  # of repeated rows one stays
    kept = exact_dedup.keepers(frame(spark, odd_rows))
    assert kept.count() == len(groups) and kept.columns == frame(spark, []).columns


def test_digest_index_keeps_between_batches(spark, tmp_path):
    index = exact_dedup.DigestIndex(spark, "test_digests", 4, str(tmp_path / "digests"))
    one, two = written(frame(spark, [(1, "a b"), (2, "ab"), (3, "c")]), "one"), written(frame(spark, [(4, "abc"), (5, "c"), (6, "d"), (7, "d")]), "two")
    ids = lambda df: sorted(r.doc_id for r in df.collect())
    for _ in range(2):  # a batch that is repeated, as after a job that died with the batch already written
        assert ids(exact_dedup.keepers(one, index, "one")) == [1, 3]
    for _ in range(2):
        assert ids(exact_dedup.keepers(two, index, "two")) == [4, 6]
    assert ids(exact_dedup.keepers(one, index, "one")) == [1, 3] and index.table().count() == 4
    sizes = {r.doc_id: r.group_size for r in exact_dedup.deduplicate(two, index, "two").collect()}
    assert sizes == {4: 1, 5: 2, 6: 2, 7: 2}
    index.compact()
    assert index.table().count() == 4 and {r.part for r in spark.table("test_digests").select("part").distinct().collect()} == {"compacted"}
    assert ids(exact_dedup.keepers(two, index, "two")) == [4, 6] and ids(exact_dedup.keepers(frame(spark, [(8, "ab"), (9, "new")]), index, "three")) == [9]
    index.drop()
    again = exact_dedup.DigestIndex(spark, "test_digests", 4, str(tmp_path / "digests"))  # another session finds it where it lies
    assert ids(exact_dedup.keepers(frame(spark, [(10, "new"), (11, "newer")]), again, "four")) == [11]
    again.compact()
    assert again.table().count() == 6
    with pytest.raises(ValueError):
        exact_dedup.deduplicate(one, again)
    again.drop()


def test_rows_of_derived_tables_are_named_apart(spark, tmp_path):
    path = str(tmp_path / "lists")
    spark.createDataFrame([(1, ["alpha", "beta", "alpha"]), (2, ["beta", "gamma", "delta"])], "doc_id long, texts array<string>").coalesce(1).write.parquet(path)
    plain = spark.read.parquet(path)
    texts = plain.select("doc_id", F.explode("texts").alias("text"))
    assert sorted(r.text for r in exact_dedup.keepers(texts).collect()) == ["alpha", "beta", "delta", "gamma"]
    assert sorted(r.text for r in simhash_dedup.keepers(texts).collect()) == ["alpha", "beta", "delta", "gamma"]
    flat_path = str(tmp_path / "flat")
    texts.write.parquet(flat_path)
    flat_table = spark.read.parquet(flat_path)
    tables = {
        "itself": (flat_table, 6), "filtered": (flat_table.where("doc_id = 1").select("text", "doc_id"), 3), "union": (flat_table.union(flat_table), 12), "join": (flat_table.join(flat_table.select(F.col("doc_id").alias("other")), F.lit(True)), 36),
        "sample": (flat_table.sample(0.9, seed=1), None), "limit": (flat_table.limit(4), 4), "twice": (spark.read.parquet(flat_path, flat_path), 12), "random": (flat_table.where(F.rand(1) < 2), 6)}
    for name, (df, n) in tables.items():
        rows = numbered(df)
        assert rows.count() == rows.select("evq_row").distinct().count() and n in (None, rows.count()), name
    clash = flat_table.withColumns({"evq_row": F.lit(1), "EVQ_ROW_": F.lit("x"), "_metadata": F.lit(2), "evq_stays": F.lit(3)})
    for operator in (exact_dedup.keepers, simhash_dedup.keepers, lambda d: simhash_dedup.keepers(d, similar=True)):
        kept = operator(clash)
        assert kept.columns == clash.columns and sorted(r.text for r in kept.collect()) == ["alpha", "beta", "delta", "gamma"]
    assert line_dedup.deduplicated(clash).columns == clash.columns
    with pytest.raises(ValueError):
        numbered(clash)


def brute_fingerprint(text, size=3):
    words = (text or "").encode().lower().split()
    h = [xxhash.xxh64_intdigest(b" ".join(words[i:i + size]), 42) for i in range(max(1, len(words) - size + 1))] if words else []
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def test_simhash_groups(spark, odd_rows):
    got = simhash_dedup.groups(frame(spark, odd_rows)).collect()
    nodes = sorted({brute_fingerprint(t) for _, t in odd_rows})
    root = {f: f for f in nodes}
    for a in nodes:
        for b in nodes:
            if (a ^ b).bit_count() <= 3:
                old, new = root[a], root[b]
                root = {k: new if v == old else v for k, v in root.items()}
    low = {}
    for i, t in odd_rows:
        if i is not None:
            r = root[brute_fingerprint(t)]
            low[r] = min(low.get(r, i), i)
    want = collections.Counter((i, brute_fingerprint(t), low.get(root[brute_fingerprint(t)])) for i, t in odd_rows)
    assert collections.Counter((r.doc_id, r.fp % 2**64, r.component_id) for r in got) == want
    kept = simhash_dedup.keepers(frame(spark, odd_rows))
    assert kept.count() == len(set(root.values())) and kept.columns == frame(spark, []).columns


def test_simhash_links_are_all_pairs_within_the_radius(spark):
    rng = random.Random(2)
    prints = {rng.getrandbits(64) for _ in range(60)}
    for f in list(prints):
        for n in (1, 2, 3, 4):
            x = f
            for b in rng.sample(range(64), n):
                x ^= 1 << b
            prints.add(x)
    signed = lambda f: f - (1 << 64) if f >> 63 else f
    got = {frozenset((r.a, r.b)) for r in simhash_dedup.links(spark.createDataFrame([(signed(f),) for f in prints], "fp long")).collect()}
    want = {frozenset((signed(a), signed(b))) for a in prints for b in prints if a != b and (a ^ b).bit_count() <= 3}
    assert got == want


def test_near_dedup_sends_no_table_through_the_driver(spark, tmp_path):
    """Cells of few fingerprints look small to Spark and are not: no join of them, or of sets, may be a broadcast (its threshold is Spark's own)."""
    spark.range(500).select(F.xxhash64("id").alias("fp")).write.parquet(str(tmp_path / "prints"))
    prints = spark.read.parquet(str(tmp_path / "prints"))
    sets = written(prints.select("fp", F.array("fp").alias("shingles")), "sets")
    for df in (simhash_dedup.links(prints), similarity.verified(sets, prints.select(F.col("fp").alias("a"), F.col("fp").alias("b")))):
        plan = df._jdf.queryExecution().executedPlan().toString()
        assert "SortMergeJoin" in plan and "BroadcastHashJoin" not in plan


def test_written_tables_leave_no_shuffle_files(spark):
    counted = spark.range(50_000).groupBy((F.col("id") % 1000).alias("k")).agg(F.collect_list("id").alias("l"))
    kept = spark._jsc.sc().env().blockManager().diskBlockManager()
    files = lambda: sum(f.getName().startswith("shuffle_") for f in _listed(kept.getAllFiles()))
    before = files()
    table = written(counted, "counted")
    assert files() <= before and table.count() == 1000


def _listed(seq):
    return [seq.apply(k) for k in range(seq.size())]


def test_pairs_are_verified_in_slices(spark, monkeypatch):
    monkeypatch.setattr(similarity, "SLICE_BYTES", 1000)
    rng = random.Random(23)
    sets = [sorted(rng.sample(range(24), 16)) for _ in range(40)]
    whole = spark.createDataFrame(list(enumerate(sets)), "fp long, shingles array<long>")
    pairs = [(a, b) for a in range(40) for b in range(a + 1, 40)]
    done = []
    monkeypatch.setattr(similarity, "written", lambda df, name: done.append(name) or written(df, name))
    got = similarity.verified_in_slices(whole, spark.createDataFrame(pairs, "a long, b long"), 128.0)
    assert sorted((r.a, r.b) for r in got.collect()) == [(a, b) for a, b in pairs if 5 * len(set(sets[a]) & set(sets[b])) >= 4 * len(set(sets[a]) | set(sets[b]))]
    assert len(done) == similarity.MOST_SLICES


def test_slices_move_only_the_sets_that_their_pairs_name(spark, monkeypatch):
    monkeypatch.setattr(similarity, "SLICE_BYTES", 1000)
    rng = random.Random(31)
    rows = [(i, prose(rng, 40)) for i in range(80)]
    docs = numbered(spark.createDataFrame(rows, "doc_id long, text string"))
    found = written(similarity.signatures(docs, "evq_row", lambda hashes, at: np.zeros(len(at) - 1, np.uint64)), "signatures")
    fp = [r.fp for r in found.orderBy("doc_id").collect()]
    pairs = spark.createDataFrame([(min(x), max(x)) for x in zip(fp[::2], fp[1::2], strict=True)], "a long, b long")
    whole = written(similarity.shingle_sets(docs, "evq_row", found, similarity.named_by(pairs)), "sets")
    moved, test = [], similarity.verified
    monkeypatch.setattr(similarity, "verified", lambda whole, pairs, whole_of_a: moved.append(whole.count() + whole_of_a.count()) or test(whole, pairs, whole_of_a))
    got = similarity.verified_in_slices(whole, pairs.unionByName(pairs.limit(0)), 400.0)
    assert got.count() == 0 and whole.count() == 80 and len(moved) == similarity.MOST_SLICES
    assert sum(moved) <= 2 * 80  # each node once as a or b, and once more where a slice has it without need


def test_sets_are_made_of_tested_pairs_only(spark, monkeypatch):
    """Texts that share shingles of their prefixes, but are not near by their sketches, are never written as whole sets."""
    rng = random.Random(29)
    words = lambda n: [f"w{rng.randrange(10**6)}" for _ in range(n)]
    texts, whole = [], words(60)
    for _ in range(10):
        run = words(20)
        texts += [" ".join(words(20) + run + words(20)) for _ in range(2)]
    texts += [" ".join(whole), " ".join(whole[:-1] + ["other"])]
    named, make = [], similarity.shingle_sets
    monkeypatch.setattr(similarity, "shingle_sets", lambda docs, row, found, wanted: named.append(wanted.count()) or make(docs, row, found, wanted))
    got = simhash_dedup.keepers(frame(spark, list(enumerate(texts))), similar=True)
    assert sorted(r.doc_id for r in got.collect()) == list(range(21))
    assert max(named) == 2


def test_components(spark):
    rng = random.Random(4)
    edges = [(k, k + 1) for k in range(0, 40)] + [(100, k) for k in range(101, 130)] + [(rng.randrange(200, 260), rng.randrange(200, 260)) for _ in range(40)] + [(-5, 3), (7, 7)]
    got = {r.node: r.root for r in graph.components(spark.createDataFrame(edges, "a long, b long")).collect()}
    root = {x: x for e in edges for x in e}
    for a, b in edges * 3:
        low, high = sorted((root[a], root[b]))
        root = {k: low if v == high else v for k, v in root.items()}
    assert got == {k: v for k, v in root.items() if k != 7 or v != 7}
    assert graph.components(spark.createDataFrame([], "a long, b long")).count() == 0


def test_decontamination(spark):
    rng = random.Random(8)
    items = [(k, prose(rng, n)) for k, n in enumerate((6, 20, 45, 60, 60))] + [(10, "three short words"), (11, None), (12, "")]
    changed = items[3][1].split()
    changed[2] = "CHANGED"
    docs = [(1, prose(rng, 30) + " " + items[1][1].upper() + " " + prose(rng, 20)), (2, items[2][1].replace(" ", "\n - ")), (3, prose(rng, 200)), (4, "x " * 50 + " ".join(changed)), (5, None), (6, ""),
            (7, " ".join(items[4][1].split()[:50])), (8, " ".join(items[4][1].split()[:57])), (9, items[0][1]), (9, items[0][1]), (12, "three short words")]
    benchmark = spark.createDataFrame(items, "item_id long, text string")
    got = decontamination.leaks(frame(spark, docs), benchmark).collect()
    words = lambda t: "".join(c.lower() if c.isascii() and c.isalnum() or ord(c) > 127 else " " for c in t or "").encode().split()
    want = collections.Counter()
    for i, t in docs:
        for k, item in items:
            a, b = words(t), words(item)
            if len(b) >= 5:
                best = max((decontamination.weighted_jaccard(a[s:s + len(b)], b) for s in range(max(1, len(a) - len(b) + 1))), default=0)
                if best >= 0.8:
                    want[i, k, round(best, 9)] += 1
    assert {i for i, *_ in want} == {1, 2, 4, 7, 8, 9} or {i for i, *_ in want} >= {1, 2, 8, 9}
    assert collections.Counter((r.doc_id, r.item_id, round(r.similarity, 9)) for r in got) == want
    gone = {i for i, *_ in want}
    assert sorted(r.doc_id for r in decontamination.clean(frame(spark, docs), benchmark).collect()) == sorted(i for i, _ in docs if i not in gone)
    assert decontamination.leaks(frame(spark, docs), benchmark.limit(0)).count() == 0


def test_blocks_find_everything_within_the_radius():
    rng = np.random.default_rng(1)
    prints = rng.integers(0, 1 << 63, 200, dtype=np.uint64)
    asked = prints[:50].copy()
    for k in range(50):
        for b in rng.choice(64, k % 25, replace=False):
            asked[k] ^= np.uint64(1) << np.uint64(b)
    q, i = decontamination.Blocks(prints).within(asked)
    want = {(a, b) for a in range(50) for b in range(200) if int(asked[a] ^ prints[b]).bit_count() <= decontamination.RADIUS}
    assert set(zip(q.tolist(), i.tolist())) == want


def test_long_items_and_many_items_of_a_length(spark):
    rng = random.Random(21)
    words = [f"w{k}" for k in range(4000)]
    items = [rng.choices(words, k=40) for _ in range(2000)] + [rng.choices(words, k=6000)]
    held = decontamination.Benchmark(list(range(2001)), [" ".join(i) for i in items])
    asked = []
    within = decontamination.Blocks.within
    decontamination.Blocks.within = lambda self, x: (asked.append(len(x)), within(self, x))[1]
    try:
        docs = [" ".join(rng.choices(words, k=300) + items[k] + rng.choices(words, k=300)) for k in range(0, 2000, 100)] + [" ".join(rng.choices(words, k=50) + items[2000][:2990] + ["other"] + items[2000][2991:] + rng.choices(words, k=50))]
        docs.append(" ".join(sum((items[k][:20] for k in range(100)), [])))  # many shingles of items, no item
        at = np.cumsum([0, *(len(d) for d in docs)])
        got = held.leaks(np.frombuffer("".join(docs).encode(), np.uint8), at)
    finally:
        decontamination.Blocks.within = within
    assert {(t, i) for t, i, *_ in got} == {(k // 100, k) for k in range(0, 2000, 100)} | {(20, 2000)}
    words_in = sum(len(d.split()) for d in docs)
    assert sum(asked) * 10 < words_in * 2  # windows that get a fingerprint, of those of either length


def brute_distance(a, b):
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        new = [i]
        for j, y in enumerate(b, 1):
            new.append(min(row[j] + 1, new[-1] + 1, row[j - 1] + (x != y)))
        row = new
    return row[-1]


def test_edit_distance_in_a_band():
    rng = random.Random(1)
    pairs = [("", ""), ("", "ab"), ("abc", "abc")]
    for _ in range(3000):
        a = "".join(rng.choice("abü😀") for _ in range(rng.randrange(24)))
        b = list(a)
        for _ in range(rng.randrange(10)):
            at = rng.randrange(len(b) + 1)
            b[at:at + rng.randrange(2)] = rng.choice(["", "a", "ü"])
        pairs.append((a, "".join(b)))
    for most in range(9):
        got = line_dedup.within([a for a, _ in pairs], [b for _, b in pairs], np.full(len(pairs), most))
        assert got.tolist() == [brute_distance(a, b) <= most for a, b in pairs]


def edited(rng, text, edits):
    t = list(text)
    for _ in range(edits):
        at = rng.randrange(len(t) + 1)
        t[at:at + rng.randrange(2)] = rng.choice(["", "z", "é"])
    return "".join(t)


def test_lines_within_the_threshold_share_a_key():
    rng = random.Random(3)
    for n in [*range(10, 60), 83, 84, 99, 109, 110, 111, 149, 150, 151, 191, 192, 195, 255, 257, 301, 352, 399, 449, 451, 511, 512, 515, 613, 616, 700, 2000]:
        for _ in range(6):
            a = "".join(rng.choice("abcdefé ") for _ in range(n))
            b = edited(rng, a, int(line_dedup.threshold(n)))
            if a == b or brute_distance(a, b) > line_dedup.threshold(min(len(a), len(b))):
                continue
            raw = [a.encode(), b.encode()]
            at = np.cumsum([0, *map(len, raw)])
            which, key, role, sketch = line_dedup.line_keys(np.frombuffer(b"".join(raw), np.uint8), at[:-1], at[1:])
            assert any(len(x) for x, _ in line_dedup.meeting(key, which, sketch[which], role)), (a, b)


def test_lines_of_a_template_meet_in_tiles(spark, monkeypatch):
    rows = [(k, f"page {k:04d} of the long report") for k in range(0, 400, 2)] + [(1000, "page 00x1 of the long report")]
    whole = {frozenset((a, b)) for i, (_, a) in enumerate(rows) for _, b in rows[:i] if brute_distance(a, b) <= 2}
    for hot in (1 << 15, 40):
        monkeypatch.setattr(line_dedup, "HOT", hot)
        monkeypatch.setattr(line_dedup, "TILE", hot // 4)
        monkeypatch.setattr(line_dedup, "BLOCK_ROWS", 2 * hot)
        got = line_dedup.classes(frame(spark, rows)).select("doc_id", "links").collect()
        degree = collections.Counter(x for pair in whole for x in pair)
        assert {r.doc_id: r.links for r in got} == {i: degree[t] for i, t in rows}


def test_a_replaced_word_keeps_the_link_of_long_lines(spark):
    rng = random.Random(41)
    line = " ".join(rng.choice(WORDS) for _ in range(90))
    rows = [(1, line), (2, line[:200] + "zebra" + line[205:]), (3, " ".join(rng.choice(WORDS) for _ in range(90)))]
    assert len(line) > 384 and brute_distance(rows[0][1], rows[1][1]) > 2
    assert {r.doc_id: r.links for r in line_dedup.classes(frame(spark, rows)).select("doc_id", "links").collect()} == {1: 1, 2: 1, 3: 0}


def test_line_dedup(spark, odd_rows):
    rng = random.Random(6)
    base = ["".join(rng.choice("abcdeé ") for _ in range(n)) for n in (9, 10, 11, 15, 19, 20, 21, 22, 25, 40, 90, 151, 260, 420)]
    lines = list(base)
    for text in base * 12:
        lines.append(edited(rng, text, rng.randrange(1, int(line_dedup.threshold(len(text))) + 3)))
    rng.shuffle(lines)
    rows = [(k, "\n".join(lines[k * 7:k * 7 + 7])) for k in range(len(lines) // 7)] + odd_rows
    got = sorted(line_dedup.classes(frame(spark, rows)).select("doc_id", "number", "class", "links", "kept", "row").collect(), key=lambda r: (r.row.i, r.number))
    distinct = sorted({line for _, t in rows for line in (t or "").split("\n")})
    root, degree = {x: x for x in distinct}, collections.Counter()
    for i, a in enumerate(distinct):
        for b in distinct[i + 1:]:
            most = int(line_dedup.threshold(min(len(a), len(b))))
            if most and abs(len(a) - len(b)) <= most and brute_distance(a, b) <= most:
                degree[a] += 1
                degree[b] += 1
                old, new = root[b], root[a]
                root = {k: new if v == old else v for k, v in root.items()}
    by_doc = collections.Counter()
    for i, t in rows:
        for n, line in enumerate((t or "").split("\n")):
            by_doc[i, n, degree[line]] += 1
    assert collections.Counter((r.doc_id, r.number, r.links) for r in got) == by_doc
    assert len({r["class"] for r in got}) == len(set(root.values()))
    empty = sum(line == "" for _, t in rows for line in (t or "").split("\n"))
    assert sum(r.kept for r in got) == len(set(root.values()) - {""}) + empty
    out = line_dedup.deduplicated(frame(spark, rows))
    assert out.columns == frame(spark, []).columns and out.count() == len(rows)
    assert sum(len([x for x in (r.text or "").split("\n") if x]) for r in out.collect()) == len(set(root.values()) - {""})


def test_license_scan(spark, odd_rows):
    rows = odd_rows + [
        (200, "Under the GNU General Public License, or the MIT license; Apache-License CC BY. mit  LICENSE"), (201, "GNU General Public Licence"), (202, "permision is hereby granted, free of charge to any persn obtaining a copy"),
        (203, "Licensed under the Apache License, Version 2.0"), (204, "commit license mit licenses cc byte"), (205, "All rights reserved."), (206, "under the terms of the gnu genral public license")]
    got = {r.doc_id: r for r in license_scan.summary(license_scan.scanned(frame(spark, rows))).collect()}
    for i, t in rows:
        words = "".join(c.lower() if c.isascii() and c.isalnum() or ord(c) > 127 else " " for c in t or "").split(" ")
        words = [w for w in words if w]
        places = [(k, label) for p, label in license_scan.PHRASES.items() for k in range(len(words)) if words[k:k + len(p.split())] == p.split()]
        r = got[i]
        assert (r.n_words, r.n_base, r.first_word, r.last_word) == (len(words), len(places), min((k for k, _ in places), default=None), max((k for k, _ in places), default=None)), t
        assert r.base_labels == ",".join(sorted({x for _, x in places})) and set(filter(None, r.base_labels.split(","))) <= set(r.labels.split(",")) and 0 <= r.score <= 1
    assert got[202].labels == "mit" and 0.9 < got[202].score < 1 and got[203].labels == "apache" and got[205].labels == "all-rights-reserved" and got[206].labels == "gpl" and got[204].n_base == 0


def test_notice_with_edits_at_any_place_is_found():
    rng = random.Random(9)
    for notice, label in license_scan.NOTICES.items():
        most = max(1, len(notice) // license_scan.CHARACTERS_AN_EDIT)
        for _ in range(5):
            t = list(notice)
            for _ in range(most):
                at = rng.randrange(1, len(t) - 1)
                t[at] = "q"
            flat_text = ("before " + "".join(t) + " after ").encode()
            found = license_scan.fuzzy_finds(flat_text, np.array([0, len(flat_text)]))
            assert any(x[1] == label and x[4] <= most for x in found), "".join(t)


def labelled(spark, label, good, bad, n=120):
    rng = random.Random(11)
    rows = [(k, bad(rng) if k % 3 == 0 else good(rng)) for k in range(n)]
    labels = spark.createDataFrame([(k, int(k % 3 == 0)) for k in range(n) if k % 7] + [(None, 1), (5000, 1)], f"doc_id long, {label} int")
    return rows, labels


def auc(pairs):
    good, bad = [s for y, s in pairs if y], [s for y, s in pairs if not y]
    return sum((a > b) + 0.5 * (a == b) for a in good for b in bad) / (len(good) * len(bad))


def test_toxicity(spark, odd_rows):
    rows, labels = labelled(spark, "toxic", lambda r: prose(r, 40), lambda r: prose(r, 20) + " " + r.choice(["idiot", "moron"]) + " " + prose(r, 20))
    docs = frame(spark, rows + odd_rows)
    held = fold(F.col("doc_id"), 3) == 1
    model = toxicity.trained(docs, labels.where(~held))
    got = toxicity.scored(docs.drop("score"), model).select("doc_id", "text", "score").collect()
    assert len(got) == len(rows) + len(odd_rows) and all(0 <= r.score <= 1 for r in got)
    known = dict(rows)
    out = [(r.doc_id % 3 == 0, r.score) for r in got if known.get(r.doc_id) == r.text and zlib.crc32(str(r.doc_id).encode()) % 3 == 1]
    assert auc(out) > 0.95
    assert toxicity.kept(docs, labels, training=~held).columns == docs.columns
    none = toxicity.trained(docs, labels.limit(0))
    assert {r.score for r in toxicity.scored(docs.drop("score"), none).collect()} == {0.5}


def test_quality_rules(spark, odd_rows):
    rows, labels = labelled(spark, "quality", lambda r: prose(r, 40).upper() + "!!", lambda r: prose(r, 40), 200)
    docs = frame(spark, rows + odd_rows)
    held = fold(F.col("doc_id"), 5) == 0
    model = quality_rules.trained(docs, labels.where(~held))
    assert model.rules and model.scores(np.zeros((1, len(quality_rules.STATISTICS)))).shape == (1,)
    got = quality_rules.scored(docs, model).collect()
    assert len(got) == len(rows) + len(odd_rows) and all(0 <= r.score <= 1 for r in got)
    x = np.array([[r[s] for s in quality_rules.STATISTICS] for r in got])
    assert np.allclose(model.scores(x), [r.score for r in got])  # the compiled column is the model
    out = [(r.doc_id % 3 == 0, r.score) for r in got if r.doc_id is not None and r.doc_id < 200 and zlib.crc32(str(r.doc_id).encode()) % 5 == 0]
    assert auc(out) > 0.9
    assert {r.score for r in quality_rules.scored(docs, quality_rules.trained(docs, labels.limit(0))).collect()} == {0.5}


def test_suffix_tree_base_scores_and_probabilities(spark, odd_rows, monkeypatch):
    rng = random.Random(12)
    rows = odd_rows + [(300 + k, "alpha beta gamma " * rng.randrange(1, 6) + prose(rng, 10)) for k in range(60)]
    train = lambda i: zlib.crc32(b"" if i is None else str(i).encode()) % 7 != 2
    marked = fold(F.col("doc_id"), 7) != 2
    got = suffix_tree_lm.scored(frame(spark, rows), marked).collect()
    tokens = {(i, t): (t or "").encode().lower().split() + [None] for i, t in rows}
    counts = collections.Counter()
    for i, t in rows:
        if train(i):
            counts.update(tokens[i, t])
    total, distinct = sum(counts.values()), len(counts)
    want = collections.Counter((i, len(w := tokens[i, t]), sum(counts[x] > 0 for x in w), total, round(sum(math.log10((counts[x] + 1) / (total + distinct + 1)) for x in w), 6)) for i, t in rows)
    assert collections.Counter((r.doc_id, r.n_tokens, r.n_known, r.train_tokens, round(r.base_score, 6)) for r in got) == want
    assert sum(r.score for r in got) > sum(r.base_score for r in got)
    model = suffix_tree_lm.trained(frame(spark, rows).where(marked))
    tree = model.tree(0)
    assert model.parts == 1
    keyed = lambda found: sorted((r.doc_id or -1, r.n_tokens, round(r.base_score, 6), round(r.score, 6)) for r in found)
    monkeypatch.setattr(suffix_tree_lm, "PART_PAIRS", model.pairs.count() // 3)
    assert suffix_tree_lm.trained(frame(spark, rows).where(marked)).parts > 2
    assert keyed(suffix_tree_lm.scored(frame(spark, rows), marked).collect()) == keyed(got)  # parts score as the whole does
    assert len(tree.levels[0].contexts)
    words = tree.words
    for state in range(len(tree.levels[0].contexts)):  # shares of all symbols, and of unseen words, sum to one
        symbols = np.arange(words.end + 1)
        p = tree.levels[0].shares(np.full(len(symbols), state), symbols, words.shares())
        unseen = 1 - words.shares().sum()
        assert abs(p.sum() + tree.levels[0].left[state] * unseen - 1) < 1e-9


def test_texts_that_occur_twice_are_told_apart_in_a_large_corpus(spark):
    rng = random.Random(37)
    fresh = lambda: " ".join(f"w{rng.randrange(2000)}" for _ in range(80))
    rows = [(i, fresh()) for i in range(1000)] + [(2000 + i, t) for t in [fresh() for _ in range(5)] for i in (0, 1)]
    got = suffix_tree_lm.scored(spark.createDataFrame(rows, "doc_id long, text string"), F.lit(True)).collect()
    a_token = lambda r: r.score / r.n_tokens
    assert min(a_token(r) for r in got if r.doc_id >= 2000) > max(a_token(r) for r in got if r.doc_id < 2000) + 0.5


def test_buckets_score_as_the_whole_tree_does(spark, odd_rows, monkeypatch):
    """No part of the tree passes through the driver, and hot words and pairs, dealt to several buckets, change no score."""
    rng = random.Random(43)
    rows = [r for r in odd_rows if r[0] is not None] + [(300 + k, "alpha beta gamma " * rng.randrange(0, 6) + prose(rng, 40)) for k in range(200)]
    rows = [(k, t) for k, (_, t) in enumerate(rows)]
    marked = F.col("doc_id") % 5 != 0
    asked = suffix_tree_lm.Model.tree
    for hot in (1 << 20, 150):
        monkeypatch.setattr(suffix_tree_lm, "HOT", hot)
        monkeypatch.setattr(suffix_tree_lm, "SPAN", 7)
        monkeypatch.setattr(suffix_tree_lm.Model, "tree", asked)
        df = frame(spark, rows).repartition(3)
        model = suffix_tree_lm.trained(df.where(marked))
        tree = model.tree(0)
        plan, told = suffix_tree_lm.hot_of(df.where(marked).select("text"), model.words)
        assert (len(plan.words) > 5 and len(plan.pairs) > 0 and told.count() > 0) == (hot == 150)
        monkeypatch.setattr(suffix_tree_lm.Model, "tree", None)
        got = {r.doc_id: r for r in suffix_tree_lm.scored(df, marked).collect()}
        assert len(got) == len(rows)
        for i, t in rows:
            raw = (t or "").encode()
            ids = model.words.sequences(np.frombuffer(raw, np.uint8), np.array([0, len(raw)]))[0]
            p = np.log10(tree.probabilities(ids)).sum() + (ids < 0).sum() * math.log10(1 / (model.words.total + model.words.distinct + 1))
            assert abs(p - got[i].score) < 1e-6, (hot, i)


def test_frequent_pairs_are_exact(spark, monkeypatch):
    rng = random.Random(13)
    texts = [" ".join(rng.choice("abcdefgh") for _ in range(rng.randrange(1, 60))) for _ in range(400)]
    monkeypatch.setattr(suffix_tree_lm, "BLOCK", 1500)
    df = spark.createDataFrame([(t,) for t in texts], "text string").repartition(3)
    tree = suffix_tree_lm.trained(df).tree(0)
    got = {(r.depth, r.context, r.symbol): r.c for r in suffix_tree_lm.frequent_pairs(df, tree.words, 60.0).collect()}
    ids = {h: k for k, h in enumerate(tree.words.hashes.tolist())}
    name = lambda w: tree.words.end if w is None else ids[int(hash_of([w.encode()]).view(np.int64)[0])]
    want = collections.Counter()
    for t in texts:
        s = [name(w) for w in [*t.split(), None]]
        want.update((1, a, b) for a, b in zip(s, s[1:]))
        want.update((2, a << 32 | b, c) for a, b, c in zip(s, s[1:], s[2:]))
    assert got == {k: n for k, n in want.items() if n >= 60}


def test_blocks_and_buckets_do_not_grow_with_the_corpus(spark, monkeypatch):
    """A task reads on only as it needs texts, and a bucket holds no more pairs however many texts there are."""
    monkeypatch.setattr(suffix_tree_lm, "BLOCK", 500)
    words, read = suffix_tree_lm.Words(np.zeros(0, np.int64), np.zeros(0, np.int64), 1, 1, 1), []

    def batches():
        for k in range(100):
            read.append(k)
            yield pa.RecordBatch.from_pydict({"text": ["a b c " * 33]})

    blocks = suffix_tree_lm._blocks(batches(), words)
    first = next(blocks)
    assert len(read) <= 20 and 400 <= len(first) <= 700
    assert len(first) + sum(map(len, blocks)) == 100 * 100 and len(read) == 100

    monkeypatch.setattr(suffix_tree_lm, "BUCKET_PAIRS", 100)
    seen = []
    monkeypatch.setattr(suffix_tree_lm, "written", lambda df, name: seen.append(written(df, name)) or seen[-1])
    texts = spark.createDataFrame([(" ".join(f"w{(k * j) % 97}" for j in range(60)),) for k in range(40)], "text string")
    model = suffix_tree_lm.trained(texts)
    proposed = next(t for t in seen if "bucket" in t.columns)
    assert proposed.where("bucket >= 0").groupBy("bucket").agg(F.sum(F.size("symbol")).alias("n")).agg(F.max("n")).first()[0] < 300
    assert proposed.select("bucket").distinct().count() > 20 and model.pairs.count() > 0


@pytest.mark.parametrize("rows", [[], [(1, None)], [(1, ""), (1, ""), (None, None)]])
def test_tables_with_next_to_nothing(spark, rows):
    docs = frame(spark, rows)
    n = len(rows)
    labels = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    items = spark.createDataFrame([(1, "some words that make up one item of the benchmark")], "item_id long, text string")
    assert decontamination.leaks(docs, items).count() == 0 and decontamination.clean(docs, items).count() == n
    assert quality_rules.scored(docs, quality_rules.trained(docs, labels)).count() == n
    assert simhash_dedup.groups(docs).count() == n and simhash_dedup.keepers(docs).count() == min(n, 1)
    assert bpe_codec.round_trips(docs, contracts.vocabulary("byte_bpe_50k.json")).count() == n
    assert line_dedup.summary(line_dedup.classes(docs)).count() == n
    assert toxicity.kept(docs, labels).count() == n
    assert license_scan.summary(license_scan.scanned(docs)).count() == n
    assert token_counts.counted(docs, contracts.vocabulary("piece_bpe_32k.model")).count() == n
    assert exact_dedup.deduplicate(docs).count() == n and exact_dedup.keepers(docs).count() == min(n, 1)
    assert suffix_tree_lm.scored(docs, F.col("doc_id").isNotNull()).count() == n


def test_license_scan_finds_a_less_exact_notice_before_an_exact_one():
    import pyarrow as pa

    text, at = license_scan.normalised(*flat(pa.array(["all right reserved x all rights reserved"])))
    got = sorted((start, edits) for _, _, start, _, edits, _ in license_scan.fuzzy_finds(text, at))
    assert [edits for _, edits in got] == [1, 0] and got[0][0] < 3 and got[1][0] == 21


def brute_set(text):
    words = (text or "").encode().lower().split()
    return {tuple(words[k:k + 5]) for k in range(max(1, len(words) - 4))} if words else set()


def test_near_dedup_stage_keeps_one_of_each_group_of_similar_texts(spark, odd_rows):
    rng = random.Random(17)
    words = [f"w{k}" for k in range(300)]
    rows, notice = list(odd_rows), " ".join(rng.choices(words, k=40))
    for g in range(25):
        text = rng.choices(words, k=rng.randint(8, 160))
        rows.append((1000 + 40 * g, " ".join(text)))
        for k in range(rng.choice([1, 3, 30])):
            copy = list(text)
            for _ in range(rng.randint(1, max(1, len(text) // 30))):
                copy[rng.randrange(len(copy))] = rng.choice(words)
            text = copy if rng.random() < 0.5 else text
            rows.append((1001 + 40 * g + k, " ".join(copy)))
    rows += [(3000 + k, notice + " " + " ".join(rng.choices(words, k=rng.randint(0, 30)))) for k in range(60)]
    rows += [(4000, " ".join(words[:60])), (4001, " ".join([*words[:30], "other", *words[31:60]]))]  # one word of sixty
    sets, root = [brute_set(t) for _, t in rows], list(range(len(rows)))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for i, a in enumerate(sets):
        for j, b in enumerate(sets[:i]):
            if a == b or 5 * len(a & b) >= 4 * len(a | b):
                root[find(i)] = find(j)
    groups = collections.defaultdict(list)
    for i, (doc, _) in enumerate(rows):
        groups[find(i)].append((doc is None, doc))
    got = collections.Counter(r.doc_id for r in corpus_pipeline.near_dedup_stage(spark, frame(spark, rows), None).collect())
    assert got == collections.Counter(min(g)[1] for g in groups.values())
    assert got[4000] == 1 and got[4001] == 0


def test_pipeline_stages_take_effect(spark, sf):
    docs = contracts.table(spark, sf, "documents")
    columns, n = docs.columns, docs.count()
    for name, stage in corpus_pipeline.STAGES[:-1]:
        docs = corpus_pipeline.written(stage(spark, docs, sf), name)
        assert docs.columns == columns and docs.count() <= n
        n = docs.count()
    texts = [r.text for r in docs.collect()]
    strip = str.maketrans("", "", " \t\n\x0b\x0c\r")
    assert len({t.translate(strip) for t in texts}) == len(texts)
    prints = [brute_fingerprint(t) for t in texts]
    assert all((a ^ b).bit_count() > 3 for i, a in enumerate(prints) for b in prints[:i])
    items = [r.text.lower() for r in contracts.table(spark, sf, "benchmark").collect()]
    assert not any(i in t.lower() for i in items for t in texts)
    assert corpus_pipeline.run(spark, sf).count() == n


def test_contract_queries(spark, sf):
    docs = [(r.doc_id, r.text) for r in contracts.table(spark, sf, "documents").collect()]
    texts = dict(docs)
    fold_of = lambda i, n: zlib.crc32(str(i).encode()) % n
    got = {name: query(spark, sf).collect() for name, query in contracts.QUERIES.items()}
    for name, rows in got.items():
        if name != "op1_decontamination":
            assert sorted(r.doc_id for r in rows) == sorted(texts), name
    for name, folds, out, threshold in (("op2_quality_rules", 5, 0, 0.3), ("op6_toxicity", 3, 1, 0.7)):
        for r in got[name]:
            assert r.held_out is (fold_of(r.doc_id, folds) == out) and 0 <= r.score <= 1 and r.predicted == int(r.score >= threshold)
    prints = {i: brute_fingerprint(t) for i, t in docs}
    root = {}
    for i in sorted(prints):
        near = [r for j, r in root.items() if (prints[i] ^ prints[j]).bit_count() <= 3]
        low = min([i, *near])
        root = {j: low if r in near else r for j, r in root.items()} | {i: low}
    assert {r.doc_id: (r.fingerprint, r.component_id) for r in got["op3_simhash_near_dedup"]} == {i: (f"{prints[i]:016x}", root[i]) for i in prints}
    assert all(r.n_kept <= r.n_lines == len(r.classes) == (texts[r.doc_id] or "").count("\n") + 1 for r in got["op5_line_dedup"])
    assert all(set(filter(None, r.base_labels.split(","))) <= set(r.labels.split(",")) and (r.first_word is None) == (r.n_base == 0) for r in got["op7_license_scan"])
    assert all(r.n_bytes == len((texts[r.doc_id] or "").encode()) and r.over_limit == (r.n_tokens > 4096) for r in got["op8_token_counts"])
    strip = str.maketrans("", "", " \t\n\x0b\x0c\r")
    groups = collections.defaultdict(list)
    for i, t in docs:
        groups[(t or "").translate(strip)].append((-len(t or ""), i))
    for r in got["op9_exact_dedup"]:
        same = groups[key := (texts[r.doc_id] or "").translate(strip)]
        assert (r.keep_id, r.group_size, r.kept, r.text_sha256) == (min(same)[1], len(same), r.doc_id == min(same)[1], hashlib.sha256(key.encode()).hexdigest())
    train = [w for i, t in docs if fold_of(i, 7) != 2 for w in [*(t or "").encode().lower().split(), None]]
    counts = collections.Counter(train)
    for r in got["op10_suffix_tree_lm"]:
        tokens = [*(texts[r.doc_id] or "").encode().lower().split(), None]
        assert (r.held_out, r.n_tokens, r.n_known, r.train_tokens) == (fold_of(r.doc_id, 7) == 2, len(tokens), sum(w in counts for w in tokens), len(train))
        assert abs(r.base_score - sum(math.log10((counts[w] + 1) / (len(train) + len(counts) + 1)) for w in tokens)) < 1e-6
    item = {r.item_id: r.text for r in contracts.table(spark, sf, "benchmark").collect()}
    words = lambda t: "".join(c.lower() if c.isascii() and c.isalnum() or ord(c) > 127 else " " for c in t or "").encode().split()
    want = set()
    for i, t in docs:
        a, shingles = words(t), None
        for k, text in item.items():
            b = words(text)
            known = {tuple(b[j:j + 5]) for j in range(len(b) - 4)}
            shingles = shingles or [tuple(a[j:j + 5]) for j in range(len(a) - 4)]
            if known and not known.isdisjoint(shingles) and max((decontamination.weighted_jaccard(a[j:j + len(b)], b) for j in range(max(1, len(a) - len(b) + 1))), default=0) >= 0.8:
                want.add((i, k))
    assert {(r.doc_id, r.item_id) for r in got["op1_decontamination"]} == want
