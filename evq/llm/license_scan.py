"""License scan: exact phrases as runs of words, short notices with errors by seeds and bounded-error matching.

Every notice with an error budget k is cut into k + 1 pieces; wherever it stands with at most k edits, one piece stands
unchanged (pigeonhole). An Aho-Corasick automaton finds the pieces in the normalised text (words in lower case, one space
between); around each find the regex library matches the whole notice with at most k edits and says where and with how many.
Phrases are found by comparing hashes of words at consecutive places and then the words themselves.

Null and empty texts have no words, places or labels, and score 0. Texts are scanned whole; overlapping finds of a notice
count once. The score is the share of a notice's characters that match in the best find, 1 where a phrase stands.
"""

from __future__ import annotations

import functools
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from evq.llm.shared import LOWER, hash_of, importable, pieces, span_hashes, spans, word_table

#: Phrases and their labels (fixed values).
PHRASES = {"gnu general public license": "gpl", "apache license": "apache", "cc by": "cc-by", "mit license": "mit"}
#: Short notices, words in lower case with one space between, and their labels (fixed values).
NOTICES = {
    "under the terms of the gnu general public license": "gpl",
    "gnu lesser general public license": "lgpl",
    "gnu affero general public license": "agpl",
    "licensed under the apache license version 2 0": "apache",
    "released under the mit license": "mit",
    "permission is hereby granted free of charge to any person obtaining a copy": "mit",
    "redistribution and use in source and binary forms with or without modification": "bsd",
    "subject to the terms of the mozilla public license": "mpl",
    "eclipse public license": "epl",
    "creative commons attribution": "cc-by",
    "this work is licensed under cc by 4 0": "cc-by",
    "creative commons zero": "cc0",
    "this is free and unencumbered software released into the public domain": "unlicense",
    "all rights reserved": "all-rights-reserved",
}
#: One edit for so many characters of a notice.
CHARACTERS_AN_EDIT = 12


@functools.cache
def _notices() -> tuple[list[tuple[str, str, int, object]], object]:
    import ahocorasick

    found, automaton, seeds = [], ahocorasick.Automaton(), {}
    for k, (notice, label) in enumerate(NOTICES.items()):
        edits = max(1, len(notice) // CHARACTERS_AN_EDIT)
        found.append((notice, label, edits, regex.compile(f"(?be)(?:{regex.escape(notice, literal_spaces=True)}){{e<={edits}}}")))
        cut = np.linspace(0, len(notice), edits + 2).astype(int).tolist()
        for low, high in zip(cut, cut[1:], strict=False):
            seeds.setdefault(notice[low:high], []).append((k, low, high - low))
    for seed, where in seeds.items():
        automaton.add_word(seed, where)
    automaton.make_automaton()
    return found, automaton


def normalised(data: np.ndarray, at: np.ndarray) -> tuple[bytes, np.ndarray]:
    """Lower-case words with a space after each, and the n + 1 offsets of the texts."""
    inside = word_table("alnum")[data]
    keep = inside.copy()
    keep[1:] |= inside[:-1]
    put = np.where(inside, LOWER[data], 32).astype(np.uint8)
    return put[keep].tobytes(), np.r_[0, np.cumsum(keep)][at]


def fuzzy_finds(flat: bytes, at: np.ndarray) -> list[tuple[int, str, int, int, int, float]]:
    """(text, label, first character, end, edits, share matched) of each notice; offsets in the text's normalised bytes."""
    notices, automaton = _notices()
    text = flat.decode("latin-1")  # one character a byte
    around: dict[tuple[int, int], list[tuple[int, int]]] = {}
    for end, where in automaton.iter(text):
        for k, low, size in where:
            start = end + 1 - size
            own = int(np.searchsorted(at, start, side="right")) - 1
            slack = notices[k][2]
            window = max(int(at[own]), start - low - slack), min(int(at[own + 1]), start - low + len(notices[k][0]) + slack)
            spans_ = around.setdefault((own, k), [])
            if spans_ and spans_[-1][0] <= window[0] <= spans_[-1][1]:
                spans_[-1] = spans_[-1][0], max(spans_[-1][1], window[1])
            else:
                spans_.append(window)
    out = []
    for (own, k), windows in around.items():
        notice, label, _, pattern = notices[k]
        for low, high in windows:
            # the best match of a window first, then those of what is left before and after it
            left = [(low, high)]
            while left:
                low, high = left.pop()
                m = pattern.search(text, low, high)
                if m and m.end() > m.start():
                    edits = sum(m.fuzzy_counts)
                    out.append((own, label, m.start() - int(at[own]), m.end() - int(at[own]), edits, 1 - edits / len(notice)))
                    left += [(m.end(), high), (low, m.start())]
    return out


def phrase_places(data: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, list[tuple[int, int, str]]]:
    """Words of each text, and (text, word, label) of each place of a phrase."""
    lower = LOWER[data]
    starts, ends, words_at = spans(lower, at, "alnum")
    hashes = span_hashes(lower, starts, ends)
    out = []
    for phrase, label in PHRASES.items():
        words = phrase.encode().split()
        n = len(words)
        if len(hashes) < n:
            continue
        wanted = hash_of(words)
        place = np.flatnonzero(hashes[:len(hashes) - n + 1] == wanted[0])
        for k in range(1, n):
            place = place[hashes[place + k] == wanted[k]]
        own = np.searchsorted(words_at, place, side="right") - 1
        for p, t in zip(place.tolist(), own.tolist(), strict=True):
            if p + n <= words_at[t + 1] and all(bytes(lower[starts[p + k]:ends[p + k]]) == w for k, w in enumerate(words)):
                out.append((t, p - int(words_at[t]), label))
    return np.diff(words_at), out


def scanned(docs: DataFrame) -> DataFrame:
    """For every row of ``docs``: doc_id, n_words, bases: array of (word, label), finds: array of (label, first, last, edits, share)."""
    importable(docs.sparkSession)
    kind = docs.schema["doc_id"].dataType.simpleString()
    base = pa.list_(pa.struct([("word", pa.int64()), ("label", pa.string())]))
    find = pa.list_(pa.struct([("label", pa.string()), ("start", pa.int64()), ("stop", pa.int64()), ("edits", pa.int64()), ("share", pa.float64())]))

    def of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            n_words, bases, finds = [], [], []
            for low, high, data, at in pieces(batch.column("text")):
                n, places = phrase_places(data, at)
                own_bases, own_finds = [[] for _ in range(high - low)], [[] for _ in range(high - low)]
                for t, word, label in places:
                    own_bases[t].append({"word": word, "label": label})
                for t, label, start, stop, edits, share in fuzzy_finds(*normalised(data, at)) if len(data) else []:
                    own_finds[t].append({"label": label, "start": start, "stop": stop, "edits": edits, "share": share})
                n_words += n.tolist()
                bases += own_bases
                finds += own_finds
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(n_words, pa.int64()), pa.array(bases, base), pa.array(finds, find)], names=["doc_id", "n_words", "bases", "finds"])

    return docs.select("doc_id", "text").mapInArrow(of, f"doc_id {kind}, n_words long, bases array<struct<word:long,label:string>>, finds array<struct<label:string,start:long,stop:long,edits:long,share:double>>")


def summary(found: DataFrame) -> DataFrame:
    """One digest row for each row of ``scanned``."""
    words, base = F.col("bases.word"), F.col("bases.label")
    listed = lambda c: F.array_join(F.sort_array(F.array_distinct(c)), ",")
    return found.select(
        "doc_id", "n_words", F.size("bases").cast("long").alias("n_base"), F.array_min(words).alias("first_word"), F.array_max(words).alias("last_word"),
        listed(base).alias("base_labels"), listed(F.concat(base, F.col("finds.label"))).alias("labels"),
        F.when(F.size("bases") > 0, F.lit(1.0)).otherwise(F.coalesce(F.array_max("finds.share"), F.lit(0.0))).alias("score"),
        F.size("finds").cast("long").alias("n_fuzzy"))
