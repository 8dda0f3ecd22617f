"""Byte-level BPE encoding and decoding, with the results of the tokenizers library.

Texts are split at special tokens and into words by the vocabulary's pattern. Each distinct word of a batch is merged once,
all of them together (``bpe.merge``); a bounded memory of words that came before saves most of the work, and costs nothing but
time when it is emptied. Decoding maps ids to bytes by a flat byte table, one word at a time, invalid UTF-8 replaced per text.

Null is the empty text, with no tokens; texts of any length are encoded whole. Special tokens inside a text are single ids.
"""

from __future__ import annotations

import functools
import hashlib
import json
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame

from evq.llm.bpe import Merges, merge
from evq.llm.shared import importable

#: Distinct words that a Python worker remembers.
REMEMBERED = 400_000
#: Their characters.
REMEMBERED_CHARACTERS = 8_000_000
#: Characters of text that are encoded together.
CHARACTERS = 1 << 20
#: How the vocabulary's pre-tokenizer splits text (fixed value).
PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
_ASCII = r"'s|'t|'re|'ve|'m|'ll|'d| ?[A-Za-z]+| ?[0-9]+| ?[^\t-\r A-Za-z0-9]+|[\t-\r ]+(?![^\t-\r ])|[\t-\r ]+"


def byte_characters() -> list[str]:
    """The printable character that stands for each byte in byte-level vocabularies."""
    plain = {*range(33, 127), *range(161, 173), *range(174, 256)}
    other = iter(range(256, 512))
    return [chr(b) if b in plain else chr(next(other)) for b in range(256)]


class ByteCodec:
    def __init__(self, path: str):
        import re

        with open(path, encoding="utf-8") as f:
            made = json.load(f)
        self.vocabulary: dict[str, int] = made["model"]["vocab"]
        pairs = [tuple(m.split(" ")) if isinstance(m, str) else tuple(m) for m in made["model"]["merges"]]
        ids = self.vocabulary
        self.table = Merges([ids[a] for a, _ in pairs], [ids[b] for _, b in pairs], range(len(pairs)), [ids[a + b] for a, b in pairs])
        letters = byte_characters()
        self.start = np.array([ids[c] for c in letters], np.int64)
        back = {c: b for b, c in enumerate(letters)}
        self.special = {t["content"]: t["id"] for t in made.get("added_tokens", [])}
        size = max([*ids.values(), *self.special.values()]) + 1
        self.bytes = [b""] * size
        for token, k in ids.items():
            self.bytes[k] = bytes(back[c] for c in token)
        for token, k in self.special.items():
            self.bytes[k] = token.encode()
        self.at_special = re.compile("(" + "|".join(map(re.escape, sorted(self.special, key=len, reverse=True))) + ")") if self.special else None
        self.any, self.ascii = regex.compile(PATTERN.replace(r"\s", r"\p{White_Space}").replace(r"\S", r"\P{White_Space}")), re.compile(_ASCII)
        self.mark = "<" if all("<" in t for t in self.special) else ""  # what a text with special tokens has
        self.known: dict[str, tuple[int, str, bytes]] = {}
        self.held = 0

    def split(self, text: str) -> list[str]:
        find = self.ascii.findall if text.isascii() else self.any.findall
        if not self.at_special or self.mark not in text:
            return find(text)
        return [w for part in self.at_special.split(text) for w in ([part] if part in self.special else find(part))]

    def encode_words(self, words: list[str]) -> list[np.ndarray]:
        raw = [w.encode() for w in words]
        at = np.r_[0, np.cumsum([len(r) for r in raw])].astype(np.int64)
        out, to = merge(self.start[np.frombuffer(b"".join(raw), np.uint8)], at, self.table)
        for k, w in enumerate(words):
            if w in self.special:
                yield np.array([self.special[w]])
            else:
                yield out[to[k]:to[k + 1]]

    def learn(self, words: set[str]) -> None:
        """Encodes the words that aren't remembered; of each, its number of ids, the ids as text, and the bytes they stand for."""
        if len(self.known) > REMEMBERED or self.held > REMEMBERED_CHARACTERS:
            self.known.clear()
            self.held = 0
        new = [w for w in words if w not in self.known]
        self.held += sum(map(len, new))
        for w, ids in zip(new, self.encode_words(new), strict=True):
            listed = ids.tolist()
            self.known[w] = len(listed), ",".join(map(str, listed)), self.decode_bytes(listed)

    def decode_bytes(self, ids: list[int]) -> bytes:
        return b"".join([self.bytes[i] for i in ids])

    def encode(self, texts: list[str]) -> list[list[int]]:
        split = [self.split(t) for t in texts]
        distinct = list({w for s in split for w in s})
        ids = {w: x.tolist() for w, x in zip(distinct, self.encode_words(distinct), strict=True)}
        return [[i for w in s for i in ids[w]] for s in split]

    def decode(self, ids: list[int]) -> str:
        return self.decode_bytes(ids).decode("utf-8", errors="replace")

    def digests(self, texts: list[str]) -> Iterator[tuple[int, str, str]]:
        """Number of ids, SHA-256 of the ids, SHA-256 of the text decoded from them."""
        split = [self.split(t) for t in texts]
        self.learn({w for s in split for w in s})
        known = self.known
        for s in split:
            parts = [known[w] for w in s]
            decoded = b"".join([p[2] for p in parts]).decode("utf-8", errors="replace").encode()
            yield sum([p[0] for p in parts]), hashlib.sha256(",".join([p[1] for p in parts]).encode()).hexdigest(), hashlib.sha256(decoded).hexdigest()


@functools.cache
def codec(path: str) -> ByteCodec:
    return ByteCodec(path)


def some_at_once(texts: list[str | None], most: int = CHARACTERS) -> Iterator[list[str]]:
    """Runs of texts of about so many characters; null as the empty text."""
    now, size = [], 0
    for t in texts:
        now.append(t or "")
        size += len(now[-1])
        if size >= most:
            yield now
            now, size = [], 0
    if now:
        yield now


def encoded(docs: DataFrame, path: str) -> DataFrame:
    """(doc_id, ids: array of int) for every row of ``docs``."""
    importable(docs.sparkSession)

    def of(batches):
        for batch in batches:
            ids = [x for some in some_at_once(batch.column("text").to_pylist()) for x in codec(path).encode(some)]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(ids, pa.list_(pa.int32()))], names=["doc_id", "ids"])

    return docs.select("doc_id", "text").mapInArrow(of, f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, ids array<int>")


def decoded(ids: DataFrame, path: str) -> DataFrame:
    """(doc_id, text) for rows with ``ids``; null ids are no ids."""
    importable(ids.sparkSession)

    def of(batches):
        for batch in batches:
            texts = [codec(path).decode(x or []) for x in batch.column("ids").to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(texts, pa.string())], names=["doc_id", "text"])

    return ids.select("doc_id", "ids").mapInArrow(of, f"doc_id {ids.schema['doc_id'].dataType.simpleString()}, text string")


def round_trips(docs: DataFrame, path: str) -> DataFrame:
    """(doc_id, n_tokens, ids_sha256, decoded_sha256) for every row of ``docs``: encoded, decoded, both as digests."""
    importable(docs.sparkSession)

    def of(batches):
        for batch in batches:
            done = [x for some in some_at_once(batch.column("text").to_pylist()) for x in codec(path).digests(some)]
            n, ids, texts = zip(*done, strict=True) if done else ((), (), ())
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(n, pa.int64()), pa.array(ids, pa.string()), pa.array(texts, pa.string())], names=["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"])

    return docs.select("doc_id", "text").mapInArrow(of, f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, n_tokens long, ids_sha256 string, decoded_sha256 string")
