"""Token counts of a sentencepiece BPE model, by rank-synchronous merging of ragged arrays.

A text becomes one string with a marker before it and for each space; no piece of the model has the marker after another
character, so the string falls apart before markers into pre-tokens that cannot merge with each other (checked when the model
is read). Distinct pre-tokens of a batch are merged together, each by its own lowest-ranked pair in every round
(``bpe.merge``); surviving symbols are counted, a character outside the vocabulary as its UTF-8 bytes.

Null and empty texts have no tokens. Texts of any length count whole.
"""

from __future__ import annotations

import functools
import re

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from evq.llm.bpe import Merges, merge
from evq.llm.bpe_codec import REMEMBERED, REMEMBERED_CHARACTERS, some_at_once
from evq.llm.shared import importable

MARKER = "▁"
#: Kinds of pieces that merging can make: normal and user-defined.
_MERGEABLE = (1, 4)


class PieceCounter:
    def __init__(self, path: str):
        from sentencepiece import sentencepiece_model_pb2 as proto

        with open(path, "rb") as f:
            model = proto.ModelProto.FromString(f.read())
        spec, kind = model.normalizer_spec, model.trainer_spec
        if kind.model_type != 2 or spec.name != "identity" or spec.remove_extra_whitespaces or not spec.escape_whitespaces or not kind.byte_fallback:
            raise ValueError("a BPE model with byte fallback and identity normalisation is needed")
        self.prefix = MARKER if spec.add_dummy_prefix else ""
        scores = {p.piece: p.score for p in model.pieces if p.type in _MERGEABLE}
        if any(MARKER in p.lstrip(MARKER) for p in scores):
            raise ValueError("a piece crosses the start of a word")
        alone = "\n" if not any("\n" in p for p in scores) else ""
        self.words = re.compile(f"{MARKER}+[^{MARKER}{alone}]*|[^{MARKER}{alone}]+" + (f"|{alone}+" if alone else ""))
        self.symbol = {p: k for k, p in enumerate(scores)}
        rank = {s: k for k, s in enumerate(sorted(set(scores.values()), reverse=True))}
        rows = [(a, b, rank[s], p) for p, s in scores.items() for k in range(1, len(p)) if (a := p[:k]) in self._symbols(p) and (b := p[k:]) in self.symbol]
        self.table = Merges([self.symbol[a] for a, *_ in rows], [self.symbol[b] for _, b, *_ in rows], [r for *_, r, _ in rows], [self.symbol[p] for *_, p in rows])
        self.n_pieces = len(scores)
        self.known: dict[str, int] = {}
        self.held = 0

    def _symbols(self, piece: str) -> dict[str, int]:
        for c in piece:  # characters that are no pieces by themselves still take part in merges
            self.symbol.setdefault(c, len(self.symbol))
        return self.symbol

    def count_words(self, words: list[str]) -> np.ndarray:
        joined = "".join(words)
        at = np.r_[0, np.cumsum([len(w) for w in words])].astype(np.int64)
        codes = np.frombuffer(joined.encode("utf-32-le"), np.uint32)
        distinct, where = np.unique(codes, return_inverse=True)
        chars = [chr(c) for c in distinct.tolist()]
        ids = np.array([self.symbol.get(c, len(self.symbol) + k) for k, c in enumerate(chars)], np.int64)
        size = dict(zip(ids.tolist(), (len(c.encode()) for c in chars), strict=True))
        out, to = merge(ids[where] if len(chars) else np.zeros(0, np.int64), at, self.table)
        kinds, place = np.unique(out, return_inverse=True)
        weight = np.array([1 if k < self.n_pieces else size[k] for k in kinds.tolist()], np.int64)
        total = np.r_[0, np.cumsum(weight[place])] if len(kinds) else np.zeros(len(out) + 1, np.int64)
        return total[to[1:]] - total[to[:-1]]

    def count(self, texts: list[str]) -> list[int]:
        split = [self.words.findall(self.prefix + t.replace(" ", MARKER)) if t else [] for t in texts]
        if len(self.known) > REMEMBERED or self.held > REMEMBERED_CHARACTERS:
            self.known.clear()
            self.held = 0
        new = list({w for s in split for w in s} - self.known.keys())
        self.held += sum(map(len, new))
        self.known.update(zip(new, self.count_words(new).tolist(), strict=True))
        return [sum(map(self.known.__getitem__, s)) for s in split]


@functools.cache
def counter(path: str) -> PieceCounter:
    return PieceCounter(path)


def counted(docs: DataFrame, path: str, limit: int = 4096) -> DataFrame:
    """(doc_id, n_bytes, n_tokens, over_limit) for every row of ``docs``."""
    importable(docs.sparkSession)

    def of(batches):
        for batch in batches:
            texts = batch.column("text")
            n = [x for some in some_at_once(texts.to_pylist()) for x in counter(path).count(some)]
            size = pc.fill_null(pc.binary_length(texts), 0).cast(pa.int64())
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), size, pa.array(n, pa.int64())], names=["doc_id", "n_bytes", "n_tokens"])

    plain = docs.select("doc_id", "text").mapInArrow(of, f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, n_bytes long, n_tokens long")
    return plain.withColumn("over_limit", F.col("n_tokens") > limit)
