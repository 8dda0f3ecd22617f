"""Byte-pair merging of many words at once, in numpy.

The symbols of all words lie in one flat array. A round looks up the rank of each adjacent pair by binary search over
the sorted pair keys (only pairs that the last round changed are looked up again), finds every word's lowest rank, merges
that pair in all words at the same time and drops the symbols that were swallowed. Words without a pair that merges leave.

All places of a word's lowest pair may merge in one round only if no pair that such a merge creates could come before the
rest; ``Merges`` works out for which ranks that is certain. For other ranks (and among equal ranks) only the leftmost place
merges, which is the definition. Very long words take a heap instead, so that their number of rounds stays out of it.
"""

from __future__ import annotations

import heapq

import numpy as np

#: Symbols from which a word is merged by a heap.
LONG_WORD = 4000
_NONE = np.int64(1 << 40)


class Merges:
    """Pairs of symbols: sorted keys, their ranks (lower merges first; equal: the leftmost) and the merged symbols."""

    def __init__(self, left, right, rank, merged):
        left, right = np.asarray(left, np.int64), np.asarray(right, np.int64)
        key = left << 32 | right
        order = np.argsort(key, kind="stable")
        self.keys, self.ranks, self.merged = key[order], np.asarray(rank, np.int64)[order], np.asarray(merged, np.int64)[order]
        lowest: dict[int, int] = {}
        for a, b, r in zip(left.tolist(), right.tolist(), self_ranks := np.asarray(rank, np.int64).tolist(), strict=True):
            for x in (a, b):
                if r < lowest.get(x, 1 << 40):
                    lowest[x] = r
        count = np.bincount(np.asarray(self_ranks, np.int64)) if len(self_ranks) else np.zeros(0, np.int64)
        once = [count[r] == 1 and lowest.get(m, 1 << 40) > r for r, m in zip(self.ranks.tolist(), self.merged.tolist(), strict=True)]
        self.at_once = np.array(once, bool)

    def find(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        """Index of each pair, or -1."""
        if not len(self.keys) or not len(left):
            return np.full(len(left), -1, np.int64)
        key = left << 32 | right
        at = np.minimum(np.searchsorted(self.keys, key), len(self.keys) - 1)
        return np.where(self.keys[at] == key, at, -1)

    def by_heap(self, symbols: list[int]) -> list[int]:
        """One word by the definition: lowest rank first, then leftmost."""
        table = getattr(self, "_table", None)
        if table is None:
            table = self._table = dict(zip(self.keys.tolist(), zip(self.ranks.tolist(), self.merged.tolist(), strict=True), strict=True))
        n = len(symbols)
        after, before = list(range(1, n + 1)), list(range(-1, n - 1))
        heap = [(*found, i, symbols[i], symbols[i + 1]) for i in range(n - 1) if (found := table.get(symbols[i] << 32 | symbols[i + 1]))]
        heap = [(rank, i, new, a, b) for rank, new, i, a, b in heap]
        heapq.heapify(heap)
        while heap:
            _, i, new, a, b = heapq.heappop(heap)
            j = after[i]
            if symbols[i] != a or j >= n or symbols[j] != b:
                continue
            symbols[i], symbols[j] = new, -1
            after[i] = after[j]
            if after[i] < n:
                before[after[i]] = i
            for x, y in ((before[i], i), (i, after[i])):
                if x >= 0 and y < n and (found := table.get(symbols[x] << 32 | symbols[y])):
                    heapq.heappush(heap, (found[0], x, found[1], symbols[x], symbols[y]))
        return [s for s in symbols if s >= 0]


def merge(symbols: np.ndarray, at: np.ndarray, table: Merges) -> tuple[np.ndarray, np.ndarray]:
    """Symbols of words and their n + 1 offsets, merged as far as the table goes."""
    n = np.diff(at)
    result: dict[int, list[int]] = {k: table.by_heap(symbols[at[k]:at[k + 1]].tolist()) for k in np.flatnonzero(n >= LONG_WORD).tolist()}
    word = np.repeat(np.arange(len(n)), n)
    use = n[word] < LONG_WORD
    sym, word = symbols[use].astype(np.int64), word[use]
    done_symbols, done_words = [], []

    def pair_at(i: np.ndarray) -> np.ndarray:
        found = table.find(sym[i], sym[np.minimum(i + 1, len(sym) - 1)])
        same = (i + 1 < len(sym)) & (word[np.minimum(i + 1, len(sym) - 1)] == word[i])
        return np.where(same, found, -1)

    pair = pair_at(np.arange(len(sym)))
    while len(sym):
        rank = np.where(pair >= 0, table.ranks[pair], _NONE) if len(table.ranks) else np.full(len(sym), _NONE)
        first = np.flatnonzero(np.r_[True, word[1:] != word[:-1]])
        sizes = np.diff(np.r_[first, len(sym)])
        low = np.minimum.reduceat(rank, first)
        live = np.repeat(low < _NONE, sizes)
        if not live.all():
            done_symbols.append(sym[~live])
            done_words.append(word[~live])
            sym, word, pair, rank = sym[live], word[live], pair[live], rank[live]
            if not len(sym):
                break
            going = low < _NONE
            low, sizes = low[going], sizes[going]
            first = np.cumsum(sizes) - sizes
        chosen = np.flatnonzero(rank == np.repeat(low, sizes))
        own = word[chosen]
        leads = np.r_[True, own[1:] != own[:-1]]
        # a run of overlapping places (a a a) merges at every second one from its start
        breaks = np.r_[True, np.diff(chosen) != 1] | leads
        run = np.maximum.accumulate(np.where(breaks, np.arange(len(chosen)), 0))
        free = (np.arange(len(chosen)) - run) % 2 == 0
        chosen = chosen[leads | (table.at_once[pair[chosen]] & free)]
        sym[chosen] = table.merged[pair[chosen]]
        keep = np.ones(len(sym), bool)
        keep[chosen + 1] = False
        moved = np.cumsum(keep) - 1
        sym, word, pair = sym[keep], word[keep], pair[keep]
        new = moved[chosen]
        again = np.unique(np.r_[new, np.maximum(new - 1, 0)])
        pair[again] = pair_at(again)
    if not done_symbols and not result:
        return np.zeros(0, np.int64), np.zeros(len(at), np.int64)
    if result:
        done_symbols += [np.array(x, np.int64) for x in result.values()]
        done_words += [np.full(len(x), k) for k, x in result.items()]
    words, out = np.concatenate(done_words), np.concatenate(done_symbols)
    order = np.argsort(words, kind="stable")
    return out[order], np.r_[0, np.cumsum(np.bincount(words, minlength=len(n)))]
