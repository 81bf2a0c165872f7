"""Encoding of many distinct words at once: the lexicon walk and merges on arrays.

Words of one length form a matrix.  All of them take a step of the automaton
together; those it does not know are merged together, each its own best pair in
every round, so that the matrix stays rectangular.  Results equal those of
``Lexicon.get`` and ``BpeRules.merge_ids``, word by word.
"""

from __future__ import annotations

import numpy as np

from condrules.llm.bpe_rules import SHORT, BpeRules


class PairTable:
    """Pairs of symbols -> ``rank * width + merged id``, looked up by arrays.

    Several hash tables in a row; a pair whose place is taken goes to the next,
    smaller one.
    """

    def __init__(self, rules: BpeRules):
        self.none = rules.no_rank
        keys = np.fromiter(rules.ranked.keys(), np.int64, len(rules.ranked))
        values = np.fromiter(rules.ranked.values(), np.int64, len(rules.ranked))
        self.levels = []
        bits = max(4, int(len(keys)).bit_length() + 2)
        while len(keys):
            multiplier = np.uint64(0x9E3779B97F4A7C15 + 2 * len(self.levels))
            shift = np.uint64(64 - bits)
            place = (keys.astype(np.uint64) * multiplier >> shift).astype(np.int64)
            _, first = np.unique(place, return_index=True)
            at_key, at_value = np.full(1 << bits, -1, np.int64), np.full(1 << bits, self.none, np.int64)
            at_key[place[first]], at_value[place[first]] = keys[first], values[first]
            self.levels.append((multiplier, shift, at_key, at_value))
            rest = np.ones(len(keys), bool)
            rest[first] = False
            keys, values = keys[rest], values[rest]
            bits = max(4, int(len(keys)).bit_length() + 2)

    def get(self, keys: np.ndarray) -> np.ndarray:
        out = np.full(keys.shape, self.none, np.int64)
        hashed = keys.astype(np.uint64)
        for multiplier, shift, at_key, at_value in self.levels:
            place = (hashed * multiplier >> shift).astype(np.int64)
            hit = at_key[place] == keys
            out[hit] = at_value[place[hit]]
        return out


class BatchEncoder:
    """Encodes distinct words given as one block of bytes and their ends."""

    def __init__(self, rules: BpeRules, lexicon):
        self.rules, self.pairs, self.width = rules, PairTable(rules), rules.width
        self.of_byte = np.array(rules.of_byte, np.int64)
        # views of the mapped file: nothing of the automaton is copied
        view = lambda part, kind: np.frombuffer(part, kind)
        self.arcs, self.targets, self.skips = (view(x, np.uint32) for x in (lexicon.arcs, lexicon.targets, lexicon.skips))
        self.starts, self.ids = view(lexicon.starts, np.uint32), view(lexicon.ids, np.uint32)
        self.finals = view(lexicon.finals, np.uint8)
        self.root = lexicon.root

    def _walk(self, words: np.ndarray) -> np.ndarray:
        """Rank of each word of a matrix in the lexicon, or -1."""
        alive = np.arange(len(words))
        state = np.full(len(words), self.root, np.uint32)
        rank = np.zeros(len(words), np.int64)
        for j in range(words.shape[1] if len(self.arcs) else 0):
            wanted = (state << np.uint32(8)) | words[alive, j]
            arc = np.minimum(np.searchsorted(self.arcs, wanted), len(self.arcs) - 1)
            known = self.arcs[arc] == wanted
            arc, alive = arc[known], alive[known]
            state, rank = self.targets[arc], rank[known] + self.skips[arc]
        out = np.full(len(words), -1)
        final = self.finals[state] != 0 if len(self.arcs) else np.zeros(len(alive), bool)
        out[alive[final]] = rank[final]
        return out

    def _merge(self, words: np.ndarray, rows: np.ndarray, emit) -> None:
        symbols = self.of_byte[words]
        ranks = self.pairs.get(symbols[:, :-1] * self.width + symbols[:, 1:])
        while len(rows):
            size = symbols.shape[1]
            if size == 1:
                emit(rows, symbols)
                return
            at = ranks.argmin(1)
            best = ranks[np.arange(len(rows)), at]
            done = best == self.pairs.none
            if done.any():
                emit(rows[done], symbols[done])
                left = ~done
                rows, symbols, ranks, at, best = rows[left], symbols[left], ranks[left], at[left], best[left]
                if not len(rows):
                    return
            new, every = best % self.width, np.arange(len(rows))
            place = np.arange(size - 1)
            symbols = np.take_along_axis(symbols, place + (place > at[:, None]), 1)
            symbols[every, at] = new
            place = np.arange(size - 2)
            ranks = np.take_along_axis(ranks, place + (place >= at[:, None]), 1)
            before = np.flatnonzero(at > 0)
            ranks[before, at[before] - 1] = self.pairs.get(symbols[before, at[before] - 1] * self.width + new[before])
            after = np.flatnonzero(at < size - 2)
            ranks[after, at[after]] = self.pairs.get(new[after] * self.width + symbols[after, at[after] + 1])

    def encode(self, block: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Number of ids of each word, and all ids in a row.

        Word ``i`` is ``block[ends[i]:ends[i + 1]]``; words are not empty.
        """
        sizes = np.diff(ends)
        counts = np.zeros(len(sizes), np.int64)
        found: list[tuple[np.ndarray, np.ndarray]] = []

        def emit(rows: np.ndarray, ids: np.ndarray) -> None:
            counts[rows] = ids.shape[1]
            found.append((rows, ids))

        for size in np.unique(sizes).tolist():
            rows = np.flatnonzero(sizes == size)
            if size > SHORT:
                for r in rows.tolist():
                    ids = self.rules.merge_ids(block[ends[r] : ends[r + 1]].tobytes())
                    emit(np.array([r]), np.array([ids], np.int64))
                continue
            words = block[ends[rows][:, None] + np.arange(size)]
            rank = self._walk(words)
            known = rank >= 0
            lengths = self.starts[rank[known] + 1].astype(np.int64) - self.starts[rank[known]]
            for n in np.unique(lengths).tolist():
                which = rank[known][lengths == n]
                emit(rows[known][lengths == n], self.ids[self.starts[which][:, None].astype(np.int64) + np.arange(n)])
            self._merge(words[~known], rows[~known], emit)
        flat = np.empty(int(counts.sum()), np.int64)
        starts = np.cumsum(counts) - counts
        for rows, ids in found:
            flat[starts[rows][:, None] + np.arange(ids.shape[1])] = ids
        return counts, flat
