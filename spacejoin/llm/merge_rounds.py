"""Byte-pair merging of many words at once, in rounds over flat symbol arrays.

A round finds in every word the pair of lowest rank (leftmost among equals),
merges that pair in all words at once, closes the gaps, and looks up only the
pairs that changed. A word leaves when none of its pairs has a rank. One merge a
round and word keeps the order of the sequential algorithm exactly, also where a
merge makes a new pair that outranks those still waiting.
"""

from __future__ import annotations

import numpy as np

NO_RANK = np.int32(2**31 - 1)


class MergeTable:
    """(left id, right id) -> (rank, merged id), an open-addressing table in two arrays."""

    def __init__(self, left: np.ndarray, right: np.ndarray, rank: np.ndarray, merged: np.ndarray):
        bits = max(4, int(np.ceil(np.log2(max(1, len(left)) * 4))))
        self.shift, self.mask = np.uint64(64 - bits), np.int64((1 << bits) - 1)
        keys = self._key(left, right)
        self.keys = np.full(1 << bits, -1, np.int64)
        self.rank = np.full(1 << bits, NO_RANK, np.int32)
        self.merged = np.zeros(1 << bits, np.int32)
        at, todo = self._home(keys), np.arange(len(keys))
        while len(todo):
            free = self.keys[at[todo]] == -1
            claim = np.full(1 << bits, -1, np.int64)
            claim[at[todo[free]]] = todo[free]
            won = np.zeros(len(keys), bool)
            won[claim[claim >= 0]] = True
            w = todo[won[todo]]
            self.keys[at[w]], self.rank[at[w]], self.merged[at[w]] = keys[w], rank[w], merged[w]
            todo = todo[~won[todo]]
            at[todo] = (at[todo] + 1) & self.mask

    @staticmethod
    def _key(left: np.ndarray, right: np.ndarray) -> np.ndarray:
        return (left.astype(np.int64) << 32) | right.astype(np.int64)

    def _home(self, keys: np.ndarray) -> np.ndarray:
        return ((keys.view(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> self.shift).astype(np.int64)

    def find(self, left: np.ndarray, right: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(rank or NO_RANK, merged id)."""
        keys = self._key(left, right)
        at = self._home(keys)
        there = self.keys[at]
        todo = np.flatnonzero((there != keys) & (there != -1))
        while len(todo):
            at[todo] = (at[todo] + 1) & self.mask
            there = self.keys[at[todo]]
            todo = todo[(there != keys[todo]) & (there != -1)]
        hit = self.keys[at] == keys
        return np.where(hit, self.rank[at], NO_RANK), self.merged[at]


def merge_words(symbols: np.ndarray, bounds: np.ndarray, table: MergeTable) -> tuple[np.ndarray, np.ndarray]:
    """Merged symbols of all words: (flat ids, offsets). ``bounds`` are offsets of the words."""
    n_words = len(bounds) - 1
    out_sym, out_own = [], []
    sym = symbols.astype(np.int32)
    own = np.repeat(np.arange(n_words, dtype=np.int32), np.diff(bounds))
    rank = np.full(len(sym), NO_RANK, np.int32)
    into = np.zeros(len(sym), np.int32)
    inner = np.flatnonzero(own[1:] == own[:-1]) if len(sym) else np.zeros(0, np.int64)
    if len(inner):
        rank[inner], into[inner] = table.find(sym[inner], sym[inner + 1])
    while len(sym):
        head = np.flatnonzero(np.concatenate([[True], own[1:] != own[:-1]]))
        size = np.diff(np.append(head, len(sym)))
        least = np.minimum.reduceat(rank, head)
        done = least == NO_RANK
        if done.any():
            gone = np.repeat(done, size)
            out_sym.append(sym[gone])
            out_own.append(own[gone])
            stay = ~gone
            sym, own, rank, into = sym[stay], own[stay], rank[stay], into[stay]
            size, least = size[~done], least[~done]
            if not len(sym):
                break
        at = np.flatnonzero(rank == np.repeat(least, size))
        at = at[np.concatenate([[True], own[at[1:]] != own[at[:-1]]])]
        sym[at] = into[at]
        keep = np.ones(len(sym), bool)
        keep[at + 1] = False
        at = at - np.arange(len(at))
        sym, own = sym[keep], own[keep]
        rank, into = rank[keep], into[keep]
        last = np.ones(len(sym), bool)
        last[:-1] = own[1:] != own[:-1]
        rank[at[last[at]]] = NO_RANK
        new = np.concatenate([at[~last[at]], at[(at > 0)] - 1])
        new = new[own[new] == own[np.minimum(new + 1, len(own) - 1)]]
        rank[new], into[new] = table.find(sym[new], sym[new + 1])
    if not out_sym:
        return np.zeros(0, np.int32), np.zeros(n_words + 1, np.int64)
    sym, own = np.concatenate(out_sym), np.concatenate(out_own)
    order = np.argsort(own, kind="stable")
    return sym[order], np.concatenate([[0], np.cumsum(np.bincount(own, minlength=n_words))])
