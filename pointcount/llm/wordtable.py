"""Vectorised look-up of the words of many texts in a bounded table.

Texts are laid out in blocks; a block's words are hashed by array operations and looked up together in an open
addressing table of 64-bit hashes. Only words that the table lacks become Python objects, once each. When the table is
full it starts anew, so its size is bounded whatever the vocabulary.
"""

from __future__ import annotations

from collections.abc import Callable

import numpy as np

from .common import _BLOCK, _BYTE, _M2, _powers, mix64

_FIRST = np.uint64(0x8EBC6AF09C88C6E3)
ONLY_SPACES = np.zeros(256, bool)
ONLY_SPACES[32] = True


class WordTable:
    def __init__(self, capacity: int = 1 << 19) -> None:
        self.capacity, self.mask = capacity, 2 * capacity - 1
        self.keys = np.zeros(2 * capacity, np.uint64)
        self.rows = np.zeros(2 * capacity, np.int32)
        self.used = 0

    def clear(self) -> None:
        self.keys[:], self.used = 0, 0

    def find(self, h: np.ndarray) -> np.ndarray:
        """Row of each hash, -1 where it is missing."""
        out = np.full(len(h), -1, np.int64)
        at, todo = (h & np.uint64(self.mask)).astype(np.int64), np.arange(len(h))
        while len(todo):
            seen = self.keys[at]
            hit = seen == h[todo]
            out[todo[hit]] = self.rows[at[hit]]
            on = ~hit & (seen != 0)
            todo, at = todo[on], (at[on] + 1) & self.mask
        return out

    def insert(self, h: np.ndarray, rows: np.ndarray) -> None:
        """Add distinct hashes that are not in the table."""
        at, todo = (h & np.uint64(self.mask)).astype(np.int64), np.arange(len(h))
        self.used += len(h)
        while len(todo):
            free = np.flatnonzero(self.keys[at] == 0)
            slots, first = np.unique(at[free], return_index=True)
            won = free[first]
            self.keys[slots], self.rows[slots] = h[todo[won]], rows[todo[won]]
            left = np.ones(len(todo), bool)
            left[won] = False
            todo, at = todo[left], (at[left] + 1) & self.mask


class Block:
    """Words of some texts: hashes, byte starts and ends, the text each lies in, and texts cut at single separators only."""

    def __init__(self, texts: list[bytes], space: np.ndarray) -> None:
        self.data = b" ".join(texts)
        a = np.frombuffer(self.data, np.uint8)
        sizes = np.fromiter(map(len, texts), np.int64, len(texts))
        offsets = np.concatenate([[0], np.cumsum(sizes + 1)])
        gap = np.ones(len(a) + 2, bool)
        gap[1:-1] = space[a]
        edges = np.flatnonzero(gap[1:] != gap[:-1])
        self.starts, self.ends = edges[::2], edges[1::2]
        powers, inverse = _powers()
        sums = np.zeros(len(a) + 1, np.uint64)
        np.cumsum(_BYTE[a] * powers[: len(a)], out=sums[1:])
        h = mix64((sums[self.ends] - sums[self.starts]) * inverse[self.starts] + (self.ends - self.starts).astype(np.uint64) * _M2)
        self.text = np.searchsorted(offsets, self.starts, side="right") - 1
        self.counts = np.bincount(self.text, minlength=len(texts))
        self.first_word = np.concatenate([[0], np.cumsum(self.counts)])
        self.leads = self.starts == offsets[self.text]
        h[self.leads] ^= _FIRST  # the first word of a text has no space before it
        h[h == 0] = 1
        self.hashes = h
        spaces = np.concatenate([[0], np.cumsum(gap[1:-1])])
        between = spaces[np.minimum(offsets[:-1] + sizes, len(a))] - spaces[np.minimum(offsets[:-1], len(a))]
        self.single = between == self.counts - 1  # no empty words: no runs of separators, none at an end


def blocks(texts: list[bytes], most: int = _BLOCK) -> list[tuple[int, int]]:
    """Ranges of texts that fit in a block; a longer text is a range of its own."""
    out, start, size = [], 0, 0
    for i, t in enumerate(texts):
        if i > start and size + len(t) + 1 > most:
            out.append((start, i))
            start, size = i, 0
        size += len(t) + 1
    if texts:
        out.append((start, len(texts)))
    return out


class Rows:
    """Word -> row; ``make(words, leads)`` fills the rows of new words and gives their numbers."""

    def __init__(self, capacity: int, make: Callable[[list[bytes], list[bool]], np.ndarray], restart: Callable[[], None]) -> None:
        self.table, self.make, self.restart = WordTable(capacity), make, restart

    def of(self, block: Block) -> np.ndarray:
        rows = self.table.find(block.hashes)
        missing = np.flatnonzero(rows < 0)
        if len(missing):
            new, first, back = np.unique(block.hashes[missing], return_index=True, return_inverse=True)
            if self.table.used + len(new) > self.table.capacity:
                self.table.clear()
                self.restart()
                return self.of(block)
            at = missing[first]
            words = [block.data[a:b] for a, b in zip(block.starts[at].tolist(), block.ends[at].tolist())]
            made = self.make(words, block.leads[at].tolist())
            self.table.insert(new, made)
            rows[missing] = made[back]
        return rows


class Pool:
    """Rows of ids in one growing array, gathered for many words at once. An empty row's length may mark it unsafe."""

    def __init__(self, capacity: int) -> None:
        self.ids, self.fill = np.zeros(1 << 20, np.uint32), 0
        self.start, self.length = np.zeros(capacity + 1, np.int64), np.zeros(capacity + 1, np.int32)
        self.used = 0

    def clear(self) -> None:
        self.fill = self.used = 0

    def add(self, parts: list[np.ndarray], lengths: list[int]) -> np.ndarray:
        """New rows; ``lengths`` of -1 mark rows without ids."""
        flat = np.concatenate(parts) if parts else np.empty(0, np.uint32)
        while self.fill + len(flat) > len(self.ids):
            self.ids = np.concatenate([self.ids, np.zeros_like(self.ids)])
        self.ids[self.fill : self.fill + len(flat)] = flat
        n = np.array(lengths, np.int64)
        real = np.maximum(n, 0)
        rows = np.arange(self.used, self.used + len(n))
        self.start[rows], self.length[rows] = self.fill + np.cumsum(real) - real, n
        self.fill += len(flat)
        self.used += len(n)
        return rows

    def gather(self, rows: np.ndarray) -> np.ndarray:
        lengths = np.maximum(self.length[rows], 0).astype(np.int64)
        ends = np.cumsum(lengths)
        total = int(ends[-1]) if len(ends) else 0
        return self.ids[np.repeat(self.start[rows] - (ends - lengths), lengths) + np.arange(total)]
