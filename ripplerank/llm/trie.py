"""An n-gram trie in Elias-Fano sequences, in a memory-mapped file.

A level holds, for each node of the level above, a sorted run of children. A
run is made monotone with those before it by adding the last value of the
run before, so that the whole level is one non-decreasing sequence; where
runs start is another. Both are stored as Elias-Fano sequences: low bits of
each value packed, high bits in unary, about two bits plus the low ones a
value. A child is looked up by a successor search within its node's run,
relative to the run's base. Values of nodes are quantised to 16 bits on an
even grid.
"""

from __future__ import annotations

import os
import tempfile

import numpy as np

_U = np.uint64
_POP = np.array([bin(i).count("1") for i in range(256)], np.uint8)
#: Place of the k-th set bit of a byte.
_PICK = np.zeros((256, 8), np.uint8)
for _i in range(256):
    for _k, _p in enumerate([p for p in range(8) if _i >> p & 1]):
        _PICK[_i, _k] = _p


def _words(bits: np.ndarray, size: int) -> np.ndarray:
    """Positions of set bits to 64-bit words."""
    out = np.zeros(size // 64 + 2, _U)
    np.bitwise_or.at(out, bits >> 6, _U(1) << (bits & 63).astype(_U))
    return out


def _popcount(words: np.ndarray) -> np.ndarray:
    return _POP[words.view(np.uint8)].reshape(-1, 8).sum(axis=1, dtype=np.int64)


def _select(words: np.ndarray, before: np.ndarray, k: np.ndarray) -> np.ndarray:
    """Place of the k-th (from 0) set bit, for many k; ``before`` counts set bits ahead of each word."""
    at = np.searchsorted(before, k, side="right") - 1
    left = k - before[at]
    octets = words[at].reshape(-1, 1).view(np.uint8)
    run = np.cumsum(_POP[octets], axis=1, dtype=np.int64)
    byte = (run <= left[:, None]).sum(axis=1)
    rows = np.arange(len(k))
    left = left - np.where(byte > 0, run[rows, byte - 1], 0)
    return at * 64 + byte * 8 + _PICK[octets[rows, byte], left]


class EliasFano:
    """A non-decreasing sequence of non-negative integers."""

    NAMES = ("meta", "low", "high", "ones", "zeros")

    def __init__(self, meta, low, high, ones, zeros):
        self.n, self.bits, self.top = (int(x) for x in meta)
        self.low, self.high, self.ones, self.zeros = low, high, ones, zeros
        self.meta = meta

    @classmethod
    def build(cls, values: np.ndarray) -> EliasFano:
        values = values.astype(_U)
        n = len(values)
        top = int(values[-1]) if n else 0
        bits = max(0, (max(1, top // max(n, 1))).bit_length() - 1)
        low = np.zeros((n * bits) // 64 + 2, _U)
        if n and bits:
            part = values & _U((1 << bits) - 1)
            at = np.arange(n, dtype=_U) * _U(bits)
            word, shift = (at >> _U(6)).astype(np.int64), at & _U(63)
            np.bitwise_or.at(low, word, part << shift)
            over = shift + _U(bits) > _U(64)
            np.bitwise_or.at(low, word[over] + 1, part[over] >> (_U(64) - shift[over]))
        tops = (values >> _U(bits)).astype(np.int64)
        size = n + (top >> bits) + 1
        high = _words(tops + np.arange(n), size)
        ones = np.concatenate([[0], np.cumsum(_popcount(high))[:-1]]).astype(np.int64)
        zeros = np.arange(len(high), dtype=np.int64) * 64 - ones
        return cls(np.array([n, bits, top], np.int64), low, high, ones, zeros)

    def arrays(self) -> list[np.ndarray]:
        return [self.meta, self.low, self.high, self.ones, self.zeros]

    def _low(self, i: np.ndarray) -> np.ndarray:
        if not self.bits:
            return np.zeros(len(i), _U)
        at = i.astype(_U) * _U(self.bits)
        word, shift = (at >> _U(6)).astype(np.int64), at & _U(63)
        out = self.low[word] >> shift
        # A shift by 64 is undefined, so the carried part moves in two steps.
        out |= (self.low[word + 1] << (_U(63) - shift)) << _U(1)
        return out & _U((1 << self.bits) - 1)

    def __getitem__(self, i: np.ndarray) -> np.ndarray:
        if not len(i):
            return np.zeros(0, np.int64)
        tops = _select(self.high, self.ones, i) - i
        return (tops.astype(_U) << _U(self.bits) | self._low(i)).astype(np.int64)

    def successor(self, x: np.ndarray, lo: np.ndarray | None = None, hi: np.ndarray | None = None) -> np.ndarray:
        """Place of the first value of at least x within [lo, hi); hi where there is none."""
        lo = np.zeros(len(x), np.int64) if lo is None else lo
        hi = np.full(len(x), self.n, np.int64) if hi is None else hi
        if not len(x) or not self.n:
            return hi.copy()
        top = np.minimum(x >> self.bits, (self.top >> self.bits) + 1)
        inside = top <= (self.top >> self.bits)
        t = np.where(inside, top, 0)
        # Values below a top are as many as ones before the zero that ends the top before it.
        first = np.where(t > 0, _select(~self.high, self.zeros, np.maximum(t - 1, 0)) - np.maximum(t - 1, 0), 0)
        last = _select(~self.high, self.zeros, t) - t
        first, last = np.where(inside, first, self.n), np.where(inside, last, self.n)
        a, b = np.maximum(first, lo), np.minimum(last, hi)
        part = x.astype(_U) & _U((1 << self.bits) - 1)
        a, b = np.minimum(a, hi), np.maximum(b, np.minimum(a, hi))
        while (open_ := a < b).any():
            mid = (a + b) >> 1
            less = open_ & (self._low(np.minimum(mid, self.n - 1)) < part)
            a, b = np.where(less, mid + 1, a), np.where(open_ & ~less, mid, b)
        return np.minimum(a, hi)


class Grid:
    """Values on an even grid of 2 ** 16 steps."""

    def __init__(self, meta, codes):
        self.meta, self.codes = meta, codes

    @classmethod
    def build(cls, values: np.ndarray) -> Grid:
        lo, hi = (float(values.min()), float(values.max())) if len(values) else (0.0, 0.0)
        step = (hi - lo) / 65535 or 1.0
        return cls(np.array([lo, step]), np.round((values - lo) / step).astype(np.uint16))

    def __getitem__(self, i: np.ndarray) -> np.ndarray:
        return self.meta[0] + self.meta[1] * self.codes[i]


class Trie:
    """Words, the contexts that each was seen after, and the contexts before those; nodes have values.

    Levels are sequences of children, found by rank among all keys of their
    level: ``level`` below words, ``deeper`` below (word, context). A word and
    a deeper node have one value; a (word, context) has two: its own, and one
    as a context of the next word.
    """

    def __init__(self, parts: list):
        self.words, self.contexts, self.starts, self.level, self.farther, self.runs, self.deeper = parts[:7]
        self.value1, self.value2, self.back2, self.value3 = parts[7:]

    @staticmethod
    def _children(parents: int, owner: np.ndarray, key: np.ndarray) -> list[EliasFano]:
        """Keys of a level, where the runs of children start, and the children."""
        known, rank = np.unique(key, return_inverse=True)
        starts = np.searchsorted(owner, np.arange(parents + 1))
        # Runs are made monotone: each starts above the last value of the run before.
        some = np.flatnonzero(np.diff(starts))
        tops = rank[starts[some + 1] - 1] + 1 if len(some) else np.zeros(0, np.int64)
        base = np.zeros(parents, np.int64)
        base[some] = np.concatenate([[0], np.cumsum(tops)[:-1]]) if len(some) else 0
        return [EliasFano.build(known), EliasFano.build(starts), EliasFano.build(base[owner] + rank)]

    @classmethod
    def build(cls, word: np.ndarray, value1: np.ndarray, owner: np.ndarray, context: np.ndarray, value2: np.ndarray, back2: np.ndarray | None = None, pair: np.ndarray | None = None, farther: np.ndarray | None = None, value3: np.ndarray | None = None) -> Trie:
        """``owner`` and ``context`` (sorted by both) are the second level, ``pair`` (place in it) and ``farther`` the third."""
        none = np.zeros(0, np.int64)
        pair, farther = none if pair is None else pair, none if farther is None else farther
        one, two = cls._children(len(word), owner, context), cls._children(len(owner), pair, farther)
        return cls([EliasFano.build(word), *one, *two, Grid.build(value1), Grid.build(value2), Grid.build(np.zeros(len(owner)) if back2 is None else back2), Grid.build(np.zeros(0) if value3 is None else value3)])

    def _sequences(self) -> list[EliasFano]:
        return [self.words, self.contexts, self.starts, self.level, self.farther, self.runs, self.deeper]

    def _grids(self) -> list[Grid]:
        return [self.value1, self.value2, self.back2, self.value3]

    def to_bytes(self) -> bytes:
        arrays = [a for p in self._sequences() for a in p.arrays()] + [a for g in self._grids() for a in (g.meta, g.codes)]
        head = np.array([len(arrays), *[a.nbytes for a in arrays]], np.int64).tobytes()
        return b"".join([head, *[a.tobytes() + b"\0" * (-a.nbytes % 8) for a in arrays]])

    @classmethod
    def open(cls, path: str) -> Trie:
        data = np.memmap(path, np.uint8, "r")
        count = int(data[:8].view(np.int64)[0])
        sizes = data[8 : 8 + 8 * count].view(np.int64)
        kinds = [np.int64, _U, _U, np.int64, np.int64] * 7 + [np.float64, np.uint16] * 4
        at, arrays = 8 + 8 * count, []
        for n, kind in zip(sizes, kinds, strict=True):
            arrays.append(data[at : at + n].view(kind))
            at += int(n) + int(-n % 8)
        return cls([*[EliasFano(*arrays[5 * i : 5 * i + 5]) for i in range(7)], *[Grid(*arrays[35 + 2 * i : 37 + 2 * i]) for i in range(4)]])

    @classmethod
    def from_bytes(cls, data: bytes) -> Trie:
        """A trie in a file of the task's own, which goes with the mapping; executors share nothing through it."""
        fd, path = tempfile.mkstemp(suffix=".trie")
        try:
            with os.fdopen(fd, "wb") as f:
                f.write(data)
            return cls.open(path)
        finally:
            os.unlink(path)

    def mapped(self) -> Trie:
        return Trie.from_bytes(self.to_bytes())

    def bytes(self) -> int:
        return sum(a.nbytes for p in self._sequences() for a in p.arrays()) + sum(g.codes.nbytes for g in self._grids())

    @staticmethod
    def _place(of: EliasFano, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        at = of.successor(x)
        safe = np.minimum(at, max(0, of.n - 1))
        return safe, (at < of.n) & (of[safe] == x) if of.n else np.zeros(len(x), bool)

    def find(self, word: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Place of each word, and whether it is there."""
        return self._place(self.words, word)

    def _child(self, keys: EliasFano, starts: EliasFano, level: EliasFano, at: np.ndarray, key: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Place of the child with a key below each node, by successor search in the node's run; and whether it is there."""
        place, found = np.zeros(len(at), np.int64), np.zeros(len(at), bool)
        rank, known = self._place(keys, key)
        lo, hi = starts[at], starts[at + 1]
        live = np.flatnonzero(known & (hi > lo))
        lo, hi = lo[live], hi[live]
        base = np.where(lo > 0, level[np.maximum(lo - 1, 0)] + 1, 0) if len(live) else lo
        x = base + rank[live]
        there = level.successor(x, lo, hi)
        hit = there < hi
        hit[hit] = level[there[hit]] == x[hit]
        found[live[hit]] = True
        place[live[hit]] = there[hit]
        return place, found

    def pair(self, at: np.ndarray, context: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Place of (word place, context), and whether it is there."""
        return self._child(self.contexts, self.starts, self.level, at, context)

    def triple(self, pair: np.ndarray, farther: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Place of (pair place, context before), and whether it is there."""
        return self._child(self.farther, self.runs, self.deeper, pair, farther)

    def look(self, at: np.ndarray, context: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Values of (word place, context), and whether the pair is there."""
        place, found = self.pair(at, context)
        out = np.zeros(len(at))
        out[found] = self.value2[place[found]]
        return out, found
