"""Words of many texts at once, as arrays.

A batch of texts is one run of UTF-8 bytes. Both word rules used in this
subpackage are byte classes with ASCII separators, so word borders and
64-bit word hashes come from whole-array operations and no Python object is
made per word. Memory beyond the batch stays bounded: bytes are hashed in
pieces of ``PIECE`` bytes cut between words, however long a text is.
"""

from __future__ import annotations

import ctypes
from typing import NamedTuple

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

PIECE = 1 << 21

_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32

#: Words are runs without ASCII white space: space and 0x09 to 0x0D.
SPACED = np.ones(256, dtype=bool)
SPACED[[0x20, *range(0x09, 0x0E)]] = False
#: Words are runs of digits, lower-case letters and non-ASCII bytes.
ALNUM = np.zeros(256, dtype=bool)
ALNUM[0x30:0x3A] = ALNUM[0x61:0x7B] = ALNUM[0x80:] = True

_RNG = np.random.default_rng(20240607)
_BYTE = _RNG.integers(1, 2**63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_BASE = 0x9E3779B97F4A7C15 | 1
_STEP = np.uint64(0xD6E8FEB86659FD93)


class Words(NamedTuple):
    """Words of a batch. ``first[d]:first[d+1]`` are the words of text d."""

    data: np.ndarray  # bytes of all texts
    start: np.ndarray  # byte where a word starts
    end: np.ndarray
    hash: np.ndarray  # uint64
    first: np.ndarray  # len(texts) + 1

    @property
    def counts(self) -> np.ndarray:
        return np.diff(self.first)

    @property
    def doc(self) -> np.ndarray:
        return np.repeat(np.arange(len(self.first) - 1), self.counts)

    def text(self, i: int) -> bytes:
        return self.data[self.start[i] : self.end[i]].tobytes()


def give_back() -> None:
    """Returns freed memory to the system: a worker is kept for later tasks of any stage."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (OSError, AttributeError):  # not glibc
        return


def lean(run):
    """A map over batches that gives back its memory at its end."""

    def call(batches):
        yield from run(batches)
        give_back()

    return call


def mix(h: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit values that spreads every bit."""
    h = h ^ (h >> np.uint64(30))
    h = h * np.uint64(0xBF58476D1CE4E5B9)
    h ^= h >> np.uint64(27)
    h *= np.uint64(0x94D049BB133111EB)
    return h ^ (h >> np.uint64(31))


_powers: dict[str, np.ndarray] = {}


def _tables(n: int) -> tuple[np.ndarray, np.ndarray]:
    if len(_powers.get("up", ())) < n:
        m = max(n, PIECE)
        inverse = pow(_BASE, -1, 2**64)
        for name, base in (("up", _BASE), ("down", inverse)):
            steps = np.full(m, base, dtype=np.uint64)
            steps[0] = 1
            _powers[name] = np.multiply.accumulate(steps)
    return _powers["up"], _powers["down"]


def raw(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and byte offsets of an array of strings; a null is an empty text."""
    if isinstance(texts, pa.ChunkedArray):
        texts = texts.combine_chunks() if texts.num_chunks != 1 else texts.chunk(0)
    if texts.null_count:
        texts = pc.fill_null(texts, "")
    texts = texts.cast(pa.large_binary())
    _, offsets, data = texts.buffers()
    offsets = np.frombuffer(offsets, np.int64, len(texts) + 1 + texts.offset)[texts.offset :] if offsets else np.zeros(1, np.int64)
    data = np.frombuffer(data, np.uint8) if data and data.size else np.zeros(0, np.uint8)
    return data[offsets[0] : offsets[-1]], offsets - offsets[0]


def split(texts: pa.Array, kind: np.ndarray, lower: bool) -> Words:
    data, offsets = raw(texts)
    size, lo = len(data), 0
    parts: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []
    while lo < size:
        hi = min(lo + PIECE, size)
        if hi < size:
            edge = int(offsets[np.searchsorted(offsets, hi, side="right") - 1])
            gap = np.flatnonzero(~kind[_LOWER[data[max(lo, hi - 4096) : hi]]])
            cut = max(edge, max(lo, hi - 4096) + int(gap[-1]) + 1 if len(gap) else lo)
            while cut <= lo:  # one word fills the piece
                hi = min(hi + PIECE, size)
                gap = np.flatnonzero(~kind[_LOWER[data[lo:hi]]])
                edge = int(offsets[np.searchsorted(offsets, hi, side="right") - 1])
                cut = size if hi == size and not len(gap) and edge <= lo else max(edge, lo + int(gap[0]) + 1 if len(gap) else lo)
            hi = cut
        piece = data[lo:hi]
        if lower:
            piece = _LOWER[piece]
        inside = kind[piece]
        fresh = offsets[np.searchsorted(offsets, lo, side="left") : np.searchsorted(offsets, hi, side="left")] - lo
        opens, closes = inside.copy(), inside.copy()
        opens[1:] &= ~inside[:-1]
        closes[:-1] &= ~inside[1:]
        opens[fresh] = inside[fresh]
        before = fresh[fresh > 0] - 1
        closes[before] = inside[before]
        start, end = np.flatnonzero(opens), np.flatnonzero(closes) + 1
        up, down = _tables(len(piece))
        run = np.zeros(len(piece) + 1, dtype=np.uint64)
        np.cumsum(_BYTE[piece] * up[: len(piece)], out=run[1:])
        value = mix((run[end] - run[start]) * down[start] + (end - start).astype(np.uint64) * _STEP)
        parts.append((start + lo, end + lo, value))
        lo = hi
    empty = np.zeros(0, np.int64)
    start, end, value = (np.concatenate(x) for x in zip(*parts, strict=True)) if parts else (empty, empty, np.zeros(0, np.uint64))
    return Words(data, start, end, value, np.searchsorted(start, offsets, side="left"))


def grams(h: np.ndarray, n: int) -> np.ndarray:
    """Hashes of all runs of n values; runs over the end of a text are the caller's to leave out."""
    m = len(h) - n + 1
    if m <= 0:
        return np.zeros(0, np.uint64)
    out = np.zeros(m, dtype=np.uint64)
    for j in range(n):
        out *= _STEP
        out += h[j : j + m]
    return mix(out + np.uint64(n))


def grams_at(h: np.ndarray, at: np.ndarray, n: int) -> np.ndarray:
    """As grams, at the given places only."""
    out = np.zeros(len(at), dtype=np.uint64)
    for j in range(n):
        out *= _STEP
        out += h[at + j]
    return mix(out + np.uint64(n))


def whole(words: Words, n: int) -> np.ndarray:
    """Places where a run of n words lies within one text."""
    ok = np.ones(max(0, len(words.hash) - n + 1), dtype=bool)
    ends = words.first[1:-1]
    for j in range(1, n):
        at = ends - j
        ok[at[(at >= 0) & (at < len(ok))]] = False
    return np.flatnonzero(ok)


def shingles(words: Words, n: int) -> tuple[np.ndarray, np.ndarray]:
    """(text, hash) of each distinct n-gram of each text, ordered by both; a shorter text counts as one gram."""
    at = whole(words, n)
    doc, value = words.doc[at], grams(words.hash, n)[at]
    counts = words.counts
    more_doc, more = [doc], [value]
    for k in range(1, n):
        of = np.flatnonzero(counts == k)
        if len(of):
            more_doc.append(of)
            more.append(grams_at(words.hash, words.first[of], k))
    doc, value = np.concatenate(more_doc), np.concatenate(more)
    order = np.lexsort((value, doc))
    doc, value = doc[order], value[order]
    keep = np.ones(len(doc), dtype=bool)
    keep[1:] = (doc[1:] != doc[:-1]) | (value[1:] != value[:-1])
    return doc[keep], value[keep]
