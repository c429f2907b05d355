"""Uniform numbers from keys: a rerun task draws what it drew before."""

from __future__ import annotations

from hashlib import md5

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

#: Numbers of what is drawn.
PURPOSES = {"stop": 1, "slot": 2, "bin": 3, "coin": 4, "round": 5, "draw": 6, "hub": 7}
STOP, SLOT, START = PURPOSES["stop"], PURPOSES["slot"], PURPOSES["bin"]
_NAMES = {v: k for k, v in PURPOSES.items()}
_U = np.uint64


def uniform(*keys: Column | int | str, mode: str = "md5") -> Column:
    """In [0, 1) by a hash of the keys. ``md5`` equals what SQL engines with md5 compute; ``xx`` is faster, and equals ``uniform_array``."""
    if mode == "xx":
        longs = [(k if isinstance(k, Column) else F.lit(PURPOSES.get(k, k))).cast("long") for k in keys]
        return F.pmod(F.xxhash64(*longs), F.lit(1 << 52)).cast("double") / float(1 << 52)
    cols = [k if isinstance(k, Column) else F.lit(k) for k in keys]
    said = F.concat_ws(":", *[c.cast("string") for c in cols])
    return F.conv(F.substring(F.md5(said.cast("binary")), 1, 8), 16, 10).cast("double") / 4294967296.0


def uniform_sql(*keys: str) -> str:
    """The md5 mode as SQL of an engine with hexadecimal casts."""
    return f"(('0x' || substr(md5(concat_ws(':', {', '.join(f'({k})::VARCHAR' for k in keys)})), 1, 8))::BIGINT / 4294967296.0)"


# The multipliers of the 64-bit hash that the JVM's xxhash64 is.
_P1, _P2, _P3, _P4, _P5 = (_U(x) for x in (0x9E3779B185EBCA87, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x85EBCA77C2B2AE63, 0x27D4EB2F165667C5))


def _turn(x: np.ndarray, by: int) -> np.ndarray:
    return x << _U(by) | x >> _U(64 - by)


def hash_array(*keys: np.ndarray | int, h: np.ndarray | None = None) -> np.ndarray:
    """The hash of columns of whole numbers; each column's hash seeds the next. ``h``: the hash of columns before."""
    h = np.array([42], _U) if h is None else h
    with np.errstate(over="ignore"):
        for k in keys:
            x = np.asarray(k, np.int64).reshape(-1).view(_U)
            h = h + _P5 + _U(8)
            h = h ^ _turn(x * _P2, 31) * _P1
            h = _turn(h, 27) * _P1 + _P4
            h = (h ^ h >> _U(33)) * _P2
            h = (h ^ h >> _U(29)) * _P3
            h = h ^ h >> _U(32)
    return h


def bits_array(h: np.ndarray, key: int) -> np.ndarray:
    """52 bits of the hash that goes on from ``h`` with one number; in [0, 1) they are ``uniform_array`` times 2^52."""
    with np.errstate(over="ignore"):
        h = h + (_P5 + _U(8))
        h ^= _turn(np.array([key], np.int64).view(_U) * _P2, 31) * _P1
        low = h << _U(27)
        h >>= _U(37)
        h |= low
        h *= _P1
        h += _P4
        for by, times in ((33, _P2), (29, _P3), (32, None)):
            np.right_shift(h, _U(by), out=low)
            h ^= low
            if times is not None:
                h *= times
    h &= _U((1 << 52) - 1)
    return h


def uniform_array(seed: int, purpose: int, source: np.ndarray, name: np.ndarray, step: int, mode: str = "xx") -> np.ndarray:
    """``uniform`` of (seed, purpose, source, name, step) for arrays of sources and names."""
    if mode == "xx":
        return (hash_array(seed, purpose, source, name, step) & _U((1 << 52) - 1)).astype(np.float64) / float(1 << 52)
    said = _NAMES[purpose]
    return np.array([int(md5(f"{seed}:{said}:{s}:{w}:{step}".encode()).hexdigest()[:8], 16) for s, w in zip(source.tolist(), name.tolist(), strict=True)], float) / 4294967296.0
