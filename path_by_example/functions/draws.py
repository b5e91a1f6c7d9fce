"""Uniform numbers from keys, the same as a Spark column and as a numpy array.

Both are the engine's public 64-bit hash over longs, so a draw made by a join and one made inside a task
from a broadcast graph are the same draw, and a retried task repeats its draws.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

U = np.uint64
# The primes of the hash, and the seed that Spark starts it with.
_P1, _P2, _P3, _P4, _P5 = (U(p) for p in (0x9E3779B185EBCA87, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x85EBCA77C2B2AE63, 0x27D4EB2F165667C5))
_SEED = 42
_UNIT = float(1 << 53)


def uniform_column(*keys: Column | int) -> Column:
    """In [0, 1); keys are cast to long."""
    longs = [(k if isinstance(k, Column) else F.lit(k)).cast("long") for k in keys]
    return F.shiftrightunsigned(F.xxhash64(*longs), 11) / F.lit(_UNIT)


def _turned(x: np.ndarray, bits: int) -> np.ndarray:
    return (x << U(bits)) | (x >> U(64 - bits))


def _hashed(value: np.ndarray, seed: np.ndarray) -> np.ndarray:
    h = seed + _P5 + U(8)
    h = h ^ (_turned(value * _P2, 31) * _P1)
    h = _turned(h, 27) * _P1 + _P4
    h = (h ^ (h >> U(33))) * _P2
    h = (h ^ (h >> U(29))) * _P3
    return h ^ (h >> U(32))


def uniform_array(*keys: np.ndarray | int) -> np.ndarray:
    """The numbers of ``uniform_column``, for arrays of one shape or single values."""
    h = np.full(1, _SEED, U)
    for k in keys:
        h = _hashed(np.atleast_1d(np.asarray(k, np.int64)).view(U), h)
    return (h >> U(11)).astype(np.float64) / _UNIT
