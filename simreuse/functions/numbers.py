"""Deterministic integers shared by the engine and by SQL: planes, weights and deltas."""

from __future__ import annotations

import hashlib
from functools import lru_cache

import numpy as np

CENTRE = 262140  # mean of a sum of eight 16-bit numbers
ONE = 1 << 16  # fixed-point unit of a cell


@lru_cache(maxsize=1 << 16)
def bell(key: str) -> int:
    """A centred bell-shaped integer of a text key: the sum of the eight 16-bit groups of its MD5."""
    h = hashlib.md5(key.encode()).hexdigest()
    return sum(int(h[i : i + 4], 16) for i in range(0, 32, 4)) - CENTRE


def bell_sql(key: str) -> str:
    """The same as DuckDB SQL for a text expression."""
    groups = " + ".join(f"('0x' || substr(md5({key}), {i}, 4))::BIGINT" for i in range(1, 33, 4))
    return f"({groups} - {CENTRE})"


def planes(seed: str, n_planes: int, length: int) -> np.ndarray:
    """n_planes x length integers, the same for every block; more planes extend fewer ones."""
    return np.array([[bell(f"{seed}:{h}:{i}") for i in range(length)] for h in range(n_planes)], np.int64)


def weights(row_len: int, filters: int, prefix: str = "w") -> np.ndarray:
    """row_len x filters integers of about 2^9."""
    return np.array([[bell(f"{prefix}:{k}:{m}") >> 8 for m in range(filters)] for k in range(row_len)], np.int64)


@lru_cache(maxsize=256)
def gaussian_planes(seed: int, n_planes: int, length: int) -> np.ndarray:
    """The usual real-valued family, nested in the number of planes."""
    out = np.stack([np.random.Generator(np.random.PCG64([seed, h])).normal(size=length) for h in range(n_planes)])
    out.flags.writeable = False
    return out
