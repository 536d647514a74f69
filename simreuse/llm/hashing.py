"""Word and window hashes of Arrow batches in numpy; everything is 64-bit and the same on every machine."""

from __future__ import annotations

import ctypes
import gc
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash

U = np.uint64


def mix(x: np.ndarray) -> np.ndarray:
    """An invertible 64-bit mixer (multiply and xor-shift)."""
    x = x ^ (x >> U(32))
    x = x * U(0xD6E8FEB86659FD93)
    x ^= x >> U(32)
    x *= U(0xD6E8FEB86659FD93)
    x ^= x >> U(32)
    return x


def odd_constants(n: int, seed: int) -> np.ndarray:
    return np.random.Generator(np.random.PCG64(seed)).integers(0, 1 << 63, n, dtype=np.uint64) * U(2) + U(1)


def release() -> None:
    """Give freed memory back at the end of a task, so that idle workers stay small."""
    gc.collect()
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if trim:
        trim(0)


def slices(batches: Iterator[pa.RecordBatch], column: str, most: int = 4 << 20) -> Iterator[pa.RecordBatch]:
    """Batches in pieces of about ``most`` bytes of text, whole rows each; null texts become empty."""
    for batch in batches:
        if not batch.num_rows:
            continue
        at = batch.schema.get_field_index(column)
        col = batch.column(at)
        text = pc.fill_null(col if pa.types.is_string(col.type) else col.cast(pa.string()), "")
        batch = batch.set_column(at, column, text)
        ends = np.cumsum(pc.binary_length(text).to_numpy(zero_copy_only=False).astype(np.int64) + 1)
        i = 0
        while i < batch.num_rows:
            j = max(i + 1, int(np.searchsorted(ends, (ends[i - 1] if i else 0) + most, "right")))
            yield batch.slice(i, j - i)
            i = j
    release()


def words(text: pa.Array, lower: bool = False) -> tuple[np.ndarray, pa.Array]:
    r"""Row offsets and all words ``[^\x20\x09-\x0D]+`` of the rows, one after another."""
    parts = pc.ascii_split_whitespace(pc.ascii_lower(text) if lower else text)
    flat = parts.flatten()
    ends = np.concatenate([[0], np.cumsum(pc.list_value_length(parts).to_numpy(zero_copy_only=False))]).astype(np.int64)
    full = pc.greater(pc.binary_length(flat), 0)
    if len(flat) and not pc.all(full).as_py():
        kept = np.concatenate([[0], np.cumsum(full.to_numpy(zero_copy_only=False))]).astype(np.int64)
        return kept[ends], flat.filter(full)
    return ends, flat


def word_hashes(text: pa.Array, lower: bool = False) -> tuple[np.ndarray, np.ndarray]:
    ends, flat = words(text, lower)
    coded = flat.dictionary_encode()
    of = xxhash.xxh3_64_intdigest
    table = np.fromiter((of(w) for w in coded.dictionary.cast(pa.binary()).to_pylist()), np.uint64, len(coded.dictionary))
    return ends, table[coded.indices.to_numpy(zero_copy_only=False)] if len(flat) else np.zeros(0, np.uint64)


class Rolling:
    """Hashes of all windows of equal length by prefix sums modulo 2^64: the base is odd, so its powers have inverses."""

    def __init__(self, seed: int = 5):
        self.base = int(odd_constants(1, seed)[0]) | 5
        self.inverse = pow(self.base, -1, 1 << 64)
        self.up = self.down = np.ones(1, np.uint64)

    def _powers(self, n: int) -> None:
        if len(self.up) < n:
            n = max(n, 1 << 16)
            for name, b in (("up", self.base), ("down", self.inverse)):
                p = np.ones(1, np.uint64)
                while len(p) < n:
                    p = np.concatenate([p, p * U(pow(b, len(p), 1 << 64))])
                setattr(self, name, p)

    def windows(self, values: np.ndarray, width: int) -> np.ndarray:
        """One hash for each start 0 .. len - width; windows ignore row ends."""
        n = len(values) - width + 1
        if n <= 0:
            return np.zeros(0, np.uint64)
        self._powers(len(values) + 1)
        sums = np.concatenate([np.zeros(1, np.uint64), np.cumsum(values * self.down[: len(values)], dtype=np.uint64)])
        return mix((sums[width:] - sums[:-width]) * self.up[:n])


    def spans(self, values: np.ndarray, lo: np.ndarray, hi: np.ndarray) -> np.ndarray:
        """One unmixed hash for each range lo .. hi - 1, whatever its place."""
        self._powers(len(values) + 1)
        sums = np.concatenate([np.zeros(1, np.uint64), np.cumsum(values * self.down[: len(values)], dtype=np.uint64)])
        return (sums[hi] - sums[lo]) * self.up[lo]


def sliding_min(h: np.ndarray, width: int) -> np.ndarray:
    """The minimum of every ``width`` neighbours, by doubling."""
    out, have = h, 1
    while have < width:
        step = min(have, width - have)
        out = np.minimum(out[: len(out) - step], out[step:])
        have += step
    return out
