"""Pieces of texts as Arrow strings, and a bounded memory of what has been worked out for them."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

_BLANK = np.zeros(256, bool)
_BLANK[[9, 10, 11, 12, 13, 32]] = True

#: Other white space, and separators that some engines count as white space, before a blank byte.
_MIXED = "[\x1c-\x1f\\x{85}\\x{A0}\\x{1680}\\x{2000}-\\x{200A}\\x{2028}\\x{2029}\\x{202F}\\x{205F}\\x{3000}][\x09-\x0d ]"


def chunks(text: pa.Array) -> tuple[np.ndarray, pa.Array]:
    """Row offsets and chunks: blank bytes followed by others, one after another, without a copy of the bytes.

    Patterns whose matches hold white space only in front of other characters never match across two chunks. A row
    where other white space meets a blank byte stays whole.
    """
    offsets = np.frombuffer(text.buffers()[1], np.int32)[text.offset : text.offset + len(text) + 1]
    bytes_ = np.frombuffer(text.buffers()[2] or b"", np.uint8)[offsets[0] : offsets[-1]]
    rows = offsets - offsets[0]
    blank = _BLANK[bytes_]
    begins = blank.copy()
    begins[1:] &= ~blank[:-1]
    for i in np.flatnonzero(pc.match_substring_regex(text, _MIXED).to_numpy(zero_copy_only=False)):
        begins[rows[i] : rows[i + 1]] = False
    begins[rows[:-1][np.diff(rows) > 0]] = True
    at = np.flatnonzero(begins).astype(np.int32)
    ends = np.append(at, np.int32(len(bytes_)))
    return np.searchsorted(at, rows), pa.StringArray.from_buffers(len(at), pa.py_buffer(ends), pa.py_buffer(np.ascontiguousarray(bytes_)))


def gather(ends: np.ndarray, flat: np.ndarray, rows: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Offsets and numbers of the lists ``rows`` of a flat table of lists."""
    sizes = ends[rows + 1] - ends[rows]
    total = np.concatenate([[0], np.cumsum(sizes)])
    return total, flat[np.repeat(ends[rows] - total[:-1], sizes) + np.arange(total[-1])]


class Memory:
    """Number lists of strings seen before, in flat arrays.

    When more than ``most`` strings are held, those that were not met again since the last time are forgotten. What is
    forgotten is worked out anew, so results never depend on it.
    """

    def __init__(self, most: int, kind=np.int32):
        self.most, self.keys, self.met = most, pa.array([], pa.string()), np.zeros(0, bool)
        self.ends, self.flat = np.zeros(1, np.int64), np.zeros(0, kind)

    def _forget(self) -> None:
        kept = np.flatnonzero(self.met)[: self.most // 2]
        self.ends, self.flat = gather(self.ends, self.flat, kept)
        self.keys, self.met = self.keys.take(pa.array(kept)), np.zeros(len(kept), bool)

    def of(self, strings: pa.Array, work: Callable[[pa.Array], tuple[np.ndarray, np.ndarray]]) -> tuple[np.ndarray, np.ndarray]:
        """Offsets and numbers of distinct strings; ``work`` gives them for strings that are new."""
        if len(self.keys) > self.most:
            self._forget()
        found = pc.index_in(strings, value_set=self.keys)
        fresh = pc.is_null(found)
        rows = pc.fill_null(found, 0).to_numpy(zero_copy_only=False).astype(np.int64)
        self.met[rows[~fresh.to_numpy(zero_copy_only=False)]] = True
        new = strings.filter(fresh)
        if len(new):
            ends, flat = work(new)
            rows[fresh.to_numpy(zero_copy_only=False)] = len(self.keys) + np.arange(len(new))
            self.keys = pa.concat_arrays([self.keys, new])
            self.met = np.concatenate([self.met, np.zeros(len(new), bool)])
            self.ends = np.concatenate([self.ends, self.ends[-1] + ends[1:]])
            self.flat = np.concatenate([self.flat, flat.astype(self.flat.dtype)])
        return gather(self.ends, self.flat, rows)
