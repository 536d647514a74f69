"""Shared steps of the two repeat finders: places where windows of equal content may lie.

A window is ``width`` consecutive symbols of one row. Inside a window the least hash of all ``gram``-symbol pieces is
a function of its content, so equal windows have equal least hashes; neighbouring windows whose first least piece is
the same one form one place (mark, digest, row, start, number of windows), and no two windows of a place are equal.
There are about 2 / (width - gram + 2) places per symbol. Only marks that lie at two places or more can hold
repeats, and places of equal mark and digest are equal as a whole.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from simreuse.llm.hashing import U, Rolling, mix, odd_constants, release, slices, sliding_min, word_hashes
from simreuse.session import ship

_BYTE = mix(odd_constants(256, 77))


def byte_values(parts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """Offsets and one 64-bit value for each byte."""
    return np.concatenate([[0], np.cumsum([len(x) for x in parts])]).astype(np.int64), _BYTE[np.frombuffer(b"".join(parts), np.uint8)]


def byte_symbols(text: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    return byte_values(text.cast(pa.binary()).to_pylist())


@dataclass(frozen=True)
class Windows:
    """What a window is: its width, the piece whose hash marks it, and the symbols of a text."""

    width: int
    gram: int
    symbols: Callable[[pa.Array], tuple[np.ndarray, np.ndarray]]
    piece: int = 4 << 20  # bytes of text that are worked on at a time

    def places(self, text: pa.Array, rolling: Rolling) -> tuple[np.ndarray, ...]:
        """Arrays mark, digest, row, start, count of all places of the rows."""
        ends, values = self.symbols(text)
        none = np.zeros(0, np.int64)
        if len(values) < self.width:
            return none, none, none, none, none
        grams = rolling.windows(values, self.gram)
        least = sliding_min(grams, self.width - self.gram + 1)
        room = np.diff(ends) - self.width + 1
        rows = np.flatnonzero(room > 0)
        if not len(rows):
            return none, none, none, none, none
        room = room[rows]
        first = np.cumsum(room) - room
        start = np.arange(room.sum()) - np.repeat(first, room)
        at = start + np.repeat(ends[rows], room)
        v = least[at]
        # A window that begins with its least piece is the last one of its place.
        new = np.concatenate([[True], (v[1:] != v[:-1]) | (start[1:] == 0) | (grams[at[:-1]] == v[:-1])])
        b = np.flatnonzero(new)
        count = np.diff(np.concatenate([b, [len(v)]]))
        lo = at[b]
        hi = lo + count + self.width - 1
        digest = mix(rolling.spans(values, lo, hi) ^ mix(count.astype(np.uint64)))
        return v[b].view(np.int64), digest.view(np.int64), np.repeat(rows, room)[b], start[b], count


#: Fixed by what the operators promise: 35 words and 100 bytes.
WORD_WINDOWS = Windows(35, 6, word_hashes, 2 << 20)
BYTE_WINDOWS = Windows(100, 24, byte_symbols, 1 << 20)


def place_rows(docs: DataFrame, windows: Windows) -> DataFrame:
    """mark, digest, doc_id, span of every place; span = start * 2^32 + number of windows."""
    ship(docs.sparkSession)

    def run(batches):
        rolling = Rolling()
        for b in slices(batches, "text", windows.piece):
            mark, digest, row, start, count = windows.places(b.column(1), rolling)
            yield pa.RecordBatch.from_arrays([pa.array(mark, pa.int64()), pa.array(digest, pa.int64()), b.column(0).take(pa.array(row, pa.int64())), pa.array((start << 32) + count, pa.int64())], ["mark", "digest", "doc_id", "span"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(run, "mark long, digest long, doc_id long, span long")


def packed(docs: DataFrame) -> DataFrame:
    """doc_id, z: the text as compressed bytes, for exchanges."""
    ship(docs.sparkSession)

    def run(batches):
        for b in slices(batches, "text"):
            c = zstandard.ZstdCompressor(level=3)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([c.compress(x) for x in b.column(1).cast(pa.binary()).to_pylist()], pa.binary())], ["doc_id", "z"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(run, "doc_id long, z binary")


def unpacked(batches: Iterator[pa.RecordBatch], most: int = 4 << 20) -> Iterator[tuple[pa.RecordBatch, list[bytes]]]:
    """Batches with the texts of their column z, in pieces of bounded size."""
    for batch in batches:
        z, d = batch.column(batch.schema.get_field_index("z")).to_pylist(), zstandard.ZstdDecompressor()
        i = 0
        while i < len(z):
            out, size, j = [], 0, i
            while j < len(z) and (j == i or size < most):
                out.append(d.decompress(z[j]) if z[j] else b"")
                size += len(out[-1])
                j += 1
            yield batch.slice(i, j - i), out
            i = j
    release()


def covered(n: int, starts: np.ndarray, counts: np.ndarray, width: int) -> np.ndarray:
    """Which of ``n`` symbols lie in the windows start .. start + count - 1."""
    edge = np.bincount(starts, minlength=n + 1) - np.bincount(np.minimum(starts + counts + width - 1, n), minlength=n + 1)
    return np.cumsum(edge[:n]) > 0


def spans_of(batch: pa.RecordBatch, name: str) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """A column array<long> of spans: row ends, starts and counts."""
    col = batch.column(batch.schema.get_field_index(name))
    sizes = pc.fill_null(pc.list_value_length(col), 0).to_numpy(zero_copy_only=False)
    flat = col.flatten().to_numpy(zero_copy_only=False).astype(np.int64)
    return np.concatenate([[0], np.cumsum(sizes)]).astype(np.int64), flat >> 32, flat & 0xFFFFFFFF


def places_within(table: DataFrame, windows: Windows) -> DataFrame:
    """Place rows of the windows in the spans of column ``probe``, by the marks of ``windows``. For symbols that are bytes."""

    def run(batches):
        rolling = Rolling()
        for b, raw in unpacked(batches, windows.piece):
            per, starts, counts = spans_of(b, "probe")
            of = np.repeat(np.arange(b.num_rows), np.diff(per))
            parts = pa.array([raw[r][x : x + n + windows.width - 1] for r, x, n in zip(of, starts, counts)], pa.binary())
            mark, digest, row, start, count = windows.places(parts, rolling)
            yield pa.RecordBatch.from_arrays([pa.array(mark, pa.int64()), pa.array(digest, pa.int64()), b.column(0).take(pa.array(of[row], pa.int64())), pa.array((start + starts[row] << 32) + count, pa.int64())], ["mark", "digest", "doc_id", "span"])

    return table.select("doc_id", "z", "probe").mapInArrow(run, "mark long, digest long, doc_id long, span long")


def window_digests(table: DataFrame, windows: Windows) -> DataFrame:
    """h1, h2, doc_id, at: two independent hashes of every window in the spans of column ``probe``."""

    def run(batches):
        one, two = Rolling(), Rolling(41)
        for b, raw in unpacked(batches, windows.piece):
            ends, values = windows.symbols(pa.array(raw, pa.binary()).cast(pa.string()))
            per, starts, counts = spans_of(b, "probe")
            row = np.repeat(np.arange(b.num_rows), np.diff(per))
            at = np.repeat(starts, counts) + (np.arange(counts.sum()) - np.repeat(np.cumsum(counts) - counts, counts))
            row = np.repeat(row, counts)
            lo = ends[row] + at
            h = [r.spans(values, lo, lo + windows.width) for r in (one, two)]
            yield pa.RecordBatch.from_arrays([pa.array(mix(h[0]).view(np.int64)), pa.array(mix(h[1] ^ U(9)).view(np.int64)), b.column(0).take(pa.array(row, pa.int64())), pa.array(at, pa.int64())], ["h1", "h2", "doc_id", "at"])

    return table.where(F.size("probe") > 0).select("doc_id", "z", "probe").mapInArrow(run, "h1 long, h2 long, doc_id long, at long")
