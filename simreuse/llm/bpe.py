"""Byte-level BPE with DuckDB recursive queries inside each partition, and decoding by ordered aggregation.

A text is split by the tokenizer's pattern. Each distinct piece of a slice of texts is encoded once: pieces that are
tokens take their rank; for the others DuckDB holds (piece, position, token) rows and the merge table of all
(left, right, merged) with merged = rank of the joined bytes. A recursive query joins neighbours to the merge table
and contracts each piece's leftmost pair of least rank, until no piece changes; positions are numbered anew in each
step, so neighbours are found by equality of one integer. Chunks of text (blanks and what follows them) and pieces
met before are remembered with their ids, up to a bound. Decoding starts from the ids of whole documents: a second
query joins (document, position, token) rows to the vocabulary and aggregates the bytes of each document in the order
of positions. Pieces of more than ``LONG`` bytes, whose rows would grow with the square of their length, are merged
with a heap to the same result.

Defined results: null and empty texts have no tokens and decode to nothing; repeated rows are encoded alike; an
empty table gives an empty result; other columns of the input are kept unless an output has their name.
"""

from __future__ import annotations

import base64
import hashlib
import heapq
from itertools import chain

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from simreuse.llm.hashing import release, slices
from simreuse.llm.pieces import Memory, chunks, gather
from simreuse.session import ship

LONG = 256  # the room for positions in a key
MOST_CHUNKS, MOST_PIECES = 200_000, 200_000
MOST_ROWS = 4 << 20
SLICE = 2 << 20

#: key = piece * 256 + position; pair = left * 2^32 + right; a least ``choice`` is the leftmost pair of least rank.
ENCODE = """
WITH RECURSIVE steps(step, key, token) AS (
    SELECT 0::SMALLINT, key, token FROM start
    UNION ALL
    SELECT (s.step + 1)::SMALLINT, s.key - (s.key > c.at)::INT, CASE WHEN s.key = c.at THEN c.merged ELSE s.token END
    FROM steps s JOIN (
        SELECT piece, (piece << 8) + (choice & 255)::INT AS at, (choice >> 8)::INT AS merged
        FROM (
            SELECT x.key >> 8 AS piece, min((m.merged << 8) | (x.key & 255)) AS choice
            FROM steps x JOIN steps y ON y.key = x.key + 1 JOIN merges m ON m.pair = (x.token::BIGINT << 32) + y.token
            GROUP BY x.key >> 8
        )
    ) c ON c.piece = s.key >> 8
    WHERE s.key <> c.at + 1
)
SELECT key, token
FROM steps JOIN (SELECT key >> 8 AS piece, max(step) AS step FROM steps GROUP BY key >> 8) final ON final.piece = key >> 8 AND final.step = steps.step
ORDER BY key
"""
DECODE = "SELECT doc, unhex(string_agg(hex, '' ORDER BY pos)) AS raw FROM coded JOIN vocabulary USING (token) GROUP BY doc"


def read_ranks(path: str) -> dict[bytes, int]:
    with open(path, "rb") as f:
        return {base64.b64decode(token): int(rank) for token, rank in map(bytes.split, f)}


def merge_long(piece: bytes, ranks: dict[bytes, int]) -> list[int]:
    """The same merges by a heap of (rank, position): leftmost of the least rank first."""
    n = len(piece)
    right, left, end = list(range(1, n + 1)), list(range(-1, n - 1)), list(range(1, n + 1))

    def pair(i: int):
        j = right[i]
        return (ranks.get(piece[i : end[j]]), i, end[j]) if j < n else (None, 0, 0)

    heap = [p for p in map(pair, range(n)) if p[0] is not None]
    heapq.heapify(heap)
    gone = bytearray(n + 1)
    while heap:
        rank, i, stop = heapq.heappop(heap)
        if gone[i] or right[i] >= n or end[right[i]] != stop:
            continue
        j = right[i]
        gone[j] = 1
        end[i], right[i] = stop, right[j]
        if right[i] < n:
            left[right[i]] = i
        for k in (left[i], i):
            if k >= 0 and (p := pair(k))[0] is not None:
                heapq.heappush(heap, p)
    return [ranks[piece[i : end[i]]] for i in range(n) if not gone[i]]


class TextCodec:
    """Encodes and decodes whole texts in slices; one DuckDB per Python worker."""

    def __init__(self, path: str, pattern: str, long: int = LONG, most_chunks: int = MOST_CHUNKS, most_pieces: int = MOST_PIECES):
        import duckdb
        import regex

        self.ranks, self.split, self.long = read_ranks(path), regex.compile(pattern).findall, long
        self.db = duckdb.connect(":memory:", config={"threads": 1, "memory_limit": "192MB"})
        pair, merged = [], []
        for token, rank in self.ranks.items():
            for i in range(1, len(token)):
                x, y = self.ranks.get(token[:i]), self.ranks.get(token[i:])
                if x is not None and y is not None:
                    pair.append((x << 32) + y), merged.append(rank)
        self._table("merges", pair=np.array(pair, np.int64), merged=np.array(merged, np.int64))
        self._table("vocabulary", token=np.fromiter(self.ranks.values(), np.int32, len(self.ranks)), hex=[t.hex() for t in self.ranks])
        self.of_byte = np.array([self.ranks[bytes([i])] for i in range(256)], np.int32)
        self.numerals = pa.array([f"{i} " for i in range(max(self.ranks.values()) + 1)], pa.large_string())
        self.chunks, self.pieces = Memory(most_chunks), Memory(most_pieces)

    def _table(self, name: str, **columns) -> None:
        self.db.register("incoming", pa.table(columns))
        self.db.execute(f"CREATE OR REPLACE TABLE {name} AS SELECT * FROM incoming")
        self.db.unregister("incoming")

    def ids(self, pieces: list[bytes]) -> list[list[int]]:
        """Token ids of nonempty pieces."""
        out = [[self.ranks[p]] if p in self.ranks else merge_long(p, self.ranks) if len(p) > self.long else [] for p in pieces]
        open_ones = [i for i, ids in enumerate(out) if not ids]
        # The recursion makes at most len^2 / 2 rows of a piece; that bounds how many go together.
        rows = np.cumsum([len(pieces[i]) ** 2 for i in open_ones])
        lo = 0
        while lo < len(open_ones):
            hi = max(lo + 1, int(np.searchsorted(rows, (rows[lo - 1] if lo else 0) + MOST_ROWS, "right")))
            for i, tokens in zip(open_ones[lo:hi], self._merged([pieces[i] for i in open_ones[lo:hi]])):
                out[i] = tokens
            lo = hi
        return out

    def _merged(self, pieces: list[bytes]) -> list[list[int]]:
        n = np.array([len(p) for p in pieces])
        piece = np.repeat(np.arange(len(pieces)), n)
        pos = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
        self._table("start", key=(piece * 256 + pos).astype(np.int32), token=self.of_byte[np.frombuffer(b"".join(pieces), np.uint8)])
        got = self.db.execute(ENCODE).fetchnumpy()
        ends = np.cumsum(np.bincount(got["key"] >> 8, minlength=len(pieces))).tolist()
        tokens = got["token"].tolist()
        return [tokens[a:b] for a, b in zip([0, *ends], ends)]

    def _of_pieces(self, pieces: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        return _flat(self.ids(pieces.cast(pa.binary()).to_pylist()))

    def _of_chunks(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        split = [self.split(t) for t in texts.to_pylist()]
        first = np.cumsum([0, *map(len, split)])
        coded = pa.array(list(chain.from_iterable(split)), pa.string()).dictionary_encode()
        ends, flat = self.pieces.of(coded.dictionary, self._of_pieces)
        total, ids = gather(ends, flat, coded.indices.to_numpy(zero_copy_only=False))
        return total[first], ids

    def encode(self, text: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """Offsets and ids of all rows."""
        first, parts = chunks(text)
        if not len(parts):
            return np.zeros(len(text) + 1, np.int64), np.zeros(0, np.int32)
        coded = parts.dictionary_encode()
        ends, flat = self.chunks.of(coded.dictionary, self._of_chunks)
        total, ids = gather(ends, flat, coded.indices.to_numpy(zero_copy_only=False))
        return total[first], ids

    def spelled(self, ends: np.ndarray, ids: np.ndarray) -> list[memoryview]:
        """Each row's ids in decimal, joined by one space."""
        text = self.numerals.take(pa.array(ids))
        at = np.frombuffer(text.buffers()[1], np.int64)[text.offset :][ends].tolist()
        raw = memoryview(text.buffers()[2] or b"")
        return [raw[a : max(a, b - 1)] for a, b in zip(at, at[1:])]

    def decode(self, ends: np.ndarray, ids: np.ndarray) -> list[bytes]:
        """The bytes of every row, by one ordered aggregation over (row, position, token)."""
        out = [b""] * (len(ends) - 1)
        if len(ids):
            self._table("coded", doc=np.repeat(np.arange(len(out)), np.diff(ends)), pos=np.arange(len(ids)), token=ids)
            for doc, raw in self.db.execute(DECODE).fetchall():
                out[doc] = raw
            self.db.execute("DROP TABLE coded")
        return out


def _flat(lists: list[list[int]]) -> tuple[np.ndarray, np.ndarray]:
    ends = np.cumsum([0, *map(len, lists)])
    return ends, np.fromiter(chain.from_iterable(lists), np.int32, ends[-1])


_CODECS: dict = {}


def of_worker(path: str, pattern: str) -> TextCodec:
    if (path, pattern) not in _CODECS:
        _CODECS[path, pattern] = TextCodec(path, pattern)
    return _CODECS[path, pattern]


def forget() -> None:
    """Drop this worker's codecs, so that an idle worker is small; the next task makes its own anew."""
    for codec in _CODECS.values():
        codec.db.close()
    _CODECS.clear()
    release()


def _texts(docs: DataFrame) -> DataFrame:
    ship(docs.sparkSession)
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))


def round_trip(docs: DataFrame, path: str, pattern: str) -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256 of every text; the last is of what the ids decode to."""

    def digests(b: pa.RecordBatch) -> pa.RecordBatch:
        codec, digest = of_worker(path, pattern), lambda x: hashlib.sha256(x).hexdigest()
        ends, ids = codec.encode(b.column(1))
        coded = pa.array([digest(x) for x in codec.spelled(ends, ids)], pa.string())
        decoded = pa.array([digest(x) for x in codec.decode(ends, ids)], pa.string())
        return pa.RecordBatch.from_arrays([b.column(0), pa.array(np.diff(ends)), coded, decoded], ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"])

    def run(batches):
        yield from map(digests, slices(batches, "text", SLICE))
        forget()

    return _texts(docs).mapInArrow(run, "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string")


def encode(docs: DataFrame, path: str, pattern: str) -> DataFrame:
    """doc_id and the ids themselves."""

    def run(batches):
        codec = of_worker(path, pattern)
        for b in slices(batches, "text", SLICE):
            ends, ids = codec.encode(b.column(1))
            yield pa.RecordBatch.from_arrays([b.column(0), pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(ids, pa.int32()))], ["doc_id", "ids"])
        del codec
        forget()

    return _texts(docs).mapInArrow(run, "doc_id long, ids array<int>")


def decode(coded: DataFrame, path: str, pattern: str) -> DataFrame:
    """doc_id and raw, the bytes that the ids of each row stand for; null ids are none."""
    ship(coded.sparkSession)

    def run(batches):
        codec = of_worker(path, pattern)
        for batch in batches:
            for a in range(0, batch.num_rows, 256):
                b = batch.slice(a, 256)
                col = b.column(1)
                ends = np.concatenate([[0], np.cumsum(pc.fill_null(pc.list_value_length(col), 0).to_numpy(zero_copy_only=False))]).astype(np.int64)
                raw = codec.decode(ends, col.flatten().to_numpy(zero_copy_only=False).astype(np.int32))
                yield pa.RecordBatch.from_arrays([b.column(0), pa.array(raw, pa.binary())], ["doc_id", "raw"])
        del codec
        forget()

    return coded.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("ids").cast("array<int>").alias("ids")).mapInArrow(run, "doc_id long, raw binary")
