"""Token ids in wavelet matrices, one file image per shard.

Documents go to shards in ascending id order, so that shard files one after another hold the ids of all documents. A
shard's file keeps the ids as bit planes: plane after plane, from the highest bit, ids with a clear bit come before
those with a set one. Each plane has running counts of set bits for rank. The same file answers access (the id at a
place), counting (how often an id stands before a place) and lookup (the place of its k-th occurrence), and holds the
documents' ids and ends.

Layout, little-endian: magic, planes, tokens, documents, parts; sizes of the parts; then zeros of each plane; doc_id,
null flags and end of each document; for each plane its bits, eight to a byte, and counts of set bits before every
512th place. Parts are compressed by zstd each and decompressed when they are first used.

Images are cells of a Parquet table (part, shard, start, n_tokens, image), since Spark's committer makes a file appear
whole or not at all and runs on every store; ``WaveletFile`` reads the same bytes from anywhere. ``tokens_at``,
``counts_of`` and ``places_of`` answer by rank and select on the images of a folder.

Defined results: null and empty texts hold the end id alone; repeated rows each have their own entry; null ids come
first; ties of doc_id keep no order among themselves; an empty table gives no shard; other columns are ignored.
"""

from __future__ import annotations

import struct
import zlib
from collections.abc import Sequence

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from simreuse.llm.hashing import slices, words
from simreuse.llm.pieces import Memory, gather
from simreuse.session import ship, work_folder

MAGIC = b"WMX2"
STEP = 512
END = 2
SHARD_TOKENS = 1 << 21


class WaveletMatrix:
    """A sequence of nonnegative integers in bit planes."""

    def __init__(self, bits: list[np.ndarray], zeros: list[int], n: int):
        self.bits, self.zeros, self.n = bits, zeros, n
        self._counts: list[np.ndarray | None] = [None] * len(bits)

    @classmethod
    def build(cls, values: np.ndarray) -> WaveletMatrix:
        n_planes = max(1, int(values.max()).bit_length()) if len(values) else 1
        now, planes, zeros = values.astype(np.uint16 if n_planes <= 16 else np.uint64), [], []
        for k in range(n_planes - 1, -1, -1):
            bit = (now & now.dtype.type(1 << k)).view(now.dtype) != 0
            planes.append(np.packbits(bit, bitorder="little"))
            high, low = np.flatnonzero(bit), np.flatnonzero(~bit)
            zeros.append(len(low))
            now = np.concatenate([now[low], now[high]])
        return cls(planes, zeros, len(values))

    def _plane(self, k: int) -> np.ndarray:
        return np.unpackbits(self.bits[k], count=self.n, bitorder="little").view(bool)

    def decode(self) -> np.ndarray:
        """All values at once, undoing the partitions from the lowest plane up."""
        top = len(self.bits)
        now = np.zeros(self.n, np.uint16 if top <= 16 else np.uint64)
        for k in range(top - 1, -1, -1):
            bit, z = self._plane(k), self.zeros[k]
            out = np.empty_like(now)
            out[np.flatnonzero(~bit)] = now[:z]
            out[np.flatnonzero(bit)] = now[z:] | now.dtype.type(1 << (top - 1 - k))
            now = out
        return now

    def counts(self, k: int) -> np.ndarray:
        """Set bits before every STEP-th place."""
        if self._counts[k] is None:
            padded = np.zeros(-(-max(self.n, 1) // STEP) * (STEP // 8), np.uint8)
            padded[: len(self.bits[k])] = self.bits[k]
            self._counts[k] = np.concatenate([[0], np.cumsum(np.bitwise_count(padded).reshape(-1, STEP // 8).sum(1))]).astype(np.uint32)
        return self._counts[k]

    def rank(self, k: int, i: int) -> int:
        """Set bits of plane k before place i."""
        block, byte = i // STEP, i // 8
        out = int(self.counts(k)[block]) + int(np.bitwise_count(self.bits[k][block * STEP // 8 : byte]).sum())
        return out + (int(self.bits[k][byte] & ((1 << i % 8) - 1)).bit_count() if i % 8 else 0)

    def _bit(self, k: int, i: int) -> int:
        return int(self.bits[k][i // 8]) >> i % 8 & 1

    def access(self, i: int) -> int:
        out = 0
        for k in range(len(self.bits)):
            bit = self._bit(k, i)
            out = out << 1 | bit
            ones = self.rank(k, i)
            i = self.zeros[k] + ones if bit else i - ones
        return out

    def _range(self, value: int, i: int) -> tuple[int, int]:
        """Where the occurrences of ``value`` before place i end up below the last plane."""
        lo, hi = 0, i
        for k in range(len(self.bits)):
            a, b = self.rank(k, lo), self.rank(k, hi)
            lo, hi = (self.zeros[k] + a, self.zeros[k] + b) if value >> (len(self.bits) - 1 - k) & 1 else (lo - a, hi - b)
        return lo, hi

    def count(self, value: int, i: int | None = None) -> int:
        """How often ``value`` stands before place i (everywhere by default)."""
        if value >> len(self.bits):
            return 0
        lo, hi = self._range(value, self.n if i is None else i)
        return hi - lo

    def ranks(self, k: int, at: np.ndarray) -> np.ndarray:
        """Set bits of plane k before each of many places."""
        ones = np.concatenate([[0], np.cumsum(np.bitwise_count(self.bits[k]), dtype=np.int64)])
        rest = np.append(self.bits[k], np.uint8(0))[at // 8] & ((1 << (at % 8)) - 1).astype(np.uint8)
        return ones[at // 8] + np.bitwise_count(rest)

    def counts_before(self, value: int, at: np.ndarray) -> np.ndarray:
        """How often ``value`` stands before each of many places."""
        at = np.asarray(at, np.int64)
        if value >> len(self.bits):
            return np.zeros(len(at), np.int64)
        lo, hi = np.zeros(1, np.int64), at
        for k in range(len(self.bits)):
            a, b = self.ranks(k, lo), self.ranks(k, hi)
            lo, hi = (self.zeros[k] + a, self.zeros[k] + b) if value >> (len(self.bits) - 1 - k) & 1 else (lo - a, hi - b)
        return hi - lo

    def places(self, value: int) -> np.ndarray:
        """All places of ``value``, ascending."""
        if value >> len(self.bits):
            return np.zeros(0, np.int64)
        lo, hi = self._range(value, self.n)
        at = np.arange(lo, hi)
        for k in range(len(self.bits) - 1, -1, -1):
            bit = value >> (len(self.bits) - 1 - k) & 1
            at = np.flatnonzero(self._plane(k) == bool(bit))[at - self.zeros[k] if bit else at]
        return at

    def _select(self, k: int, bit: int, j: int) -> int:
        """The place of the j-th (from 0) such bit of plane k."""
        c = self.counts(k).astype(np.int64)
        if not bit:
            c = np.arange(len(c)) * STEP - c
        block = int(np.searchsorted(c, j, "right")) - 1
        bits = np.unpackbits(self.bits[k][block * STEP // 8 : (block + 1) * STEP // 8], bitorder="little")[: self.n - block * STEP]
        return block * STEP + int(np.flatnonzero(bits == bit)[j - c[block]])

    def find(self, value: int, j: int) -> int:
        """The place of the j-th occurrence (from 0) of ``value``."""
        lo, hi = self._range(value, self.n)
        if not 0 <= j < hi - lo:
            raise IndexError(j)
        at = lo + j
        for k in range(len(self.bits) - 1, -1, -1):
            bit = value >> (len(self.bits) - 1 - k) & 1
            at = self._select(k, bit, at - self.zeros[k] if bit else at)
        return at


def dump(ids: np.ndarray, doc_ids: np.ndarray, ends: np.ndarray, nulls: np.ndarray | None = None) -> bytes:
    """A shard's file image; ``nulls`` marks documents without an id."""
    m, z = WaveletMatrix.build(ids), zstandard.ZstdCompressor(level=1)
    flags = np.packbits(np.zeros(len(doc_ids), bool) if nulls is None else nulls)
    parts = [np.asarray(m.zeros, "<u8").tobytes(), doc_ids.astype("<i8").tobytes(), flags.tobytes(), ends.astype("<u8").tobytes()]
    for k in range(len(m.bits)):
        parts += [m.bits[k].tobytes(), m.counts(k).astype("<u4").tobytes()]
    parts = [z.compress(p) for p in parts]
    head = MAGIC + struct.pack("<IQQI", len(m.bits), m.n, len(doc_ids), len(parts)) + struct.pack(f"<{len(parts)}Q", *map(len, parts))
    return head + b"".join(parts)


class WaveletFile(WaveletMatrix):
    """A shard's image; planes are decompressed one by one, when a question first needs them."""

    def __init__(self, image: bytes):
        if bytes(image[:4]) != MAGIC:
            raise ValueError("not a wavelet matrix file")
        planes, n, self.n_docs, count = struct.unpack_from("<IQQI", image, 4)
        self._image, self._at = memoryview(image), 28 + 8 * count + np.concatenate([[0], np.cumsum(struct.unpack_from(f"<{count}Q", image, 28))]).astype(int)
        super().__init__(_Planes(self, planes), self._part(0, "<u8").astype(int).tolist(), n)

    def _part(self, i: int, kind: str) -> np.ndarray:
        raw = self._image[self._at[i] : self._at[i + 1]]
        return np.frombuffer(zstandard.ZstdDecompressor().decompress(raw) if len(raw) else b"", kind)

    def counts(self, k: int) -> np.ndarray:
        if self._counts[k] is None:
            self._counts[k] = self._part(5 + 2 * k, "<u4")
        return self._counts[k]

    def documents(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Ids, flags of those that are null, and ends."""
        return self._part(1, "<i8"), np.unpackbits(self._part(2, np.uint8), count=self.n_docs).view(bool), self._part(3, "<u8").astype(np.int64)


class _Planes:
    """The planes of a file as a list."""

    def __init__(self, file: WaveletFile, n: int):
        self.file, self.held = file, [None] * n

    def __len__(self) -> int:
        return len(self.held)

    def __getitem__(self, k: int) -> np.ndarray:
        if not 0 <= k < len(self.held):
            raise IndexError(k)
        if self.held[k] is None:
            self.held[k] = self.file._part(4 + 2 * k, np.uint8)
        return self.held[k]


_ENCODERS: dict = {}

#: Lower-case letters of ASCII and Latin-1, which are letters and their own lower case and composed form in every
#: Unicode version, and marks that may follow a word.
_PLAIN = "^(?P<word>[a-z\\x{DF}-\\x{F6}\\x{F8}-\\x{FF}]+)(?P<mark>[.,;:!?]*)$"
_PART = "\x01"


class ChunkEncoder:
    """Ids of texts by a tokenizer that drops white space, lower-cases and puts letters, digits and marks apart.

    No token of such a tokenizer spans white space, so the ids of a text are those of its runs of other characters,
    one after another, and a plain word and the marks behind it are runs of their own. Each distinct run is encoded
    once and remembered, up to a bound. New plain words need neither the tokenizer's normaliser nor its splitting:
    they go to its model directly. Other runs go through the whole tokenizer, many at a time, with a control character
    between them whose id tells where one ends; runs that hold it, or what may be a special token, go alone.
    """

    most = 500_000

    def __init__(self, path: str):
        from tokenizers import Tokenizer, pre_tokenizers

        self.tokenizer = Tokenizer.from_file(path)
        self.words = Tokenizer(self.tokenizer.model)
        self.words.pre_tokenizer = pre_tokenizers.Sequence([pre_tokenizers.WhitespaceSplit(), pre_tokenizers.ByteLevel(add_prefix_space=False, use_regex=False)])
        vocabulary = self.tokenizer.get_vocab(with_added_tokens=False)
        size = max(vocabulary.values()) + 1
        self.kind = np.uint16 if max(size, self.tokenizer.get_vocab_size()) <= 1 << 16 else np.uint32
        self.ends_word = np.zeros(size, bool)
        self.ends_word[[i for t, i in vocabulary.items() if t.endswith("</w>")]] = True
        part = self.tokenizer.encode(_PART, add_special_tokens=False).ids
        self.part = part[0] if len(part) == 1 else None
        self.memory = Memory(self.most, self.kind)

    @classmethod
    def of_worker(cls, path: str) -> ChunkEncoder:
        if path not in _ENCODERS:
            _ENCODERS[path] = cls(path)
        return _ENCODERS[path]

    def _alone(self, runs: list[str]) -> list[np.ndarray]:
        return [np.array(e.ids, np.int64) for e in self.tokenizer.encode_batch_fast(runs, add_special_tokens=False)]

    def _together(self, runs: list[str], tokenizer, joint: str) -> np.ndarray:
        got = tokenizer.encode_batch_fast([joint.join(runs[i : i + 200]) for i in range(0, len(runs), 200)], add_special_tokens=False)
        return [np.array(e.ids, np.int64) for e in got]

    def _words(self, runs: list[str]) -> list[np.ndarray]:
        ids = np.concatenate(self._together(runs, self.words, " "))
        ends = np.flatnonzero(self.ends_word[ids]) + 1
        return np.split(ids, ends[:-1]) if len(ends) == len(runs) and ends[-1] == len(ids) else self._alone(runs)

    def _others(self, runs: list[str]) -> list[np.ndarray]:
        if self.part is None:
            return self._alone(runs)
        out = []
        for i, ids in enumerate(self._together(runs, self.tokenizer, f" {_PART} ")):
            mine = runs[200 * i : 200 * i + 200]
            cuts = np.flatnonzero(ids == self.part)
            out += [x[j > 0 :] for j, x in enumerate(np.split(ids, cuts))] if len(cuts) == len(mine) - 1 else self._alone(mine)
        return out

    def _encode(self, runs: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """Offsets and ids of distinct runs."""
        plain = pc.match_substring_regex(runs, _PLAIN.replace("(?P<mark>[.,;:!?]*)", ""))
        odd = pc.and_(pc.invert(plain), pc.or_(pc.match_substring(runs, "<|"), pc.match_substring(runs, _PART)))
        kinds = pc.choose(pc.add(pc.cast(plain, pa.int8()), pc.multiply(pc.cast(odd, pa.int8()), pa.scalar(2, pa.int8()))).cast(pa.int64()), 0, 1, 2).to_numpy(zero_copy_only=False)
        sizes, found = np.zeros(len(runs), np.int64), []
        for kind, work in ((0, self._others), (1, self._words), (2, self._alone)):
            at = np.flatnonzero(kinds == kind)
            if len(at):
                lists = work(runs.take(pa.array(at)).to_pylist())
                sizes[at] = [len(x) for x in lists]
                found.append((at, np.concatenate(lists)))
        ends = np.concatenate([[0], np.cumsum(sizes)])
        flat = np.zeros(ends[-1], self.kind)
        for at, ids in found:
            mine = sizes[at]
            flat[np.repeat(ends[at] - (np.cumsum(mine) - mine), mine) + np.arange(len(ids))] = ids
        return ends, flat

    def encode(self, text: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """Offsets and ids of all rows."""
        # Lower-casing first makes fewer runs; special tokens are looked for in the text as it is.
        ends, flat = words(pc.if_else(pc.match_substring(text, "<|"), text, pc.ascii_lower(text)))
        if not len(flat):
            return np.zeros(len(text) + 1, np.int64), np.zeros(0, self.kind)
        coded = flat.dictionary_encode()
        runs, which = coded.dictionary, coded.indices.to_numpy(zero_copy_only=False)
        split = pc.extract_regex(runs, _PLAIN)
        plain = pc.is_valid(split)
        first = pc.if_else(plain, pc.struct_field(split, "word"), runs)
        second = pc.if_else(plain, pc.struct_field(split, "mark"), pa.scalar(""))
        both = pa.concat_arrays([first, second]).dictionary_encode()
        empty = pc.index(both.dictionary, "").as_py()
        some = pc.not_equal(both.dictionary, "")
        at = np.cumsum(some.to_numpy(zero_copy_only=False)) - 1
        starts, ids = self.memory.of(both.dictionary.filter(some), self._encode)
        pair = both.indices.to_numpy(zero_copy_only=False).reshape(2, -1).T.ravel()
        # A run without marks has an empty second half: an empty list at the end of the table.
        starts = np.append(starts, starts[-1])
        pair = np.where(pair == empty, len(starts) - 2, at[pair]) if empty >= 0 else at[pair]
        halves, run_ids = gather(starts, ids, pair)
        total, ids = gather(halves[::2], run_ids, which)
        return total[ends], ids


def write_shards(docs: DataFrame, path: str, folder: str, shard_tokens: int = SHARD_TOKENS, end: int = END) -> None:
    """Write file images in ascending doc_id order: part, shard, start (tokens of the part before it), n_tokens, image."""
    spark: SparkSession = docs.sparkSession
    n = int(spark.conf.get("spark.sql.shuffle.partitions"))
    ship(spark)

    def run(batches):
        part, shard, before = TaskContext.get().partitionId(), 0, 0
        held: list[tuple[np.ndarray, ...]] = []
        size = 0

        def flush():
            nonlocal held, size, shard, before
            doc_ids, nulls, sizes, ids = (np.concatenate([h[i] for h in held]) for i in range(4))
            image = dump(ids, doc_ids, np.cumsum(sizes), nulls)
            row = [pa.array([part], pa.int32()), pa.array([shard], pa.int32()), pa.array([before], pa.int64()), pa.array([len(ids)], pa.int64()), pa.array([image], pa.binary())]
            held, size, shard, before = [], 0, shard + 1, before + len(ids)
            return pa.RecordBatch.from_arrays(row, ["part", "shard", "start", "n_tokens", "image"])

        encoder = ChunkEncoder.of_worker(path)
        for b in slices(batches, "text"):
            ends, ids = encoder.encode(b.column(1))
            ids = np.insert(ids, ends[1:], end)
            ends = ends + np.arange(len(ends))
            doc_ids = pc.fill_null(b.column(0), 0).to_numpy(zero_copy_only=False)
            nulls, sizes, a = pc.is_null(b.column(0)).to_numpy(zero_copy_only=False), np.diff(ends), 0
            while a < len(sizes):
                z = min(len(sizes), a + 1 + int(np.searchsorted(ends[a + 1 :] - ends[a], max(0, shard_tokens - size))))
                held.append((doc_ids[a:z], nulls[a:z], sizes[a:z], ids[ends[a] : ends[z]]))
                size, a = size + int(ends[z] - ends[a]), z
                if size >= shard_tokens:
                    yield flush()
        if held:
            yield flush()

    # Ranges are found on the ids alone, before the texts are encoded, so each text is encoded once.
    ordered = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).repartitionByRange(n, "doc_id").sortWithinPartitions("doc_id")
    ordered.mapInArrow(run, f"{IMAGES}").write.parquet(folder)


IMAGES = "part int, shard int, start long, n_tokens long, image binary"


def shards(spark: SparkSession, folder: str) -> DataFrame:
    """base (tokens of the corpus before the shard), n_tokens, image. One number for each part goes to the driver."""
    ship(spark)
    table = spark.read.schema(IMAGES).parquet(folder)
    base, total = {}, 0
    for part, n in sorted(map(tuple, table.groupBy("part").agg(F.sum("n_tokens")).collect())):
        base[part], total = total, total + n
    if not base:
        return table.select(F.col("start").alias("base"), "n_tokens", "image")
    of_part = F.create_map(*[F.lit(x) for p in base.items() for x in p])
    return table.select((of_part[F.col("part")] + F.col("start")).cast("long").alias("base"), "n_tokens", "image")


def _answers(images: DataFrame, answer, schema: str) -> DataFrame:
    """Rows that ``answer(file, base)`` gives as columns, for every image."""
    names = [c.split()[0] for c in schema.split(", ")]

    def run(batches):
        for b in batches:
            for base, image in zip(b.column(0).to_pylist(), b.column(1).to_pylist()):
                yield pa.RecordBatch.from_arrays(answer(WaveletFile(image), base), names)

    return images.select("base", "image").mapInArrow(run, schema)


def read_shards(spark: SparkSession, folder: str, end: int = END) -> DataFrame:
    """doc_id, start, n_tokens, ids_crc32, n_end of every document, from the file images alone.

    ``n_end`` counts the end id inside the document by rank, without decoding.
    """

    def answer(m: WaveletFile, base: int):
        doc_ids, nulls, ends = m.documents()
        ids = m.decode().astype("<u4")
        starts = np.concatenate([[0], ends[:-1]]).astype(np.int64)
        raw = memoryview(ids.tobytes())
        crc = [zlib.crc32(raw[4 * a : 4 * e]) for a, e in zip(starts.tolist(), ends.tolist())]
        n_end = np.diff(m.counts_before(end, np.append(0, ends)))
        return [pa.array(doc_ids, pa.int64(), mask=nulls), pa.array(starts + base), pa.array(ends - starts), pa.array(crc, pa.int64()), pa.array(n_end)]

    return _answers(shards(spark, folder), answer, "doc_id long, start long, n_tokens long, ids_crc32 long, n_end long")


def tokens_at(spark: SparkSession, folder: str, places: Sequence[int]) -> DataFrame:
    """place, token: the ids at a list of places of the corpus, by access on the shards that hold them."""
    wanted = np.unique(np.asarray(places, np.int64))
    near = F.exists(F.lit(wanted), lambda p: (p >= F.col("base")) & (p < F.col("base") + F.col("n_tokens")))

    def answer(m: WaveletFile, base: int):
        mine = wanted[(wanted >= base) & (wanted < base + m.n)]
        return [pa.array(mine), pa.array([m.access(int(p - base)) for p in mine], pa.int64())]

    return _answers(shards(spark, folder).where(near), answer, "place long, token long")


def counts_of(spark: SparkSession, folder: str, tokens: Sequence[int]) -> DataFrame:
    """token, n: how often each id of a list stands in the corpus, by rank."""
    wanted = sorted(set(map(int, tokens)))
    parts = _answers(shards(spark, folder), lambda m, _: [pa.array(wanted, pa.int64()), pa.array([m.count(t) for t in wanted], pa.int64())], "token long, n long")
    return parts.groupBy("token").agg(F.sum("n").alias("n"))


def places_of(spark: SparkSession, folder: str, tokens: Sequence[int]) -> DataFrame:
    """token, place: every occurrence of each id of a list, by select."""
    wanted = sorted(set(map(int, tokens)))

    def answer(m: WaveletFile, base: int):
        found = [m.places(t) for t in wanted]
        return [pa.array(np.repeat(wanted, [len(x) for x in found]).astype(np.int64)), pa.array(np.concatenate([np.zeros(0, np.int64), *found]) + base)]

    return _answers(shards(spark, folder), answer, "token long, place long")


def through_files(docs: DataFrame, path: str) -> DataFrame:
    """Write the shards into the shared folder and read them back."""
    folder = work_folder(docs.sparkSession, "wavelet")
    write_shards(docs, path, folder)
    return read_shards(docs.sparkSession, folder)
