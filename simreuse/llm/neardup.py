"""MinHash near-dedup with odd sketches.

One pass over the texts gives, for each document, the size and a 128-bit mark of its set of word shingles, one key
per band of MinHash values, and an odd sketch: every (sample number, MinHash value) flips one bit of a parity
bitmap, so the XOR of two bitmaps holds the samples in which two documents differ. Documents of equal sets form one
class at once. Every class is compared with one class of each of its buckets, the one that shares most with others
(the sum of its buckets' sizes): the population count of the XOR estimates the similarity, and pairs that may reach
the threshold are confirmed on the full sets. Components of the confirmed links follow. A second round then compares,
inside buckets that still hold several components, the members of different components, so that no link between
components is lost and no bucket is paired out in full. There a longer sketch of more samples, made for these
documents only, screens pairs more closely.

With 28 bands of 6 rows, a pair at 85 % shares no bucket with probability 2e-6. Both screens allow a number of odd
bits which a pair at the threshold exceeds with probability 1e-6 at most.

Defined results: null, empty and blank texts have an empty set and link with nothing; fewer words than a shingle
form one shingle; rows without an id or with one that other rows have are documents of their own (``rows``), with
their id in the result; repeated rows are copies like any other; an empty table gives an empty result; other columns
of the input are ignored here and kept by ``keep_first``.
"""

from __future__ import annotations

import math
from dataclasses import dataclass
from functools import lru_cache

import numpy as np
import pyarrow as pa
import xxhash
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from simreuse.llm.components import components
from simreuse.llm.hashing import U, mix, odd_constants, slices, word_hashes
from simreuse.llm.repeats import packed, unpacked
from simreuse.llm.rows import numbered
from simreuse.session import bucketed, cut, discard, ship

WORDS64 = 8  # 64-bit words of a sketch


@dataclass(frozen=True)
class Plan:
    width: int = 5
    percent: int = 85
    bands: int = 28
    rows: int = 6
    miss: float = 1e-6
    seed: int = 11
    fine_samples: int = 512
    fine_words: int = 16  # 64-bit words of the longer sketch

    @property
    def samples(self) -> int:
        return self.bands * self.rows

    @property
    def most_odd(self) -> int:
        """Odd bits between two sketches that a pair at the threshold exceeds with probability ``miss`` at most."""
        return odd_limit(self.samples, self.percent, self.miss)

    @property
    def most_odd_fine(self) -> int:
        return odd_limit(self.fine_samples, self.percent, self.miss, 64 * self.fine_words)


@lru_cache
def odd_limit(samples: int, percent: int, miss: float, bits: int = 64 * WORDS64) -> int:
    """Exact quantile: a binomial number of samples differ, and each of those flips two random bits."""
    odd, k, total, p = np.eye(1, bits + 1)[0], np.arange(bits + 1), np.zeros(bits + 1), percent / 100
    for d in range(samples + 1):
        total += math.comb(samples, d) * (1 - p) ** d * p ** (samples - d) * odd
        for _ in range(2):
            odd = np.append(0, odd[:-1] * (1 - k[:-1] / bits)) + np.append(odd[1:] * k[1:] / bits, 0)
    beyond = np.append(total[::-1].cumsum()[::-1][1:], 0)
    return int(np.argmax(beyond <= miss))


def estimate(odd_bits: int, samples: int, bits: int = 64 * WORDS64) -> float:
    """Similarity that ``odd_bits`` of a XOR of two sketches stand for."""
    share = min(2 * odd_bits / bits, 1 - 1e-9)
    return 1 + bits * math.log(1 - share) / (4 * samples)


def shingle_sets(text: pa.Array, plan: Plan) -> list[np.ndarray]:
    """The sorted distinct shingle hashes of every row."""
    ends, h = word_hashes(text, lower=True)
    c = odd_constants(plan.width + 1, plan.seed)
    n = max(0, len(h) - plan.width + 1)
    grams = np.zeros(n, np.uint64)
    for j in range(plan.width):
        grams += h[j : j + n] * c[j]
    grams = mix(grams)
    out = []
    for a, b in zip(ends[:-1], ends[1:]):
        if b - a >= plan.width:
            g = np.sort(grams[a : b - plan.width + 1])
            out.append(g[np.concatenate([[True], g[1:] != g[:-1]])])
        elif b > a:
            out.append(mix((h[a:b] * c[: b - a]).sum(dtype=np.uint64, keepdims=True) ^ c[plan.width] ^ U(b - a)))
        else:
            out.append(np.zeros(0, np.uint64))
    return out


def _minima(sets: list[np.ndarray], samples: int, seed: int) -> np.ndarray:
    """(samples, rows): the MinHash values of nonempty sets."""
    flat = np.concatenate(sets)
    starts = np.concatenate([[0], np.cumsum([len(s) for s in sets])[:-1]])
    a, r = odd_constants(samples, seed + 1), odd_constants(samples, seed + 2)
    least, buf = np.empty((samples, len(sets)), np.uint64), np.empty_like(flat)
    for i in range(samples):
        np.bitwise_xor(flat, r[i], out=buf)
        np.multiply(buf, a[i], out=buf)
        least[i] = np.minimum.reduceat(buf, starts)
    return least


def _odd(least: np.ndarray, seed: int, n_words: int) -> tuple[np.ndarray, np.ndarray]:
    """Salted MinHash values, and the parity bitmaps they flip (rows x n_words, int64)."""
    keyed, bits, n = mix(least ^ odd_constants(len(least), seed + 3)[:, None]), 64 * n_words, least.shape[1]
    place = (keyed >> U(64 - int(math.log2(bits)))).astype(np.int64) + np.arange(n) * bits
    parity = (np.bincount(place.ravel(), minlength=n * bits) & 1).astype(np.uint8)
    return keyed, np.packbits(parity).reshape(n, -1).view(np.int64)


def sign(sets: list[np.ndarray], plan: Plan) -> tuple[np.ndarray, np.ndarray]:
    """Band keys (rows x bands) and sketches (rows x WORDS64) of nonempty sets, as int64."""
    keyed, sketch = _odd(_minima(sets, plan.samples, plan.seed), plan.seed, WORDS64)
    salt = odd_constants(1, plan.seed + 3)[0]
    keys = mix(keyed.reshape(plan.bands, plan.rows, -1).sum(1, dtype=np.uint64) + np.arange(plan.bands, dtype=np.uint64)[:, None] * salt).T
    return np.ascontiguousarray(keys).view(np.int64), sketch


def signatures(docs: DataFrame, plan: Plan) -> DataFrame:
    ship(docs.sparkSession)
    names = [f"s{i}" for i in range(WORDS64)]

    def run(batches):
        for b in slices(batches, "text"):
            sets = shingle_sets(b.column(1), plan)
            full = [i for i, s in enumerate(sets) if len(s)]
            keys, sketch = np.zeros((len(sets), plan.bands), np.int64), np.zeros((len(sets), WORDS64), np.int64)
            if full:
                keys[full], sketch[full] = sign([sets[i] for i in full], plan)
            marks = np.frombuffer(b"".join(xxhash.xxh3_128_digest(s.tobytes()) for s in sets), np.int64).reshape(-1, 2)
            lists = pa.ListArray.from_arrays(np.arange(0, keys.size + 1, plan.bands, dtype=np.int32), pa.array(keys.ravel()))
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([len(s) for s in sets], pa.int64()), pa.array(marks[:, 0]), pa.array(marks[:, 1]), lists, *[pa.array(sketch[:, i]) for i in range(WORDS64)]], ["doc_id", "n_shingles", "m1", "m2", "bands", *names])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(run, "doc_id long, n_shingles long, m1 long, m2 long, bands array<long>, " + ", ".join(f"{n} long" for n in names))


def fine_sketches(texts: DataFrame, plan: Plan) -> DataFrame:
    """doc_id, f0, f1, ...: the longer sketches of packed texts with a nonempty set."""
    names = [f"f{i}" for i in range(plan.fine_words)]

    def run(batches):
        for b, raw in unpacked(batches, 1 << 20):
            sets = shingle_sets(pa.array(raw, pa.binary()).cast(pa.string()), plan)
            sketch = _odd(_minima(sets, plan.fine_samples, plan.seed + 50), plan.seed + 50, plan.fine_words)[1]
            yield pa.RecordBatch.from_arrays([b.column(0), *[pa.array(sketch[:, i]) for i in range(plan.fine_words)]], ["doc_id", *names])

    return texts.select("doc_id", "z").mapInArrow(run, "doc_id long, " + ", ".join(f"{n} long" for n in names))


def _near(x: str, y: str, name: str, n_words: int, most: int, plan: Plan):
    """Sizes and sketches of two sides allow the threshold."""
    odd = sum((F.bit_count(F.col(f"{name}{i}_{x}").bitwiseXOR(F.col(f"{name}{i}_{y}"))) for i in range(n_words)), F.lit(0))
    n, m = F.col(f"n_shingles_{x}"), F.col(f"n_shingles_{y}")
    return (100 * F.least(n, m) >= plan.percent * F.greatest(n, m)) & (odd <= most)


def _screened(pairs: DataFrame, reps: DataFrame, plan: Plan) -> DataFrame:
    """Pairs whose sizes and sketches allow the threshold."""
    names = ["doc_id", "n_shingles", *[f"s{i}" for i in range(WORDS64)]]
    side = lambda x: reps.select(*[F.col(n).alias(f"{n}_{x}") for n in names])
    return pairs.join(side("a"), F.col("a") == F.col("doc_id_a")).join(side("b"), (F.col("b") == F.col("doc_id_b")) & _near("a", "b", "s", WORDS64, plan.most_odd, plan)).select("a", "b")


def _confirmed(pairs: DataFrame, texts: DataFrame, plan: Plan) -> DataFrame:
    """Pairs whose full sets reach the threshold. ``b`` may repeat often, ``a`` rarely does."""
    pairs = cut(pairs, "candidates")
    # The texts of b are written anew, so that the join on a hot one can be split.
    right = cut(texts.join(pairs.select(F.col("b").alias("_b")).distinct(), F.col("doc_id") == F.col("_b"), "left_semi").select(F.col("doc_id").alias("_id"), F.col("z").alias("y")), "right")
    left = texts.join(pairs, F.col("doc_id") == F.col("a")).select("a", "b", F.col("z").alias("x"))
    both = left.join(right, F.col("b") == F.col("_id")).select("a", "b", F.col("x").alias("z"), "y")

    def run(batches):
        last: tuple = (None, None)
        d = zstandard.ZstdDecompressor()
        for b, raw in unpacked(batches):
            right, other, keep = b.column(1).to_pylist(), b.column(3), []
            for i, (x, who) in enumerate(zip(shingle_sets(pa.array(raw, pa.binary()).cast(pa.string()), plan), right)):
                if last[0] != who:
                    last = (who, shingle_sets(pa.array([d.decompress(other[i].as_py())], pa.binary()).cast(pa.string()), plan)[0])
                common = len(np.intersect1d(x, last[1], assume_unique=True))
                if 100 * common >= plan.percent * (len(x) + len(last[1]) - common):
                    keep.append(i)
            yield b.select([0, 1]).take(pa.array(keep, pa.int32()))

    return both.mapInArrow(run, "a long, b long")


def _components(rows: DataFrame, plan: Plan) -> DataFrame:
    """doc_id, n_shingles, component_id of rows (doc_id, text) with ids that are unique and not null."""
    ship(rows.sparkSession)
    texts = bucketed(packed(rows), "doc_id", "texts")
    signed = cut(signatures(rows, plan), "signatures")
    nonempty = signed.where("n_shingles > 0")
    least = cut(nonempty.groupBy("m1", "m2").agg(F.min("doc_id").alias("rep")).withColumnsRenamed({"m1": "k1", "m2": "k2"}), "heads")
    classes = cut(signed.select("doc_id", "n_shingles", "m1", "m2").join(least, (F.col("m1") == F.col("k1")) & (F.col("m2") == F.col("k2")) & (F.col("n_shingles") > 0), "left").select("doc_id", "n_shingles", F.coalesce("rep", "doc_id").alias("rep")), "classes")
    reps = cut(nonempty.join(least.select(F.col("rep").alias("_r")), F.col("doc_id") == F.col("_r"), "left_semi").drop("m1", "m2"), "reps")
    discard(signed, least)

    # Buckets of two classes or more; the class that shares most with others stands for each.
    keys = reps.select("doc_id", F.posexplode("bands").alias("band", "key"))
    sizes = cut(keys.groupBy("key").agg(F.count("*").alias("size")).where("size > 1").select(F.col("key").alias("k"), "size"), "sizes")
    shared = cut(keys.join(sizes, F.col("key") == F.col("k")).drop("k"), "shared")
    weight = shared.groupBy("doc_id").agg(F.sum("size").alias("weight")).withColumnRenamed("doc_id", "_w")
    centres = cut(shared.join(weight, F.col("doc_id") == F.col("_w")).groupBy(F.col("key").alias("k")).agg(F.max(F.struct("weight", -F.col("doc_id"))).alias("x")).select("k", (-F.col("x.col2")).alias("b")), "centres")
    pairs = cut(shared.join(centres, F.col("key") == F.col("k")).where("doc_id <> b").select(F.col("doc_id").alias("a"), "b").distinct(), "pairs")
    links = cut(_confirmed(_screened(pairs, reps, plan), texts, plan), "links")
    named = components(links)

    # The second round: buckets that hold more than one component.
    own = cut(shared.select("doc_id", "band", "key").join(named, F.col("doc_id") == F.col("node"), "left").select("doc_id", "band", "key", F.coalesce("component", "doc_id").alias("c")), "own")
    mixed = cut(own.groupBy("key").agg(F.min("c").alias("lo"), F.max("c").alias("hi")).where("lo <> hi").select(F.col("key").alias("k")), "mixed")
    open_keys = cut(own.join(mixed, F.col("key") == F.col("k"), "left_semi"), "open")
    who = cut(open_keys.select(F.col("doc_id").alias("_o")).distinct(), "who")
    fine = fine_sketches(texts.join(who, F.col("doc_id") == F.col("_o"), "left_semi"), plan)
    told = reps.select(F.col("doc_id").alias("_r"), "n_shingles", "bands").join(fine.withColumnRenamed("doc_id", "_f"), F.col("_r") == F.col("_f")).drop("_f")
    open_rows = cut(open_keys.join(told, F.col("doc_id") == F.col("_r")).drop("_r"), "open")
    x, y = (open_rows.select(*[F.col(n).alias(f"{n}_{s}") for n in open_rows.columns]) for s in "xy")
    # A pair counts in the first band that it shares. Sizes and sketches are compared inside the join.
    earlier = F.exists(F.zip_with(F.slice("bands_x", F.lit(1), F.col("band_x")), F.slice("bands_y", F.lit(1), F.col("band_x")), lambda p, q: p == q), lambda same: same)
    near = (F.col("key_x") == F.col("key_y")) & (F.col("doc_id_x") > F.col("doc_id_y")) & (F.col("c_x") != F.col("c_y")) & _near("x", "y", "f", plan.fine_words, plan.most_odd_fine, plan) & ~earlier
    others = x.join(y, near).select(F.col("doc_id_x").alias("a"), F.col("doc_id_y").alias("b"))
    compared = pairs.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b"))
    more = cut(_confirmed(others.join(compared, ["a", "b"], "left_anti"), texts, plan), "links")
    named = components(links.unionAll(more))
    discard(reps, sizes, shared, centres, pairs, own, mixed, open_keys, who, open_rows, texts)
    return classes.join(named, F.col("rep") == F.col("node"), "left").select("doc_id", "n_shingles", F.coalesce("component", "rep").alias("component_id"))


def near_duplicates(docs: DataFrame, plan: Plan = Plan()) -> DataFrame:
    """doc_id, n_shingles, component_id, kept; one row per row of ``docs``.

    ``component_id`` is null for the component whose first document has no id; a document is kept when it is the first
    row of its component.
    """
    rows = numbered(docs)
    out = _components(rows.keyed("text"), plan).withColumn("kept", F.col("doc_id") == F.col("component_id"))
    return rows.named(out, "component_id")


def keep_first(docs: DataFrame, plan: Plan = Plan()) -> DataFrame:
    """``docs`` without near copies: the first row of each component stays, in the order of ids, null first.

    Rows without an id, or with one that others have, are documents of their own: no other row goes with them.
    """
    rows = numbered(docs)
    kept = _components(rows.keyed("text"), plan).where("doc_id = component_id").select(F.col("doc_id").alias("_id"))
    return rows.table.join(kept, F.col("_row") == F.col("_id"), "left_semi").select(*docs.columns)
