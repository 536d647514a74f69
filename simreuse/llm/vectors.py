"""Embedding near-dedup by cross-polytope hashing.

Equal vectors form one class first. A table's key joins several hash functions; each rotates the unit vector with
random signs and fast Hadamard transforms, three times, and names the axis, with its sign, that lies nearest. A
vector is stored under its own key in every table and looks up the keys of its two nearest axes per function
(multiprobe). Candidates must also be near by 128 random sign bits, which the join compares in its condition, and
every pair that is left is verified by its cosine in double precision on the vectors themselves.

The number of functions per key follows the number of vectors, so that buckets stay small, and the number of tables
follows from it for a chance under 1e-7 to miss a pair at the threshold. The sign-bit screen lies over six standard
deviations from a pair at the threshold.

Defined results: vectors that are null, empty, zero, or hold null or non-finite components link with nothing;
vectors of different length never link; repeated rows are copies that link with each other; an empty table gives an
empty result; other columns are ignored.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from simreuse.llm.components import components
from simreuse.llm.hashing import U, mix, odd_constants
from simreuse.session import cut, ship


@dataclass(frozen=True)
class Plan:
    cosine: float = 0.9
    probes: int = 2
    miss: float = 1e-7
    hit: float = 0.7  # least chance that one function pairs two vectors at the threshold, probes counted, at 64 axes
    seed: int = 23

    @property
    def most_bits(self) -> int:
        p = math.acos(self.cosine) / math.pi
        return math.ceil(128 * p + 6.5 * math.sqrt(128 * p * (1 - p)))


def shape(n: int, plan: Plan, axes: int = 64) -> tuple[int, int]:
    """Functions per key, and tables, for ``n`` vectors."""
    k = max(1, round(math.log(max(n, 2)) / math.log(2 * axes)))
    return k, math.ceil(math.log(plan.miss) / math.log(1 - plan.hit**k))


def hadamard(x: np.ndarray) -> np.ndarray:
    """Fast transform of the last axis (a power of two long), scaled to keep lengths."""
    d, h = x.shape[1], 1
    while h < d:
        y = x.reshape(len(x), -1, 2, h)
        x = np.concatenate([y[:, :, :1] + y[:, :, 1:], y[:, :, :1] - y[:, :, 1:]], 2).reshape(len(x), d)
        h *= 2
    return x / math.sqrt(d)


def axes_of(x: np.ndarray, n_functions: int, plan: Plan) -> np.ndarray:
    """(rows, functions, probes): the numbers of the nearest signed axes, the nearest first."""
    d = 1 << max(0, x.shape[1] - 1).bit_length()
    x = np.pad(x, ((0, 0), (0, d - x.shape[1])))
    out = np.empty((len(x), n_functions, plan.probes), np.int64)
    for f in range(n_functions):
        signs = np.random.Generator(np.random.PCG64([plan.seed, f, d])).choice([-1.0, 1.0], (3, d))
        y = x
        for s in signs:
            y = hadamard(y * s)
        near = np.argsort(-np.abs(y), axis=1, kind="stable")[:, : plan.probes]
        if near.shape[1] < plan.probes:
            near = np.pad(near, ((0, 0), (0, plan.probes - near.shape[1])), mode="edge")
        out[:, f] = 2 * near + (np.take_along_axis(y, near, 1) > 0)
    return out


def _vectors(column: pa.Array) -> list[np.ndarray | None]:
    """Usable vectors as float64; None for the rest."""
    out: list[np.ndarray | None] = []
    for v in column:
        ok = v.is_valid and len(v.values) and not v.values.null_count
        x = v.values.to_numpy(zero_copy_only=False).astype(np.float64) if ok else np.zeros(0)
        out.append(x if ok and np.isfinite(x).all() and x.any() else None)
    return out


def _unit(x: np.ndarray) -> np.ndarray:
    x = x / np.abs(x).max(1, keepdims=True)
    return x / np.sqrt((x * x).sum(1, keepdims=True))


def encode(vectors: DataFrame) -> DataFrame:
    """vec_id, m1, m2, vec: the vector as float64 bytes (null if it cannot link) and a 128-bit mark of them."""
    ship(vectors.sparkSession)

    def run(batches):
        for b in batches:
            raw = [None if v is None else (v + 0.0).tobytes() for v in _vectors(b.column(1))]
            marks = np.frombuffer(b"".join(xxhash.xxh3_128_digest(v or b"") for v in raw), np.int64).reshape(-1, 2)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(marks[:, 0]), pa.array(marks[:, 1]), pa.array(raw, pa.binary())], ["vec_id", "m1", "m2", "vec"])

    return vectors.select(F.col("vec_id").cast("long").alias("vec_id"), F.col("embedding").cast("array<double>").alias("embedding")).mapInArrow(run, "vec_id long, m1 long, m2 long, vec binary")


def hash_rows(reps: DataFrame, n_functions: int, n_tables: int, plan: Plan) -> DataFrame:
    """vec_id, key, own, b1, b2: one row for each table and probed key; ``own`` marks the key of storage."""

    def run(batches):
        combos = np.array(np.meshgrid(*[range(plan.probes)] * n_functions, indexing="ij")).reshape(n_functions, -1)
        for b in batches:
            ids, raw = b.column(0).to_numpy(), b.column(1).to_pylist()
            sizes = np.array([len(v) for v in raw])
            for size in np.unique(sizes):
                at = np.flatnonzero(sizes == size)
                x = _unit(np.frombuffer(b"".join(raw[i] for i in at), np.float64).reshape(len(at), -1))
                planes = np.random.Generator(np.random.PCG64([plan.seed, 1, x.shape[1]])).normal(size=(x.shape[1], 128))
                bits = np.packbits(x @ planes > 0, axis=1).view(np.int64)
                near = axes_of(x, n_functions * n_tables, plan).reshape(len(at), n_tables, n_functions, plan.probes)
                salt = odd_constants(n_functions, plan.seed)
                keys = np.zeros((len(at), n_tables, combos.shape[1]), np.uint64)
                for f in range(n_functions):
                    keys += (near[:, :, f][:, :, combos[f]].astype(np.uint64) + U(1)) * salt[f]
                keys = mix(keys + np.arange(n_tables, dtype=np.uint64)[None, :, None] * U(0x9E3779B97F4A7C15) + U(size))
                each = n_tables * combos.shape[1]
                own = np.tile(np.arange(combos.shape[1]) == 0, len(at) * n_tables)
                yield pa.RecordBatch.from_arrays([pa.array(np.repeat(ids[at], each)), pa.array(keys.ravel().view(np.int64)), pa.array(own), pa.array(np.repeat(bits[:, 0], each)), pa.array(np.repeat(bits[:, 1], each))], ["vec_id", "key", "own", "b1", "b2"])

    return reps.select("vec_id", "vec").mapInArrow(run, "vec_id long, key long, own boolean, b1 long, b2 long")


def verified(pairs: DataFrame, reps: DataFrame, plan: Plan) -> DataFrame:
    """The pairs (a, b) whose cosine reaches the threshold."""
    side = lambda x: reps.select(F.col("vec_id").alias(f"{x}_id"), F.col("vec").alias(f"{x}_vec"))

    def run(batches):
        for b in batches:
            if b.num_rows:
                x, y = (np.frombuffer(b"".join(b.column(i).to_pylist()), np.float64) for i in (2, 3))
                ends = np.cumsum([len(v) // 8 for v in b.column(2).to_pylist()])[:-1]
                if len(set(np.diff(ends))) <= 1 and len(x) % b.num_rows == 0:
                    x, y = x.reshape(b.num_rows, -1), y.reshape(b.num_rows, -1)
                    ok = (_unit(x) * _unit(y)).sum(1) >= plan.cosine
                else:
                    ok = np.array([(_unit(p[None]) * _unit(q[None])).sum() >= plan.cosine for p, q in zip(np.split(x, ends), np.split(y, ends))])
                yield b.select([0, 1]).filter(pa.array(ok))

    both = pairs.join(side("a"), F.col("a") == F.col("a_id")).join(side("b"), F.col("b") == F.col("b_id")).where(F.octet_length("a_vec") == F.octet_length("b_vec"))
    return both.select("a", "b", "a_vec", "b_vec").mapInArrow(run, "a long, b long")


def near_vectors(vectors: DataFrame, plan: Plan = Plan()) -> DataFrame:
    """vec_id, n_links, component_id, kept; one row per row of ``vectors``."""
    rows = cut(encode(vectors), "vectors")
    usable = rows.where("vec is not null")
    groups = usable.groupBy("m1", "m2").agg(F.min("vec_id").alias("rep"), F.count("*").alias("size"))
    classes = cut(rows.select("vec_id", "m1", "m2", F.col("vec").isNotNull().alias("ok")).join(groups.withColumnsRenamed({"m1": "k1", "m2": "k2"}), (F.col("m1") == F.col("k1")) & (F.col("m2") == F.col("k2")) & F.col("ok"), "left").select("vec_id", F.coalesce("rep", "vec_id").alias("rep"), F.coalesce("size", F.lit(1)).alias("size"), "ok"), "vectors")
    heads = classes.where("ok and vec_id = rep").select(F.col("rep").alias("r"), "size").distinct()
    reps = cut(usable.join(heads, F.col("vec_id") == F.col("r")).select("vec_id", "vec", "size").dropDuplicates(["vec_id"]), "reps")
    keyed = hash_rows(reps, *shape(reps.count(), plan), plan)
    keyed = cut(keyed, "keys")
    stored = keyed.where("own").select(F.col("vec_id").alias("x"), F.col("key").alias("xk"), F.col("b1").alias("x1"), F.col("b2").alias("x2"))
    apart = F.bit_count(F.col("b1").bitwiseXOR(F.col("x1"))) + F.bit_count(F.col("b2").bitwiseXOR(F.col("x2")))
    # Keys of storage meet once (x before y); probed keys meet storage in either order.
    met = keyed.join(stored, (F.col("key") == F.col("xk")) & (apart <= plan.most_bits) & ((F.col("own") & (F.col("x") < F.col("vec_id"))) | (~F.col("own") & (F.col("x") != F.col("vec_id")))))
    pairs = cut(met.select(F.least("x", "vec_id").alias("a"), F.greatest("x", "vec_id").alias("b")).distinct(), "pairs")
    links = cut(verified(pairs, reps, plan), "links")
    sizes = reps.select(F.col("vec_id").alias("r"), "size")
    both = links.unionAll(links.select(F.col("b").alias("a"), F.col("a").alias("b")))
    outside = both.join(sizes, F.col("b") == F.col("r")).groupBy("a").agg(F.sum("size").alias("outside")).select(F.col("a").alias("o"), "outside")
    named = components(links)
    out = classes.join(outside, F.col("rep") == F.col("o"), "left").join(named, F.col("rep") == F.col("node"), "left")
    return out.select("vec_id", (F.col("size") - 1 + F.coalesce("outside", F.lit(0))).cast("long").alias("n_links"), F.coalesce("component", "rep").alias("component_id")).withColumn("kept", F.col("vec_id") == F.col("component_id"))
