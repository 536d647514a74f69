"""One convolution layer over whole texts, fused from characters to pooled maps: exact, or by groups of patches.

Patches never leave the task that unfolds them. The reusing layer reads the texts twice: once for the groups (sums of
members, at most one row a task and id), once to hand out their results, of which there are at most 2^planes; equal
patches of a slice are hashed once. The exact layer multiplies every patch too, equal ones that a task meets again as a
rule only once: a table of fixed size keeps their sums, and what it has lost is multiplied anew.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from simreuse.config import ReuseConfig
from simreuse.functions import cost
from simreuse.functions.numbers import planes
from simreuse.operators.reuse import product, signatures_of
from simreuse.session import ship
from simreuse.sources import inputs

#: Results travel to every task: 2^planes x filters numbers.
MOST_PLANES = 16
SLICE = 64


def _slices(batches, most: int = SLICE):
    for batch in batches:
        for a in range(0, batch.num_rows, most):
            yield batch.slice(a, most)


def _dealt(texts: DataFrame) -> DataFrame:
    ship(texts.sparkSession)
    return texts.select("key", "text").repartition(4 * texts.sparkSession.sparkContext.defaultParallelism)


class Sums:
    """Sums of the positive outputs of patches. A slot of the table holds the patch that came last, under its own code."""

    def __init__(self, w: np.ndarray, bits: int = 21):
        self.w, self.bits = w, bits
        self.codes, self.sums = np.full(1 << bits, -1, np.int64), np.zeros(1 << bits, np.int64)

    def of(self, packed: np.ndarray) -> np.ndarray:
        at = ((packed.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(64 - self.bits)).astype(np.int64)
        out, lost = self.sums[at], np.flatnonzero(self.codes[at] != packed)
        if len(lost):
            some, first, inverse = np.unique(packed[lost], return_index=True, return_inverse=True)
            new = np.concatenate([np.maximum(product(inputs.gram_cells(some[a : a + 8192]), self.w), 0).sum(1) for a in range(0, len(some), 8192)])
            out[lost] = new[inverse]
            # Two patches of one slot: the same one of them must give code and sum.
            slots, one = np.unique(at[lost[first]], return_index=True)
            self.codes[slots], self.sums[slots] = some[one], new[one]
        return out


def exact(texts: DataFrame, w: np.ndarray) -> DataFrame:
    """key, n_rows, total: rows of each text and the sum of its positive outputs."""

    def run(batches):
        sums = Sums(w)
        for b in _slices(batches):
            owner, packed = inputs.grams(b.column(1).to_pylist())
            totals = np.add.reduceat(sums.of(packed), np.searchsorted(owner, np.arange(b.num_rows)))
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(np.bincount(owner)), pa.array(totals)], ["key", "n_rows", "total"])

    return _dealt(texts).mapInArrow(run, f"key {dict(texts.dtypes)['key']}, n_rows long, total long")


def reusing(texts: DataFrame, w: np.ndarray, cfg: ReuseConfig) -> DataFrame:
    """The same from the mean patch of each id over all texts (whole rows)."""
    if cfg.n_planes > MOST_PLANES or cfg.sub_len != w.shape[0]:
        raise ValueError(f"at most {MOST_PLANES} planes and whole rows")
    family = planes(cfg.seed, cfg.n_planes, w.shape[0])
    names = [f"v{i}" for i in range(w.shape[0])]

    def groups(batches):
        for b in _slices(batches):
            _, packed = inputs.grams(b.column(1).to_pylist())
            packed, n = np.unique(packed, return_counts=True)
            cells = inputs.gram_cells(packed)
            sig = signatures_of(cells, cfg, family)[:, 0]
            keys, inverse = np.unique(sig, return_inverse=True)
            order = np.argsort(inverse, kind="stable")
            sums = np.add.reduceat((cells * n[:, None])[order], np.searchsorted(inverse[order], np.arange(len(keys))), axis=0)
            yield pa.RecordBatch.from_arrays([pa.array(keys), pa.array(np.bincount(inverse, n).astype(np.int64)), *[pa.array(c) for c in sums.T]], ["sig", "n", *names])

    dealt = _dealt(texts)
    sums = dealt.mapInArrow(groups, "sig long, n long, " + ", ".join(f"{v} long" for v in names)).groupBy("sig").agg(F.sum("n").alias("n"), *[F.sum(v).alias(v) for v in names])
    found = sums.orderBy("sig").toArrow()  # at most 2^planes rows
    means = np.floor(np.stack([found.column(v).to_numpy() for v in names], 1) / found.column("n").to_numpy()[:, None]).astype(np.int64)
    sent = texts.sparkSession.sparkContext.broadcast((found.column("sig").to_numpy(), product(means, w)))

    def run(batches):
        for b in _slices(batches):
            ids, results = sent.value
            owner, packed = inputs.grams(b.column(1).to_pylist())
            rows = np.bincount(owner)
            both, n = np.unique(owner << 40 | packed, return_counts=True)
            some, inverse = np.unique(both & ((1 << 40) - 1), return_inverse=True)
            at = np.searchsorted(ids, signatures_of(inputs.gram_cells(some), cfg, family)[:, 0])
            # Members of one id have one result, so a text's sum is its counts by id times the results' positive parts.
            counts = np.bincount((both >> 40) * len(ids) + at[inverse], n, b.num_rows * len(ids)).astype(np.int64).reshape(-1, len(ids))
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(rows), pa.array(product(counts, np.maximum(results, 0)).sum(1))], ["key", "n_rows", "total"])

    return dealt.mapInArrow(run, f"key {dict(texts.dtypes)['key']}, n_rows long, total long")


def chosen(texts: DataFrame, w: np.ndarray, cfg: ReuseConfig, r_c: float) -> DataFrame:
    """The reusing layer where the cost model predicts a gain at the given remaining ratio, else the exact one."""
    return reusing(texts, w, cfg) if cost.forward(cfg.n_planes, w.shape[1], r_c, cfg.sub_len) < 1 else exact(texts, w)
