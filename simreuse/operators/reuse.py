"""Grouping of row blocks by sign hashes, and forward and backward products on the groups.

Rows are never multiplied in number: a row carries one id for each of its blocks. What is exchanged are partial sums,
one per task and group. Results of groups go back to the rows through a broadcast table when its size, which is
counted first, lies under the limit of the configuration, and through a join beyond it.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from simreuse.config import ReuseConfig
from simreuse.functions.numbers import planes
from simreuse.session import cut, ship

KEY = ["scope_key", "block_id", "sig"]


def matrix(column: pa.Array) -> np.ndarray:
    """A list column of equal lengths as a matrix; a view where Arrow allows it. Other columns raise."""
    sizes = pc.list_value_length(column)
    if len(column) and (column.null_count or column.flatten().null_count or pc.min(sizes).as_py() != pc.max(sizes).as_py()):
        raise ValueError("rows need cells of one length, none of them null")
    flat = column.flatten().to_numpy(zero_copy_only=False)
    return flat.reshape(len(column), -1) if len(column) else flat.reshape(0, 0)


def product(x: np.ndarray, w: np.ndarray) -> np.ndarray:
    """x @ w; integers go through doubles, which are exact below 2^53 and have fast kernels, where the sums stay below."""
    if x.dtype.kind != "i" or w.dtype.kind != "i" or not x.size or not w.size:
        return x @ w
    top = lambda a: float(np.abs(a).max())
    if top(x) * top(w) * x.shape[1] >= 1 << 53:
        return x @ w
    return (x.astype(np.float64) @ w.astype(np.float64)).astype(np.int64)


def arrow_lists(m: np.ndarray) -> pa.Array:
    return pa.ListArray.from_arrays(np.arange(0, m.size + 1, max(1, m.shape[1]), dtype=np.int32), pa.array(np.ascontiguousarray(m).ravel()))


def signatures_of(x: np.ndarray, cfg: ReuseConfig, family: np.ndarray) -> np.ndarray:
    """(rows, blocks) ids: bit h is set where the dot product with plane h is above zero."""
    out = np.zeros((len(cfg.blocks(x.shape[1])), 8, len(x)), np.uint8)
    for i, (a, b) in enumerate(cfg.blocks(x.shape[1])):
        bits = np.packbits(product(family[: cfg.n_planes, : b - a], x[:, a:b].T) > 0, axis=0, bitorder="little")
        out[i, : len(bits)] = bits
    return np.ascontiguousarray(out.transpose(2, 0, 1)).view("<i8")[:, :, 0].astype(np.int64)


def sign(rows: DataFrame, cfg: ReuseConfig, row_len: int, family: np.ndarray | None = None) -> DataFrame:
    """The rows with ``sigs`` (one id per block) and ``scope_key``."""
    ship(rows.sparkSession)
    f = planes(cfg.seed, cfg.n_planes, min(cfg.sub_len, row_len)) if family is None else family
    scope = {"input": F.col("input_id"), "batch": F.col("batch_id"), "across": F.lit(0).cast("long")}[cfg.scope]
    schema = rows.withColumns({"sigs": F.array().cast("array<bigint>")}).schema

    def run(batches):
        for b in batches:
            x = matrix(b.column(b.schema.get_field_index("cells")))
            s = signatures_of(x, cfg, f) if b.num_rows else np.zeros((0, 1), np.int64)
            yield b.append_column("sigs", arrow_lists(s))

    return rows.mapInArrow(run, schema).withColumn("scope_key", scope)


def _partials(x: np.ndarray, sigs: np.ndarray, scope: np.ndarray, blocks, whole: bool):
    """Sums of one Arrow batch by (scope, block, id)."""
    for block, (a, b) in enumerate(blocks):
        keys, inverse, counts = np.unique(np.stack([scope, sigs[:, block]]), axis=1, return_inverse=True, return_counts=True)
        part = x if whole else x[:, a:b]
        sums = np.zeros((keys.shape[1], part.shape[1]), part.dtype)
        np.add.at(sums, inverse.ravel(), part)
        yield block, keys, counts, sums


def group_sums(signed: DataFrame, cfg: ReuseConfig, row_len: int, column: str = "cells", width: int | None = None) -> DataFrame:
    """scope_key, block_id, sig, n, total: the summed block (or the summed whole ``column`` of ``width``) of every group.

    Each task adds up its own rows first; the final sums are plain columns, so they run inside generated code.
    """
    kind = dict(signed.dtypes)[column].removeprefix("array<").removesuffix(">")
    blocks, whole = cfg.blocks(row_len), width is not None
    size = width or min(cfg.sub_len, row_len)
    names = [f"v{i}" for i in range(size)]

    def run(batches):
        for b in batches:
            if not b.num_rows:
                continue
            x, s = matrix(b.column(0)), matrix(b.column(1))
            for block, keys, counts, sums in _partials(x, s, b.column(2).to_numpy(zero_copy_only=False), blocks, whole):
                sums = np.pad(sums, ((0, 0), (0, size - sums.shape[1])))
                yield pa.RecordBatch.from_arrays([pa.array(keys[0]), pa.array(np.full(len(counts), block, np.int32)), pa.array(keys[1]), pa.array(counts.astype(np.int64)), *[pa.array(sums[:, i]) for i in range(size)]], [*KEY, "n", *names])

    parts = signed.select(column, "sigs", "scope_key").mapInArrow(run, "scope_key long, block_id int, sig long, n long, " + ", ".join(f"{v} {kind}" for v in names))
    sums = parts.groupBy(*KEY).agg(F.sum("n").alias("n"), *[F.sum(v).alias(v) for v in names])
    total = F.array(*names)
    if not whole and row_len % size:
        total = F.when(F.col("block_id") == len(blocks) - 1, F.slice(total, 1, row_len % size)).otherwise(total)
    return sums.select(*KEY, "n", total.alias("total"))


def _first_members(signed: DataFrame, cfg: ReuseConfig, row_len: int) -> DataFrame:
    """The member of least (batch_id, input_id, row_id) of every group; each task gives its own first ones."""
    kind, blocks = dict(signed.dtypes)["cells"], cfg.blocks(row_len)
    names = [*KEY, "n", "at_batch", "at_input", "at_row", "rep"]

    def run(batches):
        for b in batches:
            if not b.num_rows:
                continue
            x, s = matrix(b.column(0)), matrix(b.column(1))
            scope, batch, one, row = (b.column(i).to_numpy(zero_copy_only=False) for i in (2, 3, 4, 5))
            for block, (lo, hi) in enumerate(blocks):
                order = np.lexsort((row, one, batch, s[:, block], scope))
                k, g = scope[order], s[order, block]
                new = np.flatnonzero(np.concatenate([[True], (k[1:] != k[:-1]) | (g[1:] != g[:-1])]))
                first = order[new]
                yield pa.RecordBatch.from_arrays([pa.array(scope[first]), pa.array(np.full(len(first), block, np.int32)), pa.array(s[first, block]), pa.array(np.diff(np.append(new, len(order)))), pa.array(batch[first]), pa.array(one[first]), pa.array(row[first]), arrow_lists(x[first, lo:hi])], names)

    parts = signed.select("cells", "sigs", "scope_key", "batch_id", "input_id", "row_id").mapInArrow(run, f"scope_key long, block_id int, sig long, n long, at_batch long, at_input long, at_row long, rep {kind}")
    return parts.groupBy(*KEY).agg(F.sum("n").alias("n"), F.min_by("rep", F.struct("at_batch", "at_input", "at_row")).alias("rep"))


def centroids(signed: DataFrame, cfg: ReuseConfig, row_len: int) -> DataFrame:
    """scope_key, block_id, sig, n, rep: the mean of the members, rounded down for integer cells, or the first member."""
    if cfg.representative == "first":
        return _first_members(signed, cfg, row_len)
    sums = group_sums(signed, cfg, row_len)
    integer = "bigint" in dict(signed.dtypes)["cells"]
    return sums.select(*KEY, "n", F.transform("total", lambda x: F.floor(x / F.col("n")).cast("long") if integer else x / F.col("n")).alias("rep"))


def multiply(groups: DataFrame, w: np.ndarray, cfg: ReuseConfig, column: str = "rep", transposed: bool = False) -> DataFrame:
    """scope_key, block_id, sig, out: each group's representative times its block of the weights."""
    kind = "bigint" if w.dtype.kind == "i" else "double"
    cuts = cfg.blocks(w.shape[0])

    def run(batches):
        for b in batches:
            block = b.column(1).to_numpy(zero_copy_only=False)
            for k in np.unique(block):
                at = np.flatnonzero(block == k)
                part = b.take(pa.array(at))
                x = matrix(part.column(3))
                lo, hi = cuts[k]
                out = product(x, w[lo:hi].T) if transposed else product(x, w[lo:hi])
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), part.column(2), arrow_lists(out)], [*KEY, "out"])

    return groups.select(*KEY, column).mapInArrow(run, f"scope_key long, block_id int, sig long, out array<{kind}>")


class _Results:
    """Results by (scope, block, id): a sorted table that rows look up."""

    def __init__(self, keys: np.ndarray, flat: np.ndarray, sizes: np.ndarray):
        order = np.lexsort(keys[::-1])
        full = np.zeros((len(sizes), max(sizes, default=0)), flat.dtype)
        full[np.arange(full.shape[1])[None] < sizes[:, None]] = flat
        (scopes, blocks, self.sig), self.out, self.sizes = keys[:, order], full[order], sizes[order]
        self.place: dict = {}
        for i, k in enumerate(zip(scopes.tolist(), blocks.tolist())):
            self.place.setdefault(k, [i, i])[1] = i + 1

    @classmethod
    def of(cls, table: pa.Table) -> _Results:
        """From the columns scope_key, block_id, sig and out."""
        if not table.num_rows:
            return cls(np.zeros((3, 0), np.int64), np.zeros(0), np.zeros(0, int))
        out = table.column("out").combine_chunks()
        keys = np.stack([table.column(k).to_numpy() for k in KEY]).astype(np.int64)
        return cls(keys, out.flatten().to_numpy(zero_copy_only=False), out.value_lengths().to_numpy(zero_copy_only=False))

    def rows(self, scope: np.ndarray, sigs: np.ndarray, stacked: bool, bias) -> np.ndarray:
        outs = []
        for block in range(sigs.shape[1]):
            at = np.empty(len(sigs), np.int64)
            for key in np.unique(scope):
                lo, hi = self.place[int(key), block]
                mine = scope == key
                at[mine] = lo + np.searchsorted(self.sig[lo:hi], sigs[mine, block])
            outs.append(self.out[at][:, : self.sizes[at[0]]])
        out = np.concatenate(outs, 1) if stacked else sum(outs[1:], outs[0])
        return out + bias if bias is not None else out


def scatter(signed: DataFrame, outputs: DataFrame, cfg: ReuseConfig, row_len: int, width: int, stacked: bool = False, bias: np.ndarray | None = None) -> DataFrame:
    """batch_id, input_id, row_id, out: the results of a row's groups, added up or put side by side (``stacked``).

    With ``auto`` the results are written once and counted, and then broadcast if they fit. Else rows are dealt by
    their own key into chunks; the ids of each chunk, every one once, are joined to the results and come back to the
    chunk. An id that a third of all rows have is thus one row a chunk in that join, and no row is multiplied.
    """
    how = cfg.lookup
    if how == "auto":
        outputs = cut(outputs, "results")
        how = "broadcast" if outputs.count() * (8 * width + 32) <= cfg.broadcast_bytes else "shuffle"
    kind = dict(outputs.dtypes)["out"]
    schema, key = f"batch_id long, input_id long, row_id long, out {kind}", ["batch_id", "input_id", "row_id"]
    if how == "broadcast":
        sent = signed.sparkSession.sparkContext.broadcast(outputs.toArrow().combine_chunks())

        def run(batches):
            results = _Results.of(sent.value)
            for b in batches:
                if b.num_rows:
                    out = results.rows(b.column(3).to_numpy(zero_copy_only=False), matrix(b.column(4)), stacked, bias)
                    yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), b.column(2), arrow_lists(out)], [*key, "out"])

        return signed.select(*key, "scope_key", "sigs").mapInArrow(run, schema)
    chunks = cfg.chunks or 4 * int(signed.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    rows = signed.select(F.pmod(F.xxhash64(*key), F.lit(chunks)).alias("chunk"), *key, "scope_key", "sigs")
    wanted = rows.select("chunk", "scope_key", F.posexplode("sigs").alias("block_id", "sig")).distinct()
    found = wanted.join(outputs, KEY).select(F.col("chunk").alias("_chunk"), *[F.col(k).alias(f"_{k}") for k in KEY], F.col("out").alias("_out"))

    def one(left: pa.Table, right: pa.Table) -> pa.Table:
        left, right = left.combine_chunks(), right.rename_columns(["chunk", *KEY, "out"])
        if not left.num_rows:
            return pa.table([pa.array([], pa.int64())] * 3 + [right.column("out").combine_chunks().slice(0, 0)], [*key, "out"])
        sigs = left.column("sigs").combine_chunks()
        out = _Results.of(right).rows(left.column("scope_key").to_numpy(), matrix(sigs), stacked, bias)
        return pa.table([*[left.column(k) for k in key], arrow_lists(out)], [*key, "out"])

    return rows.groupBy("chunk").cogroup(found.groupBy("_chunk")).applyInArrow(one, schema)


def forward(rows: DataFrame, w: np.ndarray, cfg: ReuseConfig, bias: np.ndarray | None = None) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Outputs, signed rows and groups of a reusing layer."""
    signed = sign(rows, cfg, w.shape[0])
    groups = centroids(signed, cfg, w.shape[0])
    return scatter(signed, multiply(groups, w, cfg), cfg, w.shape[0], w.shape[1], bias=bias), signed, groups


def reconstructed(signed: DataFrame, groups: DataFrame, cfg: ReuseConfig, row_len: int) -> DataFrame:
    """Rows with every block replaced by its group's representative."""
    return scatter(signed, groups.select(*KEY, F.col("rep").alias("out")), cfg, row_len, cfg.sub_len, stacked=True)


def group_deltas(signed: DataFrame, cfg: ReuseConfig, row_len: int, filters: int) -> DataFrame:
    """scope_key, block_id, sig, n, total: the sums of the output deltas (column ``delta``) over each group."""
    return group_sums(signed, cfg, row_len, "delta", filters)


def weight_grad(groups: DataFrame, grouped: DataFrame, cfg: ReuseConfig, row_len: int) -> DataFrame:
    """k, m, g: representatives times summed deltas, block by block. Groups and sums meet by one key."""
    starts = [a for a, _ in cfg.blocks(row_len)]
    kind = dict(grouped.dtypes)["total"].removeprefix("array<").removesuffix(">")

    def run(batches):
        sums: dict[int, np.ndarray] = {}
        for b in batches:
            block = b.column(0).to_numpy(zero_copy_only=False)
            for k in np.unique(block):
                part = b.take(pa.array(np.flatnonzero(block == k)))
                g = product(matrix(part.column(1)).T, matrix(part.column(2)))
                sums[k] = sums[k] + g if k in sums else g
        for k, g in sums.items():
            at = np.indices(g.shape)
            yield pa.RecordBatch.from_arrays([pa.array((at[0] + starts[k]).ravel()), pa.array(at[1].ravel()), pa.array(g.ravel())], ["k", "m", "g"])

    both = groups.select(*KEY, "rep").join(grouped.select(*KEY, "total"), KEY).select("block_id", "rep", "total")
    return both.mapInArrow(run, f"k long, m long, g {kind}").groupBy("k", "m").agg(F.sum("g").alias("g"))


def rehashed_weight_grad(signed: DataFrame, cfg: ReuseConfig, row_len: int, filters: int) -> DataFrame:
    """k, m, g with groups of the deltas found by hashing them anew: what reusing the forward ids saves and is compared with.

    Rows are grouped by the signs of their delta; a group's mean row meets its summed deltas.
    """
    rows = signed.select("batch_id", "input_id", "row_id", F.col("delta").alias("cells"), F.col("cells").alias("x"), "delta")
    once = sign(rows, cfg.with_(sub_len=filters), filters)
    n_blocks = len(cfg.blocks(row_len))
    again = once.select("batch_id", "input_id", "row_id", F.col("x").alias("cells"), "delta", "scope_key", F.array_repeat(F.col("sigs")[0], n_blocks).alias("sigs"))
    return weight_grad(centroids(again, cfg, row_len), group_deltas(again, cfg, row_len, filters), cfg, row_len)


def input_delta(signed: DataFrame, grouped: DataFrame, w: np.ndarray, cfg: ReuseConfig) -> DataFrame:
    """batch_id, input_id, row_id, out: each group's mean delta times its block of the weights, shared by its members."""
    integer = "bigint" in dict(grouped.dtypes)["total"]
    means = grouped.select(*KEY, F.transform("total", lambda x: F.floor(x / F.col("n")).cast("long") if integer else x / F.col("n")).alias("rep"))
    return scatter(signed, multiply(means, w, cfg, transposed=True), cfg, w.shape[0], cfg.sub_len, stacked=True)
