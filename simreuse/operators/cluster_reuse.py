"""Groups that outlive a batch: a growing table of ids, their leaders and the leaders' results.

``closed_form`` uses that, for fixed weights, the leader of an id is its earliest row over all batches, so one
aggregation replaces the sequence of batches. ``Store`` folds batches one at a time and keeps its state in the shared
folder, with three policies for weights that change.
"""

from __future__ import annotations

import hashlib

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from simreuse.config import ReuseConfig
from simreuse.operators.reuse import KEY, centroids, group_deltas, multiply, scatter, sign, weight_grad
from simreuse.session import cut, exists, work_folder


def ids(signed: DataFrame) -> DataFrame:
    """block_id, sig, batch_id, n: how often each batch holds each id."""
    return signed.select("batch_id", F.posexplode("sigs").alias("block_id", "sig")).groupBy("batch_id", "block_id", "sig").agg(F.count("*").alias("n"))


def first_seen(signed: DataFrame) -> DataFrame:
    """batch_id, block_id, sig, n, first_batch. One exchange by id after counting."""
    per = ids(signed)
    first = per.groupBy("block_id", "sig").agg(F.min("batch_id").alias("first_batch"))
    return per.join(first, ["block_id", "sig"])


def reuse_rate(signed: DataFrame) -> DataFrame:
    """batch_id, n_ids, n_known, rate, n_rows, n_hit, hit_rate: shares of ids, and of rows, known before the batch."""
    known = (F.col("first_batch") < F.col("batch_id")).cast("long")
    out = first_seen(signed).groupBy("batch_id").agg(F.count("*").alias("n_ids"), F.sum(known).alias("n_known"), F.sum("n").alias("n_rows"), F.sum(F.col("n") * known).alias("n_hit"))
    return out.select("batch_id", "n_ids", "n_known", (F.col("n_known") / F.col("n_ids")).alias("rate"), "n_rows", "n_hit", (F.col("n_hit") / F.col("n_rows")).alias("hit_rate"))


def across(cfg: ReuseConfig) -> ReuseConfig:
    return cfg.with_(scope="across", representative="first" if cfg.representative == "first" else "centroid")


def leaders(signed: DataFrame, cfg: ReuseConfig, row_len: int) -> DataFrame:
    """scope_key, block_id, sig, n, rep of every id: its earliest row, or the mean of its first batch's rows."""
    c = across(cfg)
    if c.representative == "first":
        return centroids(signed, c, row_len)
    per_batch = centroids(signed.withColumn("scope_key", F.col("batch_id")), c, row_len)
    first = per_batch.groupBy("block_id", "sig").agg(F.min_by(F.struct("n", "rep"), "scope_key").alias("x"))
    return first.select(F.lit(0).cast("long").alias("scope_key"), "block_id", "sig", "x.n", "x.rep")


def stored_weight_grad(signed: DataFrame, cfg: ReuseConfig, row_len: int, filters: int) -> DataFrame:
    """k, m, g under groups that stay: deltas grouped by id meet the stored representatives that the forward pass used."""
    c = across(cfg)
    return weight_grad(leaders(signed, c, row_len), group_deltas(signed, c, row_len, filters), c, row_len)


def closed_form(rows: DataFrame, w: np.ndarray, cfg: ReuseConfig) -> DataFrame:
    """Outputs when each id is computed once, from its earliest row (or the mean of its first batch's rows)."""
    c = across(cfg)
    signed = sign(rows, c, w.shape[0])
    return scatter(signed, multiply(leaders(signed, c, w.shape[0]), w, c), c, w.shape[0], w.shape[1])


class Store:
    """State of cross-batch reuse: a folder with one part for each batch.

    A part holds the ids that its batch has brought: scope_key, block_id, sig, rep, out, first_batch, weight_mark. A
    batch reads the parts of smaller numbers and writes its own anew, so that repeating it changes nothing and a
    process that is given the folder later goes on where another has stopped. When weights change, ``stale`` keeps
    results, ``versioned`` ignores ids of other weights, and ``refresh`` multiplies the kept representatives of the
    ids that the batch meets.
    """

    def __init__(self, cfg: ReuseConfig, folder: str | None = None):
        self.cfg, self.folder = across(cfg), folder

    def state(self, spark: SparkSession, before: int, kind: str) -> DataFrame | None:
        if not exists(spark, self.folder):
            return None
        schema = f"scope_key long, block_id int, sig long, rep {kind}, out {kind}, first_batch int, weight_mark string, part int"
        return spark.read.schema(schema).parquet(self.folder).where(F.col("part") < before).drop("part")

    def add(self, rows: DataFrame, w: np.ndarray, batch: int) -> tuple[DataFrame, dict]:
        """Outputs of one batch, and its counts: rows' ids, ids known before, new ids."""
        spark, cfg, kind = rows.sparkSession, self.cfg, dict(rows.dtypes)["cells"]
        self.folder = self.folder or work_folder(spark, "ids")
        mark = hashlib.md5(np.ascontiguousarray(w).tobytes()).hexdigest()
        signed = cut(sign(rows, cfg, w.shape[0]), "signed")
        groups = cut(centroids(signed, cfg, w.shape[0]), "groups")
        old = self.state(spark, batch, kind)
        if old is not None and cfg.weight_policy == "versioned":
            old = old.where(F.col("weight_mark") == mark)
        new = groups if old is None else groups.join(old.select(*KEY), KEY, "left_anti")
        made = multiply(new, w, cfg).join(new.select(*KEY, "rep"), KEY).select(*KEY, "rep", "out", F.lit(batch).alias("first_batch"), F.lit(mark).alias("weight_mark"))
        path = f"{self.folder}/part={batch}"
        made.write.mode("overwrite").parquet(path)
        mine = spark.read.schema(made.schema).parquet(path)
        n_new, n_ids = mine.count(), groups.count()
        mine = mine.select(*KEY, "out")
        if old is not None:
            met = old.join(groups.select(*KEY), KEY, "left_semi")
            mine = mine.unionByName(multiply(met, w, cfg) if cfg.weight_policy == "refresh" else met.select(*KEY, "out"))
        return scatter(signed, mine, cfg, w.shape[0], w.shape[1]), {"batch_id": batch, "n_ids": n_ids, "n_known": n_ids - n_new}


def fold(rows: DataFrame, w: np.ndarray, cfg: ReuseConfig, batches: list[int]) -> tuple[list[DataFrame], Store, list[dict]]:
    """Batches in order through one store."""
    store, outs, log = Store(cfg), [], []
    for b in batches:
        out, counts = store.add(rows.where(F.col("batch_id") == b), w, b)
        outs.append(out)
        log.append(counts)
    return outs, store, log
