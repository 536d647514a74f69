"""What reuse saves and what it loses."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from simreuse.config import ReuseConfig


def group_counts(signed: DataFrame) -> DataFrame:
    """scope_key, block_id, sig, n: rows of every group, counted per task before the exchange."""
    return signed.select("scope_key", F.posexplode("sigs").alias("block_id", "sig")).groupBy("scope_key", "block_id", "sig").agg(F.count("*").alias("n"))


def remaining_ratio(signed: DataFrame) -> DataFrame:
    """block_id, n_rows, n_clusters, r_c."""
    out = group_counts(signed).groupBy("block_id").agg(F.sum("n").alias("n_rows"), F.count("*").alias("n_clusters"))
    return out.select(F.col("block_id").cast("long").alias("block_id"), "n_rows", "n_clusters", (F.col("n_clusters") / F.col("n_rows")).alias("r_c"))


def approx_remaining_ratio(signed: DataFrame, error: float = 0.02) -> DataFrame:
    """The same over the whole table with a sketch of bounded size; for choosing a plan before running it."""
    each = signed.select("scope_key", F.posexplode("sigs").alias("block_id", "sig"))
    return each.groupBy("block_id").agg(F.count("*").alias("n_rows"), F.approx_count_distinct(F.struct("scope_key", "sig"), error).alias("n_clusters")).withColumn("r_c", F.col("n_clusters") / F.col("n_rows"))


def op_counts(signed: DataFrame, cfg: ReuseConfig, row_len: int, filters: int) -> DataFrame:
    """Multiply-adds by the actual numbers of rows and groups, against the exact product."""
    cuts = cfg.blocks(row_len)
    length = F.element_at(F.array(*[F.lit(b - a) for a, b in cuts]), (F.col("block_id") + 1).cast("int"))
    per = remaining_ratio(signed).withColumn("len", length)
    out = per.agg(F.max("n_rows").alias("n_rows"), F.sum("n_clusters").alias("n_clusters"), F.sum(F.col("n_clusters") * F.col("len") * filters).alias("group_ops"), F.sum(F.col("n_rows") * filters).alias("add_ops"), F.sum(F.col("n_rows") * F.col("len") * cfg.n_planes).alias("hash_ops"))
    dense = F.col("n_rows") * row_len * filters
    return out.select("n_rows", "n_clusters", "hash_ops", "group_ops", "add_ops", dense.alias("dense_ops"), (1 - (F.col("hash_ops") + F.col("group_ops") + F.col("add_ops")) / dense).alias("saving"))


def zero_share(rows: DataFrame) -> DataFrame:
    """n_cells, n_zero: products that a method for sparse activations could skip."""
    zeros = F.size(F.filter("cells", lambda x: x == 0))
    return rows.agg(F.sum(F.size("cells")).cast("long").alias("n_cells"), F.sum(zeros).cast("long").alias("n_zero"))


def relative_error(exact: DataFrame, approx: DataFrame) -> DataFrame:
    """|exact - approx| / |exact| over all rows and outputs (Frobenius)."""
    key = ["batch_id", "input_id", "row_id"]
    both = exact.select(*key, F.col("out").alias("y")).join(approx.select(*key, F.col("out").alias("z")), key)
    total = lambda a: F.aggregate(a, F.lit(0.0), lambda s, x: s + x)
    d = total(F.zip_with("y", "z", lambda y, z: F.pow((y - z).cast("double"), 2)))
    n = total(F.transform("y", lambda y: F.pow(y.cast("double"), 2)))
    return both.agg(F.sqrt(F.sum(d) / F.sum(n)).alias("relative_error"))


def angular_distance(a: Column, b: Column) -> Column:
    """Distance of two vectors after scaling each to length one."""
    dot = lambda x, y: F.aggregate(F.zip_with(x, y, lambda p, q: p.cast("double") * q.cast("double")), F.lit(0.0), lambda s, v: s + v)
    return F.sqrt(F.greatest(F.lit(0.0), 2 - 2 * dot(a, b) / F.sqrt(dot(a, a) * dot(b, b))))


def cluster_tightness(signed: DataFrame, groups: DataFrame, cfg: ReuseConfig, row_len: int) -> DataFrame:
    """block_id, members, mean and greatest distance of members to their representative."""
    parts = F.array(*[F.slice("cells", a + 1, b - a) for a, b in cfg.blocks(row_len)])
    each = signed.select("scope_key", F.posexplode(F.arrays_zip(F.col("sigs").alias("sig"), parts.alias("vec"))).alias("block_id", "x")).select("scope_key", "block_id", "x.sig", "x.vec")
    d = angular_distance(F.col("vec"), F.col("rep"))
    return each.join(groups, ["scope_key", "block_id", "sig"]).groupBy("block_id").agg(F.count("*").alias("members"), F.avg(d).alias("mean_distance"), F.max(d).alias("max_distance"))


def accuracy(predictions: DataFrame) -> DataFrame:
    """Share of rows whose ``pred`` equals ``label``."""
    return predictions.agg(F.avg((F.col("pred") == F.col("label")).cast("double")).alias("accuracy"))


def accuracy_loss(exact: DataFrame, approx: DataFrame, key: str) -> DataFrame:
    """Accuracy of exact less that of reusing inference on the same inputs."""
    both = exact.select(key, "label", F.col("pred").alias("p")).join(approx.select(key, F.col("pred").alias("q")), key)
    return both.agg((F.avg((F.col("p") == F.col("label")).cast("double")) - F.avg((F.col("q") == F.col("label")).cast("double"))).alias("accuracy_loss"))


def iterations_to(log: DataFrame, target: float) -> DataFrame:
    """strategy, steps: the first logged step at which the accuracy reaches the target."""
    return log.where(F.col("acc") >= target).groupBy("strategy").agg(F.min("step").alias("steps"))


def savings(log: DataFrame, target: float, baseline: str = "dense") -> DataFrame:
    """strategy, steps, ops, seconds to the target accuracy, and what is saved against the baseline."""
    first = iterations_to(log, target).select(F.col("strategy").alias("s"), "steps")
    cost = log.join(first, (F.col("strategy") == F.col("s")) & (F.col("step") <= F.col("steps"))).groupBy("strategy").agg(F.max("steps").alias("steps"), F.sum("ops").alias("ops"), F.sum("seconds").alias("seconds"))
    base = cost.where(F.col("strategy") == baseline).select(F.col("ops").alias("o"), F.col("seconds").alias("t"), F.lit(1).alias("one"))
    return cost.withColumn("one", F.lit(1)).join(base, "one", "left").select("strategy", "steps", "ops", "seconds", (1 - F.col("ops") / F.col("o")).alias("op_saving"), (1 - F.col("seconds") / F.col("t")).alias("time_saving"))
