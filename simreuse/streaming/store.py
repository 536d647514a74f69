"""Cross-batch reuse and event-time reports as streams."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupStateTimeout

from simreuse.config import ReuseConfig
from simreuse.operators.cluster_reuse import Store, across
from simreuse.operators.reuse import sign
from simreuse.session import drop_folder, exists, work_folder


def event_files(events: DataFrame, n: int = 20, order: list[int] | None = None, closing: str = "") -> str:
    """Events as ``n`` files in time order, or by ranges of ids in another ``order``, for a stream that takes one at a time.

    With ``closing``, a last file holds one row without an id or a user, so long after the last event: it moves the
    watermark past everything before it, and its own group never closes.
    """
    spark, path = events.sparkSession, work_folder(events.sparkSession, "stream")
    e = events.withColumn("ts", F.col("ts").cast("timestamp"))
    if order is None:
        # Slices of time: ids need not ascend in time, and what comes after its watermark would be lost.
        at = F.unix_micros("ts")
        cuts = e.agg(F.percentile_approx(at, [i / n for i in range(1, n)], 10_000)).first()[0] or []
        part = sum((F.coalesce(at > c, F.lit(False)).cast("int") for c in cuts), F.lit(0))
    else:
        top = int(e.agg(F.max("event_id")).first()[0] or 0)
        part = F.floor(F.col("event_id") / -(-(top + 1) // n))
    for i in order or range(n):
        e.where(part == i).coalesce(1).write.mode("append").parquet(f"{path}/part={i:03d}")
    if closing:
        last = e.agg((F.max("ts") + F.expr(f"interval {closing}")).alias("ts"))
        last.select(*[F.col(c) if c == "ts" else F.lit(None).cast(t).alias(c) for c, t in e.dtypes]).coalesce(1).write.parquet(f"{path}/part={n:03d}")
    return path


def read_events(spark: SparkSession, path: str) -> DataFrame:
    schema = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").parquet(path)


def run_to_table(stream: DataFrame, name: str, mode: str = "append") -> DataFrame:
    """Run a stream over what is there into files of the shared folder, and give them as a table.

    Tasks write them, so the driver holds no rows. In complete mode each micro-batch writes the whole result, and the last
    one is read.
    """
    spark, path, at = stream.sparkSession, work_folder(stream.sparkSession, f"{name}_rows"), [0]

    def whole(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/{number}")
        if number != at[0]:
            drop_folder(spark, f"{path}/{at[0]}")
        at[0] = number

    out = stream.writeStream.queryName(name).outputMode(mode).option("checkpointLocation", work_folder(spark, name)).trigger(availableNow=True)
    (out.foreachBatch(whole) if mode == "complete" else out.format("parquet").option("path", path)).start().awaitTermination()
    if not exists(spark, path):  # no micro-batch ran
        return spark.createDataFrame([], stream.schema)
    return spark.read.schema(stream.schema).parquet(f"{path}/{at[0]}" if mode == "complete" else path)


def tumbling(events: DataFrame, every: str = "1 day", late: str = "2 days") -> DataFrame:
    w = F.window("ts", every)
    return events.withWatermark("ts", late).groupBy(w).agg(F.count("*").alias("n"), F.sum("value").alias("total")).select(F.col("window.start").alias("start"), "n", F.round("total", 4).alias("total"))


def sliding(events: DataFrame, length: str = "7 days", every: str = "1 day") -> DataFrame:
    return events.withWatermark("ts", "8 days").groupBy(F.window("ts", length, every)).agg(F.count("*").alias("n")).select(F.col("window.start").alias("start"), "n")


def sessions(events: DataFrame, gap: str = "1 hour") -> DataFrame:
    """Sessions that the watermark has closed, once each, so that the state holds open ones only."""
    return events.withWatermark("ts", "1 day").groupBy(F.session_window("ts", gap), "user_id").agg(F.count("*").alias("n")).select("user_id", F.col("session_window.start").alias("start"), "n")


def deduplicated(events: DataFrame) -> DataFrame:
    return events.withWatermark("ts", "1 day").dropDuplicatesWithinWatermark(["event_id"])


def late_rows_dropped(events: DataFrame, every: str = "1 day", late: str = "2 days") -> DataFrame:
    """Counts of windows that the watermark has closed, once each; rows of closed windows are dropped."""
    return events.withWatermark("ts", late).groupBy(F.window("ts", every)).agg(F.count("*").alias("n")).select(F.col("window.start").alias("start"), "n")


def reuse_stream(stream: DataFrame, to_rows, w: np.ndarray, cfg: ReuseConfig, folder: str | None = None) -> str:
    """Fold every micro-batch into a store; the folder returned holds outputs, counts, the state and the checkpoint.

    Each micro-batch writes parts of its own number, so one that is repeated changes nothing. Called again with the
    same folder, after an end or a failure, the stream goes on with the next files.
    """
    spark = stream.sparkSession
    folder = folder or work_folder(spark, "reuse")
    store = Store(cfg, f"{folder}/state")

    def one(batch: DataFrame, number: int) -> None:
        out, counts = store.add(to_rows(batch, number), w, number)
        out.write.mode("overwrite").parquet(f"{folder}/outputs/micro={number}")
        batch.sparkSession.createDataFrame([tuple(counts.values())], "batch_id int, n_ids long, n_known long").coalesce(1).write.mode("overwrite").parquet(f"{folder}/counts/micro={number}")

    stream.writeStream.foreachBatch(one).option("checkpointLocation", f"{folder}/checkpoint").trigger(availableNow=True).start().awaitTermination()
    return folder


def stateful_reuse(rows: DataFrame, w: np.ndarray, cfg: ReuseConfig, ttl_ms: int = 0) -> DataFrame:
    """input_id, row_id, block_id, part: the result of each block's id, kept in the stream's own state by id.

    The leader of an id is its least (input_id, row_id) in the micro-batch that brings it; later rows take what is kept
    and never change it. With ``ttl_ms`` an id that no row has met for so long is forgotten.
    """
    cuts, kind = cfg.blocks(w.shape[0]), "bigint" if w.dtype.kind == "i" else "double"
    parts = F.array(*[F.slice("cells", a + 1, b - a) for a, b in cuts])
    signed = sign(rows, across(cfg), w.shape[0])
    each = signed.select("input_id", "row_id", F.posexplode(F.arrays_zip(F.col("sigs").alias("sig"), parts.alias("vec"))).alias("block_id", "x")).select("input_id", "row_id", "block_id", "x.sig", "x.vec")

    def run(key, frames, state):
        if state.hasTimedOut:
            state.remove()
            return
        ids, least, leader = [], None, None
        for f in frames:
            one, row = f["input_id"].to_numpy(), f["row_id"].to_numpy()
            first = np.lexsort((row, one))[0]
            if least is None or (one[first], row[first]) < least:
                least, leader = (one[first], row[first]), np.array(f["vec"].iloc[first])
            ids.append((one, row))
        if not state.exists:
            lo, hi = cuts[key[0]]
            state.update(((leader @ w[lo:hi]).tolist(),))
        if ttl_ms:
            state.setTimeoutDuration(ttl_ms)
        # One row for many members: the result is handed to them outside Python.
        out = list(state.get[0])
        yield pd.DataFrame({"input_ids": [x for x, _ in ids], "row_ids": [x for _, x in ids], "block_id": np.int32(key[0]), "part": [out] * len(ids)})

    timeout = GroupStateTimeout.ProcessingTimeTimeout if ttl_ms else GroupStateTimeout.NoTimeout
    kept = each.groupBy("block_id", "sig").applyInPandasWithState(run, f"input_ids array<long>, row_ids array<long>, block_id int, part array<{kind}>", f"out array<{kind}>", "append", timeout)
    members = F.explode(F.arrays_zip("input_ids", "row_ids")).alias("x")
    return kept.select("block_id", "part", members).select("x.input_ids", "x.row_ids", "block_id", "part").toDF("input_id", "row_id", "block_id", "part")
