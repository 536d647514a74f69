"""Inputs of layers from tables: embeddings, text, event series and numeric columns as integer cells.

Every encoder gives input_id, batch_id and cells array<bigint> in fixed-point units, exactly as SQL would.
"""

from __future__ import annotations

from collections.abc import Sequence

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from simreuse.config import ConvSpec
from simreuse.functions.numbers import ONE
from simreuse.operators import unfold

TEXT_LEN, TEXT_CHANNELS = 64, 8
PIECE_BITS = 24
IMAGE = ConvSpec(8, 8, 1, 3, 3, 1)
VOLUME = ConvSpec(4, 4, 4, 3, 3, 1)
VOLUME_STRIDE2 = ConvSpec(4, 4, 4, 2, 2, 2)
TEXT = ConvSpec(TEXT_LEN, 1, TEXT_CHANNELS, 5)


def table(spark: SparkSession, sf_dir: str, name: str, columns: list[str] | None = None) -> DataFrame:
    """A table of the given folder, pruned to the named columns; a missing column is an error."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def fixed(x: Column) -> Column:
    return F.floor(x.cast("double") * ONE).cast("long")


def embeddings(spark: SparkSession, sf_dir: str, batch: int = 100) -> DataFrame:
    """Vectors of ``IMAGE.cells`` components; others raise when they are read."""
    df = table(spark, sf_dir, "embeddings", ["vec_id", "embedding"])
    cells = df.select(F.col("vec_id").alias("input_id"), F.floor(F.col("vec_id") / batch).cast("long").alias("batch_id"), F.transform("embedding", fixed).alias("cells"))
    return unfold.check(cells, IMAGE)


def text(spark: SparkSession, sf_dir: str, name: str = "documents", key: str = "doc_id", column: str = "text", batch: int = 100) -> DataFrame:
    """Whole texts in pieces of ``TEXT_LEN`` characters, each one input of eight small integer channels a character.

    input_id = key * 2^``PIECE_BITS`` + number of the piece. The last piece is padded with zeros; a null or empty text
    is one piece of zeros.
    """
    df = table(spark, sf_dir, name, [key, column])
    pieces = F.regexp_extract_all(column, F.lit(f"(?s).{{1,{TEXT_LEN}}}"), F.lit(0))
    df = df.select(F.col(key).cast("long").alias("key"), F.posexplode_outer(pieces).alias("n", "piece"))
    code = F.transform(F.sequence(F.lit(1), F.lit(TEXT_LEN)), lambda i: F.when(i <= F.char_length("piece"), F.ascii(F.substring(F.col("piece"), i, F.lit(1))) % 128))
    cells = F.flatten(F.array(*[F.transform("code", _channel(k)) for k in range(TEXT_CHANNELS)]))
    ids = F.shiftleft("key", PIECE_BITS) + F.coalesce("n", F.lit(0))
    return df.withColumn("code", code).select(ids.alias("input_id"), F.floor(F.col("key") / batch).cast("long").alias("batch_id"), cells.alias("cells"))


def piece_cells(texts: Sequence[str | None]) -> tuple[np.ndarray, np.ndarray]:
    """The pieces of ``text`` in numpy: the number of its text for each piece, and cells (pieces x 512, int8)."""
    codes = [np.frombuffer((t or "").encode("utf-32-le"), np.uint32) for t in texts]
    n = [max(1, -(-len(c) // TEXT_LEN)) for c in codes]
    flat, real, at = np.zeros(sum(n) * TEXT_LEN, np.int16), np.zeros(sum(n) * TEXT_LEN, bool), 0
    for c, k in zip(codes, n):
        flat[at : at + len(c)], real[at : at + len(c)] = c % 128, True
        at += k * TEXT_LEN
    channels = [np.where(real, (flat * (2 * k + 3)) % 17 - 8, 0).astype(np.int8).reshape(-1, TEXT_LEN) for k in range(TEXT_CHANNELS)]
    return np.repeat(np.arange(len(n)), n), np.concatenate(channels, 1)


GRAM = 5
#: Code of a place behind the end of a text.
PAST = 128


def grams(texts: Sequence[str | None]) -> tuple[np.ndarray, np.ndarray]:
    """Every patch of ``TEXT`` as the five characters that fix it: (number of its text, codes packed into one number)."""
    codes = [np.frombuffer((t or "").encode("utf-32-le"), np.uint32) for t in texts]
    n = [max(1, -(-len(c) // TEXT_LEN)) for c in codes]
    flat, at = np.full(sum(n) * TEXT_LEN, PAST, np.int64), 0
    for c, k in zip(codes, n):
        flat[at : at + len(c)] = c % 128
        at += k * TEXT_LEN
    pieces, rows = flat.reshape(-1, TEXT_LEN), TEXT.rows_per_input
    packed = sum(pieces[:, i : i + rows] << (8 * i) for i in range(GRAM))
    return np.repeat(np.arange(len(n)), np.array(n) * rows), packed.ravel()


def gram_cells(packed: np.ndarray) -> np.ndarray:
    """The rows of ``TEXT`` patches: channel by channel, five cells each."""
    code = np.stack([packed >> (8 * i) & 255 for i in range(GRAM)], 1)
    return np.concatenate([np.where(code == PAST, 0, (code * (2 * k + 3)) % 17 - 8) for k in range(TEXT_CHANNELS)], 1)


def _channel(k: int):
    return lambda c: F.coalesce((c * (2 * k + 3)) % 17 - 8, F.lit(0)).cast("long")


def event_windows(spark: SparkSession, sf_dir: str, width: int = 8, batches: int = 20, centre: int = 5000) -> DataFrame:
    """Per user, every run of ``width`` values in time order, centred; batches are equal groups in the order of starts."""
    df = table(spark, sf_dir, "events", ["event_id", "ts", "user_id", "value"])
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    cells = F.array(*[F.lead((F.round(F.col("value") * 100) - centre).cast("long"), i).over(w) for i in range(width)])
    top = df.agg(F.max("event_id")).first()[0]
    size = -(-(int(top or 0) + 1) // batches)
    return df.select(F.col("event_id").alias("input_id"), F.floor(F.col("event_id") / size).cast("long").alias("batch_id"), cells.alias("cells")).where(F.col("cells")[width - 1].isNotNull())


def lineitem(spark: SparkSession, sf_dir: str, batch: int = 1000) -> DataFrame:
    """Four numeric columns as a 1x1 kernel sees them, with constant offsets."""
    df = table(spark, sf_dir, "lineitem", ["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice", "l_discount", "l_tax"])
    c = F.array(*[(F.round(F.col(n) * s).cast("long") - o) for n, s, o in (("l_quantity", 100, 2550), ("l_extendedprice", 1, 38000), ("l_discount", 100000, 5000), ("l_tax", 100000, 4000))])
    return df.select(F.col("l_orderkey").alias("input_id"), F.floor(F.col("l_orderkey") / batch).cast("long").alias("batch_id"), c.alias("cells"))


def shuffled_batches(df: DataFrame, key: str, batch: int, seed: str = "order") -> DataFrame:
    """Seeded order of inputs by MD5 and batches of equal size in that order.

    Positions come from counts by hash range and an order inside each range, so no task sorts all rows.
    """
    h = F.md5(F.concat(F.lit(f"{seed}:"), F.col(key).cast("string")))
    keyed = df.select(key, h.alias("h")).withColumn("part", F.substring("h", 1, 2))
    counts = keyed.groupBy("part").count()
    before = counts.withColumn("before", F.coalesce(F.sum("count").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))).select(F.col("part").alias("p"), "before")
    inside = F.row_number().over(Window.partitionBy("part").orderBy("h", key))
    placed = keyed.withColumn("r", inside).join(F.broadcast(before), F.col("part") == F.col("p"))  # 256 rows
    pos = F.col("before") + F.col("r") - 1
    return placed.select(key, pos.cast("long").alias("position"), F.floor(pos / batch).cast("long").alias("batch_id"))
