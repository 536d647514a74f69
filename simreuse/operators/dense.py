"""The exact products that reuse is compared with, and the bias gradient."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from simreuse.operators.reuse import arrow_lists, matrix, product
from simreuse.session import ship


def _product(rows: DataFrame, column: str, w: np.ndarray, bias: np.ndarray | None = None) -> DataFrame:
    ship(rows.sparkSession)
    kind = "bigint" if w.dtype.kind == "i" else "double"

    def run(batches):
        for b in batches:
            if b.num_rows:
                y = product(matrix(b.column(3)), w)
                yield pa.RecordBatch.from_arrays([*b.columns[:3], arrow_lists(y if bias is None else y + bias)], ["batch_id", "input_id", "row_id", "out"])

    return rows.select("batch_id", "input_id", "row_id", column).mapInArrow(run, f"batch_id long, input_id long, row_id long, out array<{kind}>")


def forward(rows: DataFrame, w: np.ndarray, bias: np.ndarray | None = None) -> DataFrame:
    return _product(rows, "cells", w, bias)


def input_delta(rows: DataFrame, w: np.ndarray) -> DataFrame:
    """From the column ``delta``."""
    return _product(rows, "delta", np.ascontiguousarray(w.T))


def weight_grad(rows: DataFrame) -> DataFrame:
    """k, m, g from the columns cells and delta: one partial product for each task, then sums of K x M numbers."""
    ship(rows.sparkSession)
    kind = dict(rows.dtypes)["delta"].removeprefix("array<").removesuffix(">")

    def run(batches):
        g = 0
        for b in batches:
            if b.num_rows:
                g = g + product(matrix(b.column(0)).T, matrix(b.column(1)))
        if not isinstance(g, int):
            at = np.indices(g.shape)
            yield pa.RecordBatch.from_arrays([pa.array(at[0].ravel()), pa.array(at[1].ravel()), pa.array(g.ravel())], ["k", "m", "g"])

    return rows.select("cells", "delta").mapInArrow(run, f"k long, m long, g {kind}").groupBy("k", "m").agg(F.sum("g").alias("g"))


def bias_grad(rows: DataFrame, filters: int) -> DataFrame:
    """m, g: column sums of the deltas."""
    sums = rows.agg(*[F.sum(F.col("delta")[i]).alias(f"d{i}") for i in range(filters)])
    return sums.select(F.posexplode(F.array(*[f"d{i}" for i in range(filters)])).alias("m", "g")).withColumn("m", F.col("m").cast("long"))
