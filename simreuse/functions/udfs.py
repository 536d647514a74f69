"""Functions for SQL users: signature, vec_mean, unfold_cells and angular_distance."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from simreuse.functions.numbers import planes
from simreuse.session import ship


def register(spark: SparkSession, n_planes: int = 8, seed: str = "planes") -> None:
    ship(spark)

    @F.pandas_udf("bigint")
    def signature(v: pd.Series) -> pd.Series:
        if not len(v):
            return pd.Series([], dtype="int64")
        x = np.stack(v.to_numpy()).astype(np.int64)
        bits = planes(seed, n_planes, x.shape[1]) @ x.T > 0
        return pd.Series((bits * (1 << np.arange(n_planes))[:, None]).sum(0))

    @F.pandas_udf("array<double>")
    def vec_mean(v: pd.Series) -> list[float]:
        return np.mean(np.stack(v.to_numpy()).astype(float), axis=0).tolist()

    @F.udtf(returnType="row_id bigint, window array<bigint>")
    class UnfoldCells:
        def eval(self, cells, width: int):
            for i in range(len(cells) - width + 1):
                yield i, cells[i : i + width]

    spark.udf.register("signature", signature)
    spark.udf.register("vec_mean", vec_mean)
    spark.udtf.register("unfold_cells", UnfoldCells)
    spark.sql("""CREATE OR REPLACE TEMPORARY FUNCTION angular_distance(a ARRAY<DOUBLE>, b ARRAY<DOUBLE>) RETURNS DOUBLE RETURN
        sqrt(greatest(0D, 2 - 2 * aggregate(zip_with(a, b, (x, y) -> x * y), 0D, (s, v) -> s + v) / sqrt(aggregate(a, 0D, (s, v) -> s + v * v) * aggregate(b, 0D, (s, v) -> s + v * v))))""")
