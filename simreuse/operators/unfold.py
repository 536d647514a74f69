"""Patches of inputs as rows, blocks of rows, and patches added back to inputs."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from simreuse.config import ConvSpec, ReuseConfig


def unfold(inputs: DataFrame, spec: ConvSpec) -> DataFrame:
    """input_id, batch_id, cells -> one row per patch with row_id. A map of the input row, without an exchange."""
    index = F.array(*[F.lit(p) for p in map(_literal, spec.index())])
    patches = F.transform(index, lambda p: F.transform(p, lambda i: F.get("cells", i)))
    return inputs.select("input_id", "batch_id", F.posexplode(patches).alias("row_id", "cells")).withColumn("row_id", F.col("row_id").cast("long"))


def unfold_arrow(inputs: DataFrame, spec: ConvSpec, most: int = 256) -> DataFrame:
    """The same rows by numpy, ``most`` inputs at a time: faster where patches overlap much. Cells must not be null."""
    import numpy as np
    import pyarrow as pa

    from simreuse.operators.reuse import arrow_lists, matrix
    from simreuse.session import ship

    ship(inputs.sparkSession)
    index = np.array([list(p) for p in spec.index()], np.int64)
    names, n = ["input_id", "batch_id", "row_id", "cells"], len(index)

    def run(batches):
        for batch in batches:
            for a in range(0, batch.num_rows, most):
                b = batch.slice(a, most)
                of = pa.array(np.repeat(np.arange(b.num_rows), n))
                rows = matrix(b.column(2))[:, index].reshape(-1, index.shape[1])
                yield pa.RecordBatch.from_arrays([b.column(0).take(of), b.column(1).take(of), pa.array(np.tile(np.arange(n), b.num_rows)), arrow_lists(rows)], names)

    kinds = dict(inputs.dtypes)
    return inputs.select("input_id", "batch_id", "cells").mapInArrow(run, f"input_id {kinds['input_id']}, batch_id {kinds['batch_id']}, row_id long, cells {kinds['cells']}")


def _literal(p: list[int]):
    import numpy as np

    return np.array(p, np.int32)


def as_rows(inputs: DataFrame) -> DataFrame:
    """Inputs that are rows already (a kernel as large as the input)."""
    return inputs.select("input_id", "batch_id", F.lit(0).cast("long").alias("row_id"), "cells")


def check(inputs: DataFrame, spec: ConvSpec) -> DataFrame:
    """Inputs of the wrong size or with null cells raise when they are read."""
    ok = (F.size("cells") == spec.cells) & ~F.exists("cells", lambda x: x.isNull())
    return inputs.withColumn("cells", F.when(ok, F.col("cells")).otherwise(F.raise_error(F.lit(f"an input needs {spec.cells} cells, none of them null"))))


def blocks(rows: DataFrame, cfg: ReuseConfig, row_len: int) -> DataFrame:
    """One row for each block of each row; for audits only, since it multiplies the rows."""
    parts = F.array(*[F.slice("cells", a + 1, b - a) for a, b in cfg.blocks(row_len)])
    return rows.select("batch_id", "input_id", "row_id", F.posexplode(parts).alias("block_id", "vec"))


def fold_back(dx: DataFrame, spec: ConvSpec, column: str = "cells") -> DataFrame:
    """Rows of patches -> input_id and the sums of overlapping elements. Partial sums come before the exchange."""
    index = F.array(*[F.lit(_literal(p)) for p in spec.index()])
    at = F.element_at(index, (F.col("row_id") + 1).cast("int"))
    flat = dx.select("input_id", F.explode(F.arrays_zip(at.alias("cell"), F.col(column).alias("v"))).alias("x")).select("input_id", F.col("x.cell").alias("cell"), F.col("x.v").alias("v"))
    sums = flat.groupBy("input_id", "cell").agg(F.sum("v").alias("v"))
    filled = F.map_from_entries(F.collect_list(F.struct("cell", "v")))
    return sums.groupBy("input_id").agg(filled.alias("m")).select("input_id", F.transform(F.sequence(F.lit(0), F.lit(spec.cells - 1)), lambda i: F.coalesce(F.element_at("m", i), F.lit(0))).alias(column))
