"""One number for each row of a table, in the order of the rows' ids."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from simreuse.session import cut


@dataclass(frozen=True)
class Rows:
    """A table with a unique number for each row in column ``_row``.

    Where ids are unique and none is null, the number is the id itself. Else rows are numbered in the order of their
    ids, null first, and of their texts; rows that share an id are documents of their own, and equal rows are copies.
    """

    table: DataFrame
    plain: bool
    key: str = "doc_id"

    def keyed(self, *columns: str) -> DataFrame:
        """``key`` (the row's number) and the given columns."""
        return self.table.select(F.col("_row").alias(self.key), *columns)

    def named(self, out: DataFrame, *also: str) -> DataFrame:
        """``out`` with ids instead of row numbers, in ``key`` and in the columns ``also``."""
        if self.plain:
            return out
        columns = out.columns
        for c in (self.key, *also):
            ids = self.table.select(F.col("_row").alias("_n"), F.col(self.key).cast("long").alias("_id"))
            out = out.join(ids, F.col(c) == F.col("_n")).drop(c, "_n").withColumnRenamed("_id", c)
        return out.select(*columns)


def numbered(docs: DataFrame, key: str = "doc_id", content: str = "text") -> Rows:
    """Rows of ``docs`` with numbers. Ids are counted first; only tables with repeated or null ids are written anew."""
    most = docs.select(F.col(key).cast("long").alias("_k")).groupBy("_k").agg(F.count("*").alias("_n")).agg(F.max(F.when(F.col("_k").isNull(), 2).otherwise(F.col("_n")))).first()[0]
    if (most or 0) <= 1:
        return Rows(docs.withColumn("_row", F.col(key).cast("long")), True, key)
    n = int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    order = [F.col(key).cast("long").asc_nulls_first(), F.xxhash64(content), F.rand(1)]
    # Numbers follow partitions, which are ranges; they are written once, so that later reads agree.
    dealt = docs.repartitionByRange(n, *order).sortWithinPartitions(*order[:2])
    return Rows(cut(dealt.withColumn("_row", F.monotonically_increasing_id()), "numbered"), False, key)
