"""Connected components of an edge table by alternating star rounds; nothing is gathered in one place."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from simreuse.session import cut, drop_folder, work_folder


def _stars(edges: DataFrame, small: bool) -> DataFrame:
    """Every node ties its larger (or its smaller) neighbours to the least node that it sees."""
    if small:
        out = edges.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v"))
    else:
        out = edges.select(F.col("a").alias("u"), F.col("b").alias("v")).unionAll(edges.select(F.col("b").alias("u"), F.col("a").alias("v")))
    least = out.groupBy("u").agg(F.min("v").alias("m")).select(F.col("u").alias("n"), F.least("u", "m").alias("m"))
    tied = out.join(least, F.col("u") == F.col("n"))
    if small:
        return tied.select(F.col("v").alias("a"), F.col("m").alias("b")).unionAll(least.select(F.col("n").alias("a"), F.col("m").alias("b"))).where("a <> b").distinct()
    return tied.where("v > u").select(F.col("v").alias("a"), F.col("m").alias("b")).where("a <> b").distinct()


def components(edges: DataFrame, rounds: int = 60) -> DataFrame:
    """(a, b) longs -> (node, component): the least node of each node that has an edge to another.

    Nodes without edges, or with edges to themselves only, are not listed. Repeated and mirrored edges do no harm.
    """
    spark = edges.sparkSession
    now, seen = cut(edges.where("a <> b").select(F.least("a", "b").alias("b"), F.greatest("a", "b").alias("a")).distinct(), "edges"), None
    for _ in range(rounds):
        path = work_folder(spark, "stars")
        _stars(_stars(now, False), True).write.parquet(path)
        now = spark.read.schema(now.select("a", "b").schema).parquet(path)
        mark = now.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()
        if seen and tuple(mark) == seen[0]:
            break
        if seen:
            drop_folder(spark, seen[1])
        seen = (tuple(mark), path)
    else:
        raise RuntimeError("the components did not settle")
    return now.select(F.col("a").alias("node"), F.col("b").alias("component")).unionAll(now.select(F.col("b").alias("node"), F.col("b").alias("component"))).distinct()
