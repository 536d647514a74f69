"""Mixing sources to target weights by capped water-filling, with DataFrame functions only.

Per-source totals are one small row each. The fill level follows from one pass over sources in the order in which
they reach their cap. Whole repetitions go to every document; the fraction left is drawn in a seeded order that is
cut in hash ranges, so that no source, however large, is ordered in one task.

Defined results: null or empty text has size 0 and takes 0; the null source is a source of its own, ordered last;
repeated rows (equal id and text too) are told apart by nothing and so are drawn alike in one range; an empty table
gives an empty result; extra columns of the input are ignored by ``mix`` and kept by ``repeat_rows``.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from simreuse.llm.text import words

RANGES = 256


def targets(sizes: DataFrame, weights: Sequence[int] = (1, 2, 3), max_epochs: int = 3) -> DataFrame:
    """(source, source_size) -> source, source_size, target.

    A source is capped when the common level times its weight passes ``max_epochs`` times its size. Sources reach
    their caps in the order of cap / weight, so the level after k caps is (all - caps so far) / (weights left).
    """
    by_name = Window.orderBy(F.col("source").asc_nulls_last())
    at_cap = Window.orderBy("ratio", F.col("source").asc_nulls_last())
    before = at_cap.rowsBetween(Window.unboundedPreceding, -1)
    all_rows = Window.partitionBy()
    w = F.element_at(F.lit(list(weights)), (((F.row_number().over(by_name) - 1) % len(weights)) + 1).cast("int"))
    ranked = (
        sizes.withColumn("w", w.cast("double"))
        .withColumn("cap", (F.col("source_size") * max_epochs).cast("double"))
        .withColumn("ratio", F.col("cap") / F.col("w"))
        .withColumn("level", (F.sum(F.col("source_size").cast("double")).over(all_rows) - F.coalesce(F.sum("cap").over(before), F.lit(0.0))) / (F.sum("w").over(all_rows) - F.coalesce(F.sum("w").over(before), F.lit(0.0))))
    )
    fits = F.min(F.when(F.col("level") <= F.col("ratio"), F.struct("ratio", "level"))).over(all_rows)
    return ranked.withColumn("final", fits["level"]).select("source", "source_size", F.when(F.col("ratio") < F.col("final"), F.col("cap")).otherwise(F.least(F.col("final") * F.col("w"), F.col("cap"))).alias("target"))


def mix(docs: DataFrame, weights: Sequence[int] = (1, 2, 3), max_epochs: int = 3, seed: int = 17, size: Column | None = None, carried: Sequence[str] = ()) -> DataFrame:
    """doc_id, size, source_size, target, taken, repeats, source of every document, and the columns ``carried``.

    ``taken`` counts the words that the mix takes from the document, whole and fractional repetitions together;
    ``repeats`` is the same in whole documents, for mixes that cut none.
    """
    sized = docs.select("doc_id", F.col("source").cast("string").alias("source"), (F.size(words(F.col("text"))) if size is None else size).cast("long").alias("size"), F.xxhash64(F.lit(seed), F.col("doc_id")).alias("_order"), *carried)
    sized = sized.withColumn("_range", F.pmod(F.shiftrightunsigned("_order", 40), F.lit(RANGES)).cast("int"))
    # One row per source and range: the sums by range also give the source totals.
    per_range = sized.groupBy("source", "_range").agg(F.sum("size").alias("range_size"))
    totals = per_range.groupBy("source").agg(F.sum("range_size").alias("source_size"))
    plan = targets(totals, weights, max_epochs).withColumn("_whole", F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size"))).otherwise(F.lit(0)).cast("long"))
    plan = plan.withColumn("_need", F.col("target") - F.col("_whole") * F.col("source_size"))
    upto = Window.partitionBy("source").orderBy("_range").rowsBetween(Window.unboundedPreceding, -1)
    starts = per_range.withColumn("_before", F.coalesce(F.sum("range_size").over(upto), F.lit(0))).withColumnRenamed("source", "_s").join(plan.withColumnRenamed("source", "_s2"), F.col("_s").eqNullSafe(F.col("_s2"))).select(F.col("_s"), F.col("_range").alias("_r"), "_before", "range_size", "source_size", "target", "_whole", "_need")
    joined = sized.join(starts, F.col("source").eqNullSafe(F.col("_s")) & (F.col("_range") == F.col("_r")))
    inside = Window.partitionBy("source", "_range", "_cut").orderBy("_order", "doc_id", "size").rowsBetween(Window.unboundedPreceding, -1)
    cut = (F.col("_before") < F.col("_need")) & (F.col("_before") + F.col("range_size") > F.col("_need"))
    ran = joined.withColumn("_cut", cut).withColumn("_at", F.when(F.col("_cut"), F.col("_before") + F.coalesce(F.sum("size").over(inside), F.lit(0))))
    # In the range where the fraction ends, one document counts in part, so that a source meets its target to a word.
    rest = F.when(F.col("_cut"), F.least(F.greatest(F.floor(F.col("_need") - F.col("_at")), F.lit(0)), F.col("size"))).otherwise(F.when(F.col("_before") + F.col("range_size") <= F.col("_need"), F.col("size")).otherwise(F.lit(0))).cast("long")
    limit = F.lit(max_epochs).cast("long")
    taken = F.least(F.col("_whole") * F.col("size") + rest, limit * F.col("size"))
    repeats = F.least(limit, F.col("_whole") + F.when((F.col("size") > 0) & (2 * rest >= F.col("size")), 1).otherwise(0))
    return ran.select("doc_id", "size", "source_size", "target", taken.alias("taken"), repeats.cast("long").alias("repeats"), "source", *carried)


def repeat_rows(docs: DataFrame, **options) -> DataFrame:
    """The mix itself: every row of ``docs`` as often as the mix takes it, with its own columns.

    A row is found again by its id, source and a hash of its text, any of which may be null; equal rows are all taken
    as often as the most taken one of them.
    """
    marked = docs.withColumn("_mark", F.xxhash64("text"))
    plan = mix(marked, carried=["_mark"], **options).where("repeats > 0").groupBy(F.col("doc_id").alias("_id"), F.col("source").alias("_source"), F.col("_mark").alias("_m")).agg(F.max("repeats").alias("_n"))
    kept = marked.join(plan, F.col("doc_id").eqNullSafe(F.col("_id")) & F.col("source").cast("string").eqNullSafe(F.col("_source")) & (F.col("_mark") == F.col("_m")))
    return kept.withColumn("_copy", F.explode(F.sequence(F.lit(1).cast("long"), F.col("_n")))).select(*docs.columns)
