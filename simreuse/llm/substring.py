"""Substring dedup with a log-structured fingerprint index.

The index is a list of immutable runs: tables bucketed and sorted by the mark of a place (see ``repeats``), one row per
mark, with the number of places and the least and greatest digest. A new batch is pre-aggregated to such a run and
merge-joined, bucket by bucket, with the runs of all earlier batches, which are not exchanged again: marks of the
batch that stand at two places or more by then are its hits. When there are too many runs they are merge-joined into
one (compaction).

Hits only say where to look. Places of equal digest, and, where one mark has several digests, windows of equal hash,
become claims: this place of this document repeats that place of that one. Neighbouring claims on one document are
put together and verified: both sides give their words, which are joined for equality, and only equal ones are covered.

Defined results: null and blank texts have no words; texts shorter than a window lose nothing; rows without an id or
with one that other rows have are documents of their own, so repeated rows lose what their windows cover; an empty
table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import uuid
from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import zstandard
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from simreuse.llm import hashing
from simreuse.llm.repeats import WORD_WINDOWS, Windows, covered, packed, place_rows, spans_of, unpacked, window_digests
from simreuse.llm.rows import Rows, numbered
from simreuse.session import bucketed, cut, discard, drop_folder, ship, work_folder

RUN = ("n", "lo", "hi")
ZONE = 128


class FingerprintIndex:
    """Runs of places by mark. ``add`` takes a batch of place rows and gives its hits."""

    def __init__(self, spark: SparkSession, buckets: int | None = None, most_runs: int = 2):
        self.spark, self.most_runs = spark, most_runs
        self.buckets = buckets or int(spark.conf.get("spark.sql.shuffle.partitions"))
        self.runs: list[tuple[str, str]] = []  # table and folder
        self.compactions = 0

    def _write(self, rows: DataFrame) -> tuple[str, str]:
        name = f"fingerprint_run_{uuid.uuid4().hex[:12]}"
        folder = work_folder(self.spark, name)
        rows.write.bucketBy(self.buckets, "mark").sortBy("mark").format("parquet").option("path", folder).saveAsTable(name)
        return name, folder

    def history(self) -> DataFrame | None:
        """All runs merge-joined by mark: counts add up, digests keep their bounds."""
        return reduce(_merged, [self.spark.table(t) for t, _ in self.runs]) if self.runs else None

    def add(self, places: DataFrame) -> DataFrame:
        """Take a batch into the index; mark, lo, hi of its marks that stand at two places or more by now."""
        least = places.groupBy("mark").agg(F.count("*").alias("n"), F.min("digest").alias("lo"), F.max("digest").alias("hi"))
        run = self._write(least.repartition(self.buckets, "mark"))
        old, new = self.history(), self.spark.table(run[0])
        met = new if old is None else _merged(new, old, "left_outer")
        hits = cut(met.where("n > 1").select("mark", "lo", "hi"), "hits")
        self.runs.append(run)
        if len(self.runs) > self.most_runs:
            self.compact()
        return hits

    def compact(self) -> None:
        old, self.compactions = self.runs, self.compactions + 1
        self.runs = [self._write(self.history())]
        self._delete(old)

    def _delete(self, runs: list[tuple[str, str]]) -> None:
        for table, folder in runs:
            self.spark.sql(f"DROP TABLE IF EXISTS {table}")
            drop_folder(self.spark, folder)

    def drop(self) -> None:
        self._delete(self.runs)
        self.runs = []


def _merged(a: DataFrame, b: DataFrame, how: str = "full_outer") -> DataFrame:
    b = b.select(F.col("mark").alias("mark2"), *[F.col(c).alias(f"{c}2") for c in RUN])
    zero = F.lit(0).cast("long")
    return a.join(b.hint("merge"), F.col("mark") == F.col("mark2"), how).select(
        F.coalesce("mark", "mark2").alias("mark"), (F.coalesce("n", zero) + F.coalesce("n2", zero)).alias("n"), F.least("lo", "lo2").alias("lo"), F.greatest("hi", "hi2").alias("hi")
    )


def repeated_marks(hits: list[DataFrame]) -> DataFrame:
    """mark, mixed: the hits of all batches; mixed where digests differ."""
    every = reduce(DataFrame.unionAll, hits)
    return every.groupBy("mark").agg((F.min("lo") != F.max("hi")).alias("mixed"))


def _words(raw: list[bytes]) -> tuple[np.ndarray, pa.Array]:
    return hashing.words(pa.array(raw, pa.binary()).cast(pa.string()))


def _said(flat: pa.Array, a: np.ndarray, b: np.ndarray, most: int = 1 << 18) -> Iterator[tuple[slice, pa.Array]]:
    """The words a .. b - 1 of every range, joined by spaces and compressed, some ranges at a time.

    Equal words give equal bytes.
    """
    z, sizes, lo = zstandard.ZstdCompressor(level=1), b - a, 0
    total = np.cumsum(sizes)
    while lo < len(a):
        hi = max(lo + 1, int(np.searchsorted(total, (total[lo - 1] if lo else 0) + most, "right")))
        first = np.concatenate([[0], np.cumsum(sizes[lo:hi])])
        at = np.repeat(a[lo:hi] - first[:-1], sizes[lo:hi]) + np.arange(first[-1])
        spoken = pc.binary_join(pa.ListArray.from_arrays(pa.array(first, pa.int32()), flat.take(pa.array(at))), " ")
        yield slice(lo, hi), pa.array([z.compress(x) for x in spoken.cast(pa.binary()).to_pylist()], pa.binary())
        lo = hi


def _stretches(claims: DataFrame, texts: DataFrame, width: int) -> DataFrame:
    """other, at, n, doc_id, start, said: neighbouring claims put together, with the words of the claiming side.

    A stretch begins and ends within ``ZONE`` windows of the claimed text, which bounds how many different ones there are.
    """
    lists = claims.groupBy("doc_id").agg(F.collect_list(F.struct("span", "other", "at")).alias("claims")).withColumnRenamed("doc_id", "_id")

    def run(batches):
        for b, raw in unpacked(batches):
            col = b.column(b.schema.get_field_index("claims"))
            row = np.repeat(np.arange(b.num_rows), col.value_lengths().to_numpy(zero_copy_only=False))
            span, other, at = (x.to_numpy(zero_copy_only=False) for x in col.flatten().flatten())
            lo, n = span >> 32, span & 0xFFFFFFFF
            by = np.lexsort((lo, at - lo, other, row))
            row, lo, n, other, at = (x[by] for x in (row, lo, n, other, at))
            goes_on = (row[1:] == row[:-1]) & (other[1:] == other[:-1]) & (at[1:] - lo[1:] == at[:-1] - lo[:-1]) & (lo[1:] <= lo[:-1] + n[:-1]) & (at[1:] // ZONE == at[:-1] // ZONE)
            begins = np.flatnonzero(np.concatenate([[True], ~goes_on]))
            stop = np.append(begins[1:], len(row)) - 1
            length = lo[stop] + n[stop] - lo[begins]
            ends, flat = _words(raw)
            a = ends[row[begins]] + lo[begins]
            columns = [other[begins], at[begins], length, b.column(0).to_numpy()[row[begins]], lo[begins]]
            for part, said in _said(flat, a, a + length + width - 1):
                yield pa.RecordBatch.from_arrays([*[pa.array(c[part]) for c in columns], said], ["other", "at", "n", "doc_id", "start", "said"])

    joined = texts.join(lists, F.col("doc_id") == F.col("_id")).select("doc_id", "z", "claims")
    return joined.mapInArrow(run, "other long, at long, n long, doc_id long, start long, said binary")


def _verified(stretches: DataFrame, texts: DataFrame, width: int) -> DataFrame:
    """doc_id, span of both sides of every stretch whose words are equal on both."""
    ranges = stretches.select("other", "at", "n").distinct().groupBy(F.col("other").alias("_id")).agg(F.collect_list(F.struct("at", "n")).alias("ranges"))

    def run(batches):
        for b, raw in unpacked(batches):
            col = b.column(b.schema.get_field_index("ranges"))
            row = np.repeat(np.arange(b.num_rows), col.value_lengths().to_numpy(zero_copy_only=False))
            at, n = (x.to_numpy(zero_copy_only=False) for x in col.flatten().flatten())
            ends, flat = _words(raw)
            a = ends[row] + at
            stop = a + n + width - 1
            real = np.flatnonzero(stop <= ends[row + 1])  # a false claim may lead beyond its text
            columns = [b.column(0).to_numpy()[row[real]], at[real], n[real]]
            for part, said in _said(flat, a[real], stop[real]):
                yield pa.RecordBatch.from_arrays([*[pa.array(c[part]) for c in columns], said], ["o2", "at2", "n2", "said2"])

    claimed = texts.join(ranges, F.col("doc_id") == F.col("_id")).select("doc_id", "z", "ranges")
    told = cut(claimed.mapInArrow(run, "o2 long, at2 long, n2 long, said2 binary"), "told")
    met = stretches.join(told, (F.col("other") == F.col("o2")) & (F.col("at") == F.col("at2")) & (F.col("n") == F.col("n2")) & (F.col("said") == F.col("said2")))
    side = lambda doc, start: F.struct(F.col(doc).alias("doc_id"), (F.col(start) * (1 << 32) + F.col("n")).alias("span"))
    return met.select(F.explode(F.array(side("doc_id", "start"), side("other", "at"))).alias("x")).select("x.doc_id", "x.span").distinct()


def repeat_table(docs: DataFrame, windows: Windows = WORD_WINDOWS, batches: int = 4, most_runs: int = 2) -> DataFrame:
    """doc_id, z, cover: every text with the spans of windows whose words start anywhere else too. Ids are unique and not null."""
    spark = docs.sparkSession
    ship(spark)
    texts = bucketed(packed(docs), "doc_id", "texts")
    part = F.pmod(F.xxhash64("doc_id"), F.lit(batches)).cast("int")
    places = cut(place_rows(docs, windows).withColumn("batch", part), "places", "batch")
    index = FingerprintIndex(spark, most_runs=most_runs)
    hits = [index.add(places.where(F.col("batch") == k)) for k in range(batches)]
    repeated = cut(repeated_marks(hits).withColumnRenamed("mark", "k"), "repeated")
    index.drop()
    flagged = cut(places.drop("batch").join(repeated, F.col("mark") == F.col("k")).drop("k"), "flagged")
    discard(places, *hits)

    place = F.struct("doc_id", "span")
    groups = cut(flagged.groupBy("mark", "digest").agg(F.min(place).alias("head")).select(F.col("mark").alias("k1"), F.col("digest").alias("k2"), "head"), "contents")
    roles = flagged.join(groups, (F.col("mark") == F.col("k1")) & (F.col("digest") == F.col("k2")))
    roles = roles.select("doc_id", "span", F.col("head.doc_id").alias("other"), F.shiftright("head.span", 32).alias("at"), (place == F.col("head")).alias("is_head"), "mixed")
    whole = roles.where("not is_head").select("doc_id", "span", "other", "at")
    # Where one mark has several contents, the windows of each are looked up one by one.
    probes = roles.where("is_head and mixed").groupBy("doc_id").agg(F.collect_list("span").alias("probe")).withColumnRenamed("doc_id", "_id")
    digests = cut(window_digests(texts.join(probes, F.col("doc_id") == F.col("_id")).drop("_id"), windows), "digests")
    twice = cut(digests.groupBy("h1", "h2").agg(F.count("*").alias("n"), F.min(F.struct("doc_id", "at")).alias("head")).where("n > 1").select(F.col("h1").alias("k1"), F.col("h2").alias("k2"), "head"), "twice")
    single = digests.join(twice, (F.col("h1") == F.col("k1")) & (F.col("h2") == F.col("k2"))).where(F.struct("doc_id", "at") != F.col("head"))
    single = single.select("doc_id", (F.col("at") * (1 << 32) + 1).alias("span"), F.col("head.doc_id").alias("other"), F.col("head.at").alias("at"))

    stretches = cut(_stretches(whole.unionAll(single), texts, windows.width), "stretches")
    spans = cut(_verified(stretches, texts, windows.width).groupBy("doc_id").agg(F.collect_list("span").alias("cover")).withColumnRenamed("doc_id", "_id"), "spans")
    discard(repeated, flagged, groups, digests, twice, stretches)
    empty = F.array().cast("array<long>")
    return texts.join(spans, F.col("doc_id") == F.col("_id"), "left").select("doc_id", "z", F.coalesce("cover", empty).alias("cover"))


def remove_repeats(docs: DataFrame, windows: Windows = WORD_WINDOWS, batches: int = 4, most_runs: int = 2) -> DataFrame:
    """doc_id, n_words, n_removed, kept: the words of every text that no repeated window covers, joined by spaces."""

    def run(batches):
        for b, raw in unpacked(batches):
            ends, flat = _words(raw)
            per, starts, counts = spans_of(b, "cover")
            n, gone, kept = [], [], []
            for i in range(b.num_rows):
                w = flat.slice(ends[i], ends[i + 1] - ends[i])
                off = covered(len(w), starts[per[i] : per[i + 1]], counts[per[i] : per[i + 1]], windows.width)
                n.append(len(w))
                gone.append(int(off.sum()))
                kept.append(" ".join((w.filter(pa.array(~off)) if gone[-1] else w).to_pylist()))
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(n, pa.int64()), pa.array(gone, pa.int64()), pa.array(kept, pa.string())], ["doc_id", "n_words", "n_removed", "kept"])

    rows: Rows = numbered(docs)
    return rows.named(repeat_table(rows.keyed("text"), windows, batches, most_runs).mapInArrow(run, "doc_id long, n_words long, n_removed long, kept string"))
