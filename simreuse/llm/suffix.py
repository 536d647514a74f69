"""Suffix-array dedup of bytes, with linear grouping construction (``suffixes``).

On a table, marks of content (see ``repeats``) only route: they name the places that may repeat and bring the bytes
under them together, in shards of whole marks. What goes into the suffix arrays are the distinct contents of every
repeated mark and, for a content that stands at several places, the bytes of its first and of its last place. Equal
windows are neighbours in a shard's array; of each run of neighbours the least (document, start) stays and all others
go. Places between the first and the last one of a content, which have its 64-bit mark and 64-bit digest too, follow
its last place.

Where all places of a mark have one content, neighbouring places of the same two documents form one longer string, so
that few bytes are sorted twice. Where contents differ, they are first shortened to the windows whose hash stands
twice in the shard, since others cannot repeat.

A mark with more than ``MOST_CUTS`` contents would not fit into a task. The first places of its contents are marked
anew by longer pieces (``GRAMS``) and go through the same steps; the longest piece is a whole window, which is one
content, so that at last no mark has too many.

Defined results: null and empty texts have no bytes; texts shorter than a window lose nothing; of equal windows the
one of the least id, then the least start, stays; rows without an id come first, rows that share an id are documents
of their own in the order of a hash of their texts, and equal rows are copies; an empty table gives an empty result;
other columns are ignored here and kept by ``without_repeats``.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import replace
from functools import reduce

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from simreuse.llm.hashing import Rolling, release
from simreuse.llm.repeats import BYTE_WINDOWS, Windows, byte_values, covered, packed, place_rows, places_within, spans_of, unpacked
from simreuse.llm.rows import Rows, numbered
from simreuse.llm.suffixes import suffix_array, suffix_arrays
from simreuse.session import bucketed, cut, discard, ship

__all__ = ["late_windows", "remove_repeats", "repeat_table", "suffix_array", "suffix_arrays", "without_repeats"]

SHARD = 3 << 19
MOST_CUTS = 1_000
#: Shares of a window that its marks are as long as, after those of ``Windows``.
GRAMS = (0.62, 1)
#: Places of one content that form a string together.
CHAIN = 16


def _offsets(sizes: np.ndarray) -> np.ndarray:
    return np.concatenate([[0], np.cumsum(sizes)]).astype(np.int64)


def _shortened(cuts: list[bytes], width: int, rolling: Rolling) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(cut, first, last) window of every run of windows whose hash stands twice or more in the cuts: all repeats lie there."""
    sizes = np.array([len(c) for c in cuts], np.int64)
    ends, values = byte_values(cuts)
    room = sizes - width + 1
    cut_of = np.repeat(np.arange(len(cuts)), room)
    at = np.arange(room.sum()) - np.repeat(np.cumsum(room) - room, room)
    lo = ends[cut_of] + at
    _, which, times = np.unique(rolling.spans(values, lo, lo + width), return_inverse=True, return_counts=True)
    twice = times[which] > 1
    first = np.flatnonzero(twice & ~np.concatenate([[False], twice[:-1] & (at[1:] > 0)]))
    last = np.flatnonzero(twice & ~np.concatenate([twice[1:] & (at[1:] > 0), [False]]))
    return cut_of[first], at[first], at[last]


def late_windows(cuts: list[bytes], shard: np.ndarray, doc: np.ndarray, start: np.ndarray, width: int, whole: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(doc, first, number) of runs of windows that also stand at a smaller (doc, start) of the same shard.

    ``whole`` marks cuts that need no shortening. Equal strings of a shard enter its array twice at most; the others
    are later copies of the second.
    """
    if not len(cuts):
        return doc[:0], start[:0], start[:0]
    whole = np.zeros(len(cuts), bool) if whole is None else whole
    some = np.flatnonzero(~whole)
    if len(some):
        of, a, b = _shortened([cuts[i] for i in some], width, Rolling())
        of = some[of]
        keep = np.flatnonzero(whole)
        parts = [cuts[i] for i in keep] + [cuts[k][x : y + width] for k, x, y in zip(of, a, b)]
        shard, doc, start = (np.concatenate([v[keep], v[of] + d]) for v, d in ((shard, 0), (doc, 0), (start, a)))
    else:
        parts = cuts
    order = np.lexsort((start, doc, shard))
    times: dict[tuple, int] = {}
    copies, entered = [], []
    for i in order.tolist():
        key = int(shard[i]), parts[i]
        n = times.get(key, 0)
        times[key] = n + 1
        (entered if n < 2 else copies).append(i)
    copies, entered = np.array(copies, np.int64), np.array(entered, np.int64)
    docs, number = np.unique(doc, return_inverse=True)
    place = (number << 32) + start  # ordered like (doc, start)
    late = _by_neighbours([parts[i] for i in entered], shard[entered], place[entered], width)
    if len(copies):
        room = np.array([len(parts[i]) - width + 1 for i in copies])
        late = np.concatenate([late, np.repeat(place[copies], room) + np.arange(room.sum()) - np.repeat(np.cumsum(room) - room, room)])
    late.sort()
    new = np.flatnonzero(np.append(True, late[1:] > late[:-1] + 1)) if len(late) else late
    last = late[np.append(new[1:], len(late)) - 1] if len(late) else late
    return docs[late[new] >> 32], late[new] & 0xFFFFFFFF, last - late[new] + 1


def _by_neighbours(cuts: list[bytes], shard: np.ndarray, place: np.ndarray, width: int) -> np.ndarray:
    """Places of windows that are not the least of their run of neighbours. ``cuts`` come shard by shard."""
    if not len(cuts):
        return place[:0]
    sizes = np.array([len(c) for c in cuts])
    text = np.frombuffer(b"\0".join(cuts) + b"\0", np.uint8)
    ends = np.cumsum(sizes + 1) - 1
    symbols = text.astype(np.int16) + 1
    symbols[ends] = 0
    last = np.flatnonzero(np.append(shard[1:] != shard[:-1], True))
    sa = suffix_arrays(symbols, np.append(0, ends[last] + 1))
    cut_of = np.repeat(np.arange(len(cuts)), sizes + 1)
    sa = sa[sa + width <= ends[cut_of[sa]]]
    c = cut_of[sa]
    same = np.concatenate([[False], shard[c[1:]] == shard[c[:-1]]])
    # All bytes of neighbouring windows are compared, eight at a time; a window's last eight may overlap others.
    size = min(width, 8)
    eights = np.lib.stride_tricks.sliding_window_view(np.append(text, np.zeros(8, np.uint8)), 8).view("<u8")[:, 0] if size == 8 else text
    for a in sorted({*range(0, width - size + 1, size), width - size}) if size == 8 else range(width):
        now = eights[sa + a]
        same[1:] &= now[1:] == now[:-1]
    at = (place - (ends - sizes))[c] + sa
    begins = np.flatnonzero(~same)
    least = np.minimum.reduceat(at, begins) if len(at) else at
    return at[at > np.repeat(least, np.diff(np.append(begins, len(at))))]


def _cut_rows(table: DataFrame, width: int) -> DataFrame:
    """mark, doc_id, start, whole, cut: the bytes under the entries of ``sorted``.

    Neighbouring places whose partners, the last or first places of the same contents, are neighbours too make one
    string of at most CHAIN places. Both partners see the same neighbours, so both cut the same strings.
    """

    def run(batches):
        for b, raw in unpacked(batches):
            col = b.column(b.schema.get_field_index("sorted"))
            row = np.repeat(np.arange(b.num_rows), col.value_lengths().to_numpy(zero_copy_only=False))
            if not len(row):
                continue
            marks, spans, alone, other, at = (pc.fill_null(x, -1 if i > 2 else x.type.to_pandas_dtype()(0)).to_numpy(zero_copy_only=False) for i, x in enumerate(col.flatten().flatten()))
            alone = alone.astype(bool)
            mine = b.column(0).to_numpy()[row]
            lo, n, of = spans >> 32, spans & 0xFFFFFFFF, at >> 32
            by = np.lexsort((lo, row))
            marks, alone, other, row, lo, n, of, mine = (x[by] for x in (marks, alone, other, row, lo, n, of, mine))
            first = (mine < other) | ((mine == other) & (lo < of))
            goes_on = np.concatenate([[False], (row[1:] == row[:-1]) & alone[1:] & alone[:-1] & (first[1:] == first[:-1]) & (lo[1:] == lo[:-1] + n[:-1]) & (other[1:] == other[:-1]) & (of[1:] == of[:-1] + n[:-1])])
            chain = np.maximum.accumulate(np.where(goes_on, 0, np.arange(len(row))))
            begins = np.flatnonzero(~goes_on | ((np.arange(len(row)) - chain) % CHAIN == 0))
            stop = np.append(begins[1:], len(row)) - 1
            a, z = lo[begins], lo[stop] + n[stop] + width - 1
            cuts = pa.array([raw[r][x:y] for r, x, y in zip(row[begins], a, z)], pa.binary())
            yield pa.RecordBatch.from_arrays([pa.array(marks[begins]), pa.array(mine[begins]), pa.array(a), pa.array(alone[begins]), cuts], ["mark", "doc_id", "start", "whole", "cut"])

    return table.where(F.size("sorted") > 0).select("doc_id", "z", "sorted").mapInArrow(run, "mark long, doc_id long, start long, whole boolean, cut binary")


def _shards(batches: Iterator[pa.RecordBatch], most: int) -> Iterator[pa.Table]:
    """Neighbouring rows in tables of whole marks and about ``most`` bytes."""
    held: list[pa.RecordBatch] = []
    size, mark = 0, None
    for batch in batches:
        if not batch.num_rows:
            continue
        marks = batch.column(0).to_numpy()
        total = _offsets(pc.binary_length(batch.column(4)).to_numpy(zero_copy_only=False))
        new = np.flatnonzero(np.concatenate([[marks[0] != mark], marks[1:] != marks[:-1]]))
        a = 0
        while True:
            # The first row of a mark with which the bytes held pass ``most``.
            full = new[(new >= a) & (size + total[new] - total[a] >= most)]
            z = int(full[0]) if len(full) else batch.num_rows
            held.append(batch.slice(a, z - a))
            size += int(total[z] - total[a])
            if not len(full):
                break
            if size:
                yield pa.Table.from_batches(held)
            held, size, a = [], 0, z
            new = new[new > z]
        mark = marks[-1]
    if held:
        yield pa.Table.from_batches(held)


def _sorted_repeats(cuts: DataFrame, width: int, shard: int) -> DataFrame:
    """doc_id, span: runs of windows that neighbours show to be late."""

    def run(batches):
        for t in _shards(batches, shard):
            marks = t.column(0).to_numpy()
            number = np.cumsum(np.concatenate([[0], marks[1:] != marks[:-1]]))
            d, at, n = late_windows(t.column(4).to_pylist(), number, t.column(1).to_numpy(), t.column(2).to_numpy(), width, t.column(3).to_numpy())
            yield pa.RecordBatch.from_arrays([pa.array(d, pa.int64()), pa.array((at << 32) + n, pa.int64())], ["doc_id", "span"])
            del t, marks, number, d, at, n
        release()

    return cuts.repartition("mark").sortWithinPartitions("mark").mapInArrow(run, "doc_id long, span long")


def _roles(places: DataFrame, most_cuts: int) -> DataFrame:
    """_id, cover, sorted, probe: by document, the places that follow others, that go into arrays, that are marked anew."""
    # Tables of marks and contents are written before they are joined, so that a join can split a hot key's rows.
    seen = cut(places.groupBy("mark").agg(F.count("*").alias("n")).where("n > 1").select(F.col("mark").alias("k")), "marks")
    flagged = cut(places.join(seen, F.col("mark") == F.col("k")).drop("k"), "flagged")
    place = F.struct("doc_id", "span")
    groups = cut(flagged.groupBy("mark", "digest").agg(F.min(place).alias("head"), F.max(place).alias("tail")), "contents")
    kinds = cut(groups.groupBy("mark").agg(F.count("*").alias("kinds")).where("kinds > 1").select(F.col("mark").alias("k"), "kinds"), "kinds")
    heads = cut(groups.join(kinds, F.col("mark") == F.col("k"), "left").select(F.col("mark").alias("k1"), F.col("digest").alias("k2"), "head", "tail", F.coalesce("kinds", F.lit(1)).alias("kinds")), "heads")
    first, last, hot = place == F.col("head"), place == F.col("tail"), F.col("kinds") > most_cuts
    partner = F.when(first, F.col("tail")).otherwise(F.col("head"))
    entry = F.struct("mark", "span", (F.col("kinds") == 1).alias("alone"), partner["doc_id"].alias("other"), partner["span"].alias("at"))
    roles = flagged.join(heads, (F.col("mark") == F.col("k1")) & (F.col("digest") == F.col("k2")))
    lists = roles.groupBy("doc_id").agg(F.collect_list(F.when(~first & (~last | hot), F.col("span"))).alias("cover"), F.collect_list(F.when((first | last) & ~hot, entry)).alias("sorted"), F.collect_list(F.when(first & hot, F.col("span"))).alias("probe"))
    lists = cut(lists.withColumnRenamed("doc_id", "_id"), "places")
    discard(seen, flagged, groups, kinds, heads)
    return lists


def repeat_table(docs: DataFrame, windows: Windows = BYTE_WINDOWS, shard: int = SHARD, most_cuts: int = MOST_CUTS) -> DataFrame:
    """doc_id, z, cover: every text with the spans of windows that also start earlier. Ids are unique and not null."""
    ship(docs.sparkSession)
    lists = _roles(place_rows(docs, windows), most_cuts)
    texts = bucketed(packed(docs), "doc_id", "texts")
    covered_, late = [], []
    for gram in (*GRAMS, None):
        opened = texts.join(lists, F.col("doc_id") == F.col("_id"))
        late.append(cut(_sorted_repeats(_cut_rows(opened, windows.width), windows.width, shard), "late"))
        covered_.append(lists.select("_id", "cover"))
        if gram is None or lists.where(F.size("probe") > 0).isEmpty():
            break
        finer = cut(places_within(opened.where(F.size("probe") > 0), replace(windows, gram=max(windows.gram, int(gram * windows.width)))), "finer")
        lists = _roles(finer, most_cuts)
        discard(finer)
    first, *rest = covered_
    more = reduce(DataFrame.unionAll, [*late, *[x.select(F.col("_id").alias("doc_id"), F.explode("cover").alias("span")) for x in rest]])
    more = more.groupBy("doc_id").agg(F.collect_list("span").alias("more")).withColumnRenamed("doc_id", "_more")
    empty = F.array().cast("array<long>")
    spans = first.join(more, F.col("_id") == F.col("_more"), "left").select("_id", F.concat("cover", F.coalesce("more", empty)).alias("cover"))
    return texts.join(spans, F.col("doc_id") == F.col("_id"), "left").select("doc_id", "z", F.coalesce("cover", empty).alias("cover"))


def _removed(rows: Rows, windows: Windows, shard: int, most_cuts: int) -> DataFrame:
    def run(batches):
        for b, raw in unpacked(batches):
            per, starts, counts = spans_of(b, "cover")
            n, gone, spans, kept = [], [], [], []
            for i, x in enumerate(raw):
                off = covered(len(x), starts[per[i] : per[i + 1]], counts[per[i] : per[i + 1]], windows.width)
                n.append(len(x))
                gone.append(int(off.sum()))
                spans.append(int((off & ~np.concatenate([[False], off[:-1]])).sum()) if gone[-1] else 0)
                kept.append(np.frombuffer(x, np.uint8)[~off].tobytes() if gone[-1] else x)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(n, pa.int64()), pa.array(gone, pa.int64()), pa.array(spans, pa.int64()), pa.array(kept, pa.binary())], ["doc_id", "n_bytes", "n_removed", "n_spans", "kept"])

    return repeat_table(rows.keyed("text"), windows, shard, most_cuts).mapInArrow(run, "doc_id long, n_bytes long, n_removed long, n_spans long, kept binary")


def remove_repeats(docs: DataFrame, windows: Windows = BYTE_WINDOWS, shard: int = SHARD, most_cuts: int = MOST_CUTS) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept: the bytes of every text that no later window covers."""
    rows = numbered(docs)
    return rows.named(_removed(rows, windows, shard, most_cuts))


def without_repeats(docs: DataFrame) -> DataFrame:
    """``docs`` with the repeated bytes cut out of the texts; what is left of a cut character goes too.

    A column n_chars is brought up to date. Untouched rows keep their text, null too. Every row of ``docs`` stays.
    """
    ship(docs.sparkSession)
    rows = numbered(docs)
    found = _removed(rows, BYTE_WINDOWS, SHARD, MOST_CUTS).where("n_removed > 0").select(F.col("doc_id").alias("_id"), "kept")

    def run(batches):
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([x.decode("utf-8", "ignore") for x in b.column(1).to_pylist()], pa.string())], ["_id", "_kept"])

    joined = rows.table.join(found.mapInArrow(run, "_id long, _kept string"), F.col("_row") == F.col("_id"), "left").withColumn("text", F.coalesce("_kept", "text"))
    if "n_chars" in docs.columns:
        joined = joined.withColumn("n_chars", F.when(F.col("_kept").isNotNull(), F.char_length("text").cast(docs.schema["n_chars"].dataType)).otherwise(F.col("n_chars")))
    return joined.select(*docs.columns)
