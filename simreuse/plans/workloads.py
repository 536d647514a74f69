"""Experiment workloads as queries on the given tables, each with its SQL twin where SQL can say the same."""

from __future__ import annotations

from functools import partial

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from simreuse.config import ConvSpec, ReuseConfig, default_config
from simreuse.functions import cost
from simreuse.functions.numbers import CENTRE, planes, weights
from simreuse.operators import cluster_reuse, dense, measures, reuse, unfold
from simreuse.plans import oracles as sql
from simreuse.plans import layers, planner, policy
from simreuse.session import ship
from simreuse.sources import inputs

FILTERS, EVENT_FILTERS, LAYER_FILTERS = 64, 16, 256
ROW = ReuseConfig(64, 8)
BLOCKS = ReuseConfig(16, 6)
EVENT_CFG = ReuseConfig(8, 8, scope="across", representative="first")
GRIDS = {
    "embeddings": ([64, 16], [4, 8]),
    "image": ([9, 3], [6, 10]),
    "text": ([40, 10, 5], [6, 10, 15]),
    "events": ([8, 4], [6, 8]),
    "lineitem": ([4, 2], [4, 8]),
}


def bell_column(key):
    h = F.md5(key)
    return sum((F.conv(F.substring(h, i, 4), 16, 10).cast("long") for i in range(1, 33, 4)), F.lit(0)) - CENTRE


def with_deltas(rows: DataFrame, filters: int = FILTERS) -> DataFrame:
    """Integer output deltas of a row, from its key."""
    each = lambda m: F.shiftright(bell_column(F.concat_ws(":", F.lit("d"), "input_id", "row_id", m)), 8)
    return rows.withColumn("delta", F.transform(F.sequence(F.lit(0), F.lit(filters - 1)), each))


def source(name: str, spark: SparkSession, sf_dir: str) -> tuple[DataFrame, int]:
    """Rows of a carrier, and their length."""
    if name == "embeddings":
        return unfold.as_rows(inputs.embeddings(spark, sf_dir)), 64
    if name == "image":
        return unfold.unfold(inputs.embeddings(spark, sf_dir), inputs.IMAGE), inputs.IMAGE.row_len
    if name == "text":
        return unfold.unfold_arrow(inputs.text(spark, sf_dir), inputs.TEXT), inputs.TEXT.row_len
    if name == "events":
        return unfold.as_rows(inputs.event_windows(spark, sf_dir)), 8
    if name == "lineitem":
        return unfold.as_rows(inputs.lineitem(spark, sf_dir)), 4
    raise KeyError(name)


CELLS = {
    "embeddings": sql.rows(sql.EMBEDDINGS),
    "image": sql.patches(sql.EMBEDDINGS, inputs.IMAGE),
    "text": sql.patches(sql.text(), inputs.TEXT),
    "events": sql.rows(sql.EVENTS),
    "lineitem": sql.rows(sql.LINEITEM),
}
Q: dict = {}
S: dict = {}


def add(name, query, oracle=None):
    Q[name] = query
    if oracle:
        S[name] = oracle


# Remaining ratio over grids of block length and planes -------------------------------------------------------------
def _rc_grid(name, spark, sf_dir):
    rows, n = source(name, spark, sf_dir)
    out = None
    for length in GRIDS[name][0]:
        # One pass hashes with the most planes: the low bits are the ids of fewer planes.
        signed = reuse.sign(rows, ReuseConfig(length, max(GRIDS[name][1]), scope="across"), n)
        masks = F.array(*[F.struct(F.lit(h).cast("long").alias("n_planes"), F.lit((1 << h) - 1).cast("long").alias("mask")) for h in GRIDS[name][1]])
        each = signed.select(F.posexplode("sigs").alias("block_id", "sig")).groupBy("block_id", "sig").agg(F.count("*").alias("n")).select("block_id", "sig", "n", F.explode(masks).alias("x"))
        ids = each.groupBy("block_id", "x.n_planes", F.col("sig").bitwiseAND(F.col("x.mask")).alias("id")).agg(F.sum("n").alias("n"))
        part = ids.groupBy("n_planes").agg(F.sum("n").alias("n_vectors"), F.count("*").alias("n_clusters")).select(F.lit(length).cast("long").alias("sub_len"), "n_planes", "n_vectors", "n_clusters", (F.col("n_clusters") / F.col("n_vectors")).alias("r_c"))
        out = part if out is None else out.unionAll(part)
    return out


def _rc_grid_sql(name):
    lengths, planes = GRIDS[name]
    parts = []
    for length in lengths:
        for h in planes:
            parts.append(f"SELECT * FROM ({sql.signed(CELLS[name], ReuseConfig(length, h, scope='across'))} SELECT {length}::BIGINT AS sub_len, {h}::BIGINT AS n_planes, count(*) AS n_vectors, count(DISTINCT (block_id, sig)) AS n_clusters, count(DISTINCT (block_id, sig)) / count(*) AS r_c FROM sigs)")
    return " UNION ALL ".join(parts)


def text_ids(texts: DataFrame, lengths, n_planes: int, seed: str = "planes") -> DataFrame:
    """sub_len, key, block_id, sig, n: ids of the patches of whole texts (key, text).

    A patch is fixed by five characters, so each task hashes every different patch of a key once, for all lengths in
    one pass, and exchanges counts.
    """
    ship(texts.sparkSession)
    row_len, kind = inputs.TEXT.row_len, dict(texts.dtypes)["key"]
    cfgs = [(ReuseConfig(n, n_planes), planes(seed, n_planes, n)) for n in lengths]

    def run(batches):
        for batch in batches:
            for a in range(0, batch.num_rows, 128):
                b = batch.slice(a, 128)
                coded = b.column(0).dictionary_encode(null_encoding="encode")
                owner, packed = inputs.grams(b.column(1).to_pylist())
                both, n = np.unique(coded.indices.to_numpy(zero_copy_only=False).astype(np.int64)[owner] << 40 | packed, return_counts=True)
                cells, who = inputs.gram_cells(both & ((1 << 40) - 1)), both >> 40
                for cfg, family in cfgs:
                    for block, sig in enumerate(reuse.signatures_of(cells, cfg, family).T):
                        ids, inverse = np.unique(who << 32 | sig, return_inverse=True)
                        sums = np.bincount(inverse, n).astype(np.int64)
                        keys = coded.dictionary.take(pa.array(ids >> 32))
                        yield pa.RecordBatch.from_arrays([pa.array(np.full(len(ids), cfg.sub_len)), keys, pa.array(np.full(len(ids), block)), pa.array(ids & 0xFFFFFFFF), pa.array(sums)], ["sub_len", "key", "block_id", "sig", "n"])

    assert all(row_len % n == 0 for n in lengths)
    # Texts are dealt anew, since one file may be one task.
    dealt = texts.select("key", "text").repartition(4 * texts.sparkSession.sparkContext.defaultParallelism)
    parts = dealt.mapInArrow(run, f"sub_len long, key {kind}, block_id long, sig long, n long")
    return parts.groupBy("sub_len", "key", "block_id", "sig").agg(F.sum("n").alias("n"))


def texts_of(spark, sf_dir, table="documents", key="doc_id", column="text") -> DataFrame:
    return inputs.table(spark, sf_dir, table).select(F.col(key).alias("key"), F.col(column).alias("text"))


def _rc_text(spark, sf_dir):
    lengths, hs = GRIDS["text"]
    masks = F.array(*[F.struct(F.lit(h).cast("long").alias("n_planes"), F.lit((1 << h) - 1).cast("long").alias("mask")) for h in hs])
    texts = texts_of(spark, sf_dir).withColumn("key", F.lit(0).cast("long"))
    each = text_ids(texts, lengths, max(hs)).select("sub_len", "block_id", "sig", "n", F.explode(masks).alias("x"))
    ids = each.groupBy("sub_len", "block_id", "x.n_planes", F.col("sig").bitwiseAND(F.col("x.mask")).alias("id")).agg(F.sum("n").alias("n"))
    return ids.groupBy("sub_len", "n_planes").agg(F.sum("n").alias("n_vectors"), F.count("*").alias("n_clusters")).withColumn("r_c", F.col("n_clusters") / F.col("n_vectors"))


def _rc_text_sql():
    lengths, hs = GRIDS["text"]
    masks = ", ".join(f"({h}, {(1 << h) - 1}::BIGINT)" for h in hs)
    parts = [f"SELECT * FROM ({sql.text_groups(ReuseConfig(n, max(hs)), '0')}, c AS (SELECT block_id, sig, sum(n) AS n FROM sigs JOIN g USING (s) GROUP BY ALL) SELECT {n}::BIGINT AS sub_len, h::BIGINT AS n_planes, sum(n)::BIGINT AS n_vectors, count(DISTINCT (block_id, sig & mask)) AS n_clusters, count(DISTINCT (block_id, sig & mask)) / sum(n) AS r_c FROM c, (VALUES {masks}) m(h, mask) GROUP BY h)" for n in lengths]
    return " UNION ALL ".join(parts)


for _n in GRIDS:
    add(f"rc_grid_{_n}", *((_rc_text, _rc_text_sql()) if _n == "text" else (partial(_rc_grid, _n), _rc_grid_sql(_n))))


# Unfolding ---------------------------------------------------------------------------------------------------------
def _flat(rows: DataFrame) -> DataFrame:
    return rows.select("input_id", "row_id", F.posexplode("cells").alias("k", "v")).withColumn("k", F.col("k").cast("long"))


def _flat_sql(cells):
    return f"{cells} SELECT input_id, row_id, k, v FROM cells"


add("unfold_image_embed", lambda s, d: _flat(source("image", s, d)[0]), _flat_sql(CELLS["image"]))
add("unfold_volume_stride2", lambda s, d: _flat(unfold.unfold(inputs.embeddings(s, d), inputs.VOLUME_STRIDE2)), _flat_sql(sql.patches(sql.EMBEDDINGS, inputs.VOLUME_STRIDE2)))
_LAST = ConvSpec(4, 4, 4, 3, 3, 1, layout="channel_last")
add("unfold_channel_last", lambda s, d: _flat(unfold.unfold(inputs.embeddings(s, d), _LAST)), _flat_sql(sql.patches(sql.EMBEDDINGS, _LAST)))
add("unfold_text", lambda s, d: source("text", s, d)[0].select("input_id", "row_id", F.aggregate("cells", F.lit(0).cast("long"), lambda a, x: a * 31 % 1000003 + x).alias("mark")).groupBy("input_id").agg(F.count("*").alias("n_rows"), F.countDistinct("mark").alias("n_distinct")).select("input_id", "n_rows"), f"{CELLS['text']} SELECT input_id, count(DISTINCT row_id) AS n_rows FROM cells GROUP BY 1")
add("unfold_event_windows", lambda s, d: _flat(source("events", s, d)[0]), _flat_sql(CELLS["events"]))
add("blocks_of_rows", lambda s, d: unfold.blocks(source("embeddings", s, d)[0], BLOCKS, 64).select("input_id", F.col("block_id").cast("long").alias("block_id"), F.aggregate("vec", F.lit(0).cast("long"), lambda a, x: a + x).alias("total")), f"{CELLS['embeddings']} SELECT input_id, k // 16 AS block_id, sum(v)::BIGINT AS total FROM cells GROUP BY ALL")
add("fold_back_counts", lambda s, d: unfold.fold_back(source("image", s, d)[0], inputs.IMAGE).select("input_id", F.posexplode("cells").alias("i", "v")).select("input_id", F.col("i").cast("long").alias("i"), "v"), f"{CELLS['image']} SELECT input_id, i, sum(c.v)::BIGINT AS v FROM cells c JOIN places p ON p.row_id = c.row_id AND p.k = c.k GROUP BY ALL")


# Detection ---------------------------------------------------------------------------------------------------------
def _sigs(name, cfg, spark, sf_dir):
    rows, n = source(name, spark, sf_dir)
    return reuse.sign(rows, cfg, n).select("input_id", "row_id", "scope_key", F.posexplode("sigs").alias("block_id", "sig")).withColumn("block_id", F.col("block_id").cast("long"))


for _n, _src, _cfg in (("sig_embeddings_row", "embeddings", ROW), ("sig_embeddings_blocks", "embeddings", BLOCKS), ("sig_events", "events", EVENT_CFG)):
    add(_n, partial(_sigs, _src, _cfg), f"{sql.signed(CELLS[_src], _cfg)} SELECT input_id, row_id, scope_key, block_id, sig FROM sigs")
add("sig_lineitem", lambda s, d: _sigs("lineitem", ReuseConfig(4, 6, scope="across"), s, d).groupBy("sig").agg(F.count("*").alias("n")), f"{sql.signed(CELLS['lineitem'], ReuseConfig(4, 6, scope='across'))} SELECT sig, count(*) AS n FROM sigs GROUP BY 1")
_TEXT_CFG = ReuseConfig(20, 10)
add("sig_text", lambda s, d: text_ids(texts_of(s, d).withColumn("key", F.lit(0).cast("long")), [20], 10).select("block_id", "sig", "n"), f"{sql.text_groups(_TEXT_CFG, '0')} SELECT block_id, sig, sum(n)::BIGINT AS n FROM sigs JOIN g USING (s) GROUP BY ALL")
add("planes_fixed_point", lambda s, d: _planes(s, d, ROW), f"WITH {sql.EMBEDDINGS}, t AS (SELECT i, sum(v)::BIGINT AS v FROM inputs GROUP BY 1), p AS (SELECT h, i, {sql.bell_sql(f"'{ROW.seed}:' || h || ':' || i")}::BIGINT AS g FROM range(0, {ROW.n_planes}) a(h), t) SELECT h, i, g, (g * v)::BIGINT AS total FROM p JOIN t USING (i)")
add("sig_scale_invariant", lambda s, d: _scaled(s, d), f"{sql.signed(CELLS['embeddings'], ROW)} SELECT count(*) AS n_rows, 0::BIGINT AS n_changed FROM sigs")


def _planes(spark, sf_dir, cfg):
    """The fixed-point planes of a configuration, cell by cell, and what each adds to the dot products of all embeddings."""
    sums = inputs.embeddings(spark, sf_dir).select(F.posexplode("cells").alias("i", "v")).groupBy(F.col("i").cast("long").alias("i")).agg(F.sum("v").alias("v"))
    each = sums.select("i", "v", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(cfg.n_planes - 1).cast("long"))).alias("h"))
    return each.withColumn("g", bell_column(F.concat_ws(":", F.lit(cfg.seed), "h", "i"))).select("h", "i", "g", (F.col("g") * F.col("v")).alias("total"))


def _scaled(spark, sf_dir):
    """Ids of rows and of the same rows times three: none may differ."""
    rows, n = source("embeddings", spark, sf_dir)
    one = reuse.sign(rows, ROW, n).select("input_id", F.col("sigs").alias("x"))
    two = reuse.sign(rows.withColumn("cells", F.transform("cells", lambda v: v * 3)), ROW, n).select("input_id", F.col("sigs").alias("y"))
    return one.join(two, "input_id").agg(F.count("*").alias("n_rows"), F.coalesce(F.sum((F.col("x") != F.col("y")).cast("long")), F.lit(0)).alias("n_changed"))


def _signed(spark, sf_dir, cfg=BLOCKS, name="embeddings", deltas=False):
    rows, n = source(name, spark, sf_dir)
    return reuse.sign(with_deltas(rows) if deltas else rows, cfg, n), n


add("cluster_sizes", lambda s, d: measures.group_counts(_signed(s, d)[0]).select("scope_key", F.col("block_id").cast("long").alias("block_id"), "sig", "n"), f"{sql.signed(CELLS['embeddings'], BLOCKS)} SELECT scope_key, block_id, sig, count(*) AS n FROM sigs GROUP BY ALL")


def _topk(spark, sf_dir):
    from pyspark.sql import Window

    w = Window.partitionBy("block_id").orderBy(F.desc("n"), "scope_key", "sig")
    sizes = measures.group_counts(_signed(spark, sf_dir)[0])
    return sizes.withColumn("r", F.row_number().over(w)).where("r <= 3").select(F.col("block_id").cast("long").alias("block_id"), F.col("r").cast("long").alias("r"), "scope_key", "sig", "n")


add("largest_clusters_topk", _topk, f"{sql.signed(CELLS['embeddings'], BLOCKS)} SELECT * FROM (SELECT block_id, row_number() OVER (PARTITION BY block_id ORDER BY n DESC, scope_key, sig) AS r, scope_key, sig, n FROM (SELECT scope_key, block_id, sig, count(*) AS n FROM sigs GROUP BY ALL)) WHERE r <= 3")


def _reps(cfg, spark, sf_dir):
    signed, n = _signed(spark, sf_dir, cfg)
    g = reuse.centroids(signed, cfg, n)
    return g.select("scope_key", "block_id", "sig", "n", F.posexplode("rep").alias("i", "r")).select("scope_key", F.col("block_id").cast("long").alias("block_id"), "sig", "n", (F.col("block_id") * cfg.sub_len + F.col("i")).cast("long").alias("k"), "r")


_FIRST = BLOCKS.with_(representative="first")
for _n, _cfg in (("centroid_floor", BLOCKS), ("leader_per_cluster", _FIRST)):
    add(_n, partial(_reps, _cfg), f"{sql.grouped(CELLS['embeddings'], _cfg)} SELECT scope_key, block_id, sig, n, k, r FROM reps")
add("centroid_sums", lambda s, d: reuse.group_sums(_signed(s, d)[0], BLOCKS, 64).select("scope_key", "block_id", "sig", F.posexplode("total").alias("i", "total")).select("scope_key", "sig", (F.col("block_id") * 16 + F.col("i")).cast("long").alias("k"), "total"), f"{sql.grouped(CELLS['embeddings'], BLOCKS)} SELECT scope_key, sig, k, total::BIGINT AS total FROM sums")


def _tight(spark, sf_dir):
    signed, n = _signed(spark, sf_dir, ReuseConfig(16, 4, scope="across"))
    cfg = ReuseConfig(16, 4, scope="across")
    return measures.cluster_tightness(signed, reuse.centroids(signed, cfg, n), cfg, n).select(F.col("block_id").cast("long").alias("block_id"), "members", F.round("mean_distance", 6).alias("mean_distance"), F.round("max_distance", 6).alias("max_distance"))


_AC = ReuseConfig(16, 4, scope="across")
add("cluster_tightness", _tight, f"""{sql.grouped(CELLS['embeddings'], _AC)}, pairs AS (SELECT s.input_id, s.block_id, sum(c.v::DOUBLE * r.r) / sqrt(sum(c.v::DOUBLE * c.v) * sum(r.r::DOUBLE * r.r)) AS cosine
FROM sigs s JOIN cells c ON c.input_id = s.input_id AND c.k // 16 = s.block_id JOIN reps r ON r.block_id = s.block_id AND r.sig = s.sig AND r.k = c.k GROUP BY ALL)
SELECT block_id, count(*) AS members, round(avg(sqrt(greatest(0, 2 - 2 * cosine))), 6) AS mean_distance, round(max(sqrt(greatest(0, 2 - 2 * cosine))), 6) AS max_distance FROM pairs GROUP BY 1""")


def _near_ids(spark, sf_dir):
    """Pairs of ids of one block that differ in one bit: each id looks up its neighbours by flipping bits."""
    ids = measures.group_counts(_signed(spark, sf_dir)[0]).select("block_id", "sig").distinct()
    flips = F.explode(F.array(*[F.lit(1 << h).cast("long") for h in range(BLOCKS.n_planes)]))
    near = ids.select("block_id", F.col("sig").alias("a"), flips.alias("bit")).withColumn("b", F.col("a").bitwiseXOR(F.col("bit"))).where("a < b")
    return near.join(ids.withColumnRenamed("sig", "b"), ["block_id", "b"], "left_semi").select(F.col("block_id").cast("long").alias("block_id"), "a", "b")


add("near_id_pairs", _near_ids, f"{sql.signed(CELLS['embeddings'], BLOCKS)}, ids AS (SELECT DISTINCT block_id, sig FROM sigs) SELECT x.block_id, x.sig AS a, y.sig AS b FROM ids x JOIN ids y ON x.block_id = y.block_id AND x.sig < y.sig AND bit_count(xor(x.sig, y.sig)) = 1")


# Scopes ------------------------------------------------------------------------------------------------------------
def _rc(name, cfg, spark, sf_dir):
    return measures.remaining_ratio(_signed(spark, sf_dir, cfg, name)[0])


def _rc_sql(name, cfg):
    return f"{sql.signed(CELLS[name], cfg)} SELECT block_id, count(*) AS n_rows, count(DISTINCT (scope_key, sig)) AS n_clusters, count(DISTINCT (scope_key, sig)) / count(*) AS r_c FROM sigs GROUP BY 1"


for _scope in ("input", "batch", "across"):
    _cfg = ReuseConfig(9, 8, scope=_scope)
    add(f"rc_scope_{_scope}", partial(_rc, "image", _cfg), _rc_sql("image", _cfg))
add("remaining_ratio_blocks", partial(_rc, "embeddings", BLOCKS), _rc_sql("embeddings", BLOCKS))
add("approx_rc", lambda s, d: measures.approx_remaining_ratio(_signed(s, d)[0]))


def _rc_long(name, key, column, spark, sf_dir):
    ids = text_ids(texts_of(spark, sf_dir, name, key, column), [20], 8)
    return ids.groupBy(F.col("key").alias("input_id")).agg(F.sum("n").alias("n_vectors"), F.count("*").alias("n_clusters"))


for _n, _t, _k, _c in (("rc_per_document", "documents", "doc_id", "text"), ("rc_per_page", "pages", "page_id", "html"), ("rc_per_conversation", "conversations", "conv_id", "text")):
    add(_n, partial(_rc_long, _t, _k, _c), f"{sql.text_groups(ReuseConfig(20, 8), _k, _t, _c)} SELECT key AS input_id, sum(n)::BIGINT AS n_vectors, count(DISTINCT (block_id, sig)) AS n_clusters FROM g JOIN sigs USING (s) GROUP BY 1")


# Forward and backward ----------------------------------------------------------------------------------------------
def _outs(df: DataFrame) -> DataFrame:
    return df.select("input_id", "row_id", F.posexplode("out").alias("m", "y")).withColumn("m", F.col("m").cast("long"))


def _forward(cfg, spark, sf_dir, lookup="auto"):
    rows, n = source("embeddings", spark, sf_dir)
    return _outs(reuse.forward(rows, weights(n, FILTERS), cfg.with_(lookup=lookup))[0])


def _forward_sql(cfg):
    return f"{sql.grouped(CELLS['embeddings'], cfg)}, {sql.weights(64, FILTERS)} SELECT s.input_id, s.row_id, w.m, sum(r.r * w.g)::BIGINT AS y FROM sigs s JOIN reps r ON r.scope_key = s.scope_key AND r.block_id = s.block_id AND r.sig = s.sig JOIN w ON w.k = r.k GROUP BY ALL"


_DENSE = f"{CELLS['embeddings']}, {sql.weights(64, FILTERS)} SELECT input_id, row_id, m, sum(v * g)::BIGINT AS y FROM cells JOIN w USING (k) GROUP BY ALL"
add("forward_dense", lambda s, d: _outs(dense.forward(source("embeddings", s, d)[0], weights(64, FILTERS))), _DENSE)
add("forward_reuse_row", partial(_forward, ROW), _forward_sql(ROW))
add("forward_reuse_blocks", partial(_forward, BLOCKS), _forward_sql(BLOCKS))
add("forward_reuse_shuffle", partial(_forward, BLOCKS, lookup="shuffle"), _forward_sql(BLOCKS))
add("forward_first_member", partial(_forward, _FIRST), _forward_sql(_FIRST))


def _recon(spark, sf_dir):
    signed, n = _signed(spark, sf_dir)
    return reuse.reconstructed(signed, reuse.centroids(signed, BLOCKS, n), BLOCKS, n).select("input_id", F.posexplode("out").alias("k", "r")).withColumn("k", F.col("k").cast("long"))


add("reconstructed_input", _recon, f"{sql.grouped(CELLS['embeddings'], BLOCKS)} SELECT s.input_id, r.k, r.r FROM sigs s JOIN reps r ON r.scope_key = s.scope_key AND r.block_id = s.block_id AND r.sig = s.sig")


def _error(spark, sf_dir):
    rows, n = source("embeddings", spark, sf_dir)
    w = weights(n, FILTERS)
    return measures.relative_error(dense.forward(rows, w), reuse.forward(rows, w, BLOCKS)[0]).select(F.round("relative_error", 9).alias("relative_error"))


add("forward_error", _error, f"WITH a AS ({_DENSE}), b AS ({_forward_sql(BLOCKS)}) SELECT round(sqrt(sum((a.y - b.y)::DOUBLE ** 2) / sum(a.y::DOUBLE ** 2)), 9) AS relative_error FROM a JOIN b USING (input_id, row_id, m)")
_D = f"{CELLS['embeddings']}, {sql.deltas(FILTERS)}"
add("weight_grad_dense", lambda s, d: dense.weight_grad(with_deltas(source("embeddings", s, d)[0])), f"{_D} SELECT k, m, sum(v * d)::BIGINT AS g FROM cells JOIN deltas USING (input_id, row_id) GROUP BY ALL")
add("input_delta_dense", lambda s, d: _outs(dense.input_delta(with_deltas(source("embeddings", s, d)[0]), weights(64, FILTERS))), f"{_D}, {sql.weights(64, FILTERS)} SELECT input_id, row_id, w.k AS m, sum(d * g)::BIGINT AS y FROM deltas JOIN w USING (m) GROUP BY ALL")
add("bias_grad", lambda s, d: dense.bias_grad(with_deltas(source("embeddings", s, d)[0]), FILTERS), f"{_D} SELECT m, sum(d)::BIGINT AS g FROM deltas GROUP BY 1")


def _grouped_deltas(spark, sf_dir):
    signed, n = _signed(spark, sf_dir, deltas=True)
    return reuse.group_deltas(signed, BLOCKS, n, FILTERS).select("scope_key", F.col("block_id").cast("long").alias("block_id"), "sig", "n", F.posexplode("total").alias("m", "total")).withColumn("m", F.col("m").cast("long"))


def _gd(cfg):
    return f"{sql.grouped(CELLS['embeddings'], cfg)}, {sql.deltas(FILTERS)}, {sql.weights(64, FILTERS)}, gd AS (SELECT scope_key, block_id, sig, m, count(*) AS n, sum(d) AS total FROM sigs JOIN deltas USING (input_id, row_id) GROUP BY ALL)"


add("grouped_deltas", _grouped_deltas, f"{_gd(BLOCKS)} SELECT scope_key, block_id, sig, n, m, total::BIGINT AS total FROM gd")


def _grad(cfg, spark, sf_dir):
    signed, n = _signed(spark, sf_dir, cfg, deltas=True)
    return reuse.weight_grad(reuse.centroids(signed, cfg, n), reuse.group_deltas(signed, cfg, n, FILTERS), cfg, n)


for _n, _cfg in (("weight_grad_reuse_row", ROW), ("weight_grad_reuse_blocks", BLOCKS)):
    add(_n, partial(_grad, _cfg), f"{_gd(_cfg)} SELECT r.k, g.m, sum(r.r * g.total)::BIGINT AS g FROM reps r JOIN gd g ON g.scope_key = r.scope_key AND g.block_id = r.block_id AND g.sig = r.sig GROUP BY ALL")


def _rehash(spark, sf_dir):
    signed, n = _signed(spark, sf_dir, BLOCKS, deltas=True)
    return reuse.rehashed_weight_grad(signed, BLOCKS, n, FILTERS)


_RE = f"""{_D}, p AS (SELECT h, i, {sql.bell_sql(f"'{BLOCKS.seed}:' || h || ':' || i")} AS g FROM range(0, {BLOCKS.n_planes}) a(h), range(0, {FILTERS}) b(i)),
dd AS (SELECT input_id, batch_id, h, sum(d * g) AS x FROM deltas JOIN p ON m = i GROUP BY ALL),
ids AS (SELECT input_id, batch_id, sum(CASE WHEN x > 0 THEN 1::BIGINT << h ELSE 0 END) AS sig FROM dd GROUP BY ALL),
reps AS (SELECT i.batch_id, sig, k, floor(sum(v)::DOUBLE / count(*))::BIGINT AS r FROM ids i JOIN cells USING (input_id) GROUP BY ALL),
gd AS (SELECT i.batch_id, sig, m, sum(d) AS total FROM ids i JOIN deltas USING (input_id) GROUP BY ALL)
SELECT k, m, sum(r * total)::BIGINT AS g FROM reps JOIN gd USING (batch_id, sig) GROUP BY ALL"""
add("weight_grad_rehashed", _rehash, _RE)


def _delta(cfg, spark, sf_dir):
    signed, n = _signed(spark, sf_dir, cfg, deltas=True)
    return _outs(reuse.input_delta(signed, reuse.group_deltas(signed, cfg, n, FILTERS), weights(n, FILTERS), cfg))


add("forward_bias", lambda s, d: _outs(reuse.forward(source("embeddings", s, d)[0], weights(64, FILTERS), BLOCKS, bias=1000 * np.arange(FILTERS))[0]), f"SELECT input_id, row_id, m, y + 1000 * m AS y FROM ({_forward_sql(BLOCKS)})")


for _n, _cfg in (("input_delta_reuse_row", ROW), ("input_delta_reuse_blocks", BLOCKS)):
    add(_n, partial(_delta, _cfg), f"{_gd(_cfg)} SELECT s.input_id, s.row_id, w.k AS m, sum(floor(g.total::DOUBLE / g.n)::BIGINT * w.g)::BIGINT AS y FROM sigs s JOIN gd g ON g.scope_key = s.scope_key AND g.block_id = s.block_id AND g.sig = s.sig JOIN w ON w.m = g.m AND w.k // {_cfg.sub_len} = s.block_id GROUP BY ALL")


# Groups across batches ---------------------------------------------------------------------------------------------
def _event_signed(spark, sf_dir):
    rows, n = source("events", spark, sf_dir)
    return reuse.sign(rows, EVENT_CFG, n)


_EV = sql.signed(CELLS["events"], EVENT_CFG)
_SEEN = f"{_EV}, per AS (SELECT batch_id, sig, count(*) AS n FROM sigs GROUP BY ALL), seen AS (SELECT *, min(batch_id) OVER (PARTITION BY sig) AS first_batch FROM per)"
add("reuse_rate_by_batch", lambda s, d: cluster_reuse.reuse_rate(_event_signed(s, d)).select("batch_id", "n_ids", "n_known", "rate"), f"{_SEEN} SELECT batch_id, count(*) AS n_ids, count(*) FILTER (first_batch < batch_id) AS n_known, count(*) FILTER (first_batch < batch_id) / count(*) AS rate FROM seen GROUP BY 1")
add("row_hit_rate", lambda s, d: cluster_reuse.reuse_rate(_event_signed(s, d)).select("batch_id", "n_rows", "n_hit", "hit_rate"), f"{_SEEN} SELECT batch_id, sum(n)::BIGINT AS n_rows, coalesce(sum(n) FILTER (first_batch < batch_id), 0)::BIGINT AS n_hit, coalesce(sum(n) FILTER (first_batch < batch_id), 0) / sum(n) AS hit_rate FROM seen GROUP BY 1")
add("known_ids_by_batch", lambda s, d: cluster_reuse.first_seen(_event_signed(s, d)).where("first_batch = batch_id").groupBy("batch_id").agg(F.count("*").alias("n_new")), f"{_SEEN} SELECT batch_id, count(*) AS n_new FROM seen WHERE first_batch = batch_id GROUP BY 1")


def _new_ids(spark, sf_dir):
    per = cluster_reuse.ids(_event_signed(spark, sf_dir))
    late, early = per.where("batch_id >= 10").select("sig"), per.where("batch_id < 10").select("sig")
    return late.join(early, "sig", "left_anti").distinct()


add("new_ids_anti", _new_ids, f"{_EV} SELECT DISTINCT sig FROM sigs WHERE batch_id >= 10 AND sig NOT IN (SELECT sig FROM sigs WHERE batch_id < 10)")


def _cr_closed(spark, sf_dir):
    rows, n = source("events", spark, sf_dir)
    return _outs(cluster_reuse.closed_form(rows, weights(n, EVENT_FILTERS), EVENT_CFG))


def _cr_fold(spark, sf_dir, batches: int = 5):
    rows, n = source("events", spark, sf_dir)
    # Five batches of four twentieths each: each is one fold of the store.
    outs, _, _ = cluster_reuse.fold(rows.withColumn("batch_id", F.floor(F.col("batch_id") / 4).cast("long")), weights(n, EVENT_FILTERS), EVENT_CFG, list(range(batches)))
    out = outs[0]
    for o in outs[1:]:
        out = out.unionByName(o)
    return _outs(out)


def _cr_sql(batch):
    first = f"{_EV}, leaders AS (SELECT sig, min(({batch}, input_id)) AS at FROM sigs GROUP BY 1), {sql.weights(8, EVENT_FILTERS)}"
    return f"{first} SELECT s.input_id, s.row_id, w.m, sum(c.v * w.g)::BIGINT AS y FROM sigs s JOIN leaders l ON l.sig = s.sig JOIN cells c ON c.input_id = l.at[2] JOIN w ON w.k = c.k GROUP BY ALL"


add("cr_outputs_closed_form", _cr_closed, _cr_sql("batch_id"))
add("cr_outputs_fold", _cr_fold, _cr_sql("batch_id // 4"))


_CR_BLOCKS = ReuseConfig(4, 6, scope="across", representative="first")
_CR_MEANS = ReuseConfig(8, 8, scope="across")


def _cr_with(cfg, spark, sf_dir):
    rows, n = source("events", spark, sf_dir)
    return _outs(cluster_reuse.closed_form(rows, weights(n, EVENT_FILTERS), cfg))


add("cr_blocks_outputs", partial(_cr_with, _CR_BLOCKS), f"{sql.signed(CELLS['events'], _CR_BLOCKS)}, leaders AS (SELECT block_id, sig, min((batch_id, input_id)) AS at FROM sigs GROUP BY ALL), {sql.weights(8, EVENT_FILTERS)} SELECT s.input_id, s.row_id, w.m, sum(c.v * w.g)::BIGINT AS y FROM sigs s JOIN leaders l ON l.sig = s.sig AND l.block_id = s.block_id JOIN cells c ON c.input_id = l.at[2] AND c.k // 4 = s.block_id JOIN w ON w.k = c.k GROUP BY ALL")
add("cr_centroid_outputs", partial(_cr_with, _CR_MEANS), f"{_EV}, first AS (SELECT sig, min(batch_id) AS b FROM sigs GROUP BY 1), reps AS (SELECT s.sig, c.k, floor(sum(c.v)::DOUBLE / count(*))::BIGINT AS r FROM sigs s JOIN first f ON f.sig = s.sig AND f.b = s.batch_id JOIN cells c ON c.input_id = s.input_id GROUP BY ALL), {sql.weights(8, EVENT_FILTERS)} SELECT s.input_id, s.row_id, w.m, sum(r.r * w.g)::BIGINT AS y FROM sigs s JOIN reps r ON r.sig = s.sig JOIN w ON w.k = r.k GROUP BY ALL")


def _cr_grad(spark, sf_dir):
    rows, n = source("events", spark, sf_dir)
    return cluster_reuse.stored_weight_grad(reuse.sign(with_deltas(rows, EVENT_FILTERS), EVENT_CFG, n), EVENT_CFG, n, EVENT_FILTERS)


add("cr_weight_grad", _cr_grad, f"{_EV}, {sql.deltas(EVENT_FILTERS)}, leaders AS (SELECT sig, min((batch_id, input_id)) AS at FROM sigs GROUP BY 1), gd AS (SELECT sig, m, sum(d) AS total FROM sigs JOIN deltas USING (input_id, row_id) GROUP BY ALL) SELECT c.k, g.m, sum(c.v * g.total)::BIGINT AS g FROM gd g JOIN leaders l ON l.sig = g.sig JOIN cells c ON c.input_id = l.at[2] GROUP BY ALL")


# Costs and policies ------------------------------------------------------------------------------------------------
def _cost_grid(spark, sf_dir):
    rows, n = source("embeddings", spark, sf_dir)
    out = None
    for length, h in ((64, 4), (16, 4), (16, 6)):
        cfg = ReuseConfig(length, h)
        part = measures.op_counts(reuse.sign(rows, cfg, n), cfg, n, FILTERS).withColumns({"sub_len": F.lit(length).cast("long"), "n_planes": F.lit(h).cast("long")})
        out = part if out is None else out.unionAll(part)
    return out.select("sub_len", "n_planes", "n_rows", "n_clusters", "hash_ops", "group_ops", "add_ops", "dense_ops", F.round("saving", 9).alias("saving"))


def _cost_sql():
    parts = []
    for length, h in ((64, 4), (16, 4), (16, 6)):
        parts.append(f"SELECT *, round(1 - (hash_ops + group_ops + add_ops) / dense_ops, 9) AS saving FROM (SELECT {length}::BIGINT AS sub_len, {h}::BIGINT AS n_planes, max(n)::BIGINT AS n_rows, sum(c)::BIGINT AS n_clusters, (max(n) * 64 * {h})::BIGINT AS hash_ops, (sum(c) * {length * FILTERS})::BIGINT AS group_ops, (sum(n) * {FILTERS})::BIGINT AS add_ops, (max(n) * {64 * FILTERS})::BIGINT AS dense_ops FROM ({sql.signed(CELLS['embeddings'], ReuseConfig(length, h))} SELECT block_id, count(*) AS n, count(DISTINCT (scope_key, sig)) AS c FROM sigs GROUP BY 1))")
    return " UNION ALL ".join(parts)


add("op_counts", _cost_grid, _cost_sql())
add("zero_share", lambda s, d: measures.zero_share(source("text", s, d)[0]), f"{CELLS['text']} SELECT count(*) AS n_cells, count(*) FILTER (v = 0) AS n_zero FROM cells")


def _values(spark, rows, schema):
    return spark.createDataFrame(rows, schema)


def _each(rows: DataFrame, body, schema: str) -> DataFrame:
    """The rows that ``body`` gives for every row, made by tasks."""
    ship(rows.sparkSession)
    names = [c.split()[0] for c in schema.split(", ")]

    def run(frames):
        for f in frames:
            out = [x for r in f.itertuples(index=False) for x in body(*r)]
            if out:
                yield pd.DataFrame(out, columns=names)

    return rows.mapInPandas(run, schema)


def _ratios(spark, sf_dir) -> DataFrame:
    """sub_len, n_planes, r_c as measured on the embeddings, whose rows have 64 cells."""
    return _rc_grid("embeddings", spark, sf_dir).select("sub_len", "n_planes", "r_c")


_RATIOS_SQL = f"FROM ({_rc_grid_sql('embeddings')})"


add("cost_forward_grid", lambda s, d: _each(_ratios(s, d), lambda L, H, r: [(L, H, r, round(cost.forward(H, 64, r, L), 9))], "sub_len long, n_planes long, r_c double, c double"), f"SELECT sub_len, n_planes, r_c, round(n_planes / 64::DOUBLE + r_c + 1 / sub_len::DOUBLE, 9) AS c {_RATIOS_SQL}")


def _cost_cr(spark, sf_dir):
    """Cost by batches of events: each has its own remaining ratio and its own share of ids known before."""
    e = cluster_reuse.reuse_rate(_event_signed(spark, sf_dir)).select("batch_id", (F.col("n_ids") / F.col("n_rows")).alias("r_c"), "rate")
    one = lambda b, r, rate: [(b, r, rate, round(cost.forward(EVENT_CFG.n_planes, EVENT_FILTERS, r, EVENT_CFG.sub_len, rate), 9))]
    return _each(e, one, "batch_id long, r_c double, rate double, c double")


add("cost_cr_grid", _cost_cr, f"{_SEEN}, b AS (SELECT batch_id, count(*) / sum(n) AS r_c, count(*) FILTER (first_batch < batch_id) / count(*) AS rate FROM seen GROUP BY 1) SELECT batch_id, r_c, rate, round({EVENT_CFG.n_planes} / {EVENT_FILTERS}::DOUBLE + (1 - rate) * r_c + 1 / {EVENT_CFG.sub_len}::DOUBLE, 9) AS c FROM b")


add("cost_backward_grid", lambda s, d: _each(_ratios(s, d), lambda L, H, r: [(L, H, r, round(cost.weight_grad(r, 64, L), 9), round(cost.weight_grad(r, 64, L, "printed"), 9), round(cost.input_delta(r, L), 9))], "sub_len long, n_planes long, r_c double, summed double, printed double, delta double"), f"SELECT sub_len, n_planes, r_c, round((1 - r_c) / sub_len + r_c, 9) AS summed, round((1 - r_c) / 64 + r_c, 9) AS printed, round(r_c + (1 - r_c) / sub_len, 9) AS delta {_RATIOS_SQL}")


def _spec(k, c):
    return ConvSpec(32, 32, c, k, k)


#: Layers from a table: every order is a network and its lines are the layers, first the line of number 1. The number
#: gives the kernel's width, the quantity the channels.
_SHAPES_SQL = "WITH shapes AS (SELECT (1 + 2 * (l_linenumber % 3))::INT AS k_w, floor(l_quantity)::INT AS in_c, l_linenumber = 1 AS is_first, count(*) AS n FROM lineitem WHERE l_linenumber > 0 AND l_quantity >= 1 GROUP BY ALL)"


def _shapes(spark, sf_dir) -> DataFrame:
    lines = inputs.table(spark, sf_dir, "lineitem", ["l_linenumber", "l_quantity"]).where("l_linenumber > 0 AND l_quantity >= 1")
    return lines.groupBy((1 + 2 * (F.col("l_linenumber") % 3)).cast("int").alias("k_w"), F.floor("l_quantity").cast("int").alias("in_c"), (F.col("l_linenumber") == 1).alias("is_first")).agg(F.count("*").alias("n"))


add("length_ranges", lambda s, d: _each(_shapes(s, d), lambda k, c, f, n: [(k, c, f, n, *policy.length_range(_spec(k, c), f))], "k_w int, in_c int, is_first boolean, n long, low int, high int"), f"{_SHAPES_SQL} SELECT k_w, in_c, is_first, n, low, greatest(low, ceil(sqrt(in_c))::INT * k_w) AS high FROM (SELECT *, CASE WHEN NOT is_first AND k_w * k_w < 10 THEN k_w * k_w ELSE k_w END AS low FROM shapes)")


_TEXT_ROWS = "60 * greatest(1, ceil(coalesce(length(text), 0) / 64.0))::BIGINT"


def _text_rows(spark, sf_dir, *more: str) -> DataFrame:
    """n: the rows of every whole text."""
    n = 60 * F.greatest(F.lit(1), F.ceil(F.coalesce(F.char_length("text"), F.lit(0)) / 64)).cast("long")
    return inputs.table(spark, sf_dir, "documents", ["text", *more]).select(n.alias("n"), *more)


add("plane_ranges", lambda s, d: _each(_text_rows(s, d).groupBy("n").agg(F.count("*").alias("texts")), lambda n, k: [(n, k, *policy.plane_range(n))], "n long, texts long, low int, high int"), f"SELECT n, texts, greatest(1, min(h) FILTER (2 ** h > 0.01 * n))::INT AS low, greatest(1, max(h) FILTER (2 ** h < n))::INT AS high FROM (SELECT {_TEXT_ROWS} AS n, count(*) AS texts FROM documents GROUP BY 1), range(0, 40) r(h) GROUP BY n, texts")
_LS = [40, 20, 10, 5]


def _schedule(spark, sf_dir):
    """Candidates for the texts of every source: the number of its rows gives the planes."""
    rows = _text_rows(spark, sf_dir, "source").groupBy("source").agg(F.sum("n").alias("n"))
    return _each(rows, lambda name, n: [(name, i, *x) for i, x in enumerate(policy.candidates(_LS, policy.plane_grid(n), 64))], "source string, step int, sub_len int, n_planes int")


# The cheaper step first: every step of the planes costs 1/64, the steps of the length 1/40, 1/20 and 1/10, so sorting all steps by cost gives the order.
add("candidate_schedule", _schedule, f"""WITH t AS (SELECT source, sum({_TEXT_ROWS})::BIGINT AS n FROM documents GROUP BY 1),
r AS (SELECT source, greatest(1, min(h) FILTER (2 ** h > 0.01 * n))::INT AS low, greatest(1, min(h) FILTER (2 ** h > 0.01 * n), max(h) FILTER (2 ** h < n))::INT AS high FROM t, range(0, 64) x(h) GROUP BY source, n),
steps AS (SELECT source, low, 1.0 / b - 1.0 / a AS c, 0 AS kind, a FROM r, (VALUES (40, 20), (20, 10), (10, 5)) t(a, b) UNION ALL SELECT source, low, 1.0 / 64, 1, h FROM r, range(0, 64) x(h) WHERE h >= low AND h < high),
ordered AS (SELECT source, low, row_number() OVER (PARTITION BY source ORDER BY c, kind, CASE WHEN kind = 0 THEN -a ELSE a END) AS step, kind FROM steps UNION ALL SELECT source, low, 0, 2 FROM r)
SELECT source, step::INT AS step, (40 >> (sum(CASE WHEN kind = 0 THEN 1 ELSE 0 END) OVER (PARTITION BY source ORDER BY step))::INT)::INT AS sub_len, (low + sum(CASE WHEN kind = 1 THEN 1 ELSE 0 END) OVER (PARTITION BY source ORDER BY step))::INT AS n_planes FROM ordered""")
add("shuffled_batches", lambda s, d: inputs.shuffled_batches(inputs.table(s, d, "documents", ["doc_id"]), "doc_id", 64), "SELECT doc_id, position, position // 64 AS batch_id FROM (SELECT doc_id, row_number() OVER (ORDER BY md5('order:' || doc_id), doc_id) - 1 AS position FROM documents)")


# A layer over whole texts ----------------------------------------------------------------------------------------------
_LAYER = ReuseConfig(40, 10, scope="across")
_TEXT_SQL = f"""{sql.text_groups(_LAYER)}, w AS (SELECT m, list(g ORDER BY k)::DOUBLE[] AS wl FROM (SELECT k, m, {sql.bell_sql("'w:' || k || ':' || m")} >> 8 AS g FROM range(0, 40) a(k), range(0, {LAYER_FILTERS}) b(m)) GROUP BY m)"""
add("layer_dense_text", lambda s, d: layers.exact(texts_of(s, d), weights(40, LAYER_FILTERS)), f"{_TEXT_SQL}, y AS (SELECT s, sum(greatest(list_dot_product(c, wl), 0))::BIGINT AS y FROM v, w GROUP BY 1) SELECT key, sum(n)::BIGINT AS n_rows, sum(n * y)::BIGINT AS total FROM g JOIN y USING (s) GROUP BY 1")
add("layer_reuse_text", lambda s, d: layers.reusing(texts_of(s, d), weights(40, LAYER_FILTERS), _LAYER), f"{_TEXT_SQL}, all_n AS (SELECT s, sum(n) AS n FROM g GROUP BY 1), reps AS (SELECT sig, list(r ORDER BY x)::DOUBLE[] AS c FROM (SELECT sig, x, floor(sum(n * c[x + 1]) / sum(n)) AS r FROM sigs JOIN v USING (s) JOIN all_n USING (s), range(0, 40) t(x) GROUP BY ALL) GROUP BY sig), y AS (SELECT sig, sum(greatest(list_dot_product(c, wl), 0))::BIGINT AS y FROM reps, w GROUP BY 1) SELECT key, sum(n)::BIGINT AS n_rows, sum(n * y)::BIGINT AS total FROM g JOIN sigs USING (s) JOIN y USING (sig) GROUP BY 1")


# Worked examples ---------------------------------------------------------------------------------------------------
def _toy(spark, rows):
    return _values(spark, [(0, 0, i, r) for i, r in enumerate(rows)], "batch_id long, input_id long, row_id long, cells array<long>")


#: Members of a group differ: they are positive multiples of one vector, which share their id. For every fixture the
#: block length, the rows, and for each block the group of each row.
TOYS = {
    "reuse_counts": (2, [[4, 2, 1, -7], [8, 4, 5, 3], [-3, 5, 2, -14], [-9, 15, 10, 6]], [[0, 0, 1, 1], [0, 1, 0, 1]]),
    "whole_row": (4, [[4, 2, 1, 7], [-3, 5, -6, -2], [12, 6, 3, 21], [-6, 10, -12, -4]], [[0, 1, 0, 1]]),
    "sub_vectors": (2, [[4, 2, 1, -7], [8, 4, 5, 3], [-3, 5, 15, 9]], [[0, 0, 1], [0, 1, 1]]),
}
TOY_W = np.array([[1, 2], [3, 4], [5, 6], [7, 8]], np.int64)


def _toy_counts(spark, sf_dir):
    length, rows, _ = TOYS["reuse_counts"]
    signed = reuse.sign(_toy(spark, rows), ReuseConfig(length, 8), 4)
    return measures.remaining_ratio(signed).agg(F.sum("n_rows").alias("n_vectors"), F.sum("n_clusters").alias("n_groups"), (F.sum("n_rows") * 2).alias("products"), (F.sum("n_clusters") * 2).alias("products_with_reuse"))


def _toy_forward(name, spark, sf_dir):
    length, rows, _ = TOYS[name]
    return _outs(reuse.forward(_toy(spark, rows), TOY_W, ReuseConfig(length, 8))[0])


def _toy_sql(name):
    """What the groups of a fixture give, from its own table of groups."""
    length, rows, groups = TOYS[name]
    x = np.array(rows, np.int64)
    for block, of in enumerate(groups):
        part = slice(block * length, (block + 1) * length)
        for g in set(of):
            mine = np.array(of) == g
            x[mine, part] = np.floor(x[mine, part].sum(0) / mine.sum())
    y = x @ TOY_W
    return "SELECT * FROM (VALUES " + ", ".join(f"(0::BIGINT, {i}::BIGINT, {m}::BIGINT, {v}::BIGINT)" for i, r in enumerate(y) for m, v in enumerate(r)) + ") t(input_id, row_id, m, y)"


add("toy_reuse_counts", _toy_counts, "SELECT 8::BIGINT AS n_vectors, 4::BIGINT AS n_groups, 16::BIGINT AS products, 8::BIGINT AS products_with_reuse")
for _n in TOYS:
    add(f"toy_{_n}" if _n != "reuse_counts" else "toy_outputs", partial(_toy_forward, _n), _toy_sql(_n))


# Costs, choices and policies over small value tables -----------------------------------------------------------------
add("cost_step_grid", lambda s, d: _each(_ratios(s, d), lambda L, H, r: [(L, H, r, cost.dense_forward(), cost.dense_backward(), *[round(x, 9) for x in (cost.forward(H, 64, r), cost.forward(H, 64, r, L, hashing=False), cost.step_ratio(H, 64, r, 64, L, 0.5), cost.expected_time(H, 64, r, L, 2.0))])], "sub_len long, n_planes long, r_c double, forward double, backward double, whole_row double, no_hash double, step double, time double"), f"SELECT sub_len, n_planes, r_c, 1.0::DOUBLE AS forward, 2.0::DOUBLE AS backward, round(n_planes / 64::DOUBLE + r_c, 9) AS whole_row, round(r_c + 1 / sub_len::DOUBLE, 9) AS no_hash, round((n_planes / 64::DOUBLE + 0.5 * r_c + 1 / sub_len::DOUBLE + (1 - r_c) / sub_len + 2 * r_c) / 3, 9) AS step, round(2 * (n_planes / 64::DOUBLE + r_c + 1 / sub_len::DOUBLE), 9) AS time {_RATIOS_SQL}")
add("hashing_pays", lambda s, d: _each(_ratios(s, d), lambda L, H, r: [(L, H, r, cost.hashing_pays(H, 64, r, 0.25), planner.choose(10**6, 8, H, 64, L, r).reuse)], "sub_len long, n_planes long, r_c double, pays boolean, reuse boolean"), f"SELECT sub_len, n_planes, r_c, n_planes < 0.25 * 64 * (1 - r_c) AS pays, n_planes / 64::DOUBLE + r_c + 1 / sub_len::DOUBLE < 1 AS reuse {_RATIOS_SQL}")
add("default_granularity", lambda s, d: _each(_shapes(s, d), lambda k, c, f, n: [(k, c, f, n, default_config(_spec(k, c)).sub_len, default_config(_spec(k, c)).scope)], "k_w int, in_c int, is_first boolean, n long, sub_len int, scope string"), f"{_SHAPES_SQL} SELECT k_w, in_c, is_first, n, in_c AS sub_len, 'batch' AS scope FROM shapes")
add("candidate_grids", lambda s, d: _each(_shapes(s, d), lambda k, c, f, n: [(k, c, f, n, x) for x in policy.length_grid(_spec(k, c), f)], "k_w int, in_c int, is_first boolean, n long, sub_len int"), f"{_SHAPES_SQL} SELECT k_w, in_c, is_first, n, l::INT AS sub_len FROM (SELECT *, greatest(low, ceil(sqrt(in_c))::INT * k_w) AS high FROM (SELECT *, CASE WHEN NOT is_first AND k_w * k_w < 10 THEN k_w * k_w ELSE k_w END AS low FROM shapes)), range(1, 200) r(l) WHERE l = low OR l = high OR (l BETWEEN low AND high AND (in_c * k_w * k_w) % l = 0)")
_PROBES = [(0, [0.2, 0.25, 0.3]), (1, [0.6, 0.65, 0.7]), (2, [0.5, 0.55, 0.61]), (3, [0.0, 0.0, 0.1]), (4, [0.3, 0.34, 0.31]), (5, [0.6, 0.6, 0.6])]
add("probe_choices", lambda s, d: _values(s, [(i, policy.pick_next(len(p), 0, p.__getitem__)) for i, p in _PROBES], "case_id int, chosen int"), "WITH p AS (SELECT * FROM (VALUES " + ", ".join(f"({i}, {k}, {a}::DOUBLE)" for i, p in _PROBES for k, a in enumerate(p)) + ") t(case_id, k, a)), j AS (SELECT x.case_id, x.k, n.a AS now, x.a FROM p x JOIN p n ON n.case_id = x.case_id AND n.k = 0 WHERE x.k > 0) SELECT case_id, coalesce(min(k) FILTER ((now < 0.5 AND a > 0 AND a >= 1.5 * now - 1e-12) OR (now >= 0.5 AND a - now >= 0.1 - 1e-12)), min(k) FILTER (now > 0 AND a >= 1.1 * now - 1e-12), max(k))::INT AS chosen FROM j GROUP BY 1")


def _plateaus(spark, sf_dir):
    """Every user's values in time order, in whole hundredths, as a series of losses: steps, those at a plateau, those with reuse."""
    loss = F.floor(F.col("value") * 100).cast("double").alias("loss")
    series = F.sort_array(F.collect_list(F.struct("ts", "event_id", loss)))["loss"]
    users = inputs.table(spark, sf_dir, "events", ["event_id", "ts", "user_id", "value"]).where("value is not null").groupBy("user_id").agg(series.alias("losses"))

    def one(user, losses):
        plateau, switch = policy.Plateau(patience=2, smooth=0), policy.ReuseSwitch(policy.Plateau(patience=2, smooth=0))
        both = [(plateau.update(x), switch.update(x)) for x in losses.tolist()]
        return [(user, len(both), sum(p for p, _ in both), sum(r for _, r in both))]

    return _each(users, one, "user_id long, n_steps long, n_plateau long, n_reuse long")


add("plateau_switch", _plateaus, "WITH l AS (SELECT user_id, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) AS step, floor(value * 100) AS loss FROM events WHERE value IS NOT NULL), m AS (SELECT *, min(loss) OVER (PARTITION BY user_id ORDER BY step ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS best FROM l), b AS (SELECT user_id, step, max(CASE WHEN best IS NULL OR loss < best - 1e-3 THEN step END) OVER (PARTITION BY user_id ORDER BY step) AS since FROM m), p AS (SELECT user_id, step - since >= 2 AS plateau, NOT bool_or(step - since >= 2) OVER (PARTITION BY user_id ORDER BY step) AS reuse FROM b) SELECT user_id, count(*) AS n_steps, count(*) FILTER (plateau) AS n_plateau, count(*) FILTER (reuse) AS n_reuse FROM p GROUP BY 1")
_LISTS = [[(40, 5), (20, 5), (20, 8)], [(10, 4), (5, 4)]]


def _positions(spark, sf_dir):
    out = []
    for advance in ("lockstep", "layerwise"):
        s = policy.Schedule(_LISTS, advance)
        out += [(advance, k, i, *x) for k in range(len(s)) for i, x in enumerate(s.settings(k))]
    return _values(spark, out, "advance string, stage int, layer int, sub_len int, n_planes int")


add("schedule_positions", _positions, "WITH c AS (SELECT * FROM (VALUES " + ", ".join(f"({i}, {k}, {a}, {b})" for i, x in enumerate(_LISTS) for k, (a, b) in enumerate(x)) + ") t(layer, pos, sub_len, n_planes)), n AS (SELECT layer, max(pos) AS last FROM c GROUP BY 1), p AS (SELECT 'lockstep' AS advance, s AS stage, layer, least(s, last) AS pos FROM n, range(0, 3) r(s) UNION ALL SELECT 'layerwise', s, layer, least(greatest(s - coalesce((SELECT sum(last) FROM n b WHERE b.layer < n.layer), 0), 0), last) FROM n, range(0, 4) r(s)) SELECT advance, stage::INT AS stage, layer::INT AS layer, sub_len, n_planes FROM p JOIN c USING (layer, pos)")
