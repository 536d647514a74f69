"""The relational, streaming, function and learning queries around the methods."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F


from simreuse.config import ReuseConfig
from simreuse.functions import udfs
from simreuse.functions.numbers import weights
from simreuse.operators import cluster_reuse, measures
from simreuse.plans import oracles as sql
from simreuse.plans import training, workloads
from simreuse.plans.workloads import CELLS, EVENT_FILTERS, ROW, source
from simreuse.sources import inputs
from simreuse.sources.inputs import table
from simreuse.streaming import store

Q: dict = {}
S: dict = {}


def query(name: str, oracle: str | None = None):
    def keep(f):
        Q[name] = f
        if oracle:
            S[name] = oracle
        return f

    return keep


@query("rel_star_join", "SELECT r_name, n_name, count(*) AS n_lines, round(sum(l_extendedprice * (1 - l_discount)), 2) AS revenue FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ALL")
def star_join(s: SparkSession, d: str) -> DataFrame:
    lines = table(s, d, "lineitem", ["l_orderkey", "l_extendedprice", "l_discount"]).join(table(s, d, "orders", ["o_orderkey", "o_custkey"]), F.col("l_orderkey") == F.col("o_orderkey"))
    who = table(s, d, "customer", ["c_custkey", "c_nationkey"]).join(table(s, d, "nation"), F.col("c_nationkey") == F.col("n_nationkey")).join(table(s, d, "region"), F.col("n_regionkey") == F.col("r_regionkey"))
    return lines.join(who, F.col("o_custkey") == F.col("c_custkey")).groupBy("r_name", "n_name").agg(F.count("*").alias("n_lines"), F.round(F.sum(F.col("l_extendedprice") * (1 - F.col("l_discount"))), 2).alias("revenue"))


_EV = sql.signed(CELLS["events"], workloads.EVENT_CFG)


def _ids(s, d):
    return cluster_reuse.ids(workloads._event_signed(s, d))


@query("rel_semi_known", f"{_EV} SELECT DISTINCT sig FROM sigs WHERE batch_id >= 10 AND sig IN (SELECT sig FROM sigs WHERE batch_id < 10)")
def semi_known(s, d):
    ids = _ids(s, d)
    return ids.where("batch_id >= 10").select("sig").join(ids.where("batch_id < 10").select("sig"), "sig", "left_semi").distinct()


@query("rel_full_compare", f"{_EV}, a AS (SELECT DISTINCT sig FROM sigs WHERE batch_id < 10), b AS (SELECT DISTINCT sig FROM sigs WHERE batch_id >= 10) SELECT CASE WHEN b.sig IS NULL THEN 'early' WHEN a.sig IS NULL THEN 'late' ELSE 'both' END AS seen, count(*) AS n FROM a FULL JOIN b ON a.sig = b.sig GROUP BY 1")
def full_compare(s, d):
    ids = _ids(s, d)
    a, b = ids.where("batch_id < 10").select(F.col("sig").alias("a")).distinct(), ids.where("batch_id >= 10").select(F.col("sig").alias("b")).distinct()
    return a.join(b, F.col("a") == F.col("b"), "full").groupBy(F.when(F.col("b").isNull(), "early").when(F.col("a").isNull(), "late").otherwise("both").alias("seen")).agg(F.count("*").alias("n"))


@query("rel_intersect", f"{_EV} SELECT sig FROM sigs WHERE batch_id = 0 INTERSECT SELECT sig FROM sigs WHERE batch_id = 19")
def intersect(s, d):
    ids = _ids(s, d)
    return ids.where("batch_id = 0").select("sig").intersect(ids.where("batch_id = 19").select("sig"))


@query("rel_except", f"{_EV} SELECT sig FROM sigs WHERE batch_id = 19 EXCEPT SELECT sig FROM sigs WHERE batch_id = 0")
def except_(s, d):
    ids = _ids(s, d)
    return ids.where("batch_id = 19").select("sig").exceptAll(ids.where("batch_id = 0").select("sig")).distinct()


@query("rel_union", f"{_EV} SELECT sig FROM sigs WHERE batch_id = 0 UNION SELECT sig FROM sigs WHERE batch_id = 19")
def union(s, d):
    ids = _ids(s, d)
    return ids.where("batch_id = 0").select("sig").unionByName(ids.where("batch_id = 19").select("sig")).distinct()


@query("rel_range_join_batches", "WITH b AS (SELECT min(ts) AS a, max(ts) AS z, event_id // 500 AS batch FROM events GROUP BY 3) SELECT batch, count(*) AS n FROM events JOIN b ON ts >= a AND ts <= z GROUP BY 1")
def range_join(s, d):
    """Events inside the time bounds of batches, which may touch: each event is matched by day cells, then exactly."""
    e = table(s, d, "events", ["event_id", "ts"])
    day = lambda c: F.floor(F.unix_micros(F.col(c).cast("timestamp")) / 86_400_000_000).cast("long")
    b = e.groupBy(F.floor(F.col("event_id") / 500).cast("long").alias("batch")).agg(F.min("ts").alias("a"), F.max("ts").alias("z"))
    cells = b.withColumn("cell", F.explode(F.sequence(day("a"), day("z"))))
    return e.withColumn("cell", day("ts")).join(cells, "cell").where("ts >= a AND ts <= z").groupBy("batch").agg(F.count("*").alias("n"))


@query("rel_asof_store_version", "WITH v AS (SELECT unnest(range(0, 20, 3)) AS since), b AS (SELECT DISTINCT event_id // 500 AS batch_id FROM events) SELECT batch_id, max(since) AS version FROM b JOIN v ON since <= batch_id GROUP BY 1")
def asof(s, d):
    """The latest version of the store that each batch can see: both sides in one ordered window."""
    b = table(s, d, "events", ["event_id"]).select(F.floor(F.col("event_id") / 500).cast("long").alias("batch_id")).distinct()
    v = s.range(0, 20, 3).select(F.col("id").alias("since"))
    both = v.select(F.lit("k").alias("k"), F.col("since").alias("at"), F.col("since"), F.lit(0).alias("side")).unionByName(b.select(F.lit("k").alias("k"), F.col("batch_id").alias("at"), F.lit(None).cast("long").alias("since"), F.lit(1).alias("side")))
    last = F.last("since", ignorenulls=True).over(Window.partitionBy("k").orderBy("at", "side").rowsBetween(Window.unboundedPreceding, 0))
    return both.withColumn("version", last).where("side = 1").select(F.col("at").alias("batch_id"), "version")


_LANG = sql.text_groups(ReuseConfig(20, 8), "lang")


def _lang_ids(s, d):
    """lang, block_id, n_planes, id, n: groups of the text patches of each language by number of planes."""
    masks = F.array(*[F.struct(F.lit(h).cast("long").alias("h"), F.lit((1 << h) - 1).cast("long").alias("mask")) for h in (4, 8)])
    each = workloads.text_ids(workloads.texts_of(s, d, key="lang"), [20], 8).select("key", "block_id", "sig", "n", F.explode(masks).alias("x"))
    return each.groupBy(F.col("key").alias("lang"), "block_id", F.col("x.h").alias("n_planes"), F.col("sig").bitwiseAND(F.col("x.mask")).alias("id")).agg(F.sum("n").alias("n"))


_IDS = f"{_LANG}, ids AS (SELECT key AS lang, block_id, h::BIGINT AS n_planes, sig & mask AS id, sum(n)::BIGINT AS n FROM g JOIN sigs USING (s), (VALUES (4, 15::BIGINT), (8, 255::BIGINT)) m(h, mask) GROUP BY ALL)"


@query("rel_cube_rc", f"{_IDS} SELECT lang, block_id, n_planes, sum(n)::BIGINT AS n_vectors, count(*) AS n_groups, count(*) / sum(n) AS r_c FROM ids GROUP BY CUBE (lang, block_id, n_planes)")
def cube(s, d):
    out = _lang_ids(s, d).cube("lang", "block_id", "n_planes").agg(F.sum("n").alias("n_vectors"), F.count("*").alias("n_groups"))
    return out.withColumn("r_c", F.col("n_groups") / F.col("n_vectors"))


@query("rel_rollup_rc", f"{_IDS} SELECT n_planes, lang, sum(n)::BIGINT AS n_vectors, count(*) AS n_groups FROM ids GROUP BY ROLLUP (n_planes, lang)")
def rollup(s, d):
    return _lang_ids(s, d).rollup("n_planes", "lang").agg(F.sum("n").alias("n_vectors"), F.count("*").alias("n_groups"))


@query("rel_pivot_rc", f"{_IDS} SELECT lang, count(*) FILTER (n_planes = 4) AS h4, count(*) FILTER (n_planes = 8) AS h8 FROM ids GROUP BY 1")
def pivot(s, d):
    out = _lang_ids(s, d).groupBy("lang").pivot("n_planes", [4, 8]).count()
    return out.select("lang", F.col("4").alias("h4"), F.col("8").alias("h8"))


@query("rel_grouping_sets", "SELECT lang, source, count(*) AS n FROM documents GROUP BY GROUPING SETS ((lang), (source), ())")
def grouping_sets(s, d):
    return table(s, d, "documents", ["lang", "source"]).groupingSets([["lang"], ["source"], []], "lang", "source").agg(F.count("*").alias("n")).select("lang", "source", "n")


@query("rel_distinct_aggs", "SELECT event_type, count(DISTINCT user_id) AS users, count(*) AS n, min(value) AS low, max(value) AS high FROM events GROUP BY 1")
def distinct_aggs(s, d):
    return table(s, d, "events", ["event_type", "user_id", "value"]).groupBy("event_type").agg(F.countDistinct("user_id").alias("users"), F.count("*").alias("n"), F.min("value").alias("low"), F.max("value").alias("high"))


@query("rel_window_rank", "SELECT event_id, rank() OVER (PARTITION BY user_id ORDER BY value DESC) AS r, dense_rank() OVER (PARTITION BY user_id ORDER BY value DESC) AS dr, lag(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS before FROM events")
def window_rank(s, d):
    w, t = Window.partitionBy("user_id").orderBy(F.desc("value")), Window.partitionBy("user_id").orderBy("ts", "event_id")
    return table(s, d, "events", ["event_id", "user_id", "value", "ts"]).select("event_id", F.rank().over(w).cast("long").alias("r"), F.dense_rank().over(w).cast("long").alias("dr"), F.lag("event_id").over(t).alias("before"))


@query("rel_window_frame", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 3 PRECEDING AND CURRENT ROW) AS n, min(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 3 PRECEDING AND CURRENT ROW) AS low FROM events")
def window_frame(s, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(-3, 0)
    return table(s, d, "events", ["event_id", "user_id", "value", "ts"]).select("event_id", F.count("*").over(w).alias("n"), F.min("value").over(w).alias("low"))


@query("rel_topk", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 20")
def topk(s, d):
    return table(s, d, "orders", ["o_orderkey", "o_totalprice"]).orderBy(F.desc("o_totalprice"), "o_orderkey").limit(20)


@query("rel_string_funcs", "SELECT page_id, length(html) AS n, lower(substr(url, 1, 8)) AS head, regexp_extract(url, '://([^/]+)', 1) AS host, md5(url) AS mark FROM pages")
def strings(s, d):
    return table(s, d, "pages").select("page_id", F.char_length("html").cast("long").alias("n"), F.lower(F.substring("url", 1, 8)).alias("head"), F.regexp_extract("url", "://([^/]+)", 1).alias("host"), F.md5("url").alias("mark"))


@query("rel_date_funcs", "SELECT year(o_orderdate)::BIGINT AS y, month(o_orderdate)::BIGINT AS m, count(*) AS n, max(date_diff('day', DATE '1992-01-01', o_orderdate::DATE))::BIGINT AS days FROM orders GROUP BY ALL")
def dates(s, d):
    o = F.col("o_orderdate")
    return table(s, d, "orders", ["o_orderdate"]).groupBy(F.year(o).cast("long").alias("y"), F.month(o).cast("long").alias("m")).agg(F.count("*").alias("n"), F.max(F.datediff(o, F.lit("1992-01-01"))).cast("long").alias("days"))


@query("rel_bit_funcs", f"{sql.signed(CELLS['embeddings'], ROW)} SELECT input_id, bit_count(sig)::BIGINT AS bits, (sig >> 2)::BIGINT AS high, xor(sig, 255)::BIGINT AS other FROM sigs")
def bits(s, d):
    sig = F.col("sigs")[0]
    return workloads._signed(s, d, ROW)[0].select("input_id", F.bit_count(sig).cast("long").alias("bits"), F.shiftright(sig, 2).alias("high"), sig.bitwiseXOR(F.lit(255)).alias("other"))


@query("rel_array_funcs", "SELECT vec_id, len(list_filter(embedding, lambda x: x > 0)) AS n_positive, list_position(embedding, list_max(embedding))::BIGINT AS at FROM embeddings")
def arrays(s, d):
    return table(s, d, "embeddings", ["vec_id", "embedding"]).select("vec_id", F.size(F.filter("embedding", lambda x: x > 0)).cast("long").alias("n_positive"), F.array_position("embedding", F.array_max("embedding")).alias("at"))


@query("rel_map_funcs", "SELECT lang, count(DISTINCT source) AS n_keys, count(*) AS total FROM documents GROUP BY 1")
def maps(s, d):
    per = table(s, d, "documents", ["lang", "source"]).groupBy("lang", "source").count()
    m = per.groupBy("lang").agg(F.map_from_entries(F.collect_list(F.struct("source", "count"))).alias("m"))
    return m.select("lang", F.size(F.map_keys("m")).cast("long").alias("n_keys"), F.aggregate(F.map_values("m"), F.lit(0).cast("long"), lambda a, x: a + x).alias("total"))


@query("rel_json_props", "SELECT (props::JSON ->> '$.k')::BIGINT AS k, count(*) AS n FROM events GROUP BY 1")
def json_props(s, d):
    return table(s, d, "events", ["props"]).groupBy(F.from_json("props", "k long")["k"].alias("k")).agg(F.count("*").alias("n"))


@query("rel_hash_sample", "SELECT doc_id FROM documents WHERE substr(md5('probe:' || doc_id), 1, 1) < '4'")
def hash_sample(s, d):
    """A seeded quarter of the inputs, the same in every engine: the probe batch of a schedule."""
    return table(s, d, "documents", ["doc_id"]).where(F.substring(F.md5(F.concat(F.lit("probe:"), F.col("doc_id").cast("string"))), 1, 1) < "4")


# Streams: run over the files that are there, then read as tables.
def _stream(s, d, closing=""):
    return store.read_events(s, store.event_files(table(s, d, "events"), 5, closing=closing))


def _named(prefix):
    import uuid

    return f"{prefix}_{uuid.uuid4().hex[:8]}"


@query("st_tumbling", "SELECT date_trunc('day', ts) AS start, count(*) AS n, round(sum(value), 4) AS total FROM events GROUP BY 1")
def st_tumbling(s, d):
    return store.run_to_table(store.tumbling(_stream(s, d)), _named("tumbling"), "complete")


@query("st_sliding", "SELECT date_trunc('day', ts) - to_days(k::INT) AS start, count(*) AS n FROM events, range(0, 7) r(k) GROUP BY 1")
def st_sliding(s, d):
    return store.run_to_table(store.sliding(_stream(s, d)), _named("sliding"), "complete")


@query("st_dedup", "SELECT event_id FROM events")
def st_dedup(s, d):
    return store.run_to_table(store.deduplicated(_stream(s, d)).select("event_id"), _named("dedup"))


@query("st_session", "WITH e AS (SELECT user_id, ts, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 1 HOUR THEN 0 ELSE 1 END AS new FROM events), i AS (SELECT user_id, ts, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM e) SELECT user_id, min(ts) AS start, count(*) AS n FROM i GROUP BY user_id, k")
def st_session(s, d):
    """The stream ends with a row after all others, so that every session closes."""
    return store.run_to_table(store.sessions(_stream(s, d, "3 days")), _named("sessions"))


@query("st_watermark_late", "WITH t AS (SELECT (max(event_id) + 5) // 5 AS size FROM events), e AS (SELECT ts, event_id // size AS part FROM events, t), m AS (SELECT max(ts) - INTERVAL 2 DAY AS mark FROM e WHERE part >= 1) SELECT date_trunc('day', ts) AS start, count(*) AS n FROM e, m WHERE part >= 1 GROUP BY 1, mark HAVING date_trunc('day', ts) + INTERVAL 1 DAY <= mark")
def st_watermark_late(s, d):
    """The first fifth of the events comes last, when the watermark has passed its windows: those rows are dropped."""
    path = store.event_files(table(s, d, "events"), 5, [1, 2, 3, 4, 0])
    return store.run_to_table(store.late_rows_dropped(store.read_events(s, path)), _named("late"))


_PARTS = f"{_EV}, {sql.weights(8, EVENT_FILTERS)}, files AS (SELECT input_id, sig, (SELECT count(*) FROM range(1, 5) r(i), (SELECT (max(event_id) + 5) // 5 AS size FROM events) t WHERE input_id >= i * size) AS part FROM sigs), leaders AS (SELECT sig, min((part, input_id)) AS at FROM files GROUP BY 1) SELECT f.input_id, w.m, sum(c.v * w.g)::BIGINT AS y FROM files f JOIN leaders l ON l.sig = f.sig JOIN cells c ON c.input_id = l.at[2] JOIN w ON w.k = c.k GROUP BY ALL"


def window_files(s: SparkSession, rows: DataFrame, top: int, n: int = 5) -> str:
    """Windows of events as ``n`` files in time order; they are made once, whatever ``n``."""
    from simreuse.session import cut, discard, work_folder

    path, size = work_folder(s, "windows"), -(-(top + 1) // n)
    made = cut(rows, "made")
    for i in range(n):
        # Small row groups, so that a file is read by many tasks.
        made.where((F.col("input_id") >= i * size) & (F.col("input_id") < (i + 1) * size)).coalesce(1).write.option("parquet.block.size", 4 << 20).parquet(f"{path}/part={i}")
    discard(made)
    return path


def window_stream(s: SparkSession, path: str) -> DataFrame:
    return s.readStream.schema("input_id long, batch_id long, row_id long, cells array<bigint>").option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").parquet(path)


def _windows(s, d) -> tuple[DataFrame, int]:
    rows, n = source("events", s, d)
    return window_stream(s, window_files(s, rows, int(table(s, d, "events", ["event_id"]).agg(F.max("event_id")).first()[0]))), n


@query("st_id_store", _PARTS)
def st_id_store(s, d):
    """Windows of events as a stream of five files in time order, folded into the id store one micro-batch at a time."""
    stream, n = _windows(s, d)
    folder = store.reuse_stream(stream, lambda b, k: b.withColumn("batch_id", F.lit(k).cast("long")), weights(n, EVENT_FILTERS), workloads.EVENT_CFG)
    return s.read.parquet(f"{folder}/outputs").select("input_id", F.posexplode("out").alias("m", "y")).withColumn("m", F.col("m").cast("long"))


@query("cr_stream_outputs", _PARTS)
def cr_stream_outputs(s, d):
    """The same by a stateful operator: every id is a key whose result the stream's state keeps."""
    stream, n = _windows(s, d)
    out = store.run_to_table(store.stateful_reuse(stream, weights(n, EVENT_FILTERS), workloads.EVENT_CFG), _named("ids"))
    return out.select("input_id", F.posexplode("part").alias("m", "y")).withColumn("m", F.col("m").cast("long"))


# Functions for SQL users.
@query("udf_signature", f"{sql.signed(CELLS['embeddings'], ROW)} SELECT input_id, sig FROM sigs")
def udf_signature(s, d):
    udfs.register(s)
    return inputs.embeddings(s, d).selectExpr("input_id", "signature(cells) AS sig")


@query("sql_signature_function", f"{sql.signed(CELLS['embeddings'], ROW)} SELECT sig, count(*) AS n FROM sigs GROUP BY 1")
def sql_signature(s, d):
    """Grouping by id in SQL alone."""
    udfs.register(s)
    inputs.embeddings(s, d).createOrReplaceTempView("simreuse_cells")
    return s.sql("SELECT signature(cells) AS sig, count(*) AS n FROM simreuse_cells GROUP BY signature(cells)")


@query("udaf_vec_mean", "SELECT label, i, round(avg(x::DOUBLE), 6) AS v FROM (SELECT label, unnest(range(0, len(embedding))) AS i, unnest(embedding) AS x FROM embeddings) GROUP BY ALL")
def udaf_vec_mean(s, d):
    udfs.register(s)
    m = table(s, d, "embeddings", ["label", "embedding"]).groupBy("label").agg(F.expr("vec_mean(embedding)").alias("v"))
    return m.select("label", F.posexplode("v").alias("i", "v")).select("label", F.col("i").cast("long").alias("i"), F.round("v", 6).alias("v"))


@query("udtf_unfold", f"{CELLS['embeddings']} SELECT a.input_id, a.k AS row_id, sum(b.v)::BIGINT AS total FROM cells a JOIN cells b ON a.input_id = b.input_id AND b.k BETWEEN a.k AND a.k + 7 WHERE a.k <= 56 GROUP BY ALL")
def udtf_unfold(s, d):
    udfs.register(s)
    inputs.embeddings(s, d).createOrReplaceTempView("simreuse_inputs")
    return s.sql("SELECT input_id, row_id, aggregate(window, 0L, (a, x) -> a + x) AS total FROM simreuse_inputs, LATERAL unfold_cells(cells, 8)")


@query("sql_angular_distance", "SELECT a.vec_id, round(sqrt(greatest(0, 2 - 2 * list_cosine_similarity(a.embedding::DOUBLE[], b.embedding::DOUBLE[]))), 6) AS d FROM embeddings a JOIN embeddings b ON b.vec_id = a.vec_id + 1")
def sql_distance(s, d):
    udfs.register(s)
    table(s, d, "embeddings", ["vec_id", "embedding"]).createOrReplaceTempView("simreuse_vectors")
    return s.sql("SELECT a.vec_id, round(angular_distance(a.embedding, b.embedding), 6) AS d FROM simreuse_vectors a JOIN simreuse_vectors b ON b.vec_id = a.vec_id + 1")


# Learning: rows only, checked by properties.
query("accuracy_grid_lang")(training.accuracy_grid)
query("kmeans_scope_curve")(training.kmeans_scope_curve)
query("cr_accuracy_effect")(training.cross_batch_effect)
query("strategy_compare")(lambda s, d: training.strategy_compare(s, d))


query("iterations_to_target")(training.savings_to_target)
query("observation_checks")(training.observation_checks)
query("random_grouping_control")(training.random_control)

# Measures over predictions: a document's language guessed from a few of its letters.
_GUESS = "CASE WHEN {0} > 0 THEN 'de' WHEN {1} > 0 THEN 'fr' ELSE 'en' END"


def _guesses(s, d):
    has = lambda letters: F.char_length("text") - F.char_length(F.translate("text", letters, ""))
    guess = lambda a, b: F.when(has(a) > 0, "de").when(has(b) > 0, "fr").otherwise("en")
    docs = table(s, d, "documents", ["doc_id", "text", "lang"]).where("text is not null and lang is not null")
    one, two = ((docs.select("doc_id", F.col("lang").alias("label"), guess(a, b).alias("pred"))) for a, b in (("\u00e4\u00f6\u00fc\u00df", "\u00e9\u00e8\u00e0"), ("\u00e4", "\u00e9")))
    return one, two


def _guess_sql(a: str, b: str) -> str:
    has = lambda letters: f"length(text) - length(regexp_replace(text, '[{letters}]', '', 'g'))"
    return f"SELECT doc_id, lang AS label, {_GUESS.format(has(a), has(b))} AS pred FROM documents WHERE text IS NOT NULL AND lang IS NOT NULL"


_ONE, _TWO = _guess_sql("\u00e4\u00f6\u00fc\u00df", "\u00e9\u00e8\u00e0"), _guess_sql("\u00e4", "\u00e9")


@query("accuracy_of_predictions", f"SELECT round(avg(CASE WHEN pred = label THEN 1.0 ELSE 0.0 END), 9)::DOUBLE AS accuracy FROM ({_ONE})")
def accuracy(s, d):
    return measures.accuracy(_guesses(s, d)[0]).select(F.round("accuracy", 9).alias("accuracy"))


@query("accuracy_loss_of_predictions", f"SELECT round(avg(CASE WHEN a.pred = a.label THEN 1.0 ELSE 0.0 END) - avg(CASE WHEN b.pred = b.label THEN 1.0 ELSE 0.0 END), 9)::DOUBLE AS accuracy_loss FROM ({_ONE}) a JOIN ({_TWO}) b USING (doc_id)")
def accuracy_loss(s, d):
    return measures.accuracy_loss(*_guesses(s, d), "doc_id").select(F.round("accuracy_loss", 9).alias("accuracy_loss"))


@query("rel_anti_new", f"{_EV} SELECT batch_id, count(DISTINCT sig) AS n_new FROM sigs s WHERE NOT EXISTS (SELECT 1 FROM sigs e WHERE e.sig = s.sig AND e.batch_id < 10) GROUP BY 1")
def anti_new(s, d):
    ids = _ids(s, d)
    return ids.join(ids.where("batch_id < 10").select(F.col("sig").alias("known")), F.col("sig") == F.col("known"), "left_anti").groupBy("batch_id").agg(F.countDistinct("sig").alias("n_new"))


# Other formats: written to the shared folder and read back.
def _through(s, d, kind):
    from simreuse.session import work_folder

    path, docs = work_folder(s, kind), table(s, d, "orders", ["o_orderkey", "o_orderstatus", "o_totalprice"])
    if kind == "text":
        docs.select(F.concat_ws("|", "o_orderkey", "o_orderstatus").alias("value")).write.text(path)
        parts = F.split("value", "\\|")
        return s.read.text(path).select(parts[0].cast("long").alias("o_orderkey"), parts[1].alias("o_orderstatus"))
    if kind == "partitioned":
        docs.write.partitionBy("o_orderstatus").parquet(path)
        return s.read.parquet(path).where("o_orderstatus = 'F'").select("o_orderkey", "o_orderstatus")
    docs.write.format(kind).option("header", "true").save(path)
    return s.read.schema(docs.schema).format(kind).option("header", "true").load(path).select("o_orderkey", "o_orderstatus", "o_totalprice")


for _kind in ("csv", "json", "orc"):
    query(f"io_{_kind}", "SELECT o_orderkey, o_orderstatus, o_totalprice FROM orders")(lambda s, d, kind=_kind: _through(s, d, kind))
query("io_text", "SELECT o_orderkey, o_orderstatus FROM orders")(lambda s, d: _through(s, d, "text"))
query("io_partitioned", "SELECT o_orderkey, o_orderstatus FROM orders WHERE o_orderstatus = 'F'")(lambda s, d: _through(s, d, "partitioned"))


@query("io_bucketed", "SELECT o_custkey, count(*) AS n, sum(c_nationkey)::BIGINT AS nations FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY 1")
def io_bucketed(s, d):
    """A join with a table bucketed by its key."""
    from simreuse.session import bucketed

    who = bucketed(table(s, d, "customer", ["c_custkey", "c_nationkey"]), "c_custkey", "customers")
    return table(s, d, "orders", ["o_custkey"]).join(who, F.col("o_custkey") == F.col("c_custkey")).groupBy("o_custkey").agg(F.count("*").alias("n"), F.sum("c_nationkey").alias("nations"))
