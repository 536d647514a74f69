"""The queries of the training-data operators, each over its whole table, and their SQL where SQL can say the same."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from simreuse.llm import bpe, language, licenses, mixing, neardup, quality, substring, suffix, vectors, wavelet


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def trusted(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _table(spark, sf_dir, "labels").where("quality = 1 and toxic = 0").select("doc_id")


def tokenizer(name: str) -> str:
    from simreuse import _tokenizer_assets

    return _tokenizer_assets.path(name)


def pattern() -> str:
    from simreuse import _tokenizer_assets

    return _tokenizer_assets.PATTERN


def op1_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _table(spark, sf_dir, "documents").select("doc_id", "text")
    return quality.judge(docs, trusted(spark, sf_dir), carried=["doc_id"]).select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "score")


def op2_wavelet_tokens(spark: SparkSession, sf_dir: str) -> DataFrame:
    return wavelet.through_files(_table(spark, sf_dir, "documents"), tokenizer("word_bpe_49k.json"))


def op3_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return licenses.scan(_table(spark, sf_dir, "documents").select("doc_id", "text")).drop("text")


def op4_odd_sketches(spark: SparkSession, sf_dir: str) -> DataFrame:
    return neardup.near_duplicates(_table(spark, sf_dir, "documents"))


def op5_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe.round_trip(_table(spark, sf_dir, "documents"), tokenizer("byte_bpe_50k.tiktoken"), pattern())


def op6_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return substring.remove_repeats(_table(spark, sf_dir, "documents")).select("doc_id", "n_words", "n_removed", F.sha2(F.col("kept").cast("binary"), 256).alias("kept_sha256"))


def op7_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return suffix.remove_repeats(_table(spark, sf_dir, "documents")).select("doc_id", "n_bytes", "n_removed", "n_spans", F.sha2("kept", 256).alias("kept_sha256"))


def op8_cross_polytope(spark: SparkSession, sf_dir: str) -> DataFrame:
    return vectors.near_vectors(_table(spark, sf_dir, "embeddings"))


def op9_language_crf(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _table(spark, sf_dir, "documents")
    held = F.coalesce(F.crc32(F.col("doc_id").cast("string")) % 4 == 2, F.lit(False))
    field = language.fit(docs.where(~held))
    return language.predict(docs, field).select("doc_id", held.alias("held_out"), "lang_pred", "score")


def op10_source_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix(_table(spark, sf_dir, "documents")).select("doc_id", "size", "source_size", "target", "taken")


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {f.__name__: f for f in (op1_quality_rules, op2_wavelet_tokens, op3_license_scan, op4_odd_sketches, op5_byte_bpe, op6_substring_dedup, op7_suffix_dedup, op8_cross_polytope, op9_language_crf, op10_source_mix)}


_REACH = """
, both_ways AS (SELECT a, b FROM links UNION SELECT b, a FROM links)
, reach(a, b) AS (SELECT a, b FROM both_ways UNION SELECT r.a, l.b FROM reach r JOIN both_ways l ON r.b = l.a)
, least AS (SELECT a, min(b) AS b FROM reach GROUP BY a)
"""

OP4 = (
    r"""
WITH RECURSIVE low AS (
    SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents)
, shingles AS (
    SELECT DISTINCT doc_id, s FROM (
        SELECT doc_id, array_to_string(w[i : i + 4], ' ') AS s FROM (SELECT doc_id, w, unnest(range(1, len(w) - 3)) AS i FROM low WHERE len(w) >= 5)
        UNION ALL SELECT doc_id, array_to_string(w, ' ') FROM low WHERE len(w) BETWEEN 1 AND 4))
, sizes AS (SELECT doc_id, count(*) AS n FROM shingles GROUP BY doc_id)
, common AS (SELECT x.doc_id AS a, y.doc_id AS b, count(*) AS k FROM shingles x JOIN shingles y ON x.s = y.s AND x.doc_id < y.doc_id GROUP BY 1, 2)
, links AS (SELECT a, b FROM common JOIN sizes p ON p.doc_id = a JOIN sizes q ON q.doc_id = b WHERE 100 * k >= 85 * (p.n + q.n - k))
"""
    + _REACH
    + """
SELECT low.doc_id, CAST(coalesce(n, 0) AS BIGINT) AS n_shingles, CAST(least(low.doc_id, coalesce(least.b, low.doc_id)) AS BIGINT) AS component_id, low.doc_id <= coalesce(least.b, low.doc_id) AS kept
FROM low LEFT JOIN sizes ON sizes.doc_id = low.doc_id LEFT JOIN least ON least.a = low.doc_id
"""
)

OP6 = r"""
WITH w AS (SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS w FROM documents)
, windows AS (SELECT doc_id, i, array_to_string(w[i : i + 34], ' ') AS s FROM (SELECT doc_id, w, unnest(range(1, len(w) - 33)) AS i FROM w WHERE len(w) >= 35))
, twice AS (SELECT s FROM windows GROUP BY s HAVING count(*) > 1)
, gone AS (SELECT DISTINCT doc_id, p FROM (SELECT doc_id, unnest(range(i, i + 35)) AS p FROM windows WHERE s IN (SELECT s FROM twice)))
, flat AS (SELECT doc_id, unnest(range(1, len(w) + 1)) AS p, unnest(w) AS x FROM w)
, kept AS (SELECT f.doc_id, string_agg(f.x, ' ' ORDER BY f.p) AS t FROM flat f LEFT JOIN gone g ON g.doc_id = f.doc_id AND g.p = f.p WHERE g.p IS NULL GROUP BY f.doc_id)
, counts AS (SELECT doc_id, count(*) AS n FROM gone GROUP BY doc_id)
SELECT w.doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(coalesce(n, 0) AS BIGINT) AS n_removed, sha256(coalesce(t, '')) AS kept_sha256
FROM w LEFT JOIN kept USING (doc_id) LEFT JOIN counts USING (doc_id)
"""

OP7 = """
WITH d AS (SELECT doc_id, hex(encode(coalesce(text, ''))) AS h, CAST(strlen(coalesce(text, '')) AS BIGINT) AS n FROM documents)
, windows AS (SELECT doc_id, i, md5(substr(h, 2 * i + 1, 200)) AS k FROM (SELECT doc_id, h, unnest(range(0, n - 99)) AS i FROM d WHERE n >= 100))
, late AS (SELECT doc_id, i FROM (SELECT doc_id, i, row_number() OVER (PARTITION BY k ORDER BY doc_id, i) AS r FROM windows) WHERE r > 1)
, islands AS (SELECT doc_id, i, sum(new) OVER (PARTITION BY doc_id ORDER BY i) AS run FROM (SELECT doc_id, i, CASE WHEN i > lag(i) OVER (PARTITION BY doc_id ORDER BY i) + 100 THEN 1 ELSE 0 END AS new FROM late))
, spans AS (SELECT doc_id, run, min(i) AS a, max(i) + 100 AS b FROM islands GROUP BY doc_id, run)
, gaps AS (SELECT doc_id, a, b, coalesce(lag(b) OVER (PARTITION BY doc_id ORDER BY a), 0) AS before, lead(a) OVER (PARTITION BY doc_id ORDER BY a) AS next FROM spans)
, cut AS (SELECT g.doc_id, sum(b - a) AS gone, count(*) AS spans, string_agg(substr(h, 2 * before + 1, 2 * (a - before)), '' ORDER BY a) || max(CASE WHEN next IS NULL THEN substr(h, 2 * b + 1) ELSE '' END) AS kept FROM gaps g JOIN d USING (doc_id) GROUP BY g.doc_id)
SELECT d.doc_id, n AS n_bytes, CAST(coalesce(gone, 0) AS BIGINT) AS n_removed, CAST(coalesce(spans, 0) AS BIGINT) AS n_spans, sha256(unhex(coalesce(kept, h))) AS kept_sha256
FROM d LEFT JOIN cut USING (doc_id)
"""

OP8 = (
    """
WITH RECURSIVE v AS (SELECT vec_id, CAST(embedding AS DOUBLE[]) AS e FROM embeddings)
, good AS (SELECT vec_id, e FROM v WHERE e IS NOT NULL AND len(list_filter(e, lambda x: x IS NULL OR NOT isfinite(x))) = 0 AND len(list_filter(e, lambda x: x <> 0)) > 0)
, links AS (SELECT x.vec_id AS a, y.vec_id AS b FROM good x JOIN good y ON x.vec_id < y.vec_id AND list_cosine_similarity(x.e, y.e) >= 0.9)
"""
    + _REACH
    + """
, degree AS (SELECT a, count(*) AS n FROM both_ways GROUP BY a)
SELECT vec_id, CAST(coalesce(n, 0) AS BIGINT) AS n_links, CAST(least(vec_id, coalesce(least.b, vec_id)) AS BIGINT) AS component_id, vec_id <= coalesce(least.b, vec_id) AS kept
FROM v LEFT JOIN degree ON degree.a = vec_id LEFT JOIN least ON least.a = vec_id
"""
)

def oracle_sql() -> dict[str, str]:
    """op1 and op3 rest on a hash and on index statistics that SQL lacks, op2, op5 and op9 on tokenizers and a trained
    model, and the draw of op10 on Spark's hash: those are tested against brute force."""
    return {"op4_odd_sketches": OP4, "op6_substring_dedup": OP6, "op7_suffix_dedup": OP7, "op8_cross_polytope": OP8}
