"""The registered queries on awkward tables: repeated and null ids, a text over 1 MB, clashing columns, empty tables."""

import hashlib
import random
import re

import numpy as np
import pytest

from simreuse.llm import licenses, mixing, neardup, queries, suffix, vectors

WORDS = re.compile("[^\x20\x09-\x0d]+")
COLUMNS = {
    "op1_quality_rules": "doc_id n_words word_chars n_symbols n_dup_lines n_repeat_words base_failed kept score",
    "op2_wavelet_tokens": "doc_id start n_tokens ids_crc32 n_end",
    "op3_license_scan": "doc_id n_words n_base first_word last_word base_labels labels score",
    "op4_odd_sketches": "doc_id n_shingles component_id kept",
    "op5_byte_bpe": "doc_id n_tokens ids_sha256 decoded_sha256",
    "op6_substring_dedup": "doc_id n_words n_removed kept_sha256",
    "op7_suffix_dedup": "doc_id n_bytes n_removed n_spans kept_sha256",
    "op8_cross_polytope": "vec_id n_links component_id kept",
    "op9_language_crf": "doc_id held_out lang_pred score",
    "op10_source_mix": "doc_id size source_size target taken",
}


def rows():
    rng = random.Random(1)
    prose = lambda n: " ".join("".join(rng.choice("abcdefgh") for _ in range(rng.randint(2, 7))) for _ in range(n))
    twin, other, long = prose(80), prose(80), prose(250_000)
    return [(1, twin), (1, other), (None, prose(60)), (None, twin), (None, None), (2, twin), (2, twin), (3, long), (4, ""), (5, long[:5000])]


@pytest.fixture(scope="module")
def folder(spark, tmp_path_factory):
    path = str(tmp_path_factory.mktemp("awkward"))
    docs = spark.createDataFrame([(i, t, "en", "s", len(t or ""), f"mine{k}") for k, (i, t) in enumerate(rows())], "doc_id long, text string, lang string, source string, n_chars long, kept string")
    docs.repartition(3).write.parquet(f"{path}/documents.parquet")
    spark.createDataFrame([(1, 1, 0), (None, 1, 0)], "doc_id long, quality int, toxic int").write.parquet(f"{path}/labels.parquet")
    v = np.random.default_rng(0).normal(size=(5, 8)).tolist()
    spark.createDataFrame([(1, v[0], 1), (1, v[0], 1), (None, v[0], 1), (2, v[1], 0), (3, None, 0)], "vec_id long, embedding array<float>, label int").write.parquet(f"{path}/embeddings.parquet")
    return path


@pytest.mark.parametrize("name", COLUMNS)
def test_registered_query_keeps_every_row(spark, folder, name):
    got = queries.queries()[name](spark, folder)
    assert got.columns == COLUMNS[name].split()
    out = got.collect()
    key = got.columns[0]
    want = [i for i, _ in rows()] if key == "doc_id" else [1, 1, None, 2, 3]
    assert sorted(map(str, (r[key] for r in out))) == sorted(map(str, want))


def test_rows_that_share_an_id_are_documents_of_their_own(spark, folder):
    docs = spark.read.parquet(f"{folder}/documents.parquet")
    kept = sorted((str(r.doc_id), r.text or "", r.text is None) for r in neardup.keep_first(docs).collect())
    # One of the four copies stays (null ids come first), and every other text.
    texts = {t for _, t in rows()}
    assert sorted({t for _, t, _ in kept}) == sorted({t or "" for t in texts}) and len(kept) == len(rows()) - 3
    removed = suffix.remove_repeats(docs).collect()
    twin = rows()[0][1].encode()
    assert sorted(r.n_removed for r in removed if r.n_bytes == len(twin)) == [0] + [len(twin)] * 3
    whole = suffix.without_repeats(docs)
    assert whole.count() == len(rows()) and whole.columns == docs.columns
    plan = mixing.mix(docs).collect()
    assert mixing.repeat_rows(docs).where("doc_id is null").count() >= sum(r.repeats for r in plan if r.doc_id is None and r.size) > 0


def test_long_text_against_brute_force(spark, folder):
    got = {r.n_bytes: r for r in queries.op7_suffix_dedup(spark, folder).collect()}
    long, part = rows()[7][1].encode(), rows()[9][1].encode()
    assert len(long) > 1 << 20 and got[len(long)].n_removed == 0 and got[len(long)].kept_sha256 == hashlib.sha256(long).hexdigest()
    assert (got[len(part)].n_removed, got[len(part)].n_spans, got[len(part)].kept_sha256) == (len(part), 1, hashlib.sha256(b"").hexdigest())
    words = {r.n_words: r for r in queries.op6_substring_dedup(spark, folder).collect()}
    n = len(WORDS.findall(rows()[7][1]))
    # The last word of the cut text may be cut itself, so the repeat ends before it.
    assert words[n].n_removed in (len(WORDS.findall(rows()[9][1])), len(WORDS.findall(rows()[9][1])) - 1)


@pytest.mark.parametrize("functions", [2, 3, 4])
def test_recall_on_planted_pairs(spark, monkeypatch, functions):
    """Pairs at a cosine of 0.90 to 0.93 in 64 dimensions, with keys of two, three and four functions: all are found."""
    rng, n = np.random.default_rng(functions), 150
    base = rng.normal(size=(n, 64))
    base /= np.linalg.norm(base, axis=1, keepdims=True)
    noise = rng.normal(size=(n, 64))
    noise -= (noise * base).sum(1, keepdims=True) * base
    noise /= np.linalg.norm(noise, axis=1, keepdims=True)
    c = rng.uniform(0.9005, 0.93, (n, 1))
    rows_ = np.concatenate([base, c * base + np.sqrt(1 - c * c) * noise])
    tables = int(np.ceil(np.log(vectors.Plan().miss) / np.log(1 - vectors.Plan().hit**functions)))
    monkeypatch.setattr(vectors, "shape", lambda n, plan: (functions, tables))
    df = spark.createDataFrame([(i, x.tolist()) for i, x in enumerate(rows_)], "vec_id long, embedding array<double>")
    got = {r.vec_id: r for r in vectors.near_vectors(df).collect()}
    link = rows_ @ rows_.T >= 0.9
    assert [got[i].n_links for i in range(2 * n)] == (link.sum(1) - 1).tolist()
    assert all(got[n + i].component_id == got[i].component_id for i in range(n))


def test_notice_without_some_rare_words(spark):
    """A whole notice with words changed is found with a share under 1; without its key phrase it is not."""
    t = next(t for t in licenses.KNOWN if t.label == "zlib")
    words = list(t.words)
    changed = ["x" if w in ("warranty", "damages") else w for w in words]
    broken = ["x" if w == "freely" else w for w in words]
    df = spark.createDataFrame([(1, " ".join(words)), (2, "a b c " + " ".join(changed)), (3, " ".join(broken))], "doc_id long, text string")
    got = {r.doc_id: r for r in licenses.scan(df, share=0.5).collect()}
    assert got[1].labels == "zlib" and got[1].score == 1
    assert got[2].labels == "zlib" and 0.5 <= got[2].score < 1
    assert got[3].labels == ""
