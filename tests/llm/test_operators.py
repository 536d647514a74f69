"""Every operator against brute force, on awkward rows: nulls, empty and long texts, ties, copies, extra columns."""

import hashlib
import random
import re
import zlib

import numpy as np
import pytest

from simreuse.llm import bpe, components, language, licenses, mixing, neardup, quality, queries, substring, suffix, suffixes, vectors, wavelet
from simreuse.session import cut, work_folder

WORDS = re.compile("[^\x20\x09-\x0d]+")


def low(s):
    return re.sub("[A-Z]", lambda m: m[0].lower(), s)


def prose(rng, n):
    return " ".join("".join(rng.choice("abcdeth") for _ in range(rng.randint(1, 6))) for _ in range(n))


def texts():
    rng = random.Random(5)
    base, passage = prose(rng, 300), prose(rng, 70)
    near = base.split()
    near[100] = "zzz"
    out = [None, "", " \t\n", "one", "word " * 200, "aaaa" * 700, base, base, " ".join(near), base.upper(), prose(rng, 50) + " " + passage + " " + prose(rng, 40), passage + "\n" + prose(rng, 90), "x" + passage, "under the MIT License, and cc-by-nc", "Apache License, Version 2.0 apache license version 2", "line one here\n\nline one here\nother", "é ñ " * 60, prose(rng, 4000), "licensed under the GNU general public license version 3"]
    return [(i, t, ("en", "de", None)[i % 3], ("s1", "s2", None)[i % 3], f"clash{i}", i) for i, t in enumerate(out)]


SCHEMA = "doc_id long, text string, lang string, source string, mark string, n_words long"


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame(texts(), SCHEMA).repartition(3)


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)


def by_id(df, key="doc_id"):
    return {r[key]: r for r in df.collect()}


def test_quality(spark, docs, empty):
    trusted = spark.createDataFrame([(6,), (8,), (17,), (None,)], "doc_id long")
    got = by_id(quality.judge(docs, trusted))
    for i, t, *_ in texts():
        t = t or ""
        w = WORDS.findall(t)
        wins = [tuple(w[j : j + 8]) for j in range(len(w) - 7)]
        covered = {p for j, x in enumerate(wins) if wins.count(x) > 1 for p in range(j, j + 8)} if len(w) < 500 else set()
        lines = [x for x in t.split("\n") if WORDS.search(x)]
        r = got[i]
        assert (r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words) == (len(w), sum(map(len, w)), sum(c in "#*$%&|<>" for c in t), len(lines) - len(set(lines)), len(covered)), i
        assert r.base_failed == (len(w) < 20 or 100 * len(covered) > 30 * len(w))
        assert not (r.kept and r.base_failed) and r.mark == f"clash{i}"
    assert got[6].kept and quality.judge(empty, trusted).count() == 0
    assert all(r.score == 0 for r in quality.judge(docs, trusted.where("doc_id < 0")).collect())


def test_quality_limit_follows_trusted_scores(spark):
    """Documents labelled bad go, with or without a clear margin; trusted and unlabelled clean ones stay."""
    docs = spark.read.parquet("/root/testdata/sf0.1/documents.parquet").where("doc_id < 2000").select("doc_id", "text")
    labels = spark.read.parquet("/root/testdata/sf0.1/labels.parquet")
    got = by_id(quality.judge(docs, labels.where("quality = 1 and toxic = 0").select("doc_id")).drop("text"))
    of = {q: [got[r.doc_id] for r in labels.where(f"quality = {q} and toxic = 0").collect() if r.doc_id in got] for q in (0, 1)}
    assert sum(r.kept for r in of[0]) <= 0.02 * len(of[0])
    assert sum(r.kept for r in of[1]) >= 0.99 * sum(not r.base_failed for r in of[1])


def test_quality_limit_is_a_low_quantile(spark):
    rows = [(i, i * quality.BIN, False) for i in range(1000)] + [(2000, -10 * quality.BIN, True), (2001, -10 * quality.BIN, False)]
    measured = spark.createDataFrame(rows, "doc_id long, _held long, base_failed boolean")
    trusted = spark.range(1000).select("id").withColumnRenamed("id", "doc_id").unionAll(spark.createDataFrame([(2000,)], "doc_id long"))
    assert quality.score_limit(measured, trusted, 0.002) == 2 * quality.BIN
    assert quality.score_limit(measured, trusted.where("doc_id < 0"), 0.002) == 0


def test_quality_weights_against_hash(docs, spark):
    import xxhash

    def h(b, seed=42):
        return np.int64(np.uint64(xxhash.xxh64_intdigest(b, seed)))

    got = quality.bucket_weights(docs, spark.createDataFrame([(6,)], "doc_id long"), 64)
    raw, good = np.zeros(64), np.zeros(64)
    for i, t, *_ in texts():
        hs = [h(w.lower().encode()) for w in WORDS.findall(t or "")]
        pairs = [h(int(b).to_bytes(8, "little", signed=True), int(np.uint64(h(int(a).to_bytes(8, "little", signed=True))))) for a, b in zip(hs, hs[1:])]
        for x in hs + pairs:
            raw[int(x) % 64] += 1
            good[int(x) % 64] += i == 6
    p = (raw + 0.5) / (raw.sum() + 32)
    q = (good + 64 * p) / (good.sum() + 64)
    assert np.abs(got - np.log(q / p) * quality.UNIT).max() <= 1


def test_wavelet(spark, docs, empty):
    rng = np.random.default_rng(0)
    for n in (0, 1, 511, 513, 3000):
        v = rng.integers(0, 700, n)
        m = wavelet.WaveletFile(wavelet.dump(v, np.arange(1), np.array([n])))
        assert (m.decode() == v).all() and [m.access(i) for i in range(0, n, 37)] == v[::37].tolist()
        for x in [*v[:5].tolist(), 699, 5000]:
            at = np.flatnonzero(v == x).tolist()
            assert m.count(x) == len(at) and [m.find(x, j) for j in range(len(at))] == at and m.count(x, n // 2) == sum(a < n // 2 for a in at)
            assert m.places(x).tolist() == at and m.counts_before(x, np.array([0, n // 3, n])).tolist() == [0, sum(a < n // 3 for a in at), len(at)]
    from tokenizers import Tokenizer

    path = queries.tokenizer("word_bpe_49k.json")
    t, start, every = Tokenizer.from_file(path), 0, []
    for r, (i, x, *_) in zip(sorted(wavelet.through_files(docs, path).collect()), texts()):
        ids = np.array([*t.encode(x or "", add_special_tokens=False).ids, 2], "<u4")
        assert tuple(r) == (i, start, len(ids), zlib.crc32(ids.tobytes()), int((ids == 2).sum()))
        start += len(ids)
        every += ids.tolist()
    assert wavelet.through_files(empty, path).count() == 0
    folder = work_folder(spark, "wavelet")
    wavelet.write_shards(docs, path, folder, shard_tokens=500)
    asked = [0, 7, 499, 500, 1700, len(every) - 1]
    assert sorted(map(tuple, wavelet.tokens_at(spark, folder, asked).collect())) == [(p, every[p]) for p in asked]
    some = [2, every[5], 49406]
    assert {r.token: r.n for r in wavelet.counts_of(spark, folder, some).collect()} == {x: every.count(x) for x in some}
    assert sorted(map(tuple, wavelet.places_of(spark, folder, some).collect())) == sorted((x, p) for p, x in enumerate(every) if x in some)


def test_one_plane_is_read_without_the_others():
    m = wavelet.WaveletFile(wavelet.dump(np.arange(1000) % 64, np.arange(1), np.array([1000])))
    m.rank(0, 10)
    assert [x is not None for x in m.bits.held] == [True] + [False] * 5


#: Letters, marks, combining marks, white space of several kinds, special tokens and what looks like them.
ODD = list("abcdeABC\u00e9\u00c9\u00fc\u00df\u00c0n\u0303\u0301 \x85\xa0\u2003\u3000\u200b\x01\x00\x1c\x1f\x7f  \t\n\r\x0b\x0c..,,;:!?''<|>/&#019\u00b2\u00bd\U0001f600\u03a3\u03c3\u03c2\u0130\u65e5") + ["'s", "'LL", "<|endoftext|>", "<|startoftext|>", "<|EndOfText|>", "</w>", "  "]


def odd_texts(n=1500):
    rng = random.Random(3)
    return ["".join(rng.choice(ODD) for _ in range(rng.randint(0, 40))) for _ in range(n)] + ["aaaa" * 700, "x" * 300 + " y", "", " ", "  a", "a  ", "   b a   b", "a  b"]


@pytest.mark.parametrize("most", [1_000_000, 40])
def test_encoders_equal_the_plain_calls(most):
    """Both encoders on odd strings, with a memory that holds all and with one that forgets."""
    import pyarrow as pa
    import tiktoken
    from tokenizers import Tokenizer

    path, ranks = queries.tokenizer("word_bpe_49k.json"), queries.tokenizer("byte_bpe_50k.tiktoken")
    plain, words = Tokenizer.from_file(path), wavelet.ChunkEncoder(path)
    tik = tiktoken.Encoding("own", pat_str=queries.pattern(), mergeable_ranks=bpe.read_ranks(ranks), special_tokens={})
    codec = bpe.TextCodec(ranks, queries.pattern(), most_chunks=most, most_pieces=most)
    words.memory.most = most
    every = odd_texts()
    for lo in range(0, len(every), 300):
        some = every[lo : lo + 300]
        ends, ids = words.encode(pa.array(some))
        assert [ids[a:b].tolist() for a, b in zip(ends, ends[1:])] == [plain.encode(x, add_special_tokens=False).ids for x in some]
        ends, ids = codec.encode(pa.array(some))
        assert [ids[a:b].tolist() for a, b in zip(ends, ends[1:])] == [tik.encode_ordinary(x) for x in some]
        assert codec.decode(ends, ids) == [x.encode() for x in some]
        assert [bytes(x).decode() for x in codec.spelled(ends, ids)] == [" ".join(map(str, tik.encode_ordinary(x))) for x in some]


def test_licenses(docs, empty):
    got = by_id(licenses.scan(docs))
    phrases = {("under", "the", "mit", "license"): "mit", ("apache", "license", "version", "2"): "apache-2", ("cc", "by", "nc"): "cc-by-nc"}
    for i, t, *_ in texts():
        w = licenses.WORD.findall(low(t or ""))
        at = [(j, lab) for p, lab in phrases.items() for j in range(len(w)) if tuple(w[j : j + len(p)]) == p]
        r = got[i]
        places = [a for a, _ in at]
        assert (r.n_words, r.n_base, r.first_word, r.last_word, r.base_labels) == (len(w), len(at), min(places, default=None), max(places, default=None), ",".join(sorted({b for _, b in at})))
        assert set(filter(None, r.base_labels.split(","))) <= set(r.labels.split(",")) and 0 <= r.score <= 1
    assert got[18].labels == "gpl-3" and licenses.scan(empty).count() == 0


def test_near_duplicates(docs, empty):
    got, sets = by_id(neardup.near_duplicates(docs)), {}
    for i, t, *_ in texts():
        w = WORDS.findall(low(t or ""))
        sets[i] = {tuple(w[j : j + 5]) for j in range(len(w) - 4)} or ({tuple(w)} if w else set())
    comp = {i: i for i in sets}
    for _ in sets:
        for a in sets:
            for b in sets:
                x, y = sets[a], sets[b]
                if x and y and 100 * len(x & y) >= 85 * len(x | y):
                    comp[a] = comp[b] = min(comp[a], comp[b])
    assert {i: (r.n_shingles, r.component_id, r.kept) for i, r in got.items()} == {i: (len(sets[i]), comp[i], comp[i] == i) for i in sets}
    assert neardup.near_duplicates(empty).count() == 0 and set(neardup.keep_first(docs).columns) == set(docs.columns)


def test_odd_sketch_estimates_high_similarities():
    plan, rng = neardup.Plan(), np.random.default_rng(2)
    for target in (0.85, 0.9, 0.97):
        found = []
        for _ in range(30):
            common, own = int(2000 * target), 2000 - int(2000 * target)
            pool = rng.integers(0, 1 << 63, common + own, dtype=np.uint64)
            x, y = np.sort(pool[: common + own // 2]), np.sort(np.concatenate([pool[:common], pool[common + own // 2 :]]))
            _, s = neardup.sign([x, y], plan)
            found.append(neardup.estimate(int(np.bitwise_count((s[0] ^ s[1]).view(np.uint64)).sum()), plan.samples))
        assert abs(np.mean(found) - target) < 0.02


@pytest.mark.parametrize("percent, bands, rows", [(85, 28, 6), (80, 36, 5)])
def test_screen_passes_pairs_at_the_threshold(percent, bands, rows):
    """Simulated sketches of pairs at the threshold: one limit for both rounds, missed about once in a million."""
    plan, rng, n, failed = neardup.Plan(percent=percent, bands=bands, rows=rows), np.random.default_rng(6), 50_000, 0
    flips = 2 * rng.binomial(plan.samples, 1 - percent / 100, n)
    places = np.repeat(np.arange(n), flips) * 512 + rng.integers(0, 512, flips.sum())
    odd = (np.bincount(places, minlength=n * 512) & 1).reshape(n, 512).sum(1)
    assert (odd > plan.most_odd).sum() <= 1 and plan.most_odd < 512 * 0.25


def test_components(spark):
    rng = random.Random(1)
    edges = [(rng.randrange(300), rng.randrange(300)) for _ in range(220)] + [(i, i + 1) for i in range(1000, 1080)]
    got = dict(map(tuple, components.components(spark.createDataFrame(edges, "a long, b long")).collect()))
    comp = {x: x for e in edges for x in e}
    for _ in range(200):
        for a, b in edges:
            comp[a] = comp[b] = min(comp[a], comp[b])
    assert all(got.get(x, x) == c for x, c in comp.items())
    assert components.components(spark.createDataFrame([], "a long, b long")).count() == 0


def test_bpe(docs, empty):
    import tiktoken

    path = queries.tokenizer("byte_bpe_50k.tiktoken")
    ranks = bpe.read_ranks(path)
    enc = tiktoken.Encoding("own", pat_str=queries.pattern(), mergeable_ranks=ranks, special_tokens={})
    got, ids = by_id(bpe.round_trip(docs, path, queries.pattern())), by_id(bpe.encode(docs, path, queries.pattern()))
    for i, t, *_ in texts():
        want = enc.encode_ordinary(t or "")
        assert (got[i].n_tokens, got[i].ids_sha256, got[i].decoded_sha256) == (len(want), hashlib.sha256(" ".join(map(str, want)).encode()).hexdigest(), hashlib.sha256((t or "").encode()).hexdigest())
        assert ids[i].ids == want
    back = by_id(bpe.decode(bpe.encode(docs, path, queries.pattern()), path, queries.pattern()))
    assert {i: bytes(r.raw) for i, r in back.items()} == {i: (t or "").encode() for i, t, *_ in texts()}
    assert bpe.round_trip(empty, path, queries.pattern()).count() == 0


def test_substring(spark, docs, empty):
    width, seen, words = 35, {}, {}
    for i, t, *_ in texts():
        w = words[i] = WORDS.findall(t or "")
        for j in range(len(w) - width + 1):
            seen[tuple(w[j : j + width])] = seen.get(tuple(w[j : j + width]), 0) + 1
    got = by_id(substring.remove_repeats(docs, batches=3))
    for i, w in words.items():
        off = {p for j in range(len(w) - width + 1) if seen[tuple(w[j : j + width])] > 1 for p in range(j, j + width)}
        kept = " ".join(x for p, x in enumerate(w) if p not in off)
        assert (got[i].n_words, got[i].n_removed, got[i].kept) == (len(w), len(off), kept), i
    assert substring.remove_repeats(empty).count() == 0


def marks_of(df):
    return {r.mark: (r.lo, r.hi) for r in df.collect()}


def test_index_merges_each_batch_and_compacts(spark, docs):
    from simreuse.llm.repeats import WORD_WINDOWS, place_rows

    places = place_rows(docs, WORD_WINDOWS)
    whole, parts = substring.FingerprintIndex(spark, 4), substring.FingerprintIndex(spark, 4, most_runs=2)
    want = marks_of(whole.add(places))
    hits, seen = [], {}
    for k in range(5):
        batch = places.where(f"pmod(doc_id, 5) = {k}")
        hits.append(parts.add(batch))
        mine = {}
        for r in batch.collect():
            mine.setdefault(r.mark, []).append(r.digest)
        for m, digests in mine.items():
            seen[m] = seen.get(m, []) + digests
        # A batch's hits are its own marks that stand twice by now, with all digests so far.
        assert marks_of(hits[-1]) == {m: (min(seen[m]), max(seen[m])) for m in mine if len(seen[m]) > 1}
    assert len(parts.runs) <= 2 and parts.compactions == 2
    assert {r.mark: r.mixed for r in substring.repeated_marks(hits).collect()} == {m: lo != hi for m, (lo, hi) in want.items()}
    whole.drop(), parts.drop()


def test_query_compacts_its_index(docs, monkeypatch):
    indexes = []

    class Watched(substring.FingerprintIndex):
        def __init__(self, *args, **kwargs):
            super().__init__(*args, **kwargs)
            indexes.append(self)

    monkeypatch.setattr(substring, "FingerprintIndex", Watched)
    substring.remove_repeats(docs).count()
    assert [x.compactions for x in indexes] == [1]


def test_false_claims_are_not_covered(spark):
    """A claim whose words differ, or that leads beyond its text, covers nothing; a true one covers both sides."""
    from simreuse.llm.repeats import packed

    w = [f"w{i}" for i in range(60)]
    docs = spark.createDataFrame([(1, " ".join(w)), (2, " ".join(["x", *w[:50]])), (3, " ".join(reversed(w)))], "doc_id long, text string")
    claims = spark.createDataFrame([(2, (1 << 32) + 16, 1, 0), (3, 16, 1, 0), (3, 16, 1, 30)], "doc_id long, span long, other long, at long")
    texts = packed(docs)
    got = substring._verified(substring._stretches(claims, texts, 35), texts, 35).collect()
    assert sorted(map(tuple, got)) == [(1, 16), (2, (1 << 32) + 16)]


def test_suffix_array():
    rng = np.random.default_rng(3)
    for _ in range(400):
        s = rng.integers(0, int(rng.integers(1, 5)) + 1, int(rng.integers(0, 40)))
        assert suffix.suffix_array(s).tolist() == sorted(range(len(s)), key=lambda i: s[i:].tolist())


@pytest.mark.parametrize("long", [20_000, 30])
def test_suffix_arrays_in_step(long, monkeypatch):
    monkeypatch.setattr(suffixes, "LONG", long)
    rng = np.random.default_rng(5)
    for _ in range(60):
        strings = [np.append(rng.integers(0, int(rng.integers(1, 5)), int(rng.integers(0, 60))), 0) for _ in range(int(rng.integers(1, 20)))]
        ends = np.cumsum([0, *map(len, strings)])
        got = suffix.suffix_arrays(np.concatenate(strings), ends)
        for s, a, b in zip(strings, ends, ends[1:]):
            assert (got[a:b] - a).tolist() == sorted(range(len(s)), key=lambda i: s[i:].tolist())


@pytest.mark.parametrize("most_cuts", [suffix.MOST_CUTS, 1])
def test_suffix_dedup(docs, empty, most_cuts):
    got, seen = by_id(suffix.remove_repeats(docs, most_cuts=most_cuts)), set()
    for i, t, *_ in texts():
        b = (t or "").encode()
        off = np.zeros(len(b), bool)
        for j in range(len(b) - 99):
            off[j : j + 100] |= b[j : j + 100] in seen
            seen.add(b[j : j + 100])
        kept = bytes(x for x, o in zip(b, off) if not o)
        spans = int((off & ~np.concatenate([[False], off[:-1]])).sum()) if len(b) else 0
        assert (got[i].n_bytes, got[i].n_removed, got[i].n_spans, bytes(got[i].kept)) == (len(b), int(off.sum()), spans, kept), i
    assert suffix.remove_repeats(empty).count() == 0 and suffix.without_repeats(docs).columns == docs.columns


def test_suffix_arrays_decide(spark, monkeypatch):
    """Where no content stands at three places, nothing goes but by the arrays; of more copies only those in between do not need them."""
    rng = random.Random(9)
    passage = prose(rng, 120)
    rows = [(i, prose(rng, 30) + passage[20 * i : 20 * i + 300] + prose(rng, 30)) for i in range(2)]
    copy = prose(rng, 90)
    pairs = spark.createDataFrame([*rows, (2, copy), (3, copy)], "doc_id long, text string")
    more = spark.createDataFrame([(i, copy) for i in range(5)], "doc_id long, text string")
    gone = lambda df: {r.doc_id: r.n_removed for r in suffix.remove_repeats(df).collect()}
    assert [gone(pairs)[i] > 0 for i in range(4)] == [False, True, False, True] and [n > 0 for _, n in sorted(gone(more).items())] == [False] + [True] * 4
    monkeypatch.setattr(suffix, "_sorted_repeats", lambda cuts, width, shard: cuts.select("doc_id", "start").where("false").withColumnRenamed("start", "span"))
    assert set(gone(pairs).values()) == {0}
    assert [n > 0 for _, n in sorted(gone(more).items())] == [False, True, True, True, False]


def late_set(cuts, shard, doc, start, whole=None):
    d, at, n = suffix.late_windows(cuts, np.array(shard), np.array(doc), np.array(start), 100, whole)
    return sorted((int(x), int(y) + k) for x, y, m in zip(d, at, n) for k in range(int(m)))


def test_neighbours_decide_on_staggered_cuts():
    rng = random.Random(4)
    base = "".join(rng.choice("abc") for _ in range(600)).encode()
    cuts = [base[a:b] for a, b in ((0, 300), (50, 420), (120, 600), (10, 205), (50, 420), (50, 420), (0, 300))]
    shard, docs, starts = (0, 0, 0, 0, 0, 0, 1), (5, 2, 9, 7, 1, 8, 4), (0, 3, 8, 1, 500, 40, 0)
    seen, want = set(), []
    for k, doc, start in sorted(zip(range(7), docs, starts), key=lambda x: x[1:]):
        for j in range(len(cuts[k]) - 99):
            w = shard[k], cuts[k][j : j + 100]
            want += [(doc, start + j)] if w in seen else []
            seen.add(w)
    assert late_set(cuts, shard, docs, starts) == sorted(want)
    assert late_set(cuts, shard, docs, starts, np.array([k % 2 == 0 for k in range(7)])) != []


def test_vectors(spark):
    rng = np.random.default_rng(1)
    v = rng.normal(size=(60, 16))
    v = np.concatenate([v, v[:20] + rng.normal(size=(20, 16)) * 0.15, v[:5], v[:1] * 3])
    rows = [(i, x.tolist()) for i, x in enumerate(v)] + [(100, None), (101, [0.0] * 16), (102, [1.0, None]), (103, [float("nan")] * 16), (104, []), (105, [1.0, 2.0])]
    got = by_id(vectors.near_vectors(spark.createDataFrame(rows, "vec_id long, embedding array<double>")), "vec_id")
    n = v / np.linalg.norm(v, axis=1, keepdims=True)
    link = n @ n.T >= 0.9
    assert [got[i].n_links for i in range(len(v))] == (link.sum(1) - 1).tolist()
    assert all(got[i].n_links == 0 and got[i].kept for i in range(100, 106))
    assert vectors.near_vectors(spark.createDataFrame([], "vec_id long, embedding array<double>")).count() == 0


def test_mixing(spark, docs, empty):
    got = mixing.mix(docs).collect()
    sizes, taken, target = {}, {}, {}
    for r in got:
        sizes[r.source] = sizes.get(r.source, 0) + r.size
        taken[r.source] = taken.get(r.source, 0) + r.taken
        target[r.source] = r.target
        assert r.taken <= 3 * r.size
    total, weight = sum(sizes.values()), {"s1": 1, "s2": 2, None: 3}
    want, open_ = {}, set(sizes)
    while True:
        left = total - sum(want.values())
        share = {s: left * weight[s] / sum(weight[o] for o in open_) for s in open_}
        over = [s for s in open_ if share[s] > 3 * sizes[s]]
        if not over:
            want |= share
            break
        for s in over:
            want[s] = 3 * sizes[s]
            open_.discard(s)
    assert target == pytest.approx(want) and all(abs(taken[s] - want[s]) <= 1 for s in want)
    assert sorted(mixing.mix(docs).collect(), key=str) == sorted(got, key=str) and mixing.mix(empty).count() == 0
    assert mixing.repeat_rows(docs).columns == docs.columns


def test_language(spark, empty):
    rng = random.Random(2)
    voc = {"aa": ["the", "and", "with", "thing", "shore"], "bb": ["der", "und", "nicht", "auch", "sch"]}
    rows = [(i, " ".join(rng.choice(voc[x]) for _ in range(30)), x) for i, x in enumerate(["aa", "bb"] * 40)]
    df = spark.createDataFrame(rows + [(900, None, "aa"), (901, "12 34 !!", "bb"), (902, "", None)], "doc_id long, text string, lang string")
    field = language.fit(df.where("doc_id < 60"))
    got = by_id(language.predict(df, field))
    assert all(got[i].lang_pred == x for i, _, x in rows[60:]) and all((got[i].lang_pred, got[i].score) == ("und", 0.0) for i in (900, 901, 902))
    assert language.fit(empty) is None and language.predict(df, None).where("lang_pred <> 'und'").count() == 0
    lab = language.Labeller(field)
    import pyarrow as pa

    _, post = lab.posteriors(pa.array(["the and with thing shore the und nicht der auch der und"]))
    assert post[:5].argmax(1).tolist() == [0] * 5 and post[-5:].argmax(1).tolist() == [1] * 5


def test_forward_backward_against_all_paths():
    import itertools

    rng = np.random.default_rng(0)
    s, t, start = rng.normal(size=(1, 4, 3)), rng.normal(size=(3, 3)), rng.normal(size=3)
    paths = {p: start[p[0]] + sum(s[0, i, p[i]] for i in range(4)) + sum(t[a, b] for a, b in zip(p, p[1:])) for p in itertools.product(range(3), repeat=4)}
    z = sum(map(np.exp, paths.values()))
    post, expected, log_z = language.forward_backward(s, np.ones((1, 4), bool), t, start)
    want = np.zeros((4, 3))
    for p, v in paths.items():
        for i in range(4):
            want[i, p[i]] += np.exp(v) / z
    assert np.allclose(post[0], want) and np.isclose(log_z, np.log(z)) and np.isclose(expected.sum(), 3)


def test_pipeline(spark):
    import corpus_pipeline

    out = corpus_pipeline.run(spark, "/root/testdata/sf0.001").collect()
    assert out and len(corpus_pipeline.STAGES) == 5
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
    for name, stage in corpus_pipeline.STAGES[:4]:
        after = stage(spark, docs, "/root/testdata/sf0.001")
        assert after.columns == docs.columns, name
        docs = after


def jaccard_components(rows, percent):
    """Least id of each row's component, by comparing the shingle sets of all pairs."""
    sets = {}
    for i, t in rows:
        w = WORDS.findall(low(t or ""))
        sets[i] = {tuple(w[j : j + 5]) for j in range(len(w) - 4)} or ({tuple(w)} if w else set())
    comp, changed = {i: i for i in sets}, True
    links = [(a, b) for a in sets for b in sets if a < b and sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= percent * len(sets[a] | sets[b])]
    while changed:
        changed = False
        for a, b in links:
            if comp[a] != comp[b]:
                comp[a] = comp[b] = min(comp[a], comp[b])
                changed = True
    return comp


def test_stage_links_near_copies_from_080(spark):
    """Pairs in [0.80, 0.85) are near copies of the stage and not of op4; pairs below 0.8 are of neither."""
    import corpus_pipeline

    rng, rows = random.Random(8), []
    for g in range(40):
        base = [f"w{rng.randrange(10**6)}" for _ in range(300)]
        for changes in (0, 6 + g % 2 * 2):
            w = list(base)
            for j in range(changes):
                w[20 + 30 * j] = f"z{g}"
            rows.append((len(rows), " ".join(w)))
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    kept = {r.doc_id for r in corpus_pipeline.near_dedup(spark, docs, "").collect()}
    assert kept == {i for i, c in jaccard_components(rows, 80).items() if i == c} and len(kept) == 60
    assert neardup.near_duplicates(docs).where("kept").count() == len(rows)


def test_stages_against_brute_force(spark):
    """Every stage after the first on what the one before it leaves of sf0.001, row by row."""
    import corpus_pipeline
    import tiktoken

    sf, stages = "/root/testdata/sf0.001", dict(corpus_pipeline.STAGES)
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    judged = by_id(quality.judge(docs, queries.trusted(spark, sf)))
    kept = cut(stages["quality_rules"](spark, docs, sf), "kept")
    assert sorted(r.doc_id for r in kept.collect()) == sorted(i for i, r in judged.items() if r.kept)

    rows = [(r.doc_id, r.text) for r in kept.collect()]
    near = cut(stages["near_dedup"](spark, kept, sf), "near")
    assert sorted(r.doc_id for r in near.collect()) == sorted(i for i, c in jaccard_components(rows, 80).items() if i == c)

    alone = cut(stages["suffix_dedup"](spark, near, sf), "alone")
    got, seen = by_id(alone), set()
    for r in sorted(near.collect(), key=lambda r: r.doc_id):
        b = (r.text or "").encode()
        off = np.zeros(len(b), bool)
        for j in range(len(b) - 99):
            off[j : j + 100] |= b[j : j + 100] in seen
            seen.add(b[j : j + 100])
        assert got[r.doc_id].text == bytes(x for x, o in zip(b, off) if not o).decode("utf-8", "ignore"), r.doc_id

    mixed = cut(stages["mix_sources"](spark, alone, sf), "mixed")
    copies, plan = {}, by_id(mixing.mix(alone))
    for r in mixed.collect():
        assert r.text == got[r.doc_id].text
        copies[r.doc_id] = copies.get(r.doc_id, 0) + 1
    assert copies == {i: r.repeats for i, r in plan.items() if r.repeats}
    for source in {r.source for r in plan.values()}:
        of = [r for r in plan.values() if r.source == source]
        assert abs(sum(r.size * r.repeats for r in of) - of[0].target) <= max(r.size for r in of)

    enc = tiktoken.Encoding("own", pat_str=queries.pattern(), mergeable_ranks=bpe.read_ranks(queries.tokenizer("byte_bpe_50k.tiktoken")), special_tokens={})
    for r in stages["byte_bpe"](spark, mixed, sf).collect():
        ids = enc.encode_ordinary(got[r.doc_id].text or "")
        assert (r.n_tokens, r.ids_sha256) == (len(ids), hashlib.sha256(" ".join(map(str, ids)).encode()).hexdigest())
