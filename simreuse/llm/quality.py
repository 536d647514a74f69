"""Quality rules: hashed n-gram log-likelihood ratio of a trusted target against the raw corpus, natively.

Every document gives hashed one- and two-word features. One aggregation counts each bucket over the whole corpus and
over the trusted documents. The bucket weights, log(p_target / p_raw) with the target shrunk to the raw distribution,
are integers (2^-16 units), so that sums do not depend on the order of rows. The number of buckets is a parameter and
bounds what goes to the driver and back as a literal. A document's score is its weights' mean, and it is kept when
the plain rules hold and the score reaches a limit that a given small share of the trusted documents miss. For the
limit, every trusted document is scored by weights of the other folds of trusted documents, since its own words would
raise it above documents of equal quality without a label.

Defined results: null or empty text has no words, fails the plain rules and has score 0; repeated rows are each
judged alike; without trusted documents all scores and
the limit are 0; an empty table gives an empty result; other columns of
the input are passed on by ``judge`` untouched, also if they are named like the outputs (those replace them).
"""

from __future__ import annotations

from collections.abc import Sequence

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from simreuse.llm.text import SPACE, whole, words
from simreuse.session import cut

UNIT = 1 << 16
FOLDS = 4
#: Width of the bins of scores from which the limit is read.
BIN = UNIT >> 10
#: The characters that count as symbols.
SYMBOLS = "#*$%&|<>"
WINDOW = 8


def _n(a: Column) -> Column:
    return F.size(a).cast("int")


def repeated_words(w: Column, width: int = WINDOW) -> Column:
    """Words inside windows of ``width`` words that occur twice or more in the array."""
    h = F.transform(w, lambda x: F.xxhash64(x))
    starts = F.sequence(F.lit(1), _n(w) - (width - 1))

    def covered(hashes: Column) -> Column:
        wins = F.transform(starts, lambda i: F.xxhash64(F.slice(hashes, i, width)))

        def twice(v: Column) -> Column:
            s = F.sort_array(F.transform(v, lambda x, i: F.struct(x.alias("h"), i.alias("i"))))

            def places(s: Column) -> Column:
                same = lambda x, y: F.coalesce(F.get(s, x)["h"] == F.get(s, y)["h"], F.lit(False))
                at = F.filter(F.transform(s, lambda x, j: F.when(same(j, j - 1) | same(j, j + 1), x["i"])), lambda x: x.isNotNull())

                def total(d: Column) -> Column:
                    return F.aggregate(F.transform(d, lambda x, j: F.least(F.coalesce(F.get(d, j + 1) - x, F.lit(width)), F.lit(width))), F.lit(0), lambda a, x: a + x)

                return _bind(F.sort_array(at), total)

            return _bind(s, places)

        return _bind(wins, lambda v: F.when(F.size(F.array_distinct(v)) < F.size(v), twice(v)).otherwise(F.lit(0)))

    return F.when(F.size(w) <= width, F.lit(0)).otherwise(_bind(h, covered)).cast("long")


def _bind(value: Column, body) -> Column:
    """``body`` of a value that is computed once: a lambda over a one-element array."""
    return F.element_at(F.transform(F.array(value), body), 1)


def features(w: Column, n_buckets: int) -> Column:
    """Bucket numbers of the lower-cased words and of the pairs of neighbours."""
    h = F.transform(w, lambda x: F.xxhash64(F.lower(x)))

    def both(h: Column) -> Column:
        n = F.greatest(_n(h) - 1, F.lit(0))
        pairs = F.zip_with(F.slice(h, F.lit(1), n), F.slice(h, F.lit(2), n), lambda a, b: F.xxhash64(a, b))
        return F.transform(F.concat(h, F.when(F.size(h) > 1, pairs).otherwise(F.array().cast("array<bigint>"))), lambda x: F.pmod(x, F.lit(n_buckets)).cast("int"))

    return _bind(h, both)


def fold(n: int = FOLDS) -> Column:
    return F.pmod(F.xxhash64("doc_id"), F.lit(n)).cast("int")


def _flags(trusted: DataFrame) -> DataFrame:
    return trusted.select(F.col("doc_id").alias("_id")).where("_id is not null").distinct()


def bucket_counts(docs: DataFrame, trusted: DataFrame, n_buckets: int) -> tuple[np.ndarray, np.ndarray]:
    """Features by bucket of all documents, and of the trusted ones by fold and bucket."""
    # Always one exchange of the texts by id: the list of trusted documents grows with the corpus.
    flat = docs.select("doc_id", F.col("text").alias("_x")).join(_flags(trusted).hint("merge"), F.col("doc_id") == F.col("_id"), "left")
    group = F.when(F.col("_id").isNotNull(), fold()).otherwise(F.lit(FOLDS))
    rows = flat.select(group.alias("g"), F.explode(features(words(F.col("_x")), n_buckets)).alias("b")).groupBy("b", "g").count().collect()  # at most FOLDS + 1 rows a bucket
    counts = np.zeros((FOLDS + 1, n_buckets))
    for r in rows:
        counts[r["g"], r["b"]] = r["count"]
    return counts.sum(0), counts[:FOLDS]


def weights_of(raw: np.ndarray, good: np.ndarray) -> np.ndarray:
    n_buckets = len(raw)
    if not raw.sum() or not good.sum():
        return np.zeros(n_buckets, np.int64)
    p = (raw + 0.5) / (raw.sum() + 0.5 * n_buckets)
    q = (good + n_buckets * p) / (good.sum() + n_buckets)
    return np.round(np.log(q / p) * UNIT).astype(np.int64)


def bucket_weights(docs: DataFrame, trusted: DataFrame, n_buckets: int = 1 << 14) -> np.ndarray:
    """Integer weights by bucket. ``trusted`` holds the doc_id of every trusted document."""
    raw, good = bucket_counts(docs, trusted, n_buckets)
    return weights_of(raw, good.sum(0))


def score_limit(measured: DataFrame, trusted: DataFrame, lost: float) -> int:
    """The score that at most a share ``lost`` of the trusted documents that pass the plain rules miss.

    It rests on the scores of ``_held``, so that trusted documents count as documents that the weights have not seen.
    """
    good = measured.where(~F.col("base_failed")).join(_flags(trusted), F.col("doc_id") == F.col("_id"), "left_semi")
    bins = sorted(map(tuple, good.groupBy(F.floor(F.col("_held") / BIN).cast("long").alias("bin")).count().collect()))  # scores are bounded
    below, most = 0, lost * sum(n for _, n in bins)
    for at, n in bins:
        if below + n > most:
            return at * BIN
        below += n
    return 0


def judge(docs: DataFrame, trusted: DataFrame, n_buckets: int = 1 << 14, lost: float = 0.002, carried: Sequence[str] | None = None) -> DataFrame:
    """The columns ``carried`` (all) of ``docs`` and n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, score, base_failed, kept."""
    raw, good = bucket_counts(docs, trusted, n_buckets)
    table = F.lit(weights_of(raw, good.sum(0)))
    held = F.lit(np.concatenate([weights_of(raw, good.sum(0) - good[k]) for k in range(FOLDS)]))
    text = whole(F.col("text"))
    lines = F.filter(F.split(text, "\n"), lambda x: F.btrim(x, F.lit(SPACE)) != "")
    w = F.col("_words")

    def mean(f: Column, weights: Column, first: Column) -> Column:
        total = F.aggregate(f, F.lit(0).cast("long"), lambda a, x: a + F.get(weights, x + first))
        return F.when(F.size(f) > 0, F.round(total / F.size(f)).cast("long")).otherwise(F.lit(0).cast("long"))

    measured = docs.withColumns({"_words": words(F.col("text"))}).withColumns(
        {
            "n_words": F.size(w).cast("long"),
            "word_chars": F.char_length(F.translate(text, SPACE, "")).cast("long"),
            "n_symbols": (F.char_length(text) - F.char_length(F.translate(text, SYMBOLS, ""))).cast("long"),
            "n_dup_lines": _bind(lines, lambda x: F.size(x) - F.size(F.array_distinct(x))).cast("long"),
            "n_repeat_words": repeated_words(w),
            "_scores": _bind(features(w, n_buckets), lambda f: F.struct(mean(f, table, F.lit(0)).alias("own"), _bind(fold() * n_buckets, lambda first: mean(f, held, first)).alias("held"))),
        }
    )
    out = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "score", "base_failed", "kept"]
    named = [c for c in (docs.columns if carried is None else carried) if c not in out]
    # One pass over the texts gives the scores; the limit and what is kept follow from what it has written.
    done = cut(measured.select(*named, *([] if "doc_id" in named else ["doc_id"]), *out[:5], "_scores"), "judged")
    failed = (F.col("n_words") < 20) | (100 * F.col("n_repeat_words") > 30 * F.col("n_words"))
    done = done.withColumns({"base_failed": failed, "_score": F.col("_scores.own"), "_held": F.col("_scores.held")})
    limit = score_limit(done, trusted, lost)
    return done.withColumns({"score": F.col("_score") / UNIT, "kept": ~F.col("base_failed") & (F.col("_score") >= limit)}).select(*named, *out)
