"""Language identification with a linear-chain conditional random field over words.

Every word that holds a letter is labelled. Its features are the word, its prefixes and suffixes, its character two-
and three-grams, all hashed, and whether it is in the lexicon of a language: the words that make up at least a given
share of all words of the training documents of that language, which bounds the lexicon whatever the corpus. Weights
and transitions are trained together by the gradient of the conditional likelihood, on a bounded sample of documents
(``sample_docs`` for each language); half of the training sequences are spliced from two languages, so that the
transitions are learned on switching text. A whole text is cut into sequences of ``SEQ`` words; forward-backward
gives each word's posterior, and the language with the greatest sum is predicted with its share as the score.

Defined results: null texts and texts without a letter are ``und`` with score 0, and so is everything when there is no
training text; ties go to the first language by code point; repeated rows are labelled alike; an empty table gives
an empty result; other columns of the input are ignored.
"""

from __future__ import annotations

import re
import zlib
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from simreuse.llm.hashing import slices, words
from simreuse.llm.text import words as word_column
from simreuse.session import ship

SEQ = 64
BITS = 15
UND = "und"
WORD = re.compile("[^\x20\x09-\x0d]+")


def has_letter(word: str) -> bool:
    return any(map(str.isalpha, word))


def core(word: str) -> str:
    """The lower-cased word without what surrounds its first and last letter."""
    if not (word[:1].isalpha() and word[-1:].isalpha()):
        at = [i for i, c in enumerate(word) if c.isalpha()]
        word = word[at[0] : at[-1] + 1] if at else ""
    return word.lower()


def features(w: str, lexicon: dict[str, tuple[int, ...]]) -> list[int]:
    """Hashed feature numbers of a word's core; lexicon entries have numbers of their own at the end of the table."""
    named = [f"={w}"] + [f"<{w[:k]}" for k in (1, 2, 3)] + [f"{w[-k:]}>" for k in (1, 2, 3)]
    named += [w[i : i + 2] for i in range(len(w) - 1)] + [w[i : i + 3] for i in range(len(w) - 2)]
    return [zlib.crc32(x.encode()) & ((1 << BITS) - 1) for x in named] + [(1 << BITS) + k for k in lexicon.get(w, ())]


def forward_backward(scores: np.ndarray, mask: np.ndarray, transitions: np.ndarray, start: np.ndarray):
    """Posteriors (sequences, steps, labels), expected transitions and the log-normaliser, for padded sequences."""
    n, steps, _ = scores.shape
    top = scores.max(2, keepdims=True)
    e, a = np.exp(scores - top), np.exp(transitions)
    alpha, norm = np.empty_like(e), np.ones((n, steps))
    now = np.exp(start)[None] * e[:, 0]
    for t in range(steps):
        if t:
            now = np.where(mask[:, t, None], (alpha[:, t - 1] @ a) * e[:, t], alpha[:, t - 1])
        norm[:, t] = now.sum(1)
        alpha[:, t] = now / norm[:, t, None]
    beta = np.ones_like(e)
    expected = np.zeros_like(a)
    for t in range(steps - 2, -1, -1):
        ahead = e[:, t + 1] * beta[:, t + 1] / norm[:, t + 1, None]
        beta[:, t] = np.where(mask[:, t + 1, None], ahead @ a.T, beta[:, t + 1])
        m = mask[:, t + 1]
        expected += a * (alpha[m, t].T @ ahead[m])
    log_z = (np.log(norm) * mask).sum() + (top[:, :, 0] * mask).sum()
    return alpha * beta, expected, log_z


@dataclass
class Field:
    """A trained field: emission weights by feature, transitions and start scores between ``labels``."""

    labels: list[str]
    lexicon: dict[str, tuple[int, ...]]
    weights: np.ndarray
    transitions: np.ndarray
    start: np.ndarray

    def emissions(self, cores: list[str]) -> np.ndarray:
        """(cores, labels): summed weights of the features of each."""
        lists = [features(w, self.lexicon) for w in cores]
        first = np.cumsum([0, *map(len, lists)])[:-1]
        return np.add.reduceat(self.weights[[x for f in lists for x in f]], first, axis=0)


def train(texts: list[tuple[str, list[str]]], lexicon: dict[str, tuple[int, ...]], labels: list[str], rounds: int = 40, rate: float = 0.1, decay: float = 1e-4, sample_words: int = 15_000, seed: int = 3) -> Field:
    """Fit a field to (language, words) pairs by Adam on all sequences at once; a language stops at ``sample_words``."""
    rng = np.random.Generator(np.random.PCG64(seed))
    k, number = len(labels), {x: i for i, x in enumerate(labels)}
    runs: list[tuple[int, list[str]]] = []
    for lang, ws in texts:
        runs += [(number[lang], ws[i : i + SEQ]) for i in range(0, len(ws), SEQ)]
    rng.shuffle(runs)
    sequences, size, used = [], 0, np.zeros(k, np.int64)
    for i, (lang, ws) in enumerate(runs):
        if used[lang] >= sample_words:
            continue
        if i % 2 and i + 1 < len(runs):
            other, more = runs[i + 1]
            a, b = rng.integers(1, len(ws) + 1), rng.integers(1, len(more) + 1)
            ws, tags = (ws[:a] + more[:b])[:SEQ], ([lang] * a + [other] * b)[:SEQ]
        else:
            tags = [lang] * len(ws)
        sequences.append((ws, tags))
        used += np.bincount(tags, minlength=k)
        size += len(ws)
    vocabulary = {w: i for i, w in enumerate(dict.fromkeys(w for ws, _ in sequences for w in ws))}
    lists = [features(core(w), lexicon) for w in vocabulary]
    flat, owner = np.concatenate([np.array(x) for x in lists]), np.repeat(np.arange(len(lists)), [len(x) for x in lists])
    first = np.concatenate([[0], np.cumsum([len(x) for x in lists])[:-1]])
    ids, tags = np.zeros((len(sequences), SEQ), np.int64), np.zeros((len(sequences), SEQ), np.int64)
    mask = np.zeros((len(sequences), SEQ), bool)
    for i, (ws, t) in enumerate(sequences):
        ids[i, : len(ws)], tags[i, : len(ws)], mask[i, : len(ws)] = [vocabulary[w] for w in ws], t, True
    truth = np.eye(k)[tags] * mask[:, :, None]
    pairs = np.einsum("nti,ntj->ij", truth[:, :-1], truth[:, 1:])
    size_w = ((1 << BITS) + k, k)
    p = [np.zeros(size_w), np.zeros((k, k)), np.zeros(k)]
    m, v = [np.zeros_like(x) for x in p], [np.zeros_like(x) for x in p]
    for step in range(1, rounds + 1):
        of_word = np.add.reduceat(p[0][flat], first, axis=0)
        post, expected, _ = forward_backward(of_word[ids], mask, p[1], p[2])
        wrong = ((truth - post) * mask[:, :, None]).reshape(-1, k)
        by_word = np.stack([np.bincount(ids.ravel(), wrong[:, j], len(lists)) for j in range(k)], 1)
        by_feature = np.stack([np.bincount(flat, by_word[owner, j], size_w[0]) for j in range(k)], 1)
        grads = [by_feature / size, (pairs - expected) / size, (truth[:, 0] - post[:, 0]).sum(0) / size]
        for i, g in enumerate(grads):
            g = g - decay * p[i]
            m[i] = 0.9 * m[i] + 0.1 * g
            v[i] = 0.99 * v[i] + 0.01 * g * g
            p[i] = p[i] + rate * (m[i] / (1 - 0.9**step)) / (np.sqrt(v[i] / (1 - 0.99**step)) + 1e-8)
    return Field(labels, lexicon, *p)


def fit(docs: DataFrame, sample_docs: int = 120, sample_words: int = 15_000, share: float = 2e-4) -> Field | None:
    """Train on documents with text and lang. The lexicon counts all of them; the weights see the sample."""
    known = docs.select("text", "lang").where("text is not null and lang is not null")
    counts = known.select("lang", F.explode(F.transform(word_column(F.col("text")), F.lower)).alias("w")).groupBy("lang", "w").count()
    sizes = known.select("lang", F.size(word_column(F.col("text"))).alias("n")).groupBy("lang").agg(F.sum("n").alias("n"), F.count("*").alias("docs")).collect()
    totals, counts_of = {r["lang"]: r["n"] for r in sizes if r["n"]}, {r["lang"]: r["docs"] for r in sizes}
    labels = sorted(totals)
    if not labels:
        return None
    enough = F.coalesce(*[F.when(F.col("lang") == x, F.col("count") >= share * n) for x, n in totals.items()])
    lexicon: dict[str, tuple[int, ...]] = {}
    for r in counts.where(enough).collect():  # at most 1 / share words of each language
        if has_letter(r["w"]):
            w = core(r["w"])
            lexicon[w] = tuple(sorted({*lexicon.get(w, ()), labels.index(r["lang"])}))
    # A seeded share of each language, a little more than the sample, so that what is collected does not grow.
    h = F.pmod(F.xxhash64("doc_id", "text"), F.lit(1 << 30))
    drawn = F.coalesce(*[F.when(F.col("lang") == x, h < F.lit(int(min(1.0, (2 * sample_docs + 20) / counts_of[x]) * (1 << 30)))) for x in labels])
    texts, taken = [], dict.fromkeys(labels, 0)
    for r in sorted(docs.where("text is not null and lang is not null").where(drawn).select(h.alias("h"), "text", "lang").collect()):
        ws = [w for w in WORD.findall(r["text"]) if has_letter(w)]
        if ws and taken[r["lang"]] < sample_docs:
            taken[r["lang"]] += 1
            texts.append((r["lang"], ws))
    return train(texts, lexicon, labels, sample_words=sample_words) if texts else None


class Labeller:
    """Labels texts with a field; remembers the scores of words up to a bound."""

    most = 400_000

    def __init__(self, field: Field):
        self.field, self.known, self.table = field, {}, np.zeros((0, len(field.labels)), np.float32)

    def rows(self, words: list[str]) -> np.ndarray:
        """The table row of each word, -1 for words without a letter."""
        cores = [core(w) for w in words]
        if len(self.known) > self.most:
            self.known, self.table = {}, self.table[:0]
        new = [w for w in dict.fromkeys(cores) if w and w not in self.known]
        if new:
            self.known.update(zip(new, range(len(self.known), len(self.known) + len(new))))
            self.table = np.concatenate([self.table, self.field.emissions(new).astype(np.float32)])
        return np.array([self.known[w] if w else -1 for w in cores])

    def posteriors(self, text: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """Offsets of the letter words of all rows and their posteriors."""
        k = len(self.field.labels)
        ends, flat = words(text)
        if not len(flat):
            return np.zeros(len(text) + 1, np.int64), np.zeros((0, k))
        coded = flat.dictionary_encode()
        rows = self.rows(coded.dictionary.to_pylist())
        letters, table = rows >= 0, self.table[rows] if len(self.table) else np.zeros((len(rows), k))
        which = coded.indices.to_numpy(zero_copy_only=False)
        kept = letters[which]
        ends = np.concatenate([[0], np.cumsum(kept)])[ends]
        scores = table[which[kept]]
        n = np.diff(ends)
        per = -(-n // SEQ)
        total = int(per.sum())
        if not total:
            return ends, np.zeros((0, k))
        first = np.cumsum(per) - per
        at = np.arange(len(scores)) - np.repeat(ends[:-1], n)
        seq, pos = np.repeat(first, n) + at // SEQ, at % SEQ
        padded, mask = np.zeros((total, SEQ, k)), np.zeros((total, SEQ), bool)
        padded[seq, pos], mask[seq, pos] = scores, True
        post, _, _ = forward_backward(padded, mask, self.field.transitions, self.field.start)
        return ends, post[seq, pos]


def predict(docs: DataFrame, field: Field | None) -> DataFrame:
    """doc_id, lang_pred, score of every row."""
    ids = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    if field is None:
        return ids.select("doc_id", F.lit(UND).alias("lang_pred"), F.lit(0.0).alias("score"))
    ship(docs.sparkSession)
    sent = docs.sparkSession.sparkContext.broadcast(field)  # of fixed size: hashed weights and the bounded lexicon

    def run(batches):
        labeller = Labeller(sent.value)
        names = np.array(sent.value.labels)
        for b in slices(batches, "text", 2 << 20):
            ends, post = labeller.posteriors(b.column(1))
            sums = np.stack([np.concatenate([[0.0], np.cumsum(post[:, j])]) for j in range(len(names))], 1)
            mass = sums[ends[1:]] - sums[ends[:-1]]
            n = np.diff(ends)
            best = mass.argmax(1)
            score = np.clip(np.where(n > 0, mass[np.arange(len(best)), best] / np.maximum(n, 1), 0.0), 0.0, 1.0)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(np.where(n > 0, names[best], UND).tolist()), pa.array(score)], ["doc_id", "lang_pred", "score"])

    return ids.mapInArrow(run, "doc_id long, lang_pred string, score double")
