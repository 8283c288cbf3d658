"""Toxicity by class-conditional Kneser-Ney models.

One interpolated bigram model for toxic and one for ordinary text.  A bigram's share
in its context backs off to the class's own word share, and that to continuation
counts (how many different words precede a word) that both classes share.  Counts are
numbers of documents, so a line repeated in one text counts once.

What is discounted of a class's count goes to the shared lower level.  The discount is
what chance may explain: the count that the pooled rate of both classes predicts,
``LEAST_Z`` of its standard errors more, and at least ``DISCOUNT`` documents, at every
size of the input.  So a rare expression is left to the shared counts on both sides and
says nothing, and every conditional sums to 1.  Only the words and bigrams that rise
above their discount make the two models differ, and only these are broadcast.

The score compares the two log-likelihoods per word; a logistic curve fitted on a
fold that the models have not seen turns it into a probability.

The models count every toxic and ordinary labelled document outside the held-out
fifth and the calibration fold; the curve is fitted on every labelled document of that
fold, whose Newton steps are summed where the documents are.

Defined results: null and empty texts and texts without letters have no evidence
and get the score of a text whose two likelihoods are equal; without labels of
both classes every score is the share of toxic labels (0 if there are none);
held-out labels change no score; repeated rows are scored alike; a very long text is
scored whole; an empty table gives an empty result; extra columns pass through.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from netrecur.llm.common import FOLD, annotate, collected, hashed_words, held_out, mix64, near_ids, slices, stage, table, text_bytes, thin
from netrecur.llm.fitting import all_labelled, fit_logistic_rows, labelled, marked_share, sigmoid

LEAST_Z = 5.0
DISCOUNT = 3.0
CALIBRATION_FOLD = 4

#: Letters: a-z, A-Z and all bytes over 0x7F.
_LETTERS = np.zeros(256, bool)
_LETTERS[0x41:0x5B] = _LETTERS[0x61:0x7B] = _LETTERS[0x80:] = True
_START = np.uint64(0x5851F42D4C957F2D)


def tokens(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Word hashes, hash of the word before each (a start mark for the first), bigram hashes, words per text."""
    words, counts = hashed_words(texts, _LETTERS, FOLD)
    before = np.concatenate([[_START], words[:-1]]) if len(words) else words
    firsts = (np.cumsum(counts) - counts)[counts > 0]
    before[firsts] = _START
    return words, before, pair_codes(before, words), counts


def pair_codes(before: np.ndarray, words: np.ndarray) -> np.ndarray:
    with np.errstate(over="ignore"):
        return mix64(before * np.uint64(0x9E3779B97F4A7C15) + words)


def _count(batches):
    """Words (no ``before``) and bigrams of a slice with the number of toxic and ordinary documents that have them."""
    for batch in batches:
        for some in slices(batch, "text"):
            words, before, pairs, counts = tokens(text_bytes(some.column("text")))
            owner, toxic = np.repeat(np.arange(len(counts)), counts), some.column("label").to_numpy()
            for of_pair, keys in ((False, words), (True, pairs)):
                order = np.lexsort((owner, keys))
                k, d = keys[order], owner[order]
                once = np.ones(len(k), bool)
                once[1:] = (k[1:] != k[:-1]) | (d[1:] != d[:-1])
                order = order[once]
                _, first, inverse = np.unique(keys[order], return_index=True, return_inverse=True)
                t = np.bincount(inverse, toxic[owner[order]], len(first)).astype(np.int64)
                o = np.bincount(inverse, minlength=len(first)) - t
                at = order[first]
                context = pa.array(before[at].view(np.int64)) if of_pair else pa.nulls(len(at), pa.int64())
                yield pa.RecordBatch.from_arrays([context, pa.array(words[at].view(np.int64)), pa.array(t), pa.array(o)], names=["before", "word", "t", "o"])


class Models:
    """What sets the two models apart: log P(toxic) - log P(ordinary), kept where a class has counts of its own.

    ``base`` is the ratio of a word that both sides leave to the shared counts.
    """

    def __init__(self, base: float, words: tuple, contexts: tuple, pairs: tuple):
        self.base, self.words, self.contexts, self.pairs = base, words, contexts, pairs

    @staticmethod
    def _find(table: tuple[np.ndarray, np.ndarray], wanted: np.ndarray, default: float) -> tuple[np.ndarray, np.ndarray]:
        keys, ratios = table
        if not len(keys):
            return np.full(len(wanted), default), np.zeros(len(wanted), bool)
        at = np.minimum(np.searchsorted(keys, wanted), len(keys) - 1)
        hit = keys[at] == wanted
        return np.where(hit, ratios[at], default), hit

    def word_ratios(self, words: np.ndarray, before: np.ndarray, pairs: np.ndarray) -> np.ndarray:
        """One ratio per word: of its bigram if a class counts it, else of the back-off weights and the word."""
        single, _ = self._find(self.words, words.view(np.int64), self.base)
        weight, _ = self._find(self.contexts, before.view(np.int64), 0.0)
        double, hit = self._find(self.pairs, pairs.view(np.int64), 0.0)
        return np.where(hit, double, weight + single)

    def ratios(self, texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """Sum of the ratios over each text, and its number of words."""
        words, before, pairs, counts = tokens(texts)
        if not len(words):
            return np.zeros(len(texts)), counts
        return np.bincount(np.repeat(np.arange(len(texts)), counts), self.word_ratios(words, before, pairs), len(texts)), counts


def _sorted(keys: np.ndarray, ratios: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    order = np.argsort(keys)
    return keys[order], ratios[order]


def _discount(own: F.Column, pooled: F.Column) -> F.Column:
    """The part of a class's count that goes to the shared lower level; ``pooled`` is what the common rate predicts."""
    return F.least(own, F.greatest(F.lit(DISCOUNT), pooled + LEAST_Z * F.sqrt(pooled)))


def train(rows: DataFrame) -> Models:
    """Both models from all (text, label) rows."""
    counted = rows.select("text", "label").mapInArrow(_count, "before long, word long, t long, o long")
    counted = stage(counted.groupBy("before", "word").agg(F.sum("t").alias("t"), F.sum("o").alias("o")), "expressions")
    sums = {bool(r["single"]): r for r in counted.groupBy(F.col("before").isNull().alias("single")).agg(F.sum("t").cast("double").alias("t"), F.sum("o").cast("double").alias("o"), F.count(F.lit(1)).alias("kinds")).collect()}
    if not sums:
        none = np.zeros(0, np.int64), np.zeros(0)
        return Models(0.0, none, none, none)
    total = {c: max(sums[True][c], 1.0) for c in "to"}
    both = F.col("t") + F.col("o")

    # Bigrams with counts of their own in a class.  Only counts over the least discount can
    # rise, and only their contexts' totals are needed.
    bigrams = counted.where("before is not null")
    frequent = stage(bigrams.where((F.col("t") > DISCOUNT) | (F.col("o") > DISCOUNT)), "bigrams")
    contexts = stage(frequent.select(F.col("before").alias("context")).distinct(), "contexts")
    sizes = near_ids(bigrams, "before", contexts).groupBy(F.col("before").alias("context")).agg(F.sum("t").alias("n_t"), F.sum("o").alias("n_o"))
    excess = {c: (F.col(c) - _discount(F.col(c), both * (F.col(f"n_{c}") / (F.col("n_t") + F.col("n_o"))))).alias(f"x_{c}") for c in "to"}
    rising = stage(frequent.join(sizes, F.col("before") == F.col("context")).select("before", "word", "n_t", "n_o", *excess.values()).where("x_t > 0 or x_o > 0"), "rising")

    # Words that rise themselves or end a rising bigram, and how many words precede each of them, over both classes.
    over = {c: (F.col(c) - _discount(F.col(c), both * (total[c] / (total["t"] + total["o"])))).alias(f"x_{c}") for c in "to"}
    singles = counted.where("before is null").select("word", *over.values())
    wanted = stage(singles.where("x_t > 0 or x_o > 0").select("word").unionByName(rising.select("word")).distinct().withColumnRenamed("word", "own"), "words")
    kinds = near_ids(bigrams, "word", wanted).groupBy("word").agg(F.count(F.lit(1)).alias("kinds"))
    words = collected(near_ids(singles, "word", wanted).join(kinds, "word").select("word", "x_t", "x_o", "kinds"))
    pairs = collected(rising)
    rest = {c: 1 - words[f"x_{c}"].sum() / total[c] for c in "to"}
    shared = words["kinds"] / (sums[False]["kinds"] + 1)
    share = {c: words[f"x_{c}"] / total[c] + rest[c] * shared for c in "to"}

    places = np.argsort(words["word"])
    at = places[np.searchsorted(words["word"], pairs["word"], sorter=places)] if len(pairs["word"]) else np.zeros(0, np.int64)
    heads, of = np.unique(pairs["before"], return_inverse=True)
    weight, bigram = {}, {}
    for c in "to":
        own = pairs[f"x_{c}"] / np.maximum(pairs[f"n_{c}"], 1)
        weight[c] = 1 - np.bincount(of, own, len(heads))
        bigram[c] = own + weight[c][of] * share[c][at] if len(at) else np.zeros(0)
    codes = pair_codes(pairs["before"].view(np.uint64), pairs["word"].view(np.uint64)).view(np.int64)
    return Models(
        float(np.log(rest["t"] / rest["o"])),
        _sorted(words["word"], np.log(share["t"] / share["o"])),
        _sorted(heads, np.log(weight["t"] / weight["o"])),
        _sorted(codes, np.log(bigram["t"] / bigram["o"])),
    )


def _evidence(total: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """What the curve sees: the ratio per word and how far chance carries it at this length."""
    n = np.maximum(counts, 1)
    return np.column_stack([np.ones(len(n)), total / n, total / np.sqrt(n), np.where(counts > 0, np.log1p(counts), 0)])


def fit(docs: DataFrame, labels: DataFrame, label: str = "toxic", most: int | None = None):
    """(models, curve) or, without both classes, (None, constant score).

    The curve sees all of its fold, or with ``most`` a sample of about so many rows of each class over all folds.
    """
    marked = all_labelled(docs, labels, label)
    rows = marked.where(F.col("fold") != CALIBRATION_FOLD)
    seen = {r["label"] for r in rows.select("label").distinct().collect()}
    marks = marked_share(labels, label)
    if seen != {0, 1}:
        return None, marks
    models = train(rows)
    shared = docs.sparkSession.sparkContext.broadcast(models)

    def measure(batches):
        for batch in batches:
            for some in slices(batch, "text"):
                total, counts = shared.value.ratios(text_bytes(some.column("text")))
                yield pa.RecordBatch.from_arrays([pa.array(total), pa.array(counts, pa.int64()), some.column("label")], names=["total", "n", "label"])

    known = marked if most is None else labelled(docs, labels, label, most)
    measured = stage(known.where(F.col("fold") == CALIBRATION_FOLD).select("text", "label").mapInArrow(measure, "total double, n long, label int"), "measured")
    # The fold may hold the classes in other shares than the labels do; weigh the curve's offset back.
    mean = measured.agg(F.avg("label")).first()[0]
    if mean is None or not 0 < mean < 1:
        return shared, np.array([np.log(max(marks, 1e-6) / max(1 - marks, 1e-6)), 1.0, 0, 0])
    curve = fit_logistic_rows(measured, lambda batch: _evidence(batch.column("total").to_numpy(), batch.column("n").to_numpy()), 4, ridge=0.1)
    curve[0] += np.log(marks / (1 - marks)) - np.log(mean / (1 - mean))
    return shared, curve


def score(docs: DataFrame, model) -> tuple[DataFrame, str]:
    """``docs`` with a toxicity score between 0 and 1, and that column's name."""
    shared, curve = model

    def compute(batch):
        if shared is None:
            return [pa.array(np.full(batch.num_rows, curve))]
        total, counts = shared.value.ratios(text_bytes(batch.column("text")))
        return [pa.array(sigmoid(_evidence(total, counts) @ curve))]

    scored, (name,) = annotate(docs, compute, "score double")
    return scored, name


def drop_toxic(docs: DataFrame, labels: DataFrame, threshold: float = 0.5) -> DataFrame:
    """``docs`` without rows that score ``threshold`` or more."""
    scored, name = score(docs, fit(docs, labels))
    return scored.where(F.col(name) < threshold).drop(name)


def op10_toxicity(spark, sf_dir: str) -> DataFrame:
    docs = thin(table(spark, sf_dir, "documents"), "doc_id", "text")
    scored, name = score(docs, fit(docs, table(spark, sf_dir, "labels")))
    return scored.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), F.col(name).alias("score"), (F.col(name) >= 0.5).cast("int").alias("predicted"))
