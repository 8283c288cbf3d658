"""Quality by Bradley-Terry ranking: scores learned from preference pairs.

A document's worth is linear in features of its whole text.  For a pair of a good
and a bad document the model says that the good one wins with probability
sigmoid(worth difference); the weights minimise the logistic loss over the feature
differences of such pairs.  A logistic curve over the worth, fitted on a fold that
the weights have not seen, turns it into the probability of label 1.

Features are sums of flat pieces: each measure of the text is cut at its sample
quantiles, so a measure may be best in the middle of its range.

Learning uses up to about ``MOST_DOCS`` documents of each label (by hash of doc_id)
outside the held-out fifth and ``PAIRS`` pairs of them.

Defined results: null and empty texts have measures of zero and are scored by them;
without labels of both kinds every score is the share of label 1 (0 without labels);
held-out labels change no score; a very long text is measured whole;
repeated rows are scored alike; extra columns pass through.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from netrecur.llm.common import annotate, held_out, slices, stage, table, text_bytes, thin
from netrecur.llm.fitting import fit_logistic, labelled, marked_share, sigmoid

MOST_DOCS = 10_000
PAIRS = 40_000
PIECES = 8
CALIBRATION_FOLD = 4

_CLASSES = np.zeros(256, np.int64)  # 0: other ASCII marks
_CLASSES[0x61:0x7B], _CLASSES[0x41:0x5B], _CLASSES[0x30:0x3A], _CLASSES[0x80:] = 1, 2, 3, 4
_CLASSES[[0x20, 0x09, 0x0D]], _CLASSES[0x0A] = 5, 6
_CLASSES[[ord(c) for c in ".,;:?'\"-()"]] = 7
_CLASSES[[ord(c) for c in "!"]], _CLASSES[[ord(c) for c in "|<>{}[]/\\=_"]], _CLASSES[[ord(c) for c in "#$%&*@^~+"]] = 8, 9, 10
MEASURES = 24


def measures(text: bytes) -> np.ndarray:
    """Shares of character classes, and how long, varied and repetitive words and lines are."""
    out = np.zeros(MEASURES)
    if not text:
        return out
    size = len(text)
    out[:11] = np.bincount(_CLASSES[np.frombuffer(text, np.uint8)], minlength=11) / size
    words, lines = text.split(), [x for x in text.split(b"\n") if x.strip()]
    n = len(words)
    kinds = set(words)
    out[11], out[12] = np.log1p(size), np.log1p(n)
    if n:
        out[13] = sum(map(len, words)) / n
        out[14] = len(kinds) / n
        out[15] = np.log(len(kinds)) / np.log(n) if n > 1 else 1
        out[16] = sum(len(set(words[i : i + 100])) for i in range(0, n, 100)) / n
        out[17] = max(map(len, kinds))
        repeats = sum(a == b for a, b in zip(words, words[1:], strict=False))
        out[18] = repeats / n
        out[19] = sum(map(len, kinds)) / len(kinds)
    if lines:
        out[20] = len(set(lines)) / len(lines)
        out[21] = np.log1p(size / len(lines))
        out[22] = sum(x.rstrip()[-1:] in (b".", b"?", b":", b'"') for x in lines) / len(lines)
        out[23] = np.log1p(len(lines))
    return out


class Ranking:
    """Cuts of the measures, Bradley-Terry weights of the pieces, and the curve to a probability."""

    def __init__(self, cuts: list[np.ndarray], weights: np.ndarray, curve: np.ndarray):
        self.cuts, self.weights, self.curve = cuts, weights, curve

    def pieces(self, x: np.ndarray) -> np.ndarray:
        return np.hstack([(x[:, i : i + 1] > c[None, :]).astype(float) for i, c in enumerate(self.cuts)])

    def worth(self, x: np.ndarray) -> np.ndarray:
        return self.pieces(x) @ self.weights

    def score(self, x: np.ndarray) -> np.ndarray:
        return sigmoid(self.curve[0] + self.curve[1] * self.worth(x))


def _measured(batches):
    for batch in batches:
        for some in slices(batch, "text"):
            rows = [measures(t).tolist() for t in text_bytes(some.column("text"))]
            yield pa.RecordBatch.from_arrays([some.column("doc_id"), pa.array(rows, pa.list_(pa.float64())), some.column("label"), some.column("fold")], names=["doc_id", "x", "label", "fold"])


def fit(docs: DataFrame, labels: DataFrame, label: str = "quality", most: int = MOST_DOCS) -> Ranking | float:
    """A ranking, or the constant score where the labels are all alike."""
    sample = labelled(docs, labels, label, most).select(F.col("doc_id").cast("long").alias("doc_id"), "text", "label", "fold")
    # At most about 2 * ``most`` rows of MEASURES numbers reach the driver.
    rows = sample.mapInArrow(_measured, "doc_id long, x array<double>, label int, fold int").toPandas().sort_values("doc_id")
    share = marked_share(labels, label)
    own = rows[rows["fold"] != CALIBRATION_FOLD]
    if len(set(own["label"])) < 2:
        return share
    x, y = np.array(own["x"].tolist()), own["label"].to_numpy()
    cuts = [np.unique(np.quantile(x[:, i], np.arange(1, PIECES) / PIECES)) for i in range(MEASURES)]
    tails = [np.unique(np.quantile(x[y == 0, i], np.arange(1, PIECES) / PIECES)) for i in range(MEASURES)]
    model = Ranking([np.unique(np.concatenate([a, b])) for a, b in zip(cuts, tails, strict=True)], np.zeros(0), np.array([0.0, 1.0]))
    parts = model.pieces(x)
    random = np.random.default_rng(0)
    good, bad = np.flatnonzero(y == 1), np.flatnonzero(y == 0)
    pairs = min(PAIRS, 20 * len(y))
    difference = parts[random.choice(good, pairs)] - parts[random.choice(bad, pairs)]
    # Every pair is read both ways round, which keeps the fit free of an offset.
    model.weights = fit_logistic(np.vstack([difference, -difference]), np.repeat([1.0, 0.0], pairs), ridge=pairs / 2000)
    rest = rows[rows["fold"] == CALIBRATION_FOLD]
    if len(set(rest["label"])) < 2:
        rest = own
    worth, truth = model.worth(np.array(rest["x"].tolist())), rest["label"].to_numpy()
    model.curve = fit_logistic(np.column_stack([np.ones(len(worth)), worth]), truth, ridge=1e-3)
    model.curve[0] += np.log(max(share, 1e-6) / max(1 - share, 1e-6)) - np.log(truth.mean() / (1 - truth.mean()))
    return model


def score(docs: DataFrame, model: Ranking | float) -> tuple[DataFrame, str]:
    """``docs`` with a quality score between 0 and 1, and that column's name."""

    def compute(batch):
        if isinstance(model, float):
            return [pa.array(np.full(batch.num_rows, model))]
        return [pa.array(model.score(np.array([measures(t) for t in text_bytes(batch.column("text"))])))]

    scored, (name,) = annotate(docs, compute, "score double")
    return scored, name


def best_share(docs: DataFrame, model: Ranking | float, keep: float) -> DataFrame:
    """The documents whose score is at or over the (1 - ``keep``) quantile of all scores."""
    scored, name = score(docs, model)
    scored = stage(scored, "quality")
    cut = scored.approxQuantile(name, [1 - keep], 0.001)
    return scored.where(F.col(name) >= cut[0]).drop(name) if cut else scored.drop(name)


def op8_quality(spark, sf_dir: str) -> DataFrame:
    docs = thin(table(spark, sf_dir, "documents"), "doc_id", "text")
    scored, name = score(docs, fit(docs, table(spark, sf_dir, "labels")))
    return scored.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), F.col(name).alias("score"), (F.col(name) >= 0.3).cast("int").alias("predicted"))
