"""Small model fitting for the learned operators: bounded samples, logistic loss, labels."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from netrecur.llm.common import held_out, stage, thin


def sigmoid(x: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(x, -40, 40)))


def fit_logistic(x: np.ndarray, y: np.ndarray, ridge: float = 1e-2, rounds: int = 30) -> np.ndarray:
    """Weights of logistic regression by Newton steps; give ``x`` a column of ones for an intercept."""
    w = np.zeros(x.shape[1])
    penalty = ridge * np.eye(x.shape[1])
    for _ in range(rounds):
        p = sigmoid(x @ w)
        step = np.linalg.solve((x * (p * (1 - p))[:, None]).T @ x + penalty, x.T @ (y - p) - ridge * w)
        w += step
        if np.abs(step).max() < 1e-6:
            break
    return w


def fit_logistic_rows(rows: DataFrame, features, width: int, ridge: float = 1e-2, rounds: int = 30) -> np.ndarray:
    """``fit_logistic`` over all rows of a staged table, however many: each step's sums are taken where the rows are.

    ``features(batch)`` gives the ``width`` columns of an Arrow batch that has a ``label``.
    """
    w = np.zeros(width)

    def sums(batches):
        total = np.zeros(width + width * width)
        for batch in batches:
            x, y = features(batch), batch.column("label").to_numpy()
            p = sigmoid(x @ w)
            total[:width] += x.T @ (y - p)
            total[width:] += ((x * (p * (1 - p))[:, None]).T @ x).ravel()
        yield pa.RecordBatch.from_arrays([pa.array([total.tolist()], pa.list_(pa.float64()))], names=["sums"])

    for _ in range(rounds):
        # One row per task.
        total = np.sum([r["sums"] for r in rows.mapInArrow(sums, "sums array<double>").collect()], axis=0)
        step = np.linalg.solve(total[width:].reshape(width, width) + ridge * np.eye(width), total[:width] - ridge * w)
        w = w + step
        if np.abs(step).max() < 1e-6:
            break
    return w


def share(key: F.Column, fraction: F.Column) -> F.Column:
    """A fixed pseudo-random share of the rows, chosen by hash of ``key``."""
    return F.pmod(F.xxhash64(key.cast("string"), F.lit("sample")), F.lit(1 << 30)) < fraction * (1 << 30)


#: Labelled ids that one broadcast may hold.
BLOCK_IDS = 1_000_000


def marks_of(labels: DataFrame, label: str) -> DataFrame:
    """(doc_id, label) of the documents that may be learned from; of several label rows the largest counts."""
    marks = thin(labels, "doc_id", label).where(f"doc_id is not null and {label} in (0, 1)").groupBy("doc_id").agg(F.max(label).cast("int").alias("label"))
    return marks.where(~held_out(F.col("doc_id")))


def marked_share(labels: DataFrame, label: str) -> float:
    """Share of label 1 among the documents that may be learned from; 0 without any."""
    return float(marks_of(labels, label).agg(F.avg("label")).first()[0] or 0)


def _fold() -> F.Column:
    return (F.crc32(F.col("doc_id").cast("string").cast("binary")) % 5).cast("int").alias("fold")


def all_labelled(docs: DataFrame, labels: DataFrame, label: str) -> DataFrame:
    """(doc_id, text, label, fold) of every row that may be learned from.

    Ids are broadcast in blocks of about ``BLOCK_IDS`` by hash, with one scan of the
    documents for each, so no text is shuffled.
    """
    marks = stage(marks_of(labels, label).withColumnRenamed("doc_id", "marked_id"), "marks")
    blocks = max(1, -(-marks.count() // BLOCK_IDS))
    found = None
    for block in range(blocks):
        ids = marks.where(F.pmod(F.xxhash64(F.col("marked_id").cast("string"), F.lit("block")), F.lit(blocks)) == block)
        some = thin(docs, "doc_id", "text").join(F.broadcast(ids), F.col("doc_id") == F.col("marked_id")).select("doc_id", "text", "label", _fold())
        found = some if found is None else found.unionByName(some)
    return found


def labelled(docs: DataFrame, labels: DataFrame, label: str, most: int) -> DataFrame:
    """(doc_id, text, label, fold) of rows that may be learned from, about ``most`` of each class.

    ``fold`` is 1 to 4; documents with fold 0 are held out.  A document with several
    label rows takes the largest label.  The sample is chosen by hash of doc_id.
    """
    marks = marks_of(labels, label)
    counts = {r["label"]: r["n"] for r in marks.groupBy("label").agg(F.count(F.lit(1)).alias("n")).collect()}
    fraction = F.when(F.col("label") == 1, min(1.0, most / counts.get(1, 1))).otherwise(min(1.0, most / counts.get(0, 1)))
    marks = marks.where(share(F.col("doc_id"), fraction)).withColumnRenamed("doc_id", "marked_id")
    # At most about 2 * ``most`` ids: a proven bound for the broadcast.
    chosen = thin(docs, "doc_id", "text").join(F.broadcast(marks), F.col("doc_id") == F.col("marked_id"))
    return chosen.select("doc_id", "text", "label", _fold())
