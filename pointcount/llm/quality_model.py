"""Quality classifier: regularised quadratic discriminant over transformed document statistics (operator 3).

Moments of the statistics of each class are summed over all labelled rows that may be learnt from, so the fit is
two small aggregations and what reaches the driver is two means and two covariance matrices, whatever the input.
Class covariances are shrunk towards their pooled form and a ridge; Cholesky factors are computed once, shipped with
the tasks, and scores come from the difference of log-densities (Mahalanobis terms and log-determinants).

Defined results: null or empty text: the statistics of an empty text, scored like any other; null doc_id: kept, not
held out, never learnt from; repeated rows: one result each, and each counts in the fit if its label joins; repeated
labels of a document that contradict each other: it counts as good; no labels, or one class only: every score is 0.5.
"""

from __future__ import annotations

import math
from operator import eq

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import among, id_text, per_batch, saved, utf8

STATISTICS = ["log_words", "word_len", "upper", "shout", "symbols", "marks", "digits", "variety", "stutter", "top_word", "line_words", "dup_lines"]
_UPPER = bytes(range(65, 91))
_DIGITS = bytes(range(48, 58))
_MARKS = b".,;:?'\"()-"


def statistics(text: bytes) -> list[float]:
    """Transformed statistics of a text: shares on a log-odds-like scale, counts on a log scale."""
    words = text.split()
    n, size = len(words), max(1, len(text))
    lines = text.split(b"\n")
    share = lambda drop: math.log((len(text) - len(text.translate(None, drop)) + 0.5) / (size + 20))
    counts: dict[bytes, int] = {}
    for w in words:
        counts[w] = counts.get(w, 0) + 1
    most = max(counts.values(), default=0)
    stutter = sum(map(eq, words, words[1:])) if n > 1 else 0
    repeated = len(lines) - len(set(lines))
    return [
        math.log1p(n),
        math.log((len(text) - n + 1) / (n + 1)),
        share(_UPPER),
        share(b"!"),
        share(b"#*$%&|<>"),
        share(_MARKS),
        share(_DIGITS),
        math.log((len(counts) + 1) / (n + 1) ** 0.85),
        math.log((stutter + 0.5) / (n + 10)),
        math.log((most + 0.5) / (n + 10)),
        math.log((n + 1) / len(lines)),
        math.log((repeated + 0.5) / (len(lines) + 2)),
    ]


def learnable(doc_id: F.Column) -> F.Column:
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 4 != 2, F.lit(False))


def with_statistics(docs: DataFrame, only=None) -> DataFrame:
    """doc_id and statistics of the documents, or of those in ``only`` (ids as sent to every task by ``sent_ids``)."""

    def run(batch: pa.RecordBatch) -> pa.RecordBatch:
        if only is not None:
            batch = batch.filter(pa.array(among(batch.column("doc_id"), only.value)))
        x = [statistics(t) for t in utf8(batch)]
        return pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(x, pa.list_(pa.float64()))], ["doc_id", "x"])

    return per_batch(id_text(docs), run, "doc_id long, x array<double>")


def moments(rows: DataFrame) -> dict[int, tuple[int, np.ndarray, np.ndarray]]:
    """label -> (n, sum, sum of outer products); a few hundred numbers from each task, summed by Spark."""
    d = len(STATISTICS)

    def run(batches):
        total: dict[int, np.ndarray] = {}
        for batch in batches:
            x = np.array(batch.column("x").to_pylist(), float).reshape(-1, d)
            y = batch.column("quality").to_numpy(zero_copy_only=False)
            for label in (0, 1):
                z = np.column_stack([np.ones(int((y == label).sum())), x[y == label]])
                total[label] = total.get(label, 0) + z.T @ z
        out = [(label, int(k), float(v)) for label, m in total.items() for k, v in enumerate(m.ravel())]
        yield pa.RecordBatch.from_pydict({"label": pa.array([o[0] for o in out], pa.int32()), "k": pa.array([o[1] for o in out], pa.int32()), "v": pa.array([o[2] for o in out], pa.float64())})

    sums = rows.select("x", F.col("quality").cast("int").alias("quality")).mapInArrow(run, "label int, k int, v double").groupBy("label", "k").agg(F.sum("v").alias("v"))
    out = {label: np.zeros((d + 1) ** 2) for label in (0, 1)}
    for r in sums.collect():  # 2 * (d + 1)^2 rows
        out[r["label"]][r["k"]] = r["v"]
    return {label: (int(round(m[0])), m.reshape(d + 1, d + 1)[0, 1:], m.reshape(d + 1, d + 1)[1:, 1:]) for label, m in out.items()}


class Discriminant:
    """Quadratic discriminant with shrinkage; ``heat`` tempers log-density differences into probabilities."""

    def __init__(self, found: dict, shrinkage: float = 0.1, ridge: float = 1e-3, heat: float = 0.5) -> None:
        self.heat, self.classes = heat, {}
        if min(n for n, _, _ in found.values()) < 2:
            return
        pooled, total = 0, sum(n for n, _, _ in found.values())
        covs = {}
        for label, (n, s, ss) in found.items():
            mean = s / n
            covs[label] = (mean, ss / n - np.outer(mean, mean))
            pooled = pooled + covs[label][1] * n / total
        for label, (mean, cov) in covs.items():
            cov = (1 - shrinkage) * cov + shrinkage * pooled
            cov = cov + np.diag(ridge + 0.02 * np.diag(pooled))
            factor = np.linalg.cholesky(cov)
            self.classes[label] = (mean, np.linalg.inv(factor), 2 * np.log(np.diag(factor)).sum())

    def score(self, x: np.ndarray) -> np.ndarray:
        if not self.classes:
            return np.full(len(x), 0.5)
        density = {}
        for label, (mean, inverse, log_det) in self.classes.items():
            z = (x - mean) @ inverse.T
            density[label] = -0.5 * ((z * z).sum(1) + log_det)
        return 1 / (1 + np.exp(-np.clip(self.heat * (density[1] - density[0]), -500, 500)))


def fit(stats: DataFrame, labels: DataFrame) -> Discriminant:
    """Learn from the labelled rows of ``stats`` whose id is not held out."""
    marks = labels.select(F.col("doc_id").cast("long").alias("doc_id"), "quality").where("quality in (0, 1) and doc_id is not null").groupBy("doc_id").agg(F.max("quality").alias("quality"))
    return Discriminant(moments(stats.where(learnable(F.col("doc_id"))).join(marks, "doc_id")))


#: The score from which a document is predicted good, of the query and the pipeline's stage alike.
GOOD = 0.7


def scored(stats: DataFrame, model: Discriminant, threshold: float = GOOD) -> DataFrame:
    def run(batch: pa.RecordBatch) -> pa.RecordBatch:
        s = model.score(np.array(batch.column("x").to_pylist(), float).reshape(-1, len(STATISTICS)))
        return pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(s, pa.float64()), pa.array((s >= threshold).astype(np.int32))], ["doc_id", "score", "predicted"])

    out = per_batch(stats.select("doc_id", "x"), run, "doc_id long, score double, predicted int")
    held = F.coalesce(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 4 == 2, F.lit(False))
    return out.select("doc_id", held.alias("held_out"), "score", "predicted")


def quality_scores(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """doc_id, held_out, score, predicted of every document."""
    stats = saved(with_statistics(docs), "quality-stats")
    return scored(stats, fit(stats, labels))


def good_documents(docs: DataFrame, model: Discriminant, threshold: float = GOOD) -> DataFrame:
    """The rows of ``docs`` whose score reaches ``threshold``, with their own columns: one narrow pass."""

    def run(batch: pa.RecordBatch) -> pa.RecordBatch:
        x = np.array([statistics(t) for t in utf8(batch)], float)
        return batch.filter(pa.array(model.score(x) >= threshold))

    return per_batch(docs, run, docs.schema)
