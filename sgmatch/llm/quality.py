"""Quality classifier: a regularised quadratic discriminant over transformed document statistics.

One pass over the texts makes ``FEATURES`` statistics per document, transformed towards normal shape. The class
means and covariances come from distributed sums over the labelled training rows; each covariance is shrunk
towards the pooled one and then towards a multiple of the identity. The score is the difference of the two
log densities (Mahalanobis distance by a cached Cholesky factor, half log determinant, log prior), calibrated
isotonically on the training rows.

Labels are learned from the given training rows only; the score uses the text alone. Defined results: null and
empty texts have all-zero statistics and are scored like others; with less than two rows of a class every
score is the share of label 1 (0.5 without labels); repeated rows are scored each; an empty table gives an
empty result. Extra columns are ignored.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass
from operator import eq

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from sgmatch.llm.common import Monotone, cut, fold, training

FEATURES = ("words", "word_length", "upper", "digits", "stops", "bangs", "symbols", "pipes", "distinct", "repeats", "line_words", "line_repeats", "longest_word")
UPPER, DIGIT, STOPS, SYMBOLS = b"ABCDEFGHIJKLMNOPQRSTUVWXYZ", b"0123456789", b".,;:?", b"#$%&*@^~<>{}[]=+_\\"
THRESHOLD = 0.7


def statistics(text: str | None) -> list[float]:
    raw = (text or "").encode()
    words, size = raw.split(), len(raw)
    n = len(words)
    if not n:
        return [0.0] * len(FEATURES)
    rate = lambda chars: math.log1p(100 * (size - len(raw.translate(None, chars))) / size)
    lines = [x for x in raw.split(b"\n") if x.strip()]
    letters = size - n + 1
    return [
        math.log1p(n), math.log(letters / n + 1), rate(UPPER), rate(DIGIT), rate(STOPS), rate(b"!"), rate(SYMBOLS), rate(b"|"),
        math.log(len(set(words)) / n) / math.log(n + 1) , math.log1p(100 * sum(map(eq, words, words[1:])) / n), math.log1p(n / len(lines)),
        math.log1p(100 * (len(lines) - len(set(lines))) / len(lines)), math.log1p(max(map(len, words))),
    ]


def features(docs: DataFrame) -> DataFrame:
    """(doc_id, x array<double>) of every document. Map only."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for at in range(0, whole.num_rows, 512):
                part = whole.slice(at, 512)
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), pa.array([statistics(t) for t in part.column("text").to_pylist()], pa.list_(pa.float64()))], ["doc_id", "x"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(run, "doc_id long, x array<double>")


@dataclass
class Discriminant:
    means: list
    factors: list  # inverse Cholesky factors
    offsets: list
    calibration: Monotone | None = None
    share: float = 0.5

    def raw(self, x: np.ndarray) -> np.ndarray:
        """Log density of class 1 less that of class 0."""
        if not self.means:
            return np.zeros(len(x))
        side = [o - 0.5 * (((x - m) @ f.T) ** 2).sum(1) for m, f, o in zip(self.means, self.factors, self.offsets)]
        return np.clip(side[1] - side[0], -60, 60)

    def __call__(self, x: np.ndarray) -> np.ndarray:
        if not self.means:
            return np.full(len(x), self.share)
        return self.calibration(self.raw(x))


def _sums(labelled: DataFrame, d: int) -> dict[int, np.ndarray]:
    """Count, sums and products of each class: one row per task and class, added on the driver."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros((2, 1 + d + d * d))
        for batch in batches:
            x = np.array(batch.column("x").to_pylist(), float).reshape(-1, d)
            y = np.array(batch.column("label").to_pylist(), int)
            for c in (0, 1):
                own = x[y == c]
                total[c] += np.concatenate([[len(own)], own.sum(0), (own.T @ own).ravel()])
        yield pa.RecordBatch.from_arrays([pa.array([0, 1], pa.int32()), pa.array(list(total), pa.list_(pa.float64()))], ["label", "s"])

    parts = labelled.select("label", "x").mapInArrow(run, "label int, s array<double>")
    rows = parts.select("label", F.posexplode("s").alias("i", "v")).groupBy("label", "i").agg(F.sum("v").alias("v")).collect()  # 2 * (1 + d + d*d) values
    out = {0: np.zeros(1 + d + d * d), 1: np.zeros(1 + d + d * d)}
    for r in rows:
        out[r["label"]][r["i"]] = r["v"]
    return out


def fit(labelled: DataFrame, shrink: float = 0.1, ridge: float = 0.02) -> Discriminant:
    """From (x, label) rows. ``shrink`` mixes in the pooled covariance, ``ridge`` a multiple of the identity."""
    labelled = labelled.where("label in (0, 1)").select(F.col("label").cast("int").alias("label"), "x")
    d = len(FEATURES)
    sums = _sums(labelled, d)
    n = [sums[c][0] for c in (0, 1)]
    if min(n) < 2:
        return Discriminant([], [], [], share=n[1] / sum(n) if sum(n) else 0.5)
    means = [sums[c][1 : 1 + d] / n[c] for c in (0, 1)]
    covs = [sums[c][1 + d :].reshape(d, d) / n[c] - np.outer(means[c], means[c]) for c in (0, 1)]
    pooled = sum(n[c] * covs[c] for c in (0, 1)) / sum(n)
    model = Discriminant(means, [], [], share=n[1] / sum(n))
    for c in (0, 1):
        cov = (1 - shrink) * covs[c] + shrink * pooled
        cov = (1 - ridge) * cov + ridge * np.trace(cov) / d * np.eye(d) + 1e-9 * np.eye(d)
        factor = np.linalg.cholesky(cov)
        model.factors.append(np.linalg.inv(factor))
        model.offsets.append(math.log(n[c] / sum(n)) - np.log(np.diag(factor)).sum())
    margin = _apply(labelled, "x", model.raw)
    bins = labelled.select("label", margin.alias("m")).groupBy(F.floor("m").alias("bin")).agg(F.sum("label").alias("pos"), F.count("*").alias("n"), F.avg("m").alias("at")).collect()
    model.calibration = Monotone.fit([b["at"] for b in bins], [b["pos"] for b in bins], [b["n"] for b in bins])
    return model


def _apply(df: DataFrame, column: str, function):
    shared = df.sparkSession.sparkContext.broadcast(function)

    @F.pandas_udf("double")
    def run(x: pd.Series) -> pd.Series:
        return pd.Series(shared.value(np.array(x.tolist(), float).reshape(-1, len(FEATURES))))

    return run(column)


def op2_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    x = cut(features(docs))
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet")
    model = fit(training(x, labels, "quality", 4, 2))
    out = x.select("doc_id", (fold("doc_id", 4) == 2).alias("held_out"), _apply(x, "x", model).alias("score"))
    return out.select("doc_id", "held_out", "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"))
