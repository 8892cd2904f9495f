"""Toxicity by maximum-scoring segments.

Model. From labelled documents, the log-odds of each token between toxic and other documents, with an
informative Dirichlet prior (the whole labelled corpus), and the signed root of its deviance, a z-score that holds
for small counts too. Tokens whose z passes ``sqrt(2 ln V)`` (the bound that V chance tokens stay under) keep their
log-odds; all others share one pooled,
slightly negative score. So the model's size follows what is significant, not the vocabulary: a token that ``m``
training documents hold has a squared z of at most ``2 m ln((t + r) / t)``, so at least ``ln V / ln((t + r) / t)``
of them must hold it, and there are at most ``common.MAX_TRAINING`` of these. No token that passes is left out.

Scan. All maximal scoring segments of a text in linear time; their scores follow an extreme-value law with
parameters lambda (root of the score's moment equation) and K (its likelihood's maximum over the other
training documents). ``lambda * S - ln(K n)`` of a text of n tokens is its evidence, summed over its significant
segments; isotonic calibration on the training documents turns evidence into a probability.

Labels are learned from the given training rows only; the score uses the text alone. Defined results: null and
empty texts have no evidence and get the probability of such texts; without labels, or without a significant
token, every text has the same evidence; repeated rows are scored each; an empty table gives an empty result.
Extra columns are ignored.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from sgmatch.llm.common import Monotone, cut, fold, training

TOKEN = re.compile(r"\w+")
PRIOR = 1000.0  # pseudo-documents' tokens of the Dirichlet prior
BINS = 8.0  # of the evidence, for each power of e
THRESHOLD = 0.7


@dataclass
class Model:
    weights: dict[str, float] = field(default_factory=dict)
    other: float = -0.01
    rate: float = 1.0  # lambda
    size: float = 0.01  # K
    calibration: Monotone = field(default_factory=lambda: Monotone(np.array([0.0]), np.array([0.0])))


class _Weights(dict):
    """Score of a raw word: the best of its tokens."""

    def __init__(self, model: Model):
        self.model = model

    def __missing__(self, raw: str) -> float:
        if len(self) > 400_000:
            self.clear()
        w = self[raw] = max((self.model.weights.get(t, self.model.other) for t in TOKEN.findall(raw)), default=self.model.other)
        return w


def segments(scores: np.ndarray) -> list[tuple[int, int, float]]:
    """All maximal scoring segments (start, end exclusive, score), in linear time, left to right.

    Runs of negative scores are taken at once: each candidate keeps the running totals before and after it, and
    joins the nearest one to its left whose total before is smaller if that makes a larger whole.
    """
    total = np.concatenate([[0.0], np.cumsum(scores)])
    stack: list[tuple[float, float, int, int, int]] = []  # total before, total after, start, end, link to the last smaller
    for i in np.flatnonzero(scores > 0):
        before, after, start, end = float(total[i]), float(total[i + 1]), int(i), int(i) + 1
        while True:
            j = len(stack) - 1
            while j >= 0 and stack[j][0] >= before:
                j = stack[j][4]
            if j < 0 or stack[j][1] >= after:
                stack.append((before, after, start, end, j))
                break
            before, start = stack[j][0], stack[j][2]
            del stack[j:]
    return [(s, e, b - a) for a, b, s, e, _ in stack]


def evidence(model: Model, text: str | None, weights: dict) -> tuple[float, float, int, list[tuple[int, int, float]]]:
    """(evidence, best segment's score, words, significant segments) of a text."""
    words = (text or "").lower().split()
    n = len(words)
    if not n:
        return 0.0, 0.0, 0, []
    scores = np.fromiter(map(weights.__getitem__, words), float, n)
    found = segments(scores)
    base = math.log(max(model.size * n, 1e-9))
    good = [(s, e, model.rate * v - base) for s, e, v in found if model.rate * v > base]
    best = max((v for _, _, v in found), default=0.0)
    return max(sum(v for _, _, v in good), 0.0), best, n, good


def _presence(labelled: DataFrame) -> DataFrame:
    """(token, toxic, rest): documents of either label that hold the token. Counted before the shuffle."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts: tuple[Counter, Counter] = (Counter(), Counter())

        def flush():
            names = list(counts[0].keys() | counts[1].keys())
            out = pa.RecordBatch.from_arrays([pa.array(names, pa.string()), *(pa.array([c[w] for w in names], pa.int64()) for c in (counts[1], counts[0]))], ["token", "toxic", "rest"])
            counts[0].clear(), counts[1].clear()
            return out

        for batch in batches:
            for text, label in zip(batch.column("text").to_pylist(), batch.column("label").to_pylist()):
                counts[label].update({t for raw in set((text or "").lower().split()) for t in ([raw] if raw.isalnum() else TOKEN.findall(raw))})
                if len(counts[0]) + len(counts[1]) > 300_000:
                    yield flush()
        yield flush()

    return labelled.select("text", "label").mapInArrow(run, "token string, toxic long, rest long").groupBy("token").agg(F.sum("toxic").alias("toxic"), F.sum("rest").alias("rest"))


def fit(labelled: DataFrame) -> Model:
    """From (text, label) rows. The token counts stay distributed; what the driver gets is the significant
    tokens, a few sums, and a histogram of evidences in bins of equal width on a log scale."""
    labelled = labelled.where("label in (0, 1)").select("text", F.col("label").cast("int").alias("label"))
    counts = cut(_presence(labelled))
    n = counts.agg(F.sum("toxic").alias("t"), F.sum("rest").alias("r"), F.count("*").alias("v")).first()
    if not n["v"] or not n["t"] or not n["r"]:
        return Model()
    t, r, v = float(n["t"]), float(n["r"]), float(n["v"])
    prior = (F.col("toxic") + F.col("rest")) * F.lit(PRIOR / (t + r))
    odds = counts.withColumn("a", prior).withColumn("w", F.log((F.col("toxic") + F.col("a")) / (t + PRIOR - F.col("toxic") - F.col("a"))) - F.log((F.col("rest") + F.col("a")) / (r + PRIOR - F.col("rest") - F.col("a"))))
    all_of = F.col("toxic") + F.col("rest")
    term = lambda x, share: F.when(x > 0, x * F.log(x / (all_of * share))).otherwise(0.0)
    deviance = 2 * (term(F.col("toxic"), t / (t + r)) + term(F.col("rest"), r / (t + r)))
    odds = odds.withColumn("z", F.when(F.col("toxic") > all_of * (t / (t + r)), F.sqrt(F.greatest(deviance, F.lit(0.0)))))
    limit = math.sqrt(2 * math.log(v + 1))
    rows = odds.where(F.col("z") > limit).select("token", "w", "toxic", "rest").collect()
    if not rows:
        return Model()
    kt, kr = sum(x["toxic"] for x in rows), sum(x["rest"] for x in rows)
    other = min(-1e-4, math.log((t - kt + 1) / (t + 1)) - math.log((r - kr + 1) / (r + 1)))
    model = Model({x["token"]: x["w"] for x in rows}, other)
    share = [((x["rest"] + 0.5) / (r + 1), x["w"]) for x in rows]
    rest = max(1e-9, 1 - sum(p for p, _ in share))

    def moment(rate: float) -> float:
        return sum(p * math.exp(rate * w) for p, w in share) + rest * math.exp(rate * other) - 1

    lo, hi = 1e-3, 1e-2
    while moment(hi) < 0 and hi < 50:
        lo, hi = hi, hi * 2
    for _ in range(60):
        mid = (lo + hi) / 2
        lo, hi = (mid, hi) if moment(mid) < 0 else (lo, mid)
    model.rate = hi
    model = _fit_tail(labelled, model)
    return _calibrate(labelled, model)


def _per_row(labelled: DataFrame, model: Model) -> DataFrame:
    """(label, evidence, best, n) of the training rows."""
    shared = labelled.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        weights = _Weights(shared.value)
        for whole in batches:
            for at in range(0, whole.num_rows, 512):
                part = whole.slice(at, 512)
                rows = [evidence(shared.value, t, weights)[:3] for t in part.column("text").to_pylist()]
                yield pa.RecordBatch.from_arrays([part.column("label"), *(pa.array(c, k) for c, k in zip(zip(*rows), (pa.float64(), pa.float64(), pa.int64())))], ["label", "evidence", "best", "n"])

    return labelled.select("text", "label").mapInArrow(run, "label int, evidence double, best double, n long")


def _fit_tail(labelled: DataFrame, model: Model) -> Model:
    """K by maximum likelihood over the training rows that aren't toxic."""
    x = _per_row(labelled.where("label = 0"), model).where("n > 0").agg(F.sum(F.when(F.col("best") > 0, 1).otherwise(0)).alias("hits"), F.sum(F.col("n") * F.exp(-F.lit(model.rate) * F.col("best"))).alias("mass")).first()
    if x["mass"]:
        model.size = (x["hits"] + 1) / x["mass"]
    return model


def _calibrate(labelled: DataFrame, model: Model) -> Model:
    bins = _per_row(labelled, model).groupBy(F.floor(F.log1p("evidence") * BINS).alias("bin")).agg(F.sum("label").alias("pos"), F.count("*").alias("n"), F.avg("evidence").alias("at")).collect()
    model.calibration = Monotone.fit([b["at"] for b in bins], [b["pos"] for b in bins], [b["n"] for b in bins])
    return model


def score(docs: DataFrame, model: Model) -> DataFrame:
    """doc_id, score, evidence and the significant segments (word spans) of every document. Map only."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        weights = _Weights(shared.value)
        for whole in batches:
            for at in range(0, whole.num_rows, 512):
                part = whole.slice(at, 512)
                rows = [evidence(shared.value, t, weights) for t in part.column("text").to_pylist()]
                values = np.array([r[0] for r in rows])
                yield pa.RecordBatch.from_arrays(
                    [part.column("doc_id"), pa.array(shared.value.calibration(values), pa.float64()), pa.array(values, pa.float64()), pa.array([",".join(f"{s}:{e}" for s, e, _ in r[3]) for r in rows], pa.string())],
                    ["doc_id", "score", "evidence", "passages"],
                )

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(run, "doc_id long, score double, evidence double, passages string")


def fitted(spark: SparkSession, docs: DataFrame, sf_dir: str) -> Model:
    return fit(training(docs.select("doc_id", "text"), spark.read.parquet(f"{sf_dir}/labels.parquet"), "toxic", 3, 1))


def op8_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    out = score(docs, fitted(spark, docs, sf_dir))
    return out.select("doc_id", (fold("doc_id", 3) == 1).alias("held_out"), "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"), "evidence", "passages")


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents predicted toxic go. Rows of one id are judged by their own texts."""
    model = fitted(spark, docs, sf_dir)
    shared = spark.sparkContext.broadcast(model)

    @F.pandas_udf("double")
    def toxic(text):
        weights = _Weights(shared.value)
        found = np.fromiter((evidence(shared.value, t, weights)[0] for t in text), float, len(text))
        return pd.Series(shared.value.calibration(found))

    return docs.where(toxic("text") < THRESHOLD)
