"""Helpers shared by the training-data operators: tables, lineage cuts, calibration."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: One word of a document: a maximal run of characters that aren't ASCII white space.
WORD = r"[^\x20\x09-\x0D]+"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_folder(spark: SparkSession) -> str:
    """The folder of ``spark.checkpoint.dir``. Where that is unset, a temporary one in local mode only: on a cluster the
    executors don't see the driver's disk, so that is an error."""
    context = spark.sparkContext
    if context._jsc.sc().getCheckpointDir().isEmpty():
        folder = context.getConf().get("spark.checkpoint.dir")
        if not folder:
            if not context.master.startswith("local[") and context.master != "local":
                raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
            folder = tempfile.mkdtemp(prefix="ckpt-")
            atexit.register(shutil.rmtree, folder, ignore_errors=True)
        context.setCheckpointDir(folder)
    return context._jsc.sc().getCheckpointDir().get()


def cut(df: DataFrame) -> DataFrame:
    """Write ``df`` to the shared checkpoint folder and go on from the files."""
    shared_folder(df.sparkSession)
    return df.checkpoint(eager=True)


def remove(spark: SparkSession, path: str) -> None:
    at = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(at, True)


class Scratch:
    """Tables of a loop in the shared folder. Each has a name; writing a name again removes what it held before, once the
    new table is written, so a frame that reads the old one must not be used any more. ``close`` removes all."""

    def __init__(self, spark: SparkSession):
        self.spark, self.folder, self.held = spark, f"{shared_folder(spark)}/scratch-{uuid.uuid4().hex}", {}

    def put(self, name: str, df: DataFrame) -> DataFrame:
        path = f"{self.folder}/{uuid.uuid4().hex}"
        df.write.parquet(path)
        out = self.spark.read.schema(df.schema).parquet(path)
        self.drop(name)
        self.held[name] = path
        return out

    def drop(self, name: str) -> None:
        if old := self.held.pop(name, None):
            remove(self.spark, old)

    def close(self) -> None:
        self.held.clear()
        remove(self.spark, self.folder)


@contextmanager
def tidy(spark: SparkSession) -> Iterator[Scratch]:
    """A ``Scratch`` for a loop of many jobs, each of which also frees its shuffle files when it ends."""
    key = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
    before, scratch = spark.conf.get(key, "false"), Scratch(spark)
    spark.conf.set(key, "true")
    try:
        yield scratch
    finally:
        spark.conf.set(key, before)
        scratch.close()


def partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def fold(doc_id: str | Column, folds: int) -> Column:
    """crc32 of the id as text, modulo ``folds``."""
    return F.pmod(F.crc32(F.col(doc_id).cast("string").cast("binary")) if isinstance(doc_id, str) else F.crc32(doc_id), F.lit(folds))


#: Labelled rows that a classifier is fitted on at most. Their ids are what is broadcast (16 bytes a row).
MAX_TRAINING = 200_000


def training(rows: DataFrame, labels: DataFrame, column: str, folds: int, held: int, bound: int = MAX_TRAINING) -> DataFrame:
    """``rows`` without their id and with ``label``, where a label exists outside the held-out fold.

    All labelled rows up to ``bound``; beyond it a sample of about that many, chosen by a hash of the id, so
    reruns agree. The ids are broadcast: the texts aren't shuffled. Ids labelled twice count once.
    """
    good = labels.where((fold("doc_id", folds) != held) & F.col(column).isNotNull()).groupBy(F.col("doc_id").alias("train_id")).agg(F.min(F.col(column).cast("int")).alias("label"))
    n = good.count()
    if n > bound:
        good = good.where(F.pmod(F.xxhash64("train_id"), F.lit(1_000_000)) < int(1_000_000 * bound / n))
    return rows.join(F.broadcast(good), rows["doc_id"] == good["train_id"]).drop("doc_id", "train_id")


class Monotone:
    """Isotonic calibration of a raw score, fitted on weighted bins of (score, label).

    ``centre`` are the ends of the pooled blocks of bins, ``value`` their probabilities, never falling.
    Between blocks it interpolates, so ties and unseen scores have defined results.
    """

    def __init__(self, centre: np.ndarray, value: np.ndarray):
        self.centre, self.value = centre, value

    @classmethod
    def fit(cls, centre, positive, total, prior: float = 2.0) -> "Monotone":
        """Pool adjacent violators. ``prior`` pseudo-rows at the overall rate keep small bins sober."""
        centre, positive, total = (np.asarray(x, float) for x in (centre, positive, total))
        if not len(centre) or total.sum() == 0:
            return cls(np.array([0.0]), np.array([0.5]))
        order = np.argsort(centre)
        blocks: list[list[float]] = []  # positives, rows, least and greatest centre
        for c, p, n in zip(centre[order], positive[order], total[order]):
            blocks.append([p, n, c, c])
            while len(blocks) > 1 and blocks[-2][0] * blocks[-1][1] >= blocks[-1][0] * blocks[-2][1]:
                p2, n2, _, c2 = blocks.pop()
                blocks[-1] = [blocks[-1][0] + p2, blocks[-1][1] + n2, blocks[-1][2], c2]
        rate = positive.sum() / total.sum()
        at = np.array([c for b in blocks for c in b[2:]])
        value = np.array([(b[0] + prior * rate) / (b[1] + prior) for b in blocks for _ in (0, 1)])
        return cls(at, np.maximum.accumulate(value))

    def __call__(self, score) -> np.ndarray:
        return np.interp(score, self.centre, self.value)
