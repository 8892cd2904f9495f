"""Session helpers: lineage cuts in the shared folder."""

from __future__ import annotations

import atexit
import contextlib
import shutil
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_folder(spark: SparkSession) -> str:
    """The folder of ``spark.checkpoint.dir``. Where that is unset, a temporary one in local mode only: on a cluster the
    executors don't see the driver's disk, so that is an error."""
    context = spark.sparkContext
    if context._jsc.sc().getCheckpointDir().isEmpty():
        folder = context.getConf().get("spark.checkpoint.dir")
        if not folder:
            if not context.master.startswith("local[") and context.master != "local":
                raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
            folder = tempfile.mkdtemp(prefix="sgmatch-")
            atexit.register(shutil.rmtree, folder, ignore_errors=True)
        context.setCheckpointDir(folder)
    return context._jsc.sc().getCheckpointDir().get()


def remove(spark: SparkSession, path: str) -> None:
    at = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(at, True)


#: Folders of what is stored, a list for each ``scratch`` that is open.
_OPEN: list[list[str]] = []


@contextlib.contextmanager
def scratch(spark: SparkSession):
    """What is ``stored`` inside goes at the end: for work that hands on plain values only."""
    _OPEN.append([])
    try:
        yield
    finally:
        for path in _OPEN.pop():
            remove(spark, path)


def stored_at(df: DataFrame) -> tuple[DataFrame, str]:
    """What ``stored`` gives, and its folder."""
    path = f"{shared_folder(df.sparkSession)}/stored-{uuid.uuid4().hex}"
    if _OPEN:
        _OPEN[-1].append(path)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path), path


def stored(df: DataFrame) -> DataFrame:
    """Like ``cut`` for large tables: Parquet takes a fraction of a checkpoint's disk, each row is made only once, and Spark
    knows the size, so that small tables are broadcast."""
    return stored_at(df)[0]


def cut(df: DataFrame) -> DataFrame:
    """Write ``df`` to the shared folder and go on from the files: survives lost executors."""
    shared_folder(df.sparkSession)
    return df.checkpoint(eager=True)
