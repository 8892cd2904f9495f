"""The corpus pipeline: five stages over ``documents``, each written as Parquet and read again.

1. toxic documents go; 2. one document of each near-duplicate group stays (five words a shingle, similarity 0.8);
3. documents that hold benchmark items go; 4. the mix to target weights decides how many times each document is
taken; 5. every document gets its shard and slot. All but the last return the columns of ``documents``.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession

from sgmatch.llm import decontam, mixing, neardup, sharding, toxicity
from sgmatch.llm.common import remove, shared_folder

STAGES = [
    ("toxicity", toxicity.stage),
    ("near_duplicates", neardup.stage),
    ("decontamination", decontam.stage),
    ("mixing", mixing.stage),
    ("sharding", sharding.stage),
]

#: The learned and hashed stages have no SQL twin; tests/llm checks run() against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages in order. What a stage keeps is written to the shared folder and reread; what an earlier stage
    wrote is removed once the next one is written; the last table stays, as the result reads it."""
    folder = f"{shared_folder(spark)}/pipeline-{uuid.uuid4().hex}"
    docs, path = spark.read.parquet(f"{sf_dir}/documents.parquet"), None
    for name, stage in STAGES:
        out = f"{folder}/{name}"
        stage(spark, docs, sf_dir).write.parquet(out)
        docs = spark.read.parquet(out)
        if path:
            remove(spark, path)
        path = out
    return docs
