"""SQL functions of the engine."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import udtf


@udtf(returnType="path string")
class ExpandPaths:
    """Label paths of two edges through a middle vertex, from its neighbours' labels in order of their ids."""

    def eval(self, mid: str, labels: list):
        for i in range(len(labels)):
            for j in range(i + 1, len(labels)):
                yield (f"{labels[i]}-{mid}-{labels[j]}",)


def register(spark: SparkSession) -> None:
    spark.udtf.register("expand_paths", ExpandPaths)


def overlap_count(index: DataFrame, a: int, b: int, shape: str) -> int:
    """The indexed count of a pair, 0 when it isn't indexed."""
    row = index.where((F.col("a") == min(a, b)) & (F.col("b") == max(a, b))).select(f"oc_{shape}").first()
    return int(row[0]) if row else 0


def views(g, index: DataFrame | None = None) -> None:
    """Temp views g_vertices, g_edges and g_index."""
    g.vertices.createOrReplaceTempView("g_vertices")
    g.edges.createOrReplaceTempView("g_edges")
    if index is not None:
        index.createOrReplaceTempView("g_index")
