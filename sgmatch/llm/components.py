"""Connected components by alternating large-star and small-star steps."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sgmatch.llm.common import Scratch, cut


def _large_star(edges: DataFrame) -> DataFrame:
    """Every neighbour above u is linked with the least of u and its neighbours."""
    both = edges.union(edges.select("v", "u")).toDF("u", "v")
    least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
    return both.join(least, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v"))


def _small_star(edges: DataFrame) -> DataFrame:
    """Every neighbour below u, and u, is linked with the least of them."""
    least = edges.groupBy("u").agg(F.min("v").alias("m"))
    moved = edges.join(least, "u").where("v > m").select(F.col("v").alias("u"), F.col("m").alias("v"))
    return moved.union(least.select("u", "m"))


def _settled(edges: DataFrame) -> bool:
    """Whether the edges are stars: every upper end has one root, and no root is an upper end."""
    ends = edges.select(F.col("u").alias("id"), F.lit(1).alias("up"), F.lit(0).alias("root")).union(edges.select("v", F.lit(0), F.lit(1)))
    return ends.groupBy("id").agg(F.sum("up").alias("up"), F.max("root").alias("root")).where("up > 1 or up = 1 and root = 1").isEmpty()


def components(edges: DataFrame, a: str = "a", b: str = "b", max_rounds: int = 60, scratch: Scratch | None = None, name: str = "components") -> DataFrame:
    """(id, component) of every node of ``edges``; the component is its least node.

    Each step is one partially aggregated minimum and one join, whose hot keys adaptive execution can
    split; repeated edges go once a round, when lineage is cut: in a checkpoint, or in the table ``name`` of
    ``scratch``. The number of rounds is logarithmic in practice; the loop ends when the edges are stars, and not
    ending is an error. No edges reach the driver. Null ends and loops are dropped; an empty table gives an empty result.
    """
    keep = (lambda df: scratch.put(name, df)) if scratch else cut
    now = keep(edges.where(f"{a} is not null and {b} is not null and {a} <> {b}").select(F.greatest(a, b).alias("u"), F.least(a, b).alias("v")).distinct())
    for _ in range(max_rounds):
        if _settled(now):
            break
        now = keep(_small_star(_large_star(now)).distinct())
    else:
        raise RuntimeError("connected components did not settle")
    return now.select(F.col("u").alias("id"), F.col("v").alias("component")).union(now.select("v", "v").distinct())
