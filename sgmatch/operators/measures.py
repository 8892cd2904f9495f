"""Accuracy and cost measures, other distances, and the law every distance has to keep."""

from __future__ import annotations

import math
import time
from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sgmatch.operators.graph import LabeledGraph
from sgmatch.operators.index import both_ways
from sgmatch.operators.match import Config, host_verdicts, label_candidates, misfits
from sgmatch.plans.query import QueryGraph


def accuracy(found: DataFrame, truth: DataFrame) -> DataFrame:
    """n_true, n_found, n_correct, precision, recall over distinct rows; both 1 when both sides are empty."""
    cols = truth.columns
    f, t = found.select(*cols).distinct(), truth.select(*cols).distinct()
    both = f.withColumn("_f", F.lit(1)).join(t.withColumn("_t", F.lit(1)), cols, "full_outer")
    n = both.agg(F.count("_t").alias("n_true"), F.count("_f").alias("n_found"), F.count(F.when(F.col("_f").isNotNull() & F.col("_t").isNotNull(), 1)).alias("n_correct"))
    none = (F.col("n_true") == 0) & (F.col("n_found") == 0)
    ratio = lambda d: F.when(none, 1.0).when(F.col(d) == 0, 0.0).otherwise(F.round(F.col("n_correct") / F.col(d), 6))
    return n.select("*", ratio("n_found").alias("precision"), ratio("n_true").alias("recall"))


def timed(make: Callable[[], DataFrame]) -> tuple[float, int]:
    """Seconds and rows of a query, its output counted."""
    start = time.perf_counter()
    n = make().count()
    return time.perf_counter() - start, n


def index_bytes(spark, path: str) -> int:
    jvm = spark.sparkContext._jvm
    at = jvm.org.apache.hadoop.fs.Path(path)
    return at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).getContentSummary(at).getLength()


def storage_bytes(spark) -> int:
    """Bytes of cached blocks over all executors."""
    return sum(x.memSize() + x.diskSize() for x in spark.sparkContext._jsc.sc().getRDDStorageInfo())


def pruning_trace(g: LabeledGraph, index: DataFrame, q: QueryGraph, cfg: Config = Config()) -> DataFrame:
    """(qid, n_label, n_distance, n_host): candidates left by labels, by test A with distances alone, by all of it."""
    from dataclasses import replace

    label = label_candidates(g, q).groupBy("qid").agg(F.count("*").alias("n_label"))
    dist = host_verdicts(g, index, q, replace(cfg, tests=("dist",))).groupBy("qid").agg(F.count_if("ok").alias("n_distance"))
    full = host_verdicts(g, index, q, cfg).groupBy("qid").agg(F.count_if("ok").alias("n_host"))
    return label.join(dist, "qid").join(full, "qid")


def misfit_counts(g: LabeledGraph, index: DataFrame, q: QueryGraph, cfg: Config = Config()) -> DataFrame:
    """(qid, gid, n_removed): test B by fixed pair."""
    return misfits(g, index, q, host_verdicts(g, index, q, cfg), cfg).groupBy("qid", "gid").agg(F.count("*").alias("n_removed"))


def check_inequality(index: DataFrame, q: QueryGraph, matches: DataFrame, k: int, reach: int, shapes) -> DataFrame:
    """(measure, violations): pairs of a match on which a distance grows, or a count shrinks, from query to data."""
    spark = matches.sparkSession
    rows = [r for r in q.index_rows(k, reach, shapes) if r[0] < r[1]]
    table = F.broadcast(spark.createDataFrame(rows, "qa int, qb int, qd int, " + ", ".join(f"q_{s} long" for s in shapes)))
    pairs = matches.select(F.explode(F.array(*(F.struct(F.lit(a).alias("qa"), F.lit(b).alias("qb"), F.col(f"m{a}").alias("a"), F.col(f"m{b}").alias("b")) for a, b, *_ in rows))).alias("p")).select("p.*")
    seen = pairs.join(table, ["qa", "qb"]).join(both_ways(index), ["a", "b"], "left")
    tests = [("distance", F.col("dist").isNull() | (F.col("dist") > F.col("qd")))] + [(s, F.coalesce(F.col(f"oc_{s}"), F.lit(0)) < F.col(f"q_{s}")) for s in shapes]
    return seen.agg(*(F.count_if(c).alias(n) for n, c in tests)).select(F.explode(F.array(*(F.struct(F.lit(n).alias("measure"), F.col(n).alias("violations")) for n, _ in tests))).alias("x")).select("x.*")


def simple_paths(g: LabeledGraph, max_len: int) -> DataFrame:
    """(a, b, len) of every simple path of up to ``max_len`` edges. Exponential: for tiny graphs."""
    arcs = g.links()
    level = arcs.select("a", F.array("a", "b").alias("p"), F.col("b").alias("at"))
    out = level.select("a", F.col("at").alias("b"), F.lit(1).alias("len"))
    for n in range(2, max_len + 1):
        level = level.join(arcs.select(F.col("a").alias("at"), F.col("b").alias("nx")), "at").where(~F.array_contains("p", F.col("nx"))).select("a", F.array_append("p", F.col("nx")).alias("p"), F.col("nx").alias("at"))
        out = out.union(level.select("a", F.col("at").alias("b"), F.lit(n)))
    return out


def longest_distance(g: LabeledGraph, max_len: int) -> DataFrame:
    return simple_paths(g, max_len).groupBy("a", "b").agg(F.max("len").alias("dist"))


def second_shortest(g: LabeledGraph, max_len: int) -> DataFrame:
    """(a, b, dist): length of the second of the simple paths in order of length."""
    from pyspark.sql.window import Window

    w = Window.partitionBy("a", "b").orderBy("len")
    return simple_paths(g, max_len).withColumn("r", F.row_number().over(w)).where("r = 2").select("a", "b", F.col("len").alias("dist"))


def region_profile(regions: DataFrame) -> DataFrame:
    size = regions.groupBy("a", "b").agg(F.count("*").alias("n"))
    return size.agg(F.count("*").alias("n_pairs"), F.round(F.avg("n"), 6).alias("mean_members"), F.max("n").alias("max_members"), F.percentile("n", 0.5).alias("median_members"))


def slope(xs: list[float], ys: list[float]) -> float:
    """Slope of log y over log x: the empirical power of growth."""
    lx, ly = [math.log(x) for x in xs], [math.log(max(y, 1e-9)) for y in ys]
    mx, my = sum(lx) / len(lx), sum(ly) / len(ly)
    return sum((a - mx) * (b - my) for a, b in zip(lx, ly)) / sum((a - mx) ** 2 for a in lx)
