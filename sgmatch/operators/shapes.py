"""Overlap regions, shape occurrences and counts, and the choice of shapes."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from sgmatch.operators.graph import LabeledGraph, balls, pair_distances
from sgmatch.plans.query import CATALOGUE, DEFAULT_SHAPES, counted_all, disconnected_catalogue, shape_automorphisms
from sgmatch.session import cut


def overlap_regions(g: LabeledGraph, k: int, reach: int, pairs: DataFrame | None = None, region: str = "intersection", near: DataFrame | None = None) -> DataFrame:
    """(a, b, x): members of the region of each pair a < b within the reach. ``near``: known distances from all of the
    pairs' ends."""
    near = pair_distances(g, max(k, reach)) if near is None else near
    wanted = near.where(f"a < b and dist <= {reach}").select("a", "b") if pairs is None else pairs.select("a", "b")
    ball = balls(g, k, near)
    one = wanted.join(ball.select(F.col("v").alias("a"), F.col("m").alias("x")), "a")
    two = ball.select(F.col("v").alias("b"), F.col("m").alias("x"))
    if region == "union":
        return one.select("a", "b", "x").union(wanted.join(two, "b").select("a", "b", "x")).distinct()
    return one.join(two, ["b", "x"], "left_semi").select("a", "b", "x")


def region_arcs(g: LabeledGraph, regions: DataFrame) -> DataFrame:
    """(a, b, x, y): arcs inside each region, both directions."""
    step = regions.join(g.links().select(F.col("a").alias("x"), F.col("b").alias("y")), "x")
    return step.join(regions.withColumnRenamed("x", "y"), ["a", "b", "y"], "left_semi").select("a", "b", "x", "y")


def _c(n, r: int):
    n = F.col(n) if isinstance(n, str) else n
    out = F.lit(1).cast("long")
    for i in range(r):
        out = out * (n - i)
    for i in range(2, r + 1):
        out = out.cast("long") if i == 2 else out
    return (F.when(n >= r, out).otherwise(0) / F.lit(np.prod(range(1, r + 1)).item())).cast("long")


def shape_counts(arcs: DataFrame, keys: list[str], shapes=tuple(CATALOGUE)) -> DataFrame:
    """Occurrences of each shape among the arcs (x, y) of each group, by closed forms: nothing is enumerated but wedges.

    With d the degree, c the common neighbours of two vertices and t the triangles at a vertex.
    """
    deg = arcs.groupBy(*keys, "x").agg(F.count("*").alias("d"))
    out = deg.groupBy(*keys).agg(F.sum(_c("d", 3)).alias("star3"), F.sum(_c("d", 4)).alias("star4"))
    if not set(shapes) - {"star3", "star4"}:
        return out.select(*keys, *shapes)
    mid = arcs.select(*keys, F.col("x").alias("m"), F.col("y").alias("u"))
    wedge = mid.join(mid.withColumnRenamed("u", "w"), [*keys, "m"]).where("u < w")
    common = wedge.groupBy(*keys, "u", "w").agg(F.count("*").alias("c"))
    cyc = common.groupBy(*keys).agg((F.sum(_c("c", 2)) / 2).cast("long").alias("cycle4"))
    ends = arcs.select(*keys, "x", "y", F.least("x", "y").alias("u"), F.greatest("x", "y").alias("w"))
    link = ends.join(common, [*keys, "u", "w"], "left").select(*keys, "x", "y", F.coalesce("c", F.lit(0)).alias("c"))
    if not set(shapes) - {"star3", "star4", "cycle4", "triangle"}:
        tri = link.groupBy(*keys).agg((F.sum("c") / 6).cast("long").alias("triangle"))
        return _join([out, cyc, tri], keys).select(*keys, *shapes)
    link = link.join(deg.select(*keys, "x", F.col("d").alias("dx")), [*keys, "x"]).join(deg.select(*keys, F.col("x").alias("y"), F.col("d").alias("dy")), [*keys, "y"])
    flat = link.groupBy(*keys).agg(
        (F.sum("c") / 6).cast("long").alias("triangle"),
        ((F.sum((F.col("dx") - 1) * (F.col("dy") - 1)) - F.sum("c")) / 2).cast("long").alias("path3"),
        (F.sum(F.col("c") * (F.col("dx") - 2)) / 2).cast("long").alias("paw"),
        F.sum((F.col("dy") - 1 - F.col("c")) * _c(F.col("dx") - 1, 2) + F.col("c") * _c(F.col("dx") - 2, 2)).alias("fork"),
    )
    joined = link.select(*keys, F.col("x").alias("u"), F.col("y").alias("w"), F.lit(1).alias("e")).where("u < w")
    ends = wedge.join(common, [*keys, "u", "w"]).join(joined, [*keys, "u", "w"], "left").na.fill(0, ["e"])
    ends = ends.join(deg.select(*keys, F.col("x").alias("u"), F.col("d").alias("du")), [*keys, "u"]).join(deg.select(*keys, F.col("x").alias("w"), F.col("d").alias("dw")), [*keys, "w"])
    path4 = ends.groupBy(*keys).agg(F.sum((F.col("du") - 1 - F.col("e")) * (F.col("dw") - 1 - F.col("e")) - (F.col("c") - 1)).alias("path4"))
    return _join([out, cyc, flat, path4], keys).select(*keys, *shapes)


def _join(frames: list[DataFrame], keys: list[str]) -> DataFrame:
    out = frames[0]
    for f in frames[1:]:
        out = out.join(f, keys, "left") if keys else out.join(f, F.lit(True), "left")
    return out.na.fill(0)


def graph_shape_counts(g: LabeledGraph, shapes=tuple(CATALOGUE)) -> DataFrame:
    arcs = g.links().select(F.lit(1).alias("g"), F.col("a").alias("x"), F.col("b").alias("y"))
    return shape_counts(arcs, ["g"], shapes).drop("g")


def occurrences(g: LabeledGraph, shape: str) -> DataFrame:
    """(members...) one row per occurrence (edge set), vertices v0.. in the order of the catalogue's edges.

    Joins grow the shape edge by edge; of the orders that its symmetries make equal the least mapping stays.
    """
    edges = CATALOGUE[shape]
    arcs = g.links()
    done, now = [0], g.links().select(F.col("a").alias("v0")).distinct()
    for a, b in edges:
        if a in done and b in done:
            now = now.join(arcs.select(F.col("a").alias(f"v{a}"), F.col("b").alias(f"v{b}")), [f"v{a}", f"v{b}"], "left_semi")
        else:
            old, new = (a, b) if a in done else (b, a)
            now = now.join(arcs.select(F.col("a").alias(f"v{old}"), F.col("b").alias(f"v{new}")), f"v{old}").where(" and ".join(f"v{new} <> v{i}" for i in done))
            done.append(new)
    names = [f"v{i}" for i in sorted(done)]
    key = F.array_sort(F.array(*(F.struct(F.least(f"v{a}", f"v{b}").alias("s"), F.greatest(f"v{a}", f"v{b}").alias("d")) for a, b in edges)))
    return now.select(key.alias("edges"), F.struct(*names).alias("m")).groupBy("edges").agg(F.min("m").alias("m")).select("m.*")


def sample_regions(g: LabeledGraph, reach: int, n: int = 100, seed: int = 1) -> DataFrame:
    """(a, b) of about ``n`` pairs, by a portable integer mix, so reruns and SQL agree. A top-k, no full sort."""
    pairs = pair_distances(g, reach).where("a < b").select("a", "b")
    mix = F.pmod(F.col("a") * 2654435761 + F.col("b") * 40503 + seed, F.lit(1000003))
    return pairs.withColumn("mix", mix).orderBy("mix", "a", "b").limit(n).select("a", "b")


def local_counts(arcs: DataFrame, shapes) -> DataFrame:
    """(a, b, one column per shape) of regions given by their arcs (a, b, x, y), connected shapes or not. A region's edges
    are one array, counted in an Arrow-batched function: for regions of bounded number or size."""
    edges = arcs.where("x < y").groupBy("a", "b").agg(F.collect_list(F.array("x", "y")).alias("e"))

    def run(batches):
        for p in batches:
            rows = [[n[s] for s in shapes] for n in (counted_all([tuple(map(int, x)) for x in e]) for e in p["e"])]
            yield pd.concat([p[["a", "b"]].reset_index(drop=True), pd.DataFrame(rows, columns=list(shapes), dtype="int64")], axis=1)

    return edges.mapInPandas(run, "a long, b long, " + ", ".join(f"{s} long" for s in shapes))


def count_matrix(g: LabeledGraph, sample: DataFrame, k: int, shapes=tuple(CATALOGUE)) -> DataFrame:
    """(a, b, one column per shape) of the sampled regions; regions without arcs count 0. With a disconnected shape among
    them the sample's regions are counted one by one."""
    arcs = region_arcs(g, overlap_regions(g, k, 1, sample))
    counts = shape_counts(arcs, ["a", "b"], shapes) if set(shapes) <= set(CATALOGUE) else local_counts(arcs, shapes)
    return sample.join(counts, ["a", "b"], "left").na.fill(0)


def frequent_shapes(matrix: DataFrame, min_support: float = 0.5, top_n: int = 10) -> DataFrame:
    """(shape, support) with at least the support, labels ignored; most frequent first."""
    shapes = [c for c in matrix.columns if c not in ("a", "b")]
    long = matrix.select(F.explode(F.array(*(F.struct(F.lit(s).alias("shape"), F.col(s).alias("n")) for s in shapes))).alias("x")).select("x.*")
    support = long.groupBy("shape").agg(F.round(F.avg((F.col("n") > 0).cast("int")), 6).alias("support"))
    return support.where(F.col("support") >= min_support).orderBy(F.desc("support"), "shape").limit(top_n)


def cluster_regions(matrix: DataFrame, clusters: int = 3, method: str = "ntile", seed: int = 1) -> DataFrame:
    """Adds ``cluster``. ``ntile``: by total count, ties by pair (the sample is small and of fixed size); ``kmeans``: on
    log counts."""
    shapes = [c for c in matrix.columns if c not in ("a", "b")]
    if method == "kmeans":
        from pyspark.ml.clustering import KMeans
        from pyspark.ml.feature import VectorAssembler

        logs = matrix.select("*", *(F.log1p(s).alias(f"_{s}") for s in shapes))
        vec = VectorAssembler(inputCols=[f"_{s}" for s in shapes], outputCol="_f").transform(logs)
        return KMeans(k=clusters, seed=seed, featuresCol="_f", predictionCol="cluster").fit(vec).transform(vec).select(*matrix.columns, F.col("cluster").cast("int"))
    total = sum((F.col(s) for s in shapes), F.lit(0))
    return matrix.withColumn("cluster", F.ntile(clusters).over(Window.orderBy(total, "a", "b")))


def separation(rows: list[dict], subset: tuple[str, ...]) -> float:
    """Spread between clusters over spread within them, on standardised counts; at most 800 cells."""
    x = np.array([[float(r[s]) for s in subset] for r in rows])
    c = np.array([r["cluster"] for r in rows])
    scale = x.std(0)
    x = x[:, scale > 0] / scale[scale > 0]
    if not x.size:
        return 0.0
    between = sum((c == k).sum() * ((x[c == k].mean(0) - x.mean(0)) ** 2).sum() for k in set(c.tolist()))
    within = sum(((x[c == k] - x[c == k].mean(0)) ** 2).sum() for k in set(c.tolist()))
    return float(between / within) if within > 0 else float("inf")


def forward_select(clustered: DataFrame, want: int = 3) -> tuple[list[str], int]:
    """Greedy choice of shapes and the number of subsets scored (8 + 7 + 6 for three of eight)."""
    rows = [r.asDict() for r in clustered.collect()]  # about 100 sampled regions
    left, chosen, scored = [c for c in clustered.columns if c not in ("a", "b", "cluster")], [], 0
    while left and len(chosen) < want:
        scores = {s: separation(rows, (*chosen, s)) for s in left}
        scored += len(scores)
        best = min(left, key=lambda s: (-scores[s], s))
        chosen.append(best)
        left.remove(best)
    return chosen, scored


def selection(g: LabeledGraph, k: int = 2, reach: int = 2, n: int = 100, want: int = 3, seed: int = 1, include_disconnected: bool = False, top_n: int = 10) -> tuple[list[str], int]:
    """The whole selection: sample, count, keep the ``top_n`` most frequent, cluster, choose. The shapes and how many
    subsets were scored: 27 for three of ten."""
    shapes = (*CATALOGUE, *disconnected_catalogue()) if include_disconnected else tuple(CATALOGUE)
    matrix = cut(count_matrix(g, cut(sample_regions(g, reach, n, seed)), k, shapes))
    kept = [r["shape"] for r in frequent_shapes(matrix, top_n=top_n).collect()]
    return forward_select(cluster_regions(matrix.select("a", "b", *kept)), want) if kept else (list(DEFAULT_SHAPES), 0)


def select_shapes(g: LabeledGraph, k: int = 2, reach: int = 2, n: int = 100, want: int = 3, seed: int = 1) -> list[str]:
    """The chosen connected shapes."""
    return selection(g, k, reach, n, want, seed)[0]


def automorphism_table(spark) -> DataFrame:
    return spark.createDataFrame([(s, 1 + max(max(x) for x in e), len(e), shape_automorphisms(s)) for s, e in CATALOGUE.items()], "shape string, n_vertices int, n_edges int, n_automorphisms int")


def catalogue(g: LabeledGraph) -> DataFrame:
    """The connected shapes, and how many mappings each has into the graph: one per occurrence and automorphism."""
    counts = graph_shape_counts(g).select(F.explode(F.array(*(F.struct(F.lit(s).alias("shape"), F.col(s).alias("n")) for s in CATALOGUE))).alias("x")).select("x.*")
    return automorphism_table(g.vertices.sparkSession).join(counts, "shape", "left").select("shape", "n_vertices", "n_edges", "n_automorphisms", (F.coalesce("n", F.lit(0)) * F.col("n_automorphisms")).alias("n_mappings"))
