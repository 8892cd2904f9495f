"""The pair index: distance and overlap counts of close pairs, by four strategies, stored, grown and maintained."""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sgmatch.operators.graph import LabeledGraph, pair_distances, within
from sgmatch.operators.local import pair_counts
from sgmatch.operators.shapes import local_counts, overlap_regions, region_arcs
from sgmatch.plans.query import CATALOGUE, DEFAULT_SHAPES, shape_automorphisms
from sgmatch.session import cut


def build_index(g: LabeledGraph, k: int = 2, reach: int = 2, shapes=DEFAULT_SHAPES, strategy: str = "pair", labels: list[str] | None = None, count_mode: str = "edge_sets", region: str = "intersection", pairs: DataFrame | None = None, near: DataFrame | None = None, beyond: int = 0, around: tuple[DataFrame, int] | None = None) -> DataFrame:
    """(a, b, dist, label_a, label_b, oc_<shape>...), a < b.

    ``labels`` restricts the index to pairs whose both labels occur in it: what a query can't name isn't counted, and
    distances and balls start from vertices of these labels only. ``pairs`` restricts it to given pairs and their ends.
    ``beyond``: only pairs farther than that. ``near``: distances that are known already, for the strategy local; the
    others walk their own, block by block; ``around``: their blocks of the same arguments (``local.blocks_around``), where
    they are there already. ``strategy``: pair, occurrence, incremental or local.

    Of a directed graph, distance and counts are those without directions; ``fwd`` and ``bwd`` add the hops along the
    directions from a to b and back, null beyond the reach.
    """
    if not 1 <= reach <= 2 * k:
        raise ValueError("the reach must lie within 1 and twice the radius")
    if strategy != "local" and not set(shapes) <= set(CATALOGUE):
        raise ValueError("disconnected shapes are counted by the strategy local")
    if g.directed:
        return _with_directions(g, build_index(g.skeleton(), k, reach, shapes, strategy, labels, count_mode, region, pairs, near, beyond, around), reach)
    times = lambda s: shape_automorphisms(s) if count_mode == "mappings" else 1
    if strategy in ("pair", "occurrence", "incremental"):
        counts = pair_counts(g, k, reach, shapes, labels, pairs, region if strategy == "pair" else "intersection", beyond, strategy, around)
        return counts.select("a", "b", "dist", "label_a", "label_b", *((F.col(s) * times(s)).cast("long").alias(f"oc_{s}") for s in shapes))
    v = g.vertices
    if near is None:
        near = distances_from(g, max(k, reach), labels, pairs)
    want = near.where(f"a < b and dist > {beyond} and dist <= {reach}").select("a", "b", "dist")
    named = want.join(v.select(F.col("vid").alias("a"), F.col("vlabel").alias("label_a")), "a").join(v.select(F.col("vid").alias("b"), F.col("vlabel").alias("label_b")), "b")
    if labels is not None:
        named = named.where(F.col("label_a").isin(labels) & F.col("label_b").isin(labels))
    if pairs is not None:
        named = named.join(pairs.select("a", "b"), ["a", "b"], "left_semi")
    named = cut(named)
    if strategy != "local":
        raise ValueError(f"no strategy {strategy}")
    counts = _local(g, overlap_regions(g, k, reach, named, near=near), named, shapes)
    return named.join(counts, ["a", "b"], "left").select("a", "b", "dist", "label_a", "label_b", *(F.coalesce(F.col(s) * times(s), F.lit(0)).cast("long").alias(f"oc_{s}") for s in shapes))


def distances_from(g: LabeledGraph, r: int, labels: list[str] | None = None, pairs: DataFrame | None = None) -> DataFrame:
    """Distances within ``r`` hops from the vertices that an index over these labels and pairs looks at."""
    sources = None if labels is None else g.vertices.where(F.col("vlabel").isin(labels)).select("vid")
    if pairs is not None:
        ends = pairs.select(F.explode(F.array("a", "b")).alias("vid")).distinct()
        sources = ends if sources is None else sources.join(ends, "vid", "left_semi")
    return cut(pair_distances(g, r, None if sources is None else cut(sources)))


def _with_directions(g: LabeledGraph, index: DataFrame, reach: int) -> DataFrame:
    ways = cut(pair_distances(g, reach, index.select(F.explode(F.array("a", "b")).alias("vid")).distinct()))
    fwd = ways.select("a", "b", F.col("dist").alias("fwd"))
    bwd = ways.select(F.col("a").alias("b"), F.col("b").alias("a"), F.col("dist").alias("bwd"))
    return index.join(fwd, ["a", "b"], "left").join(bwd, ["a", "b"], "left").select(*index.columns, "fwd", "bwd")


def rim(near: DataFrame, k: int) -> DataFrame:
    """(v1, v3, x): for adjacent v1, v3 the vertices in v3's k-ball but not in v1's: at k + 1 from v1 and k from v3."""
    step = near.where("dist = 1").select(F.col("a").alias("v1"), F.col("b").alias("v3"))
    close = step.join(near.where(f"dist = {k}").select(F.col("a").alias("v3"), F.col("b").alias("x")), "v3")
    return close.join(near.where(f"dist = {k + 1}").select(F.col("a").alias("v1"), F.col("b").alias("x")), ["v1", "x"], "left_semi").select("v1", "v3", "x")


def _local(g: LabeledGraph, regions: DataFrame, named: DataFrame, shapes) -> DataFrame:
    """Each region's edges as an array, counted in an Arrow-batched function: for disconnected shapes, and as a check."""
    return local_counts(region_arcs(g, regions), shapes)


def both_ways(index: DataFrame) -> DataFrame:
    """The index with each pair in both directions; an index that isn't stored is built once for both."""
    oc = [c for c in index.columns if c.startswith("oc_")]
    back = {"a": "b", "b": "a", "label_a": "label_b", "label_b": "label_a", "fwd": "bwd", "bwd": "fwd"}
    names = ["a", "b", "dist", "label_a", "label_b", *oc, *(c for c in ("fwd", "bwd") if c in index.columns)]
    one, two = (F.struct(*(F.col(back.get(c, c) if turned else c).alias(c) for c in names)) for turned in (False, True))
    return index.select(F.inline(F.array(one, two)))


def pack(index: DataFrame) -> DataFrame:
    """(vid, entries): per vertex its pairs sorted by neighbour."""
    oc = [c for c in index.columns if c.startswith("oc_")]
    return both_ways(index).groupBy(F.col("a").alias("vid"), F.col("label_a").alias("vlabel")).agg(F.array_sort(F.collect_list(F.struct(F.col("b").alias("nbr"), "dist", F.col("label_b").alias("label"), *oc))).alias("entries"))


def unpack(packed: DataFrame) -> DataFrame:
    one = packed.select(F.col("vid").alias("a"), F.col("vlabel").alias("label_a"), F.inline("entries")).withColumnRenamed("nbr", "b").withColumnRenamed("label", "label_b").where("a < b")
    return one.select("a", "b", "dist", "label_a", "label_b", *(c for c in one.columns if c.startswith("oc_")))


def fingerprint(g: LabeledGraph) -> str:
    """Order-free checksum of the graph that an index belongs to."""
    e = g.edges.agg(F.bit_xor(F.xxhash64("src", "dst", "elabel")).alias("h"), F.count("*").alias("n")).first()
    v = g.vertices.agg(F.bit_xor(F.xxhash64("vid", "vlabel")).alias("h"), F.count("*").alias("n")).first()
    return f"{v['n']}:{v['h']}:{e['n']}:{e['h']}"


def save_index(index: DataFrame, path: str, g: LabeledGraph, k: int, reach: int) -> None:
    """Partitioned by distance, clustered by labels, so a query's labels prune files and row groups."""
    index.repartition("dist", "label_a").sortWithinPartitions("label_a", "label_b", "a", "b").write.mode("overwrite").partitionBy("dist").parquet(f"{path}/pairs")
    meta = index.sparkSession.createDataFrame([(k, reach, fingerprint(g))], "radius int, reach int, graph string").withColumn("built_at", F.current_timestamp())
    meta.write.mode("overwrite").parquet(f"{path}/meta")


def load_index(spark, path: str, g: LabeledGraph | None = None) -> DataFrame:
    if g is not None and spark.read.parquet(f"{path}/meta").first()["graph"] != fingerprint(g):
        raise ValueError("the index was built for another graph")
    out = spark.read.parquet(f"{path}/pairs")
    return out.select("a", "b", F.col("dist").cast("byte").alias("dist"), "label_a", "label_b", *(c for c in out.columns if c.startswith("oc_")))


def extend_reach(g: LabeledGraph, index: DataFrame, k: int, reach: int, shapes=DEFAULT_SHAPES, labels=None) -> DataFrame:
    """An index of reach - 1 grown to ``reach``: only the new pairs are counted."""
    if g.directed:
        return build_index(g, k, reach, shapes, labels=labels)  # the directions reach farther for all pairs
    return index.unionByName(build_index(g, k, reach, shapes, labels=labels, beyond=reach - 1))


def apply_edges(g: LabeledGraph, index: DataFrame, new_edges: DataFrame, k: int, reach: int, shapes=DEFAULT_SHAPES) -> tuple[LabeledGraph, DataFrame]:
    """Graph and index after edge insertion. A pair changes only if one of its ends lies within the radius, or the reach
    less one, of an end of a new edge: a ball, an edge inside a region or a shortest way changes only there. So sets of
    vertices are walked from the new edges, and distances only from what these sets and their partners hold."""
    if g.directed:
        raise ValueError("edges are inserted into undirected graphs")
    grown = LabeledGraph.build(g.vertices, g.edges.unionByName(new_edges.select("src", "dst"), allowMissingColumns=True), g.directed)
    ends = new_edges.select(F.explode(F.array("src", "dst")).alias("vid")).distinct()
    touched = cut(within(grown, ends, max(k, reach - 1)))
    partners = pair_distances(grown, reach, touched).select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b"))
    hit = cut(partners.distinct())
    return grown, index.join(hit, ["a", "b"], "left_anti").unionByName(build_index(grown, k, reach, shapes, pairs=hit))


def size_estimate(g: LabeledGraph, reach: int, n_shapes: int = len(DEFAULT_SHAPES)) -> dict:
    """n * degree^reach / 2 pairs and shapes * n * degree^reach cells."""
    n = g.vertices.count()
    degree = 2 * g.edges.count() / n if n else 0.0
    return {"pairs": n * degree**reach / 2, "cells": n_shapes * n * degree**reach}


SHAPE_PAIRS = list(combinations(DEFAULT_SHAPES, 2))
assert set(DEFAULT_SHAPES) <= set(CATALOGUE)
