"""Labelled graphs: construction, distances, balls, induced parts, components, statistics."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sgmatch.session import cut, stored


@dataclass
class LabeledGraph:
    """vertices (vid, vlabel) and edges (src, dst, elabel, weight); undirected edges are stored once, src < dst."""

    vertices: DataFrame
    edges: DataFrame
    directed: bool = False

    @classmethod
    def build(cls, vertices: DataFrame, edges: DataFrame, directed: bool = False, connected_only: bool = False, keep: bool = True) -> "LabeledGraph":
        """Canonical edges without loops or repeats. ``connected_only`` drops isolated vertices. Null labels are
        rejected where they are met: a vertex without a label fails the job."""
        for name in ("elabel", "weight"):
            if name not in edges.columns:
                edges = edges.withColumn(name, F.lit(None).cast("string" if name == "elabel" else "double"))
        e = edges.select(F.col("src").cast("long").alias("src"), F.col("dst").cast("long").alias("dst"), "elabel", "weight").where("src <> dst")
        if not directed:
            e = e.select(F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst"), "elabel", "weight")
        e = e.groupBy("src", "dst", "elabel").agg(F.min("weight").alias("weight")).select("src", "dst", "elabel", "weight")
        e = stored(e) if keep else e
        v = vertices.select(F.col("vid").cast("long").alias("vid"), F.coalesce(F.col("vlabel").cast("string"), F.raise_error(F.lit("a vertex has no label")).cast("string")).alias("vlabel")).dropDuplicates(["vid"])
        if connected_only:
            v = v.join(e.select(F.explode(F.array("src", "dst")).alias("vid")).distinct(), "vid", "left_semi")
        return cls(stored(v) if keep else v, e, directed)

    def arcs(self) -> DataFrame:
        """(a, b, elabel, weight) in both directions; one direction for directed graphs."""
        one = self.edges.select(F.col("src").alias("a"), F.col("dst").alias("b"), "elabel", "weight")
        return one if self.directed else one.union(one.select("b", "a", "elabel", "weight"))

    def links(self) -> DataFrame:
        """Distinct (a, b)."""
        return self.arcs().select("a", "b").distinct() if self.directed else self.arcs().select("a", "b")

    def skeleton(self) -> "LabeledGraph":
        """The graph without directions."""
        if not self.directed:
            return self
        e = self.edges.select(F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst")).distinct()
        return LabeledGraph(self.vertices, e.select("src", "dst", F.lit(None).cast("string").alias("elabel"), F.lit(None).cast("double").alias("weight")))

    def adjacency(self) -> DataFrame:
        return self.links().groupBy(F.col("a").alias("vid")).agg(F.array_sort(F.collect_list("b")).alias("nbrs"))


def dangling(g: LabeledGraph) -> DataFrame:
    """End points of edges that aren't vertices."""
    return g.edges.select(F.explode(F.array("src", "dst")).alias("vid")).distinct().join(g.vertices, "vid", "left_anti")


def pair_distances(g: LabeledGraph, r: int, sources: DataFrame | None = None) -> DataFrame:
    """Ordered pairs (a, b, dist) within ``r`` hops, a <> b; with ``sources`` (vid) only those that start there. Each hop
    extends the last level only and drops pairs that are known, so a level costs its own size."""
    arcs = g.links()
    level = (arcs if sources is None else arcs.join(sources.select(F.col("vid").alias("a")), "a", "left_semi")).withColumn("dist", F.lit(1).cast("byte"))
    known = level
    for d in range(2, r + 1):
        step = level.select("a", F.col("b").alias("m")).join(arcs.select(F.col("a").alias("m"), "b"), "m").where("a <> b").select("a", "b").distinct()
        level = step.join(known, ["a", "b"], "left_anti").withColumn("dist", F.lit(d).cast("byte"))
        level = cut(level) if d < r else level
        known = known.union(level)
    return known


def within(g: LabeledGraph, start: DataFrame, hops: int) -> DataFrame:
    """(vid) at most ``hops`` from one of ``start``, these included: a set, grown from its last frontier."""
    arcs = g.links()
    seen = front = start.select("vid").distinct()
    for _ in range(hops):
        front = cut(front.join(arcs, front["vid"] == arcs["a"]).select(F.col("b").alias("vid")).distinct().join(seen, "vid", "left_anti"))
        seen = seen.union(front)
    return seen


#: Pairs that ``all_pairs_distances`` makes at once; how many times that a task makes, one after the other; rows that it
#: hands on at once.
BLOCK_PAIRS, TURNS, BATCH_ROWS = 1 << 21, 8, 1 << 16


def components(g: LabeledGraph) -> DataFrame:
    """(vid, part): the least vertex that each vertex with an arc is connected with. Each round, every vertex takes the
    least name among its neighbours', and then the name of that name, so rounds grow with the logarithm of a path."""
    arcs = stored(g.links())
    names = stored(arcs.groupBy(F.col("a").alias("vid")).agg(F.least(F.min("b"), F.first("a")).alias("part")))
    while True:
        near = arcs.join(names, arcs["b"] == names["vid"]).groupBy("a").agg(F.min("part").alias("near"))
        least = names.join(near, names["vid"] == near["a"]).select("vid", F.col("part").alias("was"), F.least("part", "near").alias("part"))
        jump = names.select(F.col("vid").alias("part"), F.col("part").alias("next"))
        new = stored(least.join(jump, "part").select("vid", "was", F.col("next").alias("part")))
        if new.where("was <> part").isEmpty():
            return new.select("vid", "part")
        names = new.select("vid", "part")


def _distances_from(block_pairs: int, batch_rows: int, once: bool):
    def some(n, tail, head, first, sources):
        """(sources, n): hops from each source, 0 where there is no way. A word holds the marks of 64 sources."""
        words = -(-len(sources) // 64)
        front = np.zeros((n, words), np.uint64)
        front[sources, np.arange(len(sources)) // 64] = np.left_shift(np.uint64(1), (np.arange(len(sources)) % 64).astype(np.uint64))
        seen, hops, d = front.copy(), np.zeros((n, 64 * words), np.int32), 0
        while True:
            d += 1
            new = np.zeros_like(front)
            new[head[first]] = np.bitwise_or.reduceat(front[tail], first, axis=0)
            front = new & ~seen
            at = np.flatnonzero(front.any(axis=1))
            if not len(at):
                return np.ascontiguousarray(hops[:, : len(sources)].T)
            seen |= front
            hops[at] += np.unpackbits(front[at].view(np.uint8), axis=1, bitorder="little") * np.int32(d)

    def run(batches):
        import pyarrow as pa

        for rows in batches:
            for r in range(rows.num_rows):
                piece, pieces = rows["piece"][r].as_py(), rows["pieces"][r].as_py()
                ids, ends = np.unique(np.stack([rows[x][r].values.to_numpy(zero_copy_only=False) for x in ("a", "b")], axis=1), return_inverse=True)
                ends = ends.reshape(-1, 2)
                tail, head = ends[np.argsort(ends[:, 1], kind="stable")].T
                first = np.flatnonzero(np.r_[True, head[1:] != head[:-1]])
                sources = np.arange(len(ids))[piece::pieces]
                step = max(1, block_pairs // len(ids))
                step = step // 64 * 64 or step  # whole words
                for at in range(0, len(sources), step):
                    these = sources[at : at + step]
                    hops = some(len(ids), tail, head, first, these)
                    if once:
                        hops[np.arange(len(ids)) < these[:, None]] = 0
                    s, v = np.nonzero(hops)
                    d = hops[s, v]
                    for lo in range(0, len(s), batch_rows):
                        cut_out = slice(lo, lo + batch_rows)
                        yield pa.RecordBatch.from_arrays([pa.array(x) for x in (ids[these[s[cut_out]]], ids[v[cut_out]], d[cut_out])], ["a", "b", "dist"])

    return run


def all_pairs_distances(g: LabeledGraph, once: bool = False) -> DataFrame:
    """Distances of all connected pairs, until a hop adds none. Quadratic output. A task takes the arcs of one
    component and a piece of its sources, and goes on from the frontier of as many at once as make ``BLOCK_PAIRS`` pairs.
    Arcs are dealt out once per piece. ``once``: only pairs with a < b, so that no row is made to be dropped."""
    parts = components(g)
    sizes = parts.groupBy("part").agg(F.count("*").alias("n")).select("part", F.ceil(F.col("n") * F.col("n") / (BLOCK_PAIRS * TURNS)).cast("int").alias("pieces"))
    arcs = g.links().join(parts.withColumnRenamed("vid", "a"), "a").join(sizes, "part")
    dealt = arcs.select("part", F.explode(F.sequence(F.lit(0), F.col("pieces") - 1)).alias("piece"), "pieces", "a", "b")
    n = max(1, sizes.agg(F.sum("pieces")).first()[0] or 0)
    dealt = dealt.repartition(min(n, 20_000), "part", "piece")
    packed = dealt.groupBy("part", "piece", "pieces").agg(F.collect_list(F.struct("a", "b")).alias("e")).select("piece", "pieces", "e.a", "e.b")
    return packed.mapInArrow(_distances_from(BLOCK_PAIRS, BATCH_ROWS, once), "a long, b long, dist int")


def weighted_distances(g: LabeledGraph, hops: int) -> DataFrame:
    """Least sum of weights over paths of at most ``hops`` edges."""
    arcs = g.arcs().select("a", "b", F.col("weight").alias("w"))
    best = arcs.groupBy("a", "b").agg(F.min("w").alias("dist"))
    for _ in range(hops - 1):
        longer = best.select("a", F.col("b").alias("m"), "dist").join(arcs.select(F.col("a").alias("m"), "b", "w"), "m").where("a <> b").select("a", "b", (F.col("dist") + F.col("w")).alias("dist"))
        best = best.unionByName(longer).groupBy("a", "b").agg(F.min("dist").alias("dist"))
    return best


def balls(g: LabeledGraph, k: int, pairs: DataFrame | None = None) -> DataFrame:
    """(v, m): members of each vertex's k-ball, the centre included."""
    pairs = pair_distances(g, k) if pairs is None else pairs
    return pairs.where(F.col("dist") <= k).select(F.col("a").alias("v"), F.col("b").alias("m")).union(g.vertices.select("vid", "vid"))


def induced(g: LabeledGraph, members: DataFrame) -> DataFrame:
    """Edges with both ends in ``members`` (vid)."""
    m = members.select("vid")
    return g.edges.join(m.withColumnRenamed("vid", "src"), "src", "left_semi").join(m.withColumnRenamed("vid", "dst"), "dst", "left_semi")


def component_of(g: LabeledGraph, start: int, survivors: DataFrame) -> DataFrame:
    """(vid) connected to ``start`` inside ``survivors``. A round per hop, each from the last frontier."""
    spark = g.vertices.sparkSession
    arcs = g.links().join(survivors.select(F.col("vid").alias("b")), "b", "left_semi")
    front = seen = spark.createDataFrame([(start,)], "vid long").join(survivors, "vid", "left_semi").select("vid")
    while True:
        front = cut(front.join(arcs, front["vid"] == arcs["a"]).select(F.col("b").alias("vid")).distinct().join(seen, "vid", "left_anti"))
        if front.isEmpty():
            return seen
        seen = cut(seen.union(front))


def graph_stats(g: LabeledGraph) -> DataFrame:
    """n_vertices, n_edges, edges per vertex and mean degree, in one row."""
    v, e = g.vertices.agg(F.count("*").alias("n_vertices")), g.edges.select("src", "dst").distinct().agg(F.count("*").alias("n_edges"))
    both = v.join(e, F.lit(True))
    return both.select("n_vertices", "n_edges", F.round(F.col("n_edges") / F.col("n_vertices"), 6).alias("edges_per_vertex"), F.round(2 * F.col("n_edges") / F.col("n_vertices"), 6).alias("mean_degree"))


def degrees(g: LabeledGraph) -> DataFrame:
    return g.links().groupBy(F.col("a").alias("vid")).agg(F.count("*").alias("degree"))
