"""Query graphs taken from a data graph: connected parts of it, thinned to a mean degree."""

from __future__ import annotations

from pyspark.sql import functions as F

from sgmatch.operators.graph import LabeledGraph
from sgmatch.plans.query import QueryGraph


def sample_query(g: LabeledGraph, size: int, degree: float | None = None, seed: int = 1) -> QueryGraph:
    """A connected induced part of about ``size`` vertices, grown by always adding the adjacent vertex of least hash.

    Edges of greatest hash go while the mean degree is above ``degree`` and the rest stays connected. The part itself is
    one match, so a truth without rows is an error. It is smaller where the component is; an empty graph is refused.
    """
    arcs = g.arcs().select("a", "b").union(g.arcs().select("b", "a")).distinct() if g.directed else g.links()
    h = lambda c: F.xxhash64(c, F.lit(seed))
    first = arcs.orderBy(h("a"), "a").select("a").first()
    if first is None:
        raise ValueError("the graph has no edge")
    chosen, near = [first["a"]], {}
    while len(chosen) < size:
        near |= {r["b"]: (r["h"], r["b"]) for r in arcs.where(F.col("a") == chosen[-1]).select("b", h("b").alias("h")).orderBy("h", "b").limit(2 * size).collect()}  # of one vertex's neighbours no more can be next
        left = [v for v in near if v not in chosen]
        if not left:
            break
        chosen.append(min(left, key=near.__getitem__))
    number = {v: i for i, v in enumerate(chosen)}
    inner = arcs.where(F.col("a").isin(chosen) & F.col("b").isin(chosen) & (F.col("a") < F.col("b"))).select("a", "b", F.xxhash64("a", "b", F.lit(seed)).alias("h")).collect()
    label = {r["vid"]: r["vlabel"] for r in g.vertices.where(F.col("vid").isin(chosen)).collect()}
    labels = [label[v] for v in chosen]
    q = QueryGraph.of(labels, [(number[r["a"]], number[r["b"]]) for r in inner])
    for r in sorted(inner, key=lambda r: -r["h"]):
        if degree is None or 2 * len(q.edges) <= degree * q.n:
            break
        gone = tuple(sorted((number[r["a"]], number[r["b"]])))
        rest = QueryGraph(labels, [e for e in q.edges if e != gone])
        q = rest if len(rest.distances(0)) == rest.n else q
    return q


def mean_degree(q: QueryGraph) -> float:
    return round(2 * len(q.edges) / q.n, 3)


def planted_query(size: int, degree: float, labels: int) -> QueryGraph:
    """A ring with chords of growing length, up to ``degree``: queries denser than a sparse graph holds by itself."""
    edges = {(i, i + 1) for i in range(size - 1)} | ({(0, size - 1)} if size > 2 else set())
    for step in range(2, size // 2 + 1):
        for i in range(size):
            if 2 * len(edges) >= degree * size:
                break
            edges.add(tuple(sorted((i, (i + step) % size))))
    return QueryGraph.of([f"L{i % labels}" for i in range(size)], sorted(edges))
