"""Experiment sweeps: one parameter varied, three methods measured against the exact answer.

Each sweep takes its points as a parameter; ``FULL`` are those of the published experiments, which the registered queries
run. The driver loops over points only.
"""

from __future__ import annotations

import time
from collections.abc import Callable, Iterable

from pyspark.sql import DataFrame, SparkSession

from sgmatch.operators import baselines, index as ix, match as mt, measures
from sgmatch.operators.graph import LabeledGraph
from sgmatch.operators.local import blocks_around
from sgmatch.plans.query import QueryGraph
from sgmatch.plans.sampler import mean_degree, planted_query, sample_query
from sgmatch.session import scratch, stored, stored_at
from sgmatch.sources import tables as src

SCHEMA = (
    "parameter string, point string, method string, status string, n_vertices long, n_edges long, q_vertices int, q_edges int, q_degree double, "
    "index_rows long, index_bytes long, distance_ms long, build_ms long, query_ms long, n_true long, n_found long, n_correct long, precision double, recall double"
)
METHODS = ("pair_index", "unit", "paths")

#: Points of the published sweeps. Fixed values.
FULL = {
    "protein": (4, 6, 8, 10, 12, 15, 20),
    "social": (4, 6, 8, 10, 12),
    "vertices": (200, 500, 1000, 2000, 3000, 5000, 10000),
    "degree": (2, 3, 4, 6, 7, 8),
    "query_size": (3, 5, 10, 15, 20, 25),
    "query_degree": (2, 4, 6, 8, 10, 12, 14, 16),
    "labels": ("type", "brand", "brand_type", "brand_size10", "brand_type_size4", "brand_type_size", "unique_id"),
    "match_count": (1, 5, 10, 20),
    "defaults": (5000,),
}
#: Rows above which the path index is refused. With paths of 4 edges, as published, that is between 3,000 and 5,000 vertices
#: of degree 8, or between degrees 7 and 8 of 5,000 vertices: about where the published one ran out of memory.
PATH_ROWS = 20_000_000
#: What a sweep over another parameter keeps: vertices, mean degree and labels of the graph, vertices and mean degree of the query.
VERTICES, DEGREE, N_LABELS, Q_VERTICES, Q_DEGREE = 5000, 8, 250, 20, 4


def _clock(make: Callable):
    start = time.perf_counter()
    out = make()
    return out, round(1000 * (time.perf_counter() - start))


def _pair_index(g: LabeledGraph, labels: list[str]) -> tuple[tuple[DataFrame, str], int, int]:
    """The stored index; the milliseconds of its distances, which are the same work by blocks without regions and
    counts; those of all of it."""
    around, shared_ms = _clock(lambda: blocks_around(g, 2, 2, labels))
    _, distance_ms = _clock(lambda: ix.build_index(g, shapes=(), labels=labels, around=around).write.format("noop").mode("overwrite").save())
    out, build_ms = _clock(lambda: stored_at(ix.build_index(g, labels=labels, around=around)))
    return out, shared_ms + distance_ms, shared_ms + build_ms


def measure(parameter: str, point, g: LabeledGraph, q: QueryGraph, methods: Iterable[str] = METHODS, path_len: int = 4, path_rows: int = PATH_ROWS) -> list[tuple]:
    """A row per method. A path index over its row budget is reported as ``too_large``, without an answer. Of the pair
    index's build time, ``distance_ms`` is what distances take; the rest goes to regions and counts."""
    truth = stored(mt.match_raw(g, q))
    build = {"unit": lambda: baselines.build_units(g), "paths": lambda: baselines.build_path_index(g, path_len, path_rows)}
    ask = {"pair_index": lambda i: mt.match_indexed(g, q, i), "unit": lambda i: baselines.match_units(g, q, i), "paths": lambda i: baselines.match_paths(g, q, i, path_len)}
    head = (g.vertices.count(), g.edges.count(), q.n, len(q.edges), mean_degree(q))
    rows = []
    for method in methods:
        try:
            if method == "pair_index":
                (index, path), distance_ms, build_ms = _pair_index(g, sorted(set(q.labels)))
            else:
                ((index, path), build_ms), distance_ms = _clock(lambda: stored_at(build[method]())), None
        except baselines.IndexTooLarge as e:
            rows.append((parameter, str(point), method, "too_large", *head, round(e.estimated), *[None] * 9))
            continue
        found, query_ms = _clock(lambda: stored(ask[method](index)))
        a = measures.accuracy(found, truth).first()
        cost = (index.count(), measures.index_bytes(g.vertices.sparkSession, path), distance_ms, build_ms, query_ms)
        rows.append((parameter, str(point), method, "ok", *head, *cost, a["n_true"], a["n_found"], a["n_correct"], float(a["precision"]), float(a["recall"])))
    return rows


def _protein(spark, sf_dir, size):
    parts = src.read(spark, sf_dir, "part").count()  # 6,410 of 20,000 parts, so the mean degree is alike at every scale
    g = src.part_coorder(spark, sf_dir, 18, None, "brand_type_size4", round(0.3205 * parts))
    return g, sample_query(g, size)


def _social(spark, sf_dir, size, g=None):
    g = src.user_cooccur(spark, sf_dir, 60) if g is None else g
    return g, sample_query(g, size)


def _vertices(spark, sf_dir, n):
    g = src.synth_graph(spark, n, DEGREE, N_LABELS)
    return g, sample_query(g, Q_VERTICES, Q_DEGREE)


def _degree(spark, sf_dir, d):
    g = src.synth_graph(spark, VERTICES, d, N_LABELS)
    return g, sample_query(g, Q_VERTICES, Q_DEGREE)


def _query_size(spark, sf_dir, size):
    g = src.synth_graph(spark, VERTICES, DEGREE, N_LABELS)
    return g, sample_query(g, size, Q_DEGREE)


def _query_degree(spark, sf_dir, d):
    q = planted_query(Q_VERTICES, d, N_LABELS)
    return src.synth_graph(spark, VERTICES, DEGREE, N_LABELS, plant=q.edges, plant_labels=q.labels, copies=2), q


def _labels(spark, sf_dir, scheme, edges=None):
    g = src.part_coorder(spark, sf_dir, label=scheme, edges=edges)
    return g, sample_query(g, Q_VERTICES, Q_DEGREE)


def _match_count(spark, sf_dir, copies):
    q = planted_query(Q_VERTICES, Q_DEGREE, N_LABELS)
    return src.synth_graph(spark, VERTICES, DEGREE, N_LABELS, plant=q.edges, plant_labels=q.labels, copies=copies), q


def _defaults(spark, sf_dir, n):
    """Of 20,000 parts ``n``, as many of more: at sf0.1 4,996 vertices of mean degree 8.3, with 250 labels."""
    g = src.part_coorder(spark, sf_dir, 25, None, "brand_size10", every=20_000 // n)
    return g, sample_query(g, Q_VERTICES, Q_DEGREE)


MAKE = {"protein": _protein, "social": _social, "vertices": _vertices, "degree": _degree, "query_size": _query_size, "query_degree": _query_degree, "labels": _labels, "match_count": _match_count, "defaults": _defaults}
#: What all points of a sweep share: the label schemes differ in nothing but labels, the social queries are of one graph.
SHARED = {"labels": lambda spark, sf_dir: stored(src.coorder_edges(spark, sf_dir).distinct()), "social": lambda spark, sf_dir: src.user_cooccur(spark, sf_dir, 60)}


def sweep(spark: SparkSession, sf_dir: str, parameter: str, points: Iterable | None = None, methods: Iterable[str] = METHODS) -> DataFrame:
    """All points of one sweep; times in milliseconds, accuracy against the index-free answer."""
    rows: list[tuple] = []
    with scratch(spark):
        shared = [SHARED[parameter](spark, sf_dir)] if parameter in SHARED else []
        for point in FULL[parameter] if points is None else points:
            with scratch(spark):  # a point hands on its figures only
                rows += measure(parameter, point, *MAKE[parameter](spark, sf_dir, point, *shared), methods)
    return spark.createDataFrame(rows, SCHEMA)
