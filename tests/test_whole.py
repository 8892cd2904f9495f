"""Queries against brute force over the whole of a small fixture."""

import numpy as np
import pytest

from sgmatch.operators import workloads
from sgmatch.registry import QUERIES

#: Orders of parts: a ring of nine with a chord and a tail; no id is small, some differ by more than a word of 64.
ORDERS = [(200, 201), (201, 202), (202, 203), (203, 900), (900, 901), (901, 902), (902, 903), (903, 904), (904, 200), (202, 902), (904, 1500), (1500, 1501), (7000, 7001)]


@pytest.fixture(scope="module")
def parts(spark, tmp_path_factory):
    at = f"file://{tmp_path_factory.mktemp('parts')}"
    lines = [(i, p) for i, o in enumerate(ORDERS) for p in o]
    spark.createDataFrame(lines, "l_orderkey long, l_partkey long").selectExpr("*", "30.0D l_quantity", "'R' l_returnflag").write.parquet(f"{at}/lineitem.parquet")
    spark.createDataFrame([(p,) for p in {p for o in ORDERS for p in o}], "p_partkey long").selectExpr("*", "'LARGE' p_type").write.parquet(f"{at}/part.parquet")
    return at


def near():
    out: dict = {}
    for a, b in ORDERS:
        out.setdefault(a, set()).add(b)
        out.setdefault(b, set()).add(a)
    return out


def path_lengths(most: int) -> dict:
    """Lengths of the simple paths between each ordered pair."""
    out, level, nbrs = {}, [[v] for v in near()], near()
    for n in range(1, most + 1):
        level = [p + [w] for p in level for w in nbrs[p[-1]] if w not in p]
        for p in level:
            out.setdefault((p[0], p[-1]), []).append(n)
    return out


def test_all_pairs_covers_the_graph(spark, parts):
    nbrs, want = near(), set()
    for s in nbrs:
        seen, front = {s: 0}, [s]
        while front:
            front = [w for v in front for w in nbrs[v] if w not in seen and not seen.update({w: seen[v] + 1})]
        want |= {(s, v, d) for v, d in seen.items() if s < v}
    got = [tuple(r) for r in QUERIES["all_pairs"](spark, parts).collect()]
    assert len(got) == len(set(got)) and set(got) == want


@pytest.mark.parametrize("name, pick", [("longest_distance", lambda n: n[-1]), ("second_shortest", lambda n: n[1] if len(n) > 1 else None)])
def test_path_distances_cover_the_graph(spark, parts, name, pick):
    want = {(a, b, pick(n)) for (a, b), n in path_lengths(4).items() if pick(n)}
    got = [tuple(r) for r in QUERIES[name](spark, parts).collect()]
    assert len(got) == len(set(got)) and set(got) == want


def test_vector_knn_searches_all_labels(spark, tmp_path, monkeypatch):
    rng = np.random.default_rng(3)
    x = rng.normal(size=(60, 5)) * rng.uniform(0.1, 9, (60, 1))  # lengths differ, as cosine must not see them
    x[7] = x[31] = x[45] = x[52] = x[58] = x[59] = x[4]  # more equal vectors than neighbours
    x[20] = 0
    spark.createDataFrame([(int(i), [float(v) for v in r], int(i % 10)) for i, r in enumerate(x)], "vec_id long, embedding array<double>, label int").write.parquet(f"file://{tmp_path}/embeddings.parquet")
    size = np.linalg.norm(x, axis=1, keepdims=True)
    u = x / np.where(size == 0, 1, size)
    s = np.round(u @ u.T, 9)
    np.fill_diagonal(s, -np.inf)
    want = {tuple(sorted((a, int(b)))) for a in range(60) for b in np.lexsort((np.arange(60), -s[a]))[:4]}
    assert {tuple(r) for r in QUERIES["graph_vector_knn"](spark, f"file://{tmp_path}").collect()} == want
    monkeypatch.setattr("sgmatch.sources.tables.BLOCK_VECTORS", 5)  # more blocks than the least number
    assert {tuple(r) for r in QUERIES["graph_vector_knn"](spark, f"file://{tmp_path}").collect()} == want


def test_shared_lines_keep_every_link(spark, tmp_path):
    line = {c: f"{c} is a line of more than twenty" for c in "abcdef"}
    docs = {1: "abf", 2: "ab", 3: "bc", 4: "bc", 5: "cd", 6: "de", 7: "e", 8: "bc", 9: ""}
    rows = [(d, "\n".join(["short", *(f"  {line[c]} " for c in own)]), "en") for d, own in docs.items()]
    spark.createDataFrame(rows, "doc_id long, text string, lang string").write.parquet(f"file://{tmp_path}/documents.parquet")
    edges = [tuple(r) for r in QUERIES["graph_shared_lines"](spark, f"file://{tmp_path}").collect()]
    held: dict = {}
    for d, c in edges:
        held.setdefault(c, set()).add(d)
    links = {(a, b) for h in held.values() for a in h for b in h if a < b}
    assert links == {(a, b) for a in docs for b in docs if a < b and set(docs[a]) & set(docs[b])}
    sets = {frozenset(d for d in docs if c in docs[d]) for c in line}
    assert len(edges) == len(set(edges)) and sorted(map(sorted, held.values())) == sorted(sorted(x) for x in sets if len(x) > 1)


@pytest.mark.parametrize("parameter", sorted(workloads.FULL))
def test_sweeps_run_the_published_points(spark, monkeypatch, parameter):
    seen, graphs, asked = [], [], []
    monkeypatch.setattr(workloads, "measure", lambda p, point, g, q, methods: seen.append(point) or [])
    monkeypatch.setattr(workloads, "sample_query", lambda g, size, degree=None: asked.append(size))
    monkeypatch.setattr(workloads.src, "synth_graph", lambda spark, n, degree, labels, **kw: graphs.append((n, degree, labels)))
    for name in ("part_coorder", "user_cooccur"):  # of the defaults too, as their graph is made from the tables
        monkeypatch.setattr(workloads.src, name, lambda *a, **kw: None)
    assert QUERIES[f"bench_{parameter}"](spark, "/root/testdata/sf0.001").count() == 0
    assert tuple(seen) == workloads.FULL[parameter]
    if parameter not in ("protein", "social", "labels", "defaults"):
        want = {"vertices": [(n, 8, 250) for n in seen], "degree": [(5000, d, 250) for d in seen]}.get(parameter, [(5000, 8, 250)] * len(seen))
        assert graphs == want
    assert set(asked) <= (set(seen) if parameter in ("query_size", "protein", "social") else {20})
