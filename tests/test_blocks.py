"""Counts by blocks of vertices, against regions counted one by one; queries on several copies of a small table."""

import random
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from sgmatch.operators import index as ix, local
from sgmatch.operators.graph import LabeledGraph
from sgmatch.plans.query import CATALOGUE


@pytest.fixture(scope="module")
def ragged(spark):
    """A ring with chords and a hub, ids far apart, and a vertex without edges."""
    rng = random.Random(3)
    ids = [7 * i + 10**9 * (i % 3) for i in range(40)]
    edges = {(ids[i], ids[(i + 1) % 40]) for i in range(40)} | {tuple(rng.sample(ids, 2)) for _ in range(15)} | {(ids[5], ids[i]) for i in range(20, 28)}
    v = spark.createDataFrame([(x, "AB"[i % 2]) for i, x in enumerate([*ids, 5])], "vid long, vlabel string")
    return LabeledGraph.build(v, spark.createDataFrame(sorted(edges), "src long, dst long"))


@pytest.mark.parametrize(("k", "reach"), [(1, 1), (1, 2), (2, 2), (2, 3), (3, 1)])
def test_blocks_lose_nothing(ragged, monkeypatch, k, reach):
    monkeypatch.setattr(local, "BLOCK_VERTICES", 11)
    monkeypatch.setattr(local, "MEMBERS", 50)
    rows = lambda s: sorted(map(tuple, ix.build_index(ragged, k, reach, tuple(CATALOGUE), strategy=s).collect()))
    assert rows("pair") == rows("local")


@pytest.mark.parametrize("strategy", ["occurrence", "incremental"])
@pytest.mark.parametrize(("k", "reach"), [(2, 3), (3, 1)])
def test_strategies_by_blocks_lose_nothing(ragged, monkeypatch, strategy, k, reach):
    """Occurrences and their covers were joined over the whole graph; now a task grows those of its block."""
    for name, n in (("BLOCK_VERTICES", 11), ("MEMBERS", 50), ("GROWTH", 60)):
        monkeypatch.setattr(local, name, n)
    rows = lambda s, **kw: sorted(map(tuple, ix.build_index(ragged, k, reach, tuple(CATALOGUE), strategy=s, **kw).collect()))
    assert rows(strategy) == rows("local")
    assert rows(strategy, labels=["A"]) == rows("local", labels=["A"])


def test_index_writes_no_regions(ragged, monkeypatch):
    """Regions outnumber pairs by far; on 60 copies of the tables they filled the disk."""
    from sgmatch.operators import shapes

    for name in ("overlap_regions", "region_arcs"):
        monkeypatch.setattr(shapes, name, None)
        monkeypatch.setattr(ix, name, None)
    assert ix.build_index(ragged, 2, 2).count() > 100


def test_adaptive_index_stops_at_the_query(ragged, monkeypatch):
    """Pairs farther than any two query vertices change no verdict; on 60 copies of the tables they took most of the time."""
    from sgmatch.operators import match as mt
    from sgmatch.plans.query import QueryGraph

    q, asked, build = QueryGraph.of(list("ABA"), [(0, 1), (1, 2)]), [], ix.build_index
    far = [host for reach in range(1, 5) for host in mt.host_verdicts(ragged, ix.build_index(ragged, 2, reach), q, mt.Config(reach=reach)).where("ok").groupBy("qid").count().withColumn("reach", F.lit(reach)).collect()]
    note = lambda g, k, reach, *a, **kw: asked.append(reach) or build(g, k, reach, *a, **kw)
    monkeypatch.setattr(mt, "build_index", note)
    monkeypatch.setattr(ix, "build_index", note)
    _, trace, index, grown = mt.adaptive_candidates(ragged, q, 2, 0)
    assert asked == [1, 2] and grown == 2 and index.agg(F.max("dist")).first()[0] == 2
    assert sorted(trace) == sorted((r["qid"], r["reach"], r["count"]) for r in far)


def test_all_pairs_by_component(spark, monkeypatch):
    """Two rings and an edge: a task holds the arcs of one component only."""
    from sgmatch.operators import graph

    edges = [(i, (i + 1) % 9) for i in range(9)] + [(100 + i, 100 + (i + 1) % 6) for i in range(6)] + [(50, 51)]
    g = LabeledGraph.build(spark.createDataFrame([(x, "A") for x in {v for e in edges for v in e}], "vid long, vlabel string"), spark.createDataFrame(edges, "src long, dst long"))
    monkeypatch.setattr(graph, "BLOCK_PAIRS", 20)
    monkeypatch.setattr(graph, "TURNS", 2)
    ring = lambda n, base: {(base + i, base + j, min((i - j) % n, (j - i) % n)) for i in range(n) for j in range(n) if i != j}
    assert {tuple(r) for r in graph.all_pairs_distances(g).collect()} == ring(9, 0) | ring(6, 100) | {(50, 51, 1), (51, 50, 1)}
    assert {tuple(r) for r in graph.components(g).collect()} == {(v, 50 if 50 <= v < 60 else 0 if v < 50 else 100) for e in edges for v in e}


def test_all_pairs_makes_each_pair_once(spark, monkeypatch):
    """Both directions of each pair went from Python to the JVM, where half of the rows were dropped: on six copies of the
    tables that took too long. A ring of more sources than two words mark, with long ways, and a path."""
    from sgmatch import registry
    from sgmatch.operators import graph

    n, base = 150, 10**12
    edges = [(base + i, base + (i + 1) % n) for i in range(n)] + [(1, 2), (2, 3)]
    g = LabeledGraph.build(spark.createDataFrame([(x, "A") for x in {v for e in edges for v in e}], "vid long, vlabel string"), spark.createDataFrame(edges, "src long, dst long"))
    want = {(base + i, base + j, min(j - i, n - j + i)) for i in range(n) for j in range(i + 1, n)} | {(1, 2, 1), (2, 3, 1), (1, 3, 2)}
    for pairs, rows in ((n * 130, 1 << 16), (n * 7, 1000)):
        monkeypatch.setattr(graph, "BLOCK_PAIRS", pairs)
        monkeypatch.setattr(graph, "BATCH_ROWS", rows)
        got = [tuple(r) for r in graph.all_pairs_distances(g, once=True).collect()]
        assert len(got) == len(set(got)) and set(got) == want
        both = [tuple(r) for r in graph.all_pairs_distances(g).collect()]
        assert len(both) == 2 * len(got) and set(both) == want | {(b, a, d) for a, b, d in want}
    asked = []
    monkeypatch.setattr(registry, "all_pairs_distances", lambda g, once=False: asked.append(once) or graph.all_pairs_distances(g, once))
    registry.QUERIES["all_pairs"](spark, "/root/testdata/sf0.001")
    assert asked == [True]


@pytest.mark.parametrize("dense", [0, 10**9])
def test_large_regions_list_no_wedges(ragged, monkeypatch, dense):
    """All wedges of some regions at once took 12 GB where everybody has met everybody. Both ways of counting without them:
    by products of tiles and by few rows at once, in chunks and with regions that are forgotten."""
    for name, n in (("BLOCK_VERTICES", 23), ("MEMBERS", 50), ("GROWTH", 20), ("DENSE", dense), ("KEPT_REGIONS", 2)):
        monkeypatch.setattr(local, name, n, raising=False)
    alone, whole = [], local._large_region if hasattr(local, "_large_region") else None
    ids = sorted(r[0] for r in ragged.vertices.collect())
    place = {v: i for i, v in enumerate(ids)}
    near = {i: set() for i in range(len(ids))}
    for r in ragged.edges.collect():
        near[place[r["src"]]].add(place[r["dst"]])
        near[place[r["dst"]]].add(place[r["src"]])
    first = np.r_[0, np.cumsum([len(near[i]) for i in range(len(ids))])]
    ends = np.array([x for i in range(len(ids)) for x in sorted(near[i])])
    monkeypatch.setattr(local, "_large_region", lambda *a: alone.append(1) or whole(*a))
    for region in ("intersection", "union"):
        far, dist = local._balls(np.arange(len(ids)), first, ends, len(ids), 2, 20)
        a, b = far[dist > 0] // len(ids), far[dist > 0] % len(ids)
        a, b = a[a < b], b[a < b]
        got = local._by_region(a, b, far, len(ids), first, ends, tuple(CATALOGUE), region, 50, 20)
        want = local._by_region(a, b, far, len(ids), first, ends, tuple(CATALOGUE), region, 50, 1 << 40)
        assert all((np.concatenate(got[s]) == np.concatenate(want[s])).all() for s in CATALOGUE)
    assert alone
    rows = lambda s, r: sorted(map(tuple, ix.build_index(ragged, 2, 2, tuple(CATALOGUE), strategy=s, region=r).collect()))
    assert rows("pair", "intersection") == rows("local", "intersection")


def test_units_by_blocks(spark, ragged, monkeypatch):
    """Wedges were joined over the whole graph. Ids far apart and below zero, a hub, a vertex without edges, a double label."""
    from sgmatch.operators import baselines

    moved = ragged.vertices.select((F.col("vid") - 50).alias("vid"), "vlabel")
    g = LabeledGraph.build(moved, ragged.edges.select((F.col("src") - 50).alias("src"), (F.col("dst") - 50).alias("dst")))
    label = {r["vid"]: r["vlabel"] for r in g.vertices.collect()}
    edges = [(r["src"], r["dst"]) for r in g.edges.collect()]
    near = {v: {y for e in edges for x, y in (e, e[::-1]) if x == v} for v in label}
    want = {(v, label[v], len(near[v]), sum(a in near[v] and b in near[v] for a, b in edges), tuple(sorted(Counter(label[w] for w in near[v]).items()))) for v in label}
    for blocks, dense in ((11, 0), (50, 10**9)):
        monkeypatch.setattr(local, "BLOCK_VERTICES", blocks)
        monkeypatch.setattr(local, "DENSE", dense, raising=False)
        monkeypatch.setattr(local, "GROWTH", 20)
        assert {(r["vid"], r["vlabel"], r["degree"], r["nbr_edges"], tuple(sorted(r["nbr_labels"].items()))) for r in baselines.build_units(g).collect()} == want


def test_packed_neighbours_come_back():
    import pyarrow as pa

    lists = [[5], [-7, 0, 254, 255, 10**15], list(range(-300, 700, 3)), [0, 255, 510, 764]]
    batch = pa.RecordBatch.from_arrays([pa.array(range(4)), pa.array(lists, pa.list_(pa.int64()))], ["vid", "nbrs"])
    (out,) = local._packed([batch.slice(1)])
    assert list(local._unpacked(out["degree"].to_numpy(), out["near"].to_pylist())) == sum(lists[1:], [])


def test_path_sizes_have_no_budget(spark, monkeypatch):
    """The counts by length need no stored index; 60 copies of the tables were refused."""
    from sgmatch.operators import baselines

    monkeypatch.setattr(baselines, "path_estimate", lambda g, n: 1e12)
    g = LabeledGraph.build(spark.createDataFrame([(i, "A") for i in range(4)], "vid long, vlabel string"), spark.createDataFrame([(0, 1), (1, 2), (2, 3)], "src long, dst long"))
    assert {tuple(r) for r in baselines.build_path_index(g, 3, None).groupBy("len").count().collect()} == {(0, 4), (1, 6), (2, 4), (3, 2)}


def _copies(spark, path, n):
    """``n`` copies of the parts and lines of a small table with shifted keys."""
    for name, keys in (("part", ["p_partkey"]), ("lineitem", ["l_orderkey", "l_partkey"])):
        t = spark.read.parquet(f"/root/testdata/sf0.001/{name}.parquet")
        more = t.crossJoin(spark.range(n))
        more.select(*((t[c] + F.col("id") * 1_000_000).alias(c) if c in keys else t[c] for c in t.columns)).write.parquet(f"{path}/{name}.parquet")
    return str(path)


def test_made_up_graphs_read_the_tables(spark, tmp_path):
    """They came from constants and numbers of the driver's: the same whatever the tables held."""
    from sgmatch.operators import workloads
    from sgmatch.registry import QUERIES

    one, two = "/root/testdata/sf0.001", _copies(spark, tmp_path, 2)
    parts = {r[0] for r in spark.read.parquet(f"{two}/part.parquet").select("p_partkey").collect()}
    edges = [tuple(r) for r in QUERIES["graph_synthetic"](spark, two).collect()]
    ordered = sorted(parts)
    assert {x for e in edges for x in e} == parts and set(zip(ordered, ordered[1:])) <= set(edges)
    assert 5.5 < 2 * len(edges) / len(parts) < 6.5
    maps = lambda d: {r["shape"]: r["n_mappings"] for r in QUERIES["shape_catalogue"](spark, d).collect()}
    small = maps(one)
    assert max(small.values()) > 0 and maps(two) == {s: 2 * n for s, n in small.items()}
    sizes = [workloads.src.part_coorder(spark, d, 25, None, "brand_size10", every=4).vertices.count() for d in (one, two)]
    assert sizes[0] > 0 and sizes[1] == 2 * sizes[0]
