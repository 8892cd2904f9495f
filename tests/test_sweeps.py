"""What the sweeps leave behind, and the unit matcher against a plain one."""

import random
from pathlib import Path

from sgmatch.operators import baselines, index as ix, local, workloads
from sgmatch.operators.graph import LabeledGraph
from sgmatch.plans.query import QueryGraph
from sgmatch.session import shared_folder
from sgmatch.sources import tables as src


def test_a_planted_graph_takes_no_part_per_edge(spark, monkeypatch):
    """Each planted edge was a union of its own: the graphs of the query degree sweep took 14 s each."""
    parts = []
    monkeypatch.setattr(src.LabeledGraph, "build", lambda v, e: parts.append((v.rdd.getNumPartitions(), e.rdd.getNumPartitions())))
    for size in (4, 16):
        ring = [(i, (i + 1) % size) for i in range(size)]
        src.synth_graph(spark, 100, 4, 5, plant=ring, plant_labels=["L1"] * size, copies=2)
    assert parts[0] == parts[1]


def test_planted_copies_are_whole(spark):
    g = src.synth_graph(spark, 100, 4, 5, plant=[(0, 1), (1, 2), (0, 2)], plant_labels=["x", "y", "z"], copies=3)
    assert sorted(tuple(r) for r in g.vertices.where("vid >= 100").collect()) == [(100 + i, "xyz"[i % 3]) for i in range(9)]
    assert {(r["src"], r["dst"]) for r in g.edges.where("src >= 100").collect()} == {(100 + 3 * i + a, 100 + 3 * i + b) for i in range(3) for a, b in ((0, 1), (1, 2), (0, 2))}


def test_a_point_leaves_no_files(spark):
    """Tables of all points stayed until the end of the session."""
    folder = Path(shared_folder(spark).removeprefix("file:"))
    before = sorted(p.name for p in folder.iterdir() if p.name.startswith(("size-", "stored-", "rdd-")))
    rows = workloads.sweep(spark, "/root/testdata/sf0.001", "query_size", (3,), ("pair_index", "unit")).collect()
    assert [(r["method"], r["n_true"], r["n_correct"]) for r in rows if r["n_true"]] == [(m, rows[0]["n_true"], rows[0]["n_true"]) for m in ("pair_index", "unit")]
    assert sorted(p.name for p in folder.iterdir() if p.name.startswith(("size-", "stored-", "rdd-"))) == before


def test_unit_matcher_against_a_plain_one(spark):
    rng = random.Random(5)
    edges = sorted({tuple(sorted(rng.sample(range(40), 2))) for _ in range(110)})
    label = {v: "AB"[v % 2] for v in range(40)}
    g = LabeledGraph.build(spark.createDataFrame(sorted(label.items()), "vid long, vlabel string"), spark.createDataFrame(edges, "src long, dst long"))
    q = QueryGraph.of(list("ABABA"), [(0, 1), (1, 2), (2, 3), (3, 4), (0, 2), (1, 3)])
    units = baselines.build_units(g)
    cand = {(r["qid"], r["vid"]): r["missing"] for r in baselines.unit_candidates(units, q, 0.25).collect()}
    near = {v: {b for a, b in [*edges, *(e[::-1] for e in edges)] if a == v} for v in label}
    want = set()
    for first, steps in baselines.unit_plan(q, 0.4).items():
        for m in ({first: v} for qid, v in cand if qid == first):
            for i, back in steps:
                free = [(cand[i, b], b) for b in near[m[back[0]]] if (i, b) in cand and b not in m.values()]
                if not free:
                    break
                m[i] = min(free)[1]
            else:
                want.add((*(m[i] for i in range(q.n)), sum(m[b] not in near[m[a]] for a, b in q.edges)))
    assert len(want) > 5
    assert {tuple(r) for r in baselines.match_units(g, q, units, 0.25, 0.4, 2).collect()} == want


def test_distances_alone_by_blocks(spark):
    """The sweeps time the distances of the index by the blocks that the index is made of."""
    g = src.synth_graph(spark, 300, 4, 3)
    around = local.blocks_around(g, 2, 2, ["L0", "L1"])
    bare, full = (ix.build_index(g, labels=["L0", "L1"], shapes=s, around=around) for s in ((), ("triangle",)))
    assert sorted(map(tuple, bare.collect())) == sorted(map(tuple, full.drop("oc_triangle").collect()))


def test_label_schemes_share_their_edges(spark, monkeypatch):
    """Each of the seven points read and joined the lines again."""
    made, seen, real = [], [], src.coorder_edges
    monkeypatch.setattr(src, "coorder_edges", lambda *a, **kw: made.append(1) or real(*a, **kw))
    facts = lambda g: (sorted(map(tuple, g.vertices.collect())), sorted((r["src"], r["dst"]) for r in g.edges.collect()))
    monkeypatch.setattr(workloads, "measure", lambda p, point, g, q, methods: seen.append((point, facts(g))) or [])
    d = "/root/testdata/sf0.001"
    assert workloads.sweep(spark, d, "labels", ("type", "brand_size10")).count() == 0
    assert len(made) == 1
    assert seen == [(s, facts(src.part_coorder(spark, d, label=s))) for s in ("type", "brand_size10")]
