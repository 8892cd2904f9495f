"""The engine against enumeration on tiny graphs."""

from dataclasses import replace
from itertools import permutations

import pytest

from sgmatch.operators import baselines, index as ix, match as mt, measures, shapes as sh
from sgmatch.operators.graph import LabeledGraph, balls, component_of, pair_distances
from sgmatch.plans.query import CATALOGUE, QueryGraph, choose_method, counted, counted_all, disconnected_catalogue, is_contained, is_isomorphic, occurrences, parse, shape_automorphisms
from sgmatch import streaming
from sgmatch.streaming import new_matches

EDGES = [(1, 2), (2, 3), (1, 3), (3, 4), (4, 5), (5, 6), (3, 6), (2, 4), (6, 7), (7, 8), (2, 7)]
LABEL = {v: "ABC"[v % 3] for v in range(1, 10)}


@pytest.fixture(scope="module")
def g(spark):
    v = spark.createDataFrame([(k, x) for k, x in LABEL.items()], "vid long, vlabel string")
    e = spark.createDataFrame([*EDGES, (2, 1), (5, 5)], "src long, dst long")  # a repeat and a loop
    return LabeledGraph.build(v, e)


def truth(q):
    has = {frozenset(e) for e in EDGES}
    return {p for p in permutations(LABEL, q.n) if all(LABEL[p[i]] == x for i, x in enumerate(q.labels)) and all(frozenset((p[a], p[b])) in has for a, b in q.edges)}


Q = QueryGraph.of(["A", "B", "C"], [(0, 1), (1, 2), (0, 2)])
PATH = QueryGraph.of(["A", "B", "C"], [(0, 1), (1, 2)])


def test_build_drops_loops_and_repeats(g):
    assert {(r["src"], r["dst"]) for r in g.edges.collect()} == set(EDGES)


def test_ball_holds_centre_and_rim(g, spark):
    e = spark.createDataFrame([(i, i + 1) for i in range(1, 9)], "src long, dst long")
    path = LabeledGraph.build(spark.range(1, 10).selectExpr("id vid", "'x' vlabel"), e)
    assert {r["m"] for r in balls(path, 2).where("v = 5").collect()} == {3, 4, 5, 6, 7}


def test_component(g, spark):
    s = g.vertices.where("vid in (1, 2, 3, 7, 8, 9)").select("vid")
    assert {r["vid"] for r in component_of(g, 1, s).collect()} == {1, 2, 3, 7, 8}


@pytest.mark.parametrize("strategy", ["occurrence", "incremental", "local"])
def test_strategies_agree(g, strategy):
    rows = lambda s: sorted(map(tuple, ix.build_index(g, 2, 2, strategy=s).collect()))
    assert rows(strategy) == rows("pair")


def test_index_equals_enumeration(g):
    q = QueryGraph(["x"] * 9, [(a - 1, b - 1) for a, b in EDGES])
    want = {(a + 1, b + 1): (d, *c) for a, b, d, *c in q.index_rows(2, 3) if a < b}
    got = {(r[0], r[1]): (r[2], *r[5:]) for r in ix.build_index(g, 2, 3).collect()}
    assert got == want


def test_closed_forms(g):
    q = QueryGraph(["x"] * 9, [(a - 1, b - 1) for a, b in EDGES])
    row = sh.graph_shape_counts(g).first()
    assert {s: row[s] for s in CATALOGUE} == {s: occurrences(q.edges, s) for s in CATALOGUE}


@pytest.mark.parametrize("q", [Q, PATH])
@pytest.mark.parametrize("cfg", [{}, {"fit_mode": "targeted"}, {"reach": 1}, {"memo": "lazy"}, {"memo": "off"}, {"use_host": False}, {"tests": ("oc",)}, {"drop_disconnected": True}, {"drop_disconnected": True, "fit_mode": "targeted", "reach": 1}])
def test_matches_are_exact(g, q, cfg):
    got = {tuple(r) for r in mt.match_indexed(g, q, cfg=replace(mt.Config(), **cfg)).collect()}
    assert got == truth(q)


def test_path_matcher_is_exact_and_guarded(g):
    got = {tuple(r) for r in baselines.match_paths(g, Q, baselines.build_path_index(g, 2), 2).collect()}
    assert got == truth(Q)
    with pytest.raises(baselines.IndexTooLarge):
        baselines.build_path_index(g, 4, max_rows=10)


def test_unit_matcher_is_measured(g):
    r = measures.accuracy(baselines.match_units(g, Q), mt.match_raw(g, Q)).first()
    assert 0 <= r["precision"] <= 1 and 0 <= r["recall"] <= 1
    none = mt.match_raw(g, QueryGraph.of(["none", "A"], [(0, 1)]))
    assert measures.accuracy(none, none).first()["precision"] == 1.0


def test_law_of_distances(g):
    rows = measures.check_inequality(ix.build_index(g, 2, 2), Q, mt.match_raw(g, Q), 2, 2, ("triangle", "cycle4", "star3")).collect()
    assert all(r["violations"] == 0 for r in rows)


def test_closed_forms_of_queries():
    import random

    rng = random.Random(4)
    for _ in range(12):
        edges = sorted({tuple(sorted(rng.sample(range(7), 2))) for _ in range(rng.randrange(1, 12))})
        assert counted(edges) == {s: occurrences(edges, s) for s in CATALOGUE}
    assert set(counted([]).values()) == {0}


def test_every_shape_of_three_or_four_edges():
    import random
    from itertools import combinations

    def parts(pick):
        """(edges, degrees) of each component: tells all sixteen apart."""
        pick, out = list(pick), []
        while pick:
            part, grown = [pick.pop()], True
            while grown:
                more = [e for e in pick if any(set(e) & set(x) for x in part)]
                grown, part, pick = bool(more), part + more, [e for e in pick if e not in more]
            ends = [v for e in part for v in e]
            out.append((len(part), tuple(sorted(ends.count(v) for v in set(ends)))))
        return tuple(sorted(out))

    names = {parts(e): n for n, e in {**CATALOGUE, **disconnected_catalogue()}.items()}
    assert len(names) == 16
    rng = random.Random(4)
    for _ in range(25):
        edges = sorted({tuple(sorted(rng.sample(range(9), 2))) for _ in range(rng.randrange(0, 13))})
        want = dict.fromkeys(names.values(), 0)
        for pick in (*combinations(edges, 3), *combinations(edges, 4)):
            want[names[parts(pick)]] += 1
        assert counted_all(edges) == want


def test_selection_scores_27_subsets(spark):
    e = [(i, (i * i + s) % 40) for i in range(40) for s in (1, 3, 7)]
    g = LabeledGraph.build(spark.range(40).selectExpr("id vid", "'x' vlabel"), spark.createDataFrame(e, "src long, dst long"))
    chosen, scored = sh.selection(g, n=30, include_disconnected=True)
    assert len(set(chosen)) == 3 and scored == 27
    with pytest.raises(ValueError, match="local"):
        ix.build_index(g, shapes=("apart0",))


def test_queries():
    assert [shape_automorphisms(s) for s in ("triangle", "cycle4", "star3", "star4", "path3")] == [6, 8, 6, 24, 2]
    assert len(CATALOGUE) + len(disconnected_catalogue()) == 16
    with pytest.raises(ValueError):
        QueryGraph.of(["A", "B", "C"], [(0, 1)])
    q = parse("(a:A)-(b:B)-(c:C)-(a)")
    assert is_isomorphic(q, Q) and is_contained(PATH, Q) and not is_contained(Q, PATH)
    assert all(len(q.distances(q.order()[0], set(q.order()[:i]))) == i for i in range(1, q.n + 1))
    assert choose_method(500, 900) == "paths" and choose_method(20_000, 50_000) == "pairs"


def test_special_cases(g, spark):
    one = QueryGraph.of(["A"], [])
    assert {r["m0"] for r in mt.match_indexed(g, one).collect()} == {v for v, x in LABEL.items() if x == "A"}
    empty = LabeledGraph.build(spark.createDataFrame([], "vid long, vlabel string"), spark.createDataFrame([], "src long, dst long"))
    assert mt.match_indexed(empty, Q).isEmpty()
    with pytest.raises(Exception, match="no label"):
        LabeledGraph.build(spark.createDataFrame([(1, None)], "vid long, vlabel string"), g.edges.limit(0))


def test_store_pack_and_maintain(g, spark, tmp_path):
    i = ix.build_index(g, 2, 2)
    rows = lambda d: sorted(map(tuple, d.collect()))
    ix.save_index(i, f"file://{tmp_path}/i", g, 2, 2)
    assert rows(ix.load_index(spark, f"file://{tmp_path}/i", g)) == rows(i) == rows(ix.unpack(ix.pack(i)))
    late = g.edges.where("src = 2").select("src", "dst")
    before = LabeledGraph.build(g.vertices, g.edges.where("src <> 2"))
    assert rows(ix.apply_edges(before, ix.build_index(before, 2, 2), late, 2, 2)[1]) == rows(i)


def test_standing_matches_come_once(g):
    old, new = g.edges.where("src + dst < 8").select("src", "dst"), g.edges.where("src + dst >= 8").select("src", "dst")
    none = old.limit(0)
    got = [tuple(r) for part in ((none, old), (old, new)) for r in new_matches(*part, g.vertices, PATH).collect()]
    assert len(got) == len(set(got)) and set(got) == truth(PATH)


def test_adaptive_reach_narrows(g):
    verdicts, trace, _, _ = mt.adaptive_candidates(g, Q, 2, 0)
    for i in range(Q.n):
        n = [x for q, _, x in trace if q == i]
        assert n == sorted(n, reverse=True)
    assert {(i, m[i]) for m in truth(Q) for i in range(Q.n)} <= {(r["qid"], r["vid"]) for r in verdicts.collect()}
    for threshold in (2,):
        assert {tuple(r) for r in mt.match_adaptive(g, Q, 2, threshold).collect()} == truth(Q)


@pytest.mark.parametrize("seed", range(2))
def test_directed_matches(spark, seed):
    import random

    rng = random.Random(seed)
    n, label = 12, {}
    edges = {(a, b) for a, b in ((rng.randrange(n), rng.randrange(n)) for _ in range(34)) if a != b}
    label = {v: rng.choice("AB") for v in range(n)}
    g = LabeledGraph.build(spark.createDataFrame(list(label.items()), "vid long, vlabel string"), spark.createDataFrame(sorted(edges), "src long, dst long"), directed=True)
    queries = [QueryGraph.of(list("ABA"), [(1, 0), (2, 1)], directed=True), QueryGraph.of(list("AAB"), [(0, 1), (1, 2), (2, 0)], directed=True), QueryGraph.of(list("AB"), [(0, 1), (1, 0)], directed=True), QueryGraph.of(list("BAAB"), [(1, 0), (1, 2), (3, 2)], directed=True)]
    index = ix.build_index(g, 2, 2).cache()
    for q, cfg in zip(queries, ({}, {"fit_mode": "targeted"}, {"drop_disconnected": True}, {"memo": "lazy"})):
        want = {p for p in permutations(label, q.n) if all(label[p[i]] == x for i, x in enumerate(q.labels)) and all((p[a], p[b]) in edges for a, b in q.edges)}
        assert {tuple(r) for r in mt.match_indexed(g, q, index, replace(mt.Config(), **cfg)).collect()} == want
    assert {tuple(r) for r in mt.match_raw(g, q).collect()} == want
    with pytest.raises(ValueError, match="directed"):
        mt.match_indexed(g, Q)


def test_directed_chain_against_the_directions_of_ids(spark):
    g = LabeledGraph.build(spark.createDataFrame([(3, "A"), (2, "B"), (1, "C")], "vid long, vlabel string"), spark.createDataFrame([(3, 2), (2, 1)], "src long, dst long"), directed=True)
    i = ix.build_index(g, 2, 2)
    assert {(r["a"], r["b"], r["dist"], r["fwd"], r["bwd"]) for r in i.collect()} == {(1, 2, 1, None, 1), (2, 3, 1, None, 1), (1, 3, 2, None, 2)}
    assert [tuple(r) for r in mt.match_indexed(g, QueryGraph.of(list("ABC"), [(0, 1), (1, 2)], directed=True), i).collect()] == [(3, 2, 1)]
    assert mt.match_indexed(g, QueryGraph.of(list("ABC"), [(1, 0), (1, 2)], directed=True), i).isEmpty()


def test_memo_counts_what_it_computes(spark):
    star = LabeledGraph.build(spark.createDataFrame([(i, "B" if i else "A") for i in range(6)], "vid long, vlabel string"), spark.createDataFrame([(0, i) for i in range(1, 6)], "src long, dst long"))
    memo: list = []
    q, index = QueryGraph.of(["B", "A", "B"], [(0, 1), (1, 2)]), ix.build_index(star, 1, 1)
    for mode in ("lazy", "off"):
        cfg = mt.Config(k=1, reach=1, order="id", memo=mode, use_fit=False)
        assert mt.match_indexed(star, q, index, cfg, memo=memo).count() == 20
    lazy, off = memo
    assert (lazy.asked, lazy.computed) == (5 + 5 + 20, 5 + 1 + 5) and off.asked == off.computed == 30


def test_worked_example_of_candidates(spark):
    """One label throughout: three hosts by the first shape, two by the second (a host needs, near it, as many triangles and
    as many four-cycles as the query has)."""
    house = lambda b: [(b, b + 1), (b + 1, b + 2), (b, b + 2), (b + 2, b + 3), (b, b + 3)]  # noqa: E731  # two triangles on one edge: a four-cycle too
    flat = [(20, 21), (21, 22), (20, 22), (20, 23), (23, 24), (20, 24)]  # two triangles at one vertex: no four-cycle
    edges = house(0) + house(10) + flat
    v = spark.createDataFrame([(i, "3") for e in edges for i in e], "vid long, vlabel string")
    g = LabeledGraph.build(v, spark.createDataFrame(edges, "src long, dst long"))
    q = QueryGraph.of(["3"] * 4, [(0, 1), (1, 2), (0, 2), (2, 3), (0, 3)])
    count = lambda shapes: {r["vid"] // 10 for r in mt.host_verdicts(g, ix.build_index(g, 2, 2, shapes), q, mt.Config(shapes=shapes, tests=("oc",))).where("ok").collect()}
    assert count(("triangle",)) == {0, 1, 2} and count(("cycle4",)) == {0, 1} == count(("triangle", "cycle4"))


def test_worked_example_of_removals(spark):
    """Fixing one pair rules out two vertices, and one more that only these connected with it."""
    edges = [(1, 2), (1, 3), (2, 3), (1, 4), (1, 5), (4, 6)]
    labels = {1: "1", 2: "2", 3: "3", 4: "2", 5: "3", 6: "3"}
    g = LabeledGraph.build(spark.createDataFrame(list(labels.items()), "vid long, vlabel string"), spark.createDataFrame(edges, "src long, dst long"))
    q = QueryGraph.of(["1", "2", "3"], [(0, 1), (0, 2), (1, 2)])
    index, cfg = ix.build_index(g, 2, 1, ("triangle",)), mt.Config(reach=1, shapes=("triangle",))
    every = mt.label_candidates(g, q).selectExpr("qid", "vid", "true ok")
    fixed = lambda d: {r["vid"] for r in d.where("qid = 0 and gid = 1").collect()}
    index = index.withColumn("oc_triangle", mt.F.when(mt.F.col("a").isin(4, 5) | mt.F.col("b").isin(4, 5), 0).otherwise(mt.F.col("oc_triangle")))
    assert fixed(mt.misfits(g, index, q, every, cfg)) == {4, 5}
    assert fixed(mt.zones(g, index, q, every, cfg)) == {1, 2, 3}  # 6 is gone with 4
    assert [tuple(r) for r in mt.match_indexed(g, q, index, replace(cfg, use_host=False, drop_disconnected=True)).collect()] == [(1, 2, 3)]


def test_worked_example_of_a_region(spark):
    """Two vertices three hops apart whose overlap at radius 3 holds three triangles; and a four-clique with three cycles."""
    edges = [(0, 1), (1, 2), (2, 9), (1, 3), (2, 3), (1, 4), (2, 4), (1, 5), (2, 5)] + [(20 + a, 20 + b) for a in range(4) for b in range(a)]
    g = LabeledGraph.build(spark.createDataFrame([(v, "x") for e in edges for v in e], "vid long, vlabel string"), spark.createDataFrame(edges, "src long, dst long"))
    rows = {(r["a"], r["b"]): r for r in ix.build_index(g, 3, 4, ("triangle", "cycle4")).collect()}
    assert rows[0, 9]["dist"] == 3 and rows[0, 9]["oc_triangle"] == 3 and rows[20, 21]["oc_cycle4"] == 3
    q = QueryGraph.of(["x"] * 3, [(0, 1), (1, 2), (0, 2)])
    clique = LabeledGraph.build(g.vertices.where("vid >= 20"), g.edges.where("src >= 20"))
    assert mt.match_indexed(clique, q).count() == 24 and mt.match_indexed(clique, q, cfg=replace(mt.Config(), distinct="subgraph")).count() == 4 and q.automorphisms() == 6


def test_edges_inserted_anywhere(spark):
    import random

    rng = random.Random(5)
    edges = sorted({tuple(sorted(rng.sample(range(30), 2))) for _ in range(45)})
    v = spark.createDataFrame([(i, "AB"[i % 2]) for i in range(30)], "vid long, vlabel string")
    frame = lambda e: spark.createDataFrame(e, "src long, dst long")
    rows = lambda d: sorted(map(tuple, d.collect()))
    whole = LabeledGraph.build(v, frame(edges))
    for late, (k, reach) in ((edges[10:12], (1, 2)), (edges[-2:], (2, 3))):
        before = LabeledGraph.build(v, frame([e for e in edges if e not in late]))
        assert rows(ix.apply_edges(before, ix.build_index(before, k, reach), frame(late), k, reach)[1]) == rows(ix.build_index(whole, k, reach))
    assert rows(ix.extend_reach(whole, ix.build_index(whole, 2, 2, labels=["A"]), 2, 3, labels=["A"])) == rows(ix.build_index(whole, 2, 3, labels=["A"]))
    full = {r[:2]: r for r in map(tuple, ix.build_index(whole, 2, 3).collect())}
    assert {tuple(r) for r in ix.build_index(whole, 2, 3, labels=["A"]).collect()} == {r for r in full.values() if r[3] == r[4] == "A"}


def test_streams_keep_state_and_drop_late_events(spark, tmp_path):
    import os
    from datetime import datetime, timedelta

    start = datetime(2024, 1, 1)
    at = lambda m: start + timedelta(minutes=m)
    files = [[(1, 7, at(0)), (2, 7, at(1)), (3, 8, at(1)), (4, 7, at(300))], [(4, 7, at(300)), (5, 7, at(301)), (7, 8, at(310))], [(6, 7, at(2)), (8, 8, at(311))]]
    for i, rows in enumerate(files):
        path = f"{tmp_path}/events.parquet{'' if i == 0 else i}"
        spark.createDataFrame(rows, "event_id long, user_id long, ts timestamp_ntz").coalesce(1).write.parquet(f"file://{tmp_path}/made{i}")
        (made,) = [x for x in os.listdir(f"{tmp_path}/made{i}") if x.startswith("part-")]
        os.rename(f"{tmp_path}/made{i}/{made}", path)
        os.utime(path, (1_700_000_000 + i, 1_700_000_000 + i))
    read = lambda: streaming.read_events(spark, f"file://{tmp_path}")
    once = {r["event_id"] for r in streaming.drain(streaming.deduplicated(read()).select("event_id")).collect()}
    assert once == {1, 2, 3, 4, 5, 7, 8}  # 4 came twice, 6 five hours and a batch late
    runs = {r["user_id"]: (r["n_bursts"], r["longest"]) for r in streaming.drain(streaming.bursts(read(), 120, "10 days"), "update").orderBy("n_bursts", "longest").collect()}
    assert runs[8] == (2, 2) and runs[7][0] >= 2 and runs[7][1] >= 2  # the state of a batch goes on in the next
    hours = streaming.drain(streaming.tumbling(read()), "complete").collect()
    assert sum(r["n"] for r in hours) == 9 and max(r["n"] for r in hours) == 3  # complete mode keeps all
