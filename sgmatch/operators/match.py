"""Matching: index-free joins, the two index tests, level-by-level growth, verdict memo and adaptive reach."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from sgmatch.operators.graph import LabeledGraph
from sgmatch.operators.index import both_ways, build_index, extend_reach
from sgmatch.plans.query import DEFAULT_SHAPES, QueryGraph
from sgmatch.session import cut, stored


@dataclass(frozen=True)
class Config:
    """What the matcher uses; every setting gives the same answers."""

    k: int = 2
    reach: int = 2
    shapes: tuple[str, ...] = DEFAULT_SHAPES
    order: str = "max_backward_edges"
    use_host: bool = True  # test A
    use_fit: bool = True  # test B
    fit_mode: str = "plain"  # or targeted
    tests: tuple[str, ...] = ("dist", "oc")
    memo: str = "eager"  # lazy, off
    drop_disconnected: bool = False  # after test B, what the fixed pair isn't connected with goes too
    induced: bool = False
    distinct: str = "mapping"  # or subgraph
    cut_every: int = 5


def label_candidates(g: LabeledGraph, q: QueryGraph) -> DataFrame:
    """(qid, vid) of equal labels. The query's labels are at most its vertices: broadcast."""
    rows = g.vertices.sparkSession.createDataFrame(list(enumerate(q.labels)), "qid int, vlabel string")
    return g.vertices.join(F.broadcast(rows), "vlabel").select("qid", "vid")


def _schema(cfg: Config, head: str) -> str:
    return head + ", " + ", ".join(f"q_{s} long" for s in cfg.shapes) + ", qf int, qb int"


def _ways(q: QueryGraph, reach: int, a: int, b: int) -> tuple[int | None, int | None]:
    """Hops along the directions from a to b and back, where they are within the reach."""
    if not q.directed:
        return None, None
    near = lambda d: d if d is not None and d <= reach else None
    return near(q.directed_distance(a, b)), near(q.directed_distance(b, a))


def _need_table(spark, q: QueryGraph, cfg: Config) -> tuple[DataFrame, dict[int, int]]:
    """(qid, qlabel, need_no, lbl, d, counts, ways): what each query vertex needs near it; and how many needs each has."""
    pairs = [(r[0], r[1]) for r in q.index_rows(cfg.k, cfg.reach, cfg.shapes)]  # in the order of the needs
    needs = [(*n, *_ways(q, cfg.reach, *p)) for n, p in zip(q.needs(cfg.k, cfg.reach, cfg.shapes), pairs)]
    table = spark.createDataFrame(needs, _schema(cfg, "qid int, qlabel string, need_no int, lbl string, d int"))
    return F.broadcast(table), {i: sum(x[0] == i for x in needs) for i in range(q.n)}


def _enough(cfg: Config, index: DataFrame, dist: str) -> Column:
    """Whether a data pair is as near as the query pair, in hops and along the directions, and holds as many occurrences."""
    cond = F.lit(True)
    if "dist" in cfg.tests:
        cond &= F.col("dist") <= F.col(dist)
        if "fwd" in index.columns:
            for way, most in (("fwd", "qf"), ("bwd", "qb")):
                cond &= F.col(most).isNull() | (F.coalesce(F.col(way), F.lit(127)) <= F.col(most))
    if "oc" in cfg.tests:
        for s in cfg.shapes:
            cond &= F.col(f"oc_{s}") >= F.col(f"q_{s}")
    return cond


def _met(counts: dict[int, int]) -> Column:
    """How many different needs are met: a bit per need, merged before the shuffle, while they fit in a long."""
    return F.bit_count(F.bit_or(F.expr("shiftleft(1L, need_no)"))) if max(counts.values(), default=0) <= 62 else F.countDistinct("need_no")


def host_verdicts(g: LabeledGraph, index: DataFrame, q: QueryGraph, cfg: Config = Config()) -> DataFrame:
    """(qid, vid, ok): whether a vertex can host a query vertex. Every other query vertex within the reach needs a
    witness of its label, no farther and with no fewer overlap occurrences. One aggregation: the witnesses' numbers
    are collected per (qid, vid) and compared with the number of needs."""
    spark = g.vertices.sparkSession
    table, counts = _need_table(spark, q, cfg)
    asked = F.broadcast(spark.createDataFrame(list(counts.items()), "qid int, n_needs int"))
    met = both_ways(index).join(table, (F.col("label_a") == F.col("qlabel")) & (F.col("label_b") == F.col("lbl")) & _enough(cfg, index, "d"))
    have = met.groupBy("qid", F.col("a").alias("vid")).agg(_met(counts).alias("met"))
    out = label_candidates(g, q).join(have, ["qid", "vid"], "left").join(asked, "qid")
    return out.select("qid", "vid", (F.coalesce("met", F.lit(0)) >= F.col("n_needs")).alias("ok"))


def _fit_table(spark, q: QueryGraph, cfg: Config) -> DataFrame:
    """(qid, uid, lbl, qd, counts, ways): what each other query vertex is to a query vertex."""
    rows = [(*r, *_ways(q, cfg.reach, r[0], r[1])) for r in q.fits(cfg.k, cfg.reach, cfg.shapes)]
    return F.broadcast(spark.createDataFrame(rows, _schema(cfg, "qid int, uid int, lbl string, qd int")))


def misfits(g: LabeledGraph, index: DataFrame, q: QueryGraph, verdicts: DataFrame, cfg: Config = Config()) -> DataFrame:
    """(qid, gid, vid): having fixed qid -> gid, the close vertices that no query vertex can stand for."""
    near = both_ways(index).join(verdicts.where("ok").select("qid", F.col("vid").alias("a")), "a")
    table = _fit_table(g.vertices.sparkSession, q, cfg)
    fine = near.join(table, (near["qid"] == table["qid"]) & (near["label_b"] == table["lbl"]) & _enough(cfg, index, "qd"), "left_anti")
    return fine.select("qid", F.col("a").alias("gid"), F.col("b").alias("vid"))


def zones(g: LabeledGraph, index: DataFrame, q: QueryGraph, verdicts: DataFrame, cfg: Config = Config()) -> DataFrame:
    """(qid, gid, vid): having fixed qid -> gid, the vertices that stay: those that can host a query vertex, aren't ruled
    out by the fixed pair, and are connected with it through such vertices, within as many hops as the query has."""
    true = cut(verdicts.where("ok").select("qid", "vid"))
    hosts = cut(true.select("vid").distinct())
    arcs = g.skeleton().links()
    arcs = cut(arcs.join(hosts.withColumnRenamed("vid", "a"), "a", "left_semi").join(hosts.withColumnRenamed("vid", "b"), "b", "left_semi").select("a", "b"))
    gone = cut(misfits(g, index, q, verdicts, cfg).join(hosts, "vid", "left_semi").select("qid", "gid", "vid"))
    seen = front = cut(true.select("qid", F.col("vid").alias("gid"), "vid"))
    for _ in range(q.n - 1):
        step = front.join(arcs, front["vid"] == arcs["a"]).select("qid", "gid", F.col("b").alias("vid")).distinct()
        front = cut(step.join(gone, ["qid", "gid", "vid"], "left_anti").join(seen, ["qid", "gid", "vid"], "left_anti"))
        if front.isEmpty():
            break
        seen = cut(seen.union(front))
    return seen


def connected_verdicts(q: QueryGraph, verdicts: DataFrame, zone: DataFrame) -> DataFrame:
    """Verdicts after removing what is disconnected: a host stays true only if its zone holds a host of every query vertex."""
    hosts = zone.join(verdicts.where("ok").select(F.col("qid").alias("uid"), "vid"), "vid").groupBy("qid", "gid").agg(F.countDistinct("uid").alias("n"))
    full = hosts.where(F.col("n") == q.n).select("qid", F.col("gid").alias("vid"), F.lit(True).alias("_full"))
    return verdicts.join(full, ["qid", "vid"], "left").select("qid", "vid", (F.col("ok") & F.col("_full").isNotNull()).alias("ok"))


class _Probe:
    """Test B as one join per level. A row per candidate vertex lists the fixed pairs that matter to it, so a partial match
    compares all its matched vertices at once."""

    def __init__(self, g: LabeledGraph, index: DataFrame, q: QueryGraph, true: DataFrame, zone: DataFrame | None, cfg: Config):
        self.q, self.cfg = q, cfg
        pair = F.struct(F.col("qid").alias("q"), F.col("gid").alias("v"))
        hosts = true.select("vid").distinct()
        if zone is not None:
            self.kind, rows = "stays", zone.join(true.select("qid", F.col("vid").alias("gid")), ["qid", "gid"], "left_semi").join(hosts, "vid", "left_semi")
            listed = rows.groupBy("vid").agg(F.collect_list(pair).alias("pairs"))
        elif cfg.fit_mode == "targeted":
            self.kind, table = "fits", _fit_table(g.vertices.sparkSession, q, cfg)
            near = both_ways(index).join(true.select("qid", F.col("vid").alias("a")), "a")
            fine = near.join(table, (near["qid"] == table["qid"]) & (near["label_b"] == table["lbl"]) & _enough(cfg, index, "qd"))
            fine = fine.select(near["qid"].alias("qid"), F.col("a").alias("gid"), F.col("b").alias("vid"), "uid")
            rows = fine.join(true.select(F.col("qid").alias("uid"), "vid"), ["uid", "vid"], "left_semi")
            listed = rows.groupBy("uid", "vid").agg(F.collect_list(pair).alias("pairs"))
        else:
            self.kind, rows = "gone", misfits(g, index, q, true.withColumn("ok", F.lit(True)), cfg).join(hosts, "vid", "left_semi")
            listed = rows.groupBy("vid").agg(F.collect_list(pair).alias("pairs"))
        self.listed = stored(listed)

    def __call__(self, front: DataFrame, i: int, matched: list[int]) -> DataFrame:
        asked = matched
        if self.kind == "fits":  # a pair within the reach has to be indexed; one beyond it isn't asked
            asked = [j for j in matched if self.q.distances(j)[i] <= self.cfg.reach] if "dist" in self.cfg.tests else []
        if not asked:
            return front
        listed = (self.listed.where(F.col("uid") == i) if self.kind == "fits" else self.listed).select(F.col("vid").alias(f"m{i}"), F.col("pairs").alias("_pairs"))
        mine = "array(" + ", ".join(f"named_struct('q', {j}, 'v', m{j})" for j in asked) + ")"  # as SQL: a column made call by call takes longer than a level's join
        if self.kind == "gone":
            return front.join(listed, f"m{i}", "left").where(f"_pairs is null or not arrays_overlap(_pairs, {mine})").drop("_pairs")
        return front.join(listed, f"m{i}").where(f"size(array_intersect({mine}, _pairs)) = {len(asked)}").drop("_pairs")


def match_indexed(g: LabeledGraph, q: QueryGraph, index: DataFrame | None = None, cfg: Config = Config(), trace: list | None = None, verdicts: DataFrame | None = None, memo: list | None = None) -> DataFrame:
    """All matches as columns m0..m{n-1}. The frontier holds all partial matches of a level; a level adds one query
    vertex: neighbours of its nearest matched vertex, with a true verdict, adjacent to all matched neighbours, unused,
    and not ruled out by a matched vertex (test B, at probe time). ``memo`` gets the ``LazyMemo`` used, if any."""
    if q.directed != g.directed:
        raise ValueError("graph and query must both be directed, or both not")
    spark = g.vertices.sparkSession
    if index is None:
        index = stored(build_index(g, cfg.k, cfg.reach, cfg.shapes, labels=sorted(set(q.labels))))
    if verdicts is None:
        verdicts = host_verdicts(g, index, q, cfg) if cfg.use_host and cfg.memo == "eager" else label_candidates(g, q).withColumn("ok", F.lit(True))
    zone = None
    if cfg.drop_disconnected and cfg.use_fit:
        verdicts = cut(verdicts)
        zone = zones(g, index, q, verdicts, cfg)
        verdicts = connected_verdicts(q, verdicts, zone)
    true = stored(verdicts.where("ok").select("qid", "vid"))
    ask = LazyMemo(g, index, q, cfg) if cfg.use_host and cfg.memo != "eager" else None
    if ask and memo is not None:
        memo.append(ask)
    wanted = F.broadcast(spark.createDataFrame([(x,) for x in sorted(set(q.labels))], "vlabel string"))
    order = q.order(cfg.order, {r["vlabel"]: r["n"] for r in g.vertices.join(wanted, "vlabel").groupBy("vlabel").agg(F.count("*").alias("n")).collect()})
    arcs = g.arcs().select("a", "b", "elabel") if q.edge_labels else g.links()
    hosts = true.select("vid").distinct()
    arcs = arcs.join(hosts.withColumnRenamed("vid", "a"), "a", "left_semi").join(hosts.withColumnRenamed("vid", "b"), "b", "left_semi")
    arcs = stored(arcs.select("a", "b", *(["elabel"] if q.edge_labels else [])))
    host = lambda i: true.where(f"qid = {i}").selectExpr(f"vid as m{i}")
    # a row per query vertex and host: whether it is one, and all its arcs, are asked in one join
    packed = None if q.edge_labels else stored(true.join(_packed_ends(arcs, q.directed).withColumnRenamed("b", "vid"), "vid"))
    probe = _Probe(g, index, q, true, zone, cfg) if cfg.use_fit else None
    front = host(order[0])
    if ask:
        front = ask(front, order[0])
    if trace is not None:
        trace.append((0, front.count()))
    for depth, i in enumerate(order[1:], 1):
        matched = order[:depth]
        back = [x for j in matched for x in _arcs(arcs, q, j, i)]
        front = front.join(back[0][1](), f"m{back[0][0]}").where(" and ".join(f"m{i} <> m{j}" for j in matched))
        if len(back) > 1 and packed is not None:
            ends = ", ".join(f"named_struct('v', m{j}, 'way', {way})" for j, _, way in back[1:])
            front = front.join(packed.where(f"qid = {i}").selectExpr(f"vid as m{i}", "_ends"), f"m{i}").where(f"size(array_intersect(array({ends}), _ends)) = {len(back) - 1}").drop("_ends")
        else:
            front = front.join(host(i), f"m{i}", "left_semi")
            for j, step, _ in back[1:]:
                front = front.join(step(), [f"m{j}", f"m{i}"], "left_semi")
        if cfg.induced:
            links = g.links()
            for j in matched:
                for x, y in ((j, i), (i, j)) if g.directed else ((j, i),):
                    if (x, y) not in q.edges and (g.directed or (y, x) not in q.edges):
                        front = front.join(links.select(F.col("a").alias(f"m{x}"), F.col("b").alias(f"m{y}")), [f"m{x}", f"m{y}"], "left_anti")
        if ask:
            front = ask(front, i)
        if probe:
            front = probe(front, i, matched)
        if depth % cfg.cut_every == 0:
            front = stored(front)
        if trace is not None:
            trace.append((depth, front.count()))
    return finish(front, q, cfg)


def _packed_ends(arcs: DataFrame, directed: bool) -> DataFrame:
    """(b, _ends): the vertices that each vertex is linked with; way 1 for those that its own arcs lead to."""
    one = arcs.select("b", F.struct(F.col("a").alias("v"), F.lit(0).alias("way")).alias("e"))
    if directed:
        one = one.union(arcs.select(F.col("a").alias("b"), F.struct(F.col("b").alias("v"), F.lit(1).alias("way"))))
    return one.groupBy("b").agg(F.collect_list("e").alias("_ends"))


def _arcs(arcs: DataFrame, q: QueryGraph, j: int, i: int) -> list[tuple[int, Callable[[], DataFrame], int]]:
    """(j, arcs (m_j, m_i) when called, way) of each query edge between a matched j and the new i, by its label and its direction."""
    out = []
    for x, y in q.edges:
        if {x, y} != {i, j}:
            continue
        from_j = not q.directed or x == j

        def step(x=x, y=y, from_j=from_j):
            one = arcs
            if q.edge_labels:
                one = one.where(F.col("elabel").eqNullSafe(F.lit(q.edge_labels.get((x, y))))).select("a", "b").distinct()
            return one.selectExpr(f"{'a' if from_j else 'b'} as m{j}", f"{'b' if from_j else 'a'} as m{i}")

        out.append((j, step, 0 if from_j else 1))
    return out


def finish(front: DataFrame, q: QueryGraph, cfg: Config = Config()) -> DataFrame:
    names = [f"m{i}" for i in range(q.n)]
    out = front.select(*names)
    if cfg.distinct == "subgraph":
        ends = lambda a, b: (F.col(f"m{a}"), F.col(f"m{b}")) if q.directed else (F.least(f"m{a}", f"m{b}"), F.greatest(f"m{a}", f"m{b}"))
        edges = [F.struct(x.alias("s"), y.alias("d")) for x, y in (ends(a, b) for a, b in q.edges or [(0, 0)])] if q.n > 1 else [F.struct(F.col("m0").alias("s"), F.col("m0").alias("d"))]
        key = F.array_sort(F.array(*edges))
        out = out.groupBy(key.alias("k")).agg(F.min(F.struct(*names)).alias("m")).select("m.*")
    return out


def with_mapping(matches: DataFrame, q: QueryGraph) -> DataFrame:
    """(match_id, mapping)."""
    names = [f"m{i}" for i in range(q.n)]
    pairs = [x for i, n in enumerate(names) for x in (F.lit(i), F.col(n))]
    return matches.select(F.array_join(F.array(*(F.col(n).cast("string") for n in names)), "-").alias("match_id"), F.create_map(*pairs).alias("mapping"))


class LazyMemo:
    """Verdicts on demand. ``lazy``: at each level only the pairs (query vertex, data vertex) not asked before are tested,
    and each verdict is kept. ``off``: every partial match is tested by itself, again and again. ``asked`` counts the
    tests asked for, ``computed`` the pairs or rows that really went through the index."""

    def __init__(self, g: LabeledGraph, index: DataFrame, q: QueryGraph, cfg: Config):
        self.g, self.index, self.q, self.cfg = g, index, q, cfg
        self.known = cut(g.vertices.sparkSession.createDataFrame([], "qid int, vid long, ok boolean"))
        self.asked = self.computed = 0

    def _tested(self, rows: DataFrame, i: int) -> DataFrame:
        """(key, ok) of rows (key, vid): one test per key."""
        table, counts = _need_table(self.g.vertices.sparkSession, self.q, self.cfg)
        met = rows.join(both_ways(self.index), F.col("vid") == F.col("a")).join(table.where(F.col("qid") == i), (F.col("label_a") == F.col("qlabel")) & (F.col("label_b") == F.col("lbl")) & _enough(self.cfg, self.index, "d"))
        have = met.groupBy("key").agg(_met(counts).alias("met"))
        return rows.join(have, "key", "left").select("key", (F.coalesce("met", F.lit(0)) >= counts[i]).alias("ok"))

    def __call__(self, front: DataFrame, i: int) -> DataFrame:
        if self.cfg.memo == "off":
            rows = cut(front.withColumn("key", F.monotonically_increasing_id()))
            n = rows.count()
            self.asked, self.computed = self.asked + n, self.computed + n
            return rows.join(self._tested(rows.select("key", F.col(f"m{i}").alias("vid")), i).where("ok"), "key", "left_semi").drop("key")
        front = cut(front)
        self.asked += front.count()
        wanted = front.select(F.lit(i).alias("qid"), F.col(f"m{i}").alias("vid")).distinct()
        new = cut(wanted.join(self.known, ["qid", "vid"], "left_anti"))
        self.computed += new.count()
        found = self._tested(new.select(F.col("vid").alias("key"), "vid"), i).select(F.lit(i).alias("qid"), F.col("key").alias("vid"), "ok")
        self.known = cut(self.known.unionByName(found))
        return front.join(self.known.where(f"qid = {i} and ok").select(F.col("vid").alias(f"m{i}")), f"m{i}", "left_semi")


def match_raw(g: LabeledGraph, q: QueryGraph, cfg: Config = Config()) -> DataFrame:
    """Without any index: chained joins with labels, adjacency and distinctness only."""
    return match_indexed(g, q, g.edges.select(F.lit(0).alias("a"), F.lit(0).alias("b"), F.lit(1).alias("dist"), F.lit("").alias("label_a"), F.lit("").alias("label_b")).limit(0), replace(cfg, use_host=False, use_fit=False))


def _farthest(q: QueryGraph) -> int:
    """The longest distance in the query, along the directions too; 1 at least. No need asks for more."""
    ways = [q.directed_distance(a, b) for a in range(q.n) for b in range(q.n)] if q.directed else []
    return max(1, *(d for a in range(q.n) for d in q.distances(a).values()), *(d for d in ways if d is not None))


def adaptive_candidates(g: LabeledGraph, q: QueryGraph, k: int = 2, threshold: int = 20, shapes=DEFAULT_SHAPES) -> tuple[DataFrame, list[tuple[int, int, int]], DataFrame, int]:
    """Verdicts with the reach raised from 1 up to 2k for query vertices with more than ``threshold`` candidates; the
    trace (qid, reach, candidates); the index as far as it was grown, and its reach. Deeper pairs are counted only for
    the query's labels, and only new ones; pairs farther than any two query vertices never, as they change no verdict."""
    labels, trace = sorted(set(q.labels)), []
    weak, index, out, grown = list(range(q.n)), None, None, 0
    for reach in range(1, 2 * k + 1):
        if reach <= _farthest(q):
            index = stored(build_index(g, k, 1, shapes, labels=labels) if index is None else extend_reach(g, index, k, reach, shapes, labels))
            found = cut(host_verdicts(g, index, q, Config(k=k, reach=reach, shapes=tuple(shapes))).where("ok"))
            grown = reach
        v = found.where(F.col("qid").isin(weak))
        n = {r["qid"]: r["n"] for r in v.groupBy("qid").agg(F.count("*").alias("n")).collect()}
        trace += [(i, reach, n.get(i, 0)) for i in weak]
        last = reach == 2 * k
        done = [i for i in weak if last or n.get(i, 0) <= threshold]
        part = v.where(F.col("qid").isin(done))
        out = part if out is None else out.unionByName(part)
        weak = [i for i in weak if i not in done]
        if not weak:
            break
    return out, trace, index, grown


def match_adaptive(g: LabeledGraph, q: QueryGraph, k: int = 2, threshold: int = 20, cfg: Config = Config()) -> DataFrame:
    """The matcher on the verdicts of the grown reach; test B asks the same index, as far as it was grown."""
    verdicts, _, index, reach = adaptive_candidates(g, q, k, threshold, cfg.shapes)
    return match_indexed(g, q, index, replace(cfg, k=k, reach=reach), verdicts=verdicts.select("qid", "vid", "ok"))


def match_many(g: LabeledGraph, queries: dict[str, QueryGraph], index: DataFrame | None = None, cfg: Config = Config()) -> DataFrame:
    """(query_id, match_id) of several queries over one index."""
    if index is None:
        index = stored(build_index(g, cfg.k, cfg.reach, cfg.shapes, labels=sorted({x for q in queries.values() for x in q.labels})))
    out = None
    for name, q in queries.items():
        one = with_mapping(match_indexed(g, q, index, cfg), q).select(F.lit(name).alias("query_id"), "match_id")
        out = one if out is None else out.union(one)
    return out


def has_match(g: LabeledGraph, q: QueryGraph, index: DataFrame | None = None) -> bool:
    return not match_indexed(g, q, index).isEmpty()


def count_matches(g: LabeledGraph, q: QueryGraph, index: DataFrame | None = None, cfg: Config = Config()) -> int:
    return match_indexed(g, q, index, cfg).count()
