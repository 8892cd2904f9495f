"""Rival methods: all small subgraphs, neighbourhood units (approximate), label paths (exact), many small graphs."""

from __future__ import annotations

from collections import Counter

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sgmatch.operators.graph import LabeledGraph, degrees
from sgmatch.operators.local import neighbourhoods
from sgmatch.operators.match import label_candidates
from sgmatch.plans.query import QueryGraph
from sgmatch.session import cut, stored


class IndexTooLarge(RuntimeError):
    """The path index would exceed its budget; carries the estimate."""

    def __init__(self, estimated: float, budget: int):
        super().__init__(f"about {estimated:.0f} paths, the budget is {budget}")
        self.estimated = estimated


def enumerate_subgraphs(g: LabeledGraph, max_vertices: int = 3) -> DataFrame:
    """(members): every connected vertex set of up to ``max_vertices``. Exponential: the store-everything extreme."""
    arcs = cut(g.links())
    level = g.vertices.select(F.array("vid").alias("members"))
    out = level
    for _ in range(max_vertices - 1):
        grown = level.select("members", F.explode("members").alias("a")).join(arcs, "a").where(~F.array_contains("members", F.col("b")))
        level = cut(grown.select(F.array_sort(F.array_append("members", F.col("b"))).alias("members")).distinct())
        out = out.union(level)
    return out


# ---- neighbourhood units


def build_units(g: LabeledGraph) -> DataFrame:
    """(vid, vlabel, degree, nbr_edges, nbr_labels): degree, edges among neighbours, neighbours' labels with counts."""
    out = g.vertices.join(neighbourhoods(g), "vid", "left")
    labels = F.coalesce(F.map_from_arrays("labels", "counts"), F.expr("cast(map() as map<string,bigint>)"))
    return out.select("vid", "vlabel", F.coalesce("degree", F.lit(0)).alias("degree"), F.coalesce("nbr_edges", F.lit(0)).alias("nbr_edges"), labels.alias("nbr_labels"))


def query_units(q: QueryGraph) -> list[tuple[int, str, int, int, dict[str, int]]]:
    out = []
    for v in range(q.n):
        nb = q.neighbours(v)
        out.append((v, q.labels[v], len(nb), sum(a in nb and b in nb for a, b in q.edges), dict(Counter(q.labels[w] for w in nb))))
    return out


def unit_candidates(units: DataFrame, q: QueryGraph, rho: float = 0.0) -> DataFrame:
    """(qid, vid, missing): vertices whose unit covers the query's up to floor(rho * degree) in each of the three parts."""
    spark = units.sparkSession
    rows = F.broadcast(spark.createDataFrame([(v, lab, d, e, n, int(rho * d)) for v, lab, d, e, n in query_units(q)], "qid int, vlabel string, qd long, qe long, ql map<string,bigint>, slack int"))
    lacking = F.aggregate(F.map_entries("ql"), F.lit(0).cast("long"), lambda s, x: s + F.greatest(F.lit(0), x["value"] - F.coalesce(F.try_element_at("nbr_labels", x["key"]), F.lit(0))))
    met = units.join(rows, "vlabel").withColumn("m1", F.greatest(F.lit(0), F.col("qd") - F.col("degree"))).withColumn("m2", F.greatest(F.lit(0), F.col("qe") - F.col("nbr_edges"))).withColumn("m3", lacking)
    return met.where("m1 <= slack and m2 <= slack and m3 <= slack").select("qid", "vid", (F.col("m1") + F.col("m2") + F.col("m3")).cast("long").alias("missing"))


def unit_plan(q: QueryGraph, important: float = 0.15) -> dict[int, list[tuple[int, list[int]]]]:
    """{anchor: [(next vertex, its matched neighbours)]} for the best-connected query vertices."""
    degree, out = {v: len(q.neighbours(v)) for v in range(q.n)}, {}
    for first in sorted(range(q.n), key=lambda v: (-degree[v], v))[: max(1, int(important * q.n))]:
        order, steps = [first], []
        while len(order) < q.n:
            i = min((v for v in range(q.n) if v not in order and q.neighbours(v) & set(order)), key=lambda v: (-len(q.neighbours(v) & set(order)), -degree[v], v))
            steps.append((i, [j for j in order if j in q.neighbours(i)]))
            order.append(i)
        out[first] = steps
    return out


def match_units(g: LabeledGraph, q: QueryGraph, units: DataFrame | None = None, rho: float = 0.25, important: float = 0.15, cut_every: int = 5) -> DataFrame:
    """Some matches, perhaps wrong ones: anchors for the best-connected query vertices, then for each further vertex the
    single best neighbour of the matched ones. (m0..., wrong_edges). All anchors grow together, each in its own order."""
    units = cut(build_units(g)) if units is None else units
    spark, plan = units.sparkSession, list(unit_plan(q, important).items())
    cand = stored(unit_candidates(units, q, rho))
    hosts = cand.select("vid").distinct()
    arcs = stored(g.links().join(hosts.withColumnRenamed("vid", "a"), "a", "left_semi").join(hosts.withColumnRenamed("vid", "b"), "b", "left_semi").select("a", "b"))
    options = arcs.join(cand.withColumnRenamed("vid", "b"), "b").groupBy("qid", "a").agg(F.collect_list(F.struct("missing", "b")).alias("options"))
    options = stored(options)  # a row per query vertex and neighbour: a level is one join, without a shuffle of its own
    pick = lambda values: f"get(array({', '.join(map(str, values))}), anchor)"
    put = lambda at, value: f"transform(m, (x, n) -> if(n = {at}, {value}, x)) as m"
    starts = F.broadcast(spark.createDataFrame([(n, first) for n, (first, _) in enumerate(plan)], "anchor int, qid int"))
    front = cand.join(starts, "qid").withColumn("m", F.array_repeat(F.lit(-1).cast("long"), q.n)).selectExpr("anchor", put("qid", "vid"))
    for n in range(1, q.n):
        steps = [steps[n - 1] for _, steps in plan]
        asked = front.selectExpr("anchor", "m", f"{pick([i for i, _ in steps])} as qid", f"get(m, {pick([back[0] for _, back in steps])}) as a")
        best = asked.join(options, ["qid", "a"]).selectExpr("anchor", "m", "qid", "array_min(filter(options, o -> not array_contains(m, o.b))) as best").where("best is not null")
        front = best.selectExpr("anchor", put("qid", "best.b"))
        front = stored(front) if n % cut_every == 0 else front
    names = [F.col("m")[i].alias(f"m{i}") for i in range(q.n)]
    out = front.select("m").distinct()
    if not q.edges:
        return out.select(*names, F.lit(0).alias("wrong_edges"))
    out = stored(out)
    ends = out.select("m", F.explode(F.array(*(F.struct(F.col("m")[a].alias("a"), F.col("m")[b].alias("b")) for a, b in q.edges))).alias("e")).select("m", "e.a", "e.b")
    held = ends.join(arcs.withColumn("ok", F.lit(0)), ["a", "b"], "left")
    return held.groupBy("m").agg(F.sum(F.coalesce("ok", F.lit(1))).cast("int").alias("wrong_edges")).select(*names, "wrong_edges")


# ---- label paths


def path_estimate(g: LabeledGraph, max_len: int = 4) -> float:
    """Paths of up to ``max_len`` edges, both directions: n * d * (d' )^(l-1) with d' the mean degree met along an edge, less one."""
    r = degrees(g).agg(F.count("*").alias("n"), F.sum("degree").alias("s"), F.sum(F.col("degree") * (F.col("degree") - 1)).alias("s2")).first()
    n = g.vertices.count()
    if not r["s"]:
        return float(n)
    return n + sum(r["s"] * (r["s2"] / r["s"]) ** (i - 1) for i in range(1, max_len + 1))


def build_path_index(g: LabeledGraph, max_len: int = 4, max_rows: int | None = 50_000_000) -> DataFrame:
    """(path, vids, len): every simple path of 0..max_len edges by its labels. Refused when the estimate exceeds the
    budget, if there is one: the size grows with the degree to the power of the length."""
    estimated = path_estimate(g, max_len) if max_rows is not None else 0
    if max_rows is not None and estimated > max_rows:
        raise IndexTooLarge(estimated, max_rows)
    arcs = g.links().join(g.vertices.select(F.col("vid").alias("b"), F.col("vlabel").alias("l")), "b")
    level = g.vertices.select(F.array("vlabel").alias("path"), F.array("vid").alias("vids"), F.lit(0).alias("len"), F.col("vid").alias("a"))
    out = level.drop("a")
    for n in range(1, max_len + 1):
        level = level.join(arcs, "a").where(~F.array_contains("vids", F.col("b"))).select(F.array_append("path", F.col("l")).alias("path"), F.array_append("vids", F.col("b")).alias("vids"), F.lit(n).alias("len"), F.col("b").alias("a"))
        out = out.union(level.drop("a"))
    return out


def query_paths(q: QueryGraph, max_len: int = 4) -> list[list[int]]:
    out, level = [], [[v] for v in range(q.n)]
    for _ in range(max_len):
        level = [p + [w] for p in level for w in sorted(q.neighbours(p[-1])) if w not in p]
        out += level
    return out


def path_candidates(index: DataFrame, g: LabeledGraph, q: QueryGraph, max_len: int = 4) -> DataFrame:
    """(qid, vid): for each label path that starts at the query vertex the data vertex has as many distinct ends."""
    need: dict[tuple[int, tuple[str, ...]], set[int]] = {}
    for p in query_paths(q, max_len):
        need.setdefault((p[0], tuple(q.labels[v] for v in p)), set()).add(p[-1])
    spark = g.vertices.sparkSession
    rows = F.broadcast(spark.createDataFrame([(v, list(labels), len(ends)) for (v, labels), ends in need.items()] or [], "qid int, path array<string>, ends int"))
    has = index.join(rows, "path").groupBy("qid", F.col("vids")[0].alias("vid"), "path", "ends").agg(F.countDistinct(F.element_at("vids", -1)).alias("n")).where("n >= ends")
    full = has.groupBy("qid", "vid").agg(F.count("*").alias("k"))
    asked = F.broadcast(spark.createDataFrame([(v, sum(k[0] == v for k in need)) for v in range(q.n)], "qid int, wanted int"))
    return label_candidates(g, q).join(asked, "qid").join(full, ["qid", "vid"], "left").where("coalesce(k, 0) >= wanted").select("qid", "vid")


def path_cover(q: QueryGraph, max_len: int = 4) -> list[list[int]]:
    """Greedy cover of the query's edges by its longest paths, each touching what is covered already."""
    left, chosen, touched = set(q.edges), [], set()
    edge = lambda a, b: (min(a, b), max(a, b))
    paths = query_paths(q, max_len)
    while left:
        gain = lambda p: len({edge(a, b) for a, b in zip(p, p[1:])} & left)
        best = min((p for p in paths if gain(p) and (not touched or touched & set(p))), key=lambda p: (-gain(p), len(p), p))
        chosen.append(best)
        left -= {edge(a, b) for a, b in zip(best, best[1:])}
        touched |= set(best)
    return chosen


def match_paths(g: LabeledGraph, q: QueryGraph, index: DataFrame, max_len: int = 4) -> DataFrame:
    """Exact matches by joining the occurrence lists of a path cover on the shared query vertices."""
    cand = cut(path_candidates(index, g, q, max_len))
    if not q.edges:
        return cand.select(F.col("vid").alias("m0"))
    out, have = None, []
    for p in path_cover(q, max_len):
        want = F.array(*(F.lit(q.labels[v]) for v in p))
        one = index.where((F.col("len") == len(p) - 1) & (F.col("path") == want)).select(*(F.col("vids")[i].alias(f"m{v}") for i, v in enumerate(p)))
        for v in p:
            one = one.join(cand.where(f"qid = {v}").select(F.col("vid").alias(f"m{v}")), f"m{v}", "left_semi")
        if out is None:
            out, have = one, list(p)
        else:
            out = out.join(one, [f"m{v}" for v in p if v in have])
            new = [v for v in p if v not in have]
            for v in new:
                out = out.where(" and ".join(f"m{v} <> m{w}" for w in have)) if have else out
                have.append(v)
    return out.select(*(f"m{i}" for i in range(q.n))).distinct()


# ---- many small graphs


def filter_then_verify(graphs: DataFrame, q: QueryGraph) -> DataFrame:
    """(gid) of the graphs (gid, src, dst, src_label, dst_label) that contain the query: first by the labels of edges as
    features, then by joins that run inside each graph."""
    from pyspark.sql import Column

    both = graphs.select("gid", F.col("src").alias("a"), F.col("dst").alias("b"), F.col("src_label").alias("la"), F.col("dst_label").alias("lb"))
    both = both.union(both.select("gid", "b", "a", "lb", "la"))
    need = Counter(tuple(sorted((q.labels[a], q.labels[b]))) for a, b in q.edges)
    rows = F.broadcast(graphs.sparkSession.createDataFrame([(a, b, n) for (a, b), n in need.items()], "la string, lb string, n int"))
    has = both.where("la < lb or (la = lb and a < b)").join(rows, ["la", "lb"]).groupBy("gid", "la", "lb", "n").agg(F.count("*").alias("k")).where("k >= n")
    kept = has.groupBy("gid").agg(F.count("*").alias("f")).where(F.col("f") == len(need)).select("gid")
    both = both.join(kept, "gid", "left_semi")
    order = q.order("max_backward_edges")
    i0, done = order[0], [order[0]]
    front = both.where(F.col("la") == q.labels[i0]).select("gid", F.col("a").alias(f"m{i0}")).distinct()
    for i in order[1:]:
        back = [j for j in done if j in q.neighbours(i)]
        arc = lambda j: both.where((F.col("la") == q.labels[j]) & (F.col("lb") == q.labels[i])).select("gid", F.col("a").alias(f"m{j}"), F.col("b").alias(f"m{i}"))  # noqa: B023, E731
        front = front.join(arc(back[0]), ["gid", f"m{back[0]}"])
        apart: Column = F.expr(" and ".join(f"m{i} <> m{j}" for j in done))
        front = front.where(apart)
        for j in back[1:]:
            front = front.join(arc(j), ["gid", f"m{j}", f"m{i}"], "left_semi")
        done.append(i)
    return front.select("gid").distinct()


def candidates_degree(g: LabeledGraph, q: QueryGraph) -> DataFrame:
    """(qid, vid): equal label and at least the degree."""
    rows = F.broadcast(g.vertices.sparkSession.createDataFrame([(v, len(q.neighbours(v))) for v in range(q.n)], "qid int, qd int"))
    return label_candidates(g, q).join(rows, "qid").join(degrees(g), "vid").where("degree >= qd").select("qid", "vid")
