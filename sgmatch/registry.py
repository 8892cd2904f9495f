"""All queries of the engine by name, and their SQL oracles."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from sgmatch.operators import baselines, index as ix, match as mt, measures, relational, shapes as sh, workloads
from sgmatch.operators.graph import LabeledGraph, all_pairs_distances, balls, component_of, degrees, graph_stats, induced, pair_distances, weighted_distances
from sgmatch.plans import oracle as sql
from sgmatch.plans.query import CATALOGUE, DEFAULT_SHAPES, TYPED, QueryGraph, parse
from sgmatch.session import cut, stored
from sgmatch.sources import tables as src

QUERIES: dict = {}
ORACLES: dict = {}
OC = [f"oc_{s}" for s in DEFAULT_SHAPES]


def query(name: str, oracle: str | None = None):
    def put(f):
        QUERIES[name] = f
        if oracle:
            ORACLES[name] = oracle
        return f

    return put


def default(spark: SparkSession, sf_dir: str, **kw) -> LabeledGraph:
    return src.part_coorder(spark, sf_dir, **kw)


def on_graph(name: str, f, oracle: str | None = None, **kw):
    query(name, oracle)(lambda spark, sf_dir: f(default(spark, sf_dir, **kw)))


G = sql.graph()

# ---- graphs and distances
on_graph("graph_edges", lambda g: g.edges.select("src", "dst"), G + " SELECT src, dst FROM e")
on_graph("graph_adjacency", lambda g: g.adjacency().select("vid", F.array_join(F.transform("nbrs", lambda x: x.cast("string")), ",").alias("nbrs")), G + " SELECT a vid, string_agg(CAST(b AS VARCHAR), ',' ORDER BY b) nbrs FROM x GROUP BY 1")
on_graph("graph_stats", graph_stats, G + " SELECT n_vertices, n_edges, round(n_edges / n_vertices, 6) edges_per_vertex, round(2 * n_edges / n_vertices, 6) mean_degree FROM (SELECT count(*) n_vertices FROM v), (SELECT count(*) n_edges FROM e)")
on_graph("label_histogram", lambda g: g.vertices.groupBy("vlabel").agg(F.count("*").alias("n")), G + " SELECT vlabel, count(*) n FROM v GROUP BY 1")
for _r in (2, 3):
    on_graph(f"pairs_within_{_r}", lambda g, r=_r: pair_distances(g, r).where("a < b").select("a", "b", F.col("dist").cast("int").alias("dist")), G + sql.pairs(_r) + " SELECT a, b, CAST(dist AS INT) dist FROM pr WHERE a < b")
on_graph("balls_k2", lambda g: balls(g, 2), G + sql.pairs(2) + sql.balls(2) + " SELECT v, m FROM ball")
on_graph("ball_sizes", lambda g: balls(g, 2).groupBy("v").agg(F.count("*").alias("n")), G + sql.pairs(2) + sql.balls(2) + " SELECT v, count(*) n FROM ball GROUP BY 1")
on_graph("induced_subgraph", lambda g: induced(g, g.vertices.where("vlabel in ('ECONOMY', 'LARGE')")).select("src", "dst"), G + " SELECT src, dst FROM e WHERE src IN (SELECT vid FROM v WHERE vlabel IN ('ECONOMY', 'LARGE')) AND dst IN (SELECT vid FROM v WHERE vlabel IN ('ECONOMY', 'LARGE'))")


@query("component", G + " , s AS (SELECT vid FROM v WHERE vlabel IN ('ECONOMY', 'LARGE')), c(vid) AS (SELECT min(vid) FROM s UNION SELECT x.b FROM c JOIN x ON x.a = c.vid JOIN s ON s.vid = x.b) SELECT vid FROM c")
def component(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = default(spark, sf_dir)
    survivors = g.vertices.where("vlabel in ('ECONOMY', 'LARGE')").select("vid")
    return component_of(g, survivors.agg(F.min("vid")).first()[0], survivors)


@query("weighted_distances", "WITH x AS (SELECT a.l_partkey src, b.l_partkey dst, min(abs(a.l_linenumber - b.l_linenumber) + 1) w FROM lineitem a JOIN lineitem b ON a.l_orderkey = b.l_orderkey AND a.l_partkey < b.l_partkey WHERE a.l_returnflag = 'R' AND b.l_returnflag = 'R' AND a.l_quantity >= 40 AND b.l_quantity >= 40 GROUP BY 1, 2), y AS (SELECT src a, dst b, w FROM x UNION ALL SELECT dst, src, w FROM x) SELECT a, b, min(w) dist FROM (SELECT a, b, CAST(w AS DOUBLE) w FROM y UNION ALL SELECT p.a, q.b, CAST(p.w + q.w AS DOUBLE) FROM y p JOIN y q ON p.b = q.a WHERE p.a <> q.b) GROUP BY 1, 2")
def weighted(spark: SparkSession, sf_dir: str) -> DataFrame:
    li = src.read(spark, sf_dir, "lineitem").where("l_returnflag = 'R' and l_quantity >= 40").select("l_orderkey", "l_partkey", "l_linenumber")
    e = li.join(li.toDF("l_orderkey", "dst", "n2"), "l_orderkey").where("l_partkey < dst").select(F.col("l_partkey").alias("src"), "dst", (F.abs(F.col("l_linenumber") - F.col("n2")) + 1).cast("double").alias("weight"))
    return weighted_distances(LabeledGraph.build(li.select(F.col("l_partkey").alias("vid"), F.lit("p").alias("vlabel")), e), 2)


# ---- further graphs
query("graph_trade", "WITH l AS (SELECT l_partkey p, o_custkey + 1000000000 c, l_suppkey + 2000000000 s FROM lineitem JOIN orders ON l_orderkey = o_orderkey WHERE l_shipdate >= TIMESTAMP '1997-01-01' AND l_shipdate < TIMESTAMP '1997-02-01') SELECT DISTINCT p src, c dst FROM l UNION SELECT p, s FROM l UNION SELECT c, s FROM l")(lambda s, d: src.trade_triples(s, d).edges.select("src", "dst"))
query("graph_users", "SELECT DISTINCT a.user_id src, b.user_id dst FROM events a JOIN events b ON a.user_id < b.user_id AND b.ts BETWEEN a.ts - INTERVAL 60 SECOND AND a.ts + INTERVAL 60 SECOND")(lambda s, d: src.user_cooccur(s, d, 60).edges.select("src", "dst"))
query("graph_geo_tree", "SELECT n_regionkey + 1000000 src, n_nationkey + 2000000 dst FROM nation UNION SELECT c_nationkey + 2000000, c_custkey + 10000000 FROM customer")(lambda s, d: src.geo_tree(s, d).edges.select("src", "dst"))
query("graph_shared_lines", r"WITH l AS (SELECT DISTINCT doc_id, trim(line, ' ') line FROM (SELECT doc_id, unnest(string_split(text, chr(10))) line FROM documents) WHERE length(trim(line, ' ')) >= 20), m AS (SELECT line, list(doc_id ORDER BY doc_id) docs FROM l GROUP BY 1 HAVING count(*) > 1), c AS (SELECT docs, min(md5(line)) name FROM m GROUP BY 1) SELECT unnest(docs) src, 1152921504606846976 + CAST('0x' || substr(name, 1, 15) AS BIGINT) dst FROM c")(lambda s, d: src.shared_lines(s, d).edges.select("src", "dst"))
query("graph_page_links", "SELECT page_id, count(DISTINCT h) n FROM (SELECT page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) h FROM pages) GROUP BY 1")(lambda s, d: src.page_links(s, d).edges.groupBy(F.col("src").alias("page_id")).agg(F.count("*").alias("n")))
query("graph_vector_knn")(lambda s, d: src.vector_knn(s, d).edges.select("src", "dst"))
query("graph_conversations", "SELECT gid, src, dst, src_role, dst_role FROM (SELECT conv_id gid, turn src, lead(turn) OVER w dst, role src_role, lead(role) OVER w dst_role FROM conversations WINDOW w AS (PARTITION BY conv_id ORDER BY turn)) WHERE dst IS NOT NULL")(lambda s, d: src.conversation_graphs(s, d))
query("graph_synthetic", """WITH p AS (SELECT p_partkey vid, row_number() OVER (ORDER BY p_partkey) - 1 r FROM part), c AS (SELECT count(*) n FROM p), t AS (SELECT n, greatest(0, n * 6 // 2 - (n - 1)) * 102 // 100 + 1 extra FROM c),
i AS (SELECT unnest(range(extra)) i, n FROM t), u AS (SELECT r x, r + 1 y FROM p UNION ALL SELECT CAST('0x' || substr(md5(i || '|a|1'), 1, 15) AS BIGINT) % n, CAST('0x' || substr(md5(i || '|b|1'), 1, 15) AS BIGINT) % n FROM i)
SELECT DISTINCT least(p.vid, q.vid) src, greatest(p.vid, q.vid) dst FROM u JOIN p ON p.r = u.x JOIN p q ON q.r = u.y WHERE p.vid <> q.vid""")(lambda s, d: src.part_random(s, d, 6, 25).edges.select("src", "dst"))


def _labels_oracle() -> str:
    return "SELECT p_partkey vid, " + ", ".join(f"{e.replace('string', 'varchar')} {n}" for n, e in src.LABELS.items()) + " FROM part"


query("project_labels", _labels_oracle())(lambda s, d: src.read(s, d, "part").select(F.col("p_partkey").alias("vid"), *(F.expr(e).alias(n) for n, e in src.LABELS.items())))

# ---- regions and shapes
RX = G + sql.pairs(2) + sql.balls(2) + sql.regions(2)
on_graph("overlap_sizes", lambda g: sh.overlap_regions(g, 2, 2).groupBy("a", "b").agg(F.count("*").alias("n")), RX + " SELECT a, b, count(*) n FROM reg GROUP BY 1, 2")
on_graph("union_region_sizes", lambda g: sh.overlap_regions(g, 2, 2, region="union").groupBy("a", "b").agg(F.count("*").alias("n")), G + sql.pairs(2) + sql.balls(2) + sql.regions(2, True) + " SELECT a, b, count(*) n FROM reg GROUP BY 1, 2")
on_graph("overlap_edge_counts", lambda g: sh.region_arcs(g, sh.overlap_regions(g, 2, 2)).where("x < y").groupBy("a", "b").agg(F.count("*").alias("n")), RX + sql.ARCS + " SELECT a, b, count(*) n FROM ra WHERE x < y GROUP BY 1, 2")
on_graph("region_profile", lambda g: measures.region_profile(sh.overlap_regions(g, 2, 2)), RX + " SELECT count(*) n_pairs, round(avg(n), 6) mean_members, max(n) max_members, quantile_cont(n, 0.5) median_members FROM (SELECT count(*) n FROM reg GROUP BY a, b)")

#: Distinct edge sets of each shape, enumerated with the symmetry broken by comparisons.
SHAPE_SQL = {
    "triangle": "SELECT count(*) n FROM x p JOIN x q ON q.a = p.b AND q.b > p.b JOIN x r ON r.a = p.a AND r.b = q.b WHERE p.a < p.b",
    "star3": "SELECT count(*) n FROM x p JOIN x q ON q.a = p.a AND q.b > p.b JOIN x r ON r.a = p.a AND r.b > q.b",
    "star4": "SELECT CAST(sum(degree * (degree - 1) * (degree - 2) * (degree - 3) // 24) AS BIGINT) n FROM deg",
    "path3": "SELECT count(*) n FROM x p JOIN x m ON m.a = p.b JOIN x q ON q.a = m.b WHERE m.a < m.b AND p.a <> m.b AND q.b <> m.a AND p.a <> q.b",
    "path4": "SELECT count(*) n FROM x p JOIN x q ON q.a = p.b JOIN x r ON r.a = q.b JOIN x s ON s.a = r.b WHERE p.a < s.b AND p.a <> q.b AND p.a <> r.b AND p.b <> r.b AND p.b <> s.b AND q.b <> s.b",
    "fork": "SELECT count(*) n FROM x p JOIN x q ON q.a = p.a AND q.b > p.b JOIN x r ON r.a = p.a JOIN x s ON s.a = r.b WHERE r.b <> p.b AND r.b <> q.b AND s.b <> p.a AND s.b <> p.b AND s.b <> q.b",
    "cycle4": "SELECT CAST(sum(c * (c - 1) // 2) // 2 AS BIGINT) n FROM (SELECT p.b u, q.b w, count(*) c FROM x p JOIN x q ON q.a = p.a AND p.b < q.b GROUP BY 1, 2)",
    "paw": "SELECT count(*) n FROM x p JOIN x q ON q.a = p.a AND q.b > p.b JOIN x r ON r.a = p.b AND r.b = q.b JOIN x s ON s.a = p.a AND s.b <> p.b AND s.b <> q.b",
}
on_graph("shape_counts_global", lambda g: sh.graph_shape_counts(g), G + " SELECT " + ", ".join(f"({q}) {s}" for s, q in SHAPE_SQL.items()))
for _s in ("triangle", "cycle4", "paw", "path3", "path4", "fork"):
    on_graph(f"shape_{_s}", lambda g, s=_s: sh.occurrences(g, s).agg(F.count("*").alias("n")), G + " " + SHAPE_SQL[_s])
for _s in ("star3", "star4"):  # stars are never enumerated: a hub has too many
    on_graph(f"shape_{_s}", lambda g, s=_s: sh.graph_shape_counts(g, (s,)).select(F.col(s).alias("n")), G + " " + SHAPE_SQL[_s])
on_graph("triangles", lambda g: sh.occurrences(g, "triangle").select(F.array_sort(F.array("v0", "v1", "v2")).alias("m")).select(*(F.col("m")[i].alias(f"v{i}") for i in range(3))), G + " SELECT p.a v0, p.b v1, q.b v2 FROM x p JOIN x q ON q.a = p.b AND q.b > p.b JOIN x r ON r.a = p.a AND r.b = q.b WHERE p.a < p.b")
ALL_SHAPES = tuple(CATALOGUE)
SAMPLE = (
    G + sql.pairs(2) + sql.balls(2)
    + ", sm AS (SELECT a, b FROM pr WHERE a < b ORDER BY (a * 2654435761 + b * 40503 + 1) % 1000003, a, b LIMIT 100), reg AS (SELECT s.a, s.b, q.m x FROM sm s JOIN ball q ON q.v = s.a JOIN ball r ON r.v = s.b AND r.m = q.m)"
    + sql.ARCS + "".join(f", n_{s} AS ({sql.counted(s, 'ra', ('a', 'b'))})" for s in ALL_SHAPES)
    + ", cm AS MATERIALIZED (SELECT sm.a, sm.b, " + ", ".join(f"CAST(coalesce(n_{s}.n, 0) AS BIGINT) {s}" for s in ALL_SHAPES)
    + " FROM sm " + " ".join(f"LEFT JOIN n_{s} USING (a, b)" for s in ALL_SHAPES) + ")"
    + ", cl AS MATERIALIZED (SELECT *, CAST(ntile(3) OVER (ORDER BY " + " + ".join(ALL_SHAPES) + ", a, b) AS INT) AS cluster FROM cm)"
)


def _score_sql(shape: str) -> str:
    """Spread between the clusters' means over spread within them."""
    return f"""SELECT '{shape}' AS shape, round(CASE WHEN inside > 0 THEN between_ / inside WHEN between_ > 0 THEN 'Infinity'::DOUBLE ELSE 0.0 END, 6) AS score
FROM (SELECT sum((x - mc) * (x - mc)) inside, sum((mc - m) * (mc - m)) between_ FROM (SELECT {shape} x, avg({shape}) OVER (PARTITION BY cluster) mc, avg({shape}) OVER () m FROM cl))"""


def _matrix(g: LabeledGraph, shapes=ALL_SHAPES) -> DataFrame:
    return cut(sh.count_matrix(g, cut(sh.sample_regions(g, 2)), 2, shapes))


on_graph("sample_regions", lambda g: sh.sample_regions(g, 2), SAMPLE + " SELECT a, b FROM sm")
on_graph("region_count_matrix", _matrix, SAMPLE + " SELECT * FROM cm")
on_graph("frequent_shapes", lambda g: sh.frequent_shapes(_matrix(g)), SAMPLE + " SELECT * FROM (" + " UNION ALL ".join(f"SELECT '{s}' AS shape, round(avg(CASE WHEN {s} > 0 THEN 1 ELSE 0 END), 6) support FROM cm" for s in ALL_SHAPES) + ") WHERE support >= 0.5")
on_graph("region_clusters", lambda g: sh.cluster_regions(_matrix(g)).select("a", "b", "cluster"), SAMPLE + " SELECT a, b, cluster FROM cl")
on_graph("region_clusters_kmeans", lambda g: sh.cluster_regions(_matrix(g), method="kmeans").select("a", "b", "cluster"))


@query("shape_scores", SAMPLE + " " + " UNION ALL ".join(map(_score_sql, ALL_SHAPES)))
def shape_scores(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = [r.asDict() for r in sh.cluster_regions(_matrix(default(spark, sf_dir))).collect()]
    return spark.createDataFrame([(s, round(sh.separation(rows, (s,)), 6)) for s in CATALOGUE], "shape string, score double")


@query("selected_shapes")
def selected_shapes(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.createDataFrame(list(enumerate(sh.select_shapes(default(spark, sf_dir)), 1)), "step int, shape string")


@query("selected_of_all_shapes")
def selected_of_all_shapes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Three of the ten most frequent shapes, connected or not, and the number of subsets scored on the way."""
    chosen, scored = sh.selection(default(spark, sf_dir), include_disconnected=True)
    return spark.createDataFrame([(i, s, scored) for i, s in enumerate(chosen, 1)], "step int, shape string, scored int")


APART = ("triangle", "apart0")
CFG, DIA = mt.Config(), TYPED["diamond"]
on_graph("match_disconnected_shape", lambda g: mt.match_indexed(g, DIA, stored(ix.build_index(g, 2, 2, APART, "local", labels=sorted(set(DIA.labels)))), replace(CFG, shapes=APART)), G + " " + sql.matches(TYPED["diamond"]))


def _mappings_sql(shape: str) -> str:
    """All mappings of the shape's vertices onto different vertices that keep its edges, without use of its symmetries."""
    seen: dict[int, str] = {}
    out = ""
    for n, (a, b) in enumerate(CATALOGUE[shape]):
        on = [f"{seen[v]} = e{n}.{c}" for v, c in ((a, "a"), (b, "b")) if v in seen]
        new = [(v, f"e{n}.{c}") for v, c in ((a, "a"), (b, "b")) if v not in seen]
        on += [f"{at} <> {other}" for _, at in new for other in seen.values()]
        out += f" JOIN x e{n} ON " + " AND ".join(on) if n else "x e0"
        seen |= dict(new)
    return f"SELECT count(*) FROM {out}"


query("shape_catalogue", G + ", t(shape, n_vertices, n_edges, n_automorphisms, n_mappings) AS (" + " UNION ALL ".join(f"SELECT '{s}', {v}, {e}, {m}, ({_mappings_sql(s)})" for s, v, e, m in (("path3", 4, 3, 2), ("star3", 4, 3, 6), ("triangle", 3, 3, 6), ("path4", 5, 4, 2), ("star4", 5, 4, 24), ("fork", 5, 4, 2), ("cycle4", 4, 4, 8), ("paw", 4, 4, 2))) + ") SELECT * FROM t")(lambda s, d: sh.catalogue(default(s, d)))

# ---- index
SEL = " SELECT a, b, dist, label_a, label_b, oc_triangle, oc_cycle4, oc_star3 FROM idx"
_shown = lambda i: i.withColumn("dist", F.col("dist").cast("int"))
for _l in (1, 2, 3):
    on_graph(f"index_L{_l}", lambda g, r=_l: _shown(ix.build_index(g, 2, r)), G + sql.index(2, _l) + SEL)
for _m in ("occurrence", "incremental"):
    on_graph(f"index_{_m}", lambda g, m=_m: _shown(ix.build_index(g, 2, 2, strategy=m)), G + sql.index(2, 2) + SEL)
on_graph("index_local_L1", lambda g: _shown(ix.build_index(g, 1, 1, strategy="local")), G + sql.index(1, 1) + SEL)
on_graph("index_k1", lambda g: _shown(ix.build_index(g, 1, 1)), G + sql.index(1, 1) + SEL)
on_graph("index_k3", lambda g: _shown(ix.build_index(g, 3, 1, ("triangle",))), G + sql.index(3, 1, ("triangle",)) + " SELECT a, b, dist, label_a, label_b, oc_triangle FROM idx")
on_graph("index_union_region", lambda g: _shown(ix.build_index(g, 1, 2, region="union")), G + sql.index(1, 2, union=True) + SEL)
on_graph("index_mappings", lambda g: _shown(ix.build_index(g, 2, 2, count_mode="mappings")), G + sql.index(2, 2) + " SELECT a, b, dist, label_a, label_b, 6 * oc_triangle oc_triangle, 8 * oc_cycle4 oc_cycle4, 6 * oc_star3 oc_star3 FROM idx")
on_graph("index_labels_only", lambda g: _shown(ix.build_index(g, 2, 2, labels=["ECONOMY", "LARGE", "MEDIUM"])), G + sql.index(2, 2) + SEL + " WHERE label_a IN ('ECONOMY', 'LARGE', 'MEDIUM') AND label_b IN ('ECONOMY', 'LARGE', 'MEDIUM')")
on_graph("index_extended", lambda g: _shown(ix.extend_reach(g, stored(ix.build_index(g, 2, 1)), 2, 2)), G + sql.index(2, 2) + SEL)
on_graph("index_packed", lambda g: ix.pack(ix.build_index(g, 2, 2)).select("vid", F.size("entries").alias("n"), F.aggregate("entries", F.lit(0).cast("long"), lambda s, e: s + e["oc_triangle"]).alias("triangles")), G + sql.index(2, 2) + sql.both() + " SELECT a vid, CAST(count(*) AS INT) n, CAST(sum(oc_triangle) AS BIGINT) triangles FROM ib GROUP BY 1")


@query("index_maintained", G + sql.index(2, 2) + SEL)
def index_maintained(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The index of the graph without some edges, brought up to date by inserting them."""
    g = default(spark, sf_dir)
    late = g.edges.where("(src + dst) % 401 = 0").select("src", "dst")
    before = LabeledGraph.build(g.vertices, g.edges.join(late, ["src", "dst"], "left_anti"))
    return _shown(ix.apply_edges(before, stored(ix.build_index(before, 2, 2)), late, 2, 2)[1])


@query("index_size_vs_estimate", G + sql.pairs(2) + ", s AS (SELECT count(*) n FROM v), m AS (SELECT count(*) m FROM e), d AS (SELECT 2.0 * m / n deg, n FROM s, m) SELECT (SELECT count(*) FROM pr WHERE a < b AND dist <= 2) pairs, round(n * deg * deg / 2, 3) estimated_pairs, round(3 * n * deg * deg, 3) estimated_cells FROM d")
def index_size(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = default(spark, sf_dir)
    e = ix.size_estimate(g, 2)
    return pair_distances(g, 2).where("a < b").agg(F.count("*").alias("pairs")).select("pairs", F.lit(round(e["pairs"], 3)).alias("estimated_pairs"), F.lit(round(e["cells"], 3)).alias("estimated_cells"))


on_graph("rim_sets", lambda g: ix.rim(pair_distances(g, 3), 2), G + sql.pairs(2) + sql.balls(2) + " SELECT p.a v1, p.b v3, b3.m x FROM x p JOIN ball b3 ON b3.v = p.b LEFT JOIN ball b1 ON b1.v = p.a AND b1.m = b3.m WHERE b1.v IS NULL")
INC = G + sql.index(2, 1, ("triangle",))
query("incremental_gain_loss", INC + " SELECT a, b, dist, oc_triangle FROM idx")(lambda s, d: _shown(ix.build_index(default(s, d), 2, 1, ("triangle",), "incremental")).select("a", "b", "dist", "oc_triangle"))

# ---- matching
CFG = mt.Config()
for _n, _q in TYPED.items():
    on_graph(f"match_{_n}", lambda g, q=_q: mt.match_indexed(g, q), G + " " + sql.matches(_q))
    if _n in ("triangle", "diamond", "cycle4"):
        on_graph(f"raw_{_n}", lambda g, q=_q: mt.match_raw(g, q), G + " " + sql.matches(_q))
        on_graph(f"host_{_n}", lambda g, q=_q: mt.host_verdicts(g, ix.build_index(g, labels=sorted(set(q.labels))), q), G + sql.index() + sql.both() + sql.verdicts(_q, 2, 2) + " SELECT qid, vid, ok FROM vd")
DIA = TYPED["diamond"]
MATCHES = G + " " + sql.matches(DIA)
on_graph("match_targeted", lambda g: mt.match_indexed(g, DIA, cfg=replace(CFG, fit_mode="targeted")), MATCHES)
on_graph("match_distance_only", lambda g: mt.match_indexed(g, DIA, cfg=replace(CFG, tests=("dist",))), MATCHES)
on_graph("match_counts_only", lambda g: mt.match_indexed(g, DIA, cfg=replace(CFG, tests=("oc",))), MATCHES)
on_graph("match_one_shape", lambda g: mt.match_indexed(g, DIA, cfg=replace(CFG, shapes=("triangle",))), MATCHES)
on_graph("match_lazy_memo", lambda g: mt.match_indexed(g, DIA, cfg=replace(CFG, memo="lazy")), MATCHES)
on_graph("match_no_memo", lambda g: mt.match_indexed(g, DIA, cfg=replace(CFG, memo="off")), MATCHES)
on_graph("match_reach1", lambda g: mt.match_indexed(g, DIA, cfg=replace(CFG, reach=1)), MATCHES)
on_graph("match_component_pruned", lambda g: mt.match_indexed(g, DIA, cfg=replace(CFG, drop_disconnected=True)), MATCHES)
on_graph("has_match", lambda g: g.vertices.sparkSession.createDataFrame([(n, mt.has_match(g, TYPED[n])) for n in ("triangle", "clique4")], "query string, found boolean"), G + " SELECT 'triangle' query, count(*) > 0 AS found FROM (" + sql.matches(TYPED["triangle"]) + ") UNION ALL SELECT 'clique4', count(*) > 0 FROM (" + sql.matches(TYPED["clique4"]) + ")")
on_graph("match_adaptive", lambda g: mt.match_adaptive(g, DIA), MATCHES)
on_graph("match_induced", lambda g: mt.match_indexed(g, TYPED["path3v"], cfg=replace(CFG, induced=True)), G + " " + sql.matches(TYPED["path3v"], induced=True))
on_graph("match_subgraphs", lambda g: mt.match_indexed(g, TYPED["same_label_triangle"], cfg=replace(CFG, distinct="subgraph")).agg(F.count("*").alias("n")), G + " SELECT count(*) // 6 n FROM (" + sql.matches(TYPED["same_label_triangle"]) + ")")
on_graph("match_from_text", lambda g: mt.match_indexed(g, parse("(a:ECONOMY)-(b:LARGE)-(c:MEDIUM)-(a)")), G + " " + sql.matches(TYPED["triangle"]))
on_graph("match_many", lambda g: mt.match_many(g, {n: TYPED[n] for n in ("triangle", "paw")}), G + " SELECT 'triangle' query_id, concat_ws('-', m0, m1, m2) match_id FROM (" + sql.matches(TYPED["triangle"]) + ") UNION ALL SELECT 'paw', concat_ws('-', m0, m1, m2, m3) FROM (" + sql.matches(TYPED["paw"]) + ")")
on_graph("count_matches", lambda g: mt.match_indexed(g, TYPED["triangle"]).agg(F.count("*").alias("n")), G + " SELECT count(*) n FROM (" + sql.matches(TYPED["triangle"]) + ")")
on_graph("cand_label", lambda g: mt.label_candidates(g, DIA), G + f", ql AS (SELECT * FROM {sql.values(list(enumerate(DIA.labels)), 't(qid, lab)')}) SELECT qid, vid FROM ql JOIN v ON vlabel = lab")
on_graph("cand_degree", lambda g: baselines.candidates_degree(g, DIA), G + f", ql AS (SELECT * FROM {sql.values([(i, x, len(DIA.neighbours(i))) for i, x in enumerate(DIA.labels)], 't(qid, lab, d)')}) SELECT qid, v.vid FROM ql JOIN v ON vlabel = lab JOIN deg ON deg.vid = v.vid WHERE degree >= d")
VD = G + sql.index() + sql.both() + sql.verdicts(DIA, 2, 2)
on_graph("misfit_pairs", lambda g: mt.misfits(g, i := stored(ix.build_index(g)), DIA, mt.host_verdicts(g, i, DIA)), VD + sql.fits(DIA, 2, 2) + " SELECT qid, gid, vid FROM mf")
ZONES = VD + sql.fits(DIA, 2, 2) + f""", hv AS (SELECT DISTINCT vid FROM vd WHERE ok), ha AS (SELECT x.a, x.b FROM x JOIN hv h ON h.vid = x.a JOIN hv k ON k.vid = x.b),
z(qid, gid, vid, d) AS (SELECT qid, vid, vid, 0 FROM vd WHERE ok UNION SELECT z.qid, z.gid, ha.b, d + 1 FROM z JOIN ha ON ha.a = z.vid LEFT JOIN mf ON mf.qid = z.qid AND mf.gid = z.gid AND mf.vid = ha.b WHERE mf.vid IS NULL AND d < {DIA.n - 1})
SELECT qid, gid, count(DISTINCT vid) n FROM z GROUP BY 1, 2"""
on_graph("component_zones", lambda g: mt.zones(g, i := stored(ix.build_index(g)), DIA, mt.host_verdicts(g, i, DIA)).groupBy("qid", "gid").agg(F.count("*").alias("n")), ZONES)
on_graph("pruning_trace", lambda g: measures.pruning_trace(g, stored(ix.build_index(g)), DIA).select("qid", "n_label", "n_host"), VD + " SELECT qid, count(*) n_label, count(*) FILTER (WHERE ok) n_host FROM vd GROUP BY 1")
on_graph("inequality_violations", lambda g: measures.check_inequality(stored(ix.build_index(g)), DIA, mt.match_raw(g, DIA), 2, 2, DEFAULT_SHAPES), "SELECT * FROM (VALUES ('distance', 0::BIGINT), ('triangle', 0), ('cycle4', 0), ('star3', 0)) t(measure, violations)")


BOTH = VD + sql.fits(DIA, 2, 2)
LEVELS = {"none": ([], False), "host": (list(range(DIA.n)), False), "both": (list(range(DIA.n)), True)}


@query("level_sizes", BOTH + " " + " UNION ALL ".join(f"SELECT '{n}' AS method, {d} AS level, count(*) AS partials FROM ({sql.partials(DIA, DIA.order('id'), d, *x)})" for n, x in LEVELS.items() for d in range(DIA.n)))
def level_sizes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(method, level, partials) of the diamond without tests, with test A, with both."""
    g, rows = default(spark, sf_dir), []
    index = stored(ix.build_index(g, labels=sorted(set(DIA.labels))))
    for name, cfg in (("none", replace(CFG, use_host=False, use_fit=False)), ("host", replace(CFG, use_fit=False)), ("both", CFG)):
        trace: list = []
        mt.match_indexed(g, DIA, index, replace(cfg, order="id"), trace)
        rows += [(name, level, n) for level, n in trace]
    return spark.createDataFrame(rows, "method string, level int, partials long")


def _memo_sql(computed: str) -> str:
    order = DIA.order("id")
    levels = [sql.partials(DIA, order, d, order[:d]) for d in range(DIA.n)]
    return " + ".join(f"(SELECT {computed.format(f'm{order[d]}')} FROM ({x}))" for d, x in enumerate(levels))


@query("memo_savings", VD + f" SELECT 'lazy' AS memo, {_memo_sql('count(*)')} AS asked, {_memo_sql('count(DISTINCT {})')} AS computed UNION ALL SELECT 'off', {_memo_sql('count(*)')}, {_memo_sql('count(*)')}")
def memo_savings(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(memo, asked, computed): host tests asked along the search, and those made with and without the memo."""
    g = default(spark, sf_dir)
    index, rows = stored(ix.build_index(g, labels=sorted(set(DIA.labels)))), []
    for mode in ("lazy", "off"):
        kept: list = []
        mt.match_indexed(g, DIA, index, replace(CFG, order="id", memo=mode, use_fit=False), memo=kept).count()
        rows.append((mode, kept[0].asked, kept[0].computed))
    return spark.createDataFrame(rows, "memo string, asked long, computed long")


def _trace_sql(q: QueryGraph, k: int = 2, threshold: int = 20) -> str:
    """Candidates at each reach, for the vertices that had too many at every smaller one. The index of the last reach holds
    those of the smaller ones, as a need asks no farther than its own distance."""
    out = G + sql.index(k, 2 * k) + sql.both() + f", ql AS (SELECT * FROM {sql.values(list(enumerate(q.labels)), 't(qid, lab)')}), cand AS (SELECT qid, vid FROM ql JOIN v ON vlabel = lab)"
    qs = ", ".join(f"q_{s}" for s in DEFAULT_SHAPES)
    cond = " AND ".join(f"ib.oc_{s} >= n.q_{s}" for s in DEFAULT_SHAPES)
    for r in range(1, 2 * k + 1):
        need = sql.values(q.needs(k, r), f"t(qid, qlabel, need_no, lbl, d, {qs})")
        out += f""", n{r} AS (SELECT * FROM {need}), m{r} AS (SELECT n.qid, ib.a vid, count(DISTINCT n.need_no) met FROM n{r} n JOIN ib ON ib.label_a = n.qlabel AND ib.label_b = n.lbl AND ib.dist <= n.d AND {cond} GROUP BY 1, 2),
c{r} AS (SELECT cand.qid, count(m.vid) n FROM cand LEFT JOIN m{r} m ON m.qid = cand.qid AND m.vid = cand.vid AND m.met >= (SELECT count(*) FROM n{r} x WHERE x.qid = cand.qid) GROUP BY 1)"""
    rows = []
    for r in range(1, 2 * k + 1):
        before = " ".join(f"JOIN c{p} p{p} ON p{p}.qid = c.qid AND p{p}.n > {threshold}" for p in range(1, r))
        rows.append(f"SELECT CAST(c.qid AS INT) qid, {r} AS reach, c.n AS candidates FROM c{r} c {before}")
    return out + " " + " UNION ALL ".join(rows)


@query("adaptive_trace", _trace_sql(DIA))
def adaptive_trace(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.createDataFrame(mt.adaptive_candidates(default(spark, sf_dir), DIA)[1], "qid int, reach int, candidates long")


TRADE_Q = QueryGraph.of(["customer|BUILDING", "part|ECONOMY"], [(0, 1)])
TRADE_SQL = "WITH l AS (SELECT l_partkey p, o_custkey + 1000000000 c, l_suppkey + 2000000000 s FROM lineitem JOIN orders ON l_orderkey = o_orderkey WHERE l_shipdate >= TIMESTAMP '1997-01-01' AND l_shipdate < TIMESTAMP '1997-02-01'), e AS (SELECT DISTINCT p src, c dst FROM l UNION SELECT p, s FROM l UNION SELECT c, s FROM l), x AS (SELECT src a, dst b FROM e UNION ALL SELECT dst, src FROM e), v AS (SELECT p_partkey vid, 'part|' || p_type vlabel FROM part UNION ALL SELECT c_custkey + 1000000000, 'customer|' || c_mktsegment FROM customer UNION ALL SELECT s_suppkey + 2000000000, 'supplier|' || s_nationkey FROM supplier) "
query("match_trade", TRADE_SQL + sql.matches(TRADE_Q))(lambda s, d: mt.match_indexed(src.trade_triples(s, d), TRADE_Q))


@query("edge_label_match", "WITH f AS (SELECT l_orderkey o, l_partkey p, l_shipdate t FROM lineitem WHERE l_returnflag = 'R' AND l_quantity >= 25), e AS (SELECT DISTINCT a.p src, b.p dst, CASE WHEN o_orderpriority LIKE '1%' THEN 'urgent' END el FROM f a JOIN f b ON a.o = b.o AND a.p < b.p JOIN orders ON o_orderkey = a.o), x AS (SELECT src a, dst b, el FROM e UNION ALL SELECT dst, src, el FROM e) SELECT DISTINCT x.a m0, x.b m1, y.b m2 FROM x JOIN x y ON y.a = x.b AND y.b <> x.a JOIN part p0 ON p0.p_partkey = x.a JOIN part p1 ON p1.p_partkey = x.b JOIN part p2 ON p2.p_partkey = y.b WHERE p0.p_type = 'ECONOMY' AND p1.p_type = 'LARGE' AND p2.p_type = 'MEDIUM' AND x.el = 'urgent' AND y.el IS NULL")
def edge_label_match(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Edges carry a label only if the order is urgent; a query edge without label asks for an edge without label."""
    li = src.read(spark, sf_dir, "lineitem").where("l_returnflag = 'R' and l_quantity >= 25").select("l_orderkey", "l_partkey").distinct()
    o = src.read(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("l_orderkey"), F.when(F.col("o_orderpriority").startswith("1"), "urgent").alias("elabel"))
    e = li.join(li.toDF("l_orderkey", "dst"), "l_orderkey").where("l_partkey < dst").join(o, "l_orderkey").select(F.col("l_partkey").alias("src"), "dst", "elabel")
    g = LabeledGraph.build(src.read(spark, sf_dir, "part").select(F.col("p_partkey").alias("vid"), F.col("p_type").alias("vlabel")), e)
    return mt.match_raw(g, QueryGraph.of(["ECONOMY", "LARGE", "MEDIUM"], [(0, 1), (1, 2)], {(0, 1): "urgent"}))


CHAIN_SQL = (
    "SELECT DISTINCT a.p_partkey m0, b.p_partkey m1, c.p_partkey m2 FROM lineitem x JOIN lineitem y ON y.l_orderkey = x.l_orderkey AND y.l_linenumber = x.l_linenumber + 1"
    " JOIN lineitem z ON z.l_partkey = y.l_partkey JOIN lineitem w ON w.l_orderkey = z.l_orderkey AND w.l_linenumber = z.l_linenumber + 1"
    " JOIN part a ON a.p_partkey = x.l_partkey AND a.p_type = 'ECONOMY' JOIN part b ON b.p_partkey = y.l_partkey AND b.p_type = 'LARGE' JOIN part c ON c.p_partkey = w.l_partkey AND c.p_type = 'MEDIUM'"
    " WHERE x.l_quantity >= 40 AND y.l_quantity >= 40 AND z.l_quantity >= 40 AND w.l_quantity >= 40"
)
CHAIN = QueryGraph.of(["ECONOMY", "LARGE", "MEDIUM"], [(0, 1), (1, 2)], directed=True)


def next_lines(spark: SparkSession, sf_dir: str) -> LabeledGraph:
    """Directed edges from each line's part to the next line's part of the same order."""
    li = src.read(spark, sf_dir, "lineitem").where("l_quantity >= 40").select("l_orderkey", "l_linenumber", "l_partkey")
    nxt = li.select("l_orderkey", (F.col("l_linenumber") - 1).alias("l_linenumber"), F.col("l_partkey").alias("dst"))
    e = li.join(nxt, ["l_orderkey", "l_linenumber"]).select(F.col("l_partkey").alias("src"), "dst")
    return LabeledGraph.build(src.read(spark, sf_dir, "part").select(F.col("p_partkey").alias("vid"), F.col("p_type").alias("vlabel")), e, directed=True)


query("directed_match", CHAIN_SQL)(lambda s, d: mt.match_raw(next_lines(s, d), CHAIN))
query("directed_index_match", CHAIN_SQL)(lambda s, d: mt.match_indexed(next_lines(s, d), CHAIN))
#: The middle part is reached from both sides.
query("directed_index_sink", CHAIN_SQL.replace("JOIN lineitem z ON z.l_partkey = y.l_partkey JOIN lineitem w ON w.l_orderkey = z.l_orderkey AND w.l_linenumber = z.l_linenumber + 1", "JOIN lineitem z ON z.l_partkey = y.l_partkey JOIN lineitem w ON w.l_orderkey = z.l_orderkey AND w.l_linenumber = z.l_linenumber - 1"))(
    lambda s, d: mt.match_indexed(next_lines(s, d), QueryGraph.of(["ECONOMY", "LARGE", "MEDIUM"], [(0, 1), (2, 1)], directed=True))
)


# ---- rivals
on_graph("subgraphs_size3", lambda g: baselines.enumerate_subgraphs(g, 3).groupBy(F.size("members").alias("size")).agg(F.count("*").alias("n")), G + " SELECT CAST(1 AS INT) AS size, count(*) n FROM v UNION ALL SELECT 2, count(*) FROM e UNION ALL SELECT 3, count(*) FROM (SELECT DISTINCT list_sort([p.a, p.b, q.b]) FROM x p JOIN x q ON q.a = p.b WHERE q.b <> p.a)")
UN = G + ", tri AS (SELECT p.a c, count(*) // 2 n FROM x p JOIN x q ON q.a = p.b JOIN x r ON r.a = q.b AND r.b = p.a GROUP BY 1)"
on_graph("unit_index", lambda g: baselines.build_units(g).select("vid", "vlabel", "degree", "nbr_edges", F.size("nbr_labels").alias("n_labels")), UN + " SELECT v.vid, vlabel, degree, coalesce(tri.n, 0) nbr_edges, (SELECT CAST(count(DISTINCT w.vlabel) AS INT) FROM x JOIN v w ON w.vid = x.b WHERE x.a = v.vid) n_labels FROM v JOIN deg ON deg.vid = v.vid LEFT JOIN tri ON tri.c = v.vid")
_uq = [(v, lab, d, e, o, n) for v, lab, d, e, m in baselines.query_units(DIA) for o, n in m.items()]
on_graph("unit_candidates", lambda g: baselines.unit_candidates(baselines.build_units(g), DIA).select("qid", "vid"), UN + f", u AS (SELECT * FROM {sql.values(_uq, 't(qid, lab, d, ne, lbl, n)')}), c AS (SELECT DISTINCT qid, lab, d, ne FROM u) SELECT c.qid, v.vid FROM c JOIN v ON vlabel = lab JOIN deg ON deg.vid = v.vid LEFT JOIN tri ON tri.c = v.vid WHERE degree >= d AND coalesce(tri.n, 0) >= ne AND NOT EXISTS (SELECT 1 FROM u WHERE u.qid = c.qid AND u.n > (SELECT count(*) FROM x JOIN v w ON w.vid = x.b WHERE x.a = v.vid AND w.vlabel = u.lbl))")
_steps = baselines.unit_plan(DIA)
UM = UN + sql.unit_matches(DIA, baselines.query_units(DIA), list(_steps), _steps, 0.25)
on_graph("unit_match", lambda g: baselines.match_units(g, DIA), UM + " SELECT * FROM um")
on_graph("unit_accuracy", lambda g: measures.accuracy(baselines.match_units(g, DIA), mt.match_indexed(g, DIA)), UM + ", tm AS (" + sql.matches(DIA) + """), n AS (
SELECT (SELECT count(*) FROM tm) n_true, (SELECT count(*) FROM um) n_found, (SELECT count(*) FROM um JOIN tm USING (m0, m1, m2, m3)) n_correct)
SELECT n_true, n_found, n_correct, CASE WHEN n_true = 0 AND n_found = 0 THEN 1.0::DOUBLE WHEN n_found = 0 THEN 0.0 ELSE round(n_correct / n_found, 6) END AS precision,
CASE WHEN n_true = 0 AND n_found = 0 THEN 1.0::DOUBLE WHEN n_true = 0 THEN 0.0 ELSE round(n_correct / n_true, 6) END AS recall FROM n""")
on_graph("index_accuracy", lambda g: measures.accuracy(mt.match_indexed(g, DIA), mt.match_raw(g, DIA)), G + " SELECT n n_true, n n_found, n n_correct, CAST(1.0 AS DOUBLE) AS precision, CAST(1.0 AS DOUBLE) AS recall FROM (SELECT count(*) n FROM (" + sql.matches(DIA) + "))")
on_graph("path_index_len2", lambda g: baselines.build_path_index(g, 2).where("len = 2").groupBy(F.array_join("path", "|").alias("path")).agg(F.count("*").alias("n")), G + " SELECT concat_ws('|', a.vlabel, b.vlabel, c.vlabel) AS path, count(*) n FROM x p JOIN x q ON q.a = p.b AND q.b <> p.a JOIN v a ON a.vid = p.a JOIN v b ON b.vid = p.b JOIN v c ON c.vid = q.b GROUP BY 1")
on_graph("path_index_sizes", lambda g: baselines.build_path_index(g, 3, None).groupBy("len").agg(F.count("*").alias("n")), G + " SELECT CAST(0 AS INT) AS len, count(*) n FROM v UNION ALL SELECT 1, count(*) FROM x UNION ALL SELECT 2, count(*) FROM x p JOIN x q ON q.a = p.b AND q.b <> p.a UNION ALL SELECT 3, count(*) FROM x p JOIN x q ON q.a = p.b AND q.b <> p.a JOIN x r ON r.a = q.b AND r.b <> p.b AND r.b <> p.a")
on_graph("path_candidates", lambda g: baselines.path_candidates(cut(baselines.build_path_index(g, 1)), g, TYPED["triangle"], 1), G + f", u AS (SELECT * FROM {sql.values([(0, 'ECONOMY', 'LARGE'), (0, 'ECONOMY', 'MEDIUM'), (1, 'LARGE', 'ECONOMY'), (1, 'LARGE', 'MEDIUM'), (2, 'MEDIUM', 'ECONOMY'), (2, 'MEDIUM', 'LARGE')], 't(qid, lab, o)')}), c AS (SELECT DISTINCT qid, lab FROM u) SELECT qid, vid FROM c JOIN v ON vlabel = lab WHERE NOT EXISTS (SELECT 1 FROM u WHERE u.qid = c.qid AND NOT EXISTS (SELECT 1 FROM x JOIN v w ON w.vid = x.b WHERE x.a = v.vid AND w.vlabel = u.o))")
on_graph("path_match", lambda g: baselines.match_paths(g, DIA, cut(baselines.build_path_index(g, 2)), 2), MATCHES)


def _small(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = src.read(spark, sf_dir, "part").select("p_partkey", "p_type")
    g = src.order_graphs(spark, sf_dir)
    return g.join(p.toDF("src", "src_label"), "src").join(p.toDF("dst", "dst_label"), "dst")


query("orders_containing_pattern", "WITH f AS (SELECT DISTINCT l_orderkey gid, l_partkey p, p_type t FROM lineitem JOIN part ON p_partkey = l_partkey) SELECT DISTINCT a.gid FROM f a JOIN f b ON a.gid = b.gid JOIN f c ON c.gid = a.gid WHERE a.t = 'ECONOMY' AND b.t = 'LARGE' AND c.t = 'MEDIUM'")(lambda s, d: baselines.filter_then_verify(_small(s, d), TYPED["triangle"]))

# ---- other distances; those over simple paths look at paths of up to 4 edges
on_graph("longest_distance", lambda g: measures.longest_distance(g, 4), G + ", w(a, p, b, len) AS (SELECT a, [a, b], b, 1 FROM x UNION ALL SELECT w.a, list_append(w.p, x.b), x.b, w.len + 1 FROM w JOIN x ON x.a = w.b WHERE w.len < 4 AND NOT list_contains(w.p, x.b)) SELECT a, b, CAST(max(len) AS INT) dist FROM w GROUP BY 1, 2")
on_graph("second_shortest", lambda g: measures.second_shortest(g, 4), G + ", w(a, p, b, len) AS (SELECT a, [a, b], b, 1 FROM x UNION ALL SELECT w.a, list_append(w.p, x.b), x.b, w.len + 1 FROM w JOIN x ON x.a = w.b WHERE w.len < 4 AND NOT list_contains(w.p, x.b)) SELECT a, b, CAST(len AS INT) dist FROM (SELECT a, b, len, row_number() OVER (PARTITION BY a, b ORDER BY len) r FROM w) WHERE r = 2")
for _name, (_f, _sql) in relational.ALL.items():
    query(_name, _sql)(_f)
on_graph("all_pairs", lambda g: all_pairs_distances(g, once=True), G + ", w(a, b, d) AS (SELECT a, b, 1 FROM x UNION SELECT w.a, x.b, d + 1 FROM w JOIN x ON w.b = x.a WHERE w.a <> x.b AND d < 30) SELECT a, b, CAST(min(d) AS INT) dist FROM w WHERE a < b GROUP BY 1, 2")
on_graph("agg_degree", degrees, G + " SELECT vid, degree FROM deg")

# ---- experiment sweeps
for _w in workloads.MAKE:
    query(f"bench_{_w}")(lambda s, d, w=_w: workloads.sweep(s, d, w))
