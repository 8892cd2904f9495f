"""Surrounding operators that users of the graph methods need, each with a SQL twin: name -> (query, oracle)."""

from __future__ import annotations

import uuid

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from sgmatch import streaming
from sgmatch.functions import register
from sgmatch.operators import index as ix, shapes as sh
from sgmatch.operators.graph import LabeledGraph, degrees
from sgmatch.plans import oracle as sql
from sgmatch.session import cut, shared_folder
from sgmatch.sources import tables as src

ALL: dict = {}
G = sql.graph()


def put(name: str, oracle: str | None = None):
    def keep(f):
        ALL[name] = (f, oracle)
        return f

    return keep


def graph(s, d) -> LabeledGraph:
    return src.part_coorder(s, d)


def on(name: str, f, oracle: str | None = None):
    put(name, G + oracle if oracle else None)(lambda s, d: f(graph(s, d)))


def tab(name: str, table: str, f, oracle: str | None = None):
    put(name, oracle)(lambda s, d: f(src.read(s, d, table)))


def count(name: str = "n"):
    return F.count("*").alias(name)


# ---- sources and sinks
tab("scan_parquet_pruned", "lineitem", lambda t: t.where("l_returnflag = 'R' and l_quantity >= 25").select("l_orderkey", "l_partkey", "l_quantity"), "SELECT l_orderkey, l_partkey, l_quantity FROM lineitem WHERE l_returnflag = 'R' AND l_quantity >= 25")


@put("scan_edge_list", G + " SELECT src, dst FROM e")
def scan_edge_list(s, d):
    path = f"{shared_folder(s)}/edges-{uuid.uuid4().hex}"
    src.write_edge_list(graph(s, d).edges, path)
    return src.read_edge_list(s, path).select("src", "dst")


@put("sink_index_roundtrip", G + sql.index(2, 2) + " SELECT a, b, oc_triangle FROM idx WHERE dist = 1")
def sink_index_roundtrip(s, d):
    g, path = graph(s, d), f"{shared_folder(s)}/index-{uuid.uuid4().hex}"
    ix.save_index(ix.build_index(g, 2, 2), path, g, 2, 2)
    return ix.load_index(s, path, g).where("dist = 1").select("a", "b", "oc_triangle")


# ---- filters
tab("filter_edges_window", "orders", lambda t: t.where((F.col("o_orderdate") >= F.to_timestamp_ntz(F.lit("1997-01-01"))) & (F.col("o_orderdate") < F.to_timestamp_ntz(F.lit("1997-04-01")))).select("o_orderkey", "o_custkey"), "SELECT o_orderkey, o_custkey FROM orders WHERE o_orderdate >= TIMESTAMP '1997-01-01' AND o_orderdate < TIMESTAMP '1997-04-01'")
tab("filter_nullsafe", "orders", lambda t: t.withColumn("l", F.when(F.col("o_orderkey") % 3 == 0, F.col("o_orderpriority"))).where(F.col("l").eqNullSafe(F.lit(None))).agg(count()), "SELECT count(*) n FROM orders WHERE (CASE WHEN o_orderkey % 3 = 0 THEN o_orderpriority END) IS NOT DISTINCT FROM NULL")
tab("filter_predicates", "part", lambda t: t.where(F.col("p_type").isin("ECONOMY", "PROMO") & F.col("p_size").between(5, 20) & F.col("p_brand").rlike("^Brand.*[13]$")).select("p_partkey"), "SELECT p_partkey FROM part WHERE p_type IN ('ECONOMY', 'PROMO') AND p_size BETWEEN 5 AND 20 AND regexp_matches(p_brand, '^Brand.*[13]$')")

# ---- joins
on("join_broadcast", lambda g: g.edges.join(F.broadcast(g.vertices.toDF("src", "la")), "src").join(F.broadcast(g.vertices.toDF("dst", "lb")), "dst").groupBy("la", "lb").agg(count()), " SELECT p.vlabel la, q.vlabel lb, count(*) n FROM e JOIN v p ON p.vid = src JOIN v q ON q.vid = dst GROUP BY 1, 2")
on("join_smj", lambda g: g.links().hint("merge").join(g.links().toDF("b", "c"), "b").where("a < c").groupBy("a", "c").agg(count()), " SELECT p.a, q.b c, count(*) n FROM x p JOIN x q ON p.b = q.a WHERE p.a < q.b GROUP BY 1, 2")


@put("join_theta", "SELECT count(*) n FROM part p JOIN part q ON p.p_type = q.p_type AND p.p_brand = q.p_brand AND p.p_partkey < q.p_partkey AND abs(p.p_retailprice - q.p_retailprice) < 1")
def join_theta(s, d):
    p = src.read(s, d, "part").select("p_type", "p_brand", "p_partkey", "p_retailprice")
    q = p.toDF("p_type", "p_brand", "k", "r")
    return p.join(q, ["p_type", "p_brand"]).where("p_partkey < k and abs(p_retailprice - r) < 1").agg(count())


put("join_interval", "SELECT count(*) n FROM (SELECT DISTINCT a.user_id, b.user_id FROM events a JOIN events b ON a.user_id < b.user_id AND b.ts BETWEEN a.ts - INTERVAL 30 SECOND AND a.ts + INTERVAL 30 SECOND)")(lambda s, d: src.user_cooccur(s, d, 30).edges.agg(count()))


@put("join_asof", "SELECT p.event_id, max(v.ts) AS last_us_ts FROM events p JOIN events v ON v.user_id = p.user_id AND v.ts < p.ts AND v.event_type = 'view' WHERE p.event_type = 'purchase' GROUP BY 1")
def join_asof(s, d):
    """One window per user in time order instead of a range join. Rows of equal time don't count as earlier."""
    e = src.read(s, d, "events").where("event_type in ('purchase', 'view')")
    w = Window.partitionBy("user_id").orderBy(F.unix_micros(F.col("ts").cast("timestamp"))).rangeBetween(Window.unboundedPreceding, -1)
    seen = e.withColumn("last_us_ts", F.max(F.when(F.col("event_type") == "view", F.col("ts"))).over(w))
    return seen.where("event_type = 'purchase' and last_us_ts is not null").select("event_id", "last_us_ts")


on("join_semi", lambda g: g.vertices.join(sh.occurrences(g, "triangle").select(F.explode(F.array("v0", "v1", "v2")).alias("vid")), "vid", "left_semi").select("vid"), " SELECT DISTINCT p.a vid FROM x p JOIN x q ON q.a = p.b JOIN x r ON r.a = q.b AND r.b = p.a")
put("join_anti", G + " SELECT p_partkey FROM part WHERE p_partkey NOT IN (SELECT a FROM x)")(lambda s, d: src.read(s, d, "part").join(graph(s, d).vertices, F.col("p_partkey") == F.col("vid"), "left_anti").select("p_partkey"))
on("join_full_outer", lambda g: g.vertices.where("vlabel = 'ECONOMY'").select("vid", F.lit(1).alias("f")).join(degrees(g).where("degree >= 5"), "vid", "full_outer").select("vid", F.when(F.col("f").isNull(), "degree").when(F.col("degree").isNull(), "label").otherwise("both").alias("status")), " SELECT coalesce(l.vid, d.vid) vid, CASE WHEN l.vid IS NULL THEN 'degree' WHEN d.vid IS NULL THEN 'label' ELSE 'both' END status FROM (SELECT vid FROM v WHERE vlabel = 'ECONOMY') l FULL JOIN (SELECT vid FROM deg WHERE degree >= 5) d ON d.vid = l.vid")
on("join_lateral", lambda g: g.links().join(degrees(g).toDF("b", "degree"), "b").withColumn("r", F.row_number().over(Window.partitionBy("a").orderBy(F.desc("degree"), "b"))).where("r <= 3").select("a", "b", "degree"), " SELECT a, b, degree FROM (SELECT x.a, x.b, degree, row_number() OVER (PARTITION BY x.a ORDER BY degree DESC, x.b) r FROM x JOIN deg ON deg.vid = x.b) WHERE r <= 3")
on("join_self_closure", lambda g: g.links().toDF("m", "u").join(g.links().toDF("m", "w"), "m").where("u < w").join(g.edges.select(F.col("src").alias("u"), F.col("dst").alias("w")), ["u", "w"], "left_semi").agg(count()), " SELECT count(*) n FROM x p JOIN x q ON p.a = q.a AND p.b < q.b JOIN e ON e.src = p.b AND e.dst = q.b")

# ---- aggregations
on("agg_distinct_labels", lambda g: g.links().join(g.vertices.toDF("b", "l"), "b").groupBy("a").agg(F.countDistinct("l").alias("n")), " SELECT a, count(DISTINCT vlabel) n FROM x JOIN v ON vid = b GROUP BY 1")


def _labelled(g):
    return g.edges.join(g.vertices.toDF("src", "la"), "src").join(g.vertices.toDF("dst", "lb"), "dst")


LAB = " , l AS (SELECT p.vlabel la, q.vlabel lb FROM e JOIN v p ON p.vid = src JOIN v q ON q.vid = dst)"
on("agg_rollup_label", lambda g: _labelled(g).rollup("la", "lb").agg(count()), LAB + " SELECT la, lb, count(*) n FROM l GROUP BY ROLLUP (la, lb)")
on("agg_cube_label_pair", lambda g: _labelled(g).cube("la", "lb").agg(count(), F.grouping_id().cast("long").alias("gid")), LAB + " SELECT la, lb, count(*) n, grouping(la, lb) gid FROM l GROUP BY CUBE (la, lb)")


@put("agg_grouping_sets", "SELECT l_returnflag, l_linestatus, count(*) n FROM lineitem GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus), ())")
def agg_grouping_sets(s, d):
    src.read(s, d, "lineitem").createOrReplaceTempView("_lines")
    return s.sql("SELECT l_returnflag, l_linestatus, count(*) n FROM _lines GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus), ())")


tab("agg_pivot", "orders", lambda t: t.groupBy("o_orderpriority").pivot("o_orderstatus", ["F", "O", "P"]).agg(F.count(F.lit(1))).na.fill(0), "SELECT o_orderpriority, count(*) FILTER (WHERE o_orderstatus = 'F') F, count(*) FILTER (WHERE o_orderstatus = 'O') O, count(*) FILTER (WHERE o_orderstatus = 'P') P FROM orders GROUP BY 1")
on("agg_filter_clause", lambda g: ix.build_index(g).groupBy(F.col("dist").cast("int").alias("dist")).agg(*(F.count_if(F.col(f"oc_{s}") > 0).alias(s) for s in ("triangle", "cycle4", "star3"))), sql.index(2, 2) + " SELECT dist, count(*) FILTER (WHERE oc_triangle > 0) triangle, count(*) FILTER (WHERE oc_cycle4 > 0) cycle4, count(*) FILTER (WHERE oc_star3 > 0) star3 FROM idx GROUP BY 1")
on("agg_bit_or_mask", lambda g: g.links().join(g.vertices.toDF("b", "l"), "b").groupBy("a").agg(F.bit_or(F.when(F.col("l") == "ECONOMY", 1).when(F.col("l") == "LARGE", 2).otherwise(4).cast("long")).alias("mask")), " SELECT a, CAST(bit_or(CASE vlabel WHEN 'ECONOMY' THEN 1 WHEN 'LARGE' THEN 2 ELSE 4 END) AS BIGINT) mask FROM x JOIN v ON vid = b GROUP BY 1")
on("agg_minmax_by", lambda g: ix.both_ways(ix.build_index(g)).groupBy("a").agg(F.max(F.struct("oc_triangle", (-F.col("b")).alias("nb"))).alias("m")).select("a", (-F.col("m.nb")).alias("partner"), "m.oc_triangle"), sql.index(2, 2) + sql.both() + " SELECT a, b partner, oc_triangle FROM (SELECT *, row_number() OVER (PARTITION BY a ORDER BY oc_triangle DESC, b) r FROM ib) WHERE r = 1")
tab("agg_regression", "orders", lambda t: t.agg(F.round(F.regr_slope("o_totalprice", "o_custkey"), 6).alias("slope")), "SELECT round(regr_slope(o_totalprice, o_custkey), 6) slope FROM orders")
on("agg_approx_degree", lambda g: g.links().groupBy("a").agg(F.approx_count_distinct("b").alias("n")))
on("agg_percentile_region", lambda g: sh.overlap_regions(g, 2, 1).groupBy("a", "b").agg(count()).agg(F.percentile("n", 0.5).alias("median")), sql.pairs(2) + sql.balls(2) + sql.regions(1) + " SELECT quantile_cont(n, 0.5) median FROM (SELECT count(*) n FROM reg GROUP BY a, b)")

# ---- windows
DEG = " , dl AS (SELECT v.vid, vlabel, degree FROM v JOIN deg ON deg.vid = v.vid)"


def _deg(g):
    return g.vertices.join(degrees(g), "vid")


def _top(w, n, col="r"):
    return lambda df: df.withColumn(col, F.row_number().over(w)).where(F.col(col) <= n).drop(col)


on("win_top_degree_per_label", lambda g: _top(Window.partitionBy("vlabel").orderBy(F.desc("degree"), "vid"), 5)(_deg(g)), DEG + " SELECT vid, vlabel, degree FROM (SELECT *, row_number() OVER (PARTITION BY vlabel ORDER BY degree DESC, vid) r FROM dl) WHERE r <= 5")
_w = lambda: Window.partitionBy("vlabel").orderBy("degree")
on("win_rank_family", lambda g: _deg(g).select("vid", F.rank().over(_w()).alias("rk"), F.dense_rank().over(_w()).alias("dr"), F.round(F.percent_rank().over(_w()), 6).alias("pr")), DEG + " SELECT vid, CAST(rank() OVER w AS INT) rk, CAST(dense_rank() OVER w AS INT) dr, round(percent_rank() OVER w, 6) pr FROM dl WINDOW w AS (PARTITION BY vlabel ORDER BY degree)")
tab("win_lead_users", "events", lambda t: t.select("event_id", F.lead("event_type").over(Window.partitionBy("user_id").orderBy("ts", "event_id")).alias("next_type")), "SELECT event_id, lead(event_type) OVER (PARTITION BY user_id ORDER BY ts, event_id) next_type FROM events")
tab("win_running_edges", "orders", lambda t: t.select("o_orderkey", F.count("*").over(Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey").rowsBetween(Window.unboundedPreceding, 0)).alias("n")), "SELECT o_orderkey, count(*) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS UNBOUNDED PRECEDING) n FROM orders")
tab("win_range_events", "events", lambda t: t.select("event_id", F.count("*").over(Window.partitionBy("user_id").orderBy(F.unix_micros(F.col("ts").cast("timestamp"))).rangeBetween(-3_600_000_000, 0)).alias("n")), "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) RANGE BETWEEN 3600000000 PRECEDING AND CURRENT ROW) n FROM events")
_o = lambda: Window.partitionBy("l_orderkey").orderBy("l_partkey").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
tab("win_first_last", "lineitem", lambda t: t.select("l_orderkey", F.first("l_partkey").over(_o()).alias("first_part"), F.last("l_partkey").over(_o()).alias("last_part")).distinct(), "SELECT l_orderkey, min(l_partkey) first_part, max(l_partkey) last_part FROM lineitem GROUP BY 1")

# ---- top-k, limits, sets
on("topk_overlap_pairs", lambda g: ix.build_index(g).orderBy(F.desc("oc_triangle"), "a", "b").limit(20).select("a", "b", "oc_triangle"), sql.index(2, 2) + " SELECT a, b, oc_triangle FROM idx ORDER BY oc_triangle DESC, a, b LIMIT 20")
on("topk_per_label", lambda g: _top(Window.partitionBy("label_a").orderBy(F.desc("oc_cycle4"), "a", "b"), 3)(ix.build_index(g)).select("label_a", "a", "b", "oc_cycle4"), sql.index(2, 2) + " SELECT label_a, a, b, oc_cycle4 FROM (SELECT *, row_number() OVER (PARTITION BY label_a ORDER BY oc_cycle4 DESC, a, b) r FROM idx) WHERE r <= 3")
on("limit_offset_pairs", lambda g: g.edges.select("src", "dst").orderBy("src", "dst").offset(20).limit(10), " SELECT src, dst FROM e ORDER BY src, dst LIMIT 10 OFFSET 20")


@put("set_union", "WITH f AS (SELECT DISTINCT l_orderkey o, l_partkey p, l_returnflag r FROM lineitem WHERE l_quantity >= 45) SELECT a.p src, b.p dst FROM f a JOIN f b ON a.o = b.o AND a.p < b.p AND a.r = 'R' AND b.r = 'R' UNION SELECT a.p, b.p FROM f a JOIN f b ON a.o = b.o AND a.p < b.p AND a.r = 'A' AND b.r = 'A'")
def set_union(s, d):
    return src.part_coorder(s, d, 45, "R").edges.select("src", "dst").unionByName(src.part_coorder(s, d, 45, "A").edges.select("src", "dst")).distinct()


on("set_intersect", lambda g: g.vertices.where("vlabel in ('ECONOMY', 'LARGE')").select("vid").intersect(degrees(g).where("degree >= 4").select("vid")), " SELECT vid FROM v WHERE vlabel IN ('ECONOMY', 'LARGE') INTERSECT SELECT vid FROM deg WHERE degree >= 4")
on("set_except", lambda g: g.vertices.where("vlabel = 'ECONOMY'").select("vid").exceptAll(degrees(g).where("degree >= 4").select("vid")), " SELECT vid FROM v WHERE vlabel = 'ECONOMY' EXCEPT ALL SELECT vid FROM deg WHERE degree >= 4")
on("set_multiset", lambda g: _labelled(g).select("la").intersectAll(_labelled(g).select("lb")).groupBy("la").agg(count()), LAB + " SELECT la, count(*) n FROM (SELECT la FROM l INTERSECT ALL SELECT lb FROM l) GROUP BY 1")

# ---- functions
tab("fn_string_labels", "part", lambda t: t.select("p_partkey", F.upper("p_name").alias("u"), F.substring("p_brand", 1, 3).alias("b"), F.levenshtein("p_name", F.lit("widget")).alias("lev"), F.size(F.split("p_name", " ")).alias("words")), "SELECT p_partkey, upper(p_name) u, substring(p_brand, 1, 3) b, CAST(levenshtein(p_name, 'widget') AS INT) lev, CAST(len(string_split(p_name, ' ')) AS INT) words FROM part")
tab("fn_page_links", "pages", lambda t: t.select("page_id", F.regexp_extract("url", "^[a-z]+://([^/]*)", 1).alias("host"), F.size(F.regexp_extract_all("html", F.lit('href="([^"]*)"'))).alias("n")), "SELECT page_id, regexp_extract(url, '^[a-z]+://([^/]*)', 1) host, CAST(len(regexp_extract_all(html, 'href=\"([^\"]*)\"')) AS INT) n FROM pages")
tab("fn_doc_lines", "documents", lambda t: t.select("doc_id", F.explode(F.split("text", "\n")).alias("l")).where(F.length(F.trim("l")) >= 20).groupBy("doc_id").agg(F.countDistinct(F.trim("l")).alias("n")), "SELECT doc_id, count(DISTINCT trim(l, ' ')) n FROM (SELECT doc_id, unnest(string_split(text, chr(10))) l FROM documents) WHERE length(trim(l, ' ')) >= 20 GROUP BY 1")
tab("fn_date_edges", "orders", lambda t: t.groupBy(F.year("o_orderdate").alias("y"), F.quarter("o_orderdate").alias("q")).agg(count(), F.max(F.datediff("o_orderdate", F.lit("1992-01-01"))).alias("n_days")), "SELECT CAST(year(o_orderdate) AS INT) y, CAST(quarter(o_orderdate) AS INT) q, count(*) n, CAST(max(datediff('day', DATE '1992-01-01', CAST(o_orderdate AS DATE))) AS INT) n_days FROM orders GROUP BY 1, 2")
tab("fn_decimal_orders", "orders", lambda t: t.groupBy("o_custkey").agg(F.sum(F.col("o_totalprice").cast("decimal(18,2)")).cast("string").alias("total")), "SELECT o_custkey, CAST(sum(CAST(o_totalprice AS DECIMAL(18,2))) AS VARCHAR) total FROM orders GROUP BY 1")
on("fn_math_binomial", lambda g: degrees(g).select("vid", *(sh._c("degree", r).alias(f"c{r}") for r in (2, 3, 4))), " SELECT vid, CAST(degree * (degree - 1) // 2 AS BIGINT) c2, CAST(degree * (degree - 1) * (degree - 2) // 6 AS BIGINT) c3, CAST(degree * (degree - 1) * (degree - 2) * (degree - 3) // 24 AS BIGINT) c4 FROM deg")
on("fn_array_overlap", lambda g: g.edges.join(g.adjacency().toDF("src", "na"), "src").join(g.adjacency().toDF("dst", "nb"), "dst").select("src", "dst", F.size(F.array_intersect("na", "nb")).alias("n")), " SELECT src, dst, (SELECT CAST(count(*) AS INT) FROM x p JOIN x q ON p.b = q.b WHERE p.a = src AND q.a = dst) n FROM e")
on("fn_array_hof", lambda g: g.adjacency().select("vid", F.aggregate(F.filter("nbrs", lambda x: x > F.col("vid")), F.lit(0).cast("long"), lambda s, x: s + x).alias("s")), " SELECT a vid, CAST(coalesce(sum(b) FILTER (WHERE b > a), 0) AS BIGINT) s FROM x GROUP BY 1")
tab("fn_embedding_norm", "embeddings", lambda t: t.select("vec_id", F.round(F.aggregate(F.transform("embedding", lambda x: x.cast("double") * x.cast("double")), F.lit(0.0), lambda s, x: s + x), 3).alias("norm")), "SELECT vec_id, round(list_sum(list_transform(embedding, lambda x: CAST(x AS DOUBLE) * x)), 3) norm FROM embeddings")
on("fn_map_label_cover", lambda g: g.links().join(g.vertices.toDF("b", "l"), "b").groupBy("a", "l").agg(count()).groupBy("a").agg(F.map_from_entries(F.collect_list(F.struct("l", "n"))).alias("m")).where((F.coalesce(F.try_element_at("m", F.lit("LARGE")), F.lit(0)) >= 2) & (F.coalesce(F.try_element_at("m", F.lit("MEDIUM")), F.lit(0)) >= 1)).select("a"), " SELECT a FROM x JOIN v ON vid = b GROUP BY a HAVING count(*) FILTER (WHERE vlabel = 'LARGE') >= 2 AND count(*) FILTER (WHERE vlabel = 'MEDIUM') >= 1")
tab("fn_json_props", "events", lambda t: t.select("event_id", F.get_json_object("props", "$.k").alias("k")), "SELECT event_id, json_extract_string(props, '$.k') k FROM events")
on("fn_json_matches", lambda g: g.edges.select(F.to_json(F.struct("src", "dst")).alias("j")), " SELECT '{\"src\":' || src || ',\"dst\":' || dst || '}' j FROM e")

# ---- subqueries


@put("sub_exists", G + " SELECT vid FROM v WHERE EXISTS (SELECT 1 FROM x JOIN v w ON w.vid = x.b WHERE x.a = v.vid AND w.vlabel = 'ECONOMY') AND NOT EXISTS (SELECT 1 FROM x JOIN v w ON w.vid = x.b WHERE x.a = v.vid AND w.vlabel = 'PROMO')")
def sub_exists(s, d):
    g = graph(s, d)
    g.vertices.createOrReplaceTempView("_v")
    g.links().join(g.vertices.toDF("b", "l"), "b").createOrReplaceTempView("_x")
    return s.sql("SELECT vid FROM _v WHERE EXISTS (SELECT 1 FROM _x WHERE _x.a = _v.vid AND l = 'ECONOMY') AND NOT EXISTS (SELECT 1 FROM _x WHERE _x.a = _v.vid AND l = 'PROMO')")


@put("sub_scalar", G + " SELECT vid, degree FROM deg WHERE degree > (SELECT avg(degree) FROM deg)")
def sub_scalar(s, d):
    degrees(graph(s, d)).createOrReplaceTempView("_deg")
    return s.sql("SELECT vid, degree FROM _deg WHERE degree > (SELECT avg(degree) FROM _deg)")


@put("sub_in", "SELECT o_orderkey FROM orders WHERE o_orderkey IN (SELECT l_orderkey FROM lineitem WHERE l_quantity >= 49)")
def sub_in(s, d):
    for t in ("orders", "lineitem"):
        src.read(s, d, t).createOrReplaceTempView(f"_{t}")
    return s.sql("SELECT o_orderkey FROM _orders WHERE o_orderkey IN (SELECT l_orderkey FROM _lineitem WHERE l_quantity >= 49)")


@put("cte_recursive_reach", G + " , r(vid) AS (SELECT min(src) FROM e UNION SELECT x.b FROM r JOIN x ON x.a = r.vid), z AS (SELECT vid FROM r) SELECT count(*) n FROM z")
def cte_recursive_reach(s, d):
    from sgmatch.operators.graph import component_of

    g = graph(s, d)
    return component_of(g, g.edges.agg(F.min("src")).first()[0], g.vertices.select("vid")).agg(count())


# ---- user functions


@put("udf_canonical_code", G + " SELECT CASE n WHEN 3 THEN 'triangle' ELSE 'path' END code, count(*) n FROM (SELECT DISTINCT list_sort([p.a, p.b, q.b]) m, 2 + CAST(EXISTS (SELECT 1 FROM x r WHERE r.a = p.a AND r.b = q.b) AS INT) n FROM x p JOIN x q ON q.a = p.b AND q.b <> p.a) GROUP BY 1")
def udf_canonical_code(s, d):
    from sgmatch.operators.baselines import enumerate_subgraphs

    g = graph(s, d)
    sets = enumerate_subgraphs(g, 3).where(F.size("members") == 3)
    ends = sets.select("members", F.explode(F.array(*(F.struct(F.col("members")[i].alias("src"), F.col("members")[j].alias("dst")) for i, j in ((0, 1), (0, 2), (1, 2))))).alias("p")).select("members", "p.*")
    n = ends.join(g.edges, ["src", "dst"], "left_semi").groupBy("members").agg(count("e"))

    @F.pandas_udf("string")
    def code(e: pd.Series) -> pd.Series:
        return e.map(lambda k: "triangle" if k == 3 else "path")

    return n.groupBy(code("e").alias("code")).agg(count())


@put("udaf_grouped", "SELECT l_orderkey, CAST(count(DISTINCT l_partkey) * (count(DISTINCT l_partkey) - 1) // 2 AS BIGINT) n FROM lineitem GROUP BY 1")
def udaf_grouped(s, d):
    @F.pandas_udf("long")
    def pairs(p: pd.Series) -> int:
        k = p.nunique()
        return k * (k - 1) // 2

    return src.read(s, d, "lineitem").groupBy("l_orderkey").agg(pairs("l_partkey").alias("n"))


@put("udtf_expand_paths", G + " SELECT w.vlabel || '-' || m.vlabel || '-' || u.vlabel AS path, count(*) n FROM x p JOIN x q ON q.a = p.a AND p.b < q.b JOIN v m ON m.vid = p.a JOIN v w ON w.vid = p.b JOIN v u ON u.vid = q.b GROUP BY 1")
def udtf_expand_paths(s, d):
    register(s)
    g = graph(s, d)
    one = g.links().join(g.vertices.toDF("b", "l"), "b").groupBy("a").agg(F.array_sort(F.collect_list(F.struct("b", "l"))).alias("n")).join(g.vertices.toDF("a", "mid"), "a")
    one.select("mid", F.transform("n", lambda x: x["l"]).alias("labels")).createOrReplaceTempView("_stars")
    return s.sql("SELECT p.path, count(*) n FROM _stars, LATERAL expand_paths(mid, labels) p GROUP BY 1")


# ---- streams, as the batch twins of the same expressions
tab("stream_tumbling", "events", streaming.tumbling, "SELECT user_id, CAST(epoch(date_trunc('hour', ts)) AS BIGINT) start_s, count(*) n FROM events GROUP BY 1, 2")
tab("stream_sliding", "events", streaming.sliding, "SELECT user_id, CAST((CAST(floor(epoch(ts)) AS BIGINT) // 900 - k) * 900 AS BIGINT) start_s, count(*) n FROM events, range(4) t(k) GROUP BY 1, 2")
tab("stream_session", "events", streaming.sessions, "SELECT user_id, min(us) start_us, count(*) n FROM (SELECT user_id, us, sum(new) OVER (PARTITION BY user_id ORDER BY us ROWS UNBOUNDED PRECEDING) g FROM (SELECT user_id, epoch_us(ts) us, CASE WHEN epoch_us(ts) - lag(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY ts) < 1800000000 THEN 0 ELSE 1 END AS new FROM events)) GROUP BY user_id, g")
put("stream_edges_batch_twin", "SELECT DISTINCT a.user_id src, b.user_id dst FROM events a JOIN events b ON a.user_id < b.user_id AND b.ts BETWEEN a.ts - INTERVAL 60 SECOND AND a.ts + INTERVAL 60 SECOND")(lambda s, d: streaming.edge_stream(src.read(s, d, "events"), 60, None).select("src", "dst").distinct())


put("stream_live_tumbling", "SELECT user_id, CAST(epoch(date_trunc('hour', ts)) AS BIGINT) start_s, count(*) n FROM events GROUP BY 1, 2")(lambda s, d: streaming.drain(streaming.tumbling(streaming.read_events(s, d)), "complete"))
put("stream_live_dedup", "SELECT DISTINCT event_id, user_id FROM events")(lambda s, d: streaming.drain(streaming.deduplicated(streaming.read_events(s, d)).select("event_id", "user_id")))
put(
    "stream_live_bursts",
    "SELECT user_id, count(*) n_bursts, max(len) longest FROM (SELECT user_id, g, count(*) len FROM (SELECT user_id, sum(new) OVER (PARTITION BY user_id ORDER BY us ROWS UNBOUNDED PRECEDING) g"
    " FROM (SELECT user_id, epoch_us(ts) us, CASE WHEN epoch_us(ts) - lag(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY ts) <= 3600000000 THEN 0 ELSE 1 END new FROM events)) GROUP BY 1, 2) GROUP BY 1",
)(lambda s, d: streaming.drain(streaming.bursts(streaming.read_events(s, d), 3600), "update"))


@put("stream_standing_match", G + " " + sql.matches(__import__("sgmatch.plans.query", fromlist=["TYPED"]).TYPED["triangle"]))
def stream_standing_match(s, d) -> DataFrame:
    """Matches that three batches of edges add one after the other: together all matches, each once."""
    from sgmatch.plans.query import TYPED

    g, q = graph(s, d), TYPED["triangle"]
    folder = f"{shared_folder(s)}/standing-{uuid.uuid4().hex}"
    pattern = streaming.StandingPattern(g.vertices, q, folder)
    for i in range(3):
        pattern(cut(g.edges.where(f"(src + dst) % 3 = {i}").select("src", "dst")), i)
    return s.read.parquet(f"{folder}/matches").select(*(f"m{i}" for i in range(q.n)))
