"""Graph projections of the relational tables, and edge-list files."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from sgmatch.operators.graph import LabeledGraph
from sgmatch.session import stored

#: Label schemes of parts.
LABELS = {
    "type": "p_type",
    "brand": "p_brand",
    "brand_type": "concat_ws('|', p_brand, p_type)",
    "brand_size10": "concat_ws('|', p_brand, cast(p_size % 10 as string))",
    "brand_type_size4": "concat_ws('|', p_brand, p_type, cast(p_size % 4 as string))",
    "brand_type_size": "concat_ws('|', p_brand, p_type, cast(p_size as string))",
    "unique_id": "cast(p_partkey as string)",
}


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def coorder_edges(spark: SparkSession, sf_dir: str, min_qty: float = 25, flag: str | None = "R", max_part: int | None = None, every: int = 1) -> DataFrame:
    """(src, dst) of ``part_coorder``, once for each order that holds both."""
    lines = read(spark, sf_dir, "lineitem").where(F.col("l_quantity") >= min_qty)
    if flag:
        lines = lines.where(F.col("l_returnflag") == flag)
    if max_part:
        lines = lines.where(F.col("l_partkey") < max_part)
    if every > 1:
        lines = lines.where(F.col("l_partkey") % every == 0)
    lines = lines.select("l_orderkey", "l_partkey").distinct()
    other = lines.withColumnRenamed("l_partkey", "dst")
    return lines.join(other, "l_orderkey").where("l_partkey < dst").select(F.col("l_partkey").alias("src"), "dst")


def part_coorder(spark: SparkSession, sf_dir: str, min_qty: float = 25, flag: str | None = "R", label: str = "type", max_part: int | None = None, every: int = 1, edges: DataFrame | None = None) -> LabeledGraph:
    """Parts that one order holds together. Orders have few lines, so the self-join is linear in the lines. ``every``:
    only parts whose key it divides, which thins the graph alike at every scale. ``edges``: its edges, where they are
    there already."""
    edges = coorder_edges(spark, sf_dir, min_qty, flag, max_part, every) if edges is None else edges
    vertices = read(spark, sf_dir, "part").select(F.col("p_partkey").alias("vid"), F.expr(LABELS[label]).alias("vlabel"))
    return LabeledGraph.build(vertices, edges, connected_only=True)


def user_cooccur(spark: SparkSession, sf_dir: str, seconds: int = 60) -> LabeledGraph:
    """Users with events at most ``seconds`` apart; every label is unique. Events meet by time cell, not by theta join."""
    ev = read(spark, sf_dir, "events").select(F.col("user_id").alias("u"), F.unix_seconds(F.col("ts").cast("timestamp")).alias("s"), F.unix_micros(F.col("ts").cast("timestamp")).alias("us"))
    cell = F.floor(F.col("s") / seconds)
    left = ev.withColumn("cell", cell)
    right = ev.withColumn("cell", F.explode(F.array(cell - 1, cell, cell + 1))).toDF("w", "s2", "us2", "cell")
    edges = left.join(right, "cell").where((F.abs(F.col("us") - F.col("us2")) <= seconds * 1_000_000) & (F.col("u") < F.col("w"))).select(F.col("u").alias("src"), F.col("w").alias("dst"))
    vertices = read(spark, sf_dir, "events").select(F.col("user_id").alias("vid"), F.col("user_id").cast("string").alias("vlabel")).distinct()
    return LabeledGraph.build(vertices, edges, connected_only=True)


CUSTOMER, SUPPLIER = 10**9, 2 * 10**9


def trade_triples(spark: SparkSession, sf_dir: str, month: str = "1997-01") -> LabeledGraph:
    """Customers, parts and suppliers of the lines shipped in one month."""
    start = F.to_date(F.lit(f"{month}-01"))
    lines = read(spark, sf_dir, "lineitem").where((F.col("l_shipdate") >= start) & (F.col("l_shipdate") < F.add_months(start, 1)))
    orders = read(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    t = lines.join(orders, lines["l_orderkey"] == orders["o_orderkey"]).select((F.col("o_custkey") + CUSTOMER).alias("c"), F.col("l_partkey").alias("p"), (F.col("l_suppkey") + SUPPLIER).alias("s"))
    edges = t.select(F.col("p").alias("src"), F.col("c").alias("dst")).union(t.select("p", "s")).union(t.select("c", "s"))
    v = read(spark, sf_dir, "part").select(F.col("p_partkey").alias("vid"), F.concat(F.lit("part|"), "p_type").alias("vlabel"))
    v = v.union(read(spark, sf_dir, "customer").select(F.col("c_custkey") + CUSTOMER, F.concat(F.lit("customer|"), "c_mktsegment")))
    v = v.union(read(spark, sf_dir, "supplier").select(F.col("s_suppkey") + SUPPLIER, F.concat(F.lit("supplier|"), F.col("s_nationkey").cast("string"))))
    return LabeledGraph.build(v, edges, connected_only=True)


def geo_tree(spark: SparkSession, sf_dir: str) -> LabeledGraph:
    """Regions, nations and customers by their keys: a forest, so all cycle counts are 0."""
    n, c = read(spark, sf_dir, "nation"), read(spark, sf_dir, "customer")
    edges = n.select((F.col("n_regionkey") + 10**6).cast("long").alias("src"), (F.col("n_nationkey") + 2 * 10**6).cast("long").alias("dst"))
    edges = edges.union(c.select((F.col("c_nationkey") + 2 * 10**6).cast("long"), (F.col("c_custkey") + 10**7).cast("long")))
    v = read(spark, sf_dir, "region").select((F.col("r_regionkey") + 10**6).cast("long").alias("vid"), F.lit("region").alias("vlabel"))
    v = v.union(n.select((F.col("n_nationkey") + 2 * 10**6).cast("long"), F.lit("nation"))).union(c.select((F.col("c_custkey") + 10**7).cast("long"), F.col("c_mktsegment")))
    return LabeledGraph.build(v, edges, connected_only=True)


#: Ids of line classes: from here on, by 60 bits of the MD5.
LINE_CLASS = 1 << 60


def shared_lines(spark: SparkSession, sf_dir: str, min_chars: int = 20) -> LabeledGraph:
    """Bipartite: documents and the classes of trimmed lines they share. Lines held by the same documents, two at least,
    are one class, named by the least MD5 of its lines. Two documents share a line if and only if they are two hops
    apart, so no link is lost and a line of many documents costs as many edges as it has documents."""
    lines = read(spark, sf_dir, "documents").select("doc_id", F.explode(F.split("text", "\n")).alias("line")).select("doc_id", F.trim("line").alias("line")).where(F.length("line") >= min_chars).select("doc_id", F.md5("line").alias("line")).distinct()
    holders = [F.count("*").alias("n"), F.min("doc_id").alias("first"), *(F.bit_xor(F.xxhash64("doc_id", F.lit(x))).alias(x) for x in ("h1", "h2"))]  # a fingerprint of the set
    classes = lines.groupBy("line").agg(*holders).where("n > 1").groupBy("n", "first", "h1", "h2").agg(F.min("line").alias("line")).select("line")
    dst = F.conv(F.substring("line", 1, 15), 16, 10).cast("long") + F.lit(LINE_CLASS)
    edges = lines.join(classes, "line").select(F.col("doc_id").alias("src"), dst.alias("dst"))
    v = read(spark, sf_dir, "documents").select(F.col("doc_id").alias("vid"), F.col("lang").alias("vlabel")).union(classes.select(dst, F.lit("line")))
    return LabeledGraph.build(v, edges, connected_only=True)


def page_links(spark: SparkSession, sf_dir: str) -> LabeledGraph:
    """Bipartite: pages and the paths they refer to."""
    pages = read(spark, sf_dir, "pages")
    links = pages.select("page_id", F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'))).alias("href")).distinct()
    target = lambda c: F.pmod(F.xxhash64(c), F.lit(2**40)) + F.lit(2**41)
    edges = links.select(F.col("page_id").alias("src"), target("href").alias("dst"))
    v = pages.select(F.col("page_id").alias("vid"), F.regexp_extract("url", "^[a-z]+://([^/]*)", 1).alias("vlabel")).union(links.select(target("href"), "href").distinct())
    return LabeledGraph.build(v, edges, connected_only=True)


#: Vectors of a block, at most about; places after the point by which cosines are compared.
BLOCK_VECTORS, PLACES = 8192, 9


def _nearest(n: int):
    def run(rows):
        import numpy as np
        import pandas as pd

        asks, rows = rows[rows["ask"]], rows[~rows["ask"]].sort_values("id")
        if asks.empty or rows.empty:
            return pd.DataFrame({"a": np.zeros(0, np.int64), "b": np.zeros(0, np.int64), "s": np.zeros(0)})

        def unit(part):
            x = np.stack(part["e"].to_numpy()).astype(np.float64)
            size = np.linalg.norm(x, axis=1, keepdims=True)
            return x / np.where(size == 0, 1, size)

        ids, those, out = rows["id"].to_numpy(), unit(rows).T, []
        own, these = asks["id"].to_numpy(), unit(asks)
        for at in range(0, len(own), 512):
            mine = own[at : at + 512]
            s = np.round(these[at : at + 512] @ those, PLACES)
            s[mine[:, None] == ids[None, :]] = -np.inf
            row = np.arange(len(mine))
            for _ in range(min(n, len(ids))):
                best = s.argmax(axis=1)  # the first, so the least id of equal ones
                out.append(pd.DataFrame({"a": mine, "b": ids[best], "s": s[row, best]})[s[row, best] > -np.inf])
                s[row, best] = -np.inf
        return pd.concat(out)

    return run


def vector_knn(spark: SparkSession, sf_dir: str, n: int = 4, blocks: int = 8) -> LabeledGraph:
    """Each vector's ``n`` most similar ones by cosine among all vectors, exactly; of equal ones those of least id. Blocks
    of vectors that ask meet blocks of vectors that answer, and the best ``n`` of each meeting are merged. ``blocks`` is
    the least number of blocks; more vectors make more."""
    table = read(spark, sf_dir, "embeddings")
    v = table.where("embedding is not null").select(F.col("vec_id").cast("long").alias("id"), F.col("embedding").alias("e"))
    k = max(blocks, -(-v.count() // BLOCK_VECTORS))
    block = F.pmod(F.xxhash64("id"), F.lit(k)).cast("int")
    every = F.explode(F.sequence(F.lit(0), F.lit(k - 1)))
    met = v.select(block.alias("i"), every.alias("j"), F.lit(True).alias("ask"), "id", "e").union(v.select(every.alias("i"), block.alias("j"), F.lit(False), "id", "e"))
    best = met.groupBy("i", "j").applyInPandas(_nearest(n), "a long, b long, s double")
    top = best.withColumn("r", F.row_number().over(Window.partitionBy("a").orderBy(F.desc("s"), "b"))).where(F.col("r") <= n)
    return LabeledGraph.build(table.select(F.col("vec_id").alias("vid"), F.col("label").cast("string").alias("vlabel")), top.select(F.col("a").alias("src"), F.col("b").alias("dst")))


def order_graphs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(gid, src, dst): the parts of each order as one small complete graph; orders have few lines."""
    lines = read(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("gid"), F.col("l_partkey").alias("src")).distinct()
    return lines.join(lines.withColumnRenamed("src", "dst"), "gid").where("src < dst")


def conversation_graphs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(gid, src, dst, src_role, dst_role): turns of each conversation as a path."""
    w = Window.partitionBy("conv_id").orderBy("turn")
    c = read(spark, sf_dir, "conversations").select(F.col("conv_id").alias("gid"), F.col("turn").alias("src"), F.lead("turn").over(w).alias("dst"), F.col("role").alias("src_role"), F.lead("role").over(w).alias("dst_role"))
    return c.where("dst is not null")


def synth_graph(spark: SparkSession, n: int, degree: float, labels: int, seed: int = 1, plant: list[tuple[int, int]] | None = None, plant_labels: list[str] | None = None, copies: int = 0) -> LabeledGraph:
    """Connected random graph: a path for connectivity plus hashed edges; labels by hash. ``plant``: edges of a pattern
    copied ``copies`` times onto fresh vertices and attached to the bulk."""
    mix = lambda *c: F.pmod(F.xxhash64(*c, F.lit(seed)), F.lit(n))
    extra = max(0, int(n * degree / 2) - (n - 1))
    edges = spark.range(n - 1).select(F.col("id").alias("src"), (F.col("id") + 1).alias("dst"))
    more = spark.range(int(extra * 1.02) + 1).select(mix("id", F.lit("a")).alias("src"), mix("id", F.lit("b")).alias("dst"))
    v = spark.range(n).select(F.col("id").alias("vid"), F.concat(F.lit("L"), F.pmod(F.xxhash64("id", F.lit(seed), F.lit("l")), F.lit(labels)).cast("string")).alias("vlabel"))
    edges = edges.union(more)
    if plant and copies:
        size = 1 + max(max(e) for e in plant)
        base = lambda i: F.lit(n) + F.col("id") * size + i
        each = lambda rows: spark.range(copies).select("id", F.inline(F.array(*(F.struct(*map(F.lit, r)) for r in rows))).alias("x", "y"))
        edges = edges.union(each(plant).select(base(F.col("x")), base(F.col("y")))).union(spark.range(copies).select(mix("id", F.lit("c")), base(0)))
        if plant_labels:
            v = v.union(each(enumerate(plant_labels)).select(base(F.col("x")), "y"))
    return LabeledGraph.build(v, edges)


def part_random(spark: SparkSession, sf_dir: str, degree: int, labels: int, seed: int = 1) -> LabeledGraph:
    """Connected random graph over all parts, made like ``synth_graph``: a path through the parts by key, and edges between
    parts drawn by MD5, which SQL has too; labels likewise."""
    keys = stored(read(spark, sf_dir, "part").select(F.col("p_partkey").cast("long").alias("vid")).distinct().repartitionByRange("vid").select("vid", F.spark_partition_id().alias("piece")))
    before, starts = 0, []  # the parts of each range are numbered on from those before it
    for r in keys.groupBy("piece").agg(F.count("*").alias("n")).orderBy("piece").collect():
        starts.append((r["piece"], before))
        before += r["n"]
    n = before
    offset = F.broadcast(spark.createDataFrame(starts, "piece int, start long"))
    rank = F.row_number().over(Window.partitionBy("piece").orderBy("vid"))
    part = stored(keys.join(offset, "piece").select("vid", (F.col("start") + rank - 1).alias("r")))
    drawn = lambda c, what, most: F.conv(F.substring(F.md5(F.concat_ws("|", F.col(c).cast("string"), F.lit(what), F.lit(str(seed)))), 1, 15), 16, 10).cast("long") % most
    extra = max(0, n * degree // 2 - (n - 1)) * 102 // 100 + 1
    more = part.select(F.explode(F.sequence("r", F.lit(extra - 1 + n), F.lit(n))).alias("i")).where(F.col("i") < extra)
    ends = part.select(F.col("r").alias("x"), (F.col("r") + 1).alias("y")).union(more.select(drawn("i", "a", max(1, n)), drawn("i", "b", max(1, n))))
    edges = ends.join(part.toDF("src", "x"), "x").join(part.toDF("dst", "y"), "y").select("src", "dst")
    return LabeledGraph.build(part.select("vid", F.concat(F.lit("L"), drawn("vid", "l", labels).cast("string")).alias("vlabel")), edges)


def write_edge_list(edges: DataFrame, path: str) -> None:
    edges.select("src", "dst").write.mode("overwrite").csv(path, sep=" ")


def read_edge_list(spark: SparkSession, path: str) -> DataFrame:
    """Lines ``src dst [label]``, with a fixed schema."""
    return spark.read.csv(path, sep=" ", schema="src long, dst long, elabel string")
