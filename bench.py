"""Times the headline queries at $BENCH_SF_DIR, and the published configurations, on local[$BENCH_CPUS]; prints one JSON line.

``queries`` holds seconds. ``measures`` holds index rows, precision and recall, and under ``published`` pairs of
[seconds here, seconds published] for graphs of the published numbers of vertices and edges.
"""

from __future__ import annotations

import json
import os
import time

from pyspark.sql import SparkSession

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")


def main() -> None:
    spark = (
        SparkSession.builder.master(f"local[{CPUS}]").config("spark.sql.shuffle.partitions", CPUS).config("spark.driver.memory", "12g").config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("OFF")
    from sgmatch.operators import baselines, index as ix, match as mt, measures
    from sgmatch.plans.query import TYPED
    from sgmatch.plans.sampler import sample_query
    from sgmatch.session import cut
    from sgmatch.sources import tables as src

    seconds: dict[str, float] = {}
    extra: dict = {}

    def clock(name: str, f):
        start = time.perf_counter()
        out = f()
        seconds[name] = round(time.perf_counter() - start, 3)
        return out

    g = clock("graph_part_coorder", lambda: src.part_coorder(spark, SF_DIR))
    index = clock("pair_index_build", lambda: cut(ix.build_index(g, 2, 2)))
    units = clock("unit_index_build", lambda: cut(baselines.build_units(g)))
    paths = clock("path_index_build_4_edges", lambda: cut(baselines.build_path_index(g, 4)))
    extra |= {"pair_index_rows": index.count(), "path_index_rows": paths.count(), "unit_index_rows": units.count()}
    for name in ("triangle", "paw", "diamond", "bowtie"):
        q = TYPED[name]
        found = clock(f"pair_index_{name}", lambda q=q: cut(mt.match_indexed(g, q, index)))
        rough = clock(f"unit_{name}", lambda q=q: cut(baselines.match_units(g, q, units)))
        exact = clock(f"paths_{name}", lambda q=q: cut(baselines.match_paths(g, q, paths, 4)))
        truth = cut(mt.match_raw(g, q))
        for method, rows in (("pair_index", found), ("unit", rough), ("paths", exact)):
            r = measures.accuracy(rows, truth).first()
            extra |= {f"{method}_{name}_precision": r["precision"], f"{method}_{name}_recall": r["recall"]}

    late = g.edges.where("(src + dst) % 401 = 0").select("src", "dst")
    before = type(g).build(g.vertices, g.edges.join(late, ["src", "dst"], "left_anti"))
    old = cut(ix.build_index(before, 2, 2))
    clock("pair_index_insert_edges", lambda: cut(ix.apply_edges(before, old, late, 2, 2)[1]))
    extra["inserted_edges"] = late.count()

    # ---- graphs of the published sizes
    big = src.synth_graph(spark, 10_000, 8, 250)
    clock("synthetic_10000_pair_index_build", lambda: cut(ix.build_index(big, 2, 2)))
    protein = src.synth_graph(spark, 6_410, 2 * 53_844 / 6_410, 632)
    few = sample_query(protein, 10)
    clock("protein_size_pair_index_build", lambda: cut(ix.build_index(protein, 2, 2, labels=sorted(set(few.labels)))))
    social = src.synth_graph(spark, 297, 28, 100_000)
    six = sample_query(social, 6)
    social_index = clock("social_size_pair_index_build", lambda: cut(ix.build_index(social, 2, 2, labels=sorted(set(six.labels)))))
    clock("social_size_pair_index_query", lambda: cut(mt.match_indexed(social, six, social_index)))
    extra["published"] = {
        "pair index build, synthetic, 10,000 vertices": [seconds["synthetic_10000_pair_index_build"], 7828],
        "pair index build, 6,410 vertices and 53,844 edges (here for the labels of a query of 10 vertices)": [seconds["protein_size_pair_index_build"], 2100],
        "pair index build, 297 vertices and 4,158 edges (here for the labels of a query of 6 vertices)": [seconds["social_size_pair_index_build"], 0.3],
        "pair index query, 297 vertices": [seconds["social_size_pair_index_query"], 0.01],
    }
    print(json.dumps({"metric": "headline queries", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "sf": SF_DIR, "measures": extra}))


if __name__ == "__main__":
    main()
