"""Mixing sources to target weights by entropy balancing.

Every document d of size s_d gets a rate r_d, the one nearest to its base rate in (size-weighted) Kullback-Leibler
distance for which the sizes taken from each source meet that source's target, no rate exceeds ``most``, and the
taken-size-weighted means of further columns come near theirs. The dual is convex: r_d = min(most, exp(l_source + m . z_d)).
The mix holds the mean log length at that of the corpus, so that weighing the sources up or down doesn't also make the
documents longer or shorter: rates tilt within a source. This goal is soft, as it may be out of reach: m is the part of
the mean that stays open over ``SOFT``.

Newton's iterations on (l, m) are distributed. Documents of one source and size share a rate, so they are counted first,
and a step is one aggregation of these counts by source. The table of sources stays distributed too, with its l; the
sources' block of the equations is diagonal and is eliminated there. The driver holds m and sums, a few numbers.

Rates become copies by rounding that carries its error: in each source, in blocks of about ``BLOCK`` documents dealt
by a hash of id and size, documents go from large to small and take one more copy when that brings the block nearer to
its due. A block's error is at most half a small document, and blocks of hot sources spread over all executors. Rows
of equal source, id and size are one row with a count, of ``SAME`` at most, so a repeated or a null id fills no block.

Defined results: null or word-less texts have size 0, take nothing and change nothing; a null source is a source of
its own, last in order; repeated rows each count; an empty table gives an empty result; extra columns stay out.
"""

from __future__ import annotations

import math
from itertools import combinations_with_replacement

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from sgmatch.llm.common import WORD, cut, partitions

WEIGHTS, MOST, BLOCK, SAME, SOFT = (5.0, 2.0, 1.0), 3.0, 4000, 100_000, 1.0
#: Tables of sources up to so many rows are broadcast.
FEW_SOURCES = 100_000
#: Digits of l and m that are kept, so that reruns agree whatever the order of sums.
DIGITS = 10


def ranked(sources: DataFrame) -> DataFrame:
    """Adds ``rank``, from 0, by code point of ``source``, null last. Sorted by range; the driver gets a count per partition."""
    spark = sources.sparkSession
    placed = cut(sources.orderBy(F.asc_nulls_last("source")).withColumn("_at", F.monotonically_increasing_id()))
    part = F.shiftright("_at", 33)
    counts, offsets, total = {r["p"]: r["n"] for r in placed.groupBy(part.alias("p")).agg(F.count("*").alias("n")).collect()}, [], 0
    for p in sorted(counts):
        offsets.append((p, total))
        total += counts[p]
    starts = F.broadcast(spark.createDataFrame(offsets, "_p long, _start long"))
    return placed.join(starts, part == F.col("_p")).withColumn("rank", F.col("_start") + F.col("_at").bitwiseAND(F.lit((1 << 33) - 1))).drop("_at", "_p", "_start")


def with_targets(sources: DataFrame, total: float, most: float = MOST) -> DataFrame:
    """Adds ``target`` to (size, weight): in proportion to the weights, none above ``most`` times its size; the excess is
    shared again by weight until none is above. That is one water level: each step raises it by what the sources that
    it passes leave over, until it passes no more."""
    limit, level = F.col("size") * F.lit(most), None
    while True:
        full = F.lit(False) if level is None else limit <= F.col("weight") * level
        row = sources.agg(F.sum(F.when(full, limit).otherwise(0.0)).alias("full"), F.sum(F.when(full, 0.0).otherwise(F.col("weight"))).alias("open")).first()
        if not row["open"]:
            return sources.withColumn("target", limit)
        higher = (total - row["full"]) / row["open"]
        if level is not None and higher <= level:
            return sources.withColumn("target", F.least(limit, F.col("weight") * level))
        level = higher


def tilt(moments: dict[str, float], m: list[float]) -> Column:
    """The exponent of the moments: m . (z - goal)."""
    return sum((F.lit(float(x)) * (F.col(k) - F.lit(float(goal))) for (k, goal), x in zip(moments.items(), m)), F.lit(0.0))


def balance(cells: DataFrame, sources: DataFrame, moments: dict[str, float] | None = None, most: float = math.inf, soft: float = 0.0, rounds: int = 100, tolerance: float = 1e-9) -> tuple[DataFrame, list[float]]:
    """Newton's method on the dual. ``cells``: (source, mass, one column per moment); ``sources``: (source, size, target).
    ``moments``: the goal of each taken-mass-weighted mean.

    Returns ``sources`` with ``l`` (null where target or size is 0, infinite where the target is all that ``most`` gives),
    and m. Each l stays between bounds that its gaps move, so steps can't run away. Not converging is an error.
    """
    moments = moments or {}
    k, m, last = len(moments), [0.0] * len(moments), math.inf
    first = F.when(F.col("target") <= 0, F.lit(None)).when(F.col("target") >= F.col("size") * most * (1 - 1e-12), F.lit(math.inf)).otherwise(F.log(F.try_divide("target", "size")))
    now = cut(sources.withColumns({"l": first.cast("double"), "_lo": F.lit(-60.0), "_hi": F.lit(60.0)}))
    total = now.agg(F.sum("target").alias("t")).first()["t"] or 0.0
    z = [F.col(name) - F.lit(float(goal)) for name, goal in moments.items()]
    pairs = list(combinations_with_replacement(range(k), 2))
    for _ in range(rounds):
        table = now.where("l is not null").select(F.col("source").alias("_of"), "l")
        one = F.exp(F.col("l") + tilt(moments, m))
        rate, slope = F.least(one, F.lit(most)), F.when(one < most, one).otherwise(0.0)
        met = cells.join(table.hint("merge"), F.col("source").eqNullSafe(F.col("_of")))  # a broadcast each round would pile up
        w, v = F.col("mass") * rate, F.col("mass") * slope
        sums = [F.sum(w).alias("_a"), F.sum(v).alias("_d")]
        sums += [F.sum(w * x).alias(f"_g{i}") for i, x in enumerate(z)] + [F.sum(v * x).alias(f"_b{i}") for i, x in enumerate(z)] + [F.sum(v * z[i] * z[j]).alias(f"_c{i}_{j}") for i, j in pairs]
        per = met.groupBy(F.col("_of")).agg(*sums)
        gap, d = F.when(F.col("l") < math.inf, F.col("target") - F.col("_a")).otherwise(0.0), F.greatest("_d", F.col("_a") * 1e-3)
        now = cut(now.join(per.hint("merge"), F.col("source").eqNullSafe(F.col("_of")), "left").drop("_of").withColumns({"_gap": gap, "_d": d}))
        live = F.col("l").isNotNull() & (F.col("l") < math.inf)
        out = now.agg(
            F.max(F.abs("_gap")).alias("worst"), *(F.sum(f"_g{i}").alias(f"g{i}") for i in range(k)), *(F.sum(F.when(live, F.col(f"_b{i}") * F.col("_gap") / F.col("_d"))).alias(f"r{i}") for i in range(k)),
            *(F.sum(F.when(live, F.col(f"_c{i}_{j}") - F.col(f"_b{i}") * F.col(f"_b{j}") / F.col("_d"))).alias(f"s{i}_{j}") for i, j in pairs),
        ).first()
        pull = np.array([-(out[f"g{i}"] or 0.0) - soft * total * m[i] for i in range(k)])
        worst = max([out["worst"] or 0.0, *np.abs(pull)])
        if worst <= tolerance * max(1.0, total):
            return now.select(*sources.columns, F.round("l", DIGITS).alias("l")), [round(float(x), DIGITS) for x in m]
        step = np.zeros(k)
        if k:
            schur = np.zeros((k, k))
            for i, j in pairs:
                schur[i, j] = schur[j, i] = out[f"s{i}_{j}"] or 0.0
            schur += (soft * total + 1e-12) * np.eye(k)
            step = np.linalg.solve(schur, pull - np.array([out[f"r{i}"] or 0.0 for i in range(k)]))
            step *= min(1.0, 1.0 / max(np.abs(step).max(), 1e-12))
        m = [x + float(y) for x, y in zip(m, step)]
        moved = sum((F.coalesce(F.col(f"_b{i}"), F.lit(0.0)) * float(step[i]) for i in range(k)), F.lit(0.0))
        # the bounds hold for the m that they were found with, so they widen again by what m can shift
        slack = float(np.abs(step).sum()) * 40 + 1e-12
        lo, hi = F.when(F.col("_gap") > 0, F.col("l")).otherwise(F.col("_lo")) - slack, F.when(F.col("_gap") < 0, F.col("l")).otherwise(F.col("_hi")) + slack
        newton = F.col("l") + F.greatest(F.lit(-2.0), F.least(F.lit(2.0), (F.col("_gap") - moved) / F.col("_d")))
        inside = F.when((newton > lo) & (newton < hi), newton).otherwise((F.greatest(lo, F.col("l") - 2) + F.least(hi, F.col("l") + 2)) / 2)
        now = now.withColumns({"_lo": lo, "_hi": hi, "l": F.when(live, inside).otherwise(F.col("l"))}).select(*sources.columns, "l", "_lo", "_hi")
        last = worst
    raise RuntimeError(f"entropy balancing did not converge: the largest gap is {last}")


def _rounded(block: pd.DataFrame) -> pd.DataFrame:
    """Of each row's ``same`` documents, ``low`` copies of each and ``more`` that get one more; from large to small,
    carrying the error."""
    block = block.sort_values(["size", "doc_id", "piece"], ascending=[False, True, True], kind="stable", na_position="last")
    due, low, more = 0.0, [], []
    for size, rate, same in zip(block["size"].tolist(), block["rate"].tolist(), block["same"].tolist()):
        whole = math.floor(rate + 1e-9)
        extra = max(0.0, rate - whole) * size
        up = min(same, max(0, math.floor((due + same * extra) / size + 0.5))) if extra > 0 else 0
        low.append(whole)
        more.append(up)
        due += same * extra - up * size
    return block.assign(low=np.array(low, "int64"), more=np.array(more, "int64"))


def mix(docs: DataFrame, weights: tuple[float, ...] = WEIGHTS, most: float = MOST) -> DataFrame:
    """doc_id, source, size, source_size, target, rate, copies, taken of every row of ``docs``."""
    spark = docs.sparkSession
    size = F.coalesce(F.regexp_count(F.col("text").cast("string"), F.lit(WORD)), F.lit(0)).cast("long")
    sized = cut(docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("source").cast("string").alias("source"), size.alias("size")))
    cells = cut(sized.groupBy("source", "size").agg(F.count("*").alias("n")))
    sources = ranked(cells.groupBy("source").agg(F.sum(F.col("size") * F.col("n")).alias("size"), F.sum("n").alias("n")))
    sources = cut(sources.withColumn("weight", F.get(F.array(*(F.lit(float(w)) for w in weights)), F.pmod("rank", F.lit(len(weights))).cast("int"))))
    total = float(sources.agg(F.sum("size").alias("s")).first()["s"] or 0)
    mass, length = F.col("size") * F.col("n"), F.log1p("size")
    goal = cells.agg(F.try_divide(F.sum(mass * length), F.sum(mass)).alias("z")).first()["z"]
    moments = {"length": round(goal or 0.0, DIGITS)}
    some = cells.where("size > 0").select("source", mass.cast("double").alias("mass"), length.alias("length"))
    lam, m = balance(some, with_targets(sources, total, most), moments, most, SOFT)
    table = lam.select(F.col("source").alias("of"), F.col("size").alias("source_size"), "target", "l", F.greatest(F.lit(1), F.round(F.col("n") / BLOCK)).cast("long").alias("blocks"))
    few = table.count() <= FEW_SOURCES
    same = sized.groupBy("source", "doc_id", "size").agg(F.count("*").alias("same"))
    pieces = same.select("source", "doc_id", "size", "same", F.explode(F.expr(f"sequence(0, (same - 1) div {SAME})")).alias("piece")).withColumn("same", F.least(F.lit(SAME), F.col("same") - F.col("piece") * SAME))
    rated = pieces.join(F.broadcast(table) if few else table, F.col("source").eqNullSafe(F.col("of"))).drop("of").withColumn("length", F.log1p("size"))
    rate = F.when((F.col("size") == 0) | F.col("l").isNull(), 0.0).otherwise(F.least(F.lit(most), F.exp(F.col("l") + tilt(moments, m))))
    dealt = rated.withColumn("rate", rate).withColumn("block", F.pmod(F.xxhash64("doc_id", "size", "piece"), F.col("blocks"))).drop("l", "blocks", "length")
    keys, names = ["source", "block"], ["doc_id", "source", "size", "source_size", "target", "rate", "same", "low", "more"]
    out = dealt.repartition(partitions(spark), *keys).groupBy(*keys).applyInPandas(
        lambda g: _rounded(g)[names], "doc_id long, source string, size long, source_size long, target double, rate double, same long, low long, more long"
    )
    each = out.withColumn("i", F.explode(F.sequence(F.lit(1).cast("long"), F.col("same"))))
    each = each.withColumn("copies", F.col("low") + F.when(F.col("i") <= F.col("more"), 1).otherwise(0)).drop("same", "low", "more", "i")
    return each.withColumn("taken", F.col("copies") * F.col("size"))


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Every document as many times as the mix takes it; a document taken no time goes. Rows that share an id are taken
    as often as the one that is taken most.

    Texts without words have no size to balance: they are kept once, as nothing speaks against them.
    """
    plan = mix(docs).groupBy("doc_id").agg(F.max(F.when(F.col("size") == 0, 1).otherwise(F.col("copies"))).cast("int").alias("copies")).where("copies > 0")
    mine = docs.withColumn("_id", F.col("doc_id").cast("long"))
    taken = mine.join(plan.withColumnRenamed("doc_id", "_plan"), F.col("_id").eqNullSafe(F.col("_plan")))
    return taken.withColumn("_copy", F.explode(F.sequence(F.lit(1), F.col("copies")))).select(*docs.columns)


def op3_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mix(spark.read.parquet(f"{sf_dir}/documents.parquet")).select("doc_id", "size", "source_size", "target", "taken", "copies", "rate")
