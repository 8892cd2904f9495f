"""Near-duplicate documents: many universal hash minima, banding, verification on full sets, components.

Plan, for ``n`` documents:

1. one pass over the texts gives each document its number of distinct word shingles, a 128-bit key of the
   set, and one key for each of ``bands`` bands of ``rows`` minima. Texts never travel;
2. equal sets are one class, which gets a number; a partially aggregated minimum finds its smallest id;
3. classes that share a band key with another one are candidates. Only these have their full
   sets made, once;
4. in each bucket one pivot is compared with the other members, never all pairs; what other pairs can share follows
   from their overlaps with the pivot (see ``links``), and pairs that could be links between components are compared
   until none is left, so no link that joins components is lost and no bucket is capped;
5. components of the links by alternating stars, carried to all documents by class.

With 5 rows and 40 bands a pair at the threshold 0.8 is missed with probability 1.3e-7.

Defined results: null or empty texts, and texts without words, have an empty set, are linked with nothing
and kept; rows with a null id are kept and never linked; rows of one id, with equal or different sets, share
their component, but for those with an empty set; an empty table gives an empty result. Extra columns are ignored.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from sgmatch.llm.common import Scratch, cut, tidy
from sgmatch.llm.components import components

ROWS, BANDS = 5, 40
MULTIPLY = np.uint64(0x9E3779B97F4A7C15)


class _Words(dict):
    """Hash of each word, kept while they come again."""

    def __missing__(self, word: bytes) -> int:
        if len(self) > 400_000:
            self.clear()
        h = self[word] = xxhash.xxh3_64_intdigest(word)
        return h


def _mix(h: np.ndarray) -> np.ndarray:
    h = h ^ (h >> np.uint64(31))
    h = h * np.uint64(0xBF58476D1CE4E5B9)
    return h ^ (h >> np.uint64(29))


def shingle_set(text: str | None, words: dict, k: int) -> np.ndarray:
    """Sorted distinct 64-bit hashes of the ``k``-word shingles of a text."""
    parts = (text or "").encode().lower().split()  # on bytes: A-Z only, ASCII white space only
    n = len(parts)
    if not n:
        return np.empty(0, np.uint64)
    w = np.fromiter(map(words.__getitem__, parts), np.uint64, n)
    width = min(k, n)
    h = np.full(n - width + 1, np.uint64(width))
    with np.errstate(over="ignore"):
        for j in range(width):
            h = (h * MULTIPLY) ^ (w[j : n - width + 1 + j] + np.uint64(j))
            h = _mix(h)
    return np.unique(h)


def _minima(sets: list[np.ndarray], a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """(hashes, sets) minima of a*x+b mod 2^64 over each non-empty set."""
    starts = np.cumsum([0] + [len(s) for s in sets[:-1]])
    x = np.concatenate(sets)
    out, buffer = np.empty((len(a), len(sets)), np.uint64), np.empty_like(x)
    with np.errstate(over="ignore"):
        for i in range(len(a)):
            np.multiply(x, a[i], out=buffer)
            np.add(buffer, b[i], out=buffer)
            out[i] = np.minimum.reduceat(buffer, starts)
    return out


def signatures(docs: DataFrame, k: int, rows: int = ROWS, bands: int = BANDS) -> DataFrame:
    """(doc_id, n_shingles, set_key binary, bands array<long>); key and bands are null for empty sets."""
    rng = np.random.default_rng(20_240_229)
    a = rng.integers(1, 2**63, rows * bands, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
    b = rng.integers(0, 2**63, rows * bands, dtype=np.uint64)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words = _Words()
        for whole in batches:
            for at in range(0, whole.num_rows, 128):
                part = whole.slice(at, 128)
                sets = [shingle_set(t, words, k) for t in part.column("text").to_pylist()]
                full = [i for i, s in enumerate(sets) if len(s)]
                keys: list[bytes | None] = [None] * len(sets)
                codes: list[np.ndarray | None] = [None] * len(sets)
                if full:
                    minima = _minima([sets[i] for i in full], a, b).reshape(bands, rows, len(full))
                    h = np.arange(1, bands + 1, dtype=np.uint64)[:, None] * np.ones(len(full), np.uint64)
                    with np.errstate(over="ignore"):
                        for r in range(rows):
                            h = _mix(h * MULTIPLY ^ minima[:, r])
                    for j, i in enumerate(full):
                        keys[i] = _set_key(sets[i])
                        codes[i] = h[:, j].astype(np.int64)
                yield pa.RecordBatch.from_arrays(
                    [part.column("doc_id"), pa.array([len(s) for s in sets], pa.int64()), pa.array(keys, pa.binary()), pa.array(codes, pa.list_(pa.int64()))],
                    ["doc_id", "n_shingles", "set_key", "bands"],
                )

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(run, "doc_id long, n_shingles long, set_key binary, bands array<long>")


def _set_key(items: np.ndarray) -> bytes:
    return hashlib.blake2b(items.tobytes(), digest_size=16).digest()


def full_sets(docs: DataFrame, k: int) -> DataFrame:
    """(set_key, items) of every document of ``docs`` (text) that has words."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words = _Words()
        for whole in batches:
            for at in range(0, whole.num_rows, 256):
                sets = [s for t in whole.slice(at, 256).column("text").to_pylist() if len(s := shingle_set(t, words, k))]
                yield pa.RecordBatch.from_arrays([pa.array(map(_set_key, sets), pa.binary()), pa.array([s.astype(np.int64) for s in sets], pa.list_(pa.int64()))], ["set_key", "items"])

    return docs.select("text").mapInArrow(run, "set_key binary, items array<long>")


#: A pivot's set is sent once per so many of its comparisons, so none gathers in one task.
SALT_ROWS = 500


def _verified(pairs: DataFrame, sets: DataFrame) -> DataFrame:
    """(p, x, common, total) of pairs (p, x) on full sets."""
    counted = pairs.groupBy("p").agg(F.count("*").alias("n"))
    salts = counted.withColumn("salt", F.explode(F.sequence(F.lit(0), F.expr(f"cast((n - 1) / {SALT_ROWS} as int)")))).drop("n")
    widths = counted.withColumn("salts", F.expr(f"cast((n - 1) / {SALT_ROWS} as int) + 1")).drop("n")
    dealt = pairs.join(widths, "p").select("p", "x", F.pmod(F.xxhash64("x"), F.col("salts")).cast("int").alias("salt"))
    pivots = salts.join(sets, salts["p"] == sets["id"]).select("p", "salt", F.col("items").alias("p_items"))
    both = dealt.join(sets, dealt["x"] == sets["id"]).select("p", "x", "salt", "items").join(pivots, ["p", "salt"])
    common = F.size(F.array_intersect("items", "p_items")).cast("long")
    return both.select("p", "x", common.alias("common"), (F.size("items") + F.size("p_items")).cast("long").alias("sum")).select("p", "x", "common", (F.col("sum") - F.col("common")).alias("total"))


#: Buckets of so many members have their members' own shingles counted and are led by central pivots.
LARGE = 12


def _buckets(reps: DataFrame) -> DataFrame:
    """(key, id, n) of the buckets with two members at least; of buckets with the same members only one."""
    coded = reps.select("id", F.explode("bands").alias("key"))
    h = F.xxhash64("id")
    sized = coded.groupBy("key").agg(F.count("*").alias("n"), F.bit_xor(h).alias("x"), F.sum(h.bitwiseAND(F.lit((1 << 40) - 1))).alias("s")).where("n > 1")
    keys = sized.groupBy("n", "x", "s").agg(F.min("key").alias("key")).select("key", "n")
    return coded.join(keys, "key").select("key", "id", "n")


def _common_part(act: DataFrame, sets: DataFrame) -> DataFrame:
    """(id, w, a): the set's size and how many of its shingles another member of a large bucket holds too (for members
    of large buckets; all of them for others)."""
    ids = act.where(f"n >= {LARGE}").select("id").distinct()
    own = sets.join(ids, "id", "left_semi").select("id", F.explode("items").alias("item")).groupBy("item").agg(F.count("*").alias("c"), F.min("id").alias("id")).where("c = 1")
    alone = own.groupBy("id").agg(F.count("*").alias("u"))
    return sets.select("id", F.size("items").alias("w")).join(alone, "id", "left").select("id", "w", (F.col("w") - F.coalesce("u", F.lit(0))).alias("a"))


#: Members of a bucket that one task sorts or compares with its pivots, about; larger buckets are dealt into parts.
PART_ROWS = 1000


def _open(act: DataFrame, labels: DataFrame) -> DataFrame:
    """``act`` with components and, in ``parts``, how many parts its bucket is dealt into; without the buckets that lie
    in one component."""
    now = act.join(labels, "id", "left").withColumn("component", F.coalesce("component", "id"))
    spread = now.groupBy("key").agg(F.min("component").alias("lo"), F.max("component").alias("hi"), F.count("*").alias("n")).where("lo < hi")
    return now.join(spread.select("key", F.expr(f"cast((n - 1) / {PART_ROWS} as int) + 1").alias("parts")), "key")


def _settle(act: DataFrame, labels: DataFrame, sets: DataFrame, percent: int, apart: bool, scratch: Scratch) -> DataFrame:
    """Components after all links inside the buckets of ``act`` (key, id, w, a, c) that can join two of them.

    Only pairs of different components whose bound reaches the threshold are compared. ``apart``: the two share nothing
    but parts of the bucket's pivot, so the lesser ``c`` bounds what they share; else what both have beside it is added.
    The first round takes neighbours by size, the next ones more and more pivots, small components first; a pivot
    leaves its bucket, and a bucket of one component is done, so the rounds end. A large bucket is dealt into parts by
    a hash of the id: neighbours are taken inside a part, pivots are the first of the parts' first ones, and each part
    gets a copy of them.
    """
    pivots, mine, theirs = 0, ("id", "component", "w", "a", "c"), ("p", "pm", "pw", "pa", "pc")
    shared = F.least("c", "pc") + (F.lit(0) if apart else F.greatest(F.lit(0), F.least(F.col("a") - F.col("c"), F.col("pa") - F.col("pc"))))
    able = (F.col("component") != F.col("pm")) & (100 * shared >= percent * (F.col("w") + F.col("pw") - shared))
    while True:
        now = scratch.put("open", _open(act, labels).withColumn("part", F.pmod(F.xxhash64("id"), F.col("parts")).cast("int")))
        if now.isEmpty():
            return labels
        if not pivots:
            order = Window.partitionBy("key", "part").orderBy("w", "id")
            chosen, met = None, now.select(*mine, *(F.lead(c).over(order).alias(o) for c, o in zip(mine, theirs))).where("p is not null")
        else:
            chosen = now
            for scope in (("key", "part"), ("key",)):
                order = Window.partitionBy(*scope).orderBy(F.desc("component"), F.desc("id"))
                chosen = chosen.withColumn("r", F.row_number().over(order)).where(F.col("r") <= pivots)
            chosen = chosen.select("key", "parts", *(F.col(c).alias(o) for c, o in zip(mine, theirs)))
            met = now.drop("parts").join(chosen.withColumn("part", F.explode(F.expr("sequence(0, parts - 1)"))), ["key", "part"])
        pairs = scratch.put("pairs", met.where(able).select(F.least("id", "p").alias("p"), F.greatest("id", "p").alias("x")).distinct())
        if not pairs.isEmpty():
            found = _verified(pairs, sets).where(f"100 * common >= {percent} * total")
            edges = labels.select(F.col("id").alias("a"), F.col("component").alias("b")).union(found.select(F.col("p").alias("a"), F.col("x").alias("b")))
            labels = components(edges, scratch=scratch, name="labels")
        left = now if chosen is None else now.join(chosen.select("key", F.col("p").alias("id")), ["key", "id"], "left_anti")
        act = left.drop("component", "parts", "part")
        pivots = 64 * pivots or 64


def links(docs: DataFrame, classes: DataFrame, same: DataFrame, k: int, percent: int, scratch: Scratch) -> DataFrame:
    """Components (id, component) of the classes that have links. ``classes``: (id, doc_id, set_key, bands), one row per
    different set, ``doc_id`` the smallest that holds it; ``same``: (a, b), classes that belong together anyway.

    Each bucket's pivot, the member with the fewest shingles of its own, is compared with all its members. What two
    other members share lies in the pivot or beside it. If nothing beside it is shared, the lesser of their overlaps
    with the pivot bounds their likeness, which leaves few pairs; if something is, they meet again in the bucket of
    that shingle. Both kinds are settled, so every link that joins components is found without all pairs.
    """
    least = percent / 100
    act = scratch.put("buckets", _buckets(classes.select("id", "bands")))
    asked = classes.join(act.select("id").distinct(), "id", "left_semi").select("id", F.col("doc_id").alias("of"), "set_key")
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    made = full_sets(texts.join(asked, texts["doc_id"] == asked["of"], "left_semi"), k).groupBy("set_key").agg(F.min("items").alias("items"))
    sets = scratch.put("sets", made.join(asked.select("set_key", "id"), "set_key").select("id", "items"))
    # what a member of a large bucket shares with members of small ones isn't counted, so it binds only in large ones
    act = act.join(_common_part(act, sets), "id").withColumn("a", F.when(F.col("n") >= LARGE, F.col("a")).otherwise(F.col("w")))
    narrow = act.groupBy("key").agg(F.min("w").alias("narrow"))
    act = scratch.put("act", act.join(narrow, "key").where(F.col("a") >= (least - 1e-9) * (F.col("w") + F.col("narrow") - F.col("a"))).drop("narrow", "n"))
    scratch.drop("buckets")
    chosen = act.groupBy("key").agg(F.min(F.struct((F.col("w") - F.col("a")).alias("u"), "id")).alias("c")).select("key", F.col("c.id").alias("p"))
    led = scratch.put("led", act.join(chosen, "key").where("id <> p").groupBy("p", "id").agg(F.first("w").alias("w"), F.max("a").alias("a")))
    found = scratch.put("found", _verified(led.select("p", F.col("id").alias("x")), sets))
    linked = found.where(f"100 * common >= {percent} * total").select(F.col("p").alias("a"), F.col("x").alias("b"))
    labels = components(linked.union(same.select("a", "b")), scratch=scratch, name="labels")
    led = scratch.put("led", led.join(found.select("p", F.col("x").alias("id"), F.col("common").alias("c")), ["p", "id"]).withColumnRenamed("p", "key"))
    labels = _settle(led, labels, sets, percent, True, scratch)
    # members of groups that are still open, by each shingle that they have beside the pivot
    rest = _open(led, labels).drop("component", "parts")
    beside = rest.join(sets, "id").join(sets.select(F.col("id").alias("key"), F.col("items").alias("p_items")), "key")
    beside = beside.select("id", "w", "a", "c", "key", F.explode(F.array_except("items", "p_items")).alias("item")).select(F.xxhash64("key", "item").alias("key"), "id", "w", "a", "c")
    beside = scratch.put("beside", beside)
    h = F.xxhash64("id")
    sized = beside.groupBy("key").agg(F.count("*").alias("n"), F.bit_xor(h).alias("x"), F.sum(h.bitwiseAND(F.lit((1 << 40) - 1))).alias("s")).where("n > 1")
    keys = sized.groupBy("n", "x", "s").agg(F.min("key").alias("key")).select("key")
    return _settle(beside.join(keys, "key"), labels, sets, percent, False, scratch)


def near_duplicates(docs: DataFrame, k: int = 5, percent: int = 80, rows: int = ROWS, bands: int = BANDS) -> DataFrame:
    """doc_id, n_shingles, component_id, kept for every row of ``docs``."""
    with tidy(docs.sparkSession) as scratch:
        signed = scratch.put("signed", signatures(docs, k, rows, bands))
        full = signed.where("n_shingles > 0 and doc_id is not null")
        classes = full.groupBy("set_key").agg(F.min(F.struct("doc_id", "bands")).alias("r"))
        # numbered once, as written: a class is a set, whatever ids hold it
        classes = scratch.put("classes", classes.select(F.monotonically_increasing_id().alias("id"), F.col("r.doc_id").alias("doc_id"), "set_key", F.col("r.bands").alias("bands")))
        # an id that repeats with other sets joins them
        several = full.groupBy("doc_id").agg(F.min(F.xxhash64("set_key")).alias("lo"), F.max(F.xxhash64("set_key")).alias("hi")).where("lo < hi").select("doc_id")
        held = full.select("doc_id", "set_key").join(several, "doc_id", "left_semi").join(classes.select("set_key", "id"), "set_key").select("doc_id", "id")
        held = scratch.put("held", held.distinct())
        same = held.join(held.groupBy("doc_id").agg(F.min("id").alias("a")), "doc_id").select("a", F.col("id").alias("b"))
        found = links(docs, classes, same, k, percent, scratch)
        linked = scratch.put("linked", found.join(classes.select("id", "doc_id"), "id"))
        lowest = linked.groupBy("component").agg(F.min("doc_id").alias("component_id"))
        of_class = classes.select("id", "set_key", "doc_id").join(linked.join(lowest, "component").select("id", "component_id"), "id", "left")
        of_class = of_class.select("set_key", F.coalesce("component_id", "doc_id").alias("component_id"))
        joined = signed.select("doc_id", "n_shingles", "set_key").join(of_class, "set_key", "left")
        component = F.when(F.col("doc_id").isNotNull(), F.coalesce("component_id", "doc_id"))
        out = joined.select("doc_id", "n_shingles", component.alias("component_id"))
        return cut(out.withColumn("kept", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True))))


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group stays: the one with the smallest id, whole."""
    out = near_duplicates(docs).where("not kept").select("doc_id").distinct()
    return docs.join(out, "doc_id", "left_anti")


def op7_minhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(spark.read.parquet(f"{sf_dir}/documents.parquet"), k=4)
