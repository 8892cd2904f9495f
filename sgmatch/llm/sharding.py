"""Sharding by sampled splitters, with DataFrame functions only.

Key of a document: the 64-bit hash of its text, so equal texts are neighbours. A sample of keys, drawn in
proportion to size, gives quantile boundaries of many more ranges than shards; records are range-partitioned by
them; ranges that hold too much are subdivided by quantiles of their own keys, the heaviest key apart. Whole ranges
then go to shards, largest first, each to the shard with the fewest bytes, so shards differ by less than a range and
equal texts stay together. Only a text that alone outweighs a shard is split, into ``PIECES`` pieces by a hash of its rows.

The second level numbers the records: a range is dealt into blocks of about ``BLOCK_BYTES`` by a hash of its rows,
a prefix sum over the blocks of a shard gives their offsets, and a slot is the offset plus the row number in the
block. The blocks stay distributed. What the driver and the broadcasts hold is bounded by ``RANGES`` whatever the
data's size: at most 18 parts of a range, and the pieces of the texts that outweigh a shard, fewer than shards.
Law: ``bytes``.

Defined results: a null text has size 1 (0 bytes plus 1) and the crc of no bytes; null and repeated ids are rows
like others; an empty table gives an empty result; extra columns stay (``assign``) or are ignored (the query).
"""

from __future__ import annotations

import heapq

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from sgmatch.llm.common import cut

SHARDS, RANGES, DRAWS, PIECES, BLOCK_BYTES, CELL_BITS = 8, 512, 32, 64, 128 << 20, 12
BLOCK = ("_range", "_sub", "_cell")


def keyed(docs: DataFrame) -> DataFrame:
    """Adds ``_key`` and ``_size``."""
    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    return docs.withColumn("_key", F.xxhash64(text)).withColumn("_size", F.octet_length(text).cast("long") + 1)


def _lookup(spark: SparkSession, bounds: list[int]) -> DataFrame:
    """(cell, low, inside): per leading bits of the key, the boundaries below the cell and those in it."""
    bounds, rows, i = sorted(set(bounds)), [], 0
    for cell in range(-(1 << (CELL_BITS - 1)), 1 << (CELL_BITS - 1)):
        end, start = (cell + 1) << (64 - CELL_BITS), i
        while i < len(bounds) and bounds[i] < end:
            i += 1
        rows.append((cell, start, bounds[start:i]))
    return spark.createDataFrame(rows, "_lead long, _low long, _inside array<long>")


def _ranged(rows: DataFrame, cells: DataFrame, splits: DataFrame) -> DataFrame:
    """Adds ``_range`` (by the splitters) and ``_sub`` (by those of a subdivided range)."""
    inside = lambda bounds: F.size(F.filter(bounds, lambda b: b <= F.col("_key")))
    lead = F.shiftright("_key", 64 - CELL_BITS)
    out = rows.join(F.broadcast(cells), lead == F.col("_lead")).withColumn("_range", F.col("_low") + inside("_inside")).drop("_lead", "_low", "_inside")
    out = out.join(F.broadcast(splits), F.col("_range") == F.col("_of"), "left")
    return out.withColumn("_sub", F.coalesce(inside("_bounds"), F.lit(0))).drop("_of", "_bounds")


def _dealt(salt: Column) -> Column:
    return F.xxhash64("_key", "doc_id", salt, F.lit("block"))


class Plan:
    """What maps a record to its shard and block: tables of bounded size, to broadcast."""

    def __init__(self, cells: DataFrame, splits: DataFrame, units: DataFrame):
        self.cells, self.splits, self.units = cells, splits, units

    def place(self, rows: DataFrame, salt: Column) -> DataFrame:
        """Adds ``_range``, ``_sub``, ``_cell`` and ``shard``."""
        units = self.units.select(F.col("_range").alias("_r"), F.col("_sub").alias("_s"), "_cells", "_homes")
        out = _ranged(rows, self.cells, self.splits)
        out = out.join(F.broadcast(units), (F.col("_range") == F.col("_r")) & (F.col("_sub") == F.col("_s"))).drop("_r", "_s")
        out = out.withColumn("_cell", F.pmod(_dealt(salt), F.col("_cells")).cast("int"))
        return out.withColumn("shard", F.get("_homes", F.pmod("_cell", F.size("_homes")).cast("int"))).drop("_cells", "_homes")


def plan(rows: DataFrame, shards: int = SHARDS, ranges: int = RANGES, salt: Column | None = None) -> Plan:
    """From (doc_id, _key, _size), which are read several times. ``salt`` tells apart rows of equal id and text."""
    spark, salt = rows.sparkSession, F.lit(0) if salt is None else salt
    whole = rows.agg(F.coalesce(F.sum("_size"), F.lit(0)).alias("bytes"), F.count("*").alias("n")).first()
    due, n_due = max(1.0, whole["bytes"] / ranges), max(1.0, whole["n"] / ranges)
    draw = F.pmod(F.xxhash64("_key", "doc_id", salt, F.lit("draw")), F.lit(1 << 30)) / (1 << 30)
    sample = rows.where(draw < F.col("_size") * (ranges * DRAWS / max(1, whole["bytes"])))
    bounds = sample.agg(F.percentile_approx("_key", [i / ranges for i in range(1, ranges)], 10 * ranges).alias("b")).first()["b"] or []
    cells = _lookup(spark, bounds)
    none = spark.createDataFrame([], "_of long, _bounds array<long>")
    ranged = _ranged(rows, cells, none)
    # ranges above twice their due are subdivided by 16 quantiles of their own distinct keys
    stats = ranged.groupBy("_range").agg(F.sum("_size").alias("b"), F.count("*").alias("n"), F.min("_key").alias("lo"), F.max("_key").alias("hi"))
    over = stats.where((F.col("lo") < F.col("hi")) & ((F.col("b") > 2 * due) | (F.col("n") > 2 * n_due))).select("_range")
    keys = ranged.join(F.broadcast(over), "_range").groupBy("_range", "_key").agg(F.sum("_size").alias("s"))
    heavy = keys.groupBy("_range").agg(F.max_by("_key", "s").alias("hot"), F.percentile_approx("_key", [i / 16 for i in range(1, 16)], 1000).alias("q"))
    # the heaviest key of such a range stands alone: its own boundary and the next key's
    splits = heavy.select(F.col("_range").alias("_of"), F.array_sort(F.array_distinct(F.array_union("q", F.array("hot", F.col("hot") + 1)))).alias("_bounds"))
    splits = spark.createDataFrame(splits.collect(), none.schema)  # a row per subdivided range
    ranged = _ranged(rows, cells, splits)
    units = [tuple(r) for r in ranged.groupBy("_range", "_sub").agg(F.sum("_size").alias("b")).collect()]  # at most 18 per range
    large = [u for u in units if u[2] > whole["bytes"] / shards]  # fewer than shards
    pieces: dict[tuple, int] = {}
    if large:
        hot = spark.createDataFrame([u[:2] for u in large], "_range long, _sub int")
        by_piece = ranged.join(F.broadcast(hot), ["_range", "_sub"]).groupBy("_range", "_sub", F.pmod(_dealt(salt), F.lit(PIECES)).alias("piece")).agg(F.sum("_size").alias("b"))
        pieces = {(r["_range"], r["_sub"], r["piece"]): r["b"] for r in by_piece.collect()}
    table = [(r, s, -(-b // BLOCK_BYTES) * (PIECES if len(homes) > 1 else 1), homes) for (r, s, b), homes in _pack(units, large, pieces, shards)]
    return Plan(cells, splits, spark.createDataFrame(table, "_range long, _sub int, _cells long, _homes array<int>"))


def _pack(units: list, large: list, pieces: dict, shards: int) -> list[tuple]:
    """((range, sub, bytes), shards): parts to shards, largest first; a part that outweighs a shard goes piece by piece."""
    parts = [(b, (r, s, None)) for r, s, b in units if (r, s, b) not in large] + [(pieces.get((r, s, i), 0), (r, s, i)) for r, s, _ in large for i in range(PIECES)]
    parts.sort(key=lambda p: (-p[0], p[1][:2], p[1][2] or 0))
    heap, home = [(0, s) for s in range(shards)], {}
    for size, part in parts:
        load, s = heapq.heappop(heap)
        home[part] = s
        heapq.heappush(heap, (load + size, s))
    return [((r, s, b), [home[r, s, i] for i in range(PIECES)] if (r, s, b) in large else [home[r, s, None]]) for r, s, b in units]


def number(rows: DataFrame, blocks: DataFrame, ties: list[str]) -> DataFrame:
    """Adds ``slot`` to placed rows. ``blocks``: (block, shard, n). One shuffle, by block."""
    before = Window.partitionBy("shard").orderBy(*BLOCK).rowsBetween(Window.unboundedPreceding, -1)
    offsets = blocks.select(*BLOCK, F.coalesce(F.sum("n").over(before), F.lit(0)).alias("_offset"))
    inside = Window.partitionBy(*BLOCK).orderBy("_key", "doc_id", *ties)
    numbered = rows.withColumn("_row", F.row_number().over(inside))
    return numbered.join(offsets, list(BLOCK)).withColumn("slot", F.col("_offset") + F.col("_row") - 1).drop(*BLOCK, "_key", "_row", "_offset")


def _blocks(placed: DataFrame) -> DataFrame:
    return placed.groupBy("shard", *BLOCK).agg(F.count("*").alias("n"))


def assign(docs: DataFrame, shards: int = SHARDS, ranges: int = RANGES) -> DataFrame:
    """``docs`` with ``size``, ``shard`` and ``slot``, whole rows laid out by block. Rows of equal id and text share a
    block, as nothing in them tells them apart."""
    slim = cut(keyed(docs.select("doc_id", "text")).select("doc_id", "_key", "_size"))
    made, salt = plan(slim, shards, ranges), F.lit(0)
    return number(made.place(keyed(docs), salt), _blocks(made.place(slim, salt)), []).withColumnRenamed("_size", "size")


def op9_shard(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    crc = F.crc32(F.coalesce(F.col("text").cast("string"), F.lit("")).cast("binary"))
    # rows are numbered once, as written, so the salt is the same whenever they are read
    slim = cut(keyed(docs).select("doc_id", "_key", "_size", crc.alias("text_crc32"), F.monotonically_increasing_id().alias("_salt")))
    placed = plan(slim, salt=F.col("_salt")).place(slim, F.col("_salt"))
    out = number(placed, _blocks(placed), ["_salt"])
    return out.select("doc_id", F.col("_size").alias("size"), "text_crc32", F.lit("bytes").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The documents with their shard and slot, laid out by block of a shard."""
    return assign(docs.drop("size", "shard", "slot"))
