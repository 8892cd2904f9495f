"""Benchmark decontamination by greedy string tiling.

Seeds are the ``q``-word windows of the benchmark's items. A pass over the documents finds those that
share a seed; for each such (document, item) the longest common unmarked runs are marked first, one after
the other, until none of ``q`` words is left (running Karp-Rabin hashes find where runs can be, a comparison of the
words gives them). The share of the item's words that are marked is its coverage; reordered passages
reach it too. At ``min_coverage`` or more the document is contaminated.

Words are compared in lower case without punctuation at their ends. The benchmark is sent to the executors
in blocks of at most ``BLOCK_WORDS`` words, one pass over the documents each, so what is broadcast is
bounded whatever the benchmark's size. The documents aren't shuffled.

Defined results: null or empty texts and items match nothing; items shorter than ``q`` words need a run of
their whole length; repeated rows are judged each; an empty table gives an empty result; extra columns are
ignored.
"""

from __future__ import annotations

import heapq
import re
from collections import defaultdict
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

Q, MIN_COVERAGE, BLOCK_WORDS = 5, 0.5, 2_000_000
_EDGES = re.compile(r"^[\W_]+|[\W_]+$")
_BASE = np.uint64(0x9E3779B97F4A7C15)
UNKNOWN, EMPTY = -1, -2


def normal(word: str) -> str:
    return _EDGES.sub("", word)


def words_of(text: str | None) -> list[str]:
    return [w for w in map(normal, (text or "").lower().split()) if w]


class _Ids(dict):
    """Number of a raw word in the vocabulary of the benchmark, kept while words come again."""

    def __init__(self, vocabulary: dict[str, int]):
        self.vocabulary = vocabulary

    def __missing__(self, raw: str) -> int:
        if len(self) > 400_000:
            self.clear()
        word = normal(raw)
        i = self[raw] = self.vocabulary.get(word, UNKNOWN) if word else EMPTY
        return i


def rolling(ids: np.ndarray, q: int) -> tuple[np.ndarray, np.ndarray]:
    """Karp-Rabin hash of each window of ``q`` known words, and the windows' starts."""
    n = len(ids) - q + 1
    if n <= 0:
        return np.empty(0, np.uint64), np.empty(0, np.int64)
    bad = np.concatenate([[0], np.cumsum(ids < 0)])
    at = np.flatnonzero(bad[q:] == bad[:n])
    h = np.zeros(len(at), np.uint64)
    with np.errstate(over="ignore"):
        for j in range(q):
            h = h * _BASE + (ids[at + j].astype(np.uint64) + np.uint64(1)) * np.uint64(0xD6E8FEB86659FD93)
    return h, at


def _covered(pattern: np.ndarray, text: np.ndarray, q: int) -> tuple[np.ndarray, np.ndarray]:
    """The words of ``text`` inside windows that the pattern has too, stretches apart by an unknown word, and their places."""
    hashes, at = rolling(text, q)
    at = at[np.isin(hashes, rolling(pattern, q)[0])]
    inside = np.zeros(len(text) + 1, np.int64)
    np.add.at(inside, at, 1)
    np.add.at(inside, at + q, -1)
    inside = np.cumsum(inside) > 0
    places = np.flatnonzero(inside | np.concatenate([[False], inside[:-1]]))  # each stretch and the place after it
    return np.where(inside[places], np.append(text, UNKNOWN)[places], UNKNOWN), places


def runs(pattern: np.ndarray, text: np.ndarray, q: int) -> np.ndarray:
    """(words, start in pattern, start in text) of the maximal common runs of ``q`` words or more, longest first, then by
    place. Row by row of the pattern, so repeats cost no list of pairs of windows."""
    words, places = _covered(pattern, text, q)
    length, out = np.zeros(len(words), np.int64), []
    for p in range(len(pattern) + 1):
        so_far = np.concatenate([[0], length[:-1]])
        same = words == pattern[p] if p < len(pattern) else np.zeros(len(words), bool)
        over = np.flatnonzero((so_far >= q) & ~same)
        if len(over):
            n = so_far[over]
            out.append(np.stack([n, p - n, places[over - 1] + 1 - n]))
        length = np.where(same, so_far + 1, 0)
    found = np.concatenate(out, axis=1) if out else np.empty((3, 0), np.int64)
    return found[:, np.lexsort((found[2], found[1], -found[0]))]


def _stretch(used: np.ndarray, q: int) -> bool:
    """Whether ``q`` unmarked words in a row are left."""
    free = np.concatenate([[0], np.cumsum(~used)])
    return len(used) >= q and bool((free[q:] - free[:-q] == q).any())


def tiles(pattern: np.ndarray, text: np.ndarray, q: int) -> list[tuple[int, int, int]]:
    """Greedy tiling: (start in pattern, start in text, words), longest first, none overlapping."""
    found, next_run = runs(pattern, text, q), 0
    rest: list[tuple[int, int, int]] = []  # what is left of runs that others cut
    used_p, used_t, out = np.zeros(len(pattern), bool), np.zeros(len(text), bool), []
    while rest or next_run < found.shape[1]:
        run = None
        if next_run < found.shape[1]:
            n, p, t = found[:, next_run].tolist()
            run = (-n, p, t)
        if run is None or rest and rest[0] < run:
            run = heapq.heappop(rest)
        else:
            next_run += 1
        n, p, t = -run[0], run[1], run[2]
        taken = used_p[p : p + n] | used_t[t : t + n]
        if not taken.any():
            used_p[p : p + n] = used_t[t : t + n] = True
            out.append((p, t, n))
            if not (_stretch(used_p, q) and _stretch(used_t, q)):
                break
            continue
        edge = np.flatnonzero(np.diff(np.concatenate([[True], taken, [True]]).astype(np.int8)))
        for a, b in zip(edge[::2].tolist(), edge[1::2].tolist()):  # the free stretches
            if b - a >= q:
                heapq.heappush(rest, (a - b, p + a, t + a))
    return out


class Benchmark:
    """Items of one block: vocabulary, ids and seeds."""

    def __init__(self, items: list[tuple[int, str]], q: int):
        self.q, self.vocabulary, self.items = q, {}, []
        by_hash: dict[int, dict[int, set[int]]] = defaultdict(lambda: defaultdict(set))
        for item, text in items:
            words = words_of(text)
            if not words:
                continue
            ids = np.array([self.vocabulary.setdefault(w, len(self.vocabulary)) for w in words], np.int64)
            width = min(q, len(ids))
            for h in rolling(ids, width)[0]:
                by_hash[width][int(h)].add(len(self.items))
            self.items.append((item, ids))
        self.seeds = {w: (np.sort(np.fromiter(d, np.uint64, len(d))), dict(d)) for w, d in by_hash.items()}

    def find(self, texts: list[str | None], ids: _Ids) -> Iterator[tuple[int, int, int, int, int, int]]:
        """(row, item, marked, words, tiles, longest) of every pair that shares a seed."""
        parts = []
        for text in texts:
            words = (text or "").lower().split()
            own = np.fromiter(map(ids.__getitem__, words), np.int64, len(words))
            parts += [own[own != EMPTY], np.array([UNKNOWN])]
        flat = np.concatenate(parts) if parts else np.empty(0, np.int64)
        starts = np.cumsum([0] + [len(parts[i]) + 1 for i in range(0, len(parts), 2)])
        pairs = set()
        for width, (seeds, owners) in self.seeds.items():
            h, at = rolling(flat, width)
            where = np.minimum(np.searchsorted(seeds, h), len(seeds) - 1)
            hits = np.flatnonzero(seeds[where] == h)
            rows = np.searchsorted(starts, at[hits], "right") - 1
            for row, seed in dict.fromkeys(zip(rows.tolist(), h[hits].tolist())):
                pairs |= {(row, item) for item in owners[seed]}
        for row, k in sorted(pairs):
            item, pattern = self.items[k]
            found = tiles(pattern, parts[2 * row], min(self.q, len(pattern)))
            if found:
                yield row, item, sum(n for _, _, n in found), len(pattern), len(found), found[0][2]


SCHEMA = "doc_id long, item_id long, covered_words long, item_words long, n_tiles long, longest long, coverage double"


def blocks(benchmark: DataFrame, block_words: int = BLOCK_WORDS) -> Iterator[list[tuple[int, str]]]:
    """The items in id order, so many words at a time; only one block is held on the driver."""
    block, n = [], 0
    for r in benchmark.select(F.col("item_id").cast("long").alias("item_id"), F.coalesce("text", F.lit("")).alias("text")).orderBy("item_id", "text").toLocalIterator():
        block.append((r["item_id"], r["text"]))
        n += 1 + r["text"].count(" ")
        if n >= block_words:
            yield block
            block, n = [], 0
    yield block


def contaminated(docs: DataFrame, benchmark: DataFrame, q: int = Q, min_coverage: float = MIN_COVERAGE, block_words: int = BLOCK_WORDS) -> DataFrame:
    """A row for each contaminated document and item it holds."""
    spark = docs.sparkSession
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    out = None
    for block in blocks(benchmark, block_words):
        shared = spark.sparkContext.broadcast(block)

        def run(batches: Iterator[pa.RecordBatch], shared=shared) -> Iterator[pa.RecordBatch]:
            bench = Benchmark(shared.value, q)
            ids = _Ids(bench.vocabulary)
            for whole in batches:
                for at in range(0, whole.num_rows, 256):
                    part = whole.slice(at, 256)
                    doc = part.column("doc_id").to_pylist()
                    rows = [(doc[r], item, m, n, k, top, m / n) for r, item, m, n, k, top in bench.find(part.column("text").to_pylist(), ids) if m >= min_coverage * n]
                    if rows:
                        yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in list(zip(*rows))[:6]] + [pa.array([r[6] for r in rows], pa.float64())], [x.split()[0] for x in SCHEMA.split(", ")])

        found = docs.mapInArrow(run, SCHEMA)
        out = found if out is None else out.unionByName(found)
    return out


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Contaminated documents go; rows without an id are judged by no one and stay."""
    bad = contaminated(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet")).select("doc_id").distinct()
    return docs.join(bad, "doc_id", "left_anti")


def op5_decontam(spark: SparkSession, sf_dir: str) -> DataFrame:
    return contaminated(spark.read.parquet(f"{sf_dir}/documents.parquet"), spark.read.parquet(f"{sf_dir}/benchmark.parquet"))
