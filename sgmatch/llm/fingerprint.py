"""Document fingerprints by a homomorphic multiset hash.

A document is the multiset of its paragraphs (lines). Each paragraph is hashed to a wide vector and the
vectors are summed lane by lane modulo powers of two, so the order of paragraphs doesn't matter and
paragraphs can be inserted or deleted without the rest. The vector has two blocks:

* 16 lanes modulo 2^64 from a 1024-bit hash of the paragraph: equality;
* 512 lanes modulo 2^32 (a text of 2 GB holds fewer than 2^30 sentences) that add the signs (+1 or -1) hashed from the paragraph's sentences: likeness.
  The inner product of two such blocks estimates that of the sentence multisets, hence their cosine.

Equal texts have equal fingerprints; ``combine(a, b, sign)`` inserts or deletes. Defined results: a null
text counts as empty and has the fingerprint of no paragraph; two empty texts have likeness 1, an
empty and another one 0; an empty table gives an empty result; repeated ids keep all their rows, ordered by the
64-bit hash of the text, then the text; a null id stands at the least long, so such rows come first. Extra columns
are ignored.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from sgmatch.llm.common import partitions

LANES, SIGNS = 16, 512
SENTENCE = re.compile(r"[.!?|\n]+")


def vector(paragraphs: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """The summed wide vector of a multiset of paragraphs: (lanes mod 2^64, lanes mod 2^32)."""
    blake = hashlib.blake2b
    exact = np.zeros(LANES, np.uint64)
    for at in range(0, len(paragraphs), 4096):
        data = [p.encode() for p in paragraphs[at : at + 4096]]
        raw = b"".join(blake(p, person=b"a").digest() + blake(p, person=b"b").digest() for p in data)
        exact += np.frombuffer(raw, "<u8").reshape(-1, LANES).sum(0, dtype=np.uint64)
    parts = [s for p in paragraphs for s in SENTENCE.split(p) if s]
    like = np.zeros(SIGNS, np.int64)
    for at in range(0, len(parts), 4096):
        bits = np.unpackbits(np.frombuffer(b"".join([blake(s.strip().encode(), person=b"s").digest() for s in parts[at : at + 4096]]), np.uint8).reshape(-1, SIGNS // 8), axis=1)
        like += 2 * bits.sum(0, dtype=np.int64) - len(bits)
    return exact, like.astype(np.uint32)


def of_text(text: str) -> tuple[np.ndarray, np.ndarray]:
    return vector(text.split("\n") if text else [])


def combine(a, b, sign: int = 1):
    """``a`` with ``b``'s paragraphs inserted (1) or deleted (-1)."""
    return (a[0] + b[0], a[1] + b[1]) if sign > 0 else (a[0] - b[0], a[1] - b[1])


def hexed(fp) -> str:
    return fp[0].astype("<u8").tobytes().hex() + fp[1].astype("<u4").tobytes().hex()


def unhexed(text: str):
    raw = bytes.fromhex(text)
    return np.frombuffer(raw[: LANES * 8], "<u8").copy(), np.frombuffer(raw[LANES * 8 :], "<u4").copy()


def likeness(a, b) -> float:
    """1 for equal fingerprints, else the estimated cosine of the sentence multisets, within 0 to 1."""
    if (a[0] == b[0]).all():
        return 1.0
    x, y = (v[1].astype(np.int32).astype(float) for v in (a, b))
    norm = np.sqrt((x @ x) * (y @ y))
    return float(min(1.0, max(0.0, x @ y / norm))) if norm else 0.0


def edited(text: str, following: str) -> str:
    """The last half of the code points replaced by as many first ones of the next text."""
    half = len(text) // 2
    return text[: len(text) - half] + following[:half] if half else text


#: Buckets hold about so many bytes of text; no more buckets than that, beyond which they grow (their rows stream, and
#: sorting spills); sampled keys for each of them, which is what the driver sorts.
BUCKET_BYTES, MAX_BUCKETS, DRAWS = 64 << 20, 16_384, 20
_LEAST = -(2**63)


def _bounds(keyed: DataFrame, n: int, n_bytes: int) -> list[tuple[int, int]]:
    """n - 1 quantiles of (place, hash), drawn in proportion to size. A key that holds several buckets' share comes
    several times."""
    draw = F.pmod(F.xxhash64("place", "hash", "salt"), F.lit(1 << 30)) / (1 << 30)
    drawn = sorted((r["place"], r["hash"]) for r in keyed.where(draw < F.col("size") * (n * DRAWS / max(1, n_bytes))).select("place", "hash").collect())
    return [drawn[i * len(drawn) // n] for i in range(1, n)] if drawn else []


def in_order(docs: DataFrame, n_buckets: int | None = None) -> tuple[DataFrame, int]:
    """(bucket, ghost, doc_id, text, place, hash) such that each bucket holds consecutive documents and then, as
    ``ghost``, the one that follows; and the number of buckets. Texts are shuffled once, by bucket."""
    spark = docs.sparkSession
    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    keyed = docs.select(F.col("doc_id").cast("long").alias("doc_id"), text.alias("text"), F.monotonically_increasing_id().alias("salt"))
    keyed = keyed.withColumns({"place": F.coalesce("doc_id", F.lit(_LEAST)), "hash": F.xxhash64("text"), "size": F.octet_length("text") + 1})
    whole = keyed.agg(F.sum("size").alias("b"), F.min(F.when(F.col("place") != _LEAST, F.struct("place", "hash"))).alias("first")).first()
    n_bytes = whole["b"] or 0
    n = min(MAX_BUCKETS, n_buckets or max(partitions(spark), -(-n_bytes // BUCKET_BYTES)))
    bounds = _bounds(keyed, n, n_bytes)
    places, hashes = (np.array(x, np.int64) for x in zip(*bounds)) if bounds else (np.empty(0, np.int64),) * 2

    @F.pandas_udf("int")
    def bucket(place: pd.Series, hash: pd.Series, salt: pd.Series) -> pd.Series:
        """How many bounds are not above the key; equal keys that fill several buckets are dealt among these."""
        p, h = place.to_numpy(np.int64), hash.to_numpy(np.int64)
        lo, hi = np.searchsorted(places, p, "left"), np.searchsorted(places, p, "right")
        for x in np.unique(p[hi > lo]):
            mine = p == x
            a, b = int(lo[mine][0]), int(hi[mine][0])
            lo[mine], hi[mine] = a + np.searchsorted(hashes[a:b], h[mine], "left"), a + np.searchsorted(hashes[a:b], h[mine], "right")
        spread = np.maximum(hi - lo, 1)
        return pd.Series(np.where(hi > lo, lo + 1 + salt.to_numpy(np.int64) % spread, hi).astype(np.int32))

    code = bucket("place", "hash", "salt")
    firsts = {r["bucket"]: tuple(r["key"]) for r in keyed.groupBy(code.alias("bucket")).agg(F.min(F.struct("place", "hash")).alias("key")).collect()}  # a row per bucket
    firsts |= {i + 1: k for i, k in enumerate(bounds) if bounds.count(k) > 1}  # these may be dealt otherwise next time
    follows, key = [], tuple(whole["first"]) if whole["first"] else min(firsts.values(), default=None)  # after the last: the first with an id
    for i in reversed(range(n)):
        if key:
            follows.append((i, *key))
        key = firsts.get(i, key)
    ghosts = spark.createDataFrame(follows, "bucket int, at long, of long")

    def one_each(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        best: dict[tuple, str] = {}
        for batch in batches:
            for p, h, t in zip(*(batch.column(c).to_pylist() for c in ("place", "hash", "text"))):
                if (p, h) not in best or t < best[p, h]:
                    best[p, h] = t
        yield pa.RecordBatch.from_arrays([pa.array([k[0] for k in best], pa.int64()), pa.array([k[1] for k in best], pa.int64()), pa.array(list(best.values()), pa.string())], ["place", "hash", "text"])

    asked = F.broadcast(ghosts.select("at", "of").distinct())  # at most a row per bucket
    met = keyed.join(asked, (F.col("place") == F.col("at")) & (F.col("hash") == F.col("of"))).select("place", "hash", "text")
    texts = met.mapInArrow(one_each, "place long, hash long, text string").groupBy("place", "hash").agg(F.min("text").alias("text"))
    extra = texts.join(F.broadcast(ghosts), (F.col("place") == F.col("at")) & (F.col("hash") == F.col("of")))
    dealt = keyed.select(code.alias("bucket"), F.lit(False).alias("ghost"), "doc_id", "text", "place", "hash")
    return dealt.unionByName(extra.select("bucket", F.lit(True).alias("ghost"), F.lit(None).cast("long").alias("doc_id"), "text", "place", "hash")), n


SCHEMA = "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double"


def fingerprint_edits(docs: DataFrame, n_buckets: int | None = None) -> DataFrame:
    """Fingerprints of all documents and of their edited texts, with likenesses."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = None  # bucket, id, text and fingerprint that wait for the next row
        for whole in batches:
            for at in range(0, whole.num_rows, 256):
                part, rows = whole.slice(at, 256), []
                for bucket, ghost, doc, text in zip(*(c.to_pylist() for c in part.columns)):
                    fp = of_text(text)
                    if held is not None:
                        rows.append(_row(*held[1:], text, fp))
                    held = None if ghost else (bucket, doc, text, fp)
                if rows:
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), kinds)], names)
        if held is not None:
            raise AssertionError("a bucket has no following document")

    kinds = [pa.int64(), pa.int64(), pa.string(), pa.string(), pa.string(), pa.float64(), pa.float64()]
    names = [x.split()[0] for x in SCHEMA.split(", ")]
    dealt, n = in_order(docs, n_buckets)
    rows = dealt.repartitionById(n, "bucket").sortWithinPartitions("bucket", "ghost", "place", "hash", "text").select("bucket", "ghost", "doc_id", "text")
    return rows.mapInArrow(run, SCHEMA)


def _row(doc: int, text: str, fp, following: str, next_fp) -> tuple:
    new = edited(text, following)
    other = of_text(new)
    return doc, len(text), hashlib.sha256(new.encode()).hexdigest(), hexed(fp), hexed(other), likeness(fp, other), likeness(fp, next_fp)


def op6_fingerprint(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fingerprint_edits(spark.read.parquet(f"{sf_dir}/documents.parquet"))
