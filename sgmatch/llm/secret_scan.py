"""Secret scans: pattern matches plus password guess costs.

Three fixed patterns give the base spans. On top, the value in every credential context is cut into words, dates,
repeats, keyboard walks, sequences and brute-force characters such that the product of the parts' guess counts is
least; values that cost at least ``min_log10`` guesses become spans of kind ``guess``. Base spans always stay.

Words are the common stems of passwords and then the corpus's own words by the number of documents that hold them,
counted over all documents outside of secrets, so no secret is a word of its own dictionary. ``DICTIONARY`` is how
many words the guesser is taken to know; it is a parameter of the model and bounds what is broadcast.

Spans count code points, with exclusive ends. Defined results: a null text counts as empty, an empty
table gives an empty result, repeated rows are scanned each, extra columns are ignored. Texts are
scanned whole and values priced whole, in time near linear in their length.
"""

from __future__ import annotations

import hashlib
import math
import re
from collections import Counter
from collections.abc import Iterator

import ahocorasick
import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from sgmatch.llm.common import cut

#: Kinds in their order of listing.
KINDS = ("assign", "access", "hex", "guess")
ASSIGN = re.compile(r"""(?ai:(password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""")
ACCESS = re.compile(r"AKIA[A-Z0-9]{12,}")  # the run after AKIA is maximal, so 16 characters at least
HEX = re.compile(r"[0-9a-f]{32,}")
#: A whole name and what stands between it and its value.
NAME = re.compile(r"""(?<![A-Za-z0-9_.-])([A-Za-z0-9_.-]++)["']?\x20*+[:=]\x20*+(?:(?ai:bearer|basic)\x20++)?""")
#: Names of credentials: these end a part of the name, or are a part of it.
CREDENTIAL = re.compile(r"(?:password|passwd|passphrase|passcode|pwd|secret|token|api_?key|private_?key|access_?key|credential|bearer)s?[0-9]*(?:_|$)|(?:^|_)(?:pass|auth|authorization|login)s?[0-9]*(?:_|$)")
#: Pieces one of which every name of a credential holds.
HINTS = ("pass", "pwd", "secret", "token", "key", "credential", "bearer", "auth", "login")
BARE = re.compile(r"""[^\s"'<>,;]++""")
QUOTED = {'"': re.compile(r'[^"\r\n]++(?=")'), "'": re.compile(r"[^'\r\n]++(?=')")}
LETTERS = re.compile(r"[^\W\d_]{3,}")
#: Frequent stems of chosen passwords, most frequent first. Fixed values.
STEMS = "password admin welcome letmein login master hello dragon monkey shadow sunshine princess football baseball superman batman trustno iloveyou secret summer winter spring autumn test user guest root pass love money freedom ninja flower cheese computer internet server database changeme default access qwerty example sample demo token key".split()
WALKS = ("qwertyuiop", "asdfghjkl", "zxcvbnm", "1234567890", "qazwsxedcrfvtgbyhnujmikolp", "1qaz2wsx3edc4rfv5tgb6yhn7ujm8ik9ol0p")
LEET = str.maketrans("430157$@", "aeoistsa")
DICTIONARY = 100_000
MIN_LOG10 = 12.0
#: What choosing one more part costs.
PART = 0.3


def class_size(value: str) -> int:
    size = 26 * any(c.islower() for c in value) + 26 * any(c.isupper() for c in value) + 10 * any(c.isdigit() for c in value)
    return max(10, size + 33 * any(not c.isalnum() for c in value))


def lower(value: str) -> str:
    """Lower case, character by character, so positions stay."""
    return "".join(x if len(x := c.lower()) == 1 else c for c in value) if not value.isascii() else value.lower()


def _dates(value: str) -> Iterator[tuple[int, int, float]]:
    for m in re.finditer(r"(?=((?:19|20)\d\d))", value):
        yield m.start(1), m.end(1), math.log10(130)
    for m in re.finditer(r"(?=((?:19|20)\d\d[-./_]?(?:0[1-9]|1[0-2])[-./_]?(?:0[1-9]|[12]\d|3[01])))", value):
        yield m.start(1), m.end(1), math.log10(130 * 365)
    for m in re.finditer(r"(?=((?:0[1-9]|[12]\d|3[01])[-./_]?(?:0[1-9]|1[0-2])[-./_]?(?:(?:19|20)?\d\d)))", value):
        yield m.start(1), m.end(1), math.log10(130 * 365 * 2)


def _stretches(value: str, follows) -> Iterator[tuple[int, int]]:
    """Maximal stretches of three characters or more, each of which follows the one before."""
    start = 0
    for i in range(1, len(value) + 1):
        if i == len(value) or not follows(value[i - 1], value[i]):
            if i - start >= 3:
                yield start, i
            start = i


def _walks(low: str) -> Iterator[tuple[int, int, float]]:
    """All stretches along a row of keys; none is longer than the row."""
    for row in WALKS:
        for path in (row, row[::-1]):
            after = dict(zip(path, path[1:]))
            for a, b in _stretches(low, lambda x, y: after.get(x) == y):  # noqa: B023
                yield from ((i, j, math.log10(len(WALKS) * 2 * len(row) * (j - i))) for i in range(a, b - 2) for j in range(i + 3, b + 1))


def _sequences(value: str) -> Iterator[tuple[int, int, float]]:
    """Steps of one code point, up or down: stretches that begin or end where the steps do."""
    for step in (1, -1):
        for a, b in _stretches(value, lambda x, y: ord(y) - ord(x) == step):  # noqa: B023
            spans = {(a, j) for j in range(a + 3, b + 1)} | {(i, b) for i in range(a, b - 2)}
            yield from ((i, j, math.log10(26 * 2 * (j - i))) for i, j in spans)


_PRIME, _BASES = np.uint64(2**31 - 1), (np.uint64(911_382_323), np.uint64(1_972_663_757))


def runs(value: str) -> list[tuple[int, int, int]]:
    """(start, end, period) of the maximal repetitions: at least two periods long, each with its least period.

    Positions that are multiples of a period are compared with those one period on; how far both agree to either side
    comes from hashes of prefixes (two bases) by bisection, for all positions at once. About n log n comparisons.
    """
    n = len(value)
    if n < 2 or len(set(value)) == n:
        return []
    code = np.frombuffer(value.encode("utf-32-le", "surrogatepass"), "<u4").astype(np.uint64) + np.uint64(1)
    tables = []
    for base in _BASES:
        power = np.ones(1, np.uint64)
        step = base
        while len(power) <= n:
            power = np.concatenate([power, power * step % _PRIME])
            step = step * step % _PRIME
        tables.append((power, np.concatenate([np.zeros(1, np.uint64), np.cumsum(code * power[:n] % _PRIME)]) % _PRIME))

    def equal(a, b, size):
        out = np.ones(len(a), bool)
        for power, prefix in tables:
            left, right = prefix[a + size] + _PRIME - prefix[a], prefix[b + size] + _PRIME - prefix[b]
            out &= left % _PRIME * power[b - a] % _PRIME == right % _PRIME
        return out

    def agree(a, b, most, back):
        size = np.zeros(len(a), np.int64)
        bit = 1 << int(most.max(initial=0)).bit_length()
        while bit:
            more = np.minimum(size + bit, most)
            fits = (size + bit <= most) & (equal(a - more, b - more, more) if back else equal(a, b, more))
            size = np.where(fits, size + bit, size)
            bit >>= 1
        return size

    found: dict[tuple[int, int], int] = {}
    period = 1
    while 2 * period <= n:
        count, last = 0, period
        while 2 * last <= n and count < 1_000_000:  # so many comparisons at once
            count += n // last + 1
            last += 1
        at = [np.arange(0, n - p, p) for p in range(period, last)]
        p = np.repeat(np.arange(period, last), [len(x) for x in at])
        i = np.concatenate(at)
        after, before = agree(i, i + p, n - i - p, False), agree(i, i + p, i, True)
        good = after + before >= p
        for a, b, q in zip((i - before)[good].tolist(), (i + p + after)[good].tolist(), p[good].tolist()):
            found.setdefault((a, b), q)  # the same stretch with a multiple of its period comes later
        period = last
    return sorted((a, b, p) for (a, b), p in found.items())


def _repeats(value: str) -> Iterator[tuple[int, int, float]]:
    """A unit as many times as it goes from its start: three characters or more."""
    for a, b, p in runs(value):
        unit = p * math.log10(class_size(value[a : a + p]))  # all units of a run have the same characters
        for i in range(a, b - 2 * p + 1):
            times = (b - i) // p
            if times * p >= 3:
                yield i, i + times * p, unit + math.log10(times)


class Guesser:
    """Prices values with a dictionary, most frequent word first."""

    def __init__(self, words: list[str] = ()):
        self.seen: dict[str, float] = {}
        self.words = ahocorasick.Automaton()
        for rank, word in enumerate(dict.fromkeys([*STEMS, *words]), 1):
            self.words.add_word(word, (len(word), math.log10(rank + 10)))
        self.words.make_automaton()

    def parts(self, value: str) -> Iterator[tuple[int, int, float]]:
        """(start, end, log10 guesses) of everything but single characters."""
        low = lower(value)
        plain = low.translate(LEET)
        for text, extra in ((low, 0.0), (plain, 0.6)) if plain != low else ((low, 0.0),):
            for last, (size, cost) in self.words.iter(text):
                a, b = last + 1 - size, last + 1
                yield a, b, cost + extra + (PART if value[a:b] != low[a:b] else 0.0)
        yield from _dates(value)
        yield from _walks(low)
        yield from _repeats(value)
        yield from _sequences(value)

    def __call__(self, value: str) -> float:
        """log10 of the guesses of the cheapest segmentation of the whole value. Empty: 0."""
        if (known := self.seen.get(value)) is not None:
            return known
        n = len(value)
        by_end = sorted((b, a, cost + PART) for a, b, cost in self.parts(value))
        char = math.log10(class_size(value)) if value else 0.0
        best, at = [0.0] * (n + 1), 0
        for end in range(1, n + 1):
            low = best[end - 1] + char
            while at < len(by_end) and by_end[at][0] == end:
                low = min(low, best[by_end[at][1]] + by_end[at][2])
                at += 1
            best[end] = low
        if len(self.seen) > 50_000:
            self.seen.clear()
        if n <= 256:  # longer ones hardly come again
            self.seen[value] = best[n]
        return best[n]


def credential_values(text: str) -> list[tuple[int, int]]:
    """Where the values of credentials stand, each before the next credential's name begins. A value in quotes goes to
    the closing one on its line; another, or one that isn't closed, to white space, a quote or one of ``<>,;``."""
    names = []
    for m in NAME.finditer(text):
        name = re.sub(r"(?<=[a-z0-9])(?=[A-Z])|[.-]", "_", m[1]).lower()
        if CREDENTIAL.search(name):
            names.append((m.start(), m.end()))
    out = []
    for (_, at), (nearest, _) in zip(names, [*names[1:], (len(text), 0)]):
        m = None
        if (quote := text[at : at + 1]) in QUOTED:
            at += 1
            m = QUOTED[quote].match(text, at, nearest)
        m = m or BARE.match(text, at, nearest)
        if m and m.end() > at:
            out.append((at, m.end()))
    return out


def base_spans(text: str, hinted: bool) -> list[tuple[int, int, str]]:
    found = [(m.start(), m.end(), "assign") for m in ASSIGN.finditer(text) if len(m[2]) >= 8] if hinted else []
    found += [(m.start(), m.end(), "access") for m in ACCESS.finditer(text)]
    return found + [(m.start(), m.end(), "hex") for m in HEX.finditer(text)]


def _hinted(text: str) -> bool:
    low = text.lower()
    return any(h in low for h in HINTS)


def scan(text: str, guesser: Guesser, min_log10: float = MIN_LOG10) -> tuple[list[tuple[int, int, str]], float]:
    """All spans of a text as (start, end, kind), in order of start, then kind; and the dearest value's log10 guesses."""
    hinted = _hinted(text)
    found, top = base_spans(text, hinted), 0.0
    for a, b in credential_values(text) if hinted else ():
        cost = guesser(text[a:b])
        top = max(top, cost)
        if cost >= min_log10:
            found.append((a, b, "guess"))
    return sorted(found, key=lambda x: (x[0], KINDS.index(x[2]), x[1])), top


def _open_words(text: str) -> set[str]:
    """The words of a text outside of secrets."""
    hinted, at, pieces = _hinted(text), 0, []
    for a, b in sorted([(a, b) for a, b, _ in base_spans(text, hinted)] + (credential_values(text) if hinted else [])):
        if a >= at:
            pieces.append(text[at:a])
        at = max(at, b)
    return set(LETTERS.findall(lower(" ".join([*pieces, text[at:]]) if at else text)))


def dictionary(docs: DataFrame, size: int = DICTIONARY) -> list[str]:
    """The words that most documents hold, at least two, ties in order of the word. Counted before the shuffle."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts: Counter = Counter()

        def flush():
            out = pa.RecordBatch.from_arrays([pa.array(list(counts), pa.string()), pa.array(list(counts.values()), pa.int64())], ["word", "n"])
            counts.clear()
            return out

        for batch in batches:
            for text in batch.column("text").to_pylist():
                counts.update(_open_words(text or ""))
                if len(counts) > 300_000:
                    yield flush()
        yield flush()

    counted = cut(docs.select(F.col("text").cast("string").alias("text")).mapInArrow(run, "word string, n long").groupBy("word").agg(F.sum("n").alias("n")).where("n > 1"))
    # how many words have each count: the counts that differ are fewer than the root of twice their sum
    out, least = 0, None
    for r in sorted(counted.groupBy("n").agg(F.count("*").alias("words")).collect(), key=lambda r: -r["n"]):
        if out + r["words"] > size:
            least = r["n"]
            break
        out += r["words"]
    found = counted.where(F.col("n") > least) if least else counted
    words = [r["word"] for r in sorted(found.collect(), key=lambda r: (-r["n"], r["word"]))]
    if least and size > out:  # sorted by range, then read from the front: a top-k would send its k rows from each partition
        words += [r["word"] for r in cut(counted.where(F.col("n") == least).select("word").orderBy("word")).limit(size - out).collect()]
    return words


SCHEMA = "doc_id long, n_assign long, n_access long, n_hex long, n_guess long, base_sha256 string, spans string, max_log10 double"


def scan_secrets(docs: DataFrame, min_log10: float = MIN_LOG10, words: list[str] | None = None) -> DataFrame:
    """One row per document, by the dictionary of the documents themselves or by ``words``. The scan is map only."""
    shared = docs.sparkSession.sparkContext.broadcast(dictionary(docs) if words is None else words)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        guesser = Guesser(shared.value)
        for whole in batches:
            for at in range(0, whole.num_rows, 512):
                part = whole.slice(at, 512)
                rows = []
                for text in part.column("text").to_pylist():
                    found, top = scan(text or "", guesser, min_log10)
                    base = ",".join(f"{k}:{a}:{b}" for a, b, k in found if k != "guess")
                    n = Counter(x[2] for x in found)
                    rows.append((*(n[k] for k in KINDS), hashlib.sha256(base.encode()).hexdigest(), ",".join(f"{k}:{a}:{b}" for a, b, k in found), top))
                columns = [list(c) for c in zip(*rows)]
                kinds = [pa.int64()] * 4 + [pa.string()] * 2 + [pa.float64()]
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), *(pa.array(c, k) for c, k in zip(columns, kinds))], [x.split()[0] for x in SCHEMA.split(", ")])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(run, SCHEMA)


def op4_secrets(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scan_secrets(spark.read.parquet(f"{sf_dir}/documents.parquet"))
