"""Operator 5: document fingerprints by context-triggered piecewise hashing.

A rolling hash over the last ``WINDOW`` bytes ends a chunk wherever it hits a value that depends on nothing but those bytes,
so an edit changes the chunks near it alone. The signature holds one character a chunk. The block size (least number of
``BASE`` times a power of two for which a text has at most ``LONGEST`` triggers in the mean) is part of the fingerprint
``size:signature:signature at twice the size``; two fingerprints compare at equal block sizes, or where one is twice the
other. Likeness is 1 - (edit distance by inserts and deletes) / (sum of lengths), and 0 where the signatures share no run
of ``SHARED`` characters (or of the whole, if shorter), as chance alone makes short matches. After ``LONGEST`` - 1
chunks the last one takes the rest, so the whole text counts.

Rolling and chunk hashes are sums and differences of array prefixes, some 20 vector operations a text. The next document
in id order comes without a global sort: ids are cut into ranges at approximate quantiles, rows are dealt by range and
sorted within, and the first row of each range is dealt to the range before it as well (the first of all to the last), so
each text moves once.

Defined results: a null or empty text has the fingerprint ``3::``, and two empty texts have likeness 1; the next of the
last document is the first, and a lone document's next is itself; rows of equal id are ordered by text; repeated rows
repeat; a null id comes first; extra columns are ignored; an empty table gives an empty table.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from erasegb.llm.common import table, whole_text

WINDOW, BASE, LONGEST, SHARED = 7, 3, 64, 7
#: Ranges of ids for each shuffle partition.
RANGES = 4
#: The alphabet of signatures.
ALPHABET = "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/"
_LETTERS = np.frombuffer(ALPHABET.encode(), np.uint8)
#: An odd multiplier, so that it has an inverse modulo 2^64.
_P = 0x9E3779B97F4A7C15
_MIX = np.uint64(0xFF51AFD7ED558CCD)
_powers = {"p": np.ones(1, np.uint64), "q": np.ones(1, np.uint64)}
_ROLL = np.array([pow(0x01000193, k, 1 << 32) for k in range(WINDOW)], np.uint32)


def _power(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of the multiplier and of its inverse, at least n of each."""
    if len(_powers["p"]) < n:
        size = 1 << max(n - 1, 1).bit_length()
        for key, base in (("p", _P), ("q", pow(_P, -1, 1 << 64))):
            steps = np.full(size, base, np.uint64)
            steps[0] = 1
            _powers[key] = np.cumprod(steps, dtype=np.uint64)
    return _powers["p"], _powers["q"]


def _signature(ends: np.ndarray, sums: np.ndarray, inverse: np.ndarray, n: int, longest: int) -> str:
    """One character for each chunk that ends at ``ends`` (positions after a trigger), and one for what is left."""
    ends = ends[: longest - 1]
    starts = np.concatenate(([0], ends))
    stops = np.concatenate((ends, [n]))
    if starts[-1] == n:
        starts, stops = starts[:-1], stops[:-1]
    hashes = (sums[stops] - sums[starts]) * inverse[starts]
    hashes ^= hashes >> np.uint64(33)
    hashes *= _MIX
    return _LETTERS[(hashes >> np.uint64(58)).astype(np.intp)].tobytes().decode()


def fingerprint(data: bytes) -> str:
    n = len(data)
    if not n:
        return f"{BASE}::"
    power, inverse = _power(n + 1)
    b = np.frombuffer(data, np.uint8)
    sums = np.zeros(n + 1, np.uint64)
    np.cumsum((b.astype(np.uint64) + np.uint64(1)) * power[:n], out=sums[1:])
    rolled = np.zeros(n, np.uint32)
    wide = b.astype(np.uint32)
    for k in range(min(WINDOW, n)):
        rolled[k:] += wide[: n - k] * _ROLL[k]
    rolled ^= rolled >> np.uint32(15)
    rolled *= np.uint32(0x85EBCA6B)
    rolled ^= rolled >> np.uint32(13)
    size = BASE
    while size * LONGEST < n:
        size *= 2
    small = np.flatnonzero(rolled % np.uint32(size) == size - 1) + 1
    large = small[rolled[small - 1] % np.uint32(2 * size) == 2 * size - 1]
    return f"{size}:{_signature(small, sums, inverse, n, LONGEST)}:{_signature(large, sums, inverse, n, LONGEST // 2)}"


def common_length(a: str, b: str) -> int:
    """Length of the longest common subsequence, a machine word of rows at once."""
    places: dict[str, int] = {}
    for i, x in enumerate(a):
        places[x] = places.get(x, 0) | 1 << i
    full = (1 << len(a)) - 1
    row = full
    for y in b:
        hit = row & places.get(y, 0)
        row = ((row + hit) | (row - hit)) & full
    return len(a) - row.bit_count()


def _share_a_run(a: str, b: str) -> bool:
    k = min(SHARED, len(a), len(b))
    runs = {a[i : i + k] for i in range(len(a) - k + 1)}
    return any(b[i : i + k] in runs for i in range(len(b) - k + 1))


def _alike(a: str, b: str) -> float:
    if a == b:
        return 1.0
    if not a or not b or not _share_a_run(a, b):
        return 0.0
    return 2 * common_length(a, b) / (len(a) + len(b))


def likeness(x: str, y: str) -> float:
    """0 to 1: the best of the comparisons at compatible block sizes; 1 for equal fingerprints."""
    if x == y:
        return 1.0
    m, a, a2 = x.split(":")
    n, b, b2 = y.split(":")
    m, n = int(m), int(n)
    if m == n:
        return max(_alike(a, b), _alike(a2, b2))
    if m == 2 * n:
        return _alike(a, b2)
    if n == 2 * m:
        return _alike(a2, b)
    return 0.0


def _count_below(cuts: list, value: Column) -> Column:
    """How many of the sorted cuts are less than the value, in two steps of about the square root of their number."""
    if not cuts:
        return F.lit(0)
    step = max(1, round(len(cuts) ** 0.5))
    chunks = [cuts[i : i + step] for i in range(0, len(cuts), step)]
    whole = F.size(F.filter(F.lit([c[-1] for c in chunks]), lambda c: c < value))
    rest = F.size(F.filter(F.get(F.array(*[F.lit(c) for c in chunks]), whole), lambda c: c < value))
    return F.when(whole < len(chunks), whole * step + rest).otherwise(len(cuts))


def with_next(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """Rows (range, tail, id, text) dealt by range and sorted; each range ends with the first row of the one after it."""
    rows = docs.select(F.col(id_col).alias("id"), whole_text(text_col).alias("text"))
    parts = int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    n = RANGES * parts
    cuts = sorted(set(rows.agg(F.percentile_approx("id", [k / n for k in range(1, n)], 10_000)).first()[0] or []))
    ranged = rows.withColumn("range", _count_below(cuts, F.col("id")))
    # One id per range that has rows: their number is RANGES times the number of partitions at most.
    heads = {r["range"]: r["first"]["id"] for r in ranged.groupBy("range").agg(F.min(F.struct(F.col("id").isNotNull().alias("known"), "id")).alias("first")).collect()}
    order = sorted(heads) or [0]
    first, back = [None] * (order[-1] + 1), [0] * (order[-1] + 1)
    for i, r in enumerate(order):
        first[r], back[r] = heads.get(r), order[i - 1]
    kind = docs.schema[id_col].dataType
    head = F.get(F.array(*[F.lit(x).cast(kind) for x in first]), F.col("range")).eqNullSafe(F.col("id"))
    copied = F.struct(F.get(F.lit(back), F.col("range")).alias("range"), F.lit(1).alias("tail"))
    own = F.struct(F.col("range"), F.lit(0).alias("tail"))
    dealt = ranged.select("id", "text", F.explode(F.when(head, F.array(own, copied)).otherwise(F.array(own))).alias("at")).select("at.range", "at.tail", "id", "text")
    return dealt.repartition(parts, "range").sortWithinPartitions("range", "tail", "id", "text")


def compare_with_next(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Per row: id, n_chars, edited_sha256, both fingerprints and the two likenesses."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = None  # (range, id, text, fingerprint) of the row whose next has not come yet

        for batch in batches:
            out = []
            for at, tail, key, text in zip(*(batch.column(i).to_pylist() for i in range(4)), strict=True):
                if tail and (held is None or held[0] != at):
                    continue  # further rows that share the head's id
                print_ = fingerprint(text.encode())
                if held is not None and held[0] == at:
                    _, k, t, mine = held
                    half = len(t) // 2
                    edited = (t[: len(t) - half] + text[:half]).encode()
                    changed = fingerprint(edited)
                    out.append((k, len(t), hashlib.sha256(edited).hexdigest(), mine, changed, likeness(mine, changed), likeness(mine, print_)))
                held = None if tail else (at, key, text, print_)
            if out:
                kinds = (batch.schema.field(2).type, pa.int64(), pa.string(), pa.string(), pa.string(), pa.float64(), pa.float64())
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*out, strict=True), kinds, strict=True)], names=[id_col, *_NAMES])

    kind = docs.schema[id_col].dataType.simpleString()
    return with_next(docs, id_col, text_col).mapInArrow(run, f"`{id_col}` {kind}, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double")


_NAMES = ("n_chars", "edited_sha256", "fingerprint", "edited_fingerprint", "near_edited", "near_next")


def op5_piecewise_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    return compare_with_next(table(spark, sf_dir, "documents"))
