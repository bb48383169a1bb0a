"""Operator 9: line dedup by pairwise alignment.

Lines are cut into units: a unit ends with its line, or after a word whose hash is the least of the ``REACH`` words on both
sides, so that a passage inside a longer or slightly edited line has the units of its first holder. A unit alone is
seldom rare, so each is hashed with the units that follow it, up to ``LEAST_BLOCK`` words; what only one document holds is
left out, and every other hash leads its holders to the earliest of them. Every common block holds such a hash, so no block
is without a partner, and a hash shared by very many makes one pair for each of them, never all pairs. Each pair is aligned by
patience diff: units unique in both, the longest increasing run of their places, then equal neighbours before and after
and the gaps between in turn (where none is unique, the first places of those that both hold). Units that are consecutive in
both documents form a block; a block of ``LEAST_BLOCK`` words or more is deleted from the later document, and what is left of
it is aligned again until no such block is found, so moved and repeated blocks go too. Blocks are judged within their
pair; only then are the deletions of a document's pairs united.

Units travel as hashes, once for each hash and then only those of documents in pairs; texts move only to take up their
deletions. A partner of very many is looked up by a broadcast of bounded size; a hash that very many hold is one sorted run of
keys, at most one a document.

Defined results: a null or empty text has no units and stays; the earlier of equal ids is the one of the lesser
hash of text; rows that repeat whole (id and text) are the same document and are treated alike; white space does not tell
units apart; a line goes whole if all its words go, of others the rest stays, one space in place of what went; blank lines go
with the words on both sides of them; extra columns survive; an empty table gives an empty table.
"""

from __future__ import annotations

from bisect import bisect_left
from collections.abc import Iterator
from itertools import chain
from zlib import crc32

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from erasegb.llm.common import cut, lookup, maybe_in, parts, table, whole_text

#: Words on each side that a cut's hash must be the least of; least words of a block.
REACH, LEAST_BLOCK = 3, 28
#: Units above which a partner of many is not broadcast.
HEAVY = 20_000
#: An odd factor and its inverse modulo 2^64, for sums that do not depend on where a run stands.
FACTOR = np.uint64(0x9E3779B97F4A7C15)
INVERSE = np.uint64(pow(0x9E3779B97F4A7C15, -1, 1 << 64))


def increasing(pairs: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """The longest run of pairs, given in order of the first places, whose second places increase."""
    tails: list[int] = []
    at: list[int] = []
    back: list[int] = []
    for k, (_, b) in enumerate(pairs):
        i = bisect_left(tails, b)
        tails[i : i + 1] = [b]
        at[i : i + 1] = [k]
        back.append(at[i - 1] if i else -1)
    run, k = [], at[-1] if at else -1
    while k >= 0:
        run.append(pairs[k])
        k = back[k]
    return run[::-1]


def _places(x: list, i: int, j: int, once: bool) -> dict:
    """The place of each value of x[i:j]: of those that stand there once, or of all the first."""
    out: dict = {}
    for k in range(i, j):
        if x[k] not in out:
            out[x[k]] = k
        elif once:
            out[x[k]] = -1
    return out


def aligned(a: list, b: list) -> list[tuple[int, int]]:
    """Places of equal values of ``a`` and ``b`` in one order, by patience diff; None in ``a`` is aligned with nothing."""
    found: list[tuple[int, int]] = []
    gaps = [(0, len(a), 0, len(b))]
    while gaps:
        i, j, p, q = gaps.pop()
        while i < j and p < q and a[i] == b[p]:
            found.append((i, p))
            i, p = i + 1, p + 1
        while i < j and p < q and a[j - 1] == b[q - 1]:
            j, q = j - 1, q - 1
            found.append((j, q))
        if i == j or p == q:
            continue
        anchors: list[tuple[int, int]] = []
        for once in (True, False):
            there = _places(b, p, q, once)
            here = _places(a, i, j, once)
            anchors = increasing([(k, there[x]) for x, k in here.items() if k >= 0 and there.get(x, -1) >= 0])
            if anchors:
                break
        for k, m in anchors:
            found.append((k, m))
            gaps.append((i, k, p, m))
            i, p = k + 1, m + 1
        if anchors:
            gaps.append((i, j, p, q))
    return sorted(found)


def patience(a: list, b: list) -> list[int]:
    """Places of ``a`` that are aligned with equal places of ``b``."""
    return [i for i, _ in aligned(a, b)]


def common_blocks(a: list, b: list, words: list[int], least: int = LEAST_BLOCK) -> list[int]:
    """Places of ``a`` in blocks of at least so many words that stand in ``b`` too; ``words`` counts those of ``a``'s units."""
    gone: list[int] = []
    held = set(b)
    rest = [x if x in held else None for x in a]
    while True:
        more: list[int] = []
        run: list[int] = []
        last = (-2, -2)
        for i, p in [*aligned(rest, b), (-9, -9)]:
            if (i, p) != (last[0] + 1, last[1] + 1):
                if sum(words[k] for k in run) >= least:
                    more += run
                run = []
            run.append(i)
            last = (i, p)
        if not more:
            return sorted(gone)
        gone += more
        for k in more:
            rest[k] = None


def _mixed(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(31))) * np.uint64(0xBF58476D1CE4E5B9)
    return (x ^ (x >> np.uint64(29))) * np.uint64(0x94D049BB133111EB)


def _runs(values: np.ndarray, start: np.ndarray, stop: np.ndarray) -> np.ndarray:
    """A hash of each run values[start:stop] that does not depend on its place."""
    n = len(values)
    power = np.concatenate([[np.uint64(1)], np.cumprod(np.full(n, FACTOR), dtype=np.uint64)])
    back = np.concatenate([[np.uint64(1)], np.cumprod(np.full(n, INVERSE), dtype=np.uint64)])
    sums = np.concatenate([[np.uint64(0)], np.cumsum(_mixed(values + np.uint64(1)) * power[:n], dtype=np.uint64)])
    return _mixed((sums[stop] - sums[start]) * back[start] + (stop - start).astype(np.uint64))


def cuts(texts: list[list[list[bytes]]]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(hash of each word, ends of the units as counts of words, ends of the texts) of texts given as words by line."""
    apart = [1 << 32] * REACH  # words of no hash between texts: no cut looks into its neighbour
    hashes = np.array([h for lines in texts for h in chain(apart, (crc32(w) for ws in lines for w in ws))] + apart, np.uint64)
    least = hashes < np.uint64(1 << 32)
    real = least.copy()
    for k in range(1, REACH + 1):
        least[k:] &= hashes[k:] < hashes[:-k]
        least[:-k] &= hashes[:-k] <= hashes[k:]
    lengths = [sum(map(len, lines)) for lines in texts]
    line_ends = np.cumsum([len(ws) for lines in texts for ws in lines])
    ends = np.unique(np.concatenate([np.flatnonzero(least[real]) + 1, line_ends[line_ends > 0]]).astype(np.int64))
    return hashes[real], ends, np.cumsum(lengths)


def split(text: str) -> list[list[bytes]]:
    return [line.split() for line in text.encode().split(b"\n")]


def units(texts: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(ends of the texts as counts of units, hashes, numbers of words) of the texts' units, and (ends, hashes) of leads.

    The leads of a text are the distinct hashes of its shortest runs of units that have ``LEAST_BLOCK`` words or more.
    """
    hashes, ends, text_ends = cuts([split(t) for t in texts])
    starts = np.concatenate([[0], ends[:-1]]).astype(np.int64)[: len(ends)]
    own = _runs(hashes, starts, ends)
    last = np.searchsorted(ends, text_ends, "right")
    of = np.searchsorted(text_ends, starts, "right")
    stop = np.searchsorted(ends, starts + LEAST_BLOCK) + 1
    first = np.flatnonzero(stop <= last[of])
    lead, of = _runs(own, first, stop[first]), of[first]
    order = np.lexsort((lead, of))
    lead, of = lead[order], of[order]
    new = np.ones(len(lead), bool)
    new[1:] = (lead[1:] != lead[:-1]) | (of[1:] != of[:-1])
    return last, own.view(np.int64), (ends - starts).astype(np.int32), np.searchsorted(of[new], np.arange(len(texts)), "right"), lead[new].view(np.int64)


def without(text: str, gone: list[int]) -> str:
    """The text without the units at these places."""
    lines = text.split("\n")
    parts = split(text)
    _, ends, _ = cuts([parts])
    away = np.zeros(int(ends[-1]), bool)
    for k in gone:
        away[ends[k - 1] if k else 0 : ends[k]] = True
    out, at = [], 0
    for line, words in zip(lines, parts, strict=True):
        own = away[at : at + len(words)]
        at += len(words)
        if not len(words):
            beside = [*away[max(at - 1, 0) : at], *away[at : at + 1]]
            if not (beside and all(beside)):
                out.append(line)
        elif not own.any():
            out.append(line)
        elif not own.all():
            out.append(b" ".join(w for w, x in zip(words, own, strict=True) if not x).decode())
    return "\n".join(out)


def keyed(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    return docs.withColumn("__key", F.struct(F.col(id_col).alias("id"), F.xxhash64(whole_text(text_col)).bitwiseAND(F.lit(0x7FFFFFFF)).cast("int").alias("row")))


def units_of(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """key (id and hash of the text), units (hashes), words (counts) and leads (hashes) of every row that could hold a block."""
    kind = f"struct<id:{docs.schema[id_col].dataType.simpleString()},row:int>"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in parts(batches, 1):
            last, hashes, words, lead_ends, leads = units(batch.column(1).to_pylist())
            lists = [pa.ListArray.from_arrays(pa.array(np.concatenate([[0], e]), pa.int32()), pa.array(x)) for e, x in ((last, hashes), (last, words), (lead_ends, leads))]
            yield pa.RecordBatch.from_arrays([batch.column(0), *lists], names=["key", "units", "words", "leads"]).filter(pa.array(np.diff(lead_ends, prepend=0) > 0))

    rows = keyed(docs.select(id_col, text_col), id_col, text_col).select(F.col("__key").alias("key"), whole_text(text_col).alias("text"))
    return rows.mapInArrow(run, f"key {kind}, units array<bigint>, words array<int>, leads array<bigint>")


def deletions(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """key and gone (places of the deleted units, sorted) of every document that loses some."""
    lined = cut(units_of(docs, id_col, text_col))
    # One shuffle: the holders of a hash in order of their keys, each beside the first.
    holders = Window.partitionBy("block").orderBy("key").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    leads = lined.select(F.explode("leads").alias("block"), "key").select("key", F.first("key").over(holders).alias("first"))
    pairs = cut(leads.where("key != first").distinct())
    n = pairs.count()

    def holding(side: str) -> DataFrame:
        """The documents of that side of the pairs, and few others: the rest, most of all, is not shuffled."""
        return maybe_in(lined, pairs.select(F.col(side).alias("key")), "key", n).where("__maybe").drop("__maybe")

    wanted = pairs.groupBy("first").agg(F.count(F.lit(1)).alias("n"))
    # Rows that repeat whole are one document.
    partner = holding("first").join(wanted.withColumnRenamed("first", "key"), "key").dropDuplicates(["key"]).select(F.col("key").alias("first"), "n", F.col("units").alias("other"))
    later = holding("key").join(pairs.select("key").distinct(), "key", "left_semi").dropDuplicates(["key"])
    met = lookup(pairs, partner, "first", "n", n, F.size("other"), HEAVY).join(later, "key").select("key", "words", "units", "other")

    def align(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in parts(batches, 1, 2, 3):
            gone = [common_blocks(a, b, w) for w, a, b in zip(*(batch.column(k).to_pylist() for k in (1, 2, 3)), strict=True)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(gone, pa.list_(pa.int32()))], names=["key", "gone"])

    found = met.mapInArrow(align, f"key {lined.schema['key'].dataType.simpleString()}, gone array<int>").where(F.size("gone") > 0)
    return found.groupBy("key").agg(F.array_sort(F.array_distinct(F.flatten(F.collect_list("gone")))).alias("gone"))


def without_repeats(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``docs`` with the text that is left, and __gone (places of the deleted units, null where nothing was deleted).

    Only texts that lose something, and those that the filter cannot tell from them, are shuffled and go through Python.
    """
    losing = cut(deletions(docs, id_col, text_col).select(F.col("key").alias("__key"), F.col("gone").alias("__gone")))
    told = maybe_in(keyed(docs, id_col, text_col), losing, "__key", losing.count())
    joined = told.where("__maybe").drop("__maybe").join(losing, "__key", "left").drop("__key")
    at = docs.columns.index(text_col)

    def left(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in parts(batches, at):
            rows = zip(batch.column(at).to_pylist(), batch.column(batch.num_columns - 1).to_pylist(), strict=True)
            texts = pa.array([t if g is None else without(t, g) for t, g in rows], batch.schema.field(at).type)
            yield batch.set_column(at, batch.schema.field(at), texts)

    kept = told.where("not __maybe").select(*docs.columns, F.lit(None).cast("array<int>").alias("__gone"))
    return joined.mapInArrow(left, joined.schema).unionByName(kept)


def op9_patience_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id, how many units were deleted, and the text that is left."""
    found = without_repeats(table(spark, sf_dir, "documents").select("doc_id", "text"))
    return found.select("doc_id", F.coalesce(F.size("__gone"), F.lit(0)).cast("long").alias("n_deleted"), "text")
