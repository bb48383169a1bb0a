"""Rows whose cell codes are packed into bytes, stored by column; walks and histograms over batches of them.

A stored row holds its id, its label and a byte (two beyond 8 bits) for each feature. Everything a tree needs of a row beyond
that, its rounded gradients and its leaf, is a function of these and of the nodes, so it is derived where it is asked for and kept
nowhere. What Python holds is a batch, cut so that rows x features stay bounded, and one histogram of the level.
"""

from __future__ import annotations

import contextlib
import uuid
from collections.abc import Iterable, Iterator
from itertools import chain, product

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import BinaryType

from erasegb.plans.lineage import checkpoint_dir

#: Codes that are counted at one go.
AT_ONCE = 1 << 20
#: Ids up to which a deletion is broadcast; beyond, it is joined by a shuffle. A string of some 35 bytes each.
FEW_IDS = 500_000
CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def kind(bits: int) -> np.dtype:
    return np.dtype("uint8" if bits <= 8 else "uint16" if bits <= 16 else "uint32")


def is_packed(df: DataFrame) -> bool:
    return isinstance(df.schema["codes"].dataType, BinaryType)


def stored(df: DataFrame | Iterable[DataFrame], by: str | None = None) -> tuple[DataFrame, str]:
    """``df``, written to the shared folder and read again, and where it lies; the shuffles that made it are given back.

    Of several frames of the same columns each is made, written and given back before the next is taken.
    """
    frames = iter([df] if isinstance(df, DataFrame) else df)
    first = next(frames)
    spark = first.sparkSession
    folder = f"{checkpoint_dir(spark)}/rows-{uuid.uuid4().hex}"
    before = spark.conf.get(CLEANUP, None)
    with contextlib.suppress(Exception):
        spark.conf.set(CLEANUP, "true")
    try:
        for frame in chain([first], frames):
            out = frame.write.mode("append").option("compression", "zstd")
            (out.partitionBy(by) if by else out).parquet(folder)
    finally:
        with contextlib.suppress(Exception):
            spark.conf.set(CLEANUP, before) if before is not None else spark.conf.unset(CLEANUP)
    return spark.read.schema(first.schema).parquet(folder), folder


def dropped(spark, folder: str) -> None:
    """Removes what ``stored`` wrote, once nothing reads it any more."""
    path = spark._jvm.org.apache.hadoop.fs.Path(folder)
    path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)


def packed(df: DataFrame, bits: int) -> DataFrame:
    """``df`` with its array of codes as bytes; rows must have equally many codes, all within their width."""
    if is_packed(df):
        return df
    dtype, at = kind(bits), df.columns.index("codes")
    schema = ", ".join(f"`{f.name}` {'binary' if f.name == 'codes' else f.dataType.simpleString()}" for f in df.schema)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            values = b.column(at).flatten().to_numpy(zero_copy_only=False)
            long = np.diff(b.column(at).offsets.to_numpy())
            if len(long) and ((long != long[0]).any() or len(values) and (values.min() < 0 or values.max() > np.iinfo(dtype).max)):
                raise ValueError("codes must be equally many in all rows and fit their bits")
            offsets = np.arange(len(long) + 1, dtype=np.int32) * np.int32((long[0] if len(long) else 0) * dtype.itemsize)
            data = pa.Array.from_buffers(pa.binary(), len(long), [None, pa.py_buffer(offsets.tobytes()), pa.py_buffer(values.astype(dtype).tobytes())])
            yield pa.RecordBatch.from_arrays([data if i == at else c for i, c in enumerate(b.columns)], names=b.schema.names)

    return df.mapInArrow(run, schema)


def code(place: int, bits: int) -> Column:
    """The code of one feature, of packed codes."""
    size = kind(bits).itemsize
    parts = [F.hex(F.substring("codes", place * size + 1 + j, 1)) for j in reversed(range(size))]  # the lowest byte is first
    return F.conv(F.concat(*parts), 16, 10).cast("int")


def unpacked(df: DataFrame, bits: int) -> DataFrame:
    """``df`` with its packed codes as an array."""
    if not is_packed(df):
        return df
    dtype, at = kind(bits), df.columns.index("codes")
    schema = ", ".join(f"`{f.name}` {'array<int>' if f.name == 'codes' else f.dataType.simpleString()}" for f in df.schema)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            codes = codes_of(b.column(at), dtype)
            ends = pa.array(np.arange(b.num_rows + 1, dtype=np.int32) * np.int32(codes.shape[1]))
            plain = pa.ListArray.from_arrays(ends, pa.array(codes.ravel().astype(np.int32)))
            yield pa.RecordBatch.from_arrays([plain if i == at else c for i, c in enumerate(b.columns)], names=b.schema.names)

    return df.mapInArrow(run, schema)


def codes_of(column: pa.Array, dtype: np.dtype) -> np.ndarray:
    """rows x features, of packed or of plain codes."""
    n = len(column)
    if not n:
        return np.zeros((0, 1), dtype)
    if pa.types.is_list(column.type):
        return column.flatten().to_numpy(zero_copy_only=False).reshape(n, -1)
    ends = np.frombuffer(column.buffers()[1], np.int32)[column.offset : column.offset + n + 1]
    return np.frombuffer(column.buffers()[2], np.uint8)[ends[0] : ends[-1]].view(dtype).reshape(n, -1)


def walk(codes: np.ndarray, run: np.ndarray | int, f: np.ndarray, s: np.ndarray, depth: int) -> np.ndarray:
    """The node that each row reaches in ``depth`` steps; f (-1: no split) and s by replica and node."""
    size, rows = f.shape[1], np.arange(len(codes))
    base, f, s = run * size, f.ravel(), s.ravel()
    at = np.ones(len(codes), np.int64)
    for _ in range(depth):
        k = base + at
        feature = f[k]
        right = codes[rows, np.maximum(feature, 0)] >= s[k]
        at = np.where(feature >= 0, 2 * at + right, at)
    return at


HISTOGRAM = "run int, node int, f int, cell int, n bigint, g bigint, h bigint"


#: Cells of a level's histogram that a task holds at one go, and lines that the driver gets; 24 bytes each in a task.
CELLS = 1 << 21


def replica_groups(runs: int, nodes: int, features: int, cells: int) -> list[range]:
    """The replicas in groups whose histograms of a level stay within ``CELLS``; one replica at least."""
    size = max(1, CELLS // max(1, nodes * features * cells))
    return [range(i, min(runs, i + size)) for i in range(0, runs, size)]


def histogram(rows: DataFrame, f: np.ndarray, s: np.ndarray, depth: int, bits: int, totals: bool = False, group: range | None = None) -> DataFrame:
    """run, node, f, cell, n, g, h of the nodes of a level, or their totals alone (f and cell 0); of the replicas of ``group`` alone.

    ``rows`` have codes and, for each replica r, g and h in columns ``g<r>`` and ``h<r>``, null where its bag lacks the row. A task adds up all its rows before anything is shuffled: runs x nodes x features x cells lines each at most.
    """
    low, dtype = 1 << depth, kind(bits)
    group, cells = range(len(f)) if group is None else group, 1 if totals else 1 << bits
    # The rows that still move stand in children of split nodes.
    live = np.full(f.shape, -1, np.int64)
    pairs = [(r, k) for r in group for k in range(low, 2 * low) if depth == 0 or f[r, k >> 1] >= 0]
    ends: dict[int, list[int]] = {}
    for i, (r, k) in enumerate(pairs):
        live[r, k] = i
        ends[r] = [ends.get(r, [i])[0], i + 1]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums = None
        for b in batches:
            every = codes_of(b.column(0), dtype)
            size = 1 if totals else every.shape[1]
            step = max(1, AT_ONCE // every.shape[1])
            for i, (at, r) in product(range(0, len(every), step), enumerate(group)):
                if r not in ends:
                    continue
                g, h = (b.column(1 + 2 * at + j).slice(i, step) for j in (0, 1))
                bag = np.flatnonzero(np.asarray(g.is_valid()))
                codes = every[i : i + step][bag]
                slot = live[r, walk(codes, r, f, s, depth)]
                here = np.flatnonzero(slot >= 0)
                if not len(here):
                    continue
                first, end = ends[r]
                base = (slot[here, None] - first) * size + np.arange(size)
                key = (base if totals else base * cells + codes[here]).ravel()
                if sums is None:
                    sums = np.zeros((3, len(pairs) * size * cells), np.int64)
                own = sums[:, first * size * cells : end * size * cells]  # this replica's
                own[0] += np.bincount(key, minlength=own.shape[1])
                for j, v in ((1, g), (2, h)):  # whole numbers far below 2^53: exact
                    v = v.drop_null().to_numpy()[here].astype(float)
                    own[j] += np.bincount(key, np.repeat(v, size), own.shape[1]).astype(np.int64)
        if sums is not None:
            at = np.flatnonzero(sums[0])
            rest, cell = np.divmod(at, cells)
            slot, feature = np.divmod(rest, sums.shape[1] // cells // len(pairs))
            names = np.array(pairs)[slot]
            columns = [names[:, 0].astype(np.int32), names[:, 1].astype(np.int32), feature.astype(np.int32), cell.astype(np.int32), *sums[:, at]]
            for i in range(0, len(at), 100_000):
                yield pa.RecordBatch.from_arrays([pa.array(c[i : i + 100_000]) for c in columns], names=["run", "node", "f", "cell", "n", "g", "h"])

    found = rows.select("codes", *[f"{c}{r}" for r in group for c in "gh"]).mapInArrow(run, HISTOGRAM)
    return found.groupBy("run", "node", "f", "cell").agg(*[F.sum(c).alias(c) for c in ("n", "g", "h")])


def matched(df: DataFrame, ids: DataFrame, how: str) -> DataFrame:
    """``df`` by ``how`` (left_semi, left_anti) with ids; few of them are broadcast, so that the rows stay where they are."""
    wanted = ids.select("id").distinct()
    return df.join(F.broadcast(wanted) if ids.count() <= FEW_IDS else wanted, "id", how)
