"""Helpers shared by the corpus operators: words, row keys, lineage cuts and skew-safe lookups."""

from __future__ import annotations

import tempfile
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: A word: a maximal run of anything but ASCII white space.
WORD = r"[^\x20\x09-\x0D]+"
#: A key is hot when it holds more than one row in this many; so at most this many keys are hot.
HOT_SHARE = 200
#: Into how many parts the rows of a hot key with a large value are dealt.
SALTS = 32
#: Bits of a bitmap; bits for each key that a filter holds; most bitmaps of a filter (8 MB).
BITMAP, BITS_A_KEY, MOST_BITMAPS = 1 << 15, 16, 1 << 11
#: Bytes of text (or of list entries, eight bytes each) that a Python worker takes up at one go, unless one row holds more.
PART = 1 << 20


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def whole_text(name: str = "text") -> Column:
    """The text, null read as empty."""
    return F.coalesce(F.col(name).cast("string"), F.lit(""))


def parts(batches: Iterator[pa.RecordBatch], *at: int, most: int = PART) -> Iterator[pa.RecordBatch]:
    """The batches in slices of at most so many bytes in the columns ``at`` (strings or lists), or of one row that holds more.

    A batch has up to 10,000 rows, and words as Python objects take some twenty times the bytes of their text.
    """
    for batch in batches:
        long = np.zeros(batch.num_rows, np.int64)
        for column in map(batch.column, at):
            listed = pa.types.is_list(column.type)
            held = pc.list_value_length(column) if listed else pc.binary_length(column)
            long += held.fill_null(0).to_numpy(zero_copy_only=False) * (8 if listed else 1)
        ends, i = np.cumsum(long), 0
        while i < len(long):
            j = max(i + 1, int(np.searchsorted(ends, ends[i] - long[i] + most, "right")))
            yield batch.slice(i, j - i)
            i = j


def n_words(text: Column) -> Column:
    return F.regexp_count(text, F.lit(WORD)).cast("long")


def ensure_checkpoint_dir(spark: SparkSession) -> str:
    """The shared folder that the cluster names; one of our own only where none is set, as in tests."""
    sc = spark.sparkContext
    named = spark.conf.get("spark.checkpoint.dir", None)
    if sc.getCheckpointDir() is None:
        sc.setCheckpointDir(named or tempfile.mkdtemp(prefix="erasegb-checkpoint-"))
    return named or sc.getCheckpointDir()


def cut(df: DataFrame) -> DataFrame:
    """Cuts the lineage with a checkpoint in the shared folder, so that lost executors cost no earlier work."""
    ensure_checkpoint_dir(df.sparkSession)
    return df.checkpoint(eager=True)


def maybe_in(rows: DataFrame, keys: DataFrame, key: str, n: int) -> DataFrame:
    """``rows`` with ``__maybe``: false only where none of the ``n`` keys (``keys``, column ``key``) is the row's.

    A hash of the key marks one bit of a filter of bounded size, which is broadcast: rows of which that bit is off need no shuffle
    to be told from the others. With very many keys more bits are on, and more rows go the long way.
    """
    bitmaps = max(1, min(MOST_BITMAPS, -(-n * BITS_A_KEY // BITMAP)))
    bit = F.pmod(F.xxhash64(key), F.lit(bitmaps * BITMAP))
    held = keys.select(bit.alias("__bit")).groupBy(F.expr(f"cast(__bit div {BITMAP} as int)").alias("__map")).agg(F.bitmap_construct_agg(F.col("__bit") % BITMAP).alias("__bits"))
    at = rows.withColumn("__bit", bit).withColumn("__map", F.expr(f"cast(__bit div {BITMAP} as int)")).join(F.broadcast(held), "__map", "left")
    byte = F.conv(F.hex(F.expr(f"substring(__bits, cast(__bit % {BITMAP} div 8 as int) + 1, 1)")), 16, 10).cast("int")
    on = F.expr("shiftright(__byte, cast(__bit % 8 as int)) % 2 = 1")
    return at.withColumn("__byte", byte).withColumn("__maybe", F.coalesce(on, F.lit(False))).select(*rows.columns, "__maybe")


def lookup(rows: DataFrame, values: DataFrame, key: str, count: str, total: int, weight: Column | None = None, heavy: int = 0) -> DataFrame:
    """Left join of ``rows`` with ``values`` (one row per key, ``count`` = rows that hold it) that no hot key can stall.

    Keys of more than ``total / HOT_SHARE`` rows go by a broadcast of at most ``HOT_SHARE`` rows, by construction of
    the threshold; the others by a shuffle in which no key exceeds that share. Where a value can be large, ``weight`` measures
    it: hot values of more than ``heavy`` are not broadcast but dealt ``SALTS`` times. ``key`` must not be null.
    """
    bar = max(1, total // HOT_SHARE)
    kept = [c for c in values.columns if c != key]
    light = F.lit(True) if weight is None else weight <= heavy
    hot = values.where(F.col(count) > bar).withColumn("__light", light)
    cold = values.where(F.col(count) <= bar)
    if weight is None:
        seen = rows.join(F.broadcast(hot.limit(HOT_SHARE)), key, "left")
        by_key = seen.where("__light is null").drop("__light", *kept).join(cold, key, "left")
        return seen.where("__light").drop("__light").unionByName(by_key)
    seen = rows.join(F.broadcast(hot.select(key, "__light").limit(HOT_SHARE)), key, "left")
    by_hot = seen.where("__light").drop("__light").join(F.broadcast(hot.where("__light").drop("__light").limit(HOT_SHARE)), key)
    salted = seen.where("not __light").drop("__light").withColumn("__salt", F.pmod(F.xxhash64(*rows.columns), F.lit(SALTS)))
    dealt = hot.where("not __light").drop("__light").withColumn("__salt", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(SALTS - 1).cast("long"))))
    by_salt = salted.join(dealt, [key, "__salt"]).drop("__salt")
    return by_hot.unionByName(by_salt).unionByName(seen.where("__light is null").drop("__light").join(cold, key, "left"))
