"""Operator 10: mixing sources to target weights by capped water-filling.

Every source gets a share of the words by its weight, never more than ``max_epochs`` times its own words; what a capped
source cannot take is reshared among the others by weight until no source is above its cap. The fixed point is solved in
one pass over the table of sources: in order of cap / weight the capped sources are a prefix, so running sums give the
common level. Documents are then taken a whole number of times, and once more for the fractional epoch: in each source
the documents are ranked by descending size class and seeded hash, and rank k is taken when floor(k f + 1/2) steps up.
The surplus stays below half of the largest document of the source, whatever its size.

Ranks come from two levels, so no task sees a whole source: rows are dealt by (source, size class, hash bucket), counted
per such stratum (pre-aggregated), and the running count of the strata of a source, a small table, is added to the rank
inside the stratum.

Defined results: a null text has size 0; a row with a null id is drawn by its text; a null source is a source of its own and the last; documents of size 0 take
nothing; repeated rows are rows of their own; an empty table gives an empty table; extra columns survive, in ``sampled`` under
their own names whatever these are, in ``mix`` as ``<name>_given`` where they clash with a measure.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from erasegb.llm.common import cut, n_words, table, whole_text

WEIGHTS = (3, 1, 2)
TOTAL_SHARE, MAX_EPOCHS, SEED = 1.5, 2, 20
MEASURES = ("size", "source_size", "target", "taken")
#: Least bits of the hash bucket; rows of the table above which it has more, so that a stratum does not grow with the data.
BUCKET_BITS, BUCKET_ROWS = 6, 100_000


def size_class(size: Column) -> Column:
    """Grows with the size, eight classes an octave: integer arithmetic only."""
    octave = F.length(F.bin(size)) - 1
    fine = F.expr("0").cast("long") + F.floor(size / F.pow(F.lit(2.0), octave - 3)) - 8
    return F.when(size < 16, size).otherwise(octave * 8 + fine).cast("long")


def row_key(id_col: str, text_col: str) -> Column:
    """What a row is drawn by: its id, or the hash of its text where the id is null."""
    return F.coalesce(F.col(id_col).cast("string"), F.concat(F.lit("null:"), F.xxhash64(whole_text(text_col)).cast("string")))


def drawn(key: Column, seed: int) -> Column:
    """A seeded whole number of 60 bits."""
    return F.conv(F.substring(F.md5(F.concat(F.lit(f"{seed}:"), key.cast("string"))), 1, 15), 16, 10).cast("long")


def source_targets(sized: DataFrame, weights: Sequence[float], share: float, epochs: float) -> DataFrame:
    """One row per source: __null, __source, source_size, target. ``sized`` has __null, __source and __size."""
    every = W.orderBy("__null", "__source")
    sums = sized.groupBy("__null", "__source").agg(F.sum("__size").alias("source_size"))
    weight = F.element_at(F.array(*[F.lit(float(w)) for w in weights]), ((F.row_number().over(every) - 1) % len(weights) + 1).cast("int"))
    line = sums.withColumn("__w", weight).withColumn("__cap", F.lit(float(epochs)) * F.col("source_size"))
    before = W.orderBy(F.col("__cap") / F.col("__w"), "__null", "__source").rowsBetween(W.unboundedPreceding, -1)
    whole = W.partitionBy().rowsBetween(W.unboundedPreceding, W.unboundedFollowing)
    rest = lambda c: F.sum(c).over(whole) - F.coalesce(F.sum(c).over(before), F.lit(0.0))
    level = (F.lit(float(share)) * F.sum("source_size").over(whole) - F.coalesce(F.sum("__cap").over(before), F.lit(0.0))) / rest("__w")
    # The level rises while the next source in this order is capped by it and falls after: the fixed point is its maximum.
    line = line.withColumn("__level", level).withColumn("__at", F.max("__level").over(whole))
    goal = F.least("__cap", F.col("__w") * F.col("__at"))
    return line.select("__null", "__source", "source_size", goal.alias("target"))


def sized(docs: DataFrame, id_col: str, text_col: str, source_col: str, seed: int) -> DataFrame:
    """``docs`` with what the mix goes by: __size, __class, __null, __source, __draw."""
    found = docs.withColumns({"__size": n_words(whole_text(text_col)), "__null": F.col(source_col).isNull(), "__source": F.coalesce(F.col(source_col).cast("string"), F.lit("")), "__draw": drawn(row_key(id_col, text_col), seed)})
    return found.withColumn("__class", size_class(F.col("__size")))


def placed(rows: DataFrame, id_col: str, weights: Sequence[float], share: float, epochs: float) -> DataFrame:
    """sized() rows with __source_size, __target, __taken (words taken, repeats counted) and __times."""
    narrow = cut(rows.select("__size", "__null", "__source", "__draw", "__class"))
    # A stratum holds a bounded part of the rows, whatever their number.
    bits = max(BUCKET_BITS, (narrow.count() // BUCKET_ROWS).bit_length())
    bucket = F.shiftright("__draw", 60 - bits)
    targets = source_targets(narrow, weights, share, epochs)
    stratum = ["__null", "__source", "__class", "__bucket"]
    strata = narrow.withColumn("__bucket", bucket).groupBy(*stratum).agg(F.count(F.lit(1)).alias("__n"))
    ahead = W.partitionBy("__null", "__source").orderBy(F.desc("__class"), "__bucket").rowsBetween(W.unboundedPreceding, -1)
    strata = strata.withColumn("__ahead", F.coalesce(F.sum("__n").over(ahead), F.lit(0))).drop("__n")
    strata = strata.join(targets.withColumnsRenamed({"source_size": "__source_size", "target": "__target"}), ["__null", "__source"])
    within = F.row_number().over(W.partitionBy(*stratum).orderBy(F.desc("__size"), "__draw", id_col))
    ranked = rows.withColumn("__bucket", bucket).withColumn("__rank", within).join(strata, stratum)
    epoch = F.when(F.col("__source_size") > 0, F.col("__target") / F.col("__source_size")).otherwise(F.lit(0.0))
    ranked = ranked.withColumns({"__whole": F.floor(epoch), "__part": epoch - F.floor(epoch), "__k": (F.col("__rank") + F.col("__ahead")).cast("double")})
    step = lambda k: F.floor(k * F.col("__part") + 0.5)
    times = F.col("__whole") + step(F.col("__k")) - step(F.col("__k") - 1.0)
    return ranked.withColumns({"__taken": (F.col("__size") * times).cast("long"), "__times": times.cast("int")}).drop(*stratum, "__draw", "__ahead", "__rank", "__whole", "__part", "__k")


def mix(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", weights: Sequence[float] = WEIGHTS, share: float = TOTAL_SHARE, epochs: float = MAX_EPOCHS, seed: int = SEED) -> DataFrame:
    """All rows and columns of ``docs`` with size, source_size, target, taken (words taken, repeats counted) and __times.

    Columns of ``docs`` that have one of the four names are kept as ``<name>_given``.
    """
    found = placed(sized(docs, id_col, text_col, source_col, seed), id_col, weights, share, epochs)
    found = found.withColumnsRenamed({c: f"{c}_given" for c in MEASURES if c in docs.columns})
    return found.withColumnsRenamed({f"__{c}": c for c in MEASURES})


def sampled(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", weights: Sequence[float] = WEIGHTS, share: float = TOTAL_SHARE, epochs: float = MAX_EPOCHS, seed: int = SEED) -> DataFrame:
    """The mixed table: the columns of ``docs`` as they are, each row as often as it is taken; rows without words go."""
    found = placed(sized(docs, id_col, text_col, source_col, seed), id_col, weights, share, epochs)
    return found.where("__taken > 0").withColumn("__copy", F.explode(F.sequence(F.lit(1), F.col("__times")))).select(*docs.columns)


def op10_capped_water_filling(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = sized(table(spark, sf_dir, "documents").select("doc_id", "text", "source"), "doc_id", "text", "source", SEED)
    found = placed(cut(rows.drop("text", "source")), "doc_id", WEIGHTS, TOTAL_SHARE, MAX_EPOCHS)
    return found.select("doc_id", *[F.col(f"__{c}").alias(c) for c in MEASURES])


ORACLE = """
WITH d AS (
  SELECT doc_id, source, len(regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+'))::BIGINT AS size,
         ('0x' || substr(md5('20:' || doc_id::VARCHAR), 1, 15))::BIGINT AS draw FROM documents),
s AS (
  SELECT source, sum(size)::BIGINT AS source_size, row_number() OVER (ORDER BY source NULLS LAST) AS pos FROM d GROUP BY source),
w AS (SELECT *, CAST([3, 1, 2][((pos - 1) % 3) + 1] AS DOUBLE) AS w, 2e0 * source_size AS cap FROM s),
l AS (
  SELECT *, (1.5e0 * sum(source_size) OVER () - coalesce(sum(cap) OVER b, 0e0)) / (sum(w) OVER () - coalesce(sum(w) OVER b, 0e0)) AS level
  FROM w WINDOW b AS (ORDER BY cap / w, pos ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
t AS (
  SELECT source, source_size, least(cap, w * (SELECT max(level) FROM l)) AS target FROM l),
c AS (
  SELECT *, CASE WHEN size < 16 THEN size ELSE (length(bin(size)) - 1) * 8 + (size >> (length(bin(size)) - 4)) - 8 END AS class FROM d),
k AS (
  SELECT c.doc_id, size, source_size, target, CASE WHEN source_size > 0 THEN target / source_size ELSE 0e0 END AS epoch,
         row_number() OVER (PARTITION BY c.source ORDER BY class DESC, draw >> 54, size DESC, draw, doc_id)::DOUBLE AS k
  FROM c JOIN t ON c.source IS NOT DISTINCT FROM t.source)
SELECT doc_id, size, source_size, target,
       (size * (floor(epoch) + floor(k * (epoch - floor(epoch)) + 0.5e0) - floor((k - 1e0) * (epoch - floor(epoch)) + 0.5e0)))::BIGINT AS taken
FROM k
"""
