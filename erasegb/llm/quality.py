"""Operator 6: quality rules with adaptive thresholds from mergeable quantile sketches.

Every document gets whole-number measures. Per (language, source) a sketch of each measure is kept: counts of
logarithmic buckets, sixteen an octave, so a quantile is read within 1/16 of its value. Sketches merge by addition, so
they are built by one partial aggregation, kept incrementally, and merged upwards: a group below ``MIN_GROUP`` documents
takes the sketch of its language, and a language below it the sketch of all. Thresholds are outer fences,
q3 + ``REACH`` times the quartile range (at least ``SPREAD`` of the measure), so a group without outliers loses nothing.
They are joined back to the documents; no text moves.

Defined results: a null text is empty and fails the base rules; null languages and sources are groups of their own;
equal values share a bucket; repeated rows count each; an empty table gives an empty table; extra columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from erasegb.llm.common import WORD, cut, table, whole_text

SYMBOLS = r"[#*$%&|<>]"
WINDOW, MIN_GROUP, REACH = 8, 50, 3
#: Least quartile range of each measure: symbols, repeated lines and repeated words per thousand, ten times the mean word length.
SPREAD = {"symbol": 20, "dup_line": 100, "repeat_word": 60, "word_length": 15}


def repeated_words(words: Column) -> Column:
    """Words inside windows of eight words that occur twice or more: linear passes and one sort of the windows' hashes."""
    hashed = F.transform(F.sequence(F.lit(1), F.size(words) - (WINDOW - 1)), lambda i: F.xxhash64(F.slice(words, i, WINDOW)))

    def covered(hashes: Column) -> Column:
        ordered = F.array_sort(F.transform(hashes, lambda h, i: F.struct(h.alias("h"), i.alias("i"))))
        twin = lambda x, y: F.coalesce(x["h"] == y["h"], F.lit(False))
        both = F.transform(F.array(ordered), lambda o: F.transform(F.filter(o, lambda x, i: twin(x, F.get(o, i - 1)) | twin(x, F.get(o, i + 1))), lambda x: x["i"]))
        places = F.transform(both, lambda p: F.array_sort(p))
        widths = F.transform(places, lambda p: F.aggregate(p, F.struct(F.lit(-WINDOW).alias("last"), F.lit(0).alias("n")), lambda a, x: F.struct(x.alias("last"), (a["n"] + F.least(F.lit(WINDOW), x - a["last"])).alias("n")), lambda a: a["n"]))
        return F.element_at(widths, 1)

    counted = F.transform(F.array(hashed), lambda h: F.when(F.size(F.array_distinct(h)) == F.size(h), F.lit(0)).otherwise(covered(h)))
    return F.when(F.size(words) >= WINDOW, F.element_at(counted, 1)).otherwise(F.lit(0)).cast("long")


def measures(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, lang, source and the whole-number measures of every text."""
    text = whole_text(text_col)
    base = docs.select(F.col(id_col).alias("doc_id"), "lang", "source", text.alias("__t")).withColumn("__w", F.regexp_extract_all("__t", F.lit(WORD), F.lit(0)))
    lines = F.transform(F.array(F.filter(F.split("__t", "\n"), lambda x: F.regexp_like(x, F.lit(WORD)))), lambda x: F.struct(F.size(x).alias("n"), F.size(F.array_distinct(x)).alias("d")))
    base = base.withColumns({"__l": F.element_at(lines, 1), "n_repeat_words": repeated_words(F.col("__w"))})
    return base.select(
        "doc_id", "lang", "source", F.size("__w").cast("long").alias("n_words"),
        F.aggregate("__w", F.lit(0).cast("long"), lambda a, w: a + F.length(w)).alias("word_chars"),
        F.regexp_count("__t", F.lit(SYMBOLS)).cast("long").alias("n_symbols"),
        (F.col("__l.n") - F.col("__l.d")).cast("long").alias("n_dup_lines"), F.col("__l.n").cast("long").alias("n_lines"), "n_repeat_words",
    )


def with_rates(m: DataFrame) -> DataFrame:
    rate = lambda a, b: F.floor(F.expr(f"{a} div greatest({b}, 1)"))
    return m.withColumns({
        "symbol": rate("1000 * n_symbols", "word_chars"), "dup_line": rate("1000 * n_dup_lines", "n_lines"),
        "repeat_word": rate("1000 * n_repeat_words", "n_words"), "word_length": rate("10 * word_chars", "n_words"),
        "base_failed": (F.col("n_words") < 20) | (100 * F.col("n_repeat_words") > 30 * F.col("n_words")),
    })


def bucket_floor(v: Column) -> Column:
    """Least value of the bucket of v: v itself below 32, then sixteen buckets an octave."""
    cell = F.pow(F.lit(2.0), F.greatest(F.length(F.bin(v)) - 5, F.lit(0)))
    return (F.floor(v / cell) * cell).cast("long")


def sketches(rated: DataFrame) -> DataFrame:
    """lang, source, measure, value, n: the mergeable sketch, over documents that have words."""
    pairs = F.explode(F.array(*[F.struct(F.lit(k).alias("measure"), bucket_floor(F.col(k)).alias("value")) for k in SPREAD])).alias("p")
    return rated.where("n_words > 0").select("lang", "source", pairs).groupBy("lang", "source", "p.measure", "p.value").agg(F.count(F.lit(1)).alias("n"))


def merged(sketch: DataFrame, keys: list[str]) -> DataFrame:
    return sketch.groupBy(*keys, "measure", "value").agg(F.sum("n").alias("n"))


def fences(sketch: DataFrame, keys: list[str]) -> DataFrame:
    """keys, size and a low and a high fence for each measure."""
    by = [*keys, "measure"]
    running = W.partitionBy(*by).orderBy("value").rowsBetween(W.unboundedPreceding, 0)
    line = sketch.withColumns({"run": F.sum("n").over(running), "all": F.sum("n").over(W.partitionBy(*by))})
    at = lambda q: F.min(F.when(4 * F.col("run") >= q * F.col("all"), F.col("value")))
    quartiles = line.groupBy(*by).agg(F.first("all").alias("size"), at(1).alias("q1"), at(3).alias("q3"))
    least = F.element_at(F.create_map(*[F.lit(x) for kv in SPREAD.items() for x in kv]), F.col("measure"))
    reach = REACH * F.greatest(F.col("q3") - F.col("q1"), least)
    ends = quartiles.select(*by, "size", (F.col("q1") - reach).alias("low"), (F.col("q3") + reach).alias("high"))
    return ends.groupBy(*keys).agg(F.max("size").alias("size"), *[F.max(F.when(F.col("measure") == k, F.col(e))).alias(f"{k}_{e}") for k in SPREAD for e in ("low", "high")])


def thresholds(sketch: DataFrame) -> DataFrame:
    """The fences of every (lang, source), taken from the smallest merged sketch that is large enough."""
    ends = [f"{k}_{e}" for k in SPREAD for e in ("low", "high")]
    own, lang = fences(sketch, ["lang", "source"]), fences(merged(sketch, ["lang"]), ["lang"])
    every = fences(merged(sketch.withColumn("__all", F.lit(1)), ["__all"]), ["__all"]).drop("__all")
    named = lambda d, p: d.select(*[F.col(c).alias(f"{p}_{c}") for c in d.columns])
    joined = own.join(named(lang, "l"), F.col("lang").eqNullSafe(F.col("l_lang"))).join(F.broadcast(named(every, "e")), F.lit(True), "left")
    pick = lambda c: F.when(F.col("size") >= MIN_GROUP, F.col(c)).when(F.col("l_size") >= MIN_GROUP, F.col(f"l_{c}")).otherwise(F.col(f"e_{c}"))
    return joined.select(F.col("lang").alias("__lang"), F.col("source").alias("__source"), *[pick(c).alias(f"__{c}") for c in ends])


def quality_rules(docs: DataFrame) -> DataFrame:
    """One row per document with measures, base_failed and kept (base rules and adaptive fences both hold)."""
    rated = cut(with_rates(measures(docs)))
    limits = thresholds(sketches(rated))
    fine = F.col("word_length") >= F.col("__word_length_low")
    for k in SPREAD:
        fine &= F.col(k) <= F.col(f"__{k}_high")
    joined = rated.join(limits, F.col("lang").eqNullSafe(F.col("__lang")) & F.col("source").eqNullSafe(F.col("__source")), "left")
    return joined.withColumn("kept", ~F.col("base_failed") & F.coalesce(fine, F.lit(False)))


def op6_adaptive_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality_rules(table(spark, sf_dir, "documents")).select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept")


_RATES = """
WITH d AS (
  SELECT doc_id, lang, source, regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+') AS w,
         len(regexp_extract_all(coalesce(text, ''), '[#*$%&|<>]')) AS n_symbols,
         list_filter(string_split(coalesce(text, ''), chr(10)), lambda x: regexp_matches(x, '[^\\x20\\x09-\\x0D]')) AS l FROM documents),
p AS (SELECT row_number() OVER () AS r, * FROM d),
g AS (SELECT r, unnest(range(1, len(w) - 6)) AS i, w FROM p WHERE len(w) >= 8),
h AS (SELECT r, i, w[i:i + 7] AS h FROM g),
e AS (SELECT r, i FROM (SELECT r, i, count(*) OVER (PARTITION BY r, h) AS c FROM h) WHERE c > 1),
n AS (SELECT r, count(DISTINCT k) AS n FROM (SELECT r, unnest(range(i, i + 8)) AS k FROM e) GROUP BY r),
m AS (
  SELECT doc_id, lang, source, len(w)::BIGINT AS n_words, list_aggregate(list_transform(w, lambda x: length(x)) || [0], 'sum')::BIGINT AS word_chars,
         n_symbols::BIGINT AS n_symbols, (len(l) - len(list_distinct(l)))::BIGINT AS n_dup_lines, len(l)::BIGINT AS n_lines,
         coalesce(n.n, 0)::BIGINT AS n_repeat_words FROM p LEFT JOIN n USING (r)),
rated AS (
  SELECT *, 1000 * n_symbols // greatest(word_chars, 1) AS symbol, 1000 * n_dup_lines // greatest(n_lines, 1) AS dup_line,
         1000 * n_repeat_words // greatest(n_words, 1) AS repeat_word, 10 * word_chars // greatest(n_words, 1) AS word_length,
         n_words < 20 OR 100 * n_repeat_words > 30 * n_words AS base_failed FROM m),
b AS (
  SELECT lang, source, measure, v // (1 << greatest(length(bin(v)) - 5, 0)) * (1 << greatest(length(bin(v)) - 5, 0)) AS v
  FROM (UNPIVOT (SELECT lang, source, symbol, dup_line, repeat_word, word_length FROM rated WHERE n_words > 0)
        ON symbol, dup_line, repeat_word, word_length INTO NAME measure VALUE v)),
f AS (
  SELECT lang, source, GROUPING(lang, source) AS lvl, measure, count(*) AS size, quantile_disc(v, 0.25) AS q1, quantile_disc(v, 0.75) AS q3
  FROM b GROUP BY GROUPING SETS ((lang, source, measure), (lang, measure), (measure))),
x AS (
  SELECT lang, source, lvl, measure, size, q1 - 3 * greatest(q3 - q1, s) AS low, q3 + 3 * greatest(q3 - q1, s) AS high FROM f
  JOIN (VALUES ('symbol', 20), ('dup_line', 100), ('repeat_word', 60), ('word_length', 15)) AS y(name, s) ON measure = name),
t AS (
  SELECT o.lang, o.source, o.measure,
         CASE WHEN o.size >= 50 THEN o.low WHEN l.size >= 50 THEN l.low ELSE e.low END AS low,
         CASE WHEN o.size >= 50 THEN o.high WHEN l.size >= 50 THEN l.high ELSE e.high END AS high
  FROM x o JOIN x l ON o.lvl = 0 AND l.lvl = 1 AND o.measure = l.measure AND o.lang IS NOT DISTINCT FROM l.lang
  JOIN x e ON e.lvl = 3 AND e.measure = o.measure)
"""
ORACLE = _RATES + """
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed,
       NOT base_failed AND coalesce(symbol <= a.high AND dup_line <= c.high AND repeat_word <= q.high AND word_length BETWEEN k.low AND k.high, false) AS kept
FROM rated r
LEFT JOIN t a ON a.measure = 'symbol' AND a.lang IS NOT DISTINCT FROM r.lang AND a.source IS NOT DISTINCT FROM r.source
LEFT JOIN t c ON c.measure = 'dup_line' AND c.lang IS NOT DISTINCT FROM r.lang AND c.source IS NOT DISTINCT FROM r.source
LEFT JOIN t q ON q.measure = 'repeat_word' AND q.lang IS NOT DISTINCT FROM r.lang AND q.source IS NOT DISTINCT FROM r.source
LEFT JOIN t k ON k.measure = 'word_length' AND k.lang IS NOT DISTINCT FROM r.lang AND k.source IS NOT DISTINCT FROM r.source
"""
