"""Operator 2: secret scans with corpus-wide ownership frequency.

Patterns give candidate spans in every whole text. A value's SHA-256 is counted over the corpus by distinct repositories
(documents) and owners (sources): a value that three or more owners or ten or more repositories hold is a widely copied
example, another value of a single owner is owner-specific and live-looking, others are shared. Spans of the base kinds stay whatever the count; the
``token`` kind (long mixed-case tokens with digits, which prose also holds) adds a span only where the value is live-looking.

The position of each match comes from the lengths of the pieces between matches, summed by a window over the few
matches of a document; texts never move, only values' hashes and positions do. Counting is partial before each shuffle,
so a value held by a third of all rows costs one row for each task; the join with the counts has one row per value on one
side; values of very many rows are looked up by a bounded broadcast.

Defined results: a null text is empty; a document without spans has zero counts, the hash of the empty string and empty
spans; repeated rows give repeated results; a null source is one owner; an empty table gives an empty table.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from erasegb.llm.common import cut, lookup, table, whole_text

#: In the order in which spans of equal start are listed.
KINDS = {
    "assign": r"""([Pp][Aa][Ss][Ss][Ww][Oo][Rr][Dd]|[Pp][Aa][Ss][Ss][Ww][Dd]|[Ss][Ee][Cc][Rr][Ee][Tt]|[Tt][Oo][Kk][Ee][Nn]|[Aa][Pp][Ii]_?[Kk][Ee][Yy])["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""",
    "access": r"(AKIA)([A-Z0-9]{12,})",
    "hex": r"()([0-9a-f]{32,})",
    "token": r"()([A-Za-z0-9_]{20,})",
}
WIDE_OWNERS, WIDE_REPOSITORIES, LEAST_ASSIGNED = 3, 10, 8


def matches(docs: DataFrame, id_col: str, text_col: str, owner_col: str) -> DataFrame:
    """One row per candidate span: id, row (tells rows of one id apart), kind order, kind, start, end, hash, owner."""
    base = docs.select(F.col(id_col).alias("id"), F.col(owner_col).alias("owner"), whole_text(text_col).alias("t"))
    each = []
    for k, (kind, pattern) in enumerate(KINDS.items()):
        p = F.lit(pattern)
        gaps = F.transform(F.split("t", pattern, -1), lambda x: F.length(x))
        whole, value = F.regexp_extract_all("t", p, F.lit(0)), F.regexp_extract_all("t", p, F.lit(2))
        spans = F.transform(F.arrays_zip(gaps.alias("gap"), whole.alias("whole"), value.alias("value")), lambda x, i: F.struct(F.lit(k).alias("kind"), i.alias("at"), x["gap"].alias("gap"), F.length(x["whole"]).alias("long"), x["value"].alias("value")))
        each.append(F.when(F.regexp_like("t", p), F.filter(spans, lambda x: x["long"].isNotNull())))
    empty = F.expr("CAST(array() AS ARRAY<STRUCT<kind:INT,at:INT,gap:INT,long:INT,value:STRING>>)")
    listed = base.select("id", F.xxhash64("t").alias("row"), "owner", F.explode(F.concat(*[F.coalesce(x, empty) for x in each])).alias("m")).select("id", "row", "owner", "m.*")
    before = W.partitionBy("id", "row", "kind", "owner").orderBy("at").rowsBetween(W.unboundedPreceding, 0)
    placed = listed.dropDuplicates(["id", "row", "kind", "owner", "at"]).withColumn("end", F.sum(F.col("gap") + F.col("long")).over(before))
    value = F.col("value")
    mixed = F.regexp_like(value, F.lit("[a-z]")) & F.regexp_like(value, F.lit("[A-Z]")) & F.regexp_like(value, F.lit("[0-9]"))
    sound = F.when(F.col("kind") == 0, F.length(value) >= LEAST_ASSIGNED).when(F.col("kind") == 3, mixed).otherwise(True)
    return placed.where(sound).select("id", "row", "owner", "kind", (F.col("end") - F.col("long")).alias("start"), "end", F.sha2(value, 256).alias("hash"))


def ownership(found: DataFrame) -> DataFrame:
    """hash, repositories, owners, occurrences and class of every value, aggregated over the corpus in three partial steps."""
    owned = found.groupBy("hash", "owner", "id").agg(F.count(F.lit(1)).alias("n")).groupBy("hash", "owner").agg(F.count(F.lit(1)).alias("r"), F.sum("n").alias("n"))
    counts = owned.groupBy("hash").agg(F.sum("r").alias("repositories"), F.count(F.lit(1)).alias("owners"), F.sum("n").alias("occurrences"))
    return counts.withColumn("class", F.when((F.col("owners") >= WIDE_OWNERS) | (F.col("repositories") >= WIDE_REPOSITORIES), "example").when(F.col("owners") == 1, "live").otherwise("shared"))


def scan(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", owner_col: str = "source") -> DataFrame:
    """One row per row of ``docs``: its id, counts by kind, span strings and the numbers of live-looking and copied values."""
    found = cut(matches(docs, id_col, text_col, owner_col))
    judged = lookup(found, ownership(found), "hash", "occurrences", found.count()).where("kind < 3 or class = 'live'")
    names = F.element_at(F.array(*[F.lit(k) for k in KINDS]), F.col("kind") + 1)
    span = F.struct("start", "kind", F.concat_ws(":", names, "start", "end").alias("text"))
    listed = judged.groupBy("id", "row").agg(
        F.sort_array(F.collect_set(F.when(F.col("kind") < 3, span))).alias("base"), F.sort_array(F.collect_set(span)).alias("every"),
        F.collect_set(F.when(F.col("class") == "live", span)).alias("live"), F.collect_set(F.when(F.col("class") == "example", span)).alias("copied"),
    )
    of = lambda k: F.coalesce(F.size(F.filter("base", lambda x: x["kind"] == k)), F.lit(0)).cast("long")
    said = lambda c: F.coalesce(F.array_join(F.col(f"{c}.text"), ","), F.lit(""))
    size = lambda c: F.coalesce(F.size(c), F.lit(0)).cast("long")
    rows = docs.select(F.col(id_col).alias("id"), F.xxhash64(whole_text(text_col)).alias("row"))
    joined = rows.join(listed, (rows["id"].eqNullSafe(listed["id"])) & (rows["row"] == listed["row"]), "left").select(rows["id"], "base", "every", "live", "copied")
    return joined.select(F.col("id").alias(id_col), of(0).alias("n_assign"), of(1).alias("n_access"), of(2).alias("n_hex"), F.sha2(said("base"), 256).alias("base_sha256"), said("every").alias("spans"), size("live").alias("n_live"), size("copied").alias("n_copied"))


def op2_ownership_secrets(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scan(table(spark, sf_dir, "documents"))


def _oracle() -> str:
    listed = " UNION ALL ".join(
        f"SELECT r, {k} AS kind, unnest(range(1, len(w) + 1)) AS pos, unnest(list_transform(g[1:len(w)], lambda x: length(x))) AS gap, unnest(list_transform(w, lambda x: length(x))) AS long, unnest(v) AS value FROM ("
        f"SELECT r, regexp_extract_all(t, $p${p}$p$, 0) AS w, regexp_extract_all(t, $p${p}$p$, 2) AS v, regexp_split_to_array(t, $p${p}$p$) AS g FROM d) WHERE len(w) > 0"
        for k, p in enumerate(KINDS.values())
    )
    return f"""
WITH d AS (SELECT row_number() OVER () AS r, doc_id, source, coalesce(text, '') AS t FROM documents),
m AS ({listed}),
p AS (SELECT *, sum(gap + long) OVER (PARTITION BY r, kind ORDER BY pos ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS e FROM m),
f AS (SELECT r, kind, (e - long)::BIGINT AS s, e::BIGINT AS e, sha256(value) AS h, ['assign', 'access', 'hex', 'token'][kind + 1] || ':' || (e - long)::BIGINT || ':' || e::BIGINT AS span
      FROM p WHERE CASE kind WHEN 0 THEN length(value) >= 8
        WHEN 3 THEN regexp_matches(value, '[a-z]') AND regexp_matches(value, '[A-Z]') AND regexp_matches(value, '[0-9]') ELSE true END),
o AS (SELECT h, count(DISTINCT coalesce(source, chr(0))) AS owners, count(DISTINCT (coalesce(source, chr(0)), doc_id)) AS repositories FROM f JOIN d USING (r) GROUP BY h),
c AS (SELECT *, owners >= {WIDE_OWNERS} OR repositories >= {WIDE_REPOSITORIES} AS copied FROM o),
j AS (SELECT * FROM f JOIN c USING (h) WHERE kind < 3 OR owners = 1 AND NOT copied),
a AS (SELECT r, count(*) FILTER (kind = 0) AS n0, count(*) FILTER (kind = 1) AS n1, count(*) FILTER (kind = 2) AS n2,
      coalesce(string_agg(span, ',' ORDER BY s, kind) FILTER (kind < 3), '') AS base, string_agg(span, ',' ORDER BY s, kind) AS spans,
      count(*) FILTER (owners = 1 AND NOT copied) AS live, count(*) FILTER (copied) AS copied FROM j GROUP BY r)
SELECT doc_id, coalesce(n0, 0)::BIGINT AS n_assign, coalesce(n1, 0)::BIGINT AS n_access, coalesce(n2, 0)::BIGINT AS n_hex, sha256(coalesce(base, '')) AS base_sha256,
       coalesce(spans, '') AS spans, coalesce(live, 0)::BIGINT AS n_live, coalesce(copied, 0)::BIGINT AS n_copied FROM d LEFT JOIN a USING (r)
"""


ORACLE = _oracle()
