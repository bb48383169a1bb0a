"""Operator 4: token counts kept as delta-maintained rollups.

A change says what a document counted before and what it counts now: an insert has no before, a delete no after, a
revision both (its source or language may differ too). A batch of changes becomes signed sums by source, language and
tokenizer version, aggregated in part by each task before the shuffle; totals are the sums of the committed batches, so
nothing counted earlier is read again. A batch is committed in two steps in one folder: its deltas are written to a place
named after it (written anew if an earlier try broke off), then its commit mark. Readers see deltas of marked batches
alone, and a batch that is marked is not applied again, so replays and retries change nothing. ``compact`` folds the marked
batches into one base under the same rule.

Counts come from ``TOKENIZERS``, versions whose rules Spark evaluates natively: ``words-1`` counts runs of anything but ASCII
white space; ``words-2`` splits off ASCII punctuation, every mark being a token.

Defined results: a null text counts 0 tokens; null sources and languages are groups of their own; a change that comes twice
in a batch (same id and tokenizer, equal columns) counts once; groups whose documents and tokens are all gone are left
out; an empty batch is marked and changes nothing; extra columns are ignored.
"""

from __future__ import annotations

import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from erasegb.llm.common import WORD, cut, ensure_checkpoint_dir, table, whole_text

#: What a token is in each version.
TOKENIZERS = {"words-1": WORD, "words-2": r"[!-/:-@\[-`{-~]|[^!-/:-@\[-`{-~\x20\x09-\x0D]+"}
GROUP = ["source", "lang", "tokenizer"]
#: Names of bases begin so, and those of batches must not.
BASE = "base-"
DELTAS = "source string, lang string, tokenizer string, documents bigint, tokens bigint"


def counts(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """id, source, lang, tokenizer, tokens: one row for each document and version."""
    each = F.array(*[F.struct(F.lit(v).alias("tokenizer"), F.regexp_count(whole_text(text_col), F.lit(p)).cast("long").alias("tokens")) for v, p in TOKENIZERS.items()])
    return docs.select(F.col(id_col).alias("id"), "source", "lang", F.inline(each))


def changes(before: DataFrame | None, after: DataFrame | None) -> DataFrame:
    """Signed lines of one batch from counts as they were and as they are: one line of +1 or -1 documents each."""
    sides = [d.select("id", *GROUP, F.lit(s).cast("long").alias("sign"), "tokens") for d, s in ((before, -1), (after, 1)) if d is not None]
    return sides[0] if len(sides) == 1 else sides[0].unionByName(sides[1])


def deltas(batch: DataFrame) -> DataFrame:
    """Signed sums by group of a batch of signed lines."""
    lines = batch.select("id", *GROUP, "sign", "tokens").distinct()
    return lines.groupBy(*GROUP).agg(F.sum("sign").alias("documents"), F.sum(F.col("sign") * F.col("tokens")).alias("tokens"))


class Rollup:
    """Totals by group in a shared folder."""

    def __init__(self, spark: SparkSession, folder: str):
        self.spark, self.folder = spark, folder

    def _exists(self, path: str) -> bool:
        at = self.spark._jvm.org.apache.hadoop.fs.Path(path)
        return at.getFileSystem(self.spark._jsc.hadoopConfiguration()).exists(at)

    def _batches(self) -> list[str]:
        """Names of the marked batches: a list of the folder, one short name a batch."""
        path = self.spark._jvm.org.apache.hadoop.fs.Path(f"{self.folder}/marks")
        fs = path.getFileSystem(self.spark._jsc.hadoopConfiguration())
        return sorted(s.getPath().getName() for s in fs.listStatus(path)) if fs.exists(path) else []

    def _mark(self, name: str) -> None:
        path = self.spark._jvm.org.apache.hadoop.fs.Path(f"{self.folder}/marks/{name}")
        path.getFileSystem(self.spark._jsc.hadoopConfiguration()).create(path, True).close()

    def commit(self, batch: str, lines: DataFrame) -> bool:
        """Applies a batch of signed lines once; False if it had been applied."""
        if self._exists(f"{self.folder}/marks/{batch}"):
            return False
        deltas(lines).write.mode("overwrite").parquet(f"{self.folder}/deltas/{batch}")
        self._mark(batch)
        return True

    def _live(self) -> list[str]:
        """Names of the newest base and of the marked batches that it does not hold."""
        marked = self._batches()
        bases = [b for b in marked if b.startswith(BASE)]
        if not bases:
            return marked
        newest = max(bases, key=lambda b: int(b[len(BASE) :]))
        held = {r[0] for r in self.spark.read.schema("name string").parquet(f"{self.folder}/held/{newest}").collect()}  # short names
        return [newest, *(b for b in marked if b not in held and not b.startswith(BASE))]

    def compact(self) -> None:
        """Folds the marked batches into one base, so that readers open one folder; a broken try is not seen and is overwritten."""
        live = self._live()
        if len(live) < 2:
            return
        marked = self._batches()
        base = f"{BASE}{1 + max((int(b[len(BASE) :]) for b in marked if b.startswith(BASE)), default=0)}"
        sums = self.history().groupBy(*GROUP).agg(F.sum("documents").alias("documents"), F.sum("tokens").alias("tokens"))
        sums.write.mode("overwrite").parquet(f"{self.folder}/deltas/{base}")
        names = self.spark.createDataFrame([(b,) for b in marked if not b.startswith(BASE)], "name string")
        names.write.mode("overwrite").parquet(f"{self.folder}/held/{base}")
        self._mark(base)

    def history(self) -> DataFrame:
        """batch and its deltas, of the marked batches; those before the newest base as one."""
        frames = [self.spark.read.schema(DELTAS).parquet(f"{self.folder}/deltas/{b}").withColumn("batch", F.lit(b)) for b in self._live()]
        if not frames:
            return self.spark.createDataFrame([], DELTAS + ", batch string")
        while len(frames) > 1:
            frames = [frames[i].unionByName(frames[i + 1]) if i + 1 < len(frames) else frames[i] for i in range(0, len(frames), 2)]
        return frames[0]

    def totals(self) -> DataFrame:
        """source, lang, tokenizer, documents, tokens."""
        sums = self.history().groupBy(*GROUP).agg(F.sum("documents").alias("documents"), F.sum("tokens").alias("tokens"))
        return sums.where("documents != 0 or tokens != 0")


def _without_marks(text: Column) -> Column:
    """The revised text: runs of the symbols that junk is made of are no part of it."""
    return F.regexp_replace(text, r"[#*$%&|<>]+", " ")


def op4_delta_rollups(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Totals after four batches over all documents: the load, a revision of every text, the deletion of exact copies, and a
    replay of the load, which changes nothing."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "source", "lang")
    revised = docs.withColumn("text", _without_marks(F.col("text")))
    marked = docs.select("doc_id", F.sha2(whole_text(), 256).alias("mark"))
    kept = marked.groupBy("mark").agg(F.min("doc_id").alias("doc_id")).select("doc_id")
    # Counted once; what follows moves ids and counts, never texts.
    loaded, now = cut(counts(docs)), cut(counts(revised))
    rollup = Rollup(spark, f"{ensure_checkpoint_dir(spark)}/rollup-{uuid.uuid4().hex}")
    rollup.commit("load", changes(None, loaded))
    rollup.commit("revise", changes(loaded, now))
    rollup.commit("copies", changes(now.join(kept.withColumnRenamed("doc_id", "id"), "id", "left_anti"), None))
    rollup.compact()
    rollup.commit("load", changes(None, loaded))
    return rollup.totals()


ORACLE = """
WITH d AS (SELECT doc_id, source, lang, regexp_replace(text, '[#*$%&|<>]+', ' ', 'g') AS now FROM documents
           WHERE doc_id IN (SELECT min(doc_id) FROM documents GROUP BY sha256(coalesce(text, '')))),
t AS (SELECT source, lang, 'words-1' AS tokenizer, len(regexp_extract_all(coalesce(now, ''), $p$[^\\x20\\x09-\\x0D]+$p$)) AS n FROM d
      UNION ALL SELECT source, lang, 'words-2', len(regexp_extract_all(coalesce(now, ''), $p$[!-/:-@\\[-`{-~]|[^!-/:-@\\[-`{-~\\x20\\x09-\\x0D]+$p$)) FROM d)
SELECT source, lang, tokenizer, count(*)::BIGINT AS documents, sum(n)::BIGINT AS tokens FROM t GROUP BY source, lang, tokenizer
"""
