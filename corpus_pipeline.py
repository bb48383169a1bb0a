"""The corpus pipeline: toxicity, line dedup, near-duplicates, mixing and encoding, each on all that its predecessor kept.

Every stage takes (spark, docs, sf_dir) and returns a DataFrame, which is written and read again as the next one's docs. All
but the last return the columns of documents. Defined results for odd rows are those of the operators; in addition a
document that line dedup empties goes, and of each group of near-duplicates the row of the least id stays (of repeated rows
with that id, one).
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from erasegb.llm import bpe, linededup, mixing, simhash, toxicity
from erasegb.llm.common import ensure_checkpoint_dir, table

#: Rows and bytes that travel to and from a Python worker at one go. Spark's 10,000 whole texts are some 30 MB, which the executor
#: and its worker each hold more than once for every running task.
BATCHES = {"spark.sql.execution.arrow.maxRecordsPerBatch": "1000", "spark.sql.execution.arrow.maxBytesPerBatch": str(4 << 20)}


def in_small_batches(spark: SparkSession) -> None:
    """Sets ``BATCHES`` for the session: a stage is lazy, so the setting has to outlast its call."""
    for key, value in BATCHES.items():
        spark.conf.set(key, value)


def reject_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops the documents that the nearest-example score predicts as toxic; labels come from the corpus folder."""
    in_small_batches(spark)
    return toxicity.kept(docs, toxicity.fit(docs, table(spark, sf_dir, "labels")))


def drop_repeated_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Deletes aligned common blocks from later documents; a document of which nothing is left goes."""
    in_small_batches(spark)
    found = linededup.without_repeats(docs)
    return found.where(F.col("__gone").isNull() | (F.trim("text") != "")).select(*docs.columns)


def keep_one_of_each_group(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each component of near-duplicates, the document of the least id."""
    in_small_batches(spark)
    return simhash.representatives(docs)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows as often as the mix takes them."""
    in_small_batches(spark)
    return mixing.sampled(docs)


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """doc_id, token count, hashes of the ids and of the decoded bytes."""
    in_small_batches(spark)
    return bpe.encode_table(docs)


STAGES = [
    ("toxicity", reject_toxic),
    ("line dedup", drop_repeated_lines),
    ("SimHash near-dedup", keep_one_of_each_group),
    ("mixing", mix_sources),
    ("BPE encoding", encode),
]

#: The stages' scores, alignments and merges have no SQL form; tests hold them against plain versions.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents; what each returns is written to the shared folder and read again."""
    docs = table(spark, sf_dir, "documents")
    folder = f"{ensure_checkpoint_dir(spark)}/pipeline-{uuid.uuid4().hex}"
    before = {key: spark.conf.get(key) for key in BATCHES}
    try:
        for k, (_, stage) in enumerate(STAGES):
            stage(spark, docs, sf_dir).write.parquet(f"{folder}/{k}")
            docs = spark.read.parquet(f"{folder}/{k}")
    finally:
        for key, value in before.items():
            spark.conf.set(key, value)
    return docs
