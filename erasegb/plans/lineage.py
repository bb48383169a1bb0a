"""Lineage cuts in the folder that the cluster names."""

from __future__ import annotations

import tempfile

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def checkpoint_dir(spark: SparkSession) -> str:
    """The shared folder of the session; one of our own only where none is set, as in tests."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if spark.sparkContext.getCheckpointDir() is None:
        spark.sparkContext.setCheckpointDir(named or tempfile.mkdtemp(prefix="erasegb-checkpoint-"))
    return named or spark.sparkContext.getCheckpointDir()


def cut(df: DataFrame) -> DataFrame:
    """A reliable checkpoint whose columns carry nothing that Catalyst inferred before it."""
    checkpoint_dir(df.sparkSession)
    return df.checkpoint(eager=True).select(F.inline(F.array(F.struct(*[F.col(c) for c in df.columns]))))
