"""Models on disk: nodes with their slots, the nodes as learned, the rows with packed codes, and a manifest row that is written last, by version.

A version without its manifest does not exist, so a job that breaks off leaves nothing to read. Erasure is complete only when
versions that still hold the erased rows are removed: ``vacuum`` keeps the latest alone.
"""

from __future__ import annotations

import json
from dataclasses import asdict

from pyspark.sql import SparkSession

from erasegb.operators.boost import Model, Node, Params

NODES = "run int, tree int, node int, depth int, n bigint, g bigint, h bigint, f int, s int, cands array<int>, slots array<array<bigint>>"


def _fs(spark: SparkSession, folder: str):
    path = spark._jvm.org.apache.hadoop.fs.Path(folder)
    return path.getFileSystem(spark._jsc.hadoopConfiguration()), path


def save(model: Model, folder: str) -> str:
    """Writes the model's version; returns its folder. The ledger follows from the rows and the two lists of nodes."""
    spark = model.base.sparkSession
    at = f"{folder}/v{model.version:06d}"
    order = list(Node.__dataclass_fields__)
    names = [c.split()[0] for c in NODES.split(", ")]
    for place, nodes in (("nodes", model.nodes), ("origin", model.origin or model.nodes)):
        rows = [tuple(asdict(v).values()) for v in nodes.values()]
        spark.createDataFrame([tuple(r[order.index(c)] for c in names) for r in rows], NODES).coalesce(1).write.mode("overwrite").parquet(f"{at}/{place}")
    model.base.write.mode("overwrite").parquet(f"{at}/rows")
    manifest = (json.dumps(asdict(model.params)), model.runs, model.rows, model.max_bin, model.removed, model.version)
    spark.createDataFrame([manifest], "params string, runs int, rows bigint, max_bin bigint, removed bigint, version int").coalesce(1).write.mode("overwrite").parquet(f"{at}/manifest")
    return at


def versions(spark: SparkSession, folder: str) -> list[str]:
    """Folders of the versions whose manifest is whole, in order."""
    fs, path = _fs(spark, folder)
    found = sorted(str(s.getPath()) for s in fs.listStatus(path)) if fs.exists(path) else []
    return [v for v in found if fs.exists(_fs(spark, f"{v}/manifest/_SUCCESS")[1])]


def load(spark: SparkSession, folder: str) -> Model:
    """The latest version."""
    at = versions(spark, folder)[-1]
    m = spark.read.parquet(f"{at}/manifest").first()
    nodes, origin = ({(r.run, r.tree, r.node): Node(**r.asDict()) for r in spark.read.parquet(f"{at}/{place}").collect()} for place in ("nodes", "origin"))
    base = spark.read.parquet(f"{at}/rows")
    return Model(Params(**json.loads(m.params)), nodes, base, m.runs, m.rows, m.max_bin, m.removed, m.version, origin)


def vacuum(spark: SparkSession, folder: str) -> int:
    """Removes all versions but the latest whole one; how many went."""
    keep = versions(spark, folder)[-1]
    fs, path = _fs(spark, folder)
    gone = [s.getPath() for s in fs.listStatus(path) if str(s.getPath()) != keep]
    for p in gone:
        fs.delete(p, True)
    return len(gone)
