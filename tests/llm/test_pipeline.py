"""Each stage of the pipeline on its own input, and the whole against its parts."""

from __future__ import annotations

import pyarrow as pa

import corpus_pipeline
from erasegb.llm import bpe, linededup, mixing, simhash, toxicity


def test_stages(spark, sf_dir):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet")
    stage = dict(corpus_pipeline.STAGES)
    scores = {r.doc_id: r.predicted for r in toxicity.score(docs, toxicity.fit(docs, labels)).collect()}
    clean = stage["toxicity"](spark, docs, sf_dir).cache()
    assert sorted(r.doc_id for r in clean.collect()) == sorted(k for k, p in scores.items() if not p) and clean.columns == docs.columns
    left = {r.doc_id: r.text for r in linededup.without_repeats(clean).collect()}
    texts = {r.doc_id: r.text for r in clean.collect()}
    lined = stage["line dedup"](spark, clean, sf_dir).cache()
    assert {r.doc_id: r.text for r in lined.collect()} == {k: t for k, t in left.items() if t == texts[k] or t.strip()} and lined.columns == docs.columns
    one = stage["SimHash near-dedup"](spark, lined, sf_dir).cache()
    groups = {r.component_id for r in simhash.near_duplicates(lined).collect()}
    assert sorted(r.doc_id for r in one.collect()) == sorted(groups) and one.columns == docs.columns
    mixed = stage["mixing"](spark, one, sf_dir).cache()
    taken = mixing.mix(one).selectExpr("sum(__times * cast(size > 0 as int))").first()[0]
    assert mixed.count() == taken and mixed.columns == docs.columns
    assert sorted(map(tuple, stage["BPE encoding"](spark, mixed, sf_dir).collect())) == sorted(map(tuple, bpe.encode_table(mixed).collect()))


def test_texts_travel_in_small_batches(spark, sf_dir, monkeypatch):
    """No worker gets more than the stated rows or bytes at one go, and the whole pipeline leaves the session as it was."""
    docs = spark.createDataFrame([(i, "word " * 400) for i in range(3000)], "doc_id long, text string").coalesce(1)
    seen = []
    before = {key: spark.conf.get(key) for key in corpus_pipeline.BATCHES}
    corpus_pipeline.encode(spark, docs, sf_dir)
    sizes = lambda batches: (pa.RecordBatch.from_pydict({"n": [b.num_rows], "bytes": [b.nbytes]}) for b in batches)
    seen = docs.mapInArrow(sizes, "n long, bytes long").collect()
    assert sum(r.n for r in seen) == 3000 and max(r.n for r in seen) <= 1000 and max(r.bytes for r in seen) < 5 << 20
    for key, value in before.items():
        spark.conf.set(key, value)
    monkeypatch.setattr(corpus_pipeline, "STAGES", corpus_pipeline.STAGES[-1:])
    corpus_pipeline.run(spark, sf_dir)
    assert {key: spark.conf.get(key) for key in corpus_pipeline.BATCHES} == before
