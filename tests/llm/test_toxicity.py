"""Nearest labelled examples against brute force, calibration, and accuracy on rows that were held out."""

from __future__ import annotations

import math
import random
import re
import zlib
from collections import Counter

import numpy as np
from pyspark.sql import functions as F

from erasegb.llm import toxicity

SCHEMA = "doc_id long, text string, lang string, score string"


def planted(spark, n=600):
    draw = random.Random(4)
    plain, bad = [f"w{chr(97 + i % 26)}{chr(97 + i // 26)}o" for i in range(300)], ["gruntle", "snarfed", "blimmo", "quorked", "drungo", "fleeb"]
    rows, labels = [], []
    for i in range(n):
        toxic = i % 5 == 0
        words = draw.choices(plain, k=30) + (draw.choices(bad, k=10) if toxic else [])
        draw.shuffle(words)
        rows.append((i, " ".join(words), "en", "clash"))
        labels.append((i, int(toxic)))
    odd = [(n, None, None, None), (n + 1, "", "en", None), (n + 2, "word " * 50_000, "en", ""), (n + 3, "x" * 60_000, "en", ""), (n + 3, "x" * 60_000, "en", "")]
    labels += [(n, None), (None, 1), (0, 1), (0, 0)]
    return spark.createDataFrame(rows + odd, SCHEMA), spark.createDataFrame(labels, "doc_id long, toxic int")


def test_held_out_rows_and_odd_ones(spark):
    docs, labels = planted(spark)
    model = toxicity.fit(docs, labels)
    found = {r.doc_id: r for r in toxicity.score(docs, model).collect()}
    assert len(found) == docs.select("doc_id").distinct().count()
    for k, r in found.items():
        assert r.held_out == (zlib.crc32(str(k).encode()) % 4 == 2) and 0 <= r.score <= 1
        assert r.predicted == int(r.score >= 0.3)
    toxic, clean = [k for k in range(600) if k % 5 == 0], [k for k in range(600) if k % 5] + list(range(600, 604))
    for held_out in (False, True):
        right = lambda ks, p: sum(found[k].predicted == p for k in ks if found[k].held_out == held_out) / sum(found[k].held_out == held_out for k in ks)  # noqa: B023, E731
        assert right(toxic, 1) >= 0.95 and right(clean, 0) >= 0.98
    assert any(found[k].evidence for k in range(0, 600, 5))
    assert toxicity.score(docs.limit(0), model).count() == 0
    assert toxicity.score(docs, toxicity.fit(docs, labels.limit(0))).agg(F.max("score")).first()[0] == 0


def test_labels_of_held_out_rows_are_not_read(spark):
    docs, labels = planted(spark, 200)
    held = F.crc32(F.col("doc_id").cast("string")) % 4 == 2
    turned = labels.withColumn("toxic", F.when(held, 1 - F.col("toxic")).otherwise(F.col("toxic")))
    score = lambda x: sorted((r.doc_id, r.score) for r in toxicity.score(docs, toxicity.fit(docs, x)).collect())
    assert score(labels) == score(turned)


def brute(rows, passage):
    """(rounded cosine, place) of every example by plain dictionaries over all terms."""
    df = Counter(t for _, _, times in rows for t in times)

    def vector(times):
        v = {t: (1 + math.log(n)) * math.log((1 + len(rows)) / df[t]) for t, n in times.items() if t in df}
        norm = math.sqrt(sum(x * x for x in v.values()))
        return {t: x / norm for t, x in v.items()}

    query = vector(Counter(passage))
    return [sum(query.get(t, 0) * x for t, x in vector(times).items()) for _, _, times in rows]


def test_nearest_are_exact_over_all_terms():
    draw = random.Random(9)
    names = [f"t{i}" for i in range(60)]
    rows = [(i, i % 2, dict(Counter(draw.choices(names, weights=range(1, 61), k=draw.randint(1, 25))))) for i in range(700)]
    rows += [(700 + i, 1, {"t3": 1, f"only{i}": 2}) for i in range(40)]  # equal but for a term of their own
    model = toxicity.indexed(rows)
    assert set(model.terms) == {t for _, _, times in rows for t in times} and sorted(model.ids) == list(range(740))
    for own in (None, 5):
        passages = [draw.choices(names + ["only7"], k=draw.randint(1, 8)) for _ in range(60)] + [["t3"], ["only7"]]
        of, place, cosine = model.nearest([[model.terms[t] for t in p] for p in passages], own and [own] * len(passages))
        for j, passage in enumerate(passages):
            exact = brute(rows, passage)
            want = sorted((-round(exact[model.ids[k]], 5), k) for k in range(740) if exact[model.ids[k]] > 5e-7 and k != own)[: toxicity.K]
            assert [-c for c, _ in want] == [round(float(c), 5) for c in cosine[of == j]] or max(abs(-c - d) for (c, _), d in zip(want, cosine[of == j], strict=True)) < 2e-5
            assert own not in place[of == j]


def test_documents_against_brute_force(spark, sf_dir):
    docs, labels = (spark.read.parquet(f"{sf_dir}/{t}.parquet") for t in ("documents", "labels"))
    model = toxicity.fit(docs, labels)
    known = {r.doc_id: r.toxic for r in labels.collect() if zlib.crc32(str(r.doc_id).encode()) % 4 != 2}
    texts = {r.doc_id: r.text or "" for r in docs.collect()}
    stems = lambda t: [w[: toxicity.STEM] for w in re.findall(r"[^\W\d_]+", t.lower())]
    rows = [(k, y, dict(Counter(stems(texts[k])))) for k, y in known.items() if k in texts]
    assert sorted(model.ids) == sorted(k for k, _, times in rows if times) and set(model.terms) == {t for _, _, times in rows for t in times}
    for k in sorted(texts)[:20]:
        words = stems(texts[k])
        votes = []
        for i in range(0, len(words), toxicity.WINDOW):
            passage = [w for w in words[i : i + toxicity.WINDOW] if w in model.terms]
            near = sorted((-c, y) for c, (_, y, _) in zip(brute(rows, passage), rows, strict=True) if c > 1e-6)
            if near and len(near) > toxicity.K and near[toxicity.K][0] - near[toxicity.K - 1][0] < 1e-5:
                votes = None  # a tie at the K-th place: which example votes is a matter of places
                break
            weight = [(1 / (max(0, 1 + c) + toxicity.NEAR), y) for c, y in near[: toxicity.K]]
            votes += [sum(w * y for w, y in weight) / sum(w for w, _ in weight)] if weight else []
        if votes:
            best = sorted(votes, reverse=True)[:2]
            assert abs(model.votes([texts[k]])[0][0] - sum(best) / len(best)) < 1e-4


def test_pooling():
    cuts, levels = toxicity.pooled(np.array([0.1, 0.2, 0.3, 0.4]), np.array([0.0, 1.0, 0.0, 1.0]), np.ones(4))
    assert cuts.tolist() == [-1.0, 0.2, 0.4] and levels.tolist() == [0.0, 0.5, 1.0]


def test_query(spark, sf_dir):
    from erasegb.llm import queries

    found = queries.QUERIES["op8_nearest_toxic"](spark, sf_dir)
    assert found.count() == spark.read.parquet(f"{sf_dir}/documents.parquet").count()
