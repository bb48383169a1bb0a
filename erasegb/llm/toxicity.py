"""Operator 8: toxicity from the nearest labelled examples by exact TF-IDF cosine over a block-max inverted index.

Fitting uses a bounded sample of labelled rows: up to ``EXAMPLES`` of each label, the first by a hash of the id, from rows
whose crc32(id) mod 4 is not 2. All of them are indexed, by all their terms: a word's first ``STEM`` letters, for whole words
would miss an insult's inflected forms. No term is chosen or dropped. Examples are unit vectors of (1 + ln tf) ln((1 + n) / df).

A text is asked passage by passage (``WINDOW`` words), because an insult's weight drowns in a whole text. The inverted index is
cut into blocks of ``BLOCK`` examples with the greatest weight of each term in each. The K-th cosine is at least the K-th
greatest share that one term alone gives; blocks whose bound is below that cannot hold one of the K nearest, and their
postings are not read. So the nearest are exact, equal cosines going by place in the index.

The neighbours' labels vote with weight 1 / (distance + ``NEAR``); a text's vote is the mean of its two greatest. Votes of
the examples themselves, each without its own entry, weighted back to the labels' true shares and made monotone by pooling, map
a vote to a calibrated score. A text without any known term has the share of label 1 among such examples. The
evidence are the ids of the neighbours of the passage of the greatest vote.

The model is bounded by the sample (some ten MB), so it is broadcast. Every whole text is scored in one narrow pass.

Defined results: a null or empty text has no terms; ids without a label, or with a null one, are not learned from; if an id
has several labels the greatest counts, and if it has several texts the least; without any usable label every score is 0;
repeated rows repeat; extra columns are ignored; an empty table gives an empty table.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from erasegb.llm.common import cut, parts, table, whole_text

#: Most examples of label 0 and of label 1.
EXAMPLES = (900, 300)
K, WINDOW, STEM, BLOCK = 25, 8, 6, 64
NEAR, THRESHOLD = 0.05, 0.3
#: Passages asked at one go; memoised passages of a worker; cells a passage above which the K-th cosine is sought first.
AT_ONCE, ASKED, CANDIDATES = 128, 20_000, 150
_words = regex.compile(r"\p{L}+").findall


@dataclass
class Model:
    """Examples by place, terms by number, and the index."""

    terms: dict[str, int]
    idf: np.ndarray
    ids: list
    labels: np.ndarray
    most: np.ndarray  # greatest weight by term and block
    sure: np.ndarray  # the (K + 1)-th greatest weight by term, 0 if fewer hold it
    start: np.ndarray  # of the postings of each (term, block), term by term
    places: np.ndarray
    held: np.ndarray  # weights of the postings
    steps: tuple[np.ndarray, np.ndarray] = (np.array([-1.0]), np.array([0.0]))
    no_terms: float = 0.0
    asked: dict = field(default_factory=dict)

    def weighed(self, passages: list[list[int]]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(passage, term, weight) of unit vectors, in order of passages."""
        of = np.repeat(np.arange(len(passages)), [len(p) for p in passages])
        keys, times = np.unique(of * len(self.idf) + np.fromiter((t for p in passages for t in p), np.int64, len(of)), return_counts=True)
        of, terms = np.divmod(keys, len(self.idf))
        weights = (1 + np.log(times)) * self.idf[terms]
        return of, terms, weights / np.sqrt(np.bincount(of, weights * weights))[of]

    def nearest(self, passages: list[list[int]], own: list[int] | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(passage, place, cosine) of the K nearest of each passage, best first; an ``own`` place of 0 or more is left out."""
        of, terms, weights = self.weighed(passages)
        n, blocks, size = len(passages), self.most.shape[1], len(self.ids)
        first = np.flatnonzero(np.diff(of, prepend=-1))
        most = self.most[terms]
        bound = np.add.reduceat(most * weights[:, None], first, axis=0)
        enough = np.maximum.reduceat(self.sure[terms] * weights, first)
        entry, block = np.divmod(np.flatnonzero((bound >= enough[:, None] - 1e-6)[of] & (most > 0)), blocks)
        at = terms[entry] * blocks + block
        low, high = self.start[at], self.start[at + 1]
        # Open blocks of a term whose postings follow each other are read as one run.
        new = np.flatnonzero((np.diff(entry, prepend=-1) != 0) | (low != np.concatenate([[-1], high[:-1]])))
        entry, low, high = entry[new], low[new], high[np.append(new[1:], len(high)) - 1]
        long = high - low
        i = np.repeat(low - (np.cumsum(long) - long), long)
        i += np.arange(len(i))
        keys, shares = np.repeat(of[entry] * size, long), np.repeat(weights[entry], long)
        keys += self.places[i]
        shares *= self.held[i]
        cosines = np.bincount(keys, shares, n * size)
        for j, k in enumerate(own or []):
            if k >= 0:
                cosines[j * size + k] = 0
        # In an unopened block nothing was added. Rounding makes equal vectors equal whatever the order of sums.
        found = (cosines * 1e6 + 0.5).astype(np.int32).reshape(n, size)
        least = np.maximum((enough * 1e6 - 1).astype(np.int32), 1)
        hit = np.flatnonzero(found >= least[:, None])
        if len(hit) > CANDIDATES * n and size > K:
            least = np.maximum(least, np.partition(found, -K, axis=1)[:, -K])
            hit = np.flatnonzero(found >= least[:, None])
        of, place = np.divmod(hit, size)
        value = found.ravel()[hit]
        # One key: passage, then greatest cosine, then place, which a stable sort keeps.
        order = np.argsort(of * (1 << 21) - value, kind="stable")
        of, place, value = of[order], place[order], value[order]
        rank = np.arange(len(of)) - np.searchsorted(of, np.arange(n))[of]
        kept = rank < K
        return of[kept], place[kept], value[kept] / 1e6


    def votes(self, texts: list[str], own: list[int] | None = None) -> list[tuple[float, list] | None]:
        """(vote, evidence) of every text; None for one without a known term."""
        found: list[list[float]] = [[] for _ in texts]
        proof: list = [()] * len(texts)
        waiting: list[tuple[int, tuple, list[int]]] = []

        def take(i: int, vote: float, near: np.ndarray) -> None:
            best = found[i]
            if not best or vote > best[0]:
                proof[i] = near
                found[i] = [vote, *best[:1]]
            elif len(best) == 1:
                best.append(vote)
            elif vote > best[1]:
                best[1] = vote

        def ask() -> None:
            of, near, cosines = self.nearest([p for _, _, p in waiting], None if own is None else [own[i] for i, _, _ in waiting])
            weight = 1 / (np.maximum(0, 1 - cosines) + NEAR)
            ayes, all_ = np.bincount(of, weight * self.labels[near], len(waiting)), np.bincount(of, weight, len(waiting))
            share = np.round(ayes / np.maximum(all_, 1e-9), 6).tolist()
            ends = np.searchsorted(of, np.arange(len(waiting) + 1)).tolist()
            for j, (i, passage, _) in enumerate(waiting):
                held = near[ends[j] : ends[j + 1]]
                take(i, share[j], held)
                if own is None:
                    if len(asked) >= ASKED:
                        asked.clear()
                    asked[passage] = share[j], held
            waiting.clear()

        get, asked = self.terms.get, self.asked
        for i, text in enumerate(texts if self.ids else []):
            every = [get(w[:STEM]) for w in _words(text.lower())]
            for k in range(0, len(every), WINDOW):
                passage = tuple(every[k : k + WINDOW])
                if own is None and (known := asked.get(passage)):
                    take(i, *known)
                elif numbers := [t for t in passage if t is not None]:
                    waiting.append((i, passage, numbers))
                    if len(waiting) == AT_ONCE:
                        ask()
        if waiting:
            ask()
        return [(sum(v) / len(v), [self.ids[k] for k in p]) if v else None for v, p in zip(found, proof, strict=True)]

    def scores(self, texts: list[str]) -> list[tuple[float, list]]:
        """(calibrated score, evidence) of every text."""
        cuts, levels = self.steps
        return [(self.no_terms, []) if v is None else (float(levels[np.searchsorted(cuts, v[0] + 1e-9, "right") - 1]), v[1]) for v in self.votes(texts)]


def pooled(votes: np.ndarray, labels: np.ndarray, weights: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Monotone levels of the mean label by vote: (least votes of the steps, levels); the first step begins below all."""
    pools: list[list[float]] = []
    for v in np.unique(votes):
        at = votes == v
        pools.append([v, float((labels[at] * weights[at]).sum()), float(weights[at].sum())])
        while len(pools) > 1 and pools[-2][1] * pools[-1][2] >= pools[-1][1] * pools[-2][2]:
            _, a, b = pools.pop()
            pools[-1][1] += a
            pools[-1][2] += b
    if not pools:
        return np.array([-1.0]), np.array([0.0])
    return np.array([-1.0] + [p[0] for p in pools[1:]]), np.array([p[1] / p[2] for p in pools])


def sample(docs: DataFrame, labels: DataFrame, id_col: str, text_col: str, label_col: str, examples: tuple[int, int]) -> tuple[DataFrame, dict[int, float]]:
    """id, label and text of the bounded sample, and how many labelled rows each of its rows of a label stands for."""
    known = labels.where(F.col(label_col).isNotNull() & F.col(id_col).isNotNull() & (F.crc32(F.col(id_col).cast("string")) % 4 != 2))
    known = known.groupBy(F.col(id_col).alias("id")).agg((F.max(label_col) > 0).cast("int").alias("label"))
    counts = {r["label"]: r["count"] for r in known.groupBy("label").count().collect()}
    order = F.xxhash64(F.col("id").cast("string"))
    chosen = [known.where(F.col("label") == y).orderBy(order, "id").limit(examples[y]) for y in (0, 1)]
    ids = F.broadcast(chosen[0].unionByName(chosen[1]))  # sum(examples) rows at most
    texts = docs.select(F.col(id_col).alias("id"), whole_text(text_col).alias("text")).join(ids, "id").groupBy("id", "label").agg(F.min("text").alias("text"))
    return cut(texts), {y: n / min(n, examples[y]) for y, n in counts.items()}


def indexed(rows: list[tuple]) -> Model:
    """The index of (id, label, {term: times}); examples without terms are left out."""
    rows = [r for r in rows if r[2]]
    # Examples led by the same term, most often one of the same language, stand together, so that blocks differ in their maxima.
    rows = sorted(rows, key=lambda r: (min(r[2], key=lambda t: (-r[2][t], t)), str(r[0])))
    names = sorted({t for r in rows for t in r[2]})
    terms = {t: i for i, t in enumerate(names)}
    long = np.array([len(r[2]) for r in rows], int)
    place = np.repeat(np.arange(len(rows)), long)
    term = np.fromiter((terms[t] for r in rows for t in r[2]), np.int64, len(place))
    times = np.fromiter((n for r in rows for n in r[2].values()), float, len(place))
    df = np.bincount(term, minlength=len(terms))
    idf = np.log((1 + len(rows)) / np.maximum(df, 1))
    weight = (1 + np.log(times)) * idf[term]
    weight = weight / np.sqrt(np.bincount(place, weight * weight, len(rows)))[place]
    blocks = max(1, -(-len(rows) // BLOCK))
    most = np.zeros((len(terms), blocks))
    np.maximum.at(most, (term, place // BLOCK), weight)
    order = np.lexsort((place, term))
    start = np.concatenate([[0], np.cumsum(np.bincount(term * blocks + place // BLOCK, minlength=len(terms) * blocks))])
    sure = np.zeros(len(terms))
    by_weight = np.lexsort((-weight, term))
    rank = np.arange(len(term)) - np.concatenate([[0], np.cumsum(df)])[term[by_weight]]
    sure[term[by_weight[rank == K]]] = weight[by_weight[rank == K]]
    return Model(terms, idf, [r[0] for r in rows], np.array([r[1] for r in rows], float), most, sure, start.astype(np.int32), place[order], weight[order])


def fit(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "toxic", examples: tuple[int, int] = EXAMPLES) -> Model:
    rows, stands_for = sample(docs, labels, id_col, text_col, label_col, examples)
    kind = rows.schema["id"].dataType.simpleString()

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in parts(batches, 2):
            found: list[Counter] = []
            for text in batch.column(2).to_pylist():
                found.append(Counter(w[:STEM] for w in _words(text.lower())))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array([list(c) for c in found], pa.list_(pa.string())), pa.array([list(c.values()) for c in found], pa.list_(pa.int32()))], names=["id", "label", "terms", "times"])

    held = rows.select("id", "label", "text").mapInArrow(count, f"id {kind}, label int, terms array<string>, times array<int>").collect()  # sum(examples) rows at most
    bare = Counter(r["label"] for r in held if not r["terms"])
    model = indexed([(r["id"], r["label"], dict(zip(r["terms"], r["times"], strict=True))) for r in held])
    model.no_terms = stands_for.get(1, 0.0) * bare[1] / (stands_for.get(1, 0.0) * bare[1] + stands_for.get(0, 0.0) * bare[0] + 1)
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def leave_one_out(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        judge = shared.value
        at = {k: i for i, k in enumerate(judge.ids)}
        for batch in parts(batches, 2):
            found = judge.votes(batch.column(2).to_pylist(), [at.get(k, -1) for k in batch.column(0).to_pylist()])
            yield pa.RecordBatch.from_arrays([batch.column(1), pa.array([v and v[0] for v in found], pa.float64())], names=["label", "vote"])

    # Few rows but long work: dealt out over more tasks than the sample's own.
    dealt = rows.select("id", "label", "text").repartition(docs.sparkSession.sparkContext.defaultParallelism, "id")
    own = [r for r in dealt.mapInArrow(leave_one_out, "label int, vote double").collect() if r["vote"] is not None]
    own.sort(key=lambda r: (r["vote"], r["label"]))
    model.steps = pooled(np.array([r["vote"] for r in own]), np.array([r["label"] for r in own], float), np.array([stands_for.get(r["label"], 1.0) for r in own]))
    return model


def score(docs: DataFrame, model: Model, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """id, held_out, score, predicted and evidence of every row."""
    shared = docs.sparkSession.sparkContext.broadcast(model)
    kind = docs.schema[id_col].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        judge = shared.value
        for batch in parts(batches, 1):
            found = judge.scores(batch.column(1).to_pylist())
            scores = [s for s, _ in found]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(scores, pa.float64()), pa.array([int(s >= THRESHOLD) for s in scores], pa.int32()), pa.array([e for _, e in found], pa.list_(batch.schema.field(0).type))], names=[id_col, "score", "predicted", "evidence"])

    scored = docs.select(id_col, whole_text(text_col).alias("text")).mapInArrow(run, f"`{id_col}` {kind}, score double, predicted int, evidence array<{kind}>")
    return scored.withColumn("held_out", F.coalesce(F.crc32(F.col(id_col).cast("string")) % 4 == 2, F.lit(False)))


def kept(docs: DataFrame, model: Model, text_col: str = "text") -> DataFrame:
    """The rows of ``docs`` that are not predicted toxic, with their columns; one narrow pass."""
    shared = docs.sparkSession.sparkContext.broadcast(model)
    at = docs.columns.index(text_col)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        judge = shared.value
        for batch in parts(batches, at):
            found = judge.scores([t or "" for t in batch.column(at).to_pylist()])
            yield batch.filter(pa.array([s < THRESHOLD for s, _ in found], pa.bool_()))

    return docs.mapInArrow(run, docs.schema)


def op8_nearest_toxic(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return score(docs, fit(docs, table(spark, sf_dir, "labels"))).select("doc_id", "held_out", "score", "predicted", "evidence")
