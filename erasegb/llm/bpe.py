"""Operator 3: byte-level BPE encoding and decoding with a segment tree.

Each match of the split pattern is encoded alone. A segment tree over its byte positions (``FAN`` children a node) holds, at
the leaf of every live token start, the rank of the pair that begins there; each inner node holds the least rank of its
span and, among equals, the leftmost place. A merge takes the root, joins the pair and changes three leaves: the merged token's, the dead right
neighbour's and the live left neighbour's; each change climbs one path, so a piece of n bytes takes O(n log n) whatever
its shape. Pieces are short and repeat, so each worker keeps the results of the latest ``CACHE`` to 2 ``CACHE`` pieces
of up to ``CACHED_BYTES`` characters. The vocabulary is read once a worker from the installed tokenizer package, whose path is a
parameter; rows stream through Arrow batches, nothing is shuffled.

Defined results: a null or empty text has no ids, and both hashes are those of no bytes; every other text is encoded whole,
in pieces, however long; repeated rows repeat; extra columns are ignored; an empty table gives an empty table.
"""

from __future__ import annotations

import base64
import hashlib
import struct
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame, SparkSession

from erasegb.llm.common import parts, table, whole_text

VOCABULARY = "byte_bpe_50k.tiktoken"
CACHE, CACHED_BYTES = 400_000, 64
NONE = 1 << 62
#: Children of a node of the segment tree.
FAN = 16


def vocabulary_path(name: str = VOCABULARY) -> str:
    from erasegb import _tokenizer_assets

    return _tokenizer_assets.path(name)


def merge(piece: bytes, ranks: dict[bytes, int]) -> list[int]:
    """Token ids of one piece."""
    whole = ranks.get(piece)
    if whole is not None:
        return [whole]
    n, rank_of = len(piece), ranks.get
    after, before = list(range(1, n + 1)), list(range(-1, n - 1))
    # A key is rank * n + place, so one comparison orders by rank and then by place.
    leaves = [NONE if (r := rank_of(piece[i : i + 2])) is None else r * n + i for i in range(n - 1)]
    leaves.append(NONE)
    levels = [leaves]
    while len(levels[-1]) > FAN:
        under = levels[-1]
        levels.append([min(under[v : v + FAN]) for v in range(0, len(under), FAN)])
    top, inner = levels[-1], levels[1:]
    while (least := min(top)) != NONE:
        i = least % n
        gone = after[i]
        end = after[i] = after[gone]
        leaves[gone] = NONE
        if end < n:
            before[end] = i
            r = rank_of(piece[i : after[end]])
            leaves[i] = NONE if r is None else r * n + i
        else:
            leaves[i] = NONE
        left = before[i]
        if left >= 0:
            r = rank_of(piece[left:end])
            leaves[left] = NONE if r is None else r * n + left
        if inner:
            for place in (gone, i, left) if left >= 0 else (gone, i):
                under = leaves
                for level in inner:
                    place //= FAN
                    level[place] = min(under[place * FAN : place * FAN + FAN])
                    under = level
    ids, i = [], 0
    while i < n:
        ids.append(ranks[piece[i : after[i]]])
        i = after[i]
    return ids


class Codec:
    """Encodes and decodes whole texts; ``ids`` travel as little-endian unsigned 32-bit integers."""

    def __init__(self, path: str, pattern: str):
        with open(path, "rb") as lines:
            self.ranks = {base64.b64decode(a): int(b) for a, b in (x.split() for x in lines if x.strip())}
        self.find = regex.compile(pattern).findall
        self.tokens = [b""] * (1 + max(self.ranks.values()))
        for token, rank in self.ranks.items():
            self.tokens[rank] = token
        self.known: dict[str, bytes] = {}
        self.older: dict[str, bytes] = {}

    def _piece(self, piece: str) -> bytes:
        found = self.older.get(piece)
        if found is None:
            ids = merge(piece.encode(), self.ranks)
            found = struct.pack(f"<{len(ids)}I", *ids)
        if len(piece) <= CACHED_BYTES:
            if len(self.known) >= CACHE:
                self.known, self.older = {}, self.known
            self.known[piece] = found
        return found

    def encode(self, text: str) -> bytes:
        known, make = self.known, self._piece
        return b"".join([known.get(p) or make(p) for p in self.find(text)])

    def decode(self, ids: bytes) -> bytes:
        return b"".join(map(self.tokens.__getitem__, np.frombuffer(ids, "<u4").tolist()))


@lru_cache(maxsize=2)
def codec(path: str, pattern: str) -> Codec:
    return Codec(path, pattern)


SCHEMA = "n_tokens long, ids_sha256 string, decoded_sha256 string"


def encode_table(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", vocabulary: str = VOCABULARY, with_ids: bool = False) -> DataFrame:
    """id, n_tokens, ids_sha256, decoded_sha256 of every row, and the ids themselves if asked for."""
    from erasegb import _tokenizer_assets

    pattern = _tokenizer_assets.PATTERN

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder = codec(vocabulary_path(vocabulary), pattern)
        for batch in parts(batches, 1):
            counts, hashes, back, kept = [], [], [], []
            for text in batch.column(1).to_pylist():
                ids = coder.encode(text)
                counts.append(len(ids) // 4)
                hashes.append(hashlib.sha256(ids).hexdigest())
                back.append(hashlib.sha256(coder.decode(ids)).hexdigest())
                if with_ids:
                    kept.append(np.frombuffer(ids, "<u4").astype(np.int64))
            columns = [batch.column(0), pa.array(counts, pa.int64()), pa.array(hashes, pa.string()), pa.array(back, pa.string())]
            names = [id_col, "n_tokens", "ids_sha256", "decoded_sha256"]
            if with_ids:
                columns.append(pa.array(kept, pa.list_(pa.int64())))
                names.append("ids")
            yield pa.RecordBatch.from_arrays(columns, names=names)

    kind = docs.schema[id_col].dataType.simpleString()
    return docs.select(id_col, whole_text(text_col).alias("text")).mapInArrow(run, f"`{id_col}` {kind}, {SCHEMA}" + ", ids array<long>" * with_ids)


def decode_table(encoded: DataFrame, id_col: str = "doc_id", ids_col: str = "ids", vocabulary: str = VOCABULARY) -> DataFrame:
    """id and the decoded text (bytes that are no UTF-8 become replacement marks) of rows of token ids."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder = codec(vocabulary_path(vocabulary), "")
        for batch in batches:
            texts = [coder.decode(np.array(x.as_py() or [], "<u4").tobytes()).decode("utf-8", "replace") for x in batch.column(1)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(texts, pa.string())], names=[id_col, "text"])

    kind = encoded.schema[id_col].dataType.simpleString()
    return encoded.select(id_col, ids_col).mapInArrow(run, f"`{id_col}` {kind}, text string")


def op3_segment_tree_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return encode_table(table(spark, sf_dir, "documents"))

