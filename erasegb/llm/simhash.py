"""Operator 7: SimHash near-duplicates by meet-in-the-middle ball hashing.

Fingerprints of equal value are one node, so groups of copies cost one row. Let the radius be 3. In a ball search over all
64 bits two fingerprints at distance 3 meet only if one side emits all variants of two flips (2,081 rows each). Here the
bits are dealt into three blocks; for any two linked fingerprints some block, left out, leaves at most two differing bits
among the others. So each fingerprint emits, for every left-out block, itself and its one-flip variants (half of the two)
on the other bits: 131 rows of about 43 key bits, and the two meet on a common variant. Fingerprints that meet are
verified over all 64 bits.

A meeting place of up to ``SMALL`` fingerprints verifies its pairs (at most SMALL^2 / 2 for SMALL members, so linear in
rows). A larger one never forms pairs: its members are within two flips on the kept bits, so those that agree on the
left-out block with one bit masked are linked without further proof and tie to their least member. That leaves pairs whose
differing bits all lie in the left-out block: for members with equal kept bits the same is done within that block, dealt
into three parts. There a crowded place with equal kept bits has members that differ in one part of seven or eight bits
alone, 256 at most, whose pairs are verified. So every link is found, or both ends tie to the same third.

Components come from alternating large-star and small-star steps over these ties, each step cut by checkpoint().

The pipeline's stage links by similarity instead (``similar_groups``): sets of five-word shingles, Jaccard 0.8 or more.

Defined results: a null or empty text, and one without words, has fingerprint zero and links like any other; equal texts
fall in one component; repeated rows repeat; extra columns are ignored; an empty table gives an empty table; a null id
keeps its row but is never a component's name unless it is alone there.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from erasegb.llm.common import cut, lookup, parts, table, whole_text

SHINGLE, SEED, RADIUS, SMALL = 3, 42, 3, 24
#: Groups by similarity: words a shingle, least Jaccard similarity in tenths, radius of its ball, most members that meet in pairs, hubs of a place with more.
LONG_SHINGLE, LEAST_TENTHS, WIDE, MEETING, HUBS = 5, 8, 24, 64, 4
#: Sets below this many shingles skip the ball; how often common hashes are ordered last; bits that mark such hashes (1 MB).
SMALL_SET, ROUNDS, LATE_BITS = 50, 1, 1 << 23
#: The bits of the three blocks.
BLOCKS = (tuple(range(0, 22)), tuple(range(22, 43)), tuple(range(43, 64)))
#: (bits left out, bits flipped) of each block, and of each third of a block among the bits of that block.
OUTER = [(out, tuple(i for i in range(64) if i not in out)) for out in BLOCKS]
INNER = [(third, tuple(i for i in block if i not in third)) for block in BLOCKS for third in (block[:7], block[7:14], block[14:])]


def shingle_hashes(text: str, shingle: int) -> np.ndarray:
    """Hashes of a text's shingles, one for each place; of all its words if they are too few; none without words."""
    words = text.encode().lower().split()
    if len(words) < shingle:
        grams = [b" ".join(words)] if words else []
    else:
        grams = map(b" ".join, zip(*(words[i:] for i in range(shingle)), strict=False))
    return np.fromiter((xxhash.xxh64_intdigest(g, SEED) for g in grams), dtype="<u8")


def majority(hashes: np.ndarray) -> int:
    """The bits that more than half of the hashes set, as a signed integer; zero for none."""
    # Eight bytes a hash, counted bit by bit in slices so that a long text needs no 64-fold copy at once.
    counts = np.zeros(64, np.int64)
    for at in range(0, len(hashes), 65_536):
        counts += np.unpackbits(hashes[at : at + 65_536].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(2 * counts > len(hashes), bitorder="little").view("<i8")[0])


def fingerprint(text: str, shingle: int = SHINGLE) -> int:
    """The 64-bit SimHash of a text as a signed integer: a bit is set if more than half of the shingles' hashes set it."""
    return majority(shingle_hashes(text, shingle))


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle: int = SHINGLE) -> DataFrame:
    """id and fp (signed 64 bits) of every row."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in parts(batches, 1):
            found = [fingerprint(t, shingle) for t in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(found, pa.int64())], names=[id_col, "fp"])

    kind = docs.schema[id_col].dataType.simpleString()
    return docs.select(id_col, whole_text(text_col).alias("text")).mapInArrow(run, f"`{id_col}` {kind}, fp long")


def _signed(value: int) -> Column:
    """A mask of 64 bits as a long."""
    return F.lit(value - (1 << 64) if value >> 63 else value).cast("long")


def _mask(bits) -> int:
    return sum(1 << i for i in bits)


def meeting_places(nodes: DataFrame, dealt: list[tuple[tuple[int, ...], tuple[int, ...]]], among: Column | None = None) -> DataFrame:
    """fp, part, key, own, n: for each (left out, flipped) of ``dealt`` the fingerprint's places; those of one alone go.

    The key is the fingerprint, or one with one of the flipped bits turned, without the bits left out; own means no turn.
    ``among``, a column of arrays of part numbers, names the parts of a row; all of them if None.
    """

    def places(part: int) -> Column:
        out, flipped = dealt[part]
        flips = F.array(F.lit(0).cast("long"), *[_signed(1 << i) for i in flipped])
        found = F.transform(flips, lambda x: F.struct(F.lit(part).alias("part"), F.col("fp").bitwiseXOR(x).bitwiseAND(_signed(~_mask(out) & (1 << 64) - 1)).alias("key"), (x == 0).alias("own")))
        return found if among is None else F.when(F.array_contains(among, part), found).otherwise(F.filter(found, lambda x: F.lit(False)))

    rows = nodes.select("fp", F.explode(F.concat(*[places(k) for k in range(len(dealt))])).alias("v")).select("fp", "v.*")
    place = W.partitionBy("part", "key")
    kept = F.col("fp").bitwiseAND(_kept_bits(dealt))
    # Fingerprints of equal kept bits meet at all of their turns: the place without a turn is enough for them.
    met = rows.withColumns({"n": F.count(F.lit(1)).over(place), "least": F.min(kept).over(place), "most": F.max(kept).over(place)})
    return met.where((F.col("n") > 1) & ((F.col("least") != F.col("most")) | (F.col("least") == F.col("key")))).drop("least", "most")


def _kept_bits(dealt: list[tuple[tuple[int, ...], tuple[int, ...]]]) -> Column:
    return F.element_at(F.array(*[_signed(~_mask(out) & (1 << 64) - 1) for out, _ in dealt]), F.col("part") + 1)


def verified_pairs(met: DataFrame, dealt: list[tuple[tuple[int, ...], tuple[int, ...]]]) -> DataFrame:
    """a > b within the radius, from groups of bounded size.

    Two fingerprints whose kept bits differ meet at two places, key and (their kept bits' XOR) XOR key; the lesser forms the
    pair. Those of equal kept bits form it at the place without a turn.
    """
    groups = met.groupBy("part", "key").agg(F.sort_array(F.collect_list("fp")).alias("all")).withColumn("kept", _kept_bits(dealt))
    seconds = groups.select("key", "kept", "all", F.posexplode("all").alias("i", "b"))

    def linked(a: Column) -> Column:
        apart = a.bitwiseXOR(F.col("b"))
        kept_apart = apart.bitwiseAND(F.col("kept"))
        once = F.when(kept_apart == 0, F.col("b").bitwiseAND(F.col("kept")) == F.col("key")).otherwise(F.col("key") < kept_apart.bitwiseXOR(F.col("key")))
        return (F.bit_count(apart) <= RADIUS) & once

    return seconds.select("b", F.explode(F.filter(F.slice("all", F.col("i") + 2, F.size("all")), linked)).alias("a")).select("a", "b")


def stars(met: DataFrame, dealt: list[tuple[tuple[int, ...], tuple[int, ...]]]) -> DataFrame:
    """Each member tied to the least of those that agree with it on the left-out bits but for one masked bit."""
    masks = F.element_at(F.array(*[F.array(*[_signed(1 << i) for i in out]) for out, _ in dealt]), F.col("part") + 1)
    left_out = F.element_at(F.array(*[_signed(_mask(out)) for out, _ in dealt]), F.col("part") + 1)
    hubs = met.select("fp", "part", "key", left_out.alias("out"), F.explode(masks).alias("mask"))
    hubs = hubs.withColumn("edge", F.col("fp").bitwiseAND(F.bitwise_not("mask")).bitwiseAND(F.col("out")))
    starred = hubs.withColumn("least", F.min("fp").over(W.partitionBy("part", "key", "mask", "edge")))
    return starred.where("fp > least").select(F.col("fp").alias("a"), F.col("least").alias("b"))


def ties(nodes: DataFrame) -> DataFrame:
    """Edges a > b of links that connect every two fingerprints within the radius, directly or by a third."""
    # Few rows, but each makes 131: dealt by number, which AQE does not coalesce.
    parts = int(nodes.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    met = cut(meeting_places(nodes.repartition(parts, "fp"), OUTER))
    large = met.where(F.col("n") > SMALL)
    parts = F.array_distinct(F.flatten(F.collect_list(F.element_at(F.array(*[F.array(*[F.lit(3 * b + k) for k in range(3)]) for b in range(3)]), F.col("part") + 1))))
    inner = cut(meeting_places(large.where("own").groupBy("fp").agg(parts.alias("parts")), INNER, F.col("parts")))
    crowded = inner.where(F.col("n") > SMALL)
    found = [verified_pairs(met.where(F.col("n") <= SMALL), OUTER), stars(large, OUTER), verified_pairs(inner.where(F.col("n") <= SMALL), INNER), stars(crowded, INNER), verified_pairs(crowded.where("own"), INNER)]
    # inline() makes plain columns: the union must not inherit what Catalyst infers of those of a checkpoint.
    plain = [d.select(F.inline(F.array(F.struct("a", "b")))) for d in found]
    return reduce(DataFrame.unionByName, plain).distinct()


def components(edges: DataFrame) -> DataFrame:
    """a, b: every node that has an edge, but for the least of its component, with that least node.

    Large-star and small-star steps in turn until nothing changes; minima are aggregated before they are joined back, so a
    node with very many neighbours is summed in part by each task and split by AQE.
    """

    def state(e: DataFrame) -> tuple:
        return tuple(e.agg(F.count(F.lit(1)), F.bit_xor(F.xxhash64("a", "b")), F.sum(F.xxhash64("a", "b").bitwiseAND(F.lit(0xFFFFFFFF)))).first())

    edges = cut(edges)
    seen = state(edges)
    while seen[0]:
        both = edges.select(F.inline(F.array(F.struct("a", "b"), F.struct(F.col("b").alias("a"), F.col("a").alias("b")))))
        least = both.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
        large = both.join(least, "a").where("b > a").select(F.col("b").alias("a"), F.col("m").alias("b")).distinct()
        least = large.groupBy("a").agg(F.min("b").alias("m"))
        small = large.join(least, "a").select(F.inline(F.array(F.struct(F.col("b").alias("a"), F.col("m").alias("b")), F.struct(F.col("a"), F.col("m").alias("b")))))
        edges = cut(small.where("a != b").distinct())
        now = state(edges)
        if now == seen:
            break
        seen = now
    return edges


def grouped(marked: DataFrame, nodes: DataFrame, tied: DataFrame, id_col: str, node: str) -> DataFrame:
    """The rows of ``marked`` with component_id, by the components ``tied`` among ``nodes`` (first: least id, n: rows)."""
    named = nodes.join(tied, nodes[node] == tied["a"], "left").select(node, "first", "n", F.coalesce("b", node).alias("root"))
    roots = named.groupBy("root").agg(F.min("first").alias("component_id"))
    found = named.join(roots, "root").select(node, "n", "component_id")
    return lookup(marked, found, node, "n", marked.count())


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle: int = SHINGLE) -> DataFrame:
    """One row per row of ``docs``: id, fp and component_id, the least id of its component."""
    marked = cut(fingerprints(docs, id_col, text_col, shingle))
    nodes = cut(marked.groupBy("fp").agg(F.min(id_col).alias("first"), F.count(F.lit(1)).alias("n")))
    return grouped(marked, nodes, components(ties(nodes.select("fp"))), id_col, "fp").select(id_col, "fp", "component_id")


def _leading(size: int, tenths: int) -> int:
    """How many of a set's least hashes meet one of those of every set that is similar enough."""
    return size + (-tenths * size // 10) + 1 if size else 0


def shingled(docs: DataFrame, id_col: str, text_col: str, shingle: int, tenths: int, late: np.ndarray | None = None) -> DataFrame:
    """id, row (hash of the text), node (hash of the set of shingles), fp, size and lead (least hashes) of every row.

    Hashes that ``late`` marks come after all others in the order by which hashes lead; fp is that of the set, without repeats.
    """
    shared = None if late is None else docs.sparkSession.sparkContext.broadcast(late)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in parts(batches, 2):
            out: list[list] = [[], [], [], []]
            for text in batch.column(2).to_pylist():
                every = np.unique(shingle_hashes(text, shingle))
                order = every if shared is None else every[np.argsort(marked_late(shared.value, every), kind="stable")]
                lead = order[: _leading(len(every), tenths)].view("<i8").tolist()
                for held, x in zip(out, (int(np.int64(np.uint64(xxhash.xxh64_intdigest(every.tobytes())).view("<i8"))), majority(every), len(every), lead), strict=True):
                    held.append(x)
            kinds = (pa.int64(), pa.int64(), pa.int64(), pa.list_(pa.int64()))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), *[pa.array(x, k) for x, k in zip(out, kinds, strict=True)]], names=[id_col, "row", "node", "fp", "size", "lead"])

    kind = docs.schema[id_col].dataType.simpleString()
    text = whole_text(text_col)
    return docs.select(id_col, F.xxhash64(text).alias("row"), text.alias("text")).mapInArrow(run, f"`{id_col}` {kind}, row long, node long, fp long, size long, lead array<long>")


def marked_late(late: np.ndarray, hashes: np.ndarray) -> np.ndarray:
    """Whether both of a hash's two bits are set; a hash marked by chance is ordered late for every set, so nothing is lost."""
    at = [hashes & np.uint64(LATE_BITS - 1), (hashes >> np.uint64(23)) & np.uint64(LATE_BITS - 1)]
    one, two = ((late[(i >> np.uint64(6)).astype(np.int64)] >> (i & np.uint64(63))) & np.uint64(1) for i in at)
    return (one & two).astype(bool)


def bits_of(hashes: DataFrame, name: str, late: np.ndarray | None = None) -> np.ndarray:
    """``late`` with the two bits of each hash of a column; what is collected has at most LATE_BITS / 64 rows."""
    found = np.zeros(LATE_BITS // 64, np.uint64) if late is None else late.copy()
    bits = hashes.select(F.explode(F.array(F.col(name).bitwiseAND(LATE_BITS - 1), F.shiftrightunsigned(name, 23).bitwiseAND(LATE_BITS - 1))).alias("bit"))
    for r in bits.groupBy(F.shiftright("bit", 6).alias("at")).agg(F.bit_or(F.expr("shiftleft(1L, cast(bit & 63 as int))")).alias("bits")).collect():
        found[r["at"]] |= np.uint64(r["bits"] & 0xFFFFFFFFFFFFFFFF)
    return found


def sets_of(docs: DataFrame, wanted: DataFrame, text_col: str, shingle: int) -> DataFrame:
    """The columns of ``wanted`` (node, row, ...) with held, the node's set of shingles.

    Bits of the wanted rows go to the texts, so that texts themselves are not shuffled; a task emits equal texts once.
    """
    wanted = cut(wanted)
    shared = docs.sparkSession.sparkContext.broadcast(bits_of(wanted, "row"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: set[int] = set()
        for batch in parts(batches, 1):
            rows = np.asarray(batch.column(0))
            hit = [i for i in np.flatnonzero(marked_late(shared.value, rows.view("<u8"))).tolist() if not (rows[i] in seen or seen.add(rows[i]))]
            sets = [np.unique(shingle_hashes(batch.column(1)[i].as_py(), shingle)).view("<i8") for i in hit]
            yield pa.RecordBatch.from_arrays([pa.array(rows[hit], pa.int64()), pa.array(sets, pa.list_(pa.int64()))], names=["row", "held"])

    text = whole_text(text_col)
    found = docs.select(F.xxhash64(text).alias("row"), text.alias("text")).mapInArrow(run, "row long, held array<long>")
    return cut(found.join(wanted, "row").dropDuplicates(["node"]).drop("row"))


def common_hashes(docs: DataFrame, nodes: DataFrame, still: DataFrame, text_col: str, shingle: int) -> DataFrame:
    """place: the open places, and the other hashes that two of their hubs share, which most of their members will hold too."""
    hubs = still.groupBy("place").agg(F.array(*[F.min_by("x.node", F.xxhash64("x.node", F.lit(k))) for k in range(HUBS)]).alias("hubs"))
    wanted = hubs.select(F.explode("hubs").alias("node")).distinct().join(nodes.select("node", "row"), "node")
    each = sets_of(docs, wanted, text_col, shingle).select(F.explode("held").alias("place"))
    return each.groupBy("place").count().where("count > 1").select("place").unionByName(hubs.select("place"))


def similar_nodes(marked: DataFrame, id_col: str) -> DataFrame:
    """One row per set of shingles: node, first (least id), n (rows), row, fp, size and lead."""
    return marked.groupBy("node").agg(F.min(id_col).alias("first"), F.count(F.lit(1)).alias("n"), F.min("row").alias("row"), F.min("fp").alias("fp"), F.first("size").alias("size"), F.first("lead").alias("lead"))


def lead_places(nodes: DataFrame) -> DataFrame:
    """place, x (node, fp, size) and n (members) of each node at each of its leading hashes; those of one alone go."""
    each = nodes.select(F.explode("lead").alias("place"), F.struct("node", "fp", "size").alias("x"))
    counts = each.groupBy("place").agg(F.count(F.lit(1)).alias("n")).where("n > 1")
    return lookup(each, counts, "place", "n", each.count()).where("n > 1")


def _near(tenths: int, radius: int):
    """Whether two nodes' sizes allow the similarity and their fingerprints lie within the radius (small sets': always)."""

    def near(x: Column, y: Column) -> Column:
        least = F.least(x["size"], y["size"])
        sized = 10 * least >= tenths * F.greatest(x["size"], y["size"])
        return sized & ((least < SMALL_SET) | (F.bit_count(x["fp"].bitwiseXOR(y["fp"])) <= radius))

    return near


def _ordered(pairs: DataFrame) -> DataFrame:
    return pairs.toDF("a", "b").where("a != b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct()


def wide_pairs(met: DataFrame, tenths: int, radius: int) -> DataFrame:
    """a > b: near nodes that share a leading hash.

    A place of up to ``MEETING`` nodes meets in pairs; in a larger one every node meets ``HUBS`` of it, so rows stay linear.
    What the hubs leave apart goes to ``open_places``.
    """
    near = _near(tenths, radius)
    small = met.where(F.col("n") <= MEETING).groupBy("place").agg(F.sort_array(F.collect_list("x")).alias("all"))
    seconds = small.select("all", F.posexplode("all").alias("i", "y"))
    pairs = seconds.select(F.col("y.node").alias("b"), F.explode(F.filter(F.slice("all", F.col("i") + 2, F.size("all")), lambda x: near(x, F.col("y")))).alias("x")).select("x.node", "b")
    large = met.where(F.col("n") > MEETING).drop("n")
    hubs = large.groupBy("place").agg(F.count(F.lit(1)).alias("n"), F.array_distinct(F.array(*[F.min_by("x", F.xxhash64("x.node", F.lit(k))) for k in range(HUBS)])).alias("hubs"))
    starred = lookup(large, hubs, "place", "n", large.count()).select("x", F.explode("hubs").alias("y")).where(near(F.col("x"), F.col("y")))
    return _ordered(pairs.toDF("a", "b").unionByName(starred.select(F.col("x.node").alias("a"), F.col("y.node").alias("b"))))


def open_places(met: DataFrame, tied: DataFrame) -> DataFrame:
    """place, x, n and root of the members of larger places that hold more than one component: there links may be left."""
    large = met.where(F.col("n") > MEETING).withColumn("node", F.col("x.node"))
    rooted = large.join(tied.select(F.col("a").alias("node"), F.col("b").alias("root")), "node", "left")
    rooted = rooted.select("place", "x", "n", F.coalesce("root", "node").alias("root"))
    several = rooted.groupBy("place").agg(F.count(F.lit(1)).alias("all"), F.min("root").alias("least"), F.max("root").alias("most"))
    found = lookup(rooted, several, "place", "all", rooted.count())
    return found.where("least != most").select("place", "x", "n", "root")


def block_pairs(still: DataFrame, tenths: int, radius: int) -> DataFrame:
    """a > b: near nodes of different components of the open places, compared in blocks of some ``MEETING`` members.

    Each member goes to every pair of blocks that its own takes part in; only near pairs of different roots are emitted.
    """
    near = _near(tenths, radius)
    blocks = F.ceil(F.col("n") / MEETING).cast("int")
    own = F.pmod(F.xxhash64("x.node"), blocks).cast("int")
    others = F.explode(F.sequence(F.lit(0), blocks - 1))
    dealt = still.select("place", F.struct("root", "x").alias("m"), own.alias("own"), others.alias("other"))
    dealt = dealt.withColumns({"i": F.least("own", "other"), "j": F.greatest("own", "other"), "left": F.col("own") <= F.col("other"), "right": F.col("own") >= F.col("other")})
    met = dealt.groupBy("place", "i", "j").agg(F.collect_list(F.when(F.col("left"), F.col("m"))).alias("ls"), F.collect_list(F.when(F.col("right"), F.col("m"))).alias("rs"))
    each = met.select(F.explode("ls").alias("l"), "rs")
    found = each.select("l", F.explode(F.filter("rs", lambda r: (r["root"] != F.col("l.root")) & near(r["x"], F.col("l.x")))).alias("r"))
    return _ordered(found.select("l.x.node", "r.x.node"))


def apart(pairs: DataFrame, tied: DataFrame) -> DataFrame:
    """Those of ``pairs`` whose ends are not in one component yet."""
    for side in ("a", "b"):
        pairs = pairs.join(tied.select(F.col("a").alias(side), F.col("b").alias(f"{side}_root")), side, "left")
    return pairs.where(F.coalesce("a_root", "a") != F.coalesce("b_root", "b")).select("a", "b")


def ball_pairs(nodes: DataFrame) -> DataFrame:
    """a > b: nodes of equal fingerprints with the least of them, and those least nodes along the ties of the narrow ball."""
    least = cut(nodes.groupBy("fp").agg(F.min("node").alias("least")))
    tied = ties(least.select("fp"))
    far = tied.join(least.select(F.col("fp").alias("a"), F.col("least").alias("x")), "a").join(least.select(F.col("fp").alias("b"), F.col("least").alias("y")), "b")
    equal = nodes.join(least, "fp").where("node != least").select(F.col("node").alias("x"), F.col("least").alias("y"))
    return far.select("x", "y").unionByName(equal).select(F.greatest("x", "y").alias("a"), F.least("x", "y").alias("b"))


def similar_pairs(docs: DataFrame, nodes: DataFrame, pairs: DataFrame, text_col: str, shingle: int, tenths: int) -> DataFrame:
    """Those of ``pairs`` whose sets of shingles are as similar as asked, by the sets themselves."""
    pairs = cut(pairs.distinct())
    uses = pairs.select(F.explode(F.array("a", "b")).alias("node")).groupBy("node").agg(F.count(F.lit(1)).alias("n"))
    sets = sets_of(docs, uses.join(nodes.select("node", "row"), "node"), text_col, shingle)
    total = pairs.count()
    for side in ("a", "b"):
        pairs = lookup(pairs, sets.select(F.col("node").alias(side), F.col("n").alias("times"), F.col("held").alias(f"{side}_held")), side, "times", total).drop("times")
    shared = F.size(F.array_intersect("a_held", "b_held"))
    return pairs.where(10 * shared >= tenths * (F.size("a_held") + F.size("b_held") - shared)).select("a", "b")


def similar_groups(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle: int = LONG_SHINGLE, tenths: int = LEAST_TENTHS, radius: int = WIDE, rounds: int = ROUNDS) -> DataFrame:
    """One row per row of ``docs``: id, row (hash of the text) and component_id, the least id of its component.

    Links are pairs whose sets of shingles have a Jaccard similarity of ``tenths`` / 10 or more. Two such sets share one of
    their leading hashes, whatever the order of hashes, and their fingerprints differ in some ten bits of 64, so the ball is
    wide and is searched among those that share such a hash; the ties of the narrow ball are tried too, for they connect crowds.

    A larger place is done when all its members are in one component. The hashes of the others are common among texts that
    are not alike: they are ordered last, so that rarer ones lead, and the search is done again, ``rounds`` times at most.
    What is then still open are texts of little else than common passages; they are compared in blocks.
    """
    marked = cut(shingled(docs, id_col, text_col, shingle, tenths))
    nodes = cut(similar_nodes(marked, id_col))
    met = cut(lead_places(nodes))
    pairs = wide_pairs(met, tenths, radius).unionByName(ball_pairs(nodes.select("node", "fp")))
    edges = cut(similar_pairs(docs, nodes, pairs, text_col, shingle, tenths))
    tied, late = components(edges), None
    for k in range(rounds + 1):
        still = cut(open_places(met, tied))
        if still.isEmpty():
            break
        if k < rounds:
            late = bits_of(common_hashes(docs, nodes, still, text_col, shingle), "place", late)
            led = similar_nodes(shingled(docs, id_col, text_col, shingle, tenths, late), id_col)
            met = cut(lead_places(cut(led.select("node", "fp", "size", "lead"))))
            pairs = wide_pairs(met, tenths, radius)
        else:
            pairs = block_pairs(still, tenths, radius)
        edges = cut(edges.unionByName(similar_pairs(docs, nodes, apart(pairs, tied), text_col, shingle, tenths)))
        tied = components(edges)
    return grouped(marked.select(id_col, "row", "node"), nodes.select("node", "first", "n"), tied, id_col, "node").select(id_col, "row", "component_id")


def representatives(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle: int = LONG_SHINGLE, tenths: int = LEAST_TENTHS, radius: int = WIDE) -> DataFrame:
    """The rows of ``docs`` whose id names their component of similar texts; of rows that repeat whole, one.

    Different texts of one id are told apart by the hash of the text.
    """
    found = similar_groups(docs, id_col, text_col, shingle, tenths, radius)
    leaders = found.where(F.col(id_col).eqNullSafe(F.coalesce("component_id", F.col(id_col))))
    leaders = cut(leaders.groupBy(F.col(id_col).alias("__id"), F.col("row").alias("__lead")).agg(F.count(F.lit(1)).alias("__times")))
    rows = docs.withColumn("__row", F.xxhash64(whole_text(text_col)))

    def held(some: DataFrame) -> DataFrame:
        return rows.join(some, F.col(id_col).eqNullSafe(F.col("__id")) & (F.col("__row") == F.col("__lead")), "left_semi")

    # Only rows that repeat are shuffled again to leave one of each; both parts read the same exchange of the texts.
    several = held(leaders.where("__times > 1")).dropDuplicates([id_col, "__row"])
    return held(leaders.where("__times = 1")).unionByName(several).drop("__row")


def op7_ball_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = near_duplicates(table(spark, sf_dir, "documents"))
    return found.select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")
