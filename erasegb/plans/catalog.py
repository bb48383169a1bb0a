"""Oracled queries of the learner's steps: Spark functions of (spark, sf_dir), and the SQL for the same rows.

The fixed setting of these queries: cells of 8 bits, neighbourhoods of k = 4, relative gap 0.05, logistic loss at score 0 with 16
intervals, and bins of at most a 64th of the rows.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from erasegb.functions import draws
from erasegb.operators import bintree, boost, gain, requests, unlearn
from erasegb.operators.boost import Params
from erasegb.plans import metrics, theory
from erasegb.plans.lineage import cut
from erasegb.sources import workloads
from erasegb.sources.workloads import SALES8, lines, sales8_cls, sales8_reg, table

BITS, SHARE = 8, 64
PARAMS = Params(trees=1, depth=2, bits=BITS, k=4, parts=1, intervals=16, bin_share=SHARE)
STUMP = Params(trees=1, depth=1, bits=BITS, k=4, parts=1, intervals=16, bin_share=SHARE)
QUERIES: dict = {}
ORACLES: dict = {}


def query(sql: str | None = None):
    """Registers a query under its name, with its SQL."""

    def put(f):
        QUERIES[f.__name__] = f
        if sql is not None:
            ORACLES[f.__name__] = sql
        return f

    return put


# --- SQL fragments -------------------------------------------------------------------------------------------------------

LI = "li AS (SELECT *, concat_ws('-', l_orderkey, l_linenumber, l_partkey, l_suppkey, CAST(round(l_extendedprice * 100) AS BIGINT)) AS id FROM lineitem)"


def u(salt: str, key: str = "id") -> str:
    return f"(('0x' || substr(md5('{salt}:' || {key}), 1, 8))::BIGINT / 4294967296e0)"


def code(value: str, low: float, high: float, bits: int = BITS) -> str:
    cells = 1 << bits
    return f"greatest(0, least({cells - 1}, floor((({value})::DOUBLE - {float(low)!r}::DOUBLE) / {float(high - low)!r}::DOUBLE * {float(cells)!r}::DOUBLE)))::INTEGER"


_VALUES = {"lag_days": "datediff('day', o_orderdate, l_shipdate)"}
NET = "l_extendedprice * (1e0 - l_discount) * (1e0 + l_tax)"
JOINED = "li JOIN orders ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey JOIN supplier ON l_suppkey = s_suppkey"
CODES = "[" + ", ".join(code(_VALUES.get(f.name, f.name), f.low, f.high) for f in SALES8) + "]"
SALES = f"{LI}, w AS (SELECT id, CASE WHEN {u('flip')} < 0.05 THEN 1e0 - ({NET} > 52000)::INT ELSE ({NET} > 52000)::INT END::DOUBLE AS y, {CODES} AS codes FROM {JOINED})"
REG = f"{LI}, w AS (SELECT id, {NET} / 115000e0 + 0.05e0 * ({u('noise')} - 0.5e0) AS y, {CODES} AS codes FROM {JOINED})"
#: The columns of the bin-tree queries: price, quantity and tax, as features 1, 0 and 3.
THREE = (1, 0, 3)
CELLS = f"{LI}, x AS (" + " UNION ALL ".join(f"SELECT id, {f} AS f, {code(SALES8[f].name, SALES8[f].low, SALES8[f].high)} AS cell FROM li" for f in THREE) + ")"


def tree_sql(name: str, rows: str, keys: str, t: str, sums: str = "") -> str:
    """CTEs ``name``_h, _p and ``name``: the bin-tree of ``rows`` (keys, cell, and g, h if they are summed)."""
    extra = ", sum(g)::BIGINT AS g, sum(h)::BIGINT AS h" if sums else ""
    on = " AND ".join(f"u.{k} = c.{k}" for k in keys.split(", "))
    return f"""{name}_h AS (SELECT {keys}, cell, count(*) AS n{extra} FROM {rows} GROUP BY {keys}, cell),
{name}_p AS (SELECT {keys}, depth, (cell >> ({BITS} - depth))::BIGINT AS prefix, sum(n)::BIGINT AS n{extra} FROM {name}_h, (SELECT unnest(range({BITS + 1}))::INT AS depth) GROUP BY {keys}, depth, cell >> ({BITS} - depth)),
{name} AS (SELECT c.* FROM {name}_p c LEFT JOIN {name}_p u ON {on} AND u.depth = c.depth - 1 AND u.prefix = c.prefix >> 1 WHERE c.depth = 0 OR u.n > {t})"""


def leaf_sql(name: str, tree: str, keys: str, t: str, sums: str = "") -> str:
    return f"{name} AS (SELECT {keys}, (prefix << ({BITS} - depth))::BIGINT AS lo, ((prefix + 1) << ({BITS} - depth))::BIGINT AS hi, n{', g, h' if sums else ''} FROM {tree} WHERE n <= {t} OR depth = {BITS})"


LIMIT = f"(SELECT greatest(1, count(*) // {SHARE}) FROM lineitem)"


def level_sql(tag: str, rows: str, salt: str = "feat0/0") -> str:
    """CTEs {tag}c (candidates with gains), {tag}s (neighbourhoods), {tag}b (best by feature) and {tag} (split by node) of rows (node, codes, g, h)."""
    step_g, step_h = PARAMS.steps
    gain_of = lambda a, b: f"(({a}) * {step_g!r}::DOUBLE) * (({a}) * {step_g!r}::DOUBLE) / nullif(({b}) * {step_h!r}::DOUBLE, 0)"
    return f"""{tag}x AS (SELECT node, g, h, unnest(range(8))::INT AS f, unnest(codes) AS cell FROM {rows}),
{tree_sql(tag + "t", tag + "x", "node, f", LIMIT, "s")},
{leaf_sql(tag + "l", tag + "t", "node, f", LIMIT, "s")},
{tag}w AS (SELECT node, f, lo AS s, sum(n) OVER b AS nl, sum(g) OVER b AS gl, sum(h) OVER b AS hl, sum(g) OVER a AS gt, sum(h) OVER a AS ht, sum(n) OVER a AS nt FROM {tag}l
  WINDOW b AS (PARTITION BY node, f ORDER BY lo ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), a AS (PARTITION BY node, f)),
{tag}c AS (SELECT *, 0.5e0 * ({gain_of("gl", "hl")} + {gain_of("gt - gl", "ht - hl")} - {gain_of("gt", "ht")}) AS gain FROM {tag}w WHERE nl IS NOT NULL),
{tag}n AS (SELECT node, f, s AS s_first, max(s) OVER k AS s_last, avg(coalesce(gain, 0e0)) OVER k AS score, count(*) OVER k AS members, row_number() OVER o AS pos, count(*) OVER (PARTITION BY node, f) AS c FROM {tag}c
  WINDOW o AS (PARTITION BY node, f ORDER BY s), k AS (PARTITION BY node, f ORDER BY s ROWS BETWEEN CURRENT ROW AND {PARAMS.k} FOLLOWING)),
{tag}s AS (SELECT * FROM {tag}n WHERE members = {PARAMS.k + 1} OR (c <= {PARAMS.k} AND pos = 1)),
{tag}b AS (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY node, f ORDER BY score DESC, s_first) AS r FROM {tag}s) WHERE r = 1),
{tag}g AS (SELECT *, score - lead(score) OVER (PARTITION BY node ORDER BY score DESC, f) AS gap, row_number() OVER (PARTITION BY node ORDER BY score DESC, f) AS k,
  {PARAMS.delta!r}::DOUBLE * abs(max(score) OVER (PARTITION BY node)) AS bar, count(*) OVER (PARTITION BY node) AS features FROM {tag}b),
{tag}e AS (SELECT *, coalesce(min(CASE WHEN gap > bar THEN k END) OVER (PARTITION BY node), features) AS eligible FROM {tag}g),
{tag}d AS (SELECT * FROM {tag}e WHERE k = floor({u(salt, "'0/' || node")} * eligible) + 1),
{tag} AS (SELECT * FROM (SELECT d.node, d.f, d.eligible, d.score, c.s, c.gain, row_number() OVER (PARTITION BY d.node ORDER BY coalesce(c.gain, 0e0) DESC, c.s) AS q FROM {tag}d d
  JOIN {tag}c c ON c.node = d.node AND c.f = d.f AND c.s BETWEEN d.s_first AND d.s_last) WHERE q = 1)"""


ROOT = f"{SALES}, r1 AS (SELECT 1 AS node, id, codes, (CASE WHEN y > 0.5 THEN -4 ELSE 4 END)::BIGINT AS g, 16::BIGINT AS h FROM w)"
LEVEL1 = f"{ROOT},\n{level_sql('p1', 'r1')}"
LEVEL2 = f"{LEVEL1},\nr2 AS (SELECT 2 * r1.node + (codes[f + 1] >= s)::INT AS node, id, codes, g, h FROM r1 JOIN p1 ON p1.node = r1.node),\n{level_sql('p2', 'r2')},\nr3 AS (SELECT 2 * r2.node + (codes[f + 1] >= s)::INT AS node, id, codes, g, h FROM r2 JOIN p2 ON p2.node = r2.node)"


# --- rows ----------------------------------------------------------------------------------------------------------------


def three(spark: SparkSession, sf_dir: str) -> DataFrame:
    """id, f, cell of price, quantity and tax."""
    pairs = F.array(*[F.struct(F.lit(f).alias("f"), draws.cell_code(F.col(SALES8[f].name), SALES8[f].low, SALES8[f].high, BITS).alias("cell")) for f in THREE])
    return lines(spark, sf_dir).select("id", F.inline(pairs))


def limit(spark: SparkSession, sf_dir: str, share: int = SHARE) -> int:
    return max(1, table(spark, sf_dir, "lineitem").count() // share)


def rooted(spark: SparkSession, sf_dir: str) -> DataFrame:
    """run, node, id, codes, g, h of all rows at the root, rounded at score 0."""
    data = sales8_cls(spark, sf_dir, BITS).withColumns({"run": F.lit(0), "score": F.lit(0.0)})
    return boost.rounded(data, PARAMS, 0).withColumn("node", F.lit(1))


def root_bins(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bintree.binned(boost.histogram(rooted(spark, sf_dir), ["node"]), ["node", "f"], limit(spark, sf_dir), BITS)


def root_gains(spark: SparkSession, sf_dir: str) -> DataFrame:
    return gain.candidate_gains(root_bins(spark, sf_dir), ["node", "f"], *PARAMS.steps)


# --- primitives ----------------------------------------------------------------------------------------------------------


@query(f"WITH {LI} SELECT id, round({u('split')}, 9) AS u FROM li")
def hash_uniform(spark, sf_dir):
    return lines(spark, sf_dir).select("id", F.round(draws.uniform(F.col("id"), "split"), 9).alias("u"))


@query(f"WITH {SALES} SELECT id, y, " + ", ".join(f"codes[{i + 1}] AS c{i}" for i in range(8)) + " FROM w")
def feature_projection(spark, sf_dir):
    return sales8_cls(spark, sf_dir, BITS).select("id", "y", *[F.get("codes", F.lit(i)).alias(f"c{i}") for i in range(8)])


@query("SELECT p_partkey::VARCHAR AS id, round(0e0 - (p_retailprice - 900) / 100e0, 9) AS g, 1e0 AS h FROM part")
def grad_squared(spark, sf_dir):
    g, h = draws.gradients("squared", F.col("y"), F.lit(0.0))
    return workloads.part_reg(spark, sf_dir).select("id", F.round(g, 9).alias("g"), h.alias("h"))


@query(f"WITH {SALES} SELECT id, round(1 / (1 + exp(-0.5e0)) - y, 9) AS g, round(1 / (1 + exp(-0.5e0)) * (1 - 1 / (1 + exp(-0.5e0))), 9) AS h FROM w")
def grad_logistic(spark, sf_dir):
    g, h = draws.gradients("logistic", F.col("y"), F.lit(0.5))
    return sales8_cls(spark, sf_dir, BITS).select("id", F.round(g, 9).alias("g"), F.round(h, 9).alias("h"))


@query("""WITH d AS (SELECT floor(l_quantity)::BIGINT AS lo, sum(0.5e0 - (l_returnflag = 'R')::INT) AS g, sum(0.25e0) AS h FROM lineitem GROUP BY 1),
b AS (SELECT lo AS s, sum(g) OVER p AS gl, sum(h) OVER p AS hl, sum(g) OVER () AS gt, sum(h) OVER () AS ht FROM d WINDOW p AS (ORDER BY lo ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING))
SELECT s, round(0.5e0 * (gl * gl / hl + (gt - gl) * (gt - gl) / (ht - hl) - gt * gt / ht), 6) AS gain FROM b WHERE gl IS NOT NULL""")
def split_gain_table(spark, sf_dir):
    """Gains of all quantities as thresholds, for lines that were returned, logistic at score 0."""
    y = (F.col("l_returnflag") == "R").cast("int")
    rows = table(spark, sf_dir, "lineitem").select(F.floor("l_quantity").cast("long").alias("lo"), (0.5 - y).alias("g"), F.lit(0.25).alias("h"))
    bins = rows.groupBy(F.lit(1).alias("node"), "lo").agg(F.count(F.lit(1)).alias("n"), F.sum("g").alias("g"), F.sum("h").alias("h"))
    return gain.candidate_gains(bins, ["node"]).select("s", F.round("gain", 6).alias("gain"))


@query("WITH p AS (SELECT (p_retailprice - 900) / 100e0 AS y FROM part), m AS (SELECT avg(y) AS w FROM p) SELECT trees, round(loss, 6) AS loss FROM (SELECT 0 AS trees, sum(0.5e0 * y * y) AS loss FROM p UNION ALL SELECT 1, sum(0.5e0 * (y - w) * (y - w)) + max(0.1e0 + 0.5e0 * 2 * w * w) FROM p, m)")
def objective_value(spark, sf_dir):
    """Loss of the constant 0, and of one leaf of mean weight with penalties gamma = 0.1 a leaf and lambda = 2."""
    rows = workloads.part_reg(spark, sf_dir)
    mean = F.broadcast(rows.agg(F.avg("y").alias("w")))  # one line
    none = rows.agg(F.lit(0).alias("trees"), F.sum(draws.loss_value("squared", F.col("y"), F.lit(0.0))).alias("loss"))
    one = rows.crossJoin(mean).agg(F.lit(1).alias("trees"), (F.sum(draws.loss_value("squared", F.col("y"), F.col("w"))) + F.max(0.1 + 0.5 * 2 * F.col("w") * F.col("w"))).alias("loss"))
    return none.unionByName(one).select("trees", F.round("loss", 6).alias("loss"))


# --- candidates and bin-trees --------------------------------------------------------------------------------------------


@query(f"WITH {CELLS} SELECT f, (cell // 4)::BIGINT AS bin, (cell // 4 * 4)::BIGINT AS lo, ((cell // 4 + 1) * 4)::BIGINT AS hi, count(*) AS n FROM x GROUP BY f, cell // 4")
def hist_equal_width(spark, sf_dir):
    return bintree.equal_width(three(spark, sf_dir), ["f"], 64, BITS)


@query("SELECT DISTINCT round(unnest(quantile_cont(l_extendedprice, [k / 16e0 for k in range(1, 16)])), 6) AS s FROM lineitem")
def cand_equal_frequency(spark, sf_dir):
    return bintree.equal_frequency(table(spark, sf_dir, "lineitem"), "l_extendedprice", 16).select(F.round("s", 6).alias("s"))


@query(f"WITH {CELLS} SELECT f, s FROM (SELECT f, cell AS s, row_number() OVER (PARTITION BY f ORDER BY cell) AS r FROM (SELECT DISTINCT f, cell FROM x)) WHERE r > 1")
def cand_every_value(spark, sf_dir):
    return bintree.every_value(three(spark, sf_dir), ["f"])


_TREE = f"WITH {CELLS}, {tree_sql('t', 'x', 'f', LIMIT)}, {leaf_sql('l', 't', 'f', LIMIT)}"


@query(f"{_TREE} SELECT f, depth, prefix, n FROM t")
def bintree_nodes(spark, sf_dir):
    return bintree.build(three(spark, sf_dir), ["f"], limit(spark, sf_dir), BITS)


@query(f"{_TREE} SELECT f, lo, hi, n FROM l")
def bintree_leaves(spark, sf_dir):
    return bintree.leaves(bintree_nodes(spark, sf_dir), ["f"], limit(spark, sf_dir), BITS)


@query(f"{_TREE} SELECT f, lo AS s FROM (SELECT *, row_number() OVER (PARTITION BY f ORDER BY lo) AS r FROM l) WHERE r > 1")
def bintree_candidates(spark, sf_dir):
    return bintree.candidates(bintree_leaves(spark, sf_dir), ["f"])


def _after(ratio: str) -> str:
    return f"WITH {CELLS}, k AS (SELECT * FROM x WHERE NOT {u('del')} < {ratio}), {tree_sql('t', 'k', 'f', LIMIT)}"


@query(f"{_after('0.1')} SELECT f, depth, prefix, n FROM t")
def bintree_after_removal(spark, sf_dir):
    """By subtraction; the SQL rebuilds the tree from the remaining rows."""
    rows = three(spark, sf_dir)
    gone = rows.where(draws.uniform(F.col("id"), "del") < 0.1)
    t = limit(spark, sf_dir)
    return bintree.remove(bintree.build(rows, ["f"], t, BITS), gone, ["f"], t, BITS)


def _violations(spark, sf_dir, rebuilt_too: bool) -> DataFrame:
    rows, t = three(spark, sf_dir), limit(spark, sf_dir)
    full = bintree.build(rows, ["f"], t, BITS)
    found = []
    for ratio in (0.01, 0.1):
        gone = rows.where(draws.uniform(F.col("id"), "del") < ratio)
        after = bintree.remove(full, gone, ["f"], t, BITS)
        if rebuilt_too:
            again = bintree.build(rows.where(draws.uniform(F.col("id"), "del") >= ratio), ["f"], t, BITS)
            odd = bintree.differences(after, again, ["f"]).unionAll(bintree.differences(again, after, ["f"]))
        else:
            odd = after.join(full, ["f", "depth", "prefix"], "left_anti")
        found.append(odd.agg(F.lit(ratio).alias("ratio"), F.count(F.lit(1)).alias("violations")))
    return found[0].unionByName(found[1])


@query("SELECT * FROM (VALUES (0.01e0, 0::BIGINT), (0.1e0, 0::BIGINT)) AS t(ratio, violations)")
def bintree_subset_violations(spark, sf_dir):
    """Bins after a deletion that were none before: the lemma says none."""
    return _violations(spark, sf_dir, False)


@query("SELECT * FROM (VALUES (0.01e0, 0::BIGINT), (0.1e0, 0::BIGINT)) AS t(ratio, violations)")
def bintree_equality_violations(spark, sf_dir):
    """Bins in which subtraction and rebuilding differ: the theorem says none."""
    return _violations(spark, sf_dir, True)


_SPREAD = "count(*) AS bins, min(n) AS min_n, round(median(n), 6) AS med_n, max(n) AS max_n, round(stddev_samp(n), 6) AS sd_n"


@query(f"{_TREE}, e AS (SELECT f, cell // 4 AS bin, count(*) AS n FROM x GROUP BY f, cell // 4) SELECT 'dyadic' AS binning, f, {_SPREAD} FROM l GROUP BY f UNION ALL SELECT 'equal_width', f, {_SPREAD} FROM e GROUP BY f")
def bin_size_distribution(spark, sf_dir):
    spread = lambda d, name: d.groupBy(F.lit(name).alias("binning"), "f").agg(F.count(F.lit(1)).alias("bins"), F.min("n").alias("min_n"), F.round(F.median("n"), 6).alias("med_n"), F.max("n").alias("max_n"), F.round(F.stddev_samp("n"), 6).alias("sd_n"))
    return spread(bintree_leaves(spark, sf_dir), "dyadic").unionByName(spread(hist_equal_width(spark, sf_dir), "equal_width"))


_CHURN = f"""WITH {CELLS}, k AS (SELECT * FROM x WHERE NOT {u('del')} < 0.1),
{tree_sql('t', 'x', 'f', LIMIT)}, {leaf_sql('l', 't', 'f', LIMIT)}, {tree_sql('v', 'k', 'f', LIMIT)}, {leaf_sql('m', 'v', 'f', LIMIT)},
c AS (SELECT 'dyadic' AS binning, 0 AS later, f, lo::DOUBLE AS s FROM l UNION ALL SELECT 'dyadic', 1, f, lo::DOUBLE FROM m
  UNION ALL SELECT DISTINCT 'equal_frequency', 0, f, unnest(quantile_cont(cell + {u('jit')}, [k / 64e0 for k in range(1, 64)])) FROM x GROUP BY f
  UNION ALL SELECT DISTINCT 'equal_frequency', 1, f, unnest(quantile_cont(cell + {u('jit')}, [k / 64e0 for k in range(1, 64)])) FROM k GROUP BY f),
p AS (SELECT binning, f, s, min(later) AS a, max(later) AS b FROM c GROUP BY binning, f, s)
SELECT binning, count(*) FILTER (a = 0 AND b = 1) AS kept, count(*) FILTER (b = 0) AS lost, count(*) FILTER (a = 1) AS fresh FROM p GROUP BY binning"""


#: Cells are cut this fine before the exact quantiles in them are sought.
FINE = 1024


def _exact_quantiles(lines_of, counted: DataFrame, shares: list[float]) -> DataFrame:
    """later, f, s: the distinct interpolated quantiles of ``v`` by f, of all rows (later 0) and of the kept ones (later 1).

    ``counted`` (f, place, n0, n1) says which places hold the wanted ranks; only values that stand there are ordered, each once
    with the number of its rows, so neither many rows nor many equal ones meet in one task.
    """
    spark = counted.sparkSession
    each = counted.select("f", "place", F.inline(F.array(*[F.struct(F.lit(k).alias("later"), F.col(f"n{k}").alias("n")) for k in (0, 1)]))).where("n > 0")
    line = W.partitionBy("later", "f").orderBy("place")  # at most cells x FINE lines of counts
    ranked = each.withColumns({"before": F.sum("n").over(line) - F.col("n"), "all": F.sum("n").over(W.partitionBy("later", "f"))})
    rank = F.array(*[F.struct(F.lit(i).alias("i"), (F.lit(x) * (F.col("all") - 1)).alias("at")) for i, x in enumerate(shares)])
    ends = F.array(F.struct(F.lit(0).alias("end"), F.floor("at").alias("rank")), F.struct(F.lit(1).alias("end"), F.ceil("at").alias("rank")))
    wanted = ranked.select("later", "f", "place", "n", "before", F.inline(rank)).select("*", F.inline(ends)).where((F.col("rank") >= F.col("before")) & (F.col("rank") < F.col("before") + F.col("n")))
    found = wanted.select("later", "f", "place", "before", "i", "at", "end", "rank").collect()  # 2 x 2 x shares for each f
    asked = spark.createDataFrame(found, "later int, f int, place bigint, before bigint, i int, at double, end int, rank bigint")
    places = F.broadcast(asked.select("f", "place").distinct())
    values = lines_of().join(places, ["f", "place"]).groupBy("f", "place", "v").agg(F.count(F.lit(1)).alias("n0"), F.count_if("kept").alias("n1"))
    values = values.select("f", "place", "v", F.inline(F.array(*[F.struct(F.lit(k).alias("later"), F.col(f"n{k}").alias("n")) for k in (0, 1)]))).where("n > 0")
    up_to = F.sum("n").over(W.partitionBy("later", "f", "place").orderBy("v"))
    held = values.withColumn("up_to", up_to).join(F.broadcast(asked), ["later", "f", "place"])
    here = held.where((F.col("rank") < F.col("before") + F.col("up_to")) & (F.col("rank") >= F.col("before") + F.col("up_to") - F.col("n")))
    both = here.groupBy("later", "f", "i", "at").agg(F.max(F.when(F.col("end") == 0, F.col("v"))).alias("low"), F.max(F.when(F.col("end") == 1, F.col("v"))).alias("high"))
    mixed = (F.ceil("at") - F.col("at")) * F.col("low") + (F.col("at") - F.floor("at")) * F.col("high")
    return both.select("later", "f", F.when(F.floor("at") == F.ceil("at"), F.col("low")).otherwise(mixed).alias("s")).distinct()


@query(_CHURN)
def candidate_churn(spark, sf_dir):
    """Candidates kept, lost and new after a tenth of the rows went: dyadic bins never gain any, quantiles move.

    One scan counts both versions; a second fetches the few values among which the quantiles lie.
    """
    t = limit(spark, sf_dir)

    def drawn() -> DataFrame:
        """f, cell, v, place, kept; the draws are made once a row, before it is laid out by feature."""
        rows = lines(spark, sf_dir).select(*[SALES8[f].name for f in THREE], draws.uniform(F.col("id"), "jit").alias("jit"), (draws.uniform(F.col("id"), "del") >= 0.1).alias("kept"))
        pairs = F.array(*[F.struct(F.lit(f).alias("f"), draws.cell_code(F.col(SALES8[f].name), SALES8[f].low, SALES8[f].high, BITS).alias("cell")) for f in THREE])
        each = rows.select("jit", "kept", F.inline(pairs)).withColumn("v", F.col("cell") + F.col("jit"))
        return each.select("f", "cell", "v", F.floor(F.col("v") * FINE).alias("place"), "kept")

    counted = cut(drawn().groupBy("f", "cell", "place").agg(F.count(F.lit(1)).alias("n0"), F.count_if("kept").alias("n1")))
    parts = [_exact_quantiles(drawn, counted, [k / 64 for k in range(1, 64)]).select(F.lit("equal_frequency").alias("binning"), "later", "f", "s")]
    for later in (0, 1):
        cells = counted.groupBy("f", "cell").agg(F.sum(f"n{later}").alias("n")).where("n > 0")
        dyadic = bintree.leaves(bintree.pruned(bintree.prefixes(cells, ["f"], BITS), ["f"], t), ["f"], t, BITS)
        parts.append(dyadic.select(F.lit("dyadic").alias("binning"), F.lit(later).alias("later"), "f", F.col("lo").cast("double").alias("s")))
    both = parts[0].unionByName(parts[1]).unionByName(parts[2])
    seen = both.groupBy("binning", "f", "s").agg(F.min("later").alias("a"), F.max("later").alias("b"))
    return seen.groupBy("binning").agg(F.count_if((F.col("a") == 0) & (F.col("b") == 1)).alias("kept"), F.count_if(F.col("b") == 0).alias("lost"), F.count_if(F.col("a") == 1).alias("fresh"))


# --- draws and bagging ---------------------------------------------------------------------------------------------------


@query(f"WITH {REG} SELECT id, (floor(-y / 0.125e0) + (CASE WHEN {u('gq0/0/0')} < -y / 0.125e0 - floor(-y / 0.125e0) THEN 1 ELSE 0 END))::BIGINT AS g, 1::BIGINT AS h FROM w")
def quantized_gradients(spark, sf_dir):
    data = sales8_reg(spark, sf_dir, BITS).withColumns({"run": F.lit(0), "score": F.lit(0.0)})
    return boost.rounded(data, Params(loss="squared", intervals=16), 0).select("id", "g", "h")


@query(f"WITH {REG}, d AS (SELECT intervals, -y / (2e0 / intervals) AS x, {u('bias')} AS u FROM w, (VALUES (8), (16), (32)) AS i(intervals)) SELECT intervals, round(avg((floor(x) + (CASE WHEN u < x - floor(x) THEN 1 ELSE 0 END) - x) * (2e0 / intervals)), 9) AS mean_err FROM d GROUP BY intervals")
def quantization_bias(spark, sf_dir):
    rows = sales8_reg(spark, sf_dir, BITS).select("id", "y", F.explode(F.array(F.lit(8), F.lit(16), F.lit(32))).alias("intervals"))
    step = F.lit(2.0) / F.col("intervals")
    x = -F.col("y") / step
    error = (draws.random_round(x, draws.uniform(F.col("id"), "bias")) - x) * step
    return rows.groupBy("intervals").agg(F.round(F.avg(error), 9).alias("mean_err"))


@query(f"WITH {LI} SELECT floor({u('bag0/0')} * 2)::INT AS part, count(*) AS n FROM li GROUP BY 1")
def bagging_parts(spark, sf_dir):
    rows = lines(spark, sf_dir).select("id", F.lit(0).alias("run"))
    parts = [boost.bag(rows, Params(parts=2), t).agg(F.lit(t).alias("part"), F.count(F.lit(1)).alias("n")) for t in range(2)]
    return parts[0].unionByName(parts[1])


@query(f"WITH {LI} SELECT t AS tree, count(*) AS n FROM li, (SELECT unnest(range(3))::INT AS t) WHERE {u(chr(39) + ' || ' + chr(39) + 'bag0/0/' + chr(39) + ' || t || ' + chr(39))} < 0.5 GROUP BY t")
def bagging_sample(spark, sf_dir):
    rows = lines(spark, sf_dir).select("id", F.lit(0).alias("run"))
    parts = [boost.bag(rows, Params(parts=2, bagging="sample"), t).agg(F.lit(t).alias("tree"), F.count(F.lit(1)).alias("n")) for t in range(3)]
    return parts[0].unionByName(parts[1]).unionByName(parts[2])


# --- growth --------------------------------------------------------------------------------------------------------------


@query(f"{'WITH ' + ROOT} SELECT node, f, cell, count(*) AS n, sum(g)::BIGINT AS g, sum(h)::BIGINT AS h FROM (SELECT node, g, h, unnest(range(8))::INT AS f, unnest(codes) AS cell FROM r1) GROUP BY node, f, cell")
def node_histogram(spark, sf_dir):
    return boost.histogram(rooted(spark, sf_dir), ["node"])


@query(f"WITH {LEVEL1} SELECT f, s, round(gain, 6) AS gain, nl::BIGINT AS nl, gl::BIGINT AS gl, hl::BIGINT AS hl FROM p1c")
def candidate_gains(spark, sf_dir):
    return root_gains(spark, sf_dir).select("f", "s", F.round("gain", 6).alias("gain"), "nl", "gl", "hl")


@query(f"WITH {LEVEL1} SELECT f, s_first, s_last, round(score, 6) AS score, members FROM p1s")
def neighbourhood_scores(spark, sf_dir):
    scores = gain.neighbourhood_scores(root_gains(spark, sf_dir), ["node", "f"], PARAMS.k)
    return scores.select("f", "s_first", "s_last", F.round("score", 6).alias("score"), "members")


@query(f"WITH {LEVEL1} SELECT f, s_first, s_last, round(score, 6) AS score, members FROM p1b")
def best_neighbourhood(spark, sf_dir):
    scores = gain.neighbourhood_scores(root_gains(spark, sf_dir), ["node", "f"], PARAMS.k)
    return gain.best_per_feature(scores, ["node"]).select("f", "s_first", "s_last", F.round("score", 6).alias("score"), "members")


@query(f"WITH {LEVEL1} SELECT node, f, s::INT AS s, round(gain, 6) AS gain, round(score, 6) AS score, eligible::BIGINT AS eligible FROM p1")
def split_choice(spark, sf_dir):
    bins = root_bins(spark, sf_dir).withColumn("run", F.lit(0))
    found = gain.splits(bins, ["run", "node"], PARAMS, F.lit("feat0/0"))
    return found.select("node", "f", "s", F.round("gain", 6).alias("gain"), F.round("score", 6).alias("score"), F.col("eligible").cast("long").alias("eligible"))


@query(f"WITH {LEVEL2} SELECT node, count(*) AS n, sum(g)::BIGINT AS g FROM r2 GROUP BY node")
def route_one_level(spark, sf_dir):
    rows = rooted(spark, sf_dir)
    bins = root_bins(spark, sf_dir).withColumn("run", F.lit(0))
    found = gain.splits(bins, ["run", "node"], PARAMS, F.lit("feat0/0"))
    return boost.route(rows, found).groupBy("node").agg(F.count(F.lit(1)).alias("n"), F.sum("g").alias("g"))


def _tree_sql(levels: int) -> str:
    inner = "SELECT q.node::INT AS node, {d} AS depth, false AS is_leaf, s.f::INT AS f, s.s::INT AS s, q.n, q.g, q.h FROM (SELECT node, count(*) AS n, sum(g)::BIGINT AS g, sum(h)::BIGINT AS h FROM {r} GROUP BY node) q JOIN {a} s ON s.node = q.node"
    leaf = f"SELECT node::INT, {levels}, true, -1, 0, count(*), sum(g)::BIGINT, sum(h)::BIGINT FROM r{levels + 1} GROUP BY node"
    return " UNION ALL ".join([inner.format(d=d, r=f"r{d + 1}", a=f"p{d + 1}") for d in range(levels)] + [leaf])


def _nodes(model) -> DataFrame:
    return boost.nodes_frame(model.base.sparkSession, model).select("node", "depth", "is_leaf", "f", "s", "n", "g", "h")


@query(f"WITH {LEVEL2} {_tree_sql(1)}")
def tree_depth1(spark, sf_dir):
    return _nodes(boost.learn(sales8_cls(spark, sf_dir, BITS), STUMP))


@query(f"WITH {LEVEL2} {_tree_sql(2)}")
def tree_depth2(spark, sf_dir):
    """The flagship: a robust tree of depth two on all rows."""
    return _nodes(boost.learn(sales8_cls(spark, sf_dir, BITS), PARAMS))


_LEAVES = f"WITH {LEVEL2}, v AS (SELECT node, -(sum(g) * 0.125e0) / (sum(h) * 0.015625e0) AS w FROM r2 GROUP BY node)"


@query(f"{_LEAVES} SELECT node::INT AS node, round(w, 9) AS w FROM v")
def leaf_weights(spark, sf_dir):
    return boost.nodes_frame(spark, boost.learn(sales8_cls(spark, sf_dir, BITS), STUMP)).where("is_leaf").select("node", F.round("w", 9).alias("w"))


_SCORES = f"{_LEAVES}, p AS (SELECT r2.id, w.y, 0.3e0 * v.w AS score FROM r2 JOIN v USING (node) JOIN w ON w.id = r2.id)"


def _scored(spark, sf_dir) -> DataFrame:
    rows = sales8_cls(spark, sf_dir, BITS)
    return boost.scored(rows.withColumn("run", F.lit(0)), boost.learn(rows, STUMP))


@query(f"{_SCORES} SELECT id, round(score, 9) AS score FROM p")
def predict_stump(spark, sf_dir):
    return _scored(spark, sf_dir).select("id", F.round("score", 9).alias("score"))


@query(f"{_SCORES} SELECT 'stump' AS kind, round(avg(((score > 0)::INT <> y::INT)::INT), 9) AS value FROM p")
def error_rate(spark, sf_dir):
    return metrics.error_rate(_scored(spark, sf_dir).withColumn("kind", F.lit("stump")), ["kind"]).select("kind", F.round("value", 9).alias("value"))


@query(f"{_SCORES} SELECT 'stump' AS kind, round(sqrt(avg((score - y) * (score - y))), 9) AS value FROM p")
def rmse(spark, sf_dir):
    return metrics.rmse(_scored(spark, sf_dir).withColumn("kind", F.lit("stump")), ["kind"]).select("kind", F.round("value", 9).alias("value"))


# --- requests and unlearning ---------------------------------------------------------------------------------------------


@query(f"WITH {LI}, q AS (SELECT DISTINCT user_id FROM events WHERE event_type = 'error') SELECT user_id, count(*) AS lines FROM q JOIN orders ON o_custkey = user_id JOIN li ON l_orderkey = o_orderkey GROUP BY user_id")
def deletion_cascade(spark, sf_dir):
    users = table(spark, sf_dir, "events").where("event_type = 'error'").select("user_id")
    return requests.cascade(users, table(spark, sf_dir, "orders"), lines(spark, sf_dir)).groupBy("user_id").agg(F.count(F.lit(1)).alias("lines"))


@query(f"WITH {LI} SELECT id FROM li WHERE {u('del')} < 0.01")
def random_deletion(spark, sf_dir):
    return requests.random_ids(lines(spark, sf_dir), 0.01)


@query(f"WITH {LI} SELECT l_returnflag, count(*) AS n FROM li WHERE id NOT IN (SELECT id FROM li WHERE {u('del')} < 0.1) GROUP BY l_returnflag")
def remained_rows(spark, sf_dir):
    rows = lines(spark, sf_dir)
    return requests.remained(rows, requests.random_ids(rows, 0.1)).groupBy("l_returnflag").agg(F.count(F.lit(1)).alias("n"))


@query(f"WITH {LI} SELECT id FROM li WHERE l_extendedprice > (SELECT quantile_cont(l_extendedprice, 0.99) FROM li)")
def correlated_deletion(spark, sf_dir):
    return requests.by_range(lines(spark, sf_dir), "l_extendedprice", 0.01)


@query("SELECT user_id, min(ts) AS first_ts, count(*) AS requests FROM events WHERE event_type = 'error' GROUP BY user_id")
def audit_log(spark, sf_dir):
    return requests.audit(table(spark, sf_dir, "events").where("event_type = 'error'"))


def _forgotten(spark, sf_dir):
    rows = sales8_cls(spark, sf_dir, BITS)
    model = boost.learn(rows, STUMP)
    return model, requests.random_ids(rows, 0.1), rows


@query(f"WITH {LEVEL2} SELECT node::INT AS node, count(*) AS n, sum(g)::BIGINT AS g, sum(h)::BIGINT AS h FROM (SELECT node, id, g, h FROM r1 UNION ALL SELECT node, id, g, h FROM r2) WHERE {u('del')} < 0.1 GROUP BY node")
def locate_deleted(spark, sf_dir):
    """Sums of the deleted rows at every node on their stored paths."""
    model, ids, _ = _forgotten(spark, sf_dir)
    held = unlearn.locate(model, ids)
    return held.select("g", "h", F.explode(F.array(F.lit(1), F.col("leaf"))).alias("node")).groupBy("node").agg(F.count(F.lit(1)).alias("n"), F.sum("g").alias("g"), F.sum("h").alias("h"))


# The threshold after the deletion: most gain among the remembered candidates, by the remaining rows.
_FORGET = f"""WITH {LEVEL2}, m AS (SELECT c.s FROM p1d d JOIN p1c c ON c.node = d.node AND c.f = d.f AND c.s BETWEEN d.s_first AND d.s_last),
k AS (SELECT r1.*, codes[(SELECT f FROM p1) + 1] AS cell FROM r1 WHERE NOT {u('del')} < 0.1),
z AS (SELECT m.s, sum(g) FILTER (cell < m.s) * 0.125e0 AS gl, sum(h) FILTER (cell < m.s) * 0.015625e0 AS hl, sum(g) * 0.125e0 AS gt, sum(h) * 0.015625e0 AS ht FROM k, m GROUP BY m.s),
y AS (SELECT s FROM z ORDER BY coalesce(0.5e0 * (gl * gl / nullif(hl, 0) + (gt - gl) * (gt - gl) / nullif(ht - hl, 0) - gt * gt / nullif(ht, 0)), 0e0) DESC, s LIMIT 1),
o AS (SELECT 2 + (cell >= (SELECT s FROM y))::INT AS node, g, h FROM k)"""


@query(f"{_FORGET} SELECT 1 AS node, (SELECT s FROM p1)::INT AS s_old, (SELECT s FROM y)::INT AS s_new")
def repick_threshold(spark, sf_dir):
    model, ids, _ = _forgotten(spark, sf_dir)
    after = unlearn.unlearn(model, ids)
    return spark.createDataFrame([(1, model.nodes[0, 0, 1].s, after.nodes[0, 0, 1].s)], "node int, s_old int, s_new int")


@query(f"{_FORGET} SELECT 1 AS node, (SELECT s FROM y)::INT AS s, count(*) AS n, sum(g)::BIGINT AS g, sum(h)::BIGINT AS h FROM k UNION ALL SELECT node, 0, count(*), sum(g)::BIGINT, sum(h)::BIGINT FROM o GROUP BY node")
def unlearn_stump(spark, sf_dir):
    """Node sums after a tenth of the rows was unlearned, thresholds moved; the SQL recounts the remaining rows."""
    model, ids, _ = _forgotten(spark, sf_dir)
    return _nodes(unlearn.unlearn(model, ids)).select("node", "s", "n", "g", "h")


# --- theory --------------------------------------------------------------------------------------------------------------

_PER = f"""{SALES}, d AS (SELECT id, (codes[2] // 4 * 4)::BIGINT AS lo, 0.5e0 - y AS g, 0.25e0 AS h FROM w),
e AS (SELECT lo, count(*) AS n, sum(g) AS g, sum(h) AS h, sum(g * g) AS g2 FROM d GROUP BY lo),
b AS (SELECT lo AS s, sum(n) OVER p AS nl, sum(g) OVER p AS gl, sum(h) OVER p AS hl, sum(g2) OVER p AS ql, sum(n) OVER () AS nt, sum(g) OVER () AS gt, sum(h) OVER () AS ht, sum(g2) OVER () AS qt FROM e WINDOW p AS (ORDER BY lo ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
c AS (SELECT *, gt - gl AS gr, ht - hl AS hr, qt - ql AS qr FROM b WHERE nl IS NOT NULL)"""
_PHI = "(gl * gl / hl + gr * gr / hr - gt * gt / ht)"
_NOISE = "(ql / hl + qr / hr - qt / ht)"


def priced(spark, sf_dir) -> DataFrame:
    """id, lo, g, h of price on 64 bins, logistic at score 0, with a constant key."""
    rows = sales8_cls(spark, sf_dir, BITS)
    return rows.select(F.lit(1).alias("node"), "id", (F.floor(F.get("codes", F.lit(1)) / 4) * 4).alias("lo"), (0.5 - F.col("y")).alias("g"), F.lit(0.25).alias("h"))


def _bins(rows: DataFrame) -> DataFrame:
    return rows.groupBy("node", "lo").agg(F.count(F.lit(1)).alias("n"), F.sum("g").alias("g"), F.sum("h").alias("h"), F.sum(F.col("g") * F.col("g")).alias("g2"))


_CURVE = f"""WITH {SALES}, d AS (SELECT id, (codes[2] // 4 * 4)::BIGINT AS lo, 0.5e0 - y AS g, 0.25e0 AS h, {u('del')} < 0.1 AS gone FROM w),
e AS (SELECT lo, sum(g) AS g, sum(h) AS h, coalesce(sum(g) FILTER (NOT gone), 0e0) AS kg, coalesce(sum(h) FILTER (NOT gone), 0e0) AS kh FROM d GROUP BY lo),
b AS (SELECT lo AS s, sum(g) OVER p AS gl, sum(h) OVER p AS hl, sum(g) OVER () AS gt, sum(h) OVER () AS ht, sum(kg) OVER p AS kgl, sum(kh) OVER p AS khl, sum(kg) OVER () AS kgt, sum(kh) OVER () AS kht FROM e WINDOW p AS (ORDER BY lo ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
c AS (SELECT s, 0.5e0 * (gl * gl / nullif(hl, 0) + (gt - gl) * (gt - gl) / nullif(ht - hl, 0) - gt * gt / ht) AS phi0,
  0.5e0 * (kgl * kgl / nullif(khl, 0) + (kgt - kgl) * (kgt - kgl) / nullif(kht - khl, 0) - kgt * kgt / kht) AS phi1 FROM b WHERE hl IS NOT NULL)"""


def _curve(spark, sf_dir) -> DataFrame:
    rows = priced(spark, sf_dir)
    return theory.gain_after(_bins(rows), _bins(rows.where(draws.uniform(F.col("id"), "del") < 0.1)), ["node"])


@query(f"{_CURVE} SELECT s, round(phi0, 6) AS phi0, round(phi1, 6) AS phi1, round(phi0 - phi1, 6) AS delta FROM c")
def delta_gain_curve(spark, sf_dir):
    return _curve(spark, sf_dir).select("s", F.round("phi0", 6).alias("phi0"), F.round("phi1", 6).alias("phi1"), F.round(F.col("phi0") - F.col("phi1"), 6).alias("delta"))


@query(f"{_CURVE}, r AS (SELECT *, row_number() OVER (ORDER BY s) AS k FROM c) SELECT s_old, s_new, abs(k1 - k0)::BIGINT AS steps FROM (SELECT s AS s_old, k AS k0 FROM r ORDER BY phi0 DESC, s LIMIT 1), (SELECT s AS s_new, k AS k1 FROM r ORDER BY phi1 DESC, s LIMIT 1)")
def argmax_shift(spark, sf_dir):
    return theory.argmax_shift(_curve(spark, sf_dir), ["node"]).select("s_old", "s_new", "steps")


@query(f"WITH {_PER} SELECT lo, round(100e0 * g / n, 6) AS mean, round(100e0 * g2 / n + 100e0 * 99e0 * (g / n) * (g / n), 6) AS second_moment FROM e")
def deleted_sum_moments(spark, sf_dir):
    mean, second = theory.deleted_moments(F.col("g"), F.col("g2"), F.col("n"), 100.0)
    return _bins(priced(spark, sf_dir)).select("lo", F.round(mean, 6).alias("mean"), F.round(second, 6).alias("second_moment"))


def _expected(ratio: float) -> str:
    """The mean gain after a share of the rows went, by the sums of both sides and of the node."""
    keep = 1 - ratio
    side = lambda x: f"((({keep * keep!r}::DOUBLE - {ratio!r}::DOUBLE / nt) * g{x} * g{x} + {ratio!r}::DOUBLE * q{x}) / ({keep!r}::DOUBLE * h{x}))"
    return f"({side('l')} + {side('r')} - {side('t')})"


@query(f"WITH {_PER} SELECT s, round({_PHI}, 6) AS phi, round({_expected(0.01)}, 6) AS expected FROM c")
def expected_gain(spark, sf_dir):
    found = theory.expected_gain(theory.sides(_bins(priced(spark, sf_dir)), ["node"]), ["node"], 0.01)
    return found.select("s", F.round("phi", 6).alias("phi"), F.round("expected", 6).alias("expected"))


@query(f"WITH {_PER} SELECT s, round({_NOISE} / nullif({_PHI}, 0), 6) AS zeta FROM c")
def zeta_per_candidate(spark, sf_dir):
    return theory.zeta(theory.sides(_bins(priced(spark, sf_dir)), ["node"]), ["node"]).select("s", F.round("zeta", 6).alias("zeta"))


@query(f"WITH {_PER}, z AS (SELECT 0.01e0 * {_NOISE} / nullif({_PHI}, 0) AS z FROM c) SELECT 'sales8_cls' AS workload, round(avg(z), 6) AS mean, round(stddev_samp(z), 6) AS sd, round(median(z), 6) AS median FROM z")
def zeta_summary(spark, sf_dir):
    z = theory.zeta(theory.sides(_bins(priced(spark, sf_dir)), ["node"]), ["node"]).select((0.01 * F.col("zeta")).alias("z"))
    return z.agg(F.lit("sales8_cls").alias("workload"), F.round(F.avg("z"), 6).alias("mean"), F.round(F.stddev_samp("z"), 6).alias("sd"), F.round(F.median("z"), 6).alias("median"))


@query(f"WITH {_PER} SELECT s, round(-({_PHI} - {_NOISE}) / nt, 9) AS alpha FROM c")
def gain_slope(spark, sf_dir):
    return theory.zeta(theory.sides(_bins(priced(spark, sf_dir)), ["node"]), ["node"]).select("s", F.round("alpha", 9).alias("alpha"))


_MC = f"""WITH {_PER}, mc AS (SELECT rep, lo, sum(g) AS g, sum(h) AS h FROM d, (SELECT unnest(range(50)) AS rep) WHERE {u('mc', "id || '/' || rep")} >= 0.1 GROUP BY rep, lo),
mb AS (SELECT rep, lo AS s, sum(g) OVER p AS gl, sum(h) OVER p AS hl, sum(g) OVER t AS gt, sum(h) OVER t AS ht FROM mc
  WINDOW p AS (PARTITION BY rep ORDER BY lo ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), t AS (PARTITION BY rep)),
mg AS (SELECT s, gl * gl / hl + (gt - gl) * (gt - gl) / (ht - hl) - gt * gt / ht AS gain FROM mb WHERE gl IS NOT NULL),
mm AS (SELECT s, avg(gain) AS mean, stddev_samp(gain) AS sd FROM mg GROUP BY s)
SELECT s, round({_PHI}, 6) AS phi, round({_expected(0.1)}, 6) AS expected, round(mean, 6) AS mean, round(sd, 6) AS sd FROM c JOIN mm USING (s)"""


@query(_MC)
def mc_expected_gain(spark, sf_dir):
    """Mean gain over 50 random deletions of a tenth of the rows, beside the expected one."""
    rows = priced(spark, sf_dir)
    mean = theory.monte_carlo(rows, ["node"], 0.1, 50, fast=False)
    both = mean.join(theory.expected_gain(theory.sides(_bins(rows), ["node"]), ["node"], 0.1), ["node", "s"])
    return both.select("s", *[F.round(c, 6).alias(c) for c in ("phi", "expected", "mean", "sd")])


@query(f"{_CURVE} SELECT s, round(phi1, 6) AS phi1 FROM c")
def gain_after_removal(spark, sf_dir):
    return _curve(spark, sf_dir).select("s", F.round("phi1", 6).alias("phi1"))


# --- measures ------------------------------------------------------------------------------------------------------------

# Predictions of 20 stump replicas on parts: each replica's threshold is drawn by hash; M_d draws anew in one of five.
_PREDS = f"""WITH r AS (SELECT unnest(range(20)) AS run), k AS (SELECT 'M_r' AS kind UNION ALL SELECT 'M_d'),
t AS (SELECT kind, run, 400 + 200 * {u('thr', "CASE WHEN kind = 'M_d' AND run % 5 = 0 THEN 'x' || run ELSE run::VARCHAR END")} AS t FROM r, k),
p AS (SELECT kind, run, p_partkey::VARCHAR AS id, CASE WHEN p_partkey % 1000 < t THEN -1e0 + t / 1000e0 ELSE t / 1000e0 END AS score FROM part, t)"""
_BINS = """, e AS (SELECT min(score) AS lo, max(score) AS hi FROM p),
b AS (SELECT kind, id, least(9, floor((score - lo) / (hi - lo) * 10)) AS bin, count(*) / 20e0 AS q FROM p, e GROUP BY kind, id, bin),
h AS (SELECT id, 1e0 - sum(sqrt(a * c)) AS h2 FROM (SELECT id, bin, coalesce(sum(q) FILTER (kind = 'M_r'), 0e0) AS a, coalesce(sum(q) FILTER (kind = 'M_d'), 0e0) AS c FROM b GROUP BY id, bin) GROUP BY id)"""


def stump_predictions(spark, sf_dir) -> DataFrame:
    kinds = spark.range(20).select(F.col("id").alias("run"), F.explode(F.array(F.lit("M_r"), F.lit("M_d"))).alias("kind"))
    key = F.when((F.col("kind") == "M_d") & (F.col("run") % 5 == 0), F.concat(F.lit("x"), F.col("run").cast("string"))).otherwise(F.col("run").cast("string"))
    thresholds = kinds.withColumn("t", 400 + 200 * draws.uniform(key, "thr"))
    rows = table(spark, sf_dir, "part").select(F.col("p_partkey").cast("string").alias("id"), (F.col("p_partkey") % 1000).alias("k"))
    return rows.crossJoin(F.broadcast(thresholds)).select("kind", "run", "id", F.when(F.col("k") < F.col("t"), -1.0 + F.col("t") / 1000.0).otherwise(F.col("t") / 1000.0).alias("score"))


@query(_PREDS + _BINS + " SELECT id, round(h2, 9) AS h2 FROM h")
def hellinger_per_instance(spark, sf_dir):
    return metrics.hellinger(stump_predictions(spark, sf_dir), "M_r", "M_d", 10).select("id", F.round("h2", 9).alias("h2"))


@query(_PREDS + _BINS + " SELECT round(avg(h2), 9) AS mean, round(stddev_samp(h2), 9) AS sd FROM h")
def hellinger_summary(spark, sf_dir):
    found = metrics.summary(metrics.hellinger(stump_predictions(spark, sf_dir), "M_r", "M_d", 10), "h2")
    return found.select(F.round("mean", 9).alias("mean"), F.round("sd", 9).alias("sd"))


@query(_PREDS + " SELECT count(*) FILTER ((a.score > 0) = (d.score > 0)) AS n_same_class, count(*) FILTER ((a.score > 0) = (d.score > 0) AND a.score <> d.score) AS n_diff_score FROM p a JOIN p d ON a.id = d.id AND a.run = d.run AND a.kind = 'M_r' AND d.kind = 'M_d'")
def hidden_difference(spark, sf_dir):
    return metrics.hidden_difference(stump_predictions(spark, sf_dir), "M_r", "M_d")


@query(_PREDS + _BINS + " SELECT round(max(abs(ln(a.q / d.q))), 9) AS max_abs_ln FROM b a JOIN b d ON a.id = d.id AND a.bin = d.bin AND a.kind = 'M_r' AND d.kind = 'M_d'")
def log_ratio(spark, sf_dir):
    return metrics.log_ratio(stump_predictions(spark, sf_dir), "M_r", "M_d", 10).select(F.round("max_abs_ln", 9).alias("max_abs_ln"))


@query(_PREDS + ", r2 AS (SELECT kind, run, avg(((score > 0)::INT <> (p_partkey % 1000 > 500)::INT)::INT) AS e FROM p JOIN part ON p_partkey::VARCHAR = id GROUP BY kind, run) SELECT kind, round(avg(e), 9) AS mean, round(stddev_samp(e), 9) AS sd FROM r2 GROUP BY kind")
def error_summary(spark, sf_dir):
    labels = table(spark, sf_dir, "part").select(F.col("p_partkey").cast("string").alias("id"), (F.col("p_partkey") % 1000 > 500).cast("double").alias("y"))
    errors = metrics.error_rate(stump_predictions(spark, sf_dir).join(labels, "id"), ["kind", "run"])
    return metrics.summary(errors, "value", ["kind"]).select("kind", F.round("mean", 9).alias("mean"), F.round("sd", 9).alias("sd"))


#: Two amounts of a line whose ratio is averaged: what a unit costs, what discounts spare, and what taxes add.
RATIOS = (("unit", "l_extendedprice", "l_quantity"), ("spared", "l_extendedprice", "l_extendedprice * (1 - l_discount)"), ("added", "l_extendedprice * (1 + l_tax)", "l_extendedprice"))


@query("SELECT vs, round(exp(avg(ln(x))), 4) AS geomean FROM (" + " UNION ALL ".join(f"SELECT '{k}' AS vs, ({a})::DOUBLE / nullif({b}, 0)::DOUBLE AS x FROM lineitem" for k, a, b in RATIOS) + ") WHERE x > 0 GROUP BY vs")
def speedup_geomean(spark, sf_dir):
    """Geometric means of ratios, as speed-ups are averaged, on three ratios of every line."""
    pairs = F.array(*[F.struct(F.lit(k).alias("vs"), F.try_divide(F.expr(a).cast("double"), F.expr(b).cast("double")).alias("x")) for k, a, b in RATIOS])
    long = table(spark, sf_dir, "lineitem").select(F.inline(pairs)).where("x > 0")
    return metrics.geometric_mean(long, F.col("x"), ["vs"]).select("vs", F.round("geomean", 4).alias("geomean"))
