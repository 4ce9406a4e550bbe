"""Queries about costs and bounds. Orders come from an arithmetic hash that any SQL engine can repeat; answers are numbers, for the reader to hold against the bounds."""

from __future__ import annotations

from functools import reduce
from itertools import combinations_with_replacement

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .functions import scoring as S
from .operators import topk, verify
from .plans import bounds
from .queries import K, SCORE_SQL, _depths, _list, _ranked, add, sql_match, sql_pivot
from .sources.tables import table
from .workloads import WORKLOADS, Workload

#: Multipliers and shifts of the hash, by list.
MULTIPLIERS, SHIFTS, TWISTS = (48_271, 69_621, 16_807, 39_373), (11, 7_919, 104_729, 1_299_709), (3_571, 7_477, 9_973, 2_063)
#: (lists, objects of a skeleton) of the sweep, and how many answers are asked for.
SWEEP = ((2, 1_000), (2, 10_000), (2, 100_000), (2, 1_000_000), (3, 1_000), (3, 10_000), (3, 100_000), (4, 1_000), (4, 10_000))
SMALL = tuple(x for x in SWEEP if x[1] <= 10_000)
KS = (1, 10, 100)


def mixed(obj: str, seed: str, i: int) -> str:
    """An expression below PRIME of the i-th list, for Spark and for other engines: squared twice, so that neighbours part."""
    p = bounds.PRIME
    u = f"(({obj}) * {MULTIPLIERS[i]} + ({seed}) * {15_485_863 + 2 * i} + {SHIFTS[i]}) % {p}"
    v = f"((({u}) * ({u})) % {p} + {TWISTS[i]} * ({u})) % {p}"
    return f"((({v}) * ({v})) + ({u})) % {p}"


def _objects(n: int) -> tuple[str, str]:
    """The table, and its key, whose rows are the objects of skeletons of n."""
    return ("part", "p_partkey") if n <= 1000 else ("orders", "o_orderkey")


def skeletons(spark: SparkSession, d: str, n: int, m: int) -> DataFrame:
    """(seed, obj_id, objects, r0..) in the orders of the hash: every row of a table in one skeleton, n keys in a row to each; ``objects`` counts those that are there."""
    name, key = _objects(n)
    rows = table(spark, d, name).select(F.col(key).cast("long").alias("obj_id")).withColumn("seed", F.expr(f"obj_id div {n}"))
    rows = rows.select("seed", "obj_id", *(F.expr(mixed("obj_id", "seed", i)).alias(f"h{i}") for i in range(m)))
    ranks = [F.row_number().over(Window.partitionBy("seed").orderBy(f"h{i}", "obj_id")).cast("long").alias(f"r{i}") for i in range(m)]
    return rows.select("seed", "obj_id", F.count("*").over(Window.partitionBy("seed")).alias("objects"), *ranks)


def skeletons_sql(n: int, m: int) -> str:
    name, key = _objects(n)
    ranks = ", ".join(f"row_number() OVER (PARTITION BY seed ORDER BY {mixed('obj_id', 'seed', i)}, obj_id) AS r{i}" for i in range(m))
    return f"SELECT seed, obj_id, count(*) OVER (PARTITION BY seed) AS objects, {ranks} FROM (SELECT CAST({key} AS BIGINT) AS obj_id, CAST({key} // {n} AS BIGINT) AS seed FROM {name})"


def ledger(spark: SparkSession, d: str, specs=SWEEP) -> DataFrame:
    """(m, n, objects, k, seed, t, seen): what the general method does on every skeleton, for every k at once that has as many objects. One shuffle by skeleton."""
    parts = []
    for m, n in specs:
        ranks = [F.col(f"r{i}") for i in range(m)]
        rows = skeletons(spark, d, n, m).select("seed", "obj_id", "objects", F.greatest(*ranks).alias("worst"), F.least(*ranks).alias("first"))
        rows = rows.withColumn("place", F.row_number().over(Window.partitionBy("seed").orderBy("worst", "obj_id")))
        rows = rows.withColumns({f"t{k}": F.max(F.when(F.col("place") == k, F.col("worst"))).over(Window.partitionBy("seed")) for k in KS})
        cells = [F.struct(F.lit(k).cast("long").alias("k"), F.max(f"t{k}").alias("t"), F.count_if(F.col("first") <= F.col(f"t{k}")).alias("seen")) for k in KS]
        found = rows.groupBy("seed").agg(F.max("objects").alias("objects"), F.array(*cells).alias("x")).select("seed", "objects", F.inline("x")).where("t IS NOT NULL")
        parts.append(found.select(F.lit(m).cast("long").alias("m"), F.lit(n).cast("long").alias("n"), "objects", "k", "seed", "t", "seen"))
    return reduce(DataFrame.unionByName, parts)


def ledger_sql(specs=SWEEP) -> str:
    parts = []
    for m, n in specs:
        ranks = ", ".join(f"r{i}" for i in range(m))
        rows = f"SELECT seed, obj_id, objects, greatest({ranks}) AS worst, least({ranks}) AS first FROM ({skeletons_sql(n, m)})"
        parts.append(
            f"SELECT CAST({m} AS BIGINT) AS m, CAST({n} AS BIGINT) AS n, s.objects, s.k, s.seed, s.t, count(*) AS seen FROM (SELECT seed, objects, k, worst AS t FROM (SELECT *, row_number() OVER (PARTITION BY seed ORDER BY worst, obj_id) AS k FROM ({rows})) WHERE k IN {KS}) s "
            f"JOIN ({rows}) r ON r.seed = s.seed AND r.first <= s.t GROUP BY s.objects, s.k, s.seed, s.t"
        )
    return " UNION ALL ".join(f"SELECT * FROM ({p})" for p in parts)


_UNIT = "pow(CAST(objects AS DOUBLE), (m - 1) / CAST(m AS DOUBLE)) * pow(CAST(k AS DOUBLE), 1 / CAST(m AS DOUBLE))"
_E3 = "CAST(floor(1000 * ({}) + 0.5) AS BIGINT)"


def _summary(name: str, select: str, group: str, specs=SMALL) -> None:
    """One statement over the ledger, which both engines understand."""

    def build(spark: SparkSession, d: str) -> DataFrame:
        return ledger(spark, d, specs).selectExpr("*", f"{_UNIT} AS unit", "m * seen AS total", "m * t AS sorted").groupBy(*group.split(", ")).agg(*(F.expr(x) for x in select.split("; ")))

    add(name, build, f"SELECT {group}, {select.replace('; ', ', ')} FROM (SELECT *, {_UNIT} AS unit, m * seen AS total, m * t AS sorted FROM ({ledger_sql(specs)})) GROUP BY {group}")


_summary("bounds_sweep", "count(*) AS skeletons; CAST(sum(t) AS BIGINT) AS depths; CAST(sum(total) AS BIGINT) AS accesses; CAST(max(total) AS BIGINT) AS most; " + _E3.format("avg(total / unit)") + " AS cost_e3", "m, n, k", SWEEP)
_summary("bounds_exceedance", "; ".join(f"CAST(sum(CASE WHEN total > {c} * unit THEN 1 ELSE 0 END) AS BIGINT) AS over_{c}" for c in (2, 4, 8, 16)) + "; count(*) AS skeletons", "m, n, k")
_summary("bounds_lower_tail", "; ".join(f"CAST(sum(CASE WHEN {x} <= {v} * unit THEN 1 ELSE 0 END) AS BIGINT) AS {x}_{int(100 * v)}" for x in ("total", "sorted") for v in (0.5, 1.0, 2.0)) + "; count(*) AS skeletons", "m, n, k")
_summary("bounds_certificate", _E3.format("min(total / unit)") + " AS low_e3; " + _E3.format("max(total / unit)") + " AS high_e3; CAST(max(CASE WHEN total - sorted > (m - 1) * sorted THEN 1 ELSE 0 END) AS BIGINT) AS random_over_bound", "m, k")
_summary("bounds_exponent", _E3.format("regr_slope(ln(CAST(total AS DOUBLE)), ln(CAST(objects AS DOUBLE)))") + " AS slope_e3", "m, k", tuple(x for x in SWEEP if x[1] <= 100_000))


def _simulated(spark: SparkSession, d: str) -> DataFrame:
    """The same ledger by a grouped function over each skeleton's rows, for methods that no aggregate expresses."""

    def run(rows):
        import pandas as pd

        ranks = rows[["r0", "r1"]]
        worst = ranks.max(axis=1).sort_values(kind="stable")
        out = [(int(rows["seed"].iloc[0]), k, int(worst.iloc[k - 1]), int((ranks.min(axis=1) <= worst.iloc[k - 1]).sum())) for k in KS if k <= len(rows)]
        return pd.DataFrame(out, columns=["seed", "k", "t", "seen"])

    return skeletons(spark, d, 1000, 2).groupBy("seed").applyInPandas(run, "seed long, k long, t long, seen long")


add("bounds_grouped_simulation", _simulated, f"SELECT seed, k, t, seen FROM ({ledger_sql(((2, 1_000),))})")


# Correlated lists, over the orders table: quarters of correlation, so that everything is whole numbers.
_RHOS = (-4, -2, 0, 2, 4)


def _correlated(spark: SparkSession, d: str) -> DataFrame:
    rows = table(spark, d, "orders").select(F.col("o_orderkey").cast("long").alias("obj_id")).crossJoin(spark.createDataFrame([(r,) for r in _RHOS], "rho long"))
    rows = rows.select("rho", "obj_id", F.expr(mixed("obj_id", "1", 0)).alias("a"), F.expr(f"rho * ({mixed('obj_id', '1', 0)}) + (4 - abs(rho)) * ({mixed('obj_id', '1', 1)})").alias("b"))
    rank = lambda c: F.row_number().over(Window.partitionBy("rho").orderBy(F.desc(c), "obj_id"))
    rows = rows.select("rho", "obj_id", rank("a").alias("r0"), rank("b").alias("r1")).select("rho", "obj_id", F.greatest("r0", "r1").alias("worst"), F.least("r0", "r1").alias("first"))
    stops = rows.withColumn("place", F.row_number().over(Window.partitionBy("rho").orderBy("worst", "obj_id"))).where(F.col("place") == K).select("rho", F.col("worst").cast("long").alias("t"))
    return rows.join(F.broadcast(stops), "rho").where(F.col("first") <= F.col("t")).groupBy("rho", "t").agg((2 * F.count("*")).alias("accesses"))


_A, _B = mixed("obj_id", "1", 0), f"rho * ({mixed('obj_id', '1', 0)}) + (4 - abs(rho)) * ({mixed('obj_id', '1', 1)})"
add(
    "bounds_correlation",
    _correlated,
    f"WITH o AS (SELECT CAST(o_orderkey AS BIGINT) AS obj_id, rho FROM orders, (SELECT unnest({list(_RHOS)})::BIGINT AS rho)), r AS (SELECT rho, obj_id, row_number() OVER (PARTITION BY rho ORDER BY {_A} DESC, obj_id) AS r0, row_number() OVER (PARTITION BY rho ORDER BY {_B} DESC, obj_id) AS r1 FROM o), "
    f"x AS (SELECT rho, obj_id, greatest(r0, r1) AS worst, least(r0, r1) AS first FROM r), s AS (SELECT rho, worst AS t FROM (SELECT *, row_number() OVER (PARTITION BY rho ORDER BY worst, obj_id) AS place FROM x) WHERE place = {K}) "
    "SELECT x.rho, s.t, CAST(2 * count(*) AS BIGINT) AS accesses FROM x JOIN s ON x.rho = s.rho AND x.first <= s.t GROUP BY x.rho, s.t",
)

# Independence: statements that place j of one list and place j2 of another hold the same object, and the same with places renamed.
_HOLDS = (("r0 = 1 AND r1 = 1", "a"), ("r1 = 2 AND r2 = 2", "b"))
_RENAMED = (("r0 = 4 AND r1 = 3", "a"), ("r1 = 1 AND r2 = 2", "b"))


def _independent(statements) -> tuple:
    held = "; ".join(f"max(CASE WHEN {c} THEN 1 ELSE 0 END) AS {x}" for c, x in statements)
    out = "CAST(sum(a) AS BIGINT) AS first; CAST(sum(b) AS BIGINT) AS second; CAST(sum(a * b) AS BIGINT) AS both; count(*) AS skeletons"

    def build(spark: SparkSession, d: str) -> DataFrame:
        return skeletons(spark, d, 4, 3).groupBy("seed").agg(*(F.expr(x) for x in held.split("; "))).agg(*(F.expr(x) for x in out.split("; ")))

    return build, f"SELECT {out.replace('; ', ', ')} FROM (SELECT seed, {held.replace('; ', ', ')} FROM ({skeletons_sql(4, 3)}) GROUP BY seed)"


add("bounds_independence", *_independent(_HOLDS))
add("bounds_renaming", *_independent(_RENAMED))


# The tail of intersections: a fixed tenth of the customers and random tenths of them.
def _tail(spark: SparkSession, d: str) -> DataFrame:
    rows = table(spark, d, "customer").select(F.col("c_custkey").cast("long").alias("i")).crossJoin(spark.range(200).withColumnRenamed("id", "rep"))
    sizes = rows.groupBy("rep").agg(F.count("*").alias("n"), F.count_if(F.col("i") % 10 == 3).alias("l1"), F.count_if(F.expr(f"({mixed('i', 'rep', 0)}) % 10 = 0")).alias("l2"), F.count_if(F.expr(f"i % 10 = 3 AND ({mixed('i', 'rep', 0)}) % 10 = 0")).alias("both"))
    return sizes.agg(F.count("*").alias("sets"), F.sum("both").alias("members"), F.count_if(2 * F.col("both") * F.col("n") <= F.col("l1") * F.col("l2")).alias("halved"), F.expr(_E3.format("avg(exp(-l1 * l2 / CAST(10 * n AS DOUBLE)))")).alias("bound_e3"))


add(
    "bounds_intersection_tail",
    _tail,
    f"SELECT count(*) AS sets, CAST(sum(\"both\") AS BIGINT) AS members, count(*) FILTER (2 * \"both\" * n <= l1 * l2) AS halved, {_E3.format('avg(exp(-l1 * l2 / CAST(10 * n AS DOUBLE)))')} AS bound_e3 FROM (SELECT rep, count(*) AS n, count(*) FILTER (i % 10 = 3) AS l1, "
    f"count(*) FILTER (({mixed('i', 'rep', 0)}) % 10 = 0) AS l2, count(*) FILTER (i % 10 = 3 AND ({mixed('i', 'rep', 0)}) % 10 = 0) AS \"both\" FROM (SELECT CAST(c_custkey AS BIGINT) AS i FROM customer), range(200) AS s(rep) GROUP BY rep)",
)


# The one-sided walk's mean stop, against its bound.
_STOP = "CAST(CASE WHEN 1 - (r0 - 0.5e0) / objects >= {g} * (1 - (r1 - 0.5e0) / objects) THEN r1 END AS BIGINT)"
_TOPS = (0.5, 0.9, 0.99)


def _stops(spark: SparkSession, d: str) -> DataFrame:
    stops = skeletons(spark, d, 2000, 2).groupBy("seed").agg(*(F.expr(f"min({_STOP.format(g=f'{g}e0')})").alias(f"stop{i}") for i, g in enumerate(_TOPS)))
    cells = [F.struct(F.lit(int(100 * g)).cast("long").alias("top_e2"), F.count("*").alias("walks"), F.sum(f"stop{i}").alias("objects"), F.lit(int(1000 / (1 - g) + 0.5)).cast("long").alias("bound_e3")) for i, g in enumerate(_TOPS)]
    return stops.agg(F.array(*cells).alias("x")).select(F.inline("x"))


add("bounds_one_sided_mean", _stops, " UNION ALL ".join(f"SELECT CAST({int(100 * g)} AS BIGINT) AS top_e2, count(*) AS walks, CAST(sum(stop) AS BIGINT) AS objects, CAST({int(1000 / (1 - g) + 0.5)} AS BIGINT) AS bound_e3 FROM (SELECT seed, min({_STOP.format(g=f'{g}e0')}) AS stop FROM ({skeletons_sql(2000, 2)}) GROUP BY seed)" for g in _TOPS))


# Real lists: costs for several k, matches at a depth against what independence expects, correlation of ranks.
_REAL = [WORKLOADS[w] for w in ("w1", "w3", "w5", "w6")]


def _real(spark: SparkSession, d: str) -> DataFrame:
    return reduce(DataFrame.unionByName, [topk.match_depth(topk.sources(db), S.MIN, k).ledger.row(spark, w.name) for w in _REAL for db in (w.db(spark, d),) for k in KS])


add("bounds_workloads", _real, " UNION ALL ".join(f"SELECT * FROM ({sql_match(w, SCORE_SQL['min']([f'g{i}' for i in range(1, w.m + 1)]), k)[1]})" for w in _REAL for k in KS))


def _matches(spark: SparkSession, d: str) -> DataFrame:
    rows = []
    for w in _REAL:
        lists = topk.sources(w.db(spark, d))
        n = lists[0].size()
        shared = reduce(DataFrame.intersect, [s.prefix(100).select("obj_id") for s in lists]).count()
        rows.append((w.name, n, shared, int(1000 * bounds.expected_matches(n, w.m, 100) + 0.5)))
    return spark.createDataFrame(rows, "workload string, n long, matches long, expected_e3 long")


add("bounds_matches", _matches, " UNION ALL ".join(f"SELECT * FROM ({_ranked(w)} SELECT '{w.name}' AS workload, count(*) AS n, count(*) FILTER (greatest({_list('r{i}', w.m)}) <= 100) AS matches, CAST(floor(1000 * pow(100e0, {w.m}) / pow(count(*), {w.m - 1}) + 0.5) AS BIGINT) AS expected_e3 FROM r)" for w in _REAL))
add(
    "bounds_rank_correlation",
    lambda s, d: s.createDataFrame([(w.name, int(1000 * bounds.rank_correlation(w.db(s, d).wide, "g1", "g2") + 1000.5) - 1000) for w in _REAL], "workload string, rho_e3 long"),
    " UNION ALL ".join(f"SELECT * FROM ({_ranked(w)} SELECT '{w.name}' AS workload, CAST(floor(1000 * corr(r1, r2) + 1000.5) AS BIGINT) - 1000 AS rho_e3 FROM r)" for w in _REAL),
)


# Claims about prefixes, as numbers: what they share, what is better than it, and what of that they miss.
def _claims(spark: SparkSession, d: str) -> DataFrame:
    rows = []
    for w in _REAL[:3]:
        db = w.db(spark, d)
        lists = topk.sources(db)
        t = topk.match_depth(lists, S.MIN, K).ledger.t
        rows += [(w.name, name, t, *found) for name, found in (("union", verify.union_claim(db, S.MIN, t, lists)), ("pivot", verify.pivot_claim(db, t, lists)))]
    return spark.createDataFrame(rows, "workload string, claim string, depth long, shared long, better long, missed long")


def _claim_sql(w: Workload) -> str:
    least = SCORE_SQL["min"]([f"g{i}" for i in range(1, w.m + 1)])
    worst = f"greatest({_list('r{i}', w.m)})"
    head = f"{_ranked(w)}, {_depths(w.m, K, 'none', 1)}, q AS (SELECT r.*, {least} AS q, d.t, {worst} AS worst FROM r, d), p AS (SELECT q AS q0, CASE {' '.join(f'WHEN g{i} = q THEN {i}' for i in range(1, w.m + 1))} END AS side FROM q WHERE worst <= t ORDER BY q, obj_id LIMIT 1)"
    inside = f"CASE side {' '.join(f'WHEN {i} THEN r{i} <= t AND g{i} >= q0' for i in range(1, w.m + 1))} END"
    some = _list("r{i} <= t", w.m, " OR ")
    out = [f"SELECT '{w.name}' AS workload, '{n}' AS claim, CAST(max(t) AS BIGINT) AS depth, count(*) FILTER (worst <= t) AS shared, count(*) FILTER (q > q0) AS better, count(*) FILTER (q > q0 AND NOT ({c})) AS missed FROM q, p" for n, c in (("union", some), ("pivot", inside))]
    return f"{head} {out[0]} UNION ALL {out[1]}"


add("prop_prefix_claims", _claims, " UNION ALL ".join(f"SELECT * FROM ({_claim_sql(w)})" for w in _REAL[:3]))


# Both readings of the cheaper form for min: look-ups of what is known already are spared, or not.
def _literal(spark: SparkSession, d: str) -> DataFrame:
    return reduce(DataFrame.unionByName, [topk.pivot_list(topk.sources(db), K, reuse_known=x).ledger.row(spark, w.name).withColumn("reuse", F.lit(x)) for w in _REAL[:3] for db in (w.db(spark, d),) for x in (True, False)])


add(
    "cost_pivot_lookups",
    _literal,
    " UNION ALL ".join(f"SELECT * EXCLUDE (random_cost, total_cost), {r} AS random_cost, sorted_cost + {r} AS total_cost, {x} AS reuse FROM ({sql_pivot(w)[1]})" for w in _REAL[:3] for x, r in (("TRUE", "random_cost"), ("FALSE", "(m - 1) * candidates"))),
)

# Worst cost over all databases that agree with a skeleton: three objects, two lists, grades 0, 1/2 and 1. The skeletons are those of orders by price and by date, three keys in a row to each.
_RUNS = list(combinations_with_replacement((1.0, 0.5, 0.0), 3))


def _worst(spark: SparkSession, d: str) -> DataFrame:
    runs = spark.createDataFrame([(x, i, g) for x, own in enumerate(_RUNS) for i, g in enumerate(own, 1)], "db long, r long, g double")
    orders = table(spark, d, "orders").select(F.col("o_orderkey").cast("long").alias("key"), F.expr("o_orderkey div 3").alias("block"), "o_totalprice", "o_orderdate")
    rank = lambda c: F.row_number().over(Window.partitionBy("block").orderBy(F.desc(c), "key"))
    places = orders.select("block", rank("o_totalprice").alias("r0"), rank("o_orderdate").alias("r1")).groupBy("block").agg(F.count("*").alias("n"), *(F.max(F.when(F.col("r0") == i, F.col("r1"))).alias(f"p{i}") for i in (1, 2, 3)))
    seen = places.where("n = 3").groupBy(F.expr("CAST(2 * (p1 - 1) + CASE WHEN p2 > p3 THEN 1 ELSE 0 END AS BIGINT)").alias("seed")).agg(F.count("*").alias("blocks"))
    rows = bounds.every_skeleton(spark, 3, 2).join(F.broadcast(seen), "seed")  # a skeleton's costs are the same in all its blocks
    for i in (0, 1):
        rows = rows.join(F.broadcast(runs.select(F.col("db").alias(f"d{i}"), F.col("r").cast("int").alias(f"r{i}"), F.col("g").alias(f"g{i}"))), f"r{i}")
    case = Window.partitionBy("seed", "d0", "d1")
    rows = rows.withColumn("worst", F.greatest("r0", "r1")).withColumn("t", F.min("worst").over(case)).withColumn("q", F.least("g0", "g1"))
    matched = F.when(F.col("worst") <= F.col("t"), F.struct("q", "obj_id", "g0"))
    rows = rows.withColumn("pivot", F.min(matched).over(case)).withColumn("side0", F.col("pivot.g0") == F.col("pivot.q"))
    chosen = F.when(F.col("side0"), (F.col("r0") <= F.col("t")) & (F.col("g0") >= F.col("pivot.q"))).otherwise((F.col("r1") <= F.col("t")) & (F.col("g1") >= F.col("pivot.q")))
    other = F.when(F.col("side0"), F.col("r1")).otherwise(F.col("r0"))
    cost = rows.groupBy("seed", "blocks", "d0", "d1").agg(F.first("t").alias("t"), F.count_if(F.least("r0", "r1") <= F.col("t")).alias("seen"), F.count_if(chosen & (other > F.col("t"))).alias("lookups"))
    return cost.groupBy("seed", "blocks").agg((2 * F.max("t")).cast("long").alias("sorted"), (2 * F.max("seen")).cast("long").alias("general_worst"), (2 * F.min("seen")).cast("long").alias("general_least"), F.max(2 * F.col("t") + F.col("lookups")).cast("long").alias("pivot_worst"), F.min(2 * F.col("t") + F.col("lookups")).cast("long").alias("pivot_least"))


_VALUES = ", ".join(f"({x}, {i}, {g}e0)" for x, own in enumerate(_RUNS) for i, g in enumerate(own, 1))
_ORDERS = ", ".join(f"({s}, {i}, {i + 1}, {p[i]})" for s, p in enumerate(((1, 2, 3), (1, 3, 2), (2, 1, 3), (2, 3, 1), (3, 1, 2), (3, 2, 1))) for i in range(3))
add(
    "bounds_worst_case",
    _worst,
    f"WITH u(db, r, g) AS (VALUES {_VALUES}), k(seed, obj_id, r0, r1) AS (VALUES {_ORDERS}), l AS (SELECT o_orderkey // 3 AS block, row_number() OVER (PARTITION BY o_orderkey // 3 ORDER BY o_totalprice DESC, o_orderkey) AS r0, row_number() OVER (PARTITION BY o_orderkey // 3 ORDER BY o_orderdate DESC, o_orderkey) AS r1 FROM orders), "
    "h AS (SELECT seed, count(*) AS blocks FROM (SELECT block, seed FROM l JOIN k ON l.r0 = k.r0 AND l.r1 = k.r1 GROUP BY block, seed HAVING count(*) = 3) GROUP BY seed), b AS (SELECT k.*, a.db AS d0, a.g AS g0, b.db AS d1, b.g AS g1, greatest(r0, r1) AS worst, least(a.g, b.g) AS q FROM k JOIN u a ON a.r = r0 JOIN u b ON b.r = r1), "
    "c AS (SELECT *, min(worst) OVER (PARTITION BY seed, d0, d1) AS t FROM b), p AS (SELECT *, row_number() OVER (PARTITION BY seed, d0, d1 ORDER BY CASE WHEN worst <= t THEN 0 ELSE 1 END, q, obj_id) AS place FROM c), "
    "x AS (SELECT c.*, p.q AS q0, p.g0 = p.q AS side0 FROM c JOIN p ON p.place = 1 AND p.seed = c.seed AND p.d0 = c.d0 AND p.d1 = c.d1), "
    "y AS (SELECT seed, d0, d1, max(t) AS t, count(*) FILTER (least(r0, r1) <= t) AS seen, count(*) FILTER (CASE WHEN side0 THEN r0 <= t AND g0 >= q0 AND r1 > t ELSE r1 <= t AND g1 >= q0 AND r0 > t END) AS lookups FROM x GROUP BY seed, d0, d1) "
    "SELECT CAST(y.seed AS BIGINT) AS seed, blocks, CAST(2 * max(t) AS BIGINT) AS sorted, CAST(2 * max(seen) AS BIGINT) AS general_worst, CAST(2 * min(seen) AS BIGINT) AS general_least, CAST(max(2 * t + lookups) AS BIGINT) AS pivot_worst, CAST(min(2 * t + lookups) AS BIGINT) AS pivot_least FROM y JOIN h ON y.seed = h.seed GROUP BY y.seed, blocks",
)
