"""Cost bounds, and skeletons (one order of all objects for each list) to test them on."""

from __future__ import annotations

import math
from itertools import permutations, product

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

#: A prime and multipliers for pseudo-random orders that any SQL engine can repeat.
PRIME = 2_147_483_647


def norm(n: int, m: int, k: int) -> float:
    return n ** ((m - 1) / m) * k ** (1 / m)


def expected_matches(n: int, m: int, depth: int) -> float:
    """Objects that m independent prefixes of a depth share, on average."""
    return depth**m / n ** (m - 1)


def intersection(n: int, first: int, second: int) -> tuple[float, float]:
    """(mean size, bound on the chance of at most half of it) of a fixed and a random set; the bound needs first <= n / 10."""
    mean = first * second / n
    return mean, math.exp(-mean / 10) if first <= n / 10 else 1.0


def one_sided_walk(top: float, k: int = 1) -> float:
    """Objects that the one-sided walk looks at on average, at most, if the probed grades are uniform and the driver's best is ``top``."""
    return k / (1 - top)


def sample_skeletons(spark: SparkSession, n: int, m: int, seeds: int, first: int = 0) -> DataFrame:
    """(seed, obj_id, r0..): for each seed m independent random orders of n objects; the same on every run."""
    rows = spark.range(seeds).select((F.col("id") + first).alias("seed")).crossJoin(spark.range(n).withColumnRenamed("id", "obj_id"))
    ranks = [F.row_number().over(Window.partitionBy("seed").orderBy(F.xxhash64("obj_id", "seed", F.lit(i)), "obj_id")).alias(f"r{i}") for i in range(m)]
    return rows.select("seed", "obj_id", *ranks)


def correlated_skeletons(spark: SparkSession, n: int, seeds: int, rho: float) -> DataFrame:
    """Two lists: the second mixes the first's order (reversed for rho < 0) with an independent one."""
    rows = spark.range(seeds).withColumnRenamed("id", "seed").crossJoin(spark.range(n).withColumnRenamed("id", "obj_id"))
    u = [F.pmod(F.xxhash64("obj_id", "seed", F.lit(i)), F.lit(1 << 40)) / (1 << 40) for i in (0, 1)]
    mixed = rho * u[0] + (1 - abs(rho)) * u[1]
    order = lambda c: F.row_number().over(Window.partitionBy("seed").orderBy(F.desc(c), "obj_id"))
    return rows.withColumns({"a": u[0], "b": mixed}).select("seed", "obj_id", order("a").alias("r0"), order("b").alias("r1"))


def every_skeleton(spark: SparkSession, n: int, m: int) -> DataFrame:
    """All (n!)^(m-1) skeletons of a tiny n, the first list in the order of ids: by symmetry that leaves probabilities as they are."""
    orders = list(permutations(range(1, n + 1)))
    rows = [(s, i, i + 1, *(o[i] for o in own)) for s, own in enumerate(product(orders, repeat=m - 1)) for i in range(n)]
    return spark.createDataFrame(rows, ", ".join(["seed long", "obj_id long", *(f"r{i} int" for i in range(m))]))


def costs(skeletons: DataFrame, m: int, k: int) -> DataFrame:
    """(seed, n, t, seen, total): what the general method costs on each skeleton. All of them at once, as grouped aggregates."""
    ranks = [F.col(f"r{i}") for i in range(m)]
    rows = skeletons.select("seed", F.greatest(*ranks).alias("worst"), F.least(*ranks).alias("first"))
    stop = rows.withColumn("place", F.row_number().over(Window.partitionBy("seed").orderBy("worst"))).where(F.col("place") == k).select("seed", F.col("worst").alias("t"))
    return rows.join(stop, "seed").groupBy("seed", "t").agg(F.count("*").alias("n"), F.count_if(F.col("first") <= F.col("t")).alias("seen")).select("seed", "n", "t", "seen", (F.col("seen") * m).alias("total"))


def report(found: DataFrame, m: int, k: int) -> DataFrame:
    """Of (seed, n, t, seen, total): how cost and stopping depth compare with N^((m-1)/m) k^(1/m), by N."""
    unit = F.pow(F.col("n").cast("double"), F.lit((m - 1) / m)) * k ** (1 / m)
    x = found.withColumn("c", F.col("total") / unit).withColumn("d", F.col("t") / unit)
    return x.groupBy("n").agg(F.count("*").alias("reps"), F.avg("d").alias("t_mean"), F.avg("c").alias("c_mean"), F.percentile("c", F.lit(0.05)).alias("c_p5"), F.percentile("c", F.lit(0.95)).alias("c_p95"), F.max("c").alias("c_max"))


def exceedance(found: DataFrame, m: int, k: int, c: float) -> float:
    """Share of skeletons that cost more than c times the unit."""
    unit = F.pow(F.col("n").cast("double"), F.lit((m - 1) / m)) * k ** (1 / m)
    return found.agg(F.avg((F.col("total") > c * unit).cast("double"))).first()[0]


def lower_tail(found: DataFrame, m: int, k: int, thetas: list[float], sorted_only: bool = False) -> DataFrame:
    """(theta, share, bound): how many skeletons cost at most theta times the unit, against theta^m."""
    unit = F.pow(F.col("n").cast("double"), F.lit((m - 1) / m)) * k ** (1 / m)
    cost = F.col("t") * m if sorted_only else F.col("total")
    shares = [F.avg((cost <= v * unit).cast("double")).alias(f"s{i}") for i, v in enumerate(thetas)]
    row = found.agg(*shares)
    return row.select(F.explode(F.array(*(F.struct(F.lit(v).alias("theta"), F.col(f"s{i}").alias("share"), F.lit(min(1.0, v**m)).alias("bound")) for i, v in enumerate(thetas)))).alias("x")).select("x.*")


def exponent(found: DataFrame) -> float:
    """Slope of log cost over log N."""
    return found.agg(F.regr_slope(F.log(F.col("total").cast("double")), F.log(F.col("n").cast("double")))).first()[0]


def certificate(found: DataFrame, m: int, k: int, doubt: float = 0.05) -> tuple[float, float]:
    """(low, high): multiples of the unit between which the cost lies but for ``doubt`` of the skeletons."""
    unit = F.pow(F.col("n").cast("double"), F.lit((m - 1) / m)) * k ** (1 / m)
    return tuple(found.select((F.col("total") / unit).alias("c")).agg(F.percentile("c", F.array(F.lit(doubt / 2), F.lit(1 - doubt / 2)))).first()[0])


def rank_correlation(wide: DataFrame, a: str, b: str) -> float:
    """Spearman's, over whole lists ranked by range; far from 0, the bounds for independent lists say little."""
    from ..model import ScoringDb
    from ..operators.ranking import rank_lists

    ranked = rank_lists(ScoringDb(wide, (a, b)).long())
    pairs = ranked.groupBy("obj_id").agg(F.max(F.when(F.col("list_id") == 1, F.col("rank"))).alias("x"), F.max(F.when(F.col("list_id") == 2, F.col("rank"))).alias("y"))
    return pairs.agg(F.corr("x", "y")).first()[0]


def same_place(skeletons: DataFrame, i: int, j: int, i2: int, j2: int) -> DataFrame:
    """(seed, holds): whether place j of list i and place j2 of list i2 have the same object."""
    return skeletons.groupBy("seed").agg(F.max(((F.col(f"r{i}") == j) & (F.col(f"r{i2}") == j2)).cast("int")).alias("holds"))


def independence(skeletons: DataFrame, n: int, statements: list[tuple[int, int, int, int]]) -> DataFrame:
    """(joint, product): how often all statements hold together, against the product of how often each does. Statements must not close a cycle of lists."""
    held = [F.max(((F.col(f"r{i}") == j) & (F.col(f"r{i2}") == j2)).cast("int")).alias(f"h{x}") for x, (i, j, i2, j2) in enumerate(statements)]
    each = skeletons.groupBy("seed").agg(*held)
    joint = F.avg(F.least(*(F.col(f"h{x}") for x in range(len(statements)))).cast("double")) if len(statements) > 1 else F.avg("h0")
    alone = F.lit(1.0)
    for x in range(len(statements)):
        alone = alone * F.avg(f"h{x}")
    return each.agg(joint.alias("joint"), alone.alias("product"))


def renamed(skeletons: DataFrame, order: list[int], i: int) -> DataFrame:
    """The same skeletons with the places of list i renamed: shares of statements must not depend on it."""
    at = F.array(*map(F.lit, order))
    return skeletons.withColumn(f"r{i}", F.element_at(at, F.col(f"r{i}").cast("int")))
