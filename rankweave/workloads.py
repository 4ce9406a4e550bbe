"""The workloads on the given tables: each a scoring database, as a DataFrame and as SQL that DuckDB reads too."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .model import ScoringDb
from .sources.tables import table

Q = "Brand#7"


@dataclass(frozen=True)
class Workload:
    name: str
    build: Callable[[SparkSession, str], DataFrame]
    sql: str
    m: int
    crisp: tuple[str, ...] = ()
    derived: bool = True

    def db(self, spark: SparkSession, sf_dir: str, keep: bool = True) -> ScoringDb:
        """keep: hold grades that come from joins and aggregates, which the methods read more than once, in memory or on disk. Grades of a table's own columns are read from it, a column at a time."""
        wide = self.build(spark, sf_dir)
        return ScoringDb(wide.persist() if keep and self.derived else wide, tuple(f"g{i}" for i in range(1, self.m + 1)))


def _graded(df: DataFrame, key: str, *grades: str) -> DataFrame:
    return df.select(F.col(key).cast("long").alias("obj_id"), *(F.expr(g).cast("double").alias(f"g{i}") for i, g in enumerate(grades, 1)))


def _plain(name: str, tab: str, key: str, *grades: str, sql: tuple[str, ...] = (), where: str = "", crisp: tuple[str, ...] = ()) -> Workload:
    """Grades that are expressions over one table's row; ``sql`` where DuckDB spells them another way."""

    def build(spark: SparkSession, sf_dir: str) -> DataFrame:
        rows = table(spark, sf_dir, tab)
        return _graded(rows.where(where) if where else rows, key, *grades)

    cols = ", ".join(f"CAST({g} AS DOUBLE) AS g{i}" for i, g in enumerate(sql or grades, 1))
    return Workload(name, build, f"SELECT CAST({key} AS BIGINT) AS obj_id, {cols} FROM {tab}" + (f" WHERE {where}" if where else ""), len(grades), crisp, False)


PRICE, SIZE = "1 - abs(p_retailprice - 950) / 50", "1 - abs(p_size - 25) / 25"
VALUE = "o_totalprice / 500000"
RECENT = "datediff(o_orderdate, DATE '1995-01-01') / 2404"
RECENT_SQL = "date_diff('day', DATE '1995-01-01', CAST(o_orderdate AS DATE)) / 2404"


def _demand(spark: SparkSession, sf_dir: str) -> DataFrame:
    lines = table(spark, sf_dir, "lineitem").groupBy("l_partkey").agg(F.count("*").alias("n"))
    most = lines.agg(F.max("n").alias("most"))
    parts = table(spark, sf_dir, "part").join(lines, F.col("p_partkey") == F.col("l_partkey"), "left").crossJoin(F.broadcast(most))
    return _graded(parts, "p_partkey", PRICE, SIZE, "coalesce(n, 0) / most")


def _baskets(spark: SparkSession, sf_dir: str) -> DataFrame:
    baskets = table(spark, sf_dir, "lineitem").groupBy("l_orderkey").agg(F.count("*").alias("n"), F.sum("l_quantity").alias("q"), F.max("l_discount").alias("d"))
    return _graded(baskets.crossJoin(F.broadcast(baskets.agg(F.max("n").alias("most")))), "l_orderkey", "q / (50 * most)", "d / CAST(0.1 AS DOUBLE)")


def _activity(spark: SparkSession, sf_dir: str) -> DataFrame:
    orders = table(spark, sf_dir, "orders").groupBy("o_custkey").agg(F.count("*").alias("n"))
    joined = table(spark, sf_dir, "customer").join(orders, F.col("c_custkey") == F.col("o_custkey"), "left").crossJoin(F.broadcast(orders.agg(F.max("n").alias("most"))))
    return _graded(joined, "c_custkey", "(c_acctbal + 1000) / 11000", "coalesce(n, 0) / most")


def _users(spark: SparkSession, sf_dir: str) -> DataFrame:
    users = table(spark, sf_dir, "events").groupBy("user_id").agg(F.count_if(F.col("event_type") == "click").alias("c"), F.count_if(F.col("event_type") == "purchase").alias("p"), F.max("value").alias("v"))
    return _graded(users.crossJoin(F.broadcast(users.agg(F.max("c").alias("mc"), F.max("p").alias("mp")))), "user_id", "c / mc", "p / mp", "v / 1000")


def _halves(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = table(spark, sf_dir, "embeddings").select("vec_id", F.transform("embedding", lambda x: x.cast("double")).alias("v"))
    zero = F.broadcast(rows.where("vec_id = 0").select(F.col("v").alias("z")))
    total = lambda a: F.aggregate(a, F.lit(0.0), lambda s, x: s + x)

    def close(first: int):
        v, z = F.slice("v", first, 32), F.slice("z", first, 32)
        return (1 + total(F.zip_with(v, z, lambda a, b: a * b)) / (F.sqrt(total(F.transform(v, lambda x: x * x))) * F.sqrt(total(F.transform(z, lambda x: x * x))))) / 2

    return rows.where("vec_id <> 0").crossJoin(zero).select(F.col("vec_id").alias("obj_id"), close(1).alias("g1"), close(33).alias("g2"))


def _documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "lang", "n_chars")
    return _graded(docs.crossJoin(F.broadcast(docs.agg(F.max("n_chars").alias("most")))), "doc_id", "CASE WHEN lang = 'en' THEN 1 ELSE 0 END", "n_chars / most")


def _half_sql(first: int) -> str:
    fold = lambda body: f"list_reduce(list_prepend(CAST(0 AS DOUBLE), list_transform(range({first}, {first + 32}), lambda i: {body})), lambda a, b: a + b)"
    return f"(1 + {fold('v[i] * z[i]')} / (sqrt({fold('v[i] * v[i]')}) * sqrt({fold('z[i] * z[i]')}))) / 2"


WORKLOADS = {
    w.name: w
    for w in (
        _plain("w1", "part", "p_partkey", PRICE, SIZE),
        _plain("w2", "part", "p_partkey", f"CASE WHEN p_brand = '{Q}' THEN 1 ELSE 0 END", PRICE, crisp=("g1",)),
        _plain("w3", "orders", "o_orderkey", VALUE, RECENT, sql=(VALUE, RECENT_SQL)),
        Workload("w4", _halves, f"SELECT vec_id AS obj_id, {_half_sql(1)} AS g1, {_half_sql(33)} AS g2 FROM (SELECT vec_id, CAST(embedding AS DOUBLE[]) AS v FROM embeddings WHERE vec_id <> 0), (SELECT CAST(embedding AS DOUBLE[]) AS z FROM embeddings WHERE vec_id = 0)", 2),
        Workload(
            "w5",
            _demand,
            f"SELECT p_partkey AS obj_id, {PRICE} AS g1, {SIZE} AS g2, coalesce(n, 0) / (SELECT max(n) FROM (SELECT count(*) AS n FROM lineitem GROUP BY l_partkey)) AS g3 FROM part LEFT JOIN (SELECT l_partkey, count(*) AS n FROM lineitem GROUP BY l_partkey) ON p_partkey = l_partkey",
            3,
        ),
        _plain("w6", "embeddings", "vec_id", *(f"(1 + CAST(embedding[{i}] AS DOUBLE)) / 2" for i in range(4)), sql=tuple(f"(1 + CAST(embedding[{i}] AS DOUBLE)) / 2" for i in range(1, 5))),
        _plain("w7", "orders", "o_orderkey", VALUE, f"1 - {VALUE}"),
        Workload(
            "w8",
            _baskets,
            "SELECT l_orderkey AS obj_id, q / (50 * (SELECT max(n) FROM (SELECT count(*) AS n FROM lineitem GROUP BY l_orderkey))) AS g1, d / CAST(0.1 AS DOUBLE) AS g2 FROM (SELECT l_orderkey, sum(l_quantity) AS q, max(l_discount) AS d FROM lineitem GROUP BY l_orderkey)",
            2,
        ),
        _plain("w9", "orders", "o_orderkey", RECENT, f"CAST(0.9 AS DOUBLE) * {VALUE}", sql=(RECENT_SQL, f"CAST(0.9 AS DOUBLE) * {VALUE}")),
        Workload(
            "w10",
            _activity,
            "SELECT c_custkey AS obj_id, (c_acctbal + 1000) / 11000 AS g1, coalesce(n, 0) / (SELECT max(n) FROM (SELECT count(*) AS n FROM orders GROUP BY o_custkey)) AS g2 FROM customer LEFT JOIN (SELECT o_custkey, count(*) AS n FROM orders GROUP BY o_custkey) ON c_custkey = o_custkey",
            2,
        ),
        Workload(
            "w11",
            _users,
            "SELECT user_id AS obj_id, c / max(c) OVER () AS g1, p / max(p) OVER () AS g2, v / 1000 AS g3 FROM (SELECT user_id, count(*) FILTER (event_type = 'click') AS c, count(*) FILTER (event_type = 'purchase') AS p, max(value) AS v FROM events GROUP BY user_id)",
            3,
        ),
        Workload("w12", _documents, "SELECT doc_id AS obj_id, CAST(CASE WHEN lang = 'en' THEN 1 ELSE 0 END AS DOUBLE) AS g1, n_chars / (SELECT max(n_chars) FROM documents) AS g2 FROM documents", 2, ("g1",)),
    )
}
