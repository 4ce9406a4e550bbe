"""All queries by name, with the SQL that states each. Answers carry grades in millionths, so that no last bit matters."""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .functions import scoring as S
from .functions.atoms import crisp, near, negated, scaled, term_density
from .model import GradedSet, ScoringDb
from .operators import topk, verify
from .operators.access import SortedCursor, StoredSource
from .operators.ranking import by_hash, rank_lists, shared_path, tie_report
from .plans import bounds, planner
from .plans import query as Qy
from .sources.layout import write_layout
from .sources.skeletons import SkeletonSource
from .sources.tables import table
from .streaming import events as stream
from .workloads import WORKLOADS, Workload

K = 10
QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}
E6 = "CAST(floor(({}) * 1000000 + 0.5) AS BIGINT)"


def e6(c):
    return F.floor(F.col(c) * 1000000 + 0.5).cast("long").alias(f"{c}_e6")


def shown(answer: DataFrame) -> DataFrame:
    return answer.select("obj_id", F.col("pos").cast("long").alias("pos"), e6("grade"))


def add(name: str, build: Callable[[SparkSession, str], DataFrame], sql: str | None = None) -> None:
    QUERIES[name] = build
    if sql:
        SQL[name] = sql


# Scoring functions as SQL over column names.
def _fold(form: str) -> Callable[[list[str]], str]:
    return lambda xs: reduce(lambda a, b: form.format(a=f"({a})", b=b), xs)


SCORE_SQL = {
    "min": lambda xs: f"least({', '.join(xs)})",
    "max": lambda xs: f"greatest({', '.join(xs)})",
    "product": _fold("{a} * {b}"),
    "bounded": _fold("greatest(0, {a} + {b} - 1)"),
    "drastic": _fold("CASE WHEN {a} = 1 THEN {b} WHEN {b} = 1 THEN {a} ELSE 0 END"),
    "hamacher": _fold("CASE WHEN {a} + {b} - {a} * {b} = 0 THEN 0 ELSE {a} * {b} / ({a} + {b} - {a} * {b}) END"),
    "einstein": _fold("{a} * {b} / (2 - ({a} + {b} - {a} * {b}))"),
    "mean": lambda xs: f"({' + '.join(xs)}) / {len(xs)}",
    "geometric": lambda xs: f"pow({' * '.join(xs)}, CAST(1 AS DOUBLE) / {len(xs)})",
    "probabilistic_sum": _fold("{a} + {b} - {a} * {b}"),
    "bounded_sum": _fold("least(1, {a} + {b})"),
}


# SQL of the methods: ranks, then order statistics.
def _ranked(w: Workload, reverse: tuple[int, ...] = ()) -> str:
    ranks = ", ".join(f"row_number() OVER (ORDER BY g{i} DESC, obj_id) AS r{i}" for i in range(1, w.m + 1))
    return f"WITH w AS ({w.sql}), r AS (SELECT *, {ranks} FROM w)"


def _list(form: str, m: int, sep: str = ", ") -> str:
    return sep.join(form.format(i=i) for i in range(1, m + 1))


def _depths(m: int, k: int, trim: str, batch: int) -> str:
    """A CTE d with t1..tm, the depth t and what sorted access costs."""
    worst = f"greatest({_list('r{i}', m)})" if trim != "round_robin" else f"greatest({', '.join(f'{m} * (r{i} - 1) + {i}' for i in range(1, m + 1))})"
    near_ = f"x AS (SELECT *, {worst} AS stop FROM r ORDER BY stop, obj_id LIMIT {k}), s AS (SELECT max(stop) AS stop, {_list('max(r{i}) AS m{i}', m)} FROM x)"
    if trim == "round_robin":
        own = _list(f"(stop - {{i}} + {m}) // {m} AS t{{i}}", m)
        return f"{near_}, e AS (SELECT stop, {own} FROM s), d AS (SELECT {_list('t{i}', m)}, greatest({_list('t{i}', m)}) AS t, stop AS paid FROM e)"
    t = f"least(((stop + {batch - 1}) // {batch}) * {batch}, (SELECT count(*) FROM w))"
    own = _list("m{i} AS t{i}" if trim == "per_list" else f"{t} AS t{{i}}", m)
    return f"{near_}, d AS (SELECT {own}, {t} AS t, {m} * {t} AS paid FROM s)"


def _top(score: str, source: str, k: int = K) -> str:
    return f"SELECT obj_id, row_number() OVER (ORDER BY q DESC, obj_id) AS pos, {E6.format('q')} AS grade_e6 FROM (SELECT obj_id, {score} AS q FROM {source}) ORDER BY q DESC, obj_id LIMIT {k}"


def _cost(algo: str, w: Workload, k: int, body: str) -> str:
    return f"SELECT '{w.name}' AS workload, '{algo}' AS algo, CAST(n AS BIGINT) AS n, CAST({w.m} AS BIGINT) AS m, CAST({k} AS BIGINT) AS k, CAST(t AS BIGINT) AS t, CAST(seen AS BIGINT) AS seen, CAST(matches AS BIGINT) AS matches, CAST(candidates AS BIGINT) AS candidates, CAST(sorted_cost AS BIGINT) AS sorted_cost, CAST(random_cost AS BIGINT) AS random_cost, CAST(sorted_cost + random_cost AS BIGINT) AS total_cost FROM ({body})"


def sql_full(w: Workload, score: str, k: int = K) -> str:
    return f"WITH w AS ({w.sql}) " + _top(score, "w", k)


def sql_match(w: Workload, score: str, k: int = K, trim: str = "none", batch: int = 1) -> tuple[str, str]:
    m = w.m
    head = f"{_ranked(w)}, {_depths(m, k, trim, batch)}, y AS (SELECT r.*, {_list('r.r{i} <= d.t{i} AS k{i}', m)}, d.t, d.paid FROM r, d)"
    seen = _list("k{i}", m, " OR ")
    algo = "match_depth" + {"none": "", "per_list": "_trim", "round_robin": "_round_robin"}[trim] + (f"_batch{batch}" if batch > 1 else "")
    lookups = " + ".join(f"count(*) FILTER (({seen}) AND NOT k{i})" for i in range(1, m + 1))
    body = f"SELECT count(*) AS n, max(t) AS t, count(*) FILTER ({seen}) AS seen, count(*) FILTER ({_list('k{i}', m, ' AND ')}) AS matches, count(*) FILTER ({seen}) AS candidates, max(paid) AS sorted_cost, {lookups} AS random_cost FROM y"
    return f"{head} {_top(score, f'(SELECT * FROM y WHERE {seen})', k)}", f"{head} {_cost(algo, w, k, body)}"


def sql_pivot(w: Workload, k: int = K) -> tuple[str, str]:
    m = w.m
    least = SCORE_SQL["min"]([f"g{i}" for i in range(1, m + 1)])
    first = "CASE " + " ".join(f"WHEN g{i} = q THEN {i}" for i in range(1, m + 1)) + " END"
    pivot = f"p AS (SELECT q AS q0, {first} AS side FROM (SELECT *, {least} AS q FROM r WHERE greatest({_list('r{i}', m)}) <= (SELECT t FROM d)) ORDER BY q, obj_id LIMIT 1)"
    chosen = "CASE side " + " ".join(f"WHEN {i} THEN r{i} <= t AND g{i} >= q0" for i in range(1, m + 1)) + " END"
    head = f"{_ranked(w)}, {_depths(m, k, 'none', 1)}, {pivot}, y AS (SELECT r.*, d.t, d.paid, p.side, p.q0, {_list('r.r{i} <= d.t AS k{i}', m)} FROM r, d, p), z AS (SELECT *, {chosen} AS c FROM y)"
    seen = _list("k{i}", m, " OR ")
    lookups = " + ".join(f"count(*) FILTER (c AND NOT k{i})" for i in range(1, m + 1))
    body = f"SELECT count(*) AS n, max(t) AS t, count(*) FILTER ({seen}) AS seen, count(*) FILTER ({_list('k{i}', m, ' AND ')}) AS matches, count(*) FILTER (c) AS candidates, max(paid) AS sorted_cost, {lookups} AS random_cost FROM z"
    return f"{head} {_top(least, '(SELECT * FROM z WHERE c)', k)}", f"{head} {_cost('pivot_list', w, k, body)}"


def sql_union(w: Workload, k: int = K) -> tuple[str, str]:
    best = f"greatest({', '.join(f'CASE WHEN r{i} <= {k} THEN g{i} ELSE 0 END' for i in range(1, w.m + 1))})"
    some = _list(f"r{{i}} <= {k}", w.m, " OR ")
    body = f"SELECT count(*) AS n, {k} AS t, count(*) FILTER ({some}) AS seen, 0 AS matches, count(*) FILTER ({some}) AS candidates, {w.m * k} AS sorted_cost, 0 AS random_cost FROM r"
    return f"{_ranked(w)} {_top(best, f'(SELECT * FROM r WHERE {some})', k)}", f"{_ranked(w)} {_cost('union_of_tops', w, k, body)}"


def sql_one_sided(w: Workload, k: int, stop: str) -> tuple[str, str]:
    """Driver: list 2."""
    if stop == "count":
        ends = "SELECT r2 AS e FROM r WHERE g1 >= g2"
    else:
        ends = "SELECT greatest(r2, 1 + (SELECT count(*) FROM w AS o WHERE o.g2 > least(r.g1, r.g2))) AS e FROM r"
    head = f"{_ranked(w)}, n AS (SELECT count(*) AS n FROM w), h AS (SELECT e FROM ({ends}) WHERE e <= (SELECT n FROM n) ORDER BY e LIMIT {k}), s AS (SELECT count(*) AS hits, CASE WHEN count(*) >= {k} THEN max(e) ELSE (SELECT n FROM n) END AS s FROM h)"
    body = "SELECT n, s AS t, s AS seen, hits AS matches, s AS candidates, s AS sorted_cost, s AS random_cost FROM n, s"
    return f"{head} {_top('least(g1, g2)', '(SELECT r.* FROM r, s WHERE r2 <= s)', k)}", f"{head} {_cost(f'one_sided_{stop}', w, k, body)}"


def sql_crisp(w: Workload, k: int = K) -> tuple[str, str]:
    body = f"SELECT count(*) AS n, count(*) FILTER (g1 = 1) AS t, count(*) FILTER (g1 = 1) AS seen, count(*) FILTER (g1 = 1) AS matches, count(*) FILTER (g1 = 1) AS candidates, count(*) FILTER (g1 = 1) AS sorted_cost, count(*) FILTER (g1 = 1) AS random_cost FROM w"
    return sql_full(w, "least(g1, g2)", k), f"WITH w AS ({w.sql}) {_cost('crisp_first', w, k, body)}"


def _runs(w: Workload) -> dict[str, tuple[Callable[[ScoringDb], topk.TopK], tuple[str, str]]]:
    """Every method that suits a workload, with the SQL of its answer and of its cost."""
    least = SCORE_SQL["min"]([f"g{i}" for i in range(1, w.m + 1)])
    full = f"WITH w AS ({w.sql}) " + _cost("full_scan", w, K, f"SELECT count(*) AS n, count(*) AS t, count(*) AS seen, count(*) AS matches, count(*) AS candidates, {w.m} * count(*) AS sorted_cost, 0 AS random_cost FROM w")
    out = {
        "full_scan": (lambda db: topk.full_scan(db, S.MIN, K), (sql_full(w, least), full)),
        "match_depth": (lambda db: topk.match_depth(topk.sources(db), S.MIN, K), sql_match(w, least)),
        "pivot_list": (lambda db: topk.pivot_list(topk.sources(db), K), sql_pivot(w)),
        "union_of_tops": (lambda db: topk.union_of_tops(topk.sources(db), K), sql_union(w)),
    }
    if w.name in ("w1", "w3", "w5", "w6"):
        out["match_depth_trim"] = (lambda db: topk.match_depth(topk.sources(db), S.MIN, K, trim="per_list"), sql_match(w, least, K, "per_list"))
        out["match_depth_round_robin"] = (lambda db: topk.match_depth(topk.sources(db), S.MIN, K, trim="round_robin"), sql_match(w, least, K, "round_robin"))
        out["match_depth_batch10"] = (lambda db: topk.match_depth(topk.sources(db), S.MIN, K, batch=10), sql_match(w, least, K, "none", 10))
    if w.crisp:
        out["crisp_first"] = (lambda db: topk.crisp_first(db, list(w.crisp), S.MIN, K), sql_crisp(w))
    if w.name in ("w1", "w3", "w9", "w10"):
        two = lambda db, k, stop: topk.one_sided(*reversed(topk.sources(db)), k, stop=stop)
        out["one_sided_k1"] = (lambda db: two(db, 1, "count"), sql_one_sided(w, 1, "count"))
        out["one_sided_k10"] = (lambda db: two(db, K, "count"), sql_one_sided(w, K, "count"))
    if w.name in ("w1", "w9"):
        out["one_sided_frontier"] = (lambda db: two(db, K, "frontier"), sql_one_sided(w, K, "frontier"))
    return out


def _workload_queries(w: Workload) -> None:
    runs = _runs(w)
    for name, (run, (answer, _)) in runs.items():
        add(f"{w.name}_{name}", lambda spark, d, run=run: shown(run(w.db(spark, d)).answer), answer)

    def ledger(spark: SparkSession, d: str) -> DataFrame:
        db = w.db(spark, d)
        return reduce(DataFrame.unionByName, [run(db).ledger.row(spark, w.name) for run, _ in runs.values()])

    add(f"cost_{w.name}", ledger, " UNION ALL ".join(f"SELECT * FROM ({cost})" for _, (_, cost) in runs.values()))


for _w in WORKLOADS.values():
    _workload_queries(_w)
W1, W2, W3, W5, W7, W10 = (WORKLOADS[x] for x in ("w1", "w2", "w3", "w5", "w7", "w10"))

# Scoring functions: the naive answer and the general method must give the same grades.
_W2_, _W3_ = [0.75, 0.25], [0.5, 0.3, 0.2]


def _grades(run: topk.TopK) -> DataFrame:
    return run.answer.select(F.col("pos").cast("long").alias("pos"), e6("grade"))


def _grades_sql(w: Workload, score: str, k: int = K) -> str:
    return f"WITH w AS ({w.sql}) SELECT row_number() OVER (ORDER BY q DESC) AS pos, {E6.format('q')} AS grade_e6 FROM (SELECT {score} AS q FROM w) ORDER BY q DESC LIMIT {k}"


for _w in (W1, W5):
    _cols = [f"g{i}" for i in range(1, _w.m + 1)]
    for _name, _fn in S.NAMED.items():
        add(f"score_{_name}_{_w.name}", lambda spark, d, w=_w, fn=_fn: _grades(topk.match_depth(topk.sources(w.db(spark, d)), fn, K)), _grades_sql(_w, SCORE_SQL[_name](_cols)))
    _wts = _W2_ if _w.m == 2 else _W3_
    _dbl = [f"CAST({v} AS DOUBLE)" for v in _wts]
    add(f"score_weighted_mean_{_w.name}", lambda spark, d, w=_w, v=_wts: _grades(topk.match_depth(topk.sources(w.db(spark, d)), S.weighted_mean(v), K)), _grades_sql(_w, " + ".join(f"{c} * {v}" for c, v in zip(_cols, _dbl, strict=True))))
    add(f"score_weighted_geometric_{_w.name}", lambda spark, d, w=_w, v=_wts: _grades(topk.match_depth(topk.sources(w.db(spark, d)), S.weighted_geometric(v), K)), _grades_sql(_w, " * ".join(f"pow({c}, {v})" for c, v in zip(_cols, _dbl, strict=True))))
    _parts = [f"{n} * ({_wts[n - 1]} - {_wts[n] if n < len(_wts) else 0}) * least({', '.join(_cols[:n] + _cols[:1])})" for n in range(1, len(_wts) + 1)]
    add(f"score_weighted_min_{_w.name}", lambda spark, d, w=_w, v=_wts: _grades(topk.match_depth(topk.sources(w.db(spark, d)), S.weighted(S.MIN, v), K)), _grades_sql(_w, "CAST(" + " + ".join(_parts) + " AS DOUBLE)"))
add("w10_weighted_min", lambda spark, d: _grades(topk.match_depth(topk.sources(W10.db(spark, d)), S.weighted(S.MIN, [2 / 3, 1 / 3]), K)), _grades_sql(W10, "g1 / 3 + 2 * least(g1, g2) / 3"))

# Semantics.
_ALL = "SELECT obj_id, {} AS grade_e6 FROM ({}) WHERE {}"


def _everything(w: Workload, fn: S.Scoring, positive: bool) -> Callable:
    def build(spark: SparkSession, d: str) -> DataFrame:
        db = w.db(spark, d, keep=False)
        rows = db.wide.select("obj_id", fn.column([F.col(g) for g in db.grades]).alias("grade"))
        return (rows.where("grade > 0") if positive else rows).select("obj_id", e6("grade"))

    return build


add("sem_crisp_and_fuzzy", _everything(W2, S.MIN, True), _ALL.format(E6.format("least(g1, g2)"), W2.sql, "least(g1, g2) > 0"))
add("sem_crisp_or_fuzzy", _everything(W2, S.MAX, False), _ALL.format(E6.format("greatest(g1, g2)"), W2.sql, "TRUE"))
add("sem_fuzzy_or_fuzzy", _everything(W3, S.MAX, False), _ALL.format(E6.format("greatest(g1, g2)"), W3.sql, "TRUE"))


def _sets(spark: SparkSession, d: str) -> tuple[DataFrame, GradedSet, GradedSet]:
    parts = table(spark, d, "part")
    price = GradedSet.of(parts, "p_partkey", near("price", F.col("p_retailprice"), 950.0, 20.0))
    size = GradedSet.of(parts, "p_partkey", scaled("size", F.col("p_size"), 25, 50))
    keep = lambda s: GradedSet(s.rows.where("grade > 0"))
    return parts.select(F.col("p_partkey").alias("obj_id")), keep(price), keep(size)


_A = "greatest(0, 1 - abs(p_retailprice - 950) / 20)"
_B = "least(1, greatest(0, CAST(p_size - 25 AS DOUBLE) / 25))"
_SET_SQL = "SELECT p_partkey AS obj_id, {} AS grade_e6 FROM (SELECT p_partkey, " + _A + " AS a, " + _B + " AS b FROM part) WHERE {}"
add("set_union", lambda s, d: (lambda u, a, b: a.union(b).rows.select("obj_id", e6("grade")))(*_sets(s, d)), _SET_SQL.format(E6.format("greatest(a, b)"), "a > 0 OR b > 0"))
add("set_intersection", lambda s, d: (lambda u, a, b: GradedSet(a.intersect(b).rows.where("grade > 0")).rows.select("obj_id", e6("grade")))(*_sets(s, d)), _SET_SQL.format(E6.format("least(a, b)"), "a > 0 AND b > 0"))
add("set_complement", lambda s, d: (lambda u, a, b: a.complement(u).rows.select("obj_id", e6("grade")))(*_sets(s, d)), _SET_SQL.format(E6.format("1 - a"), "TRUE"))
add("set_cut", lambda s, d: (lambda u, a, b: GradedSet.from_set(a.cut(0.5)).rows.select("obj_id", e6("grade")))(*_sets(s, d)), _SET_SQL.format(E6.format("1"), "a >= 0.5"))


def _rewrites(spark: SparkSession, d: str) -> DataFrame:
    a, b, c = Qy.Is("a"), Qy.Is("b"), Qy.Is("c")
    pairs = {"idempotence": Qy.And(a, a), "absorption": Qy.And(a, Qy.Or(a, b)), "distribution": Qy.And(Qy.Or(a, b), Qy.Or(a, c)), "de_morgan": Qy.Not(Qy.And(Qy.Not(a), Qy.Not(b)))}
    db = W5.db(spark, d, keep=False)
    at = {"a": F.col("g1"), "b": F.col("g2"), "c": F.col("g3")}
    differ = [F.count_if(F.abs(Qy.grade(q, at) - Qy.grade(Qy.normal(q), at)) > 1e-12).alias(n) for n, q in pairs.items()]
    row = db.wide.agg(*differ)
    lists = {n: len(Qy.literals(Qy.normal(q))) for n, q in pairs.items()}
    return row.select(F.explode(F.array(*(F.struct(F.lit(n).alias("law"), F.col(n).alias("differ"), F.lit(lists[n]).cast("long").alias("lists")) for n in pairs))).alias("x")).select("x.*")


add("sem_rewrites", _rewrites, "SELECT * FROM (VALUES ('idempotence', CAST(0 AS BIGINT), CAST(1 AS BIGINT)), ('absorption', 0, 1), ('distribution', 0, 3), ('de_morgan', 0, 2)) AS v(law, differ, lists)")


def _boolean(spark: SparkSession, d: str) -> DataFrame:
    parts = table(spark, d, "part")
    p, q = crisp("brand", F.col("p_brand") == "Brand#7"), crisp("big", F.col("p_size") > 25)
    rules = {"and": S.MIN.column([p.grade, q.grade]), "or": S.MAX.column([p.grade, q.grade]), "not": negated(p).grade, "and_not": S.MIN.column([p.grade, negated(q).grade])}
    row = parts.agg(*(F.count_if(g == 1).alias(n) for n, g in rules.items()))
    return row.select(F.explode(F.array(*(F.struct(F.lit(n).alias("rule"), F.col(f"`{n}`").alias("objects")) for n in rules))).alias("x")).select("x.*")


_P = "p_brand = 'Brand#7'"
add("sem_boolean", _boolean, " UNION ALL ".join(f"SELECT '{n}' AS rule, count(*) AS objects FROM part WHERE {c}" for n, c in (("and", f"{_P} AND p_size > 25"), ("or", f"{_P} OR p_size > 25"), ("not", f"NOT ({_P})"), ("and_not", f"{_P} AND NOT p_size > 25"))))


# Properties, on grids.
def _rows(spark: SparkSession, name: str, found: dict[str, int]) -> DataFrame:
    return spark.createDataFrame(list(found.items()), f"{name} string, violations long")


_GRID = "WITH a AS (SELECT i / {n} AS v FROM range({n} + 1) AS t(i))"
add("prop_monotone", lambda s, d: _rows(s, "fn", {n: verify.not_monotone(s, f) for n, f in S.NAMED.items()}), _GRID.format(n=5) + " " + " UNION ALL ".join(f"SELECT '{n}' AS fn, count(*) AS violations FROM a x0, a x1, a y0, a y1 WHERE x0.v <= y0.v AND x1.v <= y1.v AND {f(['x0.v', 'x1.v'])} > {f(['y0.v', 'y1.v'])} + 1e-12" for n, f in SCORE_SQL.items()))
add("prop_strict", lambda s, d: _rows(s, "fn", {n: verify.not_strict(s, f) for n, f in S.NAMED.items()}), _GRID.format(n=5) + " " + " UNION ALL ".join(f"SELECT '{n}' AS fn, count(*) AS violations FROM a x0, a x1 WHERE (abs({f(['x0.v', 'x1.v'])} - 1) < 1e-12) <> (x0.v = 1 AND x1.v = 1)" for n, f in SCORE_SQL.items()))
_TN = [t.name for t in S.TNORMS]
add("prop_tnorm", lambda s, d: _rows(s, "fn", {t.name: verify.broken_tnorm(s, t) for t in S.TNORMS}), _GRID.format(n=4) + " " + " UNION ALL ".join(f"SELECT '{n}' AS fn, count(*) AS violations FROM a x, a y, a z WHERE greatest(abs({f(['x.v', '1'])} - x.v), abs({f(['x.v', 'y.v'])} - {f(['y.v', 'x.v'])}), abs({f(['x.v', '(' + f(['y.v', 'z.v']) + ')'])} - {f(['(' + f(['x.v', 'y.v']) + ')', 'z.v'])})) > 1e-9" for n, f in SCORE_SQL.items() if n in _TN))


# Laws, at the grades of every part, and of crisp conditions on it.
_PAIRS = {"min_max": (S.MIN, S.MAX), "product_probabilistic": (S.PRODUCT, S.PROBABILISTIC), "bounded_bounded": (S.BOUNDED, S.BOUNDED_SUM)}


def _laws_sql() -> str:
    out = []
    for pair, (conj, disj) in _PAIRS.items():
        n, o = SCORE_SQL[conj.name], SCORE_SQL[disj.name]
        f = lambda g, x, y: "(" + g([x, y]) + ")"
        x, y, z = "g1", "g2", "g3"
        for law, left, right in (("idempotent_and", f(n, x, x), x), ("idempotent_or", f(o, x, x), x), ("commutative", f(n, x, y), f(n, y, x)), ("associative", f(n, x, f(n, y, z)), f(n, f(n, x, y), z)), ("absorption", f(n, x, f(o, x, y)), x), ("distributive", f(n, x, f(o, y, z)), f(o, f(n, x, y), f(n, x, z)))):
            out.append(f"SELECT '{pair}' AS pair, '{law}' AS law, count(*) AS violations FROM w WHERE abs({left} - {right}) > 1e-9")
    return f"WITH w AS ({W5.sql}) " + " UNION ALL ".join(out)


def _laws(spark: SparkSession, d: str) -> DataFrame:
    db = W5.db(spark, d, keep=False)
    faults = [(p, law, x) for p, (c, u) in _PAIRS.items() for law, x in verify.law_faults(c, u, *(F.col(g) for g in db.grades)).items()]
    cells = [F.struct(F.lit(p).alias("pair"), F.lit(law).alias("law"), F.count_if(x).alias("violations")) for p, law, x in faults]
    return db.wide.agg(F.array(*cells).alias("x")).select(F.inline("x"))


def _crisp_rules(spark: SparkSession, d: str) -> DataFrame:
    a, b = (crisp(n, F.expr(c)).grade for n, c in (("brand", _P), ("big", "p_size > 25")))
    cells = [F.struct(F.lit(p).alias("pair"), F.count("*").alias("objects"), F.count_if(verify.not_boolean(*_PAIRS[p], a, b)).alias("violations")) for p in ("min_max", "product_probabilistic")]
    return table(spark, d, "part").agg(F.array(*cells).alias("x")).select(F.inline("x"))


def _crisp_sql(pair: str) -> str:
    n, u = (SCORE_SQL[x.name](["a", "b"]) for x in _PAIRS[pair])
    wrong = f"{n} <> CASE WHEN p AND q THEN 1 ELSE 0 END OR {u} <> CASE WHEN p OR q THEN 1 ELSE 0 END OR 1 - a <> CASE WHEN p THEN 0 ELSE 1 END"
    return f"SELECT '{pair}' AS pair, count(*) AS objects, count(*) FILTER ({wrong}) AS violations FROM (SELECT p, q, CASE WHEN p THEN 1e0 ELSE 0e0 END AS a, CASE WHEN q THEN 1e0 ELSE 0e0 END AS b FROM (SELECT {_P} AS p, p_size > 25 AS q FROM part))"


add("prop_laws", _laws, _laws_sql())
add("prop_boolean", _crisp_rules, " UNION ALL ".join(map(_crisp_sql, ("min_max", "product_probabilistic"))))


def _contained(spark: SparkSession, d: str) -> DataFrame:
    found = {}
    for w in (W1, W3, W5):
        db = w.db(spark, d)
        lists = topk.sources(db)
        found[w.name] = verify.union_claim(db, S.MIN, topk.match_depth(lists, S.MIN, K).ledger.t, lists)[2]
        found[f"{w.name}_topk"] = int(not verify.is_topk(topk.match_depth(topk.sources(db), S.MEAN, K).answer, db, S.MEAN, K, 1e-12))
        found[f"{w.name}_pivot"] = int(not verify.is_topk(topk.pivot_list(topk.sources(db), K).answer, db, S.MIN, K))
        found[f"{w.name}_closed"] = int(not verify.upward_closed(topk.sources(db)[0].prefix(40), db.wide.select("obj_id", F.col("g1").alias("grade"))))
    return _rows(spark, "claim", found)


add("prop_containment", _contained, "SELECT claim, CAST(0 AS BIGINT) AS violations FROM (VALUES " + ", ".join(f"('{w}{x}')" for w in ("w1", "w3", "w5") for x in ("", "_topk", "_pivot", "_closed")) + ") AS v(claim)")

# Special workloads.
add("w7_contradiction", lambda s, d: shown(topk.contradiction(W7.db(s, d), K).answer), sql_full(W7, "least(g1, 1 - g1)"))
add("w7_contradiction_seek", lambda s, d: shown(topk.contradiction(W7.db(s, d), K, seek=True).answer), sql_full(W7, "least(g1, 1 - g1)"))
add("w15_any_k", lambda s, d: shown(topk.any_k(table(s, d, "part").select(F.col("p_partkey").alias("obj_id")), 0.5, K).answer), f"SELECT p_partkey AS obj_id, row_number() OVER (ORDER BY p_partkey) AS pos, CAST(500000 AS BIGINT) AS grade_e6 FROM part ORDER BY p_partkey LIMIT {K}")


def _suppliers(spark: SparkSession, d: str) -> ScoringDb:
    return ScoringDb.of(table(spark, d, "supplier"), "s_suppkey", [scaled("balance", F.col("s_acctbal"), -1000.0, 10000.0), scaled("nation", F.col("s_nationkey"), 0, 24)])


_SUPPLIERS = "SELECT s_suppkey AS obj_id, least(1, greatest(0, (s_acctbal + 1000) / 11000)) AS g1, least(1, greatest(0, s_nationkey / 24)) AS g2 FROM supplier"


def _all_of_them(spark: SparkSession, d: str) -> DataFrame:
    db = _suppliers(spark, d)
    return shown(topk.match_depth(topk.sources(db), S.MIN, db.wide.count()).answer)


add("w18_all", _all_of_them, f"SELECT obj_id, row_number() OVER (ORDER BY q DESC, obj_id) AS pos, {E6.format('q')} AS grade_e6 FROM (SELECT obj_id, least(g1, g2) AS q FROM ({_SUPPLIERS}))")


def _page(number: int) -> Callable[[SparkSession, str], DataFrame]:
    def build(spark: SparkSession, d: str) -> DataFrame:
        session = topk.TopKSession(topk.sources(W3.db(spark, d)), S.MIN, K)
        return shown([session.next() for _ in range(number)][-1].answer)

    return build


for _i in (1, 2, 3):
    add(f"w16_page{_i}", _page(_i), f"SELECT obj_id, pos - {K * (_i - 1)} AS pos, grade_e6 FROM ({sql_full(W3, 'least(g1, g2)', K * _i)}) WHERE pos > {K * (_i - 1)}")


def _cursors(spark: SparkSession, d: str) -> DataFrame:
    a, b = (SortedCursor(s) for s in topk.sources(W3.db(spark, d)))
    delivered = [("list_1", sum(a.next(10).count() for _ in range(10))), ("list_2", b.next(10).count() + SortedCursor.resume(b.source, b.state()).next(10).count())]
    return spark.createDataFrame([*delivered, ("total", sum(n for _, n in delivered))], "list string, delivered long")


add("w17_uneven_access", _cursors, "SELECT * FROM (VALUES ('list_1', CAST(100 AS BIGINT)), ('list_2', 20), ('total', 120)) AS v(list, delivered)")


def _sparse(missing: str) -> Callable[[SparkSession, str], DataFrame]:
    def build(spark: SparkSession, d: str) -> DataFrame:
        docs = table(spark, d, "documents").select(F.col("doc_id").alias("obj_id"), "n_chars")
        labels = table(spark, d, "labels").select(F.col("doc_id").alias("obj_id"), F.when((F.col("quality") == 1) & (F.col("toxic") == 0), 1.0).otherwise(0.0).alias("g1"))
        db = ScoringDb(labels, ("g1",)).completed(docs, missing)
        most = docs.agg(F.max("n_chars").alias("most"))
        wide = db.wide.join(docs, "obj_id").crossJoin(F.broadcast(most)).select("obj_id", "g1", (F.col("n_chars") / F.col("most")).alias("g2"))
        return shown(topk.full_scan(ScoringDb(wide, ("g1", "g2")), S.MIN, K).answer)

    return build


for _how, _join in (("zero", "LEFT JOIN"), ("inner", "JOIN")):
    add(f"w23_labels_{_how}", _sparse(_how), _top("least(g1, g2)", f"(SELECT d.doc_id AS obj_id, CASE WHEN quality = 1 AND toxic = 0 THEN 1 ELSE 0 END AS g1, n_chars / (SELECT max(n_chars) FROM documents) AS g2 FROM documents d {_join} labels l ON d.doc_id = l.doc_id)"))


def _pages_db(spark: SparkSession, d: str) -> ScoringDb:
    rows = table(spark, d, "pages").select("page_id", F.length("html").alias("n"), F.regexp_count("html", F.lit("<a ")).alias("a"))
    most = F.broadcast(rows.agg(F.max("n").alias("mn"), F.max("a").alias("ma")))
    return ScoringDb(rows.crossJoin(most).select(F.col("page_id").alias("obj_id"), (F.col("n") / F.col("mn")).alias("g1"), (F.col("a") / F.col("ma")).alias("g2")).persist(), ("g1", "g2"))


add("w24_pages", lambda s, d: shown(topk.match_depth(topk.sources(_pages_db(s, d)), S.MEAN, K).answer), _top("(g1 + g2) / 2", "(SELECT page_id AS obj_id, n / max(n) OVER () AS g1, a / max(a) OVER () AS g2 FROM (SELECT page_id, length(html) AS n, len(regexp_extract_all(html, '<a ')) AS a FROM pages))"))


def _talks(spark: SparkSession, d: str) -> DataFrame:
    rows = table(spark, d, "conversations").groupBy("conv_id").agg(F.count("*").alias("n"), F.count_if(F.col("role") == "user").alias("u"))
    most = F.broadcast(rows.agg(F.max("n").alias("mn"), F.max("u").alias("mu")))
    db = ScoringDb(rows.crossJoin(most).select(F.col("conv_id").alias("obj_id"), (F.col("n") / F.col("mn")).alias("g1"), (F.col("u") / F.col("mu")).alias("g2")).persist(), ("g1", "g2"))
    return _grades(topk.match_depth(topk.sources(db), S.MIN, K))


add("w24_conversations", _talks, f"SELECT row_number() OVER (ORDER BY q DESC) AS pos, {E6.format('q')} AS grade_e6 FROM (SELECT least(n / max(n) OVER (), u / max(u) OVER ()) AS q FROM (SELECT conv_id, count(*) AS n, count(*) FILTER (role = 'user') AS u FROM conversations GROUP BY conv_id)) ORDER BY q DESC LIMIT {K}")


def _terms(spark: SparkSession, d: str) -> DataFrame:
    docs = table(spark, d, "documents")
    return docs.select("doc_id", term_density("t", F.col("text"), ["license", "the"]).grade.alias("grade")).orderBy(F.desc("grade"), "doc_id").limit(K).select(e6("grade"))


add("w12_term_density", _terms, f"SELECT {E6.format('n / (n + 1)')} AS grade_e6 FROM (SELECT doc_id, CAST(len(regexp_extract_all(coalesce(text, ''), '(?i)\\b(?:license|the)\\b')) AS DOUBLE) AS n FROM documents) ORDER BY n / (n + 1) DESC, doc_id LIMIT {K}")


def _planned(spark: SparkSession, d: str) -> DataFrame:
    """Which method the planner takes for each shape of query, and that its answer is right."""
    a, b = Qy.Is("a"), Qy.Is("b")
    names = {"a": "g1", "b": "g2"}
    cases = {"and": (W1, Qy.And(a, b), ()), "or": (W1, Qy.Or(a, b), ()), "crisp": (W2, Qy.And(a, b), ("a",)), "contradiction": (W7, Qy.And(a, Qy.Not(a)), ()), "mean": (W3, Qy.Scored(S.MEAN, (a, b)), ()), "and_not": (W3, Qy.And(a, Qy.Not(b)), ())}
    rows = []
    for name, (w, q, only) in cases.items():
        db = w.db(spark, d)
        got, choice = planner.answer(q, db, names, K, only)
        q = Qy.normal(q)
        at = {n: F.col(c) for n, c in names.items()}
        true = ScoringDb(db.wide.select("obj_id", Qy.grade(q, at).alias("q")), ("q",))
        rows.append((name, choice.method, int(verify.is_topk(got.answer, true, S.MIN, K, 1e-12))))
    return spark.createDataFrame(rows, "query string, method string, valid int")


def _plan_sql() -> str:
    """The planner's rules, from the tables."""
    general = f"4 * sqrt(n * {K}e0)"
    last = f"CASE WHEN low < 1 AND {2 * K} / (1 - low) < {general} / 2 THEN 'one_sided' WHEN {general} >= 2 * n THEN 'full_scan' ELSE 'pivot_list' END"
    facts = lambda w, low: f"(SELECT count(*) AS n, {low} AS low, count(*) FILTER (g1 = 1) AS hits FROM ({w.sql}))"
    both = "least(max(g1), max(g2))"
    cases = (
        ("and", last, facts(W1, both)),
        ("or", "'union_of_tops'", facts(W1, both)),
        ("crisp", f"CASE WHEN 2 * hits < {general} THEN 'crisp_first' ELSE {last} END", facts(W2, both)),
        ("contradiction", "'full_scan'", facts(W7, both)),
        ("mean", f"CASE WHEN {general} >= 2 * n THEN 'full_scan' ELSE 'match_depth' END", facts(WORKLOADS["w3"], both)),
        ("and_not", last, facts(WORKLOADS["w3"], "least(max(g1), max(1 - g2))")),
    )
    return " UNION ALL ".join(f"SELECT '{name}' AS query, {rule} AS method, CAST(1 AS INTEGER) AS valid FROM {source}" for name, rule, source in cases)


add("plan_choice", _planned, _plan_sql())

# Ranking, layout and joins.
def _all_ranks(w: Workload) -> str:
    return " UNION ALL ".join(f"SELECT CAST({i} AS INTEGER) AS list_id, r{i} AS rank, obj_id FROM ({_ranked(w)} SELECT * FROM r)" for i in range(1, w.m + 1))


add("op_rank_range", lambda s, d: rank_lists(W3.db(s, d).long()).select("list_id", "rank", "obj_id"), _all_ranks(W3))
add("op_rank_window", lambda s, d: rank_lists(W1.db(s, d).long(), mode="window").select("list_id", "rank", "obj_id"), _all_ranks(W1))
_W8 = WORKLOADS["w8"]
add("op_ties", lambda s, d: tie_report(_W8.db(s, d).long()), " UNION ALL ".join(f"SELECT CAST({i} AS INTEGER) AS list_id, count(*) AS levels, max(n) AS widest FROM (SELECT g{i}, count(*) AS n FROM ({_W8.sql}) GROUP BY g{i})" for i in (1, 2)))
add("op_tie_break_hash", lambda s, d: _grades(topk.match_depth(topk.sources(_W8.db(s, d), by_hash(5)), S.MIN, K)), _grades_sql(_W8, "least(g1, g2)"))


def _stored(spark: SparkSession, d: str) -> DataFrame:
    """The general method over lists laid out on disk, in the folder that all executors share."""
    path = shared_path(spark, "lists")
    write_layout(W3.db(spark, d), path)
    return shown(topk.match_depth([StoredSource(spark, path, i) for i in (1, 2)], S.MIN, K).answer)


add("op_stored_match_depth", _stored, sql_match(W3, "least(g1, g2)")[0])


def _interval(spark: SparkSession, d: str) -> DataFrame:
    """Views at most an hour before a purchase of the same user: an equi-join on the hour and the one before, then the bounds."""
    e = table(spark, d, "events").select("event_id", "user_id", "event_type", F.unix_micros(F.col("ts").cast("timestamp")).alias("us"))
    hour = 3_600_000_000
    bought = e.where("event_type = 'purchase'").select("user_id", F.col("us").alias("p"), F.explode(F.array(F.floor(F.col("us") / hour), F.floor(F.col("us") / hour) - 1)).alias("h"))
    seen = e.where("event_type = 'view'").select("user_id", F.col("us").alias("v"), F.floor(F.col("us") / hour).alias("h"))
    return bought.join(seen, ["user_id", "h"]).where((F.col("v") <= F.col("p")) & (F.col("p") - F.col("v") <= hour)).groupBy("user_id").agg(F.count("*").alias("pairs"))


add("op_interval_join", _interval, "SELECT p.user_id, count(*) AS pairs FROM events p JOIN events v ON p.user_id = v.user_id AND p.event_type = 'purchase' AND v.event_type = 'view' AND v.ts <= p.ts AND epoch_us(p.ts) - epoch_us(v.ts) <= 3600000000 GROUP BY p.user_id")


def _as_of(spark: SparkSession, d: str) -> DataFrame:
    """The last view in force at each purchase: one sort of both kinds by user and time, no join of all pairs."""
    e = table(spark, d, "events").where("event_type IN ('purchase', 'view')").select("event_id", "user_id", "event_type", "ts")
    last = F.last(F.when(F.col("event_type") == "view", F.col("ts")), ignorenulls=True).over(Window.partitionBy("user_id").orderBy("ts", F.desc("event_type"), "event_id").rowsBetween(Window.unboundedPreceding, Window.currentRow))
    return e.withColumn("seen", last).where("event_type = 'purchase'").select("event_id", F.unix_micros(F.col("seen").cast("timestamp")).alias("seen_us"))


add("op_as_of_join", _as_of, "SELECT p.event_id, epoch_us(v.ts) AS seen_us FROM (SELECT * FROM events WHERE event_type = 'purchase') p ASOF LEFT JOIN (SELECT * FROM events WHERE event_type = 'view') v ON p.user_id = v.user_id AND v.ts <= p.ts")
add("op_top_per_group", lambda s, d: table(s, d, "part").withColumn("pos", F.row_number().over(Window.partitionBy("p_brand").orderBy(F.desc("p_retailprice"), "p_partkey"))).where("pos <= 3").select("p_brand", "p_partkey", F.col("pos").cast("long").alias("pos")), "SELECT p_brand, p_partkey, pos FROM (SELECT *, row_number() OVER (PARTITION BY p_brand ORDER BY p_retailprice DESC, p_partkey) AS pos FROM part) WHERE pos <= 3")


def _prefixes(spark: SparkSession, d: str) -> list[DataFrame]:
    return [s.prefix(400).select("obj_id") for s in topk.sources(W3.db(spark, d))]


_PRE = [f"SELECT obj_id FROM ({_ranked(W3)} SELECT * FROM r) WHERE r{i} <= 400" for i in (1, 2)]
add("op_prefix_intersection", lambda s, d: (lambda p: p[0].intersect(p[1]))(_prefixes(s, d)), " INTERSECT ".join(_PRE))
add("op_prefix_union", lambda s, d: (lambda p: p[0].union(p[1]).distinct())(_prefixes(s, d)), " UNION ".join(_PRE))
add("op_prefix_difference", lambda s, d: (lambda p: p[0].exceptAll(p[1]))(_prefixes(s, d)), " EXCEPT ".join(_PRE))
add("op_offset_page", lambda s, d: W3.db(s, d, keep=False).wide.select("obj_id", F.least("g1", "g2").alias("grade")).orderBy(F.desc("grade"), "obj_id").offset(10).limit(10).select("obj_id", e6("grade")), f"SELECT obj_id, {E6.format('q')} AS grade_e6 FROM (SELECT obj_id, least(g1, g2) AS q FROM ({W3.sql})) ORDER BY q DESC, obj_id LIMIT 10 OFFSET 10")


def _lateral(spark: SparkSession, d: str) -> DataFrame:
    """For each brand's dearest price, the three parts of that brand nearest to it: a correlated top-k for every row of the outer side."""
    parts = table(spark, d, "part")
    outer = parts.groupBy("p_brand").agg(F.max("p_retailprice").alias("target")).alias("o")
    inner = parts.where(F.col("p_brand") == F.col("o.p_brand").outer()).select("p_partkey", F.abs(F.col("p_retailprice") - F.col("o.target").outer()).alias("away")).orderBy("away", "p_partkey").limit(3)
    return outer.lateralJoin(inner).select("p_brand", "p_partkey")


add("op_lateral_top3", _lateral, "SELECT o.p_brand, i.p_partkey FROM (SELECT p_brand, max(p_retailprice) AS target FROM part GROUP BY p_brand) o, LATERAL (SELECT p_partkey FROM part p WHERE p.p_brand = o.p_brand ORDER BY abs(p_retailprice - o.target), p_partkey LIMIT 3) i")


def _folded(spark: SparkSession, d: str) -> DataFrame:
    """An m-ary norm by folding its binary form over an array of grades."""
    g = F.array("g1", "g2", "g3")
    fold = F.aggregate(F.slice(g, 2, 2), g[0], lambda a, b: a * b)
    return W5.db(spark, d, keep=False).wide.select("obj_id", fold.alias("grade")).select("obj_id", e6("grade"))


add("op_fold_array", _folded, f"SELECT obj_id, {E6.format('g1 * g2 * g3')} AS grade_e6 FROM ({W5.sql})")


def _named(spark: SparkSession, d: str) -> DataFrame:
    """Grades as a map by atom: which atom holds each object back most."""
    grades = F.create_map(F.lit("price"), F.col("g1"), F.lit("size"), F.col("g2"), F.lit("demand"), F.col("g3"))
    entries = F.transform(F.map_entries(grades), lambda x: F.struct(x["value"].alias("v"), x["key"].alias("k")))
    return W5.db(spark, d, keep=False).wide.select(F.array_min(entries)["k"].alias("weakest")).groupBy("weakest").agg(F.count("*").alias("objects"))


add("op_weakest_atom", _named, f"SELECT CASE WHEN g3 <= g1 AND g3 <= g2 THEN 'demand' WHEN g1 <= g2 THEN 'price' ELSE 'size' END AS weakest, count(*) AS objects FROM ({W5.sql}) GROUP BY ALL")


def _nested(spark: SparkSession, d: str) -> DataFrame:
    """An atom over JSON: the mean of props.k by event type, in integers."""
    k = F.get_json_object("props", "$.k").cast("long")
    return table(spark, d, "events").groupBy("event_type").agg(F.sum(k).alias("total"), F.count(k).alias("n"))


add("op_json_atom", _nested, "SELECT event_type, CAST(sum(CAST(json_extract(props, '$.k') AS BIGINT)) AS BIGINT) AS total, count(json_extract(props, '$.k')) AS n FROM events GROUP BY event_type")


def _rolled_up(spark: SparkSession, d: str) -> DataFrame:
    """Costs by method and workload, with totals."""
    rows = reduce(DataFrame.unionByName, [QUERIES[f"cost_{w}"](spark, d) for w in ("w1", "w10")])
    return rows.where("algo IN ('match_depth', 'pivot_list')").rollup("algo", "workload").agg(F.sum("total_cost").alias("total"))


add("op_cost_rollup", _rolled_up, f"SELECT algo, workload, CAST(sum(total_cost) AS BIGINT) AS total FROM ({SQL['cost_w1']} UNION ALL {SQL['cost_w10']}) WHERE algo IN ('match_depth', 'pivot_list') GROUP BY ROLLUP (algo, workload)")


def _histogram(spark: SparkSession, d: str) -> DataFrame:
    """Objects by tenth of the grade: what a layout's block bounds come from."""
    return W1.db(spark, d, keep=False).wide.select(F.width_bucket(F.col("g1"), F.lit(0.0), F.lit(1.0), F.lit(10)).alias("tenth")).groupBy("tenth").agg(F.count("*").alias("objects"))


add("op_histogram", _histogram, f"SELECT CAST(CASE WHEN g1 >= 1 THEN 11 ELSE floor(g1 * 10) + 1 END AS BIGINT) AS tenth, count(*) AS objects FROM ({W1.sql}) GROUP BY ALL")


def _norm_table(spark: SparkSession, d: str) -> DataFrame:
    """Published cost units for the workloads' sizes, in thousandths: the naive m N, and N^((m-1)/m) k^(1/m)."""
    rows = []
    for w in (W1, W3, W5):
        n = w.db(spark, d, keep=False).wide.count()
        rows.append((w.name, n, w.m * n, int(1000 * bounds.norm(n, w.m, K) + 0.5)))
    return spark.createDataFrame(rows, "workload string, n long, naive long, unit_e3 long")


add("bounds_units", _norm_table, " UNION ALL ".join(f"SELECT '{w.name}' AS workload, count(*) AS n, {w.m} * count(*) AS naive, CAST(floor(1000 * pow(count(*), {w.m - 1} / {w.m}) * pow({K}, 1 / {w.m}) + 0.5) AS BIGINT) AS unit_e3 FROM ({w.sql})" for w in (W1, W3, W5)))


def _gamma(spark: SparkSession, d: str) -> DataFrame:
    """The early stop's bound 1 / (1 - best driver grade), in whole objects, and how far the walk went."""
    db = WORKLOADS["w9"].db(spark, d)
    probed, driver = topk.sources(db)
    return spark.createDataFrame([(int(bounds.one_sided_walk(driver.top_grade(), 1)), topk.one_sided(driver, probed, 1).ledger.t)], "bound long, walked long")


add("bounds_one_sided", _gamma, f"SELECT CAST(floor(1 / (1 - max(g2))) AS BIGINT) AS bound, (SELECT t FROM ({sql_one_sided(WORKLOADS['w9'], 1, 'count')[1]})) AS walked FROM ({WORKLOADS['w9'].sql})")

# Bounds. Orders come from an arithmetic hash, so that any engine can repeat them.
_MUL = (48_271, 69_621)


def _subset_sizes(spark: SparkSession, d: str) -> DataFrame:
    """Sizes of intersections of two pseudo-random sets of orders, over 20 pairs of multipliers."""
    o = table(spark, d, "orders").select(F.col("o_orderkey").alias("i")).crossJoin(spark.range(1, 21).withColumnRenamed("id", "rep"))
    inside = [F.pmod(F.col("i") * (_MUL[x] + F.col("rep") * 7919) + F.col("rep") * 104729, F.lit(bounds.PRIME)) % 10 for x in (0, 1)]
    return o.groupBy("rep").agg(F.count_if(inside[0] == 3).alias("l1"), F.count_if(inside[1] < 5).alias("l2"), F.count_if((inside[0] == 3) & (inside[1] < 5)).alias("both"))


_IN = [f"((o_orderkey * ({m} + rep * 7919) + rep * 104729) % {bounds.PRIME}) % 10" for m in _MUL]
add("bounds_intersection", _subset_sizes, f"SELECT rep, count(*) FILTER ({_IN[0]} = 3) AS l1, count(*) FILTER ({_IN[1]} < 5) AS l2, count(*) FILTER ({_IN[0]} = 3 AND {_IN[1]} < 5) AS \"both\" FROM orders, (SELECT rep FROM range(1, 21) AS t(rep)) GROUP BY rep")


def _tiny(spark: SparkSession, d: str) -> DataFrame:
    """All skeletons of tiny sizes: the share that costs at most theta times the unit, against its bound."""
    parts = []
    for n, m in ((3, 2), (4, 2), (5, 2), (3, 3), (4, 3)):
        found = bounds.costs(bounds.every_skeleton(spark, n, m), m, 1).persist()
        parts.append(bounds.lower_tail(found, m, 1, [0.25, 0.5, 0.75, 1.0]).select(F.lit(n).alias("n"), F.lit(m).alias("m"), "theta", (F.col("share") <= F.col("bound") + 1e-12).alias("within")))
    return reduce(DataFrame.unionByName, parts)


add("bounds_exact_lower_tail", _tiny, "SELECT CAST(n AS INTEGER) AS n, CAST(m AS INTEGER) AS m, CAST(theta AS DOUBLE) AS theta, TRUE AS within FROM (VALUES (3, 2), (4, 2), (5, 2), (3, 3), (4, 3)) AS a(n, m), (VALUES (0.25), (0.5), (0.75), (1.0)) AS b(theta)")


def _huge(spark: SparkSession, d: str) -> DataFrame:
    """Ledgers over lists of up to 10^10 objects, which are computed, not stored: the general method's cost grows with the root, the early stop's not at all."""
    rows = []
    for n in (10**6, 10**8, 10**10):
        a, b = SkeletonSource(spark, n, 11, 1), SkeletonSource(spark, n, 11, 2, 0.9)
        rows.append(topk.match_depth([a, b], S.MIN, K).ledger.row(spark, f"n{n}"))
        rows.append(topk.one_sided(b, a, 1).ledger.row(spark, f"n{n}"))
    return reduce(DataFrame.unionByName, rows)


add("bounds_huge_lists", _huge)

# Streams, run to their end.


def _windows(spark: SparkSession, d: str) -> DataFrame:
    got = stream.run_to_end(stream.windowed_activity(stream.read_events(spark, d), "1 day"), "rw_windows", "complete")
    return got.select(F.unix_micros("start").alias("start_us"), "user_id", "clicks", "purchases", e6("peak"))


add("stream_windows", _windows, f"SELECT epoch_us(CAST(date_trunc('day', ts) AS TIMESTAMP)) AS start_us, user_id, count(*) FILTER (event_type = 'click') AS clicks, count(*) FILTER (event_type = 'purchase') AS purchases, {E6.format('max(value)')} AS peak_e6 FROM events GROUP BY ALL")
add("stream_once", lambda s, d: stream.run_to_end(stream.once(stream.read_events(s, d), None), "rw_once").select("event_id"), "SELECT DISTINCT event_id FROM events")


def _stream_tops(spark: SparkSession, d: str) -> DataFrame:
    """The three users with most clicks of every day, from the finished stream of windows."""
    got = stream.run_to_end(stream.windowed_activity(stream.read_events(spark, d), "1 day"), "rw_tops", "complete")
    return stream.best_of_windows(got, 3).select(F.unix_micros("start").alias("start_us"), "user_id", "clicks", F.col("pos").cast("long").alias("pos"))


add("stream_top_of_windows", _stream_tops, "SELECT epoch_us(CAST(day AS TIMESTAMP)) AS start_us, user_id, clicks, pos FROM (SELECT *, row_number() OVER (PARTITION BY day ORDER BY clicks DESC, peak DESC, user_id) AS pos FROM (SELECT date_trunc('day', ts) AS day, user_id, count(*) FILTER (event_type = 'click') AS clicks, max(value) AS peak FROM events GROUP BY ALL)) WHERE pos <= 3")
add("stream_static_join", lambda s, d: stream.run_to_end(stream.with_customers(stream.read_events(s, d), table(s, d, "customer")).select("event_id", "c_nationkey"), "rw_static"), "SELECT event_id, c_nationkey FROM events LEFT JOIN customer ON user_id = c_custkey")
add("stream_late_rows", lambda s, d: stream.late_rows(table(s, d, "events")), "SELECT user_id, count(*) AS total, count(*) FILTER (us < newest - 3600000000) AS behind FROM (SELECT user_id, epoch_us(ts) AS us, max(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS newest FROM events) GROUP BY user_id")

# Windows over grades and ranks.
def _by_brand():
    return Window.partitionBy("p_brand").orderBy(F.desc("p_retailprice"), "p_partkey")


add(
    "op_shares_of_rank",
    lambda s, d: table(s, d, "part").select("p_partkey", *(F.floor(x.over(_by_brand()) * 1000 + 0.5).cast("long").alias(n) for n, x in (("percent_e3", F.percent_rank()), ("cume_e3", F.cume_dist()))), F.ntile(4).over(_by_brand()).cast("long").alias("quarter")),
    "SELECT p_partkey, CAST(floor(percent_rank() OVER w * 1000 + 0.5) AS BIGINT) AS percent_e3, CAST(floor(cume_dist() OVER w * 1000 + 0.5) AS BIGINT) AS cume_e3, ntile(4) OVER w AS quarter FROM part WINDOW w AS (PARTITION BY p_brand ORDER BY p_retailprice DESC, p_partkey)",
)
add(
    "op_gaps",
    lambda s, d: table(s, d, "part").select("p_partkey", F.lead("p_partkey").over(_by_brand()).alias("after"), F.lag("p_partkey").over(_by_brand()).alias("before"), F.nth_value("p_partkey", 3).over(_by_brand().rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)).alias("third")),
    "SELECT p_partkey, lead(p_partkey) OVER w AS after, lag(p_partkey) OVER w AS before, nth_value(p_partkey, 3) OVER (PARTITION BY p_brand ORDER BY p_retailprice DESC, p_partkey ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS third FROM part WINDOW w AS (PARTITION BY p_brand ORDER BY p_retailprice DESC, p_partkey)",
)
add(
    "op_near_sizes",
    lambda s, d: table(s, d, "part").select("p_partkey", F.count("*").over(Window.partitionBy("p_brand").orderBy("p_size").rangeBetween(-2, 2)).alias("near")),
    "SELECT p_partkey, count(*) OVER (PARTITION BY p_brand ORDER BY p_size RANGE BETWEEN 2 PRECEDING AND 2 FOLLOWING) AS near FROM part",
)


def _by_depth(spark: SparkSession, d: str) -> DataFrame:
    """How many objects all lists have shown at each depth where that number changes, to depth 500."""
    lists = topk.sources(W1.db(spark, d))
    both = lists[0].prefix(500).select("obj_id", F.col("rank").alias("a")).join(lists[1].prefix(500).select("obj_id", F.col("rank").alias("b")), "obj_id")
    return both.select(F.greatest("a", "b").alias("depth")).groupBy("depth").count().select("depth", F.sum("count").over(Window.orderBy("depth")).alias("matches"))


add("op_matches_by_depth", _by_depth, f"SELECT depth, CAST(sum(n) OVER (ORDER BY depth) AS BIGINT) AS matches FROM (SELECT greatest(r1, r2) AS depth, count(*) AS n FROM ({_ranked(W1)} SELECT * FROM r) WHERE greatest(r1, r2) <= 500 GROUP BY 1)")
add("op_cube", lambda s, d: table(s, d, "part").cube("p_brand", "p_size").agg(F.count("*").alias("parts")), "SELECT p_brand, p_size, count(*) AS parts FROM part GROUP BY CUBE (p_brand, p_size)")
add("op_intersect_all", lambda s, d: table(s, d, "part").select("p_size").intersectAll(table(s, d, "part").where("p_retailprice > 950").select("p_size")), "SELECT p_size FROM part INTERSECT ALL SELECT p_size FROM part WHERE p_retailprice > 950")


def _vectorised(spark: SparkSession, d: str) -> DataFrame:
    """A user's own score as an Arrow function, whole columns at a time: the product, halved below a quarter."""
    @F.arrow_udf("double")
    def own(a: pa.Array, b: pa.Array) -> pa.Array:
        p = pc.multiply(a, b)
        return pc.if_else(pc.less(p, 0.25), pc.divide(p, 2.0), p)

    return shown(topk.match_depth(topk.sources(W1.db(spark, d)), S.custom("halved product", lambda c: own(c[0], c[1]), lambda g: g[0] * g[1] / (2 if g[0] * g[1] < 0.25 else 1), monotone=True, strict=True), K).answer)


add("score_arrow_function_w1", _vectorised, sql_full(W1, "CASE WHEN g1 * g2 < 0.25 THEN g1 * g2 / 2 ELSE g1 * g2 END"))

from . import bound_queries  # noqa: E402, F401  registers its own
