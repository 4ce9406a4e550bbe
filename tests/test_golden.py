"""Access counts on the given tables, as measured by an independent program."""

import pytest

from rankweave.functions import scoring as S
from rankweave.operators import topk
from rankweave.workloads import WORKLOADS

from .conftest import DATA

#: workload: stopping depth, seen, sorted, random, pivot candidates and total, at sf0.01 with k = 10.
GOLDEN = {
    "w1": (121, 232, 242, 222, 121, 353),
    "w2": (234, 458, 468, 448, 234, 692),
    "w3": (384, 758, 768, 748, 384, 1142),
    "w4": (71, 132, 142, 122, 71, 203),
    "w5": (350, 887, 1050, 1611, 350, 1632),
    "w6": (194, 430, 776, 944, 194, 1129),
    "w8": (295, 580, 590, 570, 295, 875),
    "w10": (118, 226, 236, 216, 118, 344),
    "w11": (55, 107, 165, 156, 55, 228),
    "w12": (101, 192, 202, 182, 101, 293),
}
TOP = {"w1": (507, 0.96), "w3": (8591, 0.995840), "w4": (365, 0.663239), "w5": (436, 0.872), "w6": (112, 0.539803), "w8": (6560, 0.704615), "w10": (87, 0.76), "w11": (128, 0.490020), "w12": (499, 1.0)}


@pytest.mark.parametrize("name", sorted(GOLDEN))
def test_counts(spark, name):
    t, seen, by_sort, by_look, candidates, total = GOLDEN[name]
    db = WORKLOADS[name].db(spark, f"{DATA}/sf0.01")
    run = topk.match_depth(topk.sources(db), S.MIN, 10)
    x = run.ledger
    assert (x.t, x.seen, x.sorted_cost, x.random_cost) == (t, seen, by_sort, by_look)
    x = topk.pivot_list(topk.sources(db), 10).ledger
    assert (x.candidates, x.total_cost) == (candidates, total)
    assert topk.union_of_tops(topk.sources(db), 10).ledger.total_cost == 10 * db.m
    if name in TOP:
        best = topk.full_scan(db, S.MIN, 10).answer.where("pos = 1").first()
        assert (best["obj_id"], round(best["grade"], 6)) == TOP[name]
    db.wide.unpersist()


def test_one_sided_counts(spark):
    db = WORKLOADS["w9"].db(spark, f"{DATA}/sf0.01")
    probed, driver = topk.sources(db)
    assert [topk.one_sided(driver, probed, k).ledger.t for k in (1, 10)] == [5, 145]


def test_hard_query_is_linear(spark):
    db = WORKLOADS["w7"].db(spark, f"{DATA}/sf0.01")
    x = topk.match_depth(topk.sources(db), S.MIN, 10).ledger
    assert (x.t, x.total_cost) == (7505, 30000)
