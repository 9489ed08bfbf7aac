"""More partitions where the given number would hold too many edges, and floors of many sizes."""

from motifs.functions import stats
from motifs.operators import partition
from motifs.plans.miner import mine
from motifs.sources.collections import collection

from .conftest import SF


def test_partitions_grow_in_number_and_patterns_stay(spark):
    c = collection(spark, SF, "order")
    edges = c.graphs.selectExpr("sum(size(edges))").first()[0]
    few = mine(c, "0.1", 2, max_edges=2)
    for options in ({}, {"report_rule": "direct"}, {"rho": "1", "lattice_caps": True}, {"closure": True}):
        many = mine(c, "0.1", 2, max_edges=2, room=edges // 40, **options)
        assert len(many.sizes.n) >= 40 > len(few.sizes.n) and len(set(many.sizes.n)) > 1
        answer = [{(r["text"], r["frequency"]) for r in run.result.collect()} for run in (few, many)]
        assert answer[0] == answer[1]
    assert partition.parts(10, 100, None) == partition.parts(10, 100, 50) == 10 and partition.parts(10, 1001, 50) == 21


def test_floors_in_tasks_are_those_of_the_driver(spark):
    n = [200 + (37 * i) % 41 for i in range(60)] + [0, 1]
    for rule in ("search", "direct"):
        assert partition._floors(spark, n, "0.1", "0.05", rule) == stats.floors(n, "0.1", "0.05", rule)


def test_the_quick_test_decides_no_report_otherwise():
    sizes = [300, 310, 320, 250]
    for rho in ("0.00625", "0.05", "0.4"):
        for f in range(1, 30):
            assert stats.reports(f, 0, sizes, "0.1", rho) == (min(1.0, stats.win_elsewhere_bound(f, 0, sizes, "0.1")) > float(rho))
