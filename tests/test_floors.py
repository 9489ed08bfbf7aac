"""Floors of the partitions of a given collection."""

from motifs import registry
from motifs.functions import stats
from motifs.operators import partition
from motifs.plans.workloads import RHOS
from motifs.sources import collections

from .conftest import SF


def test_direct_floors_for_many_thresholds_are_those_for_one():
    sizes = [30, 31, 57, 30, 3, 1]
    for i in range(len(sizes)):
        assert stats.direct_floors(i, sizes, "0.2", RHOS) == [stats.direct_floor(i, sizes, "0.2", rho) for rho in RHOS]


def test_floors_are_those_of_the_given_events(spark):
    rows = registry.queries()["w8_floors"](spark, SF).collect()
    ids = collections.vertices_of(spark, SF, "session").select("graph_id").distinct()
    for m in (10, 100):
        sizes = sorted({r["count"] for r in partition.assign_random(ids, m).groupBy("pid").count().collect()})
        assert sorted(r["n_i"] for r in rows if r["m"] == m and r["rho"] == "0.05") == sizes
    assert all(r["floor"] == r["direct_floor"] for r in rows) and {r["rho"] for r in rows} == set(RHOS)
