"""The directed variant against plain counting, graphs that stay where they were put, and patterns in parts."""

import random

import pytest

from motifs.functions import canon, pack, stats
from motifs.operators import filter_round, frequency, partition, recount_round
from motifs.operators.lattice import links
from motifs.operators.localminer import sub_patterns
from motifs.operators.refine import recount
from motifs.plans.miner import mine
from motifs.sources import collections
from motifs.sources.collections import Collection
from motifs.sources.workspace import Workspace

from .conftest import SF

GRAPH = "graph_id long, v_labels array<int>, edges array<struct<u:int,v:int,l:int>>"


def random_graphs(rng, n, directed):
    out = []
    for _ in range(n):
        k = rng.randint(2, 5)
        pairs = [(u, v) for u in range(k) for v in range(k) if (u != v if directed else u < v)]
        out.append((tuple(rng.randrange(2) for _ in range(k)), tuple((u, v, rng.randrange(2)) for u, v in rng.sample(pairs, rng.randint(1, min(5, len(pairs)))))))
    return out


@pytest.mark.parametrize("directed", [True, False])
def test_recount_orders_equal_scan(directed):
    rng = random.Random(11)
    for _ in range(60):
        graphs = random_graphs(rng, 12, directed)
        patterns = sorted({p for ls, es in graphs for p in sub_patterns(ls, es, 3, directed)})
        patterns = rng.sample(patterns, min(25, len(patterns)))
        want, _ = recount(graphs, patterns, "scan", directed=directed)
        for strategy in ("up", "down"):
            for parents in ("maximal", "all"):
                assert recount(graphs, patterns, strategy, parents, directed)[0] == want
        for p in patterns:
            for packed in (True, False):
                assert pack.pattern_of(pack.key(p, packed, directed), packed, directed) == p
            assert all(canon.contains(q, canon.view(*p, directed), directed) for q in links(patterns, False, directed)[p])


def test_keys_tell_ways_apart():
    there, back = canon.normal_form((0, 1), ((0, 1, 0),), True), canon.normal_form((0, 1), ((1, 0, 0),), True)
    for packed in (True, False):
        assert pack.key(there, packed, True) != pack.key(back, packed, True)


def test_directed_miners_equal_enumeration(spark):
    rng = random.Random(5)
    graphs = random_graphs(rng, 60, True)
    rows = [(i, list(ls), [tuple(e) for e in es]) for i, (ls, es) in enumerate(graphs)]
    data = Collection(spark.createDataFrame(rows, GRAPH), list("AB"), list("xy"))
    counts = {}
    for ls, es in graphs:
        for p in sub_patterns(ls, es, 3, True):
            counts[p] = counts.get(p, 0) + 1
    want = {p: n for p, n in counts.items() if n >= stats.min_count("0.15", 60)}
    for options in ({}, {"rho": "1"}, {"rho": "1", "strategy": "down"}, {"rho": "1", "strategy": "scan"}, {"packed": False, "rho": "1"}, {"closure": True, "rho": "1"}, {"lattice_caps": True, "rho": "1"}, {"prefilter_edges": True}, {"report_rule": "direct"}):
        run = mine(data, "0.15", 3, max_edges=3, directed=True, **options)
        got = {pack.pattern_of(bytes(r["code"]), options.get("packed", True), True): r["frequency"] for r in run.result.collect()}
        assert got == want, options
        assert len({r["text"] for r in run.result.collect()}) == len(want)


def test_either_normal_form_packs():
    rng = random.Random(3)
    for ls, es in random_graphs(rng, 80, False):
        p = next(c for c in canon.components((ls, es)) if c[1])
        order = list(range(len(p[0])))
        rng.shuffle(order)
        turned = canon.relabel(*p, order)
        for packed in (True, False):
            key = pack.key_of(*p, packed, form="edge_sequence")
            assert key == pack.key_of(*turned, packed, form="edge_sequence")
            assert canon.normal_form(*pack.pattern_of(key, packed)) == canon.normal_form(*p)


def exchanges(df):
    return df._jdf.queryExecution().executedPlan().toString().count("Exchange hashpartitioning")


def test_graphs_move_once(spark):
    graphs = collections.collection(spark, SF, "session").graphs
    space = Workspace(spark)
    placed = space.place(partition.assign_random(graphs, 6), "pid", 6)
    split = placed.rows()
    sizes = partition.sizes(split, 6, "0.1", "1")
    reports = filter_round.map_reports(split, sizes, max_edges=2)
    assert exchanges(reports) == 0
    reports = space.keep(reports)
    work = recount_round.work_list(space.keep(filter_round.bound(reports, sizes, stats.min_count("0.1", graphs.count()))), reports, sizes)
    asked = space.keep(work)
    counted = recount_round.recounts(split, asked)
    plan = counted._jdf.queryExecution().executedPlan().toString()
    assert "Bucketed: true" in plan and plan.count("Exchange hashpartitioning") == 1  # the work list alone
    assert counted.where("metric IS NULL").count() == asked.count()
    placed.forget()
    run = mine(Collection(graphs, [str(i) for i in range(9)], [str(i) for i in range(9)]), "0.1", 6, max_edges=2)
    moved = {r["stage"]: r for r in run.traffic().collect()}
    assert moved["graphs"]["rows"] == graphs.count() and moved["graphs"]["bytes"] > 0


def test_patterns_in_parts_count_as_a_whole(spark):
    rows = [(1, [0, 1, 0, 1], [(0, 1, 0), (2, 3, 0)]), (2, [0, 1], [(0, 1, 0)]), (3, [0, 1, 1], [(0, 1, 0), (0, 2, 0)])]
    graphs = spark.createDataFrame(rows, GRAPH)
    edge, twice = ((0, 1), ((0, 1, 0),)), ((0, 1, 0, 1), ((0, 1, 0), (2, 3, 0)))
    got = sorted(r["frequency"] for r in frequency.frequency_all_of(graphs, [edge, twice]).collect())
    assert got == [1, 3]  # graph 3 holds both parts, but not side by side
    code = spark.createDataFrame([(pack.encode(canon.normal_form(*edge)),)], "code binary")
    assert [r["frequency"] for r in frequency.frequency(graphs, code).collect()] == [3]


def test_floors_by_either_rule_agree():
    for rho in ("0", "0.0125", "0.05", "0.4", "1"):
        assert stats.floors([30, 31, 30], "0.2", rho) == stats.floors([30, 31, 30], "0.2", rho, "direct")
