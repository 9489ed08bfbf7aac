"""Levelwise mining against enumeration, and to its end where graphs repeat and are full of twins."""

import random

from motifs.baselines.levelwise import levelwise
from motifs.functions import pack
from motifs.operators.localminer import sub_patterns
from motifs.sources.collections import Collection


def _levels(spark, gs, theta: str, edges: int | None = None, budget_s: float | None = None):
    rows = [(i, list(labels), list(ends)) for i, (labels, ends) in enumerate(gs)]
    graphs = spark.createDataFrame(rows, "graph_id long, v_labels array<int>, edges array<struct<u:int,v:int,l:int>>")
    found = levelwise(Collection(graphs, list("abc"), list("xy")), theta, edges, budget_s=budget_s)
    return found and {pack.decode(bytes(r["code"])): r["frequency"] for r in found.collect()}


def _random(rng: random.Random):
    n = rng.randint(1, 6)
    pairs = [(u, v) for v in range(n) for u in range(v)]
    return [rng.randint(0, 1) for _ in range(n)], sorted((u, v, rng.randint(0, 1)) for u, v in rng.sample(pairs, min(len(pairs), rng.randint(0, 7))))


def test_levels_are_those_of_enumeration(spark):
    rng = random.Random(11)
    gs = [_random(rng) for _ in range(25)]
    gs += [gs[rng.randrange(25)] for _ in range(15)]  # some graphs come several times
    want: dict = {}
    for labels, ends in gs:
        for p in sub_patterns(labels, ends):
            want[p] = want.get(p, 0) + 1
    want = {p: n for p, n in want.items() if n >= 4}
    assert any(len(p[1]) > 2 for p in want)
    assert _levels(spark, gs, "0.1") == want
    assert _levels(spark, gs, "0.1", 2) == {p: n for p, n in want.items() if len(p[1]) <= 2}
    assert _levels(spark, [([0, 1], [])] * 3, "0.1") == {}


def test_equal_graphs_of_many_twins_are_mined_to_the_end(spark):
    """Two hubs and six leaves on both: 4^6 edge sets with the tie of the hubs in each of 400 graphs, few up to swaps."""
    star = ([0, 1, *[2] * 6], [(0, 1, 0), *((0, i, 1) for i in range(2, 8)), *((1, i, 1) for i in range(2, 8))])
    found = _levels(spark, [star] * 400, "0.5", budget_s=60)
    assert found is not None and set(found.values()) == {400}
    assert set(found) == sub_patterns(*star)
