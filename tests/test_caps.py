"""Caps from smaller patterns: they change what follows, and no count is above them."""

import random

import pytest

from motifs import registry
from motifs.functions import pack, stats
from motifs.operators import filter_round
from motifs.operators.localminer import sub_patterns
from motifs.plans.miner import mine
from motifs.sources.collections import Collection, collection

from .conftest import SF
from .test_directed import GRAPH, random_graphs


@pytest.fixture
def capped(monkeypatch):
    """Rows (code: (upper, settled)) before and after each run of the stage."""
    seen, stage = [], filter_round.tighten
    of = lambda df: {bytes(r["code"]): (r["upper"], r["settled"]) for r in df.collect()}

    def spy(candidates, *rest):
        out = stage(candidates, *rest)
        seen.append((of(candidates), of(out)))
        return out

    monkeypatch.setattr(filter_round, "tighten", spy)
    return seen


@pytest.mark.parametrize("name, directed, edges", [("session", True, 3), ("order", False, 3), ("order", False, None)])
def test_the_queries_drop_or_settle_candidates(spark, capped, name, directed, edges):
    c = collection(spark, SF, name, directed=directed)
    miners = (lambda what: registry._directed_miner(registry.DIRECTED[what], edges)) if directed else (registry.MINERS if edges else registry.WHOLE).get
    found = [sorted((r["text"], r["frequency"]) for r in miners(what)(c).collect()) for what in ("lattice_caps", "mine")]
    assert found[0] == found[1]
    (before, after), = capped
    assert set(after) < set(before) and sum(not s for _, s in after.values()) < sum(not s for _, s in before.values())


@pytest.mark.parametrize("directed", [False, True])
def test_no_count_is_above_its_cap(spark, capped, directed):
    graphs = random_graphs(random.Random(11), 90, directed)
    rows = [(i, list(ls), [tuple(e) for e in es]) for i, (ls, es) in enumerate(graphs)]
    data = Collection(spark.createDataFrame(rows, GRAPH), list("AB"), list("xy"))
    true = {}
    for ls, es in graphs:
        for p in sub_patterns(ls, es, 4, directed):
            code = pack.key(p, True, directed)
            true[code] = true.get(code, 0) + 1
    k = stats.min_count("0.15", 90)
    for rho in ("0.1", "0.4", "0.9"):
        run = mine(data, "0.15", 5, rho=rho, max_edges=4, directed=directed, lattice_caps=True)
        assert {bytes(r["code"]): r["frequency"] for r in run.result.collect()} == {c: n for c, n in true.items() if n >= k}
    for before, after in capped:
        assert all(true[c] <= upper <= before[c][0] and (not settled or true[c] == upper) for c, (upper, settled) in after.items())
        assert all(true[c] < k for c in set(before) - set(after))
    assert any(before != after for before, after in capped)
    assert not any(after[c][1] < before[c][1] for before, after in capped for c in after)
