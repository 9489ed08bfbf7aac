"""The exhaustive filter without a limit of edges."""

import random
from itertools import combinations

from motifs import registry
from motifs.functions.canon import components, normal_form
from motifs.operators.localminer import sub_patterns

from .conftest import SF
from .test_kernels import random_pattern


def chosen_sets(labels, edges, directed):
    for k in range(1, len(edges) + 1):
        for chosen in combinations(edges, k):
            vs = sorted({x for u, v, _ in chosen for x in (u, v)})
            at = {v: i for i, v in enumerate(vs)}
            small = (tuple(labels[v] for v in vs), tuple((at[u], at[v], l) for u, v, l in chosen))
            if len(components(small)) == 1:
                yield normal_form(*small, directed)


def test_every_connected_edge_set_is_met():
    r = random.Random(8)
    for directed in (False, True):
        for _ in range(60):
            g = random_pattern(r, r.randrange(2, 6), directed)
            assert sub_patterns(*g, None, directed) == set(chosen_sets(*g, directed))


def test_long_chains_have_few_sub_patterns():
    assert len(sub_patterns((0,) * 60, tuple((i, i + 1, 0) for i in range(59)))) == 59


def test_all_filters_agree_on_whole_chats(spark):
    rows = {r["filter"]: r for r in registry.queries()["w7_filters"](spark, SF).collect()}
    assert set(rows) == {"winners", "everything", "winners_bound", "selected"}
    whole = registry.queries()["mine_chat_whole"](spark, SF).count()
    assert {r["frequent"] for r in rows.values()} == {whole} and rows["everything"]["false_pos"] == 0
