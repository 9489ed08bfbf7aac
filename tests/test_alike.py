"""Equal graphs mined once, and matches that differ by swapped twins kept once: counts stay those of plain enumeration."""

import random
import time

import pytest

from motifs.operators.localgraphs import LocalGraphs
from motifs.operators.localminer import EmbeddingMiner, Nodes, sub_patterns
from motifs.operators.refine import recount


def _random(rng: random.Random, directed: bool):
    """A few hubs, and leaves that hang on the same hubs in the same way."""
    hubs = rng.randint(1, 3)
    labels, edges = [rng.randint(0, 1) for _ in range(hubs)], [(i - 1, i, 0) for i in range(1, hubs)]
    for _ in range(rng.randint(1, 2)):
        label, ends = rng.randint(0, 2), rng.sample(range(hubs), rng.randint(1, min(2, hubs)))
        ties = [(h, rng.randint(0, 1), rng.random() < 0.5) for h in ends]
        for _ in range(rng.randint(1, 3)):
            labels.append(label)
            edges += [(len(labels) - 1, h, l) if back and directed else (h, len(labels) - 1, l) for h, l, back in ties]
    turn = rng.sample(range(len(labels)), len(labels))
    out = [0] * len(labels)
    for old, new in enumerate(turn):
        out[new] = labels[old]
    ends = [(turn[u], turn[v], l) for u, v, l in edges]
    return out, sorted((u, v, l) if directed else (min(u, v), max(u, v), l) for u, v, l in ends)


@pytest.mark.parametrize("directed", [False, True])
def test_counts_with_twins_are_those_of_enumeration(directed):
    rng = random.Random(5)
    for _ in range(60):
        gs = [_random(rng, directed) for _ in range(rng.randint(1, 8))]
        gs = [g for g in gs if len(g[1]) <= 9] or [([0, 1], [(0, 1, 0)])]
        want: dict = {}
        for labels, edges in gs:
            for p in sub_patterns(labels, edges, None, directed):
                want[p] = want.get(p, 0) + 1
        local = LocalGraphs.of_lists(gs, directed)
        assert {f.pattern: f.count for f in EmbeddingMiner().mine(local, 1, 1, None, Nodes())} == want
        merged = local.merged()
        assert merged.weight.sum() == len(gs) and merged.n <= len(gs)
        for strategy in ("scan", "up", "down"):
            assert recount(merged.graphs(), list(want), strategy, directed=directed, weights=merged.weight.tolist())[0] == want


def test_twin_rich_graphs_are_mined_to_the_end():
    """Two hubs and seven leaves on both, as an order of seven parts in the coarse collection: 65,000 edge sets in each graph, few up to swaps."""
    star = ([0, 1, *[2] * 7], [(0, 1, 0), *((0, i, 1) for i in range(2, 9)), *((1, i, 2) for i in range(2, 9))])
    nodes, began = Nodes(), time.process_time()
    found = list(EmbeddingMiner().mine(LocalGraphs.of_lists([star] * 300), 300, 300, None, nodes))
    assert {f.count for f in found} == {300} and nodes.matches < 2000 and max(len(f.pattern[1]) for f in found) == 15
    assert time.process_time() - began < 60
