"""Children that are too rare to be reported are not named; the others keep their counts."""

import random

from motifs.functions import canon
from motifs.operators import localminer
from motifs.operators.localgraphs import LocalGraphs
from motifs.operators.localminer import EmbeddingMiner, Nodes, sub_patterns


def test_rare_children_are_not_named(monkeypatch):
    rng, named = random.Random(3), []
    monkeypatch.setattr(localminer, "normal_order", lambda *p: named.append(p) or canon.normal_order(*p))
    for directed in (False, True):
        gs = []
        for i in range(30):
            labels = [0, 1, 1, *(2 + rng.randint(0, 40) for _ in range(4))]
            pairs = {(0, 1), (0, 2), (1, 2), *((rng.randint(0, 2), v) for v in range(3, 7))}
            gs.append((labels, sorted((u, v, 0) for u, v in pairs)))
        want: dict = {}
        for labels, edges in gs:
            for p in sub_patterns(labels, edges, None, directed):
                want[p] = want.get(p, 0) + 1
        named.clear()
        found = {f.pattern: f.count for f in EmbeddingMiner().mine(LocalGraphs.of_lists(gs, directed), 12, 9, None, Nodes())}
        assert found.items() <= want.items() and {p for p, n in want.items() if n >= 12} <= found.keys()
        assert len(named) < 100
