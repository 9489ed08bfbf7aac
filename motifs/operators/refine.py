"""Recount: exact counts of candidate patterns in one partition, by scan, downward or upward."""

from __future__ import annotations

from collections import defaultdict
from dataclasses import dataclass

from ..functions.canon import Pattern, contains, may_contain, view
from .lattice import links


@dataclass
class Effort:
    """tests: containment tests asked for; quick: those settled by the label pre-test; peak: support-set entries held at once."""

    tests: int = 0
    quick: int = 0
    peak: int = 0


class Support:
    """Graphs of a partition as bits of an integer, and tests against a chosen subset of them."""

    def __init__(self, graphs, directed: bool = False, prefilter: bool = True):
        self.views = [view(labels, edges, directed) for labels, edges in graphs]
        self.directed, self.prefilter, self.effort = directed, prefilter, Effort()
        self.all = (1 << len(self.views)) - 1

    def among(self, pattern: Pattern, graphs: int) -> int:
        """Those of the given graphs that contain the pattern."""
        asked, hits = view(*pattern, self.directed), 0
        while graphs:
            low = graphs & -graphs
            graphs ^= low
            g = self.views[low.bit_length() - 1]
            self.effort.tests += 1
            if self.prefilter and not may_contain(asked, g):
                self.effort.quick += 1
            elif contains(pattern, g, self.directed):
                hits |= low
        return hits


def _weigh(bits: int, weights: list[int]) -> int:
    total = 0
    while bits:
        low = bits & -bits
        bits ^= low
        total += weights[low.bit_length() - 1]
    return total


def recount(graphs, patterns: list[Pattern], strategy: str = "up", parents: str = "maximal", directed: bool = False, prefilter: bool = True, weights: list[int] | None = None) -> tuple[dict[Pattern, int], Effort]:
    """Count of each pattern among the graphs; a graph counts as often as its weight says (once without weights).

    scan: every pattern against every graph. down: from small to large, a pattern is tested only on graphs
    that hold all its sub-patterns; a set is dropped when its last super-pattern is done. up: a first pass
    from small to large tests the patterns without sub-patterns and intersects bounds for the rest; a second
    from large to small takes what the super-patterns hold as given and tests only the rest of the bound.
    """
    s = Support(graphs, directed, prefilter)
    size = int.bit_count if weights is None else lambda bits: _weigh(bits, weights)
    order = sorted(patterns, key=lambda p: (len(p[1]), p))
    if strategy == "scan":
        return {p: size(s.among(p, s.all)) for p in order}, s.effort
    above = links(order, parents == "maximal", directed)
    kids: dict[Pattern, set[Pattern]] = defaultdict(set)
    for p, qs in above.items():
        for q in qs:
            kids[q].add(p)
    held: dict[Pattern, int] = {}
    counts: dict[Pattern, int] = {}

    def note() -> None:
        s.effort.peak = max(s.effort.peak, sum(x.bit_count() for x in held.values()))

    if strategy == "down":
        waiting = {p: len(k) for p, k in kids.items()}
        for p in order:
            bound = s.all
            for q in above[p]:
                bound &= held[q]
            held[p] = s.among(p, bound)
            counts[p] = size(held[p])
            note()
            for q in above[p]:
                waiting[q] -= 1
                if not waiting[q]:
                    del held[q]
            if not kids[p]:
                del held[p]
        return counts, s.effort
    if strategy != "up":
        raise ValueError(f"no strategy {strategy!r}")
    exact: set[Pattern] = set()
    for p in order:
        if above[p]:
            held[p] = s.all
            for q in above[p]:
                held[p] &= held[q]
        else:
            held[p] = s.among(p, s.all)
            exact.add(p)
        note()
    for p in reversed(order):
        if p not in exact:
            known = 0
            for k in kids[p]:
                known |= held[k]
            held[p] = known | s.among(p, held[p] & ~known)
        counts[p] = size(held[p])
        note()
    return counts, s.effort
