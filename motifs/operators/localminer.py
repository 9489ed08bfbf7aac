"""Local miners: all patterns of a partition that are frequent there, and counts of those that just miss it."""

from __future__ import annotations

from collections import defaultdict
from collections.abc import Iterator
from dataclasses import dataclass, field
from functools import partial
from typing import Protocol

import numpy as np

from ..functions.canon import Pattern, normal_form, normal_order
from .localgraphs import LocalGraphs, mark


@dataclass
class Found:
    """A pattern with its count, and how many lattice nodes of each kind were met so far."""

    pattern: Pattern
    count: int
    frequent: bool


@dataclass
class Nodes:
    """Lattice nodes met: frequent ones, infrequent ones that had to be named, and matches."""

    frequent: int = 0
    losers: int = 0
    matches: int = 0
    peak: int = field(default=0)


class LocalMiner(Protocol):
    def mine(self, graphs: LocalGraphs, local_min: int, floor: int, max_edges: int | None, nodes: Nodes) -> Iterator[Found]: ...


class EmbeddingMiner:
    """Grows patterns edge by edge from the stored matches of their parents, depth first.

    Equal graphs are mined once. A pattern keeps one match per set of graph edges (told apart by the sum of their 64-bit
    marks), and one for all sets that differ by swapped twins only, as a matrix of graph vertices. One array pass over the neighbours of all matched vertices gives every
    one-edge extension with its graphs; extensions with one normal form are one child. A child reached again
    from another parent is skipped, as each parent sees all of its graphs. Infrequent children are counted,
    never grown. Guards fail loudly; nothing is cut off in silence.
    """

    def __init__(self, max_patterns: int | None = None, max_matches: int | None = 50_000_000):
        self.max_patterns, self.max_matches = max_patterns, max_matches

    def mine(self, graphs: LocalGraphs, local_min: int, floor: int, max_edges: int | None, nodes: Nodes) -> Iterator[Found]:
        seen: set[Pattern] = set()
        todo = []
        graphs = graphs.merged()
        twins = graphs.twins()
        for kids in (self._seeds(graphs, twins), ):
            for pattern, matched, marks, count in self._children(graphs, kids, seen, local_min, floor):
                yield from self._emit(pattern, count, local_min, floor, nodes)
                if matched is not None and (max_edges is None or max_edges > 1):
                    todo.append((pattern, matched, marks))
        while todo:
            pattern, matched, marks = todo.pop()
            nodes.matches += len(matched)
            nodes.peak = max(nodes.peak, sum(len(m) for _, m, _ in todo) + len(matched))
            kids = self._extend(graphs, twins, pattern, matched, marks)
            for child, rows, sums, count in self._children(graphs, kids, seen, local_min, floor):
                yield from self._emit(child, count, local_min, floor, nodes)
                if rows is not None and (max_edges is None or len(child[1]) < max_edges):
                    if self.max_matches is not None and len(rows) > self.max_matches:
                        raise MemoryError(f"a pattern of {len(child[1])} edges has {len(rows)} matches in one partition")
                    todo.append((child, rows, sums))

    def _emit(self, pattern: Pattern, count: int, local_min: int, floor: int, nodes: Nodes) -> Iterator[Found]:
        won = count >= local_min
        nodes.frequent, nodes.losers = nodes.frequent + won, nodes.losers + (not won)
        if self.max_patterns is not None and nodes.frequent > self.max_patterns:
            raise OverflowError(f"more than {self.max_patterns} locally frequent patterns")
        if won or count >= floor:
            yield Found(pattern, count, won)

    @staticmethod
    def _seeds(g: LocalGraphs, twins: np.ndarray):
        if not len(g.u):
            return
        flip = (g.labels[g.u] > g.labels[g.v]) & (not g.directed)
        a, b = np.where(flip, g.v, g.u), np.where(flip, g.u, g.v)
        keys = np.stack([g.labels[a], g.l, g.labels[b]], 1)
        kinds, which = np.unique(keys, axis=0, return_inverse=True)
        order = np.argsort(which.ravel(), kind="stable")
        cuts = np.searchsorted(which.ravel()[order], np.arange(len(kinds) + 1))
        for k, (la, l, lb) in enumerate(kinds.tolist()):
            rows = order[cuts[k] : cuts[k + 1]]
            ends = np.stack([a[rows], b[rows]], 1)
            yield ((la, lb), ((0, 1, l),)), g.graph[a[rows]], partial(_matches, g, twins, (), (0, 1), ends, np.zeros(len(rows), np.uint64), rows)

    @staticmethod
    def _extend(g: LocalGraphs, twins: np.ndarray, pattern: Pattern, matched: np.ndarray, marks: np.ndarray):
        labels, edges = pattern
        size, owner = len(labels), g.graph[matched[:, 0]]
        used = {(u, v) for u, v, _ in edges} | (set() if g.directed else {(v, u) for u, v, _ in edges})
        for p in range(size):
            at = matched[:, p]
            degree = g.begin[at + 1] - g.begin[at]
            row = np.repeat(np.arange(len(at)), degree)
            step = np.arange(len(row)) - np.repeat(np.cumsum(degree) - degree, degree) + np.repeat(g.begin[at], degree)
            w, tie, way, edge = g.to[step], g.tie[step], g.way[step], g.edge[step]
            same = matched[row] == w[:, None]
            closing = same.any(1)
            fresh = np.flatnonzero(~closing)
            if len(fresh):
                desc = np.stack([way[fresh], tie[fresh], g.labels[w[fresh]]], 1)
                for (side, l, lab), rows in _groups(desc):
                    rows = fresh[rows]
                    new = (*edges, (p, size, l) if not side else (size, p, l))
                    at = row[rows]
                    yield ((*labels, lab), new), owner[at], partial(_matches, g, twins, edges, new[-1][:2], matched, marks, edge[rows], at, w[rows])
            if closing.any():
                q = same.argmax(1)
                old = np.flatnonzero(closing & ((q > p) | g.directed))
                desc = np.stack([way[old], tie[old], q[old]], 1)
                for (side, l, other), rows in _groups(desc):
                    ends = (p, other) if not side else (other, p)
                    if ends in used or (g.directed and side):
                        continue
                    rows = old[rows]
                    at = row[rows]
                    yield (labels, (*edges, (*ends, l))), owner[at], partial(_matches, g, twins, edges, ends, matched, marks, edge[rows], at)

    @staticmethod
    def _children(g: LocalGraphs, kids, seen: set[Pattern], local_min: int, floor: int):
        """Per normal form not seen before: (pattern, matches or None if infrequent, marks, number of graphs).

        Ways of growing whose children have other labels, degrees or edges cannot give one child. Where all ways that might
        give one are in fewer graphs together than is ever reported, no child of theirs is named.
        """
        alike: dict[tuple, list] = defaultdict(list)
        for (labels, edges), owner, build in kids:
            alike[_outline(labels, edges, g.directed)].append((labels, edges, owner, build))
        parts: dict[Pattern, list] = {}
        for ways in alike.values():
            if graphs_hit(g, [owner for _, _, owner, _ in ways]) < min(local_min, floor):
                continue
            for labels, edges, owner, build in ways:
                form, order = normal_order(labels, edges, g.directed)
                if form not in seen:
                    parts.setdefault(form, []).append((owner, build, order))
        for form, found in parts.items():
            seen.add(form)
            count = graphs_hit(g, [owner for owner, _, _ in found])
            if count < local_min:
                yield form, None, None, count
                continue
            yield form, *joined([(build, order) for _, build, order in found]), count


def joined(found: list[tuple]) -> tuple[np.ndarray, np.ndarray]:
    """Matches and marks of one child from all ways (build, vertex order) that give it, each edge set once."""
    built = [(build(), order) for build, order in found]
    marks = np.concatenate([m for (_, m), _ in built])
    _, first = np.unique(marks, return_index=True)
    rows = np.concatenate([whole[:, list(order)] for (whole, _), order in built])
    return rows[first], marks[first]


def _outline(labels, edges, directed: bool) -> tuple:
    """What isomorphic patterns that grew out of one by an edge have in common: the new edge, and how many edges the vertices of each label have."""
    degree = [0] * len(labels)
    for u, v, _ in edges:
        degree[u] += 1
        degree[v] += 1
    u, v, l = edges[-1]
    ends = (labels[u], labels[v])
    return tuple(sorted(zip(labels, degree, strict=True))), l, ends if directed else (min(ends), max(ends))


def graphs_hit(g: LocalGraphs, owners: list[np.ndarray]) -> int:
    """How many graphs the rows of `owners` lie in."""
    hit = np.zeros(g.n, bool)
    for owner in owners:
        hit[owner] = True
    return int(g.weight[hit].sum())


def _matches(g: LocalGraphs, twins: np.ndarray, edges, new, matched: np.ndarray, marks: np.ndarray, edge: np.ndarray, at: np.ndarray | None = None, fresh: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Matches and marks of a child: rows `at` of its parent's, with the new vertex (`fresh`) if it has one."""
    whole, marks = (matched, marks) if at is None else (matched[at], marks[at])
    if fresh is not None:
        whole = np.column_stack([whole, fresh])
    return whole, _grown(g, twins, edges, new, whole, marks, edge)


def _grown(g: LocalGraphs, twins: np.ndarray, edges, new, whole: np.ndarray, marks: np.ndarray, edge: np.ndarray) -> np.ndarray:
    """Marks of matches (rows of `whole`) of `edges` after edge `new`: plain edges add up; of a twin only its class and its other ends count."""
    twin = [twins[whole[:, p]] for p in new]
    out = np.where((twin[0] < 0) & (twin[1] < 0), marks + mark(edge), marks)
    for p, kind in zip(new, twin, strict=True):
        rows = np.flatnonzero(kind >= 0)
        if not len(rows):
            continue
        side = lambda e: mark(whole[rows, e[1] if e[0] == p else e[0]] * 2 + (g.directed and e[0] == p))  # noqa: B023, E731
        before = [side(e) for e in edges if p in e[:2]]
        old = np.sum(before, 0, np.uint64) if before else None
        kind, now = mark(~kind[rows]), side(new)  # inverted, so that no class and no vertex have one mark
        out[rows] += mark(kind ^ (now if old is None else old + now))
        if old is not None:
            out[rows] -= mark(kind ^ old)
    return out


def _groups(desc: np.ndarray):
    """(values, rows) per distinct row of a small integer matrix."""
    if not len(desc):
        return
    span = desc.max(0) + 1
    key = (desc[:, 0] * span[1] + desc[:, 1]) * span[2] + desc[:, 2]
    order = np.argsort(key, kind="stable")
    cuts = np.flatnonzero(np.append(True, key[order][1:] != key[order][:-1]))
    for a, b in zip(cuts, np.append(cuts[1:], len(order)), strict=True):
        yield tuple(desc[order[a]].tolist()), order[a:b]


class TreeFirstMiner(EmbeddingMiner):
    """The same search in the order paths, other trees, cycles: nodes that close a cycle wait until all trees are done."""

    def mine(self, graphs: LocalGraphs, local_min: int, floor: int, max_edges: int | None, nodes: Nodes) -> Iterator[Found]:
        later: list[Found] = []
        for f in super().mine(graphs, local_min, floor, max_edges, nodes):
            if len(f.pattern[1]) < len(f.pattern[0]):
                yield f
            else:
                later.append(f)
        yield from later


class BruteMiner:
    """Counts every connected sub-pattern of every graph (up to max_edges where given); for tests and the exhaustive filter."""

    def mine(self, graphs: LocalGraphs, local_min: int, floor: int, max_edges: int | None, nodes: Nodes) -> Iterator[Found]:
        counts: dict[Pattern, int] = {}
        graphs = graphs.merged()
        for (labels, edges), weight in zip(graphs.graphs(), graphs.weight.tolist(), strict=True):
            for p in sub_patterns(labels, edges, max_edges, graphs.directed):
                counts[p] = counts.get(p, 0) + weight
        for p, n in counts.items():
            won = n >= local_min
            nodes.frequent, nodes.losers = nodes.frequent + won, nodes.losers + (not won)
            if won or n >= floor:
                yield Found(p, n, won)


def sub_patterns(labels, edges, max_edges: int | None = None, directed: bool = False) -> set[Pattern]:
    """Normal forms of all connected sub-patterns with at most max_edges edges: connected edge sets, grown edge by edge, each met once."""
    at_vertex: dict[int, list[int]] = defaultdict(list)
    for i, (u, v, _) in enumerate(edges):
        at_vertex[u].append(i)
        at_vertex[v].append(i)
    out, level, size, most = set(), {frozenset((i,)) for i in range(len(edges))}, 1, max_edges or len(edges)
    while level:
        grown = set()
        for chosen in level:
            part = [edges[i] for i in sorted(chosen)]
            vs = sorted({x for u, v, _ in part for x in (u, v)})
            at = {v: i for i, v in enumerate(vs)}
            out.add(normal_form(tuple(labels[v] for v in vs), tuple((at[u], at[v], l) for u, v, l in part), directed))
            if size < most:
                grown |= {chosen | {i} for v in vs for i in at_vertex[v] if i not in chosen}
        level, size = grown, size + 1
    return out
