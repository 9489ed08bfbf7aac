"""The graphs of one partition as flat arrays, read from Arrow columns."""

from __future__ import annotations

import numpy as np
import pyarrow as pa

_SPREAD = (np.uint64(0x9E3779B97F4A7C15), np.uint64(0xBF58476D1CE4E5B9))


def mark(x: np.ndarray) -> np.ndarray:
    """64 mixed bits for each number."""
    x = x.astype(np.uint64) * _SPREAD[0] + _SPREAD[1]
    x ^= x >> np.uint64(29)
    x *= _SPREAD[1]
    return x ^ (x >> np.uint64(32))


class LocalGraphs:
    """Vertices of all graphs numbered through; edges in both directions by start vertex. weight: how many graphs each one stands for."""

    def __init__(self, sizes: np.ndarray, labels: np.ndarray, edge_sizes: np.ndarray, u: np.ndarray, v: np.ndarray, l: np.ndarray, directed: bool = False):
        self.n, self.labels, self.directed = len(sizes), labels.astype(np.int64), directed
        first = np.cumsum(sizes) - sizes
        self.first, self.sizes, self.edge_sizes = first, sizes, edge_sizes
        self.graph = np.repeat(np.arange(self.n), sizes)
        shift = np.repeat(first, edge_sizes)
        self.u, self.v, self.l = u.astype(np.int64) + shift, v.astype(np.int64) + shift, l.astype(np.int64)
        start = np.concatenate([self.u, self.v])
        order = np.argsort(start, kind="stable")
        self.to = np.concatenate([self.v, self.u])[order]
        self.tie = np.concatenate([self.l, self.l])[order]
        #: 0: along the edge (or undirected), 1: against it
        self.way = np.concatenate([np.zeros(len(u), np.int64), np.full(len(u), int(directed), np.int64)])[order]
        self.edge = np.concatenate([np.arange(len(u)), np.arange(len(u))])[order]
        self.begin = np.searchsorted(start[order], np.arange(len(labels) + 1))
        self.weight = np.ones(self.n, np.int64)

    @classmethod
    def of_arrow(cls, table: pa.Table, directed: bool = False) -> LocalGraphs:
        flat = lambda name: table[name].combine_chunks() if table[name].num_chunks != 1 else table[name].chunk(0)
        vl, el = flat("v_labels"), flat("edges")
        sizes = np.asarray(vl.value_lengths().fill_null(0), np.int64)
        edge_sizes = np.asarray(el.value_lengths().fill_null(0), np.int64)
        ends = el.flatten()
        part = lambda k: np.asarray(ends.field(k), np.int64)
        return cls(sizes, np.asarray(vl.flatten(), np.int64), edge_sizes, part("u"), part("v"), part("l"), directed)

    @classmethod
    def of_lists(cls, graphs, directed: bool = False) -> LocalGraphs:
        sizes = np.array([len(ls) for ls, _ in graphs], np.int64)
        edge_sizes = np.array([len(es) for _, es in graphs], np.int64)
        ends = np.array([e for _, es in graphs for e in es], np.int64).reshape(-1, 3)
        return cls(sizes, np.array([x for ls, _ in graphs for x in ls], np.int64), edge_sizes, ends[:, 0], ends[:, 1], ends[:, 2], directed)

    def around(self, seen: np.ndarray) -> np.ndarray:
        """Per vertex the sum of marks of its edges, each mixed from way, label and what is `seen` at the other end."""
        sums = np.concatenate([np.zeros(1, np.uint64), np.cumsum(mark(mark(~(self.tie * 2 + self.way)) ^ seen[self.to]))])
        return sums[self.begin[1:]] - sums[self.begin[:-1]]

    def merged(self, rounds: int = 3) -> LocalGraphs:
        """The same graphs, those that are equal after sorting their vertices taken together as one with the sum of their weights.

        Vertices are sorted by label and by what lies around them, so isomorphic graphs mostly meet; those that do not stay apart,
        which costs time but changes no count. Whole graphs are compared, not their hashes.
        """
        color = mark(self.labels)
        for _ in range(rounds):
            color = mark(color ^ mark(self.around(color)))
        order = np.lexsort((color, self.labels, self.graph))
        place = np.empty(len(order), np.int64)
        place[order] = np.arange(len(order)) - np.repeat(self.first, self.sizes)
        labels, u, v = self.labels[order], place[self.u], place[self.v]
        if not self.directed:
            u, v = np.minimum(u, v), np.maximum(u, v)
        sort = np.lexsort((v, u, self.graph[self.u]))
        ends = np.ascontiguousarray(np.stack([u, v, self.l], 1)[sort])
        kept: dict[tuple[bytes, bytes], int] = {}
        last = np.cumsum(self.edge_sizes)
        alike = np.empty(self.n, np.int64)
        cuts = zip(self.first.tolist(), (self.first + self.sizes).tolist(), (last - self.edge_sizes).tolist(), last.tolist(), strict=True)
        for i, (a, b, c, d) in enumerate(cuts):
            alike[i] = kept.setdefault((labels[a:b].tobytes(), ends[c:d].tobytes()), i)
        stay = np.flatnonzero(alike == np.arange(self.n))
        at_v, at_e = np.isin(self.graph, stay), np.isin(np.repeat(np.arange(self.n), self.edge_sizes), stay)
        ends = ends[at_e]
        out = LocalGraphs(self.sizes[stay], labels[at_v], self.edge_sizes[stay], ends[:, 0], ends[:, 1], ends[:, 2], self.directed)
        out.weight = np.bincount(alike, self.weight, self.n).astype(np.int64)[stay]
        return out

    def linked(self) -> LocalGraphs:
        """The same graphs without the vertices that have no edge."""
        stay = self.begin[1:] > self.begin[:-1]
        place = np.cumsum(stay) - 1
        sizes = np.bincount(self.graph[stay], minlength=self.n)
        shift = np.repeat(np.cumsum(sizes) - sizes, self.edge_sizes)
        out = LocalGraphs(sizes, self.labels[stay], self.edge_sizes, place[self.u] - shift, place[self.v] - shift, self.l, self.directed)
        out.weight = self.weight
        return out

    def to_arrow(self) -> pa.RecordBatch:
        """Columns v_labels, edges (vertices numbered from 0 in each graph) and weight."""
        shift = np.repeat(self.first, self.edge_sizes)
        ends = pa.StructArray.from_arrays([pa.array(x.astype(np.int32)) for x in (self.u - shift, self.v - shift, self.l)], ["u", "v", "l"])
        cuts = lambda sizes: pa.array(np.concatenate([[0], np.cumsum(sizes)]).astype(np.int32))
        lists = [pa.ListArray.from_arrays(cuts(self.sizes), pa.array(self.labels.astype(np.int32))), pa.ListArray.from_arrays(cuts(self.edge_sizes), ends)]
        return pa.RecordBatch.from_arrays([*lists, pa.array(self.weight)], ["v_labels", "edges", "weight"])

    def twins(self) -> np.ndarray:
        """Per vertex the number of its class of twins, or -1: vertices of one graph with equal labels and equal edges to the same
        vertices, which any match may swap. No two classes given are joined by an edge."""
        alike = mark(self.around(mark(np.arange(len(self.labels)))) ^ mark(self.labels) ^ mark(mark(self.graph)))
        _, group, count = np.unique(alike, return_inverse=True, return_counts=True)
        group = np.where((count[group] > 1) & (self.begin[1:] > self.begin[:-1]), group.ravel(), -1)
        both = (group[self.u] >= 0) & (group[self.v] >= 0)
        group[np.isin(group, np.maximum(group[self.u], group[self.v])[both])] = -1
        return group

    def graphs(self):
        """(labels, edges) of each graph with vertices numbered from 0."""
        ends = np.cumsum(self.edge_sizes)
        for i in range(self.n):
            a, b = self.first[i], ends[i] - self.edge_sizes[i]
            labels = tuple(self.labels[a : a + self.sizes[i]].tolist())
            e = slice(b, ends[i])
            yield labels, tuple(zip((self.u[e] - a).tolist(), (self.v[e] - a).tolist(), self.l[e].tolist(), strict=True))
