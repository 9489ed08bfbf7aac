"""Patterns: normal forms, containment, sub- and super-patterns.

A pattern is (labels, edges): a tuple of vertex labels and a tuple of (u, v, l) with u < v, or with u -> v in
the directed variant. A match maps pattern vertices to distinct graph vertices with equal labels so that every
pattern edge lands on a graph edge of its label; further graph edges among the images do not matter.
"""

from __future__ import annotations

from collections import Counter, defaultdict
from collections.abc import Iterator

Pattern = tuple[tuple[int, ...], tuple[tuple[int, int, int], ...]]


def _sides(edges, directed: bool) -> dict[int, dict[int, tuple]]:
    """Per vertex its neighbours with what joins them: (label + 1,), or (out + 1, in + 1) when directed."""
    near: dict[int, dict[int, tuple]] = defaultdict(dict)
    for u, v, l in edges:
        if directed:
            out, back = near[u].get(v, (0, 0)), near[v].get(u, (0, 0))
            near[u][v], near[v][u] = (l + 1, out[1]), (back[0], l + 1)
        else:
            near[u][v] = near[v][u] = (l + 1,)
    return near


def ordering(labels, edges, directed: bool = False) -> list[int]:
    """Vertex order whose adjacency rows are largest among all orders in which each vertex touches an earlier one.

    Rows are compared one after the other, so it is enough to carry all partial orders that share the largest
    rows so far. Partial orders over one vertex set that look alike from every vertex left are carried once.
    """
    near, n = _sides(edges, directed), len(labels)
    none = (0, 0) if directed else (0,)
    top = max(labels)
    front = [(v,) for v in range(n) if labels[v] == top]
    for _ in range(n - 1):
        best, grown = None, []
        for order in front:
            placed = set(order)
            for w in {w for u in order for w in near[u]} - placed:
                row = (labels[w], *(near[w].get(u, none) for u in order))
                if best is None or row > best:
                    best, grown = row, []
                if row == best:
                    grown.append((*order, w))
        if not grown:
            raise ValueError("a pattern has to be connected")
        unique = {}
        for order in grown:
            placed = frozenset(order)
            view = tuple((w, tuple(near[w].get(u, none) for u in order)) for w in range(n) if w not in placed)
            unique.setdefault((placed, view), order)
        front = list(unique.values())
    return list(front[0])


def relabel(labels, edges, order: list[int], directed: bool = False) -> Pattern:
    """The pattern with vertices renumbered by their place in `order` and edges sorted."""
    at = {v: i for i, v in enumerate(order)}
    turned = [(at[u], at[v], l) for u, v, l in edges]
    if not directed:
        turned = [(min(u, v), max(u, v), l) for u, v, l in turned]
    return tuple(labels[v] for v in order), tuple(sorted(turned))


#: Normal forms met by this process; emptied when full. (A plain dict, as functions wrapped by lru_cache go to workers by name only.)
_KNOWN: dict[tuple, tuple[Pattern, tuple[int, ...]]] = {}


def _normal(labels: tuple, edges: tuple, directed: bool) -> tuple[Pattern, tuple[int, ...]]:
    key = (labels, edges, directed)
    if key not in _KNOWN:
        if len(_KNOWN) >= 200_000:
            _KNOWN.clear()
        order = ordering(labels, edges, directed)
        _KNOWN[key] = relabel(labels, edges, order, directed), tuple(order)
    return _KNOWN[key]


def normal_form(labels, edges, directed: bool = False) -> Pattern:
    """One representative for all isomorphic copies of a connected pattern."""
    return _normal(tuple(labels), tuple(edges), directed)[0]


def normal_order(labels, edges, directed: bool = False) -> tuple[Pattern, tuple[int, ...]]:
    """The normal form and the vertex order that leads to it."""
    return _normal(tuple(labels), tuple(edges), directed)


def edge_sequence_form(labels, edges) -> Pattern:
    """A normal form of another family: the smallest listing of edges such that each touches an earlier one.

    An entry is (place of one end, place of the other, label of the first, edge label, label of the second),
    with places given in order of first appearance.
    """
    best: list = []
    undirected = [(u, v, l) for u, v, l in edges] + [(v, u, l) for u, v, l in edges]

    def entry(at: dict, e) -> tuple:
        u, v, l = e
        i, j = at.get(u, len(at)), None
        j = at.get(v, max(len(at), i + 1))
        return (i, j, labels[u], l, labels[v])

    front = [((), {}, frozenset())]
    for _ in edges:
        low, grown = None, []
        for listed, at, used in front:
            for e in undirected:
                key = (min(e[:2]), max(e[:2]))
                if key in used or (at and e[0] not in at):
                    continue
                row = entry(at, e)
                if low is None or row < low:
                    low, grown = row, []
                if row == low:
                    new = dict(at)
                    for v in e[:2]:
                        new.setdefault(v, len(new))
                    grown.append(((*listed, row), new, used | {key}))
        front = list({(tuple(sorted(at.items())), used): (listed, at, used) for listed, at, used in grown}.values())
        best.append(low)
    at = front[0][1]
    order = sorted(at, key=at.get)
    return relabel(labels, edges, order)


def view(labels, edges, directed: bool = False):
    """What containment tests need of a graph: labels, neighbours with edge labels, label pairs."""
    near: dict[int, dict[int, set]] = defaultdict(lambda: defaultdict(set))
    pairs: Counter = Counter()
    for u, v, l in edges:
        near[u][v].add((l, 0))
        if directed:
            near[v][u].add((l, 1))
            pairs[labels[u], l, labels[v]] += 1
        else:
            near[v][u].add((l, 0))
            pairs[min(labels[u], labels[v]), l, max(labels[u], labels[v])] += 1
    return tuple(labels), near, pairs


def may_contain(pattern_view, graph_view) -> bool:
    """Pre-test: every labelled edge of the pattern occurs often enough."""
    have = graph_view[2]
    return all(have.get(k, 0) >= n for k, n in pattern_view[2].items())


def matches(pattern: Pattern, graph_view, directed: bool = False) -> Iterator[tuple[int, ...]]:
    """All maps of a pattern (each vertex after the first touching an earlier one) into a graph."""
    labels, edges = pattern
    glabels, near, _ = graph_view
    order = ordering(labels, edges, directed)
    at = {v: i for i, v in enumerate(order)}
    needs: list[list[tuple[int, tuple]]] = [[] for _ in order]
    for u, v, l in edges:
        early, late = (u, v) if at[u] < at[v] else (v, u)
        needs[at[late]].append((at[early], (l, 0) if not directed or early == u else (l, 1)))
    image = [0] * len(order)

    def extend(i: int) -> Iterator[tuple[int, ...]]:
        if i == len(order):
            yield tuple(image[at[v]] for v in range(len(order)))
            return
        want = labels[order[i]]
        if i == 0:
            choices = [g for g in range(len(glabels)) if glabels[g] == want]
        else:
            j, kind = needs[i][0]
            choices = [g for g, kinds in near[image[j]].items() if kind in kinds and glabels[g] == want] if image[j] in near else []
        for g in choices:
            if g in image[:i]:
                continue
            if all(kind in near[image[j]].get(g, ()) for j, kind in needs[i]):
                image[i] = g
                yield from extend(i + 1)

    yield from extend(0)


def contains(pattern: Pattern, graph_view, directed: bool = False) -> bool:
    """Whether a graph contains a pattern. A disconnected pattern has to map as a whole, injectively."""
    parts = components(pattern)
    if len(parts) > 1:
        return _contains_parts(parts, graph_view, directed)
    return next(matches(pattern, graph_view, directed), None) is not None


def _contains_parts(parts: list[Pattern], graph_view, directed: bool, taken: frozenset = frozenset()) -> bool:
    if not parts:
        return True
    return any(
        not taken & set(m) and _contains_parts(parts[1:], graph_view, directed, taken | set(m))
        for m in matches(parts[0], graph_view, directed)
    )


def components(pattern: Pattern) -> list[Pattern]:
    """Connected parts of a pattern, vertices renumbered."""
    labels, edges = pattern
    root = list(range(len(labels)))

    def find(x: int) -> int:
        while root[x] != x:
            x = root[x]
        return x

    for u, v, _ in edges:
        root[find(u)] = find(v)
    groups: dict[int, list[int]] = defaultdict(list)
    for v in range(len(labels)):
        groups[find(v)].append(v)
    out = []
    for vs in groups.values():
        at = {v: i for i, v in enumerate(vs)}
        out.append((tuple(labels[v] for v in vs), tuple((at[u], at[v], l) for u, v, l in edges if u in at)))
    return out


def one_edge_less(pattern: Pattern, directed: bool = False) -> set[Pattern]:
    """Normal forms of the connected, non-empty patterns that lack one edge (and an end that it leaves alone)."""
    labels, edges = pattern
    out = set()
    for k in range(len(edges)):
        rest = edges[:k] + edges[k + 1 :]
        used = sorted({x for u, v, _ in rest for x in (u, v)})
        if not rest or len(used) < len(labels) - 1:
            continue
        at = {v: i for i, v in enumerate(used)}
        small = (tuple(labels[v] for v in used), tuple((at[u], at[v], l) for u, v, l in rest))
        if len(components(small)) == 1:
            out.add(normal_form(*small, directed))
    return out


def text(pattern: Pattern, vertex_names, edge_names, directed: bool = False) -> str:
    """Readable form: paths read from the end that gives the smaller text, stars as centre and sorted arms, triangles from the best corner, others as edges in normal order."""
    if directed:
        return _pointed_text(pattern, vertex_names, edge_names)
    labels, edges = pattern
    name, tie = [vertex_names[x] for x in labels], {}
    near: dict[int, list[int]] = defaultdict(list)
    for u, v, l in edges:
        near[u].append(v)
        near[v].append(u)
        tie[u, v] = tie[v, u] = edge_names[l]
    degrees = sorted(len(near[v]) for v in range(len(labels)))
    walk = lambda vs: name[vs[0]] + "".join(f"-{tie[a, b]}-{name[b]}" for a, b in zip(vs, vs[1:], strict=False))
    if len(edges) == 1:
        return min(walk([0, 1]), walk([1, 0]))
    if len(labels) == len(edges) + 1 and degrees[-1] == len(edges):
        centre = next(v for v in range(len(labels)) if len(near[v]) == len(edges))
        return f"{name[centre]}({','.join(sorted(f'-{tie[centre, v]}-{name[v]}' for v in near[centre]))})"
    if len(labels) == len(edges) + 1 and degrees[-1] <= 2:
        at, seen = next(v for v in range(len(labels)) if len(near[v]) == 1), []
        while at is not None:
            seen.append(at)
            at = next((w for w in near[at] if w not in seen), None)
        return min(walk(seen), walk(seen[::-1]))
    if len(labels) == 3 and len(edges) == 3:
        return "o" + min(walk([a, b, c, a]) for a in range(3) for b in range(3) for c in range(3) if len({a, b, c}) == 3)
    return ";".join(f"{u}:{name[u]}-{edge_names[l]}-{v}:{name[v]}" for u, v, l in edges)


def _pointed_text(pattern: Pattern, vertex_names, edge_names) -> str:
    """Directed chains from their first vertex, all else as edges in normal order; `>` shows the way."""
    labels, edges = pattern
    after, into = {u: (v, l) for u, v, l in edges}, {v for _, v, _ in edges}
    starts = [v for v in range(len(labels)) if v not in into]
    if len(after) == len(into) == len(edges) == len(labels) - 1 and len(starts) == 1:
        at, out = starts[0], vertex_names[labels[starts[0]]]
        while at in after:
            at, l = after[at]
            out += f"-{edge_names[l]}>{vertex_names[labels[at]]}"
        return out
    return ";".join(f"{u}:{vertex_names[labels[u]]}-{edge_names[l]}>{v}:{vertex_names[labels[v]]}" for u, v, l in edges)
