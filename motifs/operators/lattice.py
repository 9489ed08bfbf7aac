"""Containment order over candidate patterns: maximal proper sub-patterns, gaps bridged."""

from __future__ import annotations

from ..functions.canon import Pattern, one_edge_less


def links(patterns: list[Pattern], maximal: bool = True, directed: bool = False) -> dict[Pattern, set[Pattern]]:
    """Per pattern its sub-patterns in the list: all of them, or only those below no other one.

    Sub-patterns come from deleting one edge after another; the search goes on below patterns that are not in
    the list, so a gap does not hide what lies beneath it. It stays below the smallest size in the list.
    """
    have = set(patterns)
    least = min((len(p[1]) for p in patterns), default=1)
    below: dict[Pattern, frozenset[Pattern]] = {}

    def under(p: Pattern) -> frozenset[Pattern]:
        if p not in below:
            found: set[Pattern] = set()
            for q in one_edge_less(p, directed) if len(p[1]) > least else ():
                found |= under(q) | ({q} if q in have else set())
            below[p] = frozenset(found)
        return below[p]

    out = {}
    for p in sorted(patterns, key=lambda p: len(p[1])):
        every = set(under(p))
        out[p] = every - set().union(*(under(q) for q in every)) if maximal and every else every
    return out
