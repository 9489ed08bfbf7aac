"""Ground truths: everything in one partition, and enumeration of all sub-patterns."""

from __future__ import annotations

from ..plans.miner import MiningRun, mine
from ..sources.collections import Collection


def single_node(data: Collection, theta: str, max_edges: int | None = None) -> MiningRun:
    """One partition, so local and global frequency are one; the whole collection has to fit one task."""
    return mine(data, theta, m=1, rho="1", report="winners", max_edges=max_edges)


def brute(data: Collection, theta: str, max_edges: int, m: int = 10) -> MiningRun:
    """Counts of all connected sub-patterns up to max_edges, summed."""
    return mine(data, theta, m=m, report="everything", max_edges=max_edges)
