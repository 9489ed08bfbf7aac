"""Counts of given patterns by containment tests."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import pack
from ..functions.canon import Pattern, components, contains, may_contain, normal_form, view
from .localgraphs import LocalGraphs

#: Most patterns that are sent to every task; more are counted in as many passes as it takes.
AT_ONCE = 20_000


def frequency(graphs: DataFrame, patterns: DataFrame, directed: bool = False) -> DataFrame:
    """(code, frequency): graphs that contain each pattern of `patterns` (code); patterns in none are left out.

    Every pattern is tested against every graph, which is what the ordered recounts avoid; a graph is read once
    per pass and a task sends one row per pattern. At most AT_ONCE patterns, counted first, are held at a time.
    """
    codes = patterns.select("code").distinct()
    passes = -(-codes.count() // AT_ONCE)
    dealt = codes.withColumn("pass", F.pmod(F.xxhash64("code"), F.lit(max(passes, 1))))
    out = None
    for i in range(max(passes, 1)):
        held = [bytes(r["code"]) for r in dealt.where(F.col("pass") == i).select("code").toLocalIterator()]
        one = _counted(graphs, held, directed)
        out = one if out is None else out.unionAll(one)
    return out


def _counted(graphs: DataFrame, codes: list[bytes], directed: bool) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        asked = [(pack.decode(c, directed), c) for c in codes]
        views, counts = [view(*p, directed) for p, _ in asked], [0] * len(codes)
        for b in batches:
            for labels, edges in LocalGraphs.of_arrow(pa.Table.from_batches([b]), directed).graphs():
                g = view(labels, edges, directed)
                for i, (p, _) in enumerate(asked):
                    counts[i] += may_contain(views[i], g) and contains(p, g, directed)
        seen = [i for i, n in enumerate(counts) if n]
        yield pa.RecordBatch.from_arrays([pa.array([codes[i] for i in seen], pa.binary()), pa.array([int(counts[i]) for i in seen], pa.int64())], ["code", "n"])

    return graphs.select("v_labels", "edges").mapInArrow(run, "code binary, n long").groupBy("code").agg(F.sum("n").alias("frequency"))


def frequency_all_of(graphs: DataFrame, patterns: list[Pattern], directed: bool = False) -> DataFrame:
    """(code, frequency) of patterns that need not be connected: their key is that of their parts, in order, behind the number of parts.

    The parts have to map as a whole, to distinct vertices, so the parts' own supports only bound the count: a graph
    is tested against the whole pattern where it holds every part.
    """
    split = [sorted(normal_form(*c, directed) for c in components(p)) for p in patterns]
    keys = [bytes([len(cs)]) + b"".join(pack.encode(c, directed) for c in cs) for cs in split]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts = [0] * len(patterns)
        for b in batches:
            for labels, edges in LocalGraphs.of_arrow(pa.Table.from_batches([b]), directed).graphs():
                g = view(labels, edges, directed)
                holds = {c: contains(c, g, directed) for c in {c for cs in split for c in cs}}
                for i, cs in enumerate(split):
                    counts[i] += all(holds[c] for c in cs) and (len(cs) == 1 or contains(patterns[i], g, directed))
        seen = [i for i, n in enumerate(counts) if n]
        yield pa.RecordBatch.from_arrays([pa.array([keys[i] for i in seen], pa.binary()), pa.array([int(counts[i]) for i in seen], pa.int64())], ["code", "n"])

    return graphs.select("v_labels", "edges").mapInArrow(run, "code binary, n long").groupBy("code").agg(F.sum("n").alias("frequency"))


def support(count: Column, n: int) -> Column:
    return (count.cast("decimal(38,18)") / F.lit(max(n, 1))).cast("decimal(38,18)")
