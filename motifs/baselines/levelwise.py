"""Levelwise miner: one job per pattern size, matches as a table that meets the graphs by partition."""

from __future__ import annotations

import time
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import pack
from ..functions.canon import Pattern, normal_order
from ..functions.stats import min_count
from ..operators import partition
from ..operators.filter_round import drop_rare_edges
from ..operators.localgraphs import LocalGraphs
from ..operators.localminer import EmbeddingMiner, graphs_hit, joined
from ..operators.recount_round import describe
from ..sources.collections import Collection
from ..sources.workspace import Workspace

#: Least number of partitions, and edges that one holds at most.
PARTS, ROOM = 12, 200_000
#: Rows of a level: a pattern's count in one partition, or (rows not null) its matches there.
_LEVEL = pa.schema([("pid", pa.int32()), ("code", pa.binary()), ("n", pa.int64()), ("rows", pa.binary()), ("marks", pa.binary())])
LEVEL = "pid int, code binary, n long, rows binary, marks binary"


def merge_equal(graphs: DataFrame) -> DataFrame:
    """(graph_id, v_labels, edges, weight): graphs that are equal after sorting their vertices taken together, with new ids; vertices without an edge go."""
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            if b.num_rows:
                yield LocalGraphs.of_arrow(pa.Table.from_batches([b])).linked().merged().to_arrow()

    rows = graphs.select("v_labels", "edges").mapInArrow(run, "v_labels array<int>, edges array<struct<u:int,v:int,l:int>>, weight long")
    merged = rows.where(F.size("edges") > 0).groupBy("v_labels", "edges").agg(F.sum("weight").alias("weight"))
    return merged.select(F.monotonically_increasing_id().alias("graph_id"), "v_labels", "edges", "weight")


def _kids(g: LocalGraphs, twins: np.ndarray, parents: list[tuple] | None) -> Iterator[dict[Pattern, list[tuple]]]:
    """Per parent (pattern, matches, marks) the ways to grow by an edge, by the normal form of the child; None: single edges."""
    for grown in [EmbeddingMiner._seeds(g, twins)] if parents is None else (EmbeddingMiner._extend(g, twins, *p) for p in parents):
        ways: dict[Pattern, list[tuple]] = {}
        for (labels, edges), owner, build in grown:
            form, order = normal_order(labels, edges)
            ways.setdefault(form, []).append((owner, build, order))
        yield ways


def _counted(g: LocalGraphs, kids: dict[Pattern, list[tuple]], seen: set[Pattern]) -> Iterator[tuple[Pattern, int]]:
    """Children not seen before with their number of graphs; any parent sees all of a child's graphs."""
    for form, found in kids.items():
        if form not in seen:
            seen.add(form)
            yield form, graphs_hit(g, [owner for owner, _, _ in found])


def _level(graphs_p: DataFrame, asked: DataFrame, size: int, grow: bool = True) -> DataFrame:
    """LEVEL rows: counts of the children of the asked patterns of `size` edges and, to grow those later, matches of the asked ones. Size 0: counts of single edges.

    asked: codes of such patterns (rows null), and the matches of all patterns that are one edge smaller.
    """
    def run(key: tuple, left: pa.Table, right: pa.Table) -> pa.Table:
        if not left.num_rows:
            return _LEVEL.empty_table()
        pid, out, done, seen = key[0].as_py(), [], set(), set()
        g = LocalGraphs.of_arrow(left)
        g.weight = np.asarray(left["weight"], np.int64)
        twins, wanted, parents = g.twins(), set(), []
        for code, rows, marks in zip(right["code"].to_pylist(), right["rows"].to_pylist(), right["marks"].to_pylist(), strict=True):
            pattern = pack.decode(code)
            if rows is None:
                wanted.add(pattern)
            else:
                parents.append((pattern, np.frombuffer(rows, np.int32).reshape(-1, len(pattern[0])).astype(np.int64), np.frombuffer(marks, np.uint64)))
        for kids in _kids(g, twins, parents if size > 1 else None):
            if not size:
                out += [(pid, pack.encode(p), n, None, None) for p, n in _counted(g, kids, seen)]
            for form in kids.keys() & wanted - done:
                done.add(form)
                matched, marks = joined([way[1:] for way in kids[form]])
                for more in _kids(g, twins, [(form, matched, marks)]):
                    out += [(pid, pack.encode(p), n, None, None) for p, n in _counted(g, more, seen)]
                if grow:
                    out.append((pid, pack.encode(form), None, matched.astype(np.int32).tobytes(), marks.tobytes()))
        columns = list(zip(*out, strict=True)) or [()] * len(_LEVEL)
        return pa.Table.from_arrays([pa.array(c, f.type) for c, f in zip(columns, _LEVEL, strict=True)], schema=_LEVEL)

    return graphs_p.select("pid", "v_labels", "edges", "weight").groupBy("pid").cogroup(asked.groupBy("pid")).applyInArrow(run, LEVEL)


def levelwise(data: Collection, theta: str, max_edges: int | None = None, seconds: dict | None = None, budget_s: float | None = None) -> DataFrame | None:
    """RESULT rows, or None if the time budget runs out.

    A job per size: each partition builds the matches of the patterns of size k that are frequent in all graphs together from
    those of size k - 1, and counts their children; counts are summed over the partitions, and children in too few graphs get
    no matches. Matches of one edge set are kept once. The driver learns one number per level. Edges of a kind that too few
    graphs have are in no frequent pattern and go first; graphs that are equal then are taken together, with a weight.
    """
    spark = data.graphs.sparkSession
    space, began = Workspace(spark), time.time()
    total = data.graphs.count()
    k = min_count(theta, total)
    graphs = space.keep(merge_equal(drop_rare_edges(data.graphs, k)))
    m = partition.parts(PARTS, graphs.agg(F.coalesce(F.sum(F.size("edges")), F.lit(0))).first()[0], ROOM)
    placed = space.place(partition.assign_random(graphs, m), "pid", m)
    nothing = spark.createDataFrame([], "pid int, code binary, rows binary, marks binary")
    level, found, size = space.keep(_level(placed.rows(), nothing, 0)), None, 1
    while True:
        sums = level.where("rows IS NULL").groupBy("code").agg(F.sum("n").alias("frequency")).where(F.col("frequency") >= k)
        counts = space.keep(sums.select("code", F.lit(size).alias("n_edges"), "frequency"))
        if seconds is not None:
            seconds[f"level_{size}"] = time.time() - began
        found = counts if found is None else found.unionAll(counts)
        if counts.isEmpty() or size == max_edges:
            break
        if budget_s is not None and time.time() - began > budget_s:
            placed.forget()
            return None
        pids = F.explode(F.sequence(F.lit(0), F.lit(m - 1))).alias("pid")
        asked = counts.select(pids, "code", F.lit(None).cast("binary").alias("rows"), F.lit(None).cast("binary").alias("marks"))
        level = space.keep(_level(placed.rows(), asked.unionAll(level.where("rows IS NOT NULL").select("pid", "code", "rows", "marks")), size, size + 1 != max_edges))
        size += 1
    placed.forget()
    return describe(space.keep(found), total, data.vertex_names, data.edge_names)
