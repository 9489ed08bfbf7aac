"""Filter round: local mining per partition, then the bound on the total count."""

from __future__ import annotations

import time
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import pack
from ..functions.canon import Pattern, one_edge_less
from .localgraphs import LocalGraphs
from .localminer import BruteMiner, EmbeddingMiner, LocalMiner, Nodes
from .partition import Sizes

REPORT = "code binary, n_edges int, pid int, f_i long, local_win boolean, metric string, value double"
_ARROW = pa.schema([("code", pa.binary()), ("n_edges", pa.int32()), ("pid", pa.int32()), ("f_i", pa.int64()), ("local_win", pa.bool_()), ("metric", pa.string()), ("value", pa.float64())])


def map_reports(graphs_p: DataFrame, sizes: Sizes, report: str = "selected", packed: bool = True, max_edges: int | None = None, miner: LocalMiner | None = None, directed: bool = False) -> DataFrame:
    """Rows of REPORT: patterns with their count in one partition, and cost rows (metric set).

    report: winners (only patterns frequent in the partition), selected (and those that reach the partition's
    floor), everything (every sub-pattern, up to max_edges where given; exact after one sum, but exponential in dense graphs).
    """
    kernel = miner or (BruteMiner() if report == "everything" else EmbeddingMiner())
    least, floors = sizes.local_min, sizes.floor

    def mine(key: tuple, t: pa.Table) -> pa.Table:
        pid, clock, nodes, rows = key[0].as_py(), time.process_time(), Nodes(), []
        local = least[pid]
        floor = {"winners": local, "everything": 1}.get(report, floors[pid])
        for f in kernel.mine(LocalGraphs.of_arrow(t, directed), local, floor, max_edges, nodes):
            code = pack.key(f.pattern, packed, directed)
            rows.append((code, len(f.pattern[1]), pid, f.count, f.frequent, None, None))
        for metric, value in (("cpu_s", time.process_time() - clock), ("frequent_nodes", nodes.frequent), ("loser_nodes", nodes.losers), ("matches", nodes.matches)):
            rows.append((None, None, pid, None, None, metric, float(value)))
        return pa.Table.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*rows, strict=True), _ARROW, strict=True)], schema=_ARROW)

    return graphs_p.select("pid", "v_labels", "edges").groupBy("pid").applyInArrow(mine, REPORT)


def bound(reports: DataFrame, sizes: Sizes, k: int, use_bound: bool = True) -> DataFrame:
    """CANDIDATE rows: patterns that won somewhere and whose upper bound reaches k.

    upper = total cap + sum over reporters of (count - cap), so sums suffice and are taken before the shuffle.
    A pattern is settled if those who did not report it cannot hold it; then upper is its exact count.
    """
    total = sum(sizes.cap)
    caps = F.broadcast(sizes.frame(reports.sparkSession).select("pid", "cap"))
    rows = reports.where("metric IS NULL").join(caps, "pid")
    agg = rows.groupBy("code").agg(
        F.first("n_edges").alias("n_edges"), F.sum("f_i").alias("known_sum"), F.count("*").alias("n_reporters"),
        F.sum("cap").alias("__caps"), F.bool_or("local_win").alias("__won"),
    )
    agg = agg.withColumn("upper", F.lit(total) + F.col("known_sum") - F.col("__caps")).withColumn("settled", F.col("__caps") == total)
    keep = agg.where("__won")
    if use_bound:
        keep = keep.where(F.col("upper") >= k)
    return keep.select("code", "n_edges", "known_sum", F.col("n_reporters").cast("int").alias("n_reporters"), "upper", "settled")


def tighten(candidates: DataFrame, reports: DataFrame, sizes: Sizes, k: int, packed: bool = True, directed: bool = False) -> DataFrame:
    """Candidates under tighter caps, per partition that did not report a pattern; settled where nothing is left open below them.

    A partition visits every single edge and all that contains one of its winners by one edge more: unreported there means below its
    floor. A pattern that it did not visit counts at most what the patterns of one edge less do, each reported or capped the same way.
    Where only winners are reported (rho 1) the floor is the local threshold, and no cap can be below the plain one.
    """
    from .recount_round import work_list

    floors = sizes.floor

    def run(key: tuple, left: pa.Table, right: pa.Table) -> pa.Table:
        said = dict(zip(left["code"].to_pylist(), zip(left["f_i"].to_pylist(), left["local_win"].to_pylist(), strict=True), strict=True))
        below, most = floors[key[0].as_py()] - 1, {}

        def limit(p: Pattern) -> int:
            if p not in most:
                lower = {q: said.get(pack.key(q, packed, directed), (None, False)) for q in one_edge_less(p, directed)}
                visited = not lower or any(won for _, won in lower.values())
                most[p] = below if visited else min(limit(q) if n is None else n for q, (n, _) in lower.items())
            return most[p]

        asked = right["code"].to_pylist()
        return pa.table({"code": pa.array(asked, pa.binary()), "most": pa.array([limit(pack.pattern_of(c, packed, directed)) for c in asked], pa.int64())})

    said = reports.where("metric IS NULL").select("pid", "code", "f_i", "local_win")
    open_ = work_list(candidates, reports, sizes)
    caps = said.groupBy("pid").cogroup(open_.groupBy("pid")).applyInArrow(run, "code binary, most long").groupBy("code").agg(F.sum("most").alias("__most"))
    out = candidates.join(caps, "code", "left").withColumn("upper", F.coalesce(F.col("known_sum") + F.col("__most"), "upper"))
    out = out.withColumn("settled", F.col("settled") | (F.col("upper") == F.col("known_sum")))
    return out.where(F.col("upper") >= k).select(*candidates.columns)


def order(candidates: DataFrame, ascending: bool = True) -> DataFrame:
    """Candidates by size; the code makes the order total."""
    return candidates.orderBy("n_edges" if ascending else F.desc("n_edges"), "code")


def closure_prune(candidates: DataFrame, packed: bool = True, directed: bool = False) -> DataFrame:
    """Drop candidates one of whose one-edge-smaller patterns is no candidate, until none is left to drop."""
    from ..functions.udfs import lower_codes

    rows = candidates.withColumn("lower", lower_codes(packed, directed)("code"))
    while True:
        pairs = rows.select("code", F.explode("lower").alias("need"))
        bad = pairs.join(rows.select(F.col("code").alias("need")), "need", "left_anti").select("code").distinct()
        kept = rows.join(bad, "code", "left_anti")
        if bad.isEmpty():
            return rows.drop("lower")
        rows = kept


def _kinds(b: pa.RecordBatch, directed: bool) -> tuple[np.ndarray, np.ndarray]:
    """Row and kind (label, edge label, label; undirected: the smaller vertex label first) of each edge of (v_labels, edges, ...)."""
    vl, el = b["v_labels"], b["edges"]
    sizes, ends = np.asarray(vl.value_lengths().fill_null(0), np.int64), el.flatten()
    row = np.repeat(np.arange(b.num_rows), np.asarray(el.value_lengths().fill_null(0), np.int64))
    labels, first = np.asarray(vl.flatten(), np.int64), (np.cumsum(sizes) - sizes)[row]
    x, y = (labels[np.asarray(ends.field(k), np.int64) + first] for k in (0, 1))
    return row, np.stack([x, np.asarray(ends.field(2), np.int64), y] if directed else [np.minimum(x, y), np.asarray(ends.field(2), np.int64), np.maximum(x, y)], 1)


def _place(values: np.ndarray, known: np.ndarray) -> np.ndarray:
    """Where each value stands in the sorted array `known`, or -1."""
    at = np.minimum(np.searchsorted(known, values), max(len(known) - 1, 0))
    return np.where(known[at] == values, at, -1) if len(known) else np.full(len(values), -1)


def _few(batches: Iterator[pa.RecordBatch], rows: int = 1000) -> Iterator[pa.RecordBatch]:
    """Batches of `rows` rows at most: array passes hold several numbers per edge."""
    for b in batches:
        yield from (b.slice(at, rows) for at in range(0, b.num_rows, rows))


def drop_rare_edges(graphs: DataFrame, k: int, directed: bool = False) -> DataFrame:
    """Graphs without the labelled edges that fewer than k graphs have; such edges are in no frequent pattern.

    Both labels of a common edge are common, so only edges of such labels are counted, by array passes. At most so many labels and kinds
    reach the driver as a graph has on average, times the graphs over k.
    """
    labels = graphs.select(F.explode(F.array_distinct("v_labels")).alias("label")).groupBy("label").count().where(F.col("count") >= k).select("label")
    known = np.sort(labels.toPandas()["label"].to_numpy(np.int64))

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in _few(batches):
            row, kind = _kinds(b, directed)
            x, y = _place(kind[:, 0], known), _place(kind[:, 2], known)
            keep = np.flatnonzero((x >= 0) & (y >= 0))
            ties, tie = np.unique(kind[keep, 1], return_inverse=True)
            found, which = np.unique((x[keep] * len(ties) + tie) * len(known) + y[keep], return_inverse=True)
            n = np.bincount(np.unique(row[keep] * len(found) + which) % max(len(found), 1), minlength=len(found))
            rest, y = np.divmod(found, max(len(known), 1))
            x, tie = np.divmod(rest, max(len(ties), 1))
            yield pa.RecordBatch.from_arrays([pa.array(c) for c in (known[x], ties[tie], known[y], n)], ["a", "l", "b", "n"])

    counts = graphs.select("v_labels", "edges").mapInArrow(count, "a long, l long, b long, n long").groupBy("a", "l", "b").agg(F.sum("n").alias("n"))
    common = counts.where(F.col("n") >= k).select("a", "l", "b").toPandas().to_numpy(np.int64).reshape(-1, 3)
    ties = np.unique(common[:, 1])
    key = lambda kind: (_place(kind[:, 0], known) * len(ties) + _place(kind[:, 1], ties)) * len(known) + _place(kind[:, 2], known)
    keys = np.sort(key(common))

    def drop(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in _few(batches):
            row, kind = _kinds(b, directed)
            had = (_place(kind[:, 0], known) >= 0) & (_place(kind[:, 1], ties) >= 0) & (_place(kind[:, 2], known) >= 0)
            had[had] = _place(key(kind[had]), keys) >= 0
            cuts = np.append(0, np.cumsum(np.bincount(row[had], minlength=b.num_rows)))
            edges = pa.ListArray.from_arrays(pa.array(cuts.astype(np.int32)), b["edges"].flatten().filter(pa.array(had)))
            yield b.set_column(b.schema.get_field_index("edges"), "edges", edges)

    return graphs.mapInArrow(drop, graphs.schema)
