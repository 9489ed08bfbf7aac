"""Recount round: the counts that reports left open, and the final answer."""

from __future__ import annotations

import resource
import sys
import time
from collections.abc import Iterator

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import canon, pack
from .filter_round import _ARROW, REPORT
from .localgraphs import LocalGraphs
from .partition import Sizes
from .refine import recount


def resident_kb() -> int:
    """Most memory that this worker process has held so far."""
    peak = resource.getrusage(resource.RUSAGE_SELF).ru_maxrss
    return peak // 1024 if sys.platform == "darwin" else peak


def work_list(candidates: DataFrame, reports: DataFrame, sizes: Sizes) -> DataFrame:
    """(code, pid): open candidates with the non-empty partitions that did not report them."""
    pids = F.explode(F.array(*[F.lit(i) for i, n in enumerate(sizes.n) if n] or [F.lit(-1)]))
    return candidates.where("NOT settled").select("code", pids.alias("pid")).join(reports.where("metric IS NULL").select("code", "pid"), ["code", "pid"], "left_anti")


def recounts(graphs_p: DataFrame, work: DataFrame, strategy: str = "up", packed: bool = True, directed: bool = False, parents: str = "maximal") -> DataFrame:
    """REPORT rows with the counts asked for, and cost rows. Graphs and their work meet by partition; codes move, graphs stay in theirs."""
    def run(key: tuple, left: pa.Table, right: pa.Table) -> pa.Table:
        pid, clock = key[0].as_py(), time.process_time()
        asked = {pack.pattern_of(c, packed, directed): c for c in right["code"].to_pylist()}
        rows = []
        if asked:
            before = resident_kb()
            graphs = LocalGraphs.of_arrow(left, directed).merged()
            counts, effort = recount(graphs.graphs(), list(asked), strategy, parents, directed, weights=graphs.weight.tolist())
            rows = [(asked[p], len(p[1]), pid, n, False, None, None) for p, n in counts.items()]
            for metric, value in (("recount_cpu_s", time.process_time() - clock), ("tests", effort.tests), ("quick_tests", effort.quick), ("peak_entries", effort.peak), ("peak_rss_kb", resident_kb()), ("grown_rss_kb", resident_kb() - before)):
                rows.append((None, None, pid, None, None, metric, float(value)))
        columns = list(zip(*rows, strict=True)) or [()] * len(_ARROW)
        return pa.Table.from_arrays([pa.array(c, f.type) for c, f in zip(columns, _ARROW, strict=True)], schema=_ARROW)

    graphs = graphs_p.select("pid", "v_labels", "edges")
    return graphs.groupBy("pid").cogroup(work.groupBy("pid")).applyInArrow(run, REPORT)


def finish(candidates: DataFrame, counted: DataFrame | None, k: int) -> DataFrame:
    """(code, n_edges, frequency) of the candidates whose total count reaches k."""
    if counted is None:
        return candidates.where(F.col("known_sum") >= k).select("code", "n_edges", F.col("known_sum").alias("frequency"))
    more = counted.where("metric IS NULL").groupBy("code").agg(F.sum("f_i").alias("more"))
    total = candidates.join(more, "code", "left").withColumn("frequency", F.col("known_sum") + F.coalesce("more", F.lit(0)))
    return total.where(F.col("frequency") >= k).select("code", "n_edges", "frequency")


def describe(found: DataFrame, n: int, vertex_names: list[str], edge_names: list[str], packed: bool = True, directed: bool = False) -> DataFrame:
    """RESULT rows: code, n_vertices, n_edges, frequency, support, text."""
    def read(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            ps = [pack.pattern_of(bytes(c), packed, directed) for c in b["code"]]
            texts = [canon.text(p, vertex_names, edge_names, directed) for p in ps]
            yield b.assign(n_vertices=[len(p[0]) for p in ps], text=texts)[["code", "n_vertices", "n_edges", "frequency", "text"]]

    rows = found.mapInPandas(read, "code binary, n_vertices int, n_edges int, frequency long, text string")
    support = (F.col("frequency").cast("decimal(38,18)") / F.lit(max(n, 1))).cast("decimal(38,18)")
    return rows.select("code", "n_vertices", "n_edges", "frequency", support.alias("support"), "text")
