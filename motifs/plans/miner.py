"""The two-round miner from a collection of graphs to the patterns in at least a share theta of them."""

from __future__ import annotations

import time
from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.stats import min_count
from ..operators import filter_round, partition, recount_round
from ..sources.collections import Collection
from ..sources.workspace import Workspace


@dataclass
class MiningRun:
    """What a run gives: RESULT rows, candidates, reports, recounts, cost rows, seconds per round."""

    result: DataFrame
    candidates: DataFrame
    reports: DataFrame
    counted: DataFrame | None
    sizes: partition.Sizes
    min_count: int
    seconds: dict[str, float] = field(default_factory=dict)
    #: Graphs that were dealt to partitions, and their bytes: what the collection costs to move, once.
    moved: tuple[int, int] = (0, 0)

    def cost(self) -> DataFrame:
        """(stage, pid, metric, value) from the kernels."""
        rows = self.reports.where("metric IS NOT NULL").select(F.lit("filter").alias("stage"), "pid", "metric", "value")
        if self.counted is not None:
            rows = rows.unionAll(self.counted.where("metric IS NOT NULL").select(F.lit("recount").alias("stage"), "pid", "metric", "value"))
        return rows

    def traffic(self) -> DataFrame:
        """(stage, rows, bytes) that cross between machines: graphs once, then keys with count and partition id."""
        spark = self.reports.sparkSession
        parts = [(self.reports, "filter")] + ([(self.counted, "recount")] if self.counted is not None else [])
        out = None
        for df, stage in parts:
            one = df.where("metric IS NULL").agg(F.lit(stage).alias("stage"), F.count("*").alias("rows"), F.coalesce(F.sum(F.octet_length("code") + 12), F.lit(0)).alias("bytes"))
            out = one if out is None else out.unionAll(one)
        return spark.createDataFrame([("graphs", *self.moved)], "stage string, rows long, bytes long").unionAll(out)


def mine(
    data: Collection, theta: str, m: int = 100, rho: str | None = "0.05", strategy: str = "up", packed: bool = True,
    max_edges: int | None = None, seed: int = 42, report: str = "selected", use_bound: bool = True, miner=None,
    closure: bool = False, lattice_caps: bool = False, prefilter_edges: bool = False, directed: bool = False, assigned: DataFrame | None = None,
    report_rule: str = "search", room: int | None = None,
) -> MiningRun:
    """Patterns contained in at least theta (a decimal string) of the graphs, exactly.

    Partitions are mined on their own; besides their winners they report those losers that the binomial model
    gives a chance above rho to win elsewhere. Sums of reports and caps bound every total from above; what
    stays and is not settled is recounted where it was not reported. Intermediate tables are written, so no
    round runs twice and a lost executor costs only its tasks. Graphs are dealt to their partitions once, as a
    bucketed table that both rounds read in place. An empty collection gives no rows.

    report: winners, selected (and losers by the model) or everything. report_rule: floors by search or "direct".
    room: edges that a partition should hold at most; where m partitions would hold more, more are dealt.
    """
    space, clock, seconds = Workspace(data.graphs.sparkSession), time.time(), {}

    def lap(name: str) -> None:
        nonlocal clock
        seconds[name], clock = time.time() - clock, time.time()

    graphs = data.graphs
    total, edges = graphs.agg(F.count("*"), F.coalesce(F.sum(F.size("edges")), F.lit(0))).first()
    k = min_count(theta, total)
    if assigned is None:
        m = partition.parts(m, edges, room)
    if prefilter_edges:
        graphs = filter_round.drop_rare_edges(graphs, k, directed)
    split = assigned if assigned is not None else partition.assign_random(graphs, m, seed)
    placed = space.place(split, "pid", m)
    split = placed.rows()
    sizes = partition.sizes(split, m, theta, rho if report == "selected" else None, report_rule)
    moved = split.agg(F.count("*"), F.coalesce(F.sum(12 + 4 * F.size("v_labels") + 12 * F.size("edges")), F.lit(0))).first()
    lap("split")
    reports = space.keep(filter_round.map_reports(split, sizes, report, packed, max_edges, miner, directed))
    if report == "everything":
        sums = reports.where("metric IS NULL").groupBy("code").agg(F.first("n_edges").alias("n_edges"), F.sum("f_i").alias("known_sum"), F.count("*").cast("int").alias("n_reporters"))
        candidates = space.keep(sums.where(F.col("known_sum") >= k).withColumn("upper", F.col("known_sum")).withColumn("settled", F.lit(True)))
    else:
        candidates = filter_round.bound(reports, sizes, k, use_bound)
        if lattice_caps:
            candidates = filter_round.tighten(space.keep(candidates), reports, sizes, k, packed, directed)
        if closure:
            candidates = filter_round.closure_prune(space.keep(candidates), packed, directed)
        candidates = space.keep(filter_round.order(candidates))
    lap("filter")
    counted = None
    if not candidates.where("NOT settled").isEmpty():
        work = recount_round.work_list(candidates, reports, sizes)
        counted = space.keep(recount_round.recounts(split, work, strategy, packed, directed))
    found = space.keep(recount_round.finish(candidates, counted, k))
    placed.forget()
    lap("recount")
    result = recount_round.describe(found, total, data.vertex_names, data.edge_names, packed, directed)
    return MiningRun(result, candidates, reports, counted, sizes, k, seconds, tuple(moved))
