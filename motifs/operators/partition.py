"""Disjoint random partitions, their sizes, thresholds and report floors."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import stats


#: Distinct sizes whose floors the driver finds itself; for more the search runs in tasks.
ON_DRIVER = 24


def parts(m: int, edges: int, room: int | None) -> int:
    """Partitions to deal: m, or as many as leave about `room` edges to each, so that a partition fits one task at any size."""
    return m if room is None else max(m, -(-edges // room))


def assign_random(graphs: DataFrame, m: int, seed: int = 42) -> DataFrame:
    """pid from a hash of the graph's id: a retried task puts the same graph in the same partition."""
    return graphs.withColumn("pid", F.pmod(F.xxhash64("graph_id", F.lit(seed)), F.lit(m)).cast("int"))


def assign_balanced(graphs: DataFrame, m: int, seed: int = 42) -> DataFrame:
    """pid by place in hash order, sizes equal to within one. Sorts all rows in one task: for small collections."""
    order = Window.orderBy(F.xxhash64("graph_id", F.lit(seed)), "graph_id")
    return graphs.withColumn("pid", F.ntile(m).over(order) - 1)


@dataclass
class Sizes:
    """Per partition: graphs, least frequent count, most count of an unreported pattern, least reported count."""

    n: list[int]
    local_min: list[int]
    cap: list[int]
    floor: list[int]
    theta: str

    @property
    def total(self) -> int:
        return sum(self.n)

    def frame(self, spark: SparkSession) -> DataFrame:
        rows = list(zip(range(len(self.n)), self.n, self.local_min, self.cap, self.floor, strict=True))
        return spark.createDataFrame(rows, "pid int, n_i long, local_min long, cap long, report_floor long")


def sizes(graphs_p: DataFrame, m: int, theta: str, rho: str | None, rule: str = "search") -> Sizes:
    """Sizes of the m partitions (rho None: only winners are reported). m numbers reach the driver.

    The cap is what an unreported pattern can count at most without being frequent in the partition; it does
    not use the report floor, which only decides what else is sent.
    """
    count = {r["pid"]: r["count"] for r in graphs_p.groupBy("pid").count().collect()}
    n = [count.get(i, 0) for i in range(m)]
    local = [stats.min_count(theta, x) for x in n]
    floor = local if rho is None else _floors(graphs_p.sparkSession, n, theta, rho, rule)
    return Sizes(n, local, [stats.cap(theta, x) if x else 0 for x in n], floor, theta)


def _floors(spark: SparkSession, n: list[int], theta: str, rho: str, rule: str) -> list[int]:
    distinct = sorted(set(n))
    if len(distinct) <= ON_DRIVER:
        return stats.floors(n, theta, rho, rule)
    find = {"search": stats.report_floor, "direct": stats.direct_floor}[rule]

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            yield b.assign(floor=[find(n.index(x), n, theta, rho) for x in b["n_i"].tolist()])

    asked = spark.createDataFrame([(x,) for x in distinct], "n_i long").repartition(min(len(distinct), 64))
    found = {r["n_i"]: r["floor"] for r in asked.mapInPandas(run, "n_i long, floor long").collect()}
    return [found[x] for x in n]
