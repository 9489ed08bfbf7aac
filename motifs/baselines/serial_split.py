"""Serial-split miner: one task splits the collection by likeness, winners only, then a plain recount."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from ..plans.miner import MiningRun, mine
from ..sources.collections import Collection


def split(graphs: DataFrame, m: int) -> DataFrame:
    """pid by arrival order: each graph goes to the part with room whose mean label histogram is nearest.

    This pass is sequential by nature, which is what makes the method slow; it runs as one task.
    """
    n = graphs.count()
    room = -(-n // m)

    def assign(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums, sizes, width = np.zeros((m, 64)), np.zeros(m, int), 64
        for b in batches:
            pids = []
            for labels in b.column(b.schema.get_field_index("v_labels")).to_pylist():
                h = np.bincount(np.minimum(np.array(labels or [0], int), width - 1), minlength=width) / max(len(labels or []), 1)
                near = ((sums / np.maximum(sizes, 1)[:, None] - h) ** 2).sum(1)
                near[sizes == 0] = 0.5
                near[sizes >= room] = np.inf
                p = int(near.argmin())
                sums[p] += h
                sizes[p] += 1
                pids.append(p)
            yield b.append_column("pid", pa.array(pids, pa.int32()))

    schema = f"{', '.join(f'{f.name} {f.dataType.simpleString()}' for f in graphs.schema.fields)}, pid int"
    return graphs.orderBy("graph_id").coalesce(1).mapInArrow(assign, schema)


def serial_split(data: Collection, theta: str, m: int = 10, max_edges: int | None = None, packed: bool = True) -> MiningRun:
    return mine(data, theta, m=m, rho=None, report="winners", use_bound=False, strategy="scan", packed=packed, max_edges=max_edges, assigned=split(data.graphs, m))
