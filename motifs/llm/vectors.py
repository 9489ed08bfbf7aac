"""What the operators on embeddings share: which vectors count, and their bytes."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def usable(x: Column) -> Column:
    """Whether a vector is there, not zero, and has only finite components."""
    bad = F.exists(x, lambda v: v.isNull() | F.isnan(v) | (F.abs(v) == F.lit(float("inf"))))
    return F.coalesce(x.isNotNull() & ~bad & F.exists(x, lambda v: v != 0), F.lit(False))


def usual_length(vectors: DataFrame) -> int:
    """The commonest length of usable vectors (the smallest of several); 0 without any. Vectors of other lengths take no part."""
    top = vectors.where(usable(F.col("embedding"))).groupBy(F.size("embedding").alias("d")).count().orderBy(F.desc("count"), "d").first()
    return top["d"] if top else 0


def matrix(column) -> np.ndarray:
    """Rows of a column of arrays as doubles."""
    return np.array([np.asarray(v, np.float64) for v in column]) if len(column) else np.zeros((0, 0))
