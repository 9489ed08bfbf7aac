"""Approximate nearest neighbours by multi-index hashing of learned rotated binary codes."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import Scratch
from .vectors import matrix, usable, usual_length

#: Vectors that teach the codes, bits of a code, bits of a substring, neighbours a query gets.
SAMPLE, BITS, PART, K = 8000, 64, 8, 10
#: Rows of an index shard, queries of a block, share of true neighbours the radius has to reach on the sample.
SHARD, BLOCK, REACH = 2048, 512, 0.985
#: Bits by which the radius grows for queries that found fewer neighbours than asked.
STEP = 8


def learn(x: np.ndarray, k: int = K, seed: int = 3) -> tuple[np.ndarray, np.ndarray, int]:
    """(mean, projection, radius): principal axes turned by the rotation that makes signs lose least.

    The radius is the Hamming distance within which REACH of the true k nearest neighbours of sample vectors
    lie among the sample. Neighbours in the full table are nearer still, so the radius errs to the wide side.
    """
    mean = x.mean(0)
    y = x - mean
    bits = min(BITS, x.shape[1])
    _, axes = np.linalg.eigh(y.T @ y)
    axes = axes[:, ::-1][:, :bits]
    v = y @ axes
    turn, _ = np.linalg.qr(np.random.default_rng(seed).normal(size=(bits, bits)))
    for _ in range(30):
        left, _, right = np.linalg.svd(v.T @ np.sign(v @ turn))
        turn = left @ right
    projection = axes @ turn
    code = codes(x, mean, projection)
    probe = np.arange(min(len(x), 300))
    apart = ((x[probe, None, :] - x[None, :, :]) ** 2).sum(-1) if len(x) * len(probe) * x.shape[1] < 2e7 else np.stack([((x - x[i]) ** 2).sum(1) for i in probe])
    apart[probe, probe] = np.inf
    near = np.argsort(apart, axis=1, kind="stable")[:, : min(k, len(x) - 1)]
    bits_apart = np.bitwise_count(code[probe, None] ^ code[near])
    return mean, projection, int(np.quantile(bits_apart, REACH, method="higher")) if near.size else BITS


def codes(x: np.ndarray, mean: np.ndarray, projection: np.ndarray) -> np.ndarray:
    """64-bit codes: the signs of the turned coordinates (missing bits are zero)."""
    signs = np.zeros((len(x), BITS), np.uint8)
    signs[:, : projection.shape[1]] = (x - mean) @ projection > 0
    return np.packbits(signs, axis=1, bitorder="little").view("<u8").ravel() if len(x) else np.zeros(0, np.uint64)


class MultiIndex:
    """One table per substring of the codes: rows ordered by the substring's value, with the start of each value.

    `order` (substrings x rows) and `starts` (substrings x values + 1) are what is kept of an index; without them they are made.
    """

    flips = [np.array([m for m in range(1 << PART) if m.bit_count() <= r]) for r in range(PART + 1)]

    def __init__(self, code: np.ndarray, order: np.ndarray | None = None, starts: np.ndarray | None = None):
        if order is None:
            parts = code.astype("<u8").view(np.uint8).reshape(-1, BITS // PART).T
            order = np.argsort(parts, axis=1, kind="stable").astype(np.int32)
            starts = np.array([np.searchsorted(part[o], np.arange((1 << PART) + 1)) for part, o in zip(parts, order, strict=True)], np.int32)
        self.plain = starts
        self.code, self.order = code, order.astype(np.intp, copy=False).ravel()
        self.starts = starts.astype(np.intp, copy=False) + len(code) * np.arange(len(starts))[:, None]

    def within(self, code: np.uint64, radius: int) -> np.ndarray:
        """Rows whose code differs in at most `radius` bits.

        With radius = substrings x each + rest, one of the first rest + 1 substrings differs in at most `each`
        bits or one of the others in fewer, so the others are probed one bit less far.
        """
        each, rest = divmod(radius, len(self.starts))
        begins, ends = [], []
        for j, starts in enumerate(self.starts):
            far = min(PART, each if j <= rest else each - 1)
            if far >= 0:
                values = ((int(code) >> (PART * j)) & ((1 << PART) - 1)) ^ self.flips[far]
                begins.append(starts[values])
                ends.append(starts[values + 1])
        first = np.concatenate(begins)
        many = np.concatenate(ends) - first
        at = np.repeat(first - (np.cumsum(many) - many), many)
        rows = np.zeros(len(self.code), bool)
        rows[self.order[at + np.arange(len(at))]] = True
        found = np.flatnonzero(rows)
        return found[np.bitwise_count(self.code[found] ^ code) <= radius]


def search(vectors: DataFrame, queries: DataFrame, k: int = K, sample: int = SAMPLE) -> DataFrame:
    """(query_id, rank, vec_id, score): for each row of `queries` its k nearest rows of `vectors` found, by Euclidean distance.

    Both have vec_id and embedding. Codes are learned from at most `sample` vectors chosen by hash of id; every
    row is indexed. The index is cut into shards of rows whose tables are built once and written; the queries are cut
    into blocks, and each pair of shard and block meets once. A query probes every substring table for all values
    within the pigeonhole distance, keeps the codes within the radius, and ranks them by exact distance in double
    precision. Only k rows per query and shard leave a task. Queries that get fewer than k rows from all shards
    together ask again, all shards, with a radius wider by STEP bits, in the end by every bit.

    A query's own id is no candidate. Ties: smaller vec_id. Vectors that are null, zero, not finite or of an
    unusual length take no part, as queries neither. Repeated rows each count. Empty tables: no rows.
    """
    spark = vectors.sparkSession
    scratch = Scratch(spark)
    length = usual_length(vectors)
    good = lambda df: df.where(usable(F.col("embedding")) & (F.size("embedding") == length)).select("vec_id", "embedding")
    rows = scratch.keep(good(vectors))
    asked = scratch.keep(good(queries).withColumn("q", F.monotonically_increasing_id()))
    some = rows.orderBy(F.xxhash64("vec_id"), "vec_id").limit(sample)

    def fit(key, part: pd.DataFrame) -> pd.DataFrame:
        mean, projection, radius = learn(matrix(part["embedding"]), k)
        return pd.DataFrame({"m": [mean.tobytes()], "p": [projection.tobytes()], "w": [projection.shape[1]], "r": [radius]})

    got = some.groupBy(F.lit(0).alias("one")).applyInPandas(fit, "m binary, p binary, w int, r int").collect()
    if not got:
        return spark.createDataFrame([], "query_id long, rank int, vec_id long, score double")
    model = spark.sparkContext.broadcast((np.frombuffer(got[0]["m"]), np.frombuffer(got[0]["p"]).reshape(length, got[0]["w"]), got[0]["r"]))
    shards = rows.count() // SHARD + 1

    def shard(key, b: pd.DataFrame) -> pd.DataFrame:
        b = b.sort_values("vec_id", kind="stable")
        x = matrix(b["embedding"])
        made = MultiIndex(codes(x, *model.value[:2]))
        ids = b["vec_id"].to_numpy().astype(np.int64)
        return pd.DataFrame({"shard": [key[0]], "ids": [ids.tobytes()], "x": [x.tobytes()], "code": [made.code.tobytes()], "rows": [made.order.astype(np.int32).tobytes()], "starts": [made.plain.astype(np.int32).tobytes()]})

    def block(key, b: pd.DataFrame) -> pd.DataFrame:
        b = b.sort_values("q", kind="stable")
        x = matrix(b["embedding"])
        return pd.DataFrame({"q_ids": [b["vec_id"].to_numpy().astype(np.int64).tobytes()], "q_x": [x.tobytes()], "qs": [b["q"].to_numpy().astype(np.int64).tobytes()]})

    dealt = rows.withColumn("shard", F.pmod(F.xxhash64("vec_id"), F.lit(shards)).cast("int"))
    index = scratch.keep(dealt.groupBy("shard").applyInPandas(shard, "shard int, ids binary, x binary, code binary, rows binary, starts binary"))

    def ask(some: DataFrame, radius: int) -> DataFrame:
        """The k nearest that each of `some` queries finds within the radius, shard by shard."""
        blocks = some.count() // BLOCK + 1
        split = some.withColumn("block", F.pmod(F.xxhash64("q"), F.lit(blocks)).cast("int")).groupBy("block").applyInPandas(block, "q_ids binary, q_x binary, qs binary")
        met = index.join(scratch.keep(split.select(F.explode(F.sequence(F.lit(0), F.lit(shards - 1))).alias("shard"), "*")), "shard")

        def probe(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
            mean, projection, _ = model.value
            for b in batches:
                for pair in b.itertuples():
                    ids, x = np.frombuffer(pair.ids, np.int64), np.frombuffer(pair.x).reshape(-1, length)
                    q_ids, q_x, qs = np.frombuffer(pair.q_ids, np.int64), np.frombuffer(pair.q_x).reshape(-1, length), np.frombuffer(pair.qs, np.int64)
                    tables = MultiIndex(np.frombuffer(pair.code, np.uint64), np.frombuffer(pair.rows, np.int32).reshape(-1, len(ids)), np.frombuffer(pair.starts, np.int32).reshape(-1, (1 << PART) + 1))
                    out = []
                    for i, (code, own) in enumerate(zip(codes(q_x, mean, projection), q_ids, strict=True)):
                        near = tables.within(code, radius)
                        near = near[ids[near] != own]
                        d = np.sqrt(((x[near] - q_x[i]) ** 2).sum(1))
                        best = np.lexsort((ids[near], d))[:k]
                        out.append((np.full(len(best), qs[i]), np.full(len(best), own), ids[near][best], d[best]))
                    if out:
                        q, own, vec, d = (np.concatenate(c) for c in zip(*out, strict=True))
                        yield pd.DataFrame({"q": q, "query_id": own, "vec_id": vec, "score": d})

        part = met.mapInPandas(probe, "q long, query_id long, vec_id long, score double")
        order = F.row_number().over(Window.partitionBy("q").orderBy("score", "vec_id"))
        return scratch.keep(part.withColumn("rank", order.cast("int")).where(F.col("rank") <= k))

    radius, left, found = got[0]["r"], asked, None
    while True:
        some = ask(left, radius)
        served = some.groupBy("q").count().where((F.col("count") >= k) | F.lit(radius >= BITS)).select("q")
        good_rows = some.join(served, "q", "left_semi")
        found = good_rows if found is None else found.unionAll(good_rows)
        left = scratch.keep(left.join(served, "q", "left_anti"))
        if radius >= BITS or left.isEmpty():
            return found.select("query_id", "rank", "vec_id", "score")
        radius = min(BITS, radius + STEP)


def recall(found: DataFrame, exact: DataFrame) -> float:
    """Share of exact neighbours (query_id, vec_id) that were found."""
    hit = exact.join(found.select("query_id", "vec_id").withColumn("hit", F.lit(1)), ["query_id", "vec_id"], "left")
    return hit.agg(F.avg(F.coalesce("hit", F.lit(0)))).first()[0] or 1.0
