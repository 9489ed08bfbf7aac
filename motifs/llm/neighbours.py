"""Embedding near-duplicates by NN-descent."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import Scratch, components, unit
from .vectors import matrix, usable, usual_length

#: Cosine that links, cosine below which no neighbour is worth a place, first and last length of neighbour lists.
LINK, FLOOR, FIRST, LAST = 0.9, 0.45, 12, 48
#: Random orders that start the graph, neighbours taken in each, rounds at most, audited vectors, the recall asked of them and the least that is given out.
ORDERS, REACH, ROUNDS, AUDITED, ASKED, LEAST = 10, 8, 6, 256, 0.97, 0.9
#: Members of a component that one task compares with as many others.
BLOCK = 512
#: Blocks that a component of over SMALL members is dealt to at least, as far as each holds about SMALL.
SPREAD, SMALL = 8, 128


def _unit_rows(x: np.ndarray) -> np.ndarray:
    x = x / np.abs(x).max(1, keepdims=True)  # so that squares of very small or large components stay numbers
    return x / np.sqrt((x * x).sum(1, keepdims=True))


def start(nodes: DataFrame, length: int, orders: int, seed: int) -> DataFrame:
    """(u, v, s): vectors that stand close in one of several orders by signs of random projections."""
    def place(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        planes = np.random.default_rng(seed).normal(size=(length, orders * 24))
        for b in batches:
            bits = (matrix(b["x"]) @ planes > 0).reshape(len(b), orders, 24)
            value = (bits * (1 << np.arange(24)[::-1])).sum(-1)
            for t in range(orders):
                yield pd.DataFrame({"t": t, "c": value[:, t], "u": b["u"], "x": b["x"]})

    dealt = nodes.select("u", "x").mapInPandas(place, "t int, c long, u long, x array<double>")
    lined = dealt.repartitionByRange("t", "c", F.xxhash64("u")).sortWithinPartitions("t", "c", "u")

    def adjacent(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        tail = None
        for b in batches:
            b = b if tail is None else pd.concat([tail, b], ignore_index=True)
            x, u, t = _unit_rows(matrix(b["x"])) if len(b) else None, b["u"].to_numpy(), b["t"].to_numpy()
            for d in range(1, min(REACH, len(b) - 1) + 1):
                s = (x[:-d] * x[d:]).sum(1)
                ok = (t[:-d] == t[d:]) & (s >= FLOOR)
                yield pd.DataFrame({"u": u[:-d][ok], "v": u[d:][ok], "s": s[ok]})
            tail = b.iloc[-REACH:]

    half = lined.mapInPandas(adjacent, "u long, v long, s double")
    return half.unionAll(half.select(F.col("v").alias("u"), F.col("u").alias("v"), "s"))


def best_lists(edges: DataFrame, k: int) -> DataFrame:
    """The k nearest distinct neighbours of each vector. What a vector is offered is bounded by list lengths, so no list is long."""
    once = edges.groupBy("u", "v").agg(F.max("s").alias("s"))
    place = F.row_number().over(Window.partitionBy("u").orderBy(F.desc("s"), "v"))
    return once.withColumn("r", place).where(F.col("r") <= k).select("u", "v", "s")


def descend(scratch: Scratch, nodes: DataFrame, graph: DataFrame, k: int, turn: int) -> DataFrame:
    """One round: at each vector its neighbours (and a sample of those that list it) meet, and what is nearer is offered.

    A vector that many list takes a share of them such that about k are expected, so no meeting grows.
    """
    listed = scratch.keep(graph.groupBy(F.col("v").alias("w")).agg(F.count("*").alias("n")))
    worst = graph.groupBy("u").agg(F.count("*").alias("n"), F.min("s").alias("low"))
    limit = scratch.keep(worst.select(F.col("u").alias("m"), F.when(F.col("n") >= k, F.col("low")).otherwise(F.lit(FLOOR)).alias("limit")))
    members = graph.select(F.col("u").alias("w"), F.col("v").alias("m"))
    back = graph.select(F.col("v").alias("w"), F.col("u").alias("m")).join(listed, "w").where(unit("w", "m", seed=turn) * F.col("n") < k).select("w", "m")
    meet = scratch.keep(members.unionAll(back).unionAll(graph.select(F.col("u").alias("w"), F.col("u").alias("m"))).distinct())
    full = meet.join(nodes.select(F.col("u").alias("m"), "x"), "m").join(limit, "m", "left").select("w", "m", "x", F.coalesce("limit", F.lit(FLOOR)).alias("limit"))

    def local(key, b: pd.DataFrame) -> pd.DataFrame:
        x, m = _unit_rows(matrix(b["x"])), b["m"].to_numpy()
        s = x @ x.T
        np.fill_diagonal(s, -1)
        keep = min(k, len(m) - 1)
        if keep < 1:
            return pd.DataFrame({"u": m[:0], "v": m[:0], "s": s[:0, 0]})
        top = np.argpartition(-s, keep - 1, axis=1)[:, :keep]
        i = np.repeat(np.arange(len(m)), keep)
        j, near = top.ravel(), np.take_along_axis(s, top, 1).ravel()
        ok = near > np.repeat(b["limit"].to_numpy(), keep)
        return pd.DataFrame({"u": m[i[ok]], "v": m[j[ok]], "s": near[ok]})

    offered = full.groupBy("w").applyInPandas(local, "u long, v long, s double")
    out = scratch.keep(best_lists(graph.unionAll(offered), k))
    scratch.drop(listed, limit, meet)
    return out


def linked(scratch: Scratch, members: DataFrame) -> DataFrame:
    """(u, n): for (root, u, n, x) the vectors of the same root at LINK or nearer, copies counted, itself left out.

    Members of a root are dealt into blocks by hash, and each pair of blocks is one task: exact for a root of
    any size, and only sums leave a task. Components of middling size take several blocks too, so their pairs
    spread over tasks; a row is copied at most SPREAD times or once per BLOCK members.
    """
    blocks = F.greatest(F.ceil(F.count("*") / BLOCK), F.least(F.lit(SPREAD), F.ceil(F.count("*") / SMALL)))
    size = scratch.keep(members.groupBy("root").agg(blocks.cast("int").alias("nb")))
    dealt = members.join(size, "root").withColumn("b", F.pmod(F.xxhash64("u"), F.col("nb")).cast("int"))
    dealt = dealt.select("root", "u", "n", "x", "b", F.explode(F.sequence(F.lit(0), F.col("nb") - 1)).alias("o"))
    dealt = dealt.select("root", "u", "n", "x", "b", F.least("b", "o").alias("lo"), F.greatest("b", "o").alias("hi"))

    def count(key, b: pd.DataFrame) -> pd.DataFrame:
        x, n, block = _unit_rows(matrix(b["x"])), b["n"].to_numpy(), b["b"].to_numpy()
        near = x @ x.T >= LINK
        np.fill_diagonal(near, False)
        if key[1] != key[2]:
            near &= block[:, None] != block[None, :]
        return pd.DataFrame({"u": b["u"], "n": near @ n})

    return dealt.groupBy("root", "lo", "hi").applyInPandas(count, "u long, n long").groupBy("u").agg(F.sum("n").alias("links"))


def bridges(scratch: Scratch, graph: DataFrame, nodes: DataFrame, roots: DataFrame) -> DataFrame | None:
    """(a, b): a link between any two components that have one and whose ends' lists are all taken by nearer links.

    A vector with fewer than LAST links has a place for each of them, so only vectors with full lists are compared.
    Each component has a pivot and the widest angle from it; two can hold a link only if their pivots are no
    further apart than both angles and that of a link. Those that can meet block by block. None: nothing to join.
    """
    taken = graph.where(F.col("s") >= LINK).groupBy("u").count().where(F.col("count") >= LAST).select("u")
    full = scratch.keep(nodes.join(taken, "u").join(roots, F.col("u") == F.col("node")).select("root", "u", "x"))
    heads = full.groupBy("root").agg(F.min(F.struct("u", "x")).alias("p")).select("root", F.col("p.x").alias("p"))

    def spread(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            if len(b):
                cos = (_unit_rows(matrix(b["x"])) * _unit_rows(matrix(b["p"]))).sum(1)
                yield pd.DataFrame({"root": b["root"], "wide": np.arccos(np.clip(cos, -1, 1))})

    wide = full.join(heads, "root").select("root", "x", "p").mapInPandas(spread, "root long, wide double").groupBy("root").agg(F.max("wide").alias("wide"), F.ceil(F.count("*") / BLOCK).cast("int").alias("nb"))
    heads = scratch.keep(heads.join(wide, "root"))
    n = heads.count()
    if n < 2:
        return None
    blocks = -(-n // BLOCK)
    mine = F.pmod(F.xxhash64("root"), F.lit(blocks)).cast("int")
    dealt = heads.withColumn("b", mine).withColumn("o", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))))
    dealt = dealt.select("root", "p", "wide", "nb", "b", F.least("b", "o").alias("lo"), F.greatest("b", "o").alias("hi"))

    def close(key, b: pd.DataFrame) -> pd.DataFrame:
        x, w, block = _unit_rows(matrix(b["p"])), b["wide"].to_numpy(), b["b"].to_numpy()
        near = np.arccos(np.clip(x @ x.T, -1, 1)) <= w[:, None] + w[None, :] + np.arccos(LINK) + 1e-6
        near &= b["root"].to_numpy()[:, None] < b["root"].to_numpy()[None, :]
        if key[0] != key[1]:
            near &= block[:, None] != block[None, :]
        i, j = np.nonzero(near)
        root, nb = b["root"].to_numpy(), b["nb"].to_numpy()
        return pd.DataFrame({"ra": root[i], "rb": root[j], "na": nb[i], "nb": nb[j]})

    pairs = scratch.keep(dealt.groupBy("lo", "hi").applyInPandas(close, "ra long, rb long, na int, nb int"))
    dealt = full.withColumn("h", F.xxhash64("u"))
    left = dealt.join(pairs, F.col("root") == F.col("ra")).withColumn("i", F.pmod("h", F.col("na")).cast("int")).withColumn("j", F.explode(F.sequence(F.lit(0), F.col("nb") - 1)))
    right = dealt.join(pairs, F.col("root") == F.col("rb")).withColumn("j", F.pmod("h", F.col("nb")).cast("int")).withColumn("i", F.explode(F.sequence(F.lit(0), F.col("na") - 1)))
    meet = left.select("ra", "rb", "i", "j", "root", "u", "x").unionByName(right.select("ra", "rb", "i", "j", "root", "u", "x"))

    def nearest(key, b: pd.DataFrame) -> pd.DataFrame:
        x, u, first = _unit_rows(matrix(b["x"])), b["u"].to_numpy(), b["root"].to_numpy() == key[0]
        s = x[first] @ x[~first].T
        at = np.unravel_index(s.argmax(), s.shape) if s.size else None
        hit = at is not None and s[at] >= LINK
        return pd.DataFrame({"a": [u[first][at[0]]], "b": [u[~first][at[1]]]} if hit else {"a": u[:0], "b": u[:0]})

    return scratch.keep(meet.groupBy("ra", "rb", "i", "j").applyInPandas(nearest, "a long, b long"))


def audit(nodes: DataFrame, counts: DataFrame) -> float:
    """Share of the true links of AUDITED vectors (by hash) that `counts` (u, links) has; brute force over all vectors."""
    some = nodes.orderBy(F.xxhash64("u", F.lit(5)), "u").limit(AUDITED).select("u", "x").toPandas()
    if not len(some):
        return 1.0
    ids, held = some["u"].to_numpy(), _unit_rows(matrix(some["x"]))

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        total = np.zeros(len(ids), np.int64)
        for b in batches:
            if len(b):
                near = (held @ _unit_rows(matrix(b["x"])).T >= LINK) & (ids[:, None] != b["u"].to_numpy()[None, :])
                total += near @ b["n"].to_numpy()
        yield pd.DataFrame({"u": ids, "t": total})

    true = nodes.select("u", "n", "x").mapInPandas(run, "u long, t long").groupBy("u").agg(F.sum("t").alias("t"))
    have, all_ = true.join(counts, "u", "left").agg(F.sum(F.least("t", F.coalesce("links", F.lit(0)))), F.sum("t")).first()
    return have / all_ if all_ else 1.0


def link_vectors(vectors: DataFrame, orders: int = ORDERS) -> DataFrame:
    """(vec_id, n_links, component_id, kept, audited_recall) for each row of vec_id, embedding.

    Equal vectors form one node with a count. A neighbour graph over the nodes starts from random orders and is
    refined by neighbours of neighbours until few lists change; lists that are full of links are lengthened up to
    LAST, and components whose members' lists are still full are compared with each other (`bridges`).
    Edges at LINK or more give the components, inside which every link is counted exactly. A fixed number of
    vectors is audited by brute force, and the graph gets more orders while their recall falls short of ASKED; the last
    figure is a column of the result, and below LEAST there is no result but an error. Cosines are of doubles.

    Vectors that are null, zero, not finite or of an unusual length link with nothing: n_links 0, their own
    component. Repeated rows are vectors of their own that link. Empty table: no rows.
    """
    scratch = Scratch(vectors.sparkSession)
    length = usual_length(vectors)
    good = usable(F.col("embedding")) & (F.size("embedding") == length)
    base = scratch.keep(vectors.select("vec_id", F.when(good, F.col("embedding").cast("array<double>")).alias("x"), F.monotonically_increasing_id().alias("row")))
    nodes = scratch.keep(base.where("x IS NOT NULL").groupBy("x").agg(F.min("row").alias("u"), F.count("*").alias("n"), F.min("vec_id").alias("low")))
    graph, turn = None, 0
    for attempt in range(4):
        fresh = start(nodes, length, orders, 100 + attempt) if length else start(nodes, 1, 1, 0)
        k = FIRST
        graph = scratch.keep(best_lists(fresh if graph is None else graph.unionAll(fresh), k if attempt == 0 else LAST))
        while True:
            before = None
            for _ in range(ROUNDS):
                turn += 1
                graph = descend(scratch, nodes, graph, k, turn)
                now = tuple(graph.agg(F.count("*"), F.coalesce(F.sum("s"), F.lit(0.0))).first())
                if before and now[0] <= before[0] * 1.001 and now[1] <= before[1] * 1.001:
                    break
                before = now
            full = graph.where(F.col("s") >= LINK).groupBy("u").count().where(F.col("count") >= k)
            if k >= LAST or full.isEmpty():
                break
            k *= 2
        links = graph.where(F.col("s") >= LINK).select(F.col("u").alias("a"), F.col("v").alias("b"))
        roots = scratch.keep(components(scratch, links))
        more = None if full.isEmpty() else bridges(scratch, graph, nodes, roots)
        if more is not None and not more.isEmpty():
            roots = scratch.keep(components(scratch, links.unionAll(more)))
        counts = scratch.keep(linked(scratch, nodes.join(roots, F.col("u") == F.col("node")).select("root", "u", "n", "x")))
        recall = audit(nodes, counts)
        if recall >= ASKED:
            break
    if recall < LEAST:
        raise RuntimeError(f"the neighbour graph has {recall:.3f} of the audited links; more orders or longer lists are needed")
    of = nodes.select("u", "n", "low", "x").join(roots, F.col("u") == F.col("node"), "left").join(counts, "u", "left")
    of = scratch.keep(of.select("x", F.coalesce("root", "u").alias("root"), (F.coalesce("links", F.lit(0)) + F.col("n") - 1).alias("links"), "low"))
    lows = scratch.keep(of.groupBy("root").agg(F.min("low").alias("component_id")))
    of = of.join(lows, "root").select(F.col("x").alias("__x"), "links", "component_id")
    out = base.join(of, F.col("x") == F.col("__x"), "left")
    comp = F.coalesce("component_id", "vec_id")
    return out.select("vec_id", F.coalesce("links", F.lit(0)).cast("long").alias("n_links"), comp.alias("component_id"), (F.col("vec_id") == comp).alias("kept"), F.lit(recall).alias("audited_recall"))
