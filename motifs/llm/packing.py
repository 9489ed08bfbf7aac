"""Packing token sequences by cutting-stock column generation over a histogram of piece lengths."""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import Scratch, settle
from .wordpieces import WordIds

#: Tokens of a sequence, id that ends a document, longest remainder kept in one piece, grid of longer pieces.
LENGTH, END, WHOLE, GRID = 4096, 2, 256, 64
#: Pieces that one shard of the ranking holds on average, and fewest shards; bytes of text encoded at a time.
PER_SHARD, SHARDS, SLICE = 20_000, 256, 1 << 21


def _in_slices(batch: pa.RecordBatch, column: str, most: int) -> Iterator[pa.RecordBatch]:
    """A batch in slices whose texts have about `most` bytes together, at least one row each."""
    size = pc.fill_null(pc.binary_length(batch[column]), 0).to_numpy(zero_copy_only=False).astype(np.int64)
    at = np.append(np.flatnonzero(np.diff(np.cumsum(size) // most, prepend=-1)), len(size))
    for a, b in zip(at[:-1].tolist(), at[1:].tolist(), strict=True):
        yield batch.slice(a, b - a)


def cut(n: int) -> list[tuple[int, int]]:
    """(start, length) of the pieces of a document of n tokens: full sequences, then the rest, whole if short, else on the grid with a tail."""
    pieces = [(s, LENGTH) for s in range(0, n - n % LENGTH, LENGTH)]
    start, rest = n - n % LENGTH, n % LENGTH
    if rest > WHOLE and rest % GRID:
        body = rest - rest % GRID
        return [*pieces, (start, body), (start + body, rest - body)]
    return [*pieces, (start, rest)] if rest else pieces


def best_values(sizes: np.ndarray, worth: np.ndarray, room: int) -> np.ndarray:
    """Most worth of a multiset of sizes (rising) for every room up to `room`: size by size, with 1, 2, 4 ... more copies at a time."""
    best = np.zeros(room + 1)
    for s, v in zip(sizes.tolist(), worth.tolist(), strict=True):
        if v > best[s] + 1e-12:  # else smaller ones that fit in its place are worth as much
            n = 1
            while n * s <= room:
                np.maximum(best[n * s :], best[: room + 1 - n * s] + n * v, out=best[n * s :])
                n *= 2
    return best


def _trace(best: np.ndarray, sizes: np.ndarray, worth: np.ndarray, room: int) -> np.ndarray:
    """Counts of a multiset that has the worth best[room]."""
    counts = np.zeros(len(sizes), np.int64)
    while best[room] > 1e-12:
        fits = np.flatnonzero(sizes <= room)
        got = best[room - sizes[fits]] + worth[fits]
        i = int(got.argmax())
        if got[i] >= best[room] - 1e-10:
            s, v = int(sizes[fits[i]]), worth[fits[i]]
            k = np.arange(1, room // s + 1)
            n = int(np.argmax(np.append(best[room - k * s] + k * v < best[room] - 1e-10, True)))
            counts[fits[i]] += n
            room -= n * s
        else:
            room = int(np.searchsorted(best[: room + 1], best[room] - 1e-10))
    return counts


def best_patterns(sizes: np.ndarray, worth: np.ndarray, room: int, most: int = 12) -> list[np.ndarray]:
    """Unbounded knapsack by dynamic programming: the most valuable multiset of sizes that fits the room, then the best that hold some other size."""
    best = best_values(sizes, worth, room)
    out = [_trace(best, sizes, worth, room)]
    for i in np.argsort(-(best[room - sizes] + worth), kind="stable").tolist():
        if len(out) >= most:
            break
        if not any(x[i] for x in out):
            out.append(_trace(best, sizes, worth, room - int(sizes[i])))
            out[-1][i] += 1
    return out


def cutting_stock(sizes: np.ndarray, demand: np.ndarray, room: int = LENGTH, gap: float = 1e-3, most: int = 4000) -> list[tuple[np.ndarray, int]]:
    """Patterns (counts per size) with multiplicities that together hold exactly `demand` pieces of each size.

    Linear program: fewest sequences that cover the demand. Columns are patterns; the simplex basis starts with
    one size per pattern, a knapsack over the dual prices finds columns to enter, and the loop ends when no
    pattern is worth more than 1 + gap (then the bound by scaled duals proves the plan within that gap). Whole
    parts of the solution are taken; the few pieces left (fewer than a pattern holds, times the sizes, however
    large the demand) are placed largest first.
    """
    m, left, out = len(sizes), demand.astype(np.int64).copy(), []
    if m:
        basis = np.diag((room // sizes).astype(float))
        inverse, x = np.diag(1 / np.diag(basis)), demand / np.diag(basis)
        pool = np.zeros((0, m))
        for _ in range(most):
            duals = inverse.sum(0)
            if not len(pool) or (pool @ duals).max() <= 1 + gap:
                pool = np.array(best_patterns(sizes, duals, room), float)
                if (pool @ duals).max() <= 1 + gap:
                    break
            column = pool[int((pool @ duals).argmax())]
            d = (inverse * column).sum(1)
            with np.errstate(divide="ignore", invalid="ignore"):
                ratio = np.where(d > 1e-9, x / d, np.inf)
            r = int(ratio.argmin())
            basis[:, r] = column
            row = inverse[r] / d[r]
            inverse -= np.outer(d, row)
            inverse[r] = row
            x = np.maximum((inverse * demand).sum(1), 0)
        for column, times in zip(np.rint(basis.T).astype(np.int64), np.floor(x + 1e-9).astype(np.int64), strict=True):
            used = column > 0
            times = min([int(times), *(left[used] // column[used]).tolist()])
            if times > 0:
                out.append((column, times))
                left = left - times * column
    order = np.argsort(-sizes)
    while left.any():
        column, space = np.zeros(m, np.int64), room
        for i in order:
            if left[i] and sizes[i] <= space:
                column[i] = min(left[i], space // sizes[i])
                space -= column[i] * sizes[i]
        used = column > 0
        times = int((left[used] // column[used]).min())
        out.append((column, times))
        left = left - times * column
    return out


def slots(sizes: np.ndarray, plan: list[tuple[np.ndarray, int]]) -> dict[int, np.ndarray]:
    """Per size: rows (first rank, pieces per sequence, first sequence, offset), by rising first rank."""
    rows: dict[int, list] = {int(s): [] for s in sizes}
    ranks, first = np.zeros(len(sizes), np.int64), 0
    for column, times in plan:
        offset = 0
        for i in np.flatnonzero(column):
            rows[int(sizes[i])].append((ranks[i], column[i], first, offset))
            ranks[i] += column[i] * times
            offset += int(column[i] * sizes[i])
        first += times
    return {s: np.array(r, np.int64).reshape(-1, 4) for s, r in rows.items()}


def pack(docs: DataFrame, tokenizer: str, carry: list[str] | None = None, with_ids: bool = False) -> DataFrame:
    """Place every token of every document in sequences of at most LENGTH tokens.

    docs: doc_id, text and others (`carry` names those handed through as struct `doc`; default none).
    tokenizer: path of a tokenizer file that drops white space. Returns one row per piece: doc_id, start,
    length, ids_crc32, doc_tokens, sequence_id, offset (and ids, little-endian unsigned 32-bit, if asked for).

    Lengths of pieces are few by construction, so their histogram (at most WHOLE + LENGTH/GRID rows) reaches the
    driver at any scale. The plan says how many sequences follow each pattern; the piece of rank r among those
    of its length finds its sequence and offset by arithmetic. Ranks come from counts per shard and length,
    summed over shards, so no length, however common, meets in one task.

    Null or blank text: the end id alone. Repeated rows are packed each. Empty table: no rows.
    """
    scratch, names = Scratch(docs.sparkSession), carry or []
    here = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text", F.monotonically_increasing_id().alias("row"), *([F.struct(*[F.col(f"`{c}`") for c in names]).alias("doc")] if names else []))
    extra = [*(["ids binary"] if with_ids else []), *([f"doc {here.schema['doc'].dataType.simpleString()}"] if names else [])]

    def pieces(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words = WordIds(tokenizer)
        for batch in batches:
            for b in _in_slices(batch, "text", SLICE):
                ids, ends = words.encode(b["text"], END)
                ids, rows, at, a = ids.astype("<u4", copy=False), [], [], 0
                for k, e in enumerate(ends.tolist()):
                    for s, n in cut(e - a):
                        raw = ids[a + s : a + s + n].tobytes()
                        rows.append((s, n, zlib.crc32(raw), e - a, *([raw] if with_ids else [])))
                        at.append(k)
                    a = e
                at = pa.array(at, pa.int32())
                columns = [pa.array(c, pa.int64()) if i < 4 else pa.array(c, pa.binary()) for i, c in enumerate(zip(*rows, strict=True))]
                yield pa.RecordBatch.from_arrays(
                    [b[c].take(at) for c in ("doc_id", "row")] + columns + ([b["doc"].take(at)] if names else []),
                    ["doc_id", "row", "start", "length", "ids_crc32", "doc_tokens", *(["ids"] if with_ids else []), *(["doc"] if names else [])],
                )
            del b, ids, rows, at, columns
            settle()

    schema = ", ".join(["doc_id long, row long, start long, length long, ids_crc32 long, doc_tokens long", *extra])
    cutting = scratch.keep(here.mapInArrow(pieces, schema))
    histogram = cutting.groupBy("length").agg(F.count("*").alias("n")).toPandas().sort_values("length")
    shards = max(SHARDS, int(histogram["n"].sum()) // PER_SHARD + 1)
    sizes = histogram["length"].to_numpy().astype(np.int64)
    full = sizes == LENGTH
    plan = cutting_stock(sizes[~full], histogram["n"].to_numpy()[~full].astype(np.int64)) if (~full).any() else []
    plan = [(np.append(c, np.zeros(int(full.any()), np.int64)), t) for c, t in plan]
    if full.any():
        plan.append(((sizes == LENGTH).astype(np.int64), int(histogram["n"].to_numpy()[full][0])))
    where = docs.sparkSession.sparkContext.broadcast(slots(sizes, plan))

    dealt = cutting.withColumn("shard", F.pmod(F.xxhash64("row", "start"), F.lit(shards)).cast("int"))
    counts = dealt.groupBy("shard", "length").agg(F.count("*").alias("n"))
    before = Window.partitionBy("length").orderBy("shard").rowsBetween(Window.unboundedPreceding, -1)
    bases = scratch.keep(counts.select("shard", "length", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("base")))
    order = Window.partitionBy("shard", "length").orderBy("row", "start")
    ranked = dealt.withColumn("r", F.row_number().over(order) - 1).join(bases, ["shard", "length"]).withColumn("rank", F.col("base") + F.col("r"))
    columns = ["doc_id", "start", "length", "ids_crc32", "doc_tokens", *(["ids"] if with_ids else []), *(["doc"] if names else [])]

    def place(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            size, rank = b["length"].to_numpy(), b["rank"].to_numpy()
            sequence, offset = np.zeros(len(b), np.int64), np.zeros(len(b), np.int64)
            for s in np.unique(size):
                mine, table = size == s, where.value[int(s)]
                row = table[np.searchsorted(table[:, 0], rank[mine], side="right") - 1]
                k = rank[mine] - row[:, 0]
                sequence[mine] = row[:, 2] + k // row[:, 1]
                offset[mine] = row[:, 3] + k % row[:, 1] * s
            yield b[columns].assign(sequence_id=sequence, offset=offset)

    schema = ", ".join(["doc_id long, start long, length long, ids_crc32 long, doc_tokens long", *extra, "sequence_id long, offset long"])
    return ranked.select(*columns, "rank").mapInPandas(place, schema)
