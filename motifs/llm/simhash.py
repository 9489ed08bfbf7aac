"""SimHash near-duplicates: fingerprints, and links by a Gray-ordered hierarchical index over bit patterns."""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Scratch, components, settle, words_of

#: Words of a shingle, hash seed, differing bits that still link, most fingerprints one task compares with themselves.
SHINGLE, SEED, NEAR, BLOCK = 4, 42, 4, 8192
#: Children of an upper node, and pairs of nodes opened at once.
FAN, PAIRS = 16, 1 << 18


def fingerprint(text: str | None) -> int:
    """64 bits; each set where over half of the shingles' hashes set it. 0 without words."""
    words = [w.lower() for w in words_of(text)]
    if not words:
        return 0
    line = b" ".join(words)
    if len(words) < SHINGLE:
        hashes = np.array([xxhash.xxh64_intdigest(line, SEED)], np.uint64)
    else:
        ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1) - 1
        starts = np.concatenate([[0], ends[:-1] + 1])
        h = xxhash.xxh64_intdigest
        spans = zip(starts[: len(words) - SHINGLE + 1].tolist(), ends[SHINGLE - 1 :].tolist(), strict=True)
        hashes = np.fromiter((h(line[s:e], SEED) for s, e in spans), np.uint64, len(words) - SHINGLE + 1)
    ones = np.zeros(64, np.int64)
    for at in range(0, len(hashes), 1 << 15):
        part = hashes[at : at + (1 << 15)].astype("<u8").view(np.uint8).reshape(-1, 8)
        ones += np.unpackbits(part, axis=1, bitorder="little").sum(0, dtype=np.int64)
    return int(np.packbits((2 * ones > len(hashes)).astype(np.uint8), bitorder="little").view("<u8")[0])


def _fingerprints(texts: pd.Series) -> pd.Series:
    """Fingerprints as signed numbers; only texts go to Python, all else stays in the JVM."""
    out = pd.Series(np.array([fingerprint(t) for t in texts], np.uint64).view(np.int64))
    settle()
    return out


def gray_rank(x: np.ndarray) -> np.ndarray:
    """Place of each 64-bit pattern in Gray-code order."""
    for s in (1, 2, 4, 8, 16, 32):
        x = x ^ (x >> np.uint64(s))
    return x


class GrayIndex:
    """Fingerprints of many groups in Gray order under nodes that hold the bits their members share (mask and pattern).

    A node has up to FAN children that follow each other in Gray order; the top node of a group holds all of it, be
    it two prints or thousands. A pair of nodes is opened only while the differences accumulated on bits that both
    share stay within the radius; a whole group of pairs falls with the first node pair that exceeds it. Prints are
    compared nowhere else: `opened` counts pairs of nodes, `pruned` those that fell, `compared` pairs of prints.
    """

    def __init__(self, prints: np.ndarray, group: np.ndarray | None = None):
        group = np.zeros(len(prints), np.int64) if group is None else group
        self.order = np.lexsort((gray_rank(prints), group))
        pattern, at = prints[self.order], group[self.order]
        mask = np.full(len(pattern), ~np.uint64(0))
        self.levels = [(pattern, mask, np.zeros(0, np.int64), np.zeros(0, np.int64))]
        self.opened = self.pruned = self.compared = 0
        while len(at) and (at[1:] == at[:-1]).any():
            new = np.flatnonzero(np.append(True, at[1:] != at[:-1]))
            place = np.arange(len(at)) - np.repeat(new, np.diff(np.append(new, len(at))))
            starts = np.flatnonzero(place % FAN == 0)
            many = np.diff(np.append(starts, len(at)))
            first = pattern[starts]
            shared = ~np.bitwise_or.reduceat((pattern ^ np.repeat(first, many)) | ~mask, starts)
            pattern, mask, at = first & shared, shared, at[starts]
            self.levels.append((pattern, mask, starts, many))

    def pairs(self, near: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """Index pairs (in the given order of fingerprints) of one group within `near` bits, each once, in blocks."""
        top = len(self.levels) - 1
        roots = np.arange(len(self.levels[top][0]))
        todo = [(top, roots, roots)] if top else []
        while todo:
            level, i, j = todo.pop()
            _, _, starts, many = self.levels[level]
            n = many[i] * many[j]
            if len(i) > 1 and n.sum() > PAIRS:
                half = len(i) // 2
                todo += [(level, i[half:], j[half:]), (level, i[:half], j[:half])]
                continue
            self.opened += len(i)
            which = np.repeat(np.arange(len(i)), n)
            k = np.arange(len(which)) - np.repeat(np.cumsum(n) - n, n)
            a, b = starts[i][which] + k // many[j][which], starts[j][which] + k % many[j][which]
            real = (a < b) if level == 1 else (a <= b)
            a, b = a[real], b[real]
            pattern, mask, _, _ = self.levels[level - 1]
            close = np.bitwise_count((pattern[a] ^ pattern[b]) & mask[a] & mask[b]) <= near
            if level == 1:
                self.compared += len(a)
                if close.any():
                    yield self.order[a[close]], self.order[b[close]]
            else:
                self.pruned += len(a) - int(close.sum())
                if close.any():
                    todo.append((level - 1, a[close], b[close]))


def local_links(prints: np.ndarray, ids: np.ndarray, near: int, group: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """A forest (each id to the smallest id of its local component) over all pairs of a group within `near` bits."""
    order = np.argsort(ids, kind="stable")
    prints, ids, group = prints[order], ids[order], None if group is None else group[order]
    root = np.arange(len(ids))
    for a, b in GrayIndex(prints, group).pairs(near):
        while True:
            low = np.minimum(root[a], root[b])
            if (root[a] == low).all() and (root[b] == low).all():
                break
            np.minimum.at(root, root[a], low)
            np.minimum.at(root, root[b], low)
            while (root != root[root]).any():
                root = root[root]
    moved = np.flatnonzero(root != np.arange(len(ids)))
    return ids[moved], ids[root[moved]]


def _grouped(batches: Iterator[pd.DataFrame], key: str) -> Iterator[pd.DataFrame]:
    """Batches cut so that the rows of one key, which follow each other, stay together."""
    rest = None
    for b in batches:
        b = b if rest is None else pd.concat([rest, b], ignore_index=True)
        last = b[key].to_numpy()[-1:]
        cut = int(np.searchsorted(b[key].to_numpy(), last[0])) if len(last) else 0
        if cut:
            yield b.iloc[:cut]
        rest = b.iloc[cut:]
    if rest is not None and len(rest):
        yield rest


def _link_groups(near: int):
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in _grouped(batches, "k"):
            k, f = b["k"].to_numpy(), b["f"].to_numpy().astype(np.int64)
            same = k[1:] == k[:-1]
            some = np.append(same, False) | np.append(False, same)  # a print alone with its key has no pair there
            u, v = local_links(f[some].view(np.uint64), f[some], near, k[some])
            yield pd.DataFrame({"a": u, "b": v})
        settle()

    return run


def similar(scratch: Scratch, prints: DataFrame, near: int = NEAR, block: int = BLOCK) -> DataFrame:
    """(a, b): links that join all pairs of `prints` (f: distinct fingerprints) within `near` bits.

    The 64 bits are cut into near + 2 runs; two prints within `near` bits agree on at least two runs, so each
    print goes to one group per pair of runs, keyed by its bits there, and every group is joined with itself
    through a GrayIndex that orders the prints of all groups of a task. Groups over `block` rows are dealt into blocks by hash, and each pair of blocks is a
    group of its own, so no task holds more than two blocks of a key.
    """
    cuts = np.linspace(0, 64, near + 3).astype(int)
    runs = [((1 << int(hi)) - 1) ^ ((1 << int(lo)) - 1) for lo, hi in zip(cuts[:-1], cuts[1:], strict=True)]
    masks = [(x | y) - (1 << 64) if (x | y) >= 1 << 63 else x | y for x, y in combinations(runs, 2)]
    keys = F.array(*[F.xxhash64(F.lit(i), F.col("f").bitwiseAND(F.lit(m))) for i, m in enumerate(masks)])
    rows = prints.select("f", F.explode(keys).alias("k"))
    large = scratch.keep(rows.groupBy("k").agg(F.count("*").alias("n")).where(F.col("n") > block))
    if large.isEmpty():
        dealt = rows
    else:
        blocks = F.ceil(F.col("n") / block).cast("int")
        mine = F.pmod(F.xxhash64("f", F.lit(7)), blocks).cast("int")
        other = F.explode(F.sequence(F.lit(0), blocks - 1))
        spread = rows.join(large, "k", "left").withColumn("mine", F.coalesce(mine, F.lit(0))).withColumn("n", F.coalesce("n", F.lit(1)))
        dealt = spread.select("f", "k", "mine", "n", other.alias("other")).select(
            "f", F.when(F.col("n") <= block, F.col("k")).otherwise(F.xxhash64("k", F.least("mine", "other"), F.greatest("mine", "other"))).alias("k"),
        )
    tasks = dealt.repartition("k").sortWithinPartitions("k")
    return tasks.mapInPandas(_link_groups(near), "a long, b long")


def near_duplicates(docs: DataFrame, carry: list[str] | None = None, near: int = NEAR, block: int = BLOCK) -> DataFrame:
    """Fingerprint of each document and the component it falls into.

    docs: doc_id, text and others (`carry` names those handed through as struct `doc`; default all). Returns
    doc, doc_id, fingerprint (16 hex digits), component_id (the smallest doc_id reachable through fingerprints
    that differ in at most `near` bits), row, group (smallest fingerprint of the component, as a signed number).
    Components are of fingerprints, so copies cost nothing.

    Null or blank text: fingerprint 0, linked like any other. Repeated rows each come back. Null doc_id: the
    row's fingerprint links like any other, also as a bridge; the component's id comes from the ids there are,
    null if there is none. Empty table: no rows.
    """
    scratch = Scratch(docs.sparkSession)
    names = docs.columns if carry is None else carry
    marked = scratch.keep(docs.select(
        "doc_id", F.monotonically_increasing_id().alias("row"), F.pandas_udf(_fingerprints, "long")("text").alias("f"),
        *([F.struct(*[F.col(f"`{c}`") for c in names]).alias("doc")] if names else []),
    ))
    prints = scratch.keep(marked.groupBy("f").agg(F.min("doc_id").alias("r")))
    roots = components(scratch, similar(scratch, prints.select("f"), near, block))
    of = scratch.keep(prints.join(roots, F.col("f") == F.col("node"), "left").select(F.col("f").alias("__f"), F.coalesce("root", "f").alias("group"), "r"))
    least = of.groupBy("group").agg(F.min("r").alias("component_id"))
    of = scratch.keep(of.drop("r").join(least, "group"))
    out = marked.join(of, F.col("f") == F.col("__f"))
    return out.select(*(["doc"] if names else []), "doc_id", F.lower(F.lpad(F.hex("f"), 16, "0")).alias("fingerprint"), "component_id", "row", "group")


def one_of_each(docs: DataFrame, **options) -> DataFrame:
    """The documents, one of each component: that of the smallest id; of repeated ids, or where no member has an id, one row."""
    scratch = Scratch(docs.sparkSession)
    marked = near_duplicates(docs, **options)
    first = marked.where(F.col("component_id").isNull() | (F.col("doc_id") == F.col("component_id")))
    again = scratch.keep(first.groupBy(F.col("group").alias("__g")).agg(F.count("*").alias("__n"), F.min("row").alias("__first")).where("__n > 1").drop("__n"))
    return first.join(again, F.col("group") == F.col("__g"), "left").where("__first IS NULL OR row = __first").select("doc.*")
