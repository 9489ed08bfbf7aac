"""Quality by importance resampling: hashed n-gram models of good and of raw text, Gumbel top-k."""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Scratch, WordHash, mixed, settle, unit, words_of
from .ranking import take_in_order

#: Buckets of each model; most labelled texts that teach the target model and say how many are good.
DIMS, LABELLED = 1 << 14, 12_000
#: N-grams of the stretch that a weight is for, and least n-grams that a text is taken to have.
PASSAGE, SHORTEST = 200, 20


def counts(text: str | None, cache: WordHash) -> np.ndarray:
    """Counts of a whole text's n-grams by bucket: byte 3-grams, words, word pairs; pairs of one word twice are one kind of pair with a bucket of its own."""
    out = np.zeros(DIMS, np.int64)
    if not text:
        return out
    size, raw = DIMS // 4, np.frombuffer(text.encode("utf-8", "surrogatepass"), np.uint8)
    for at in range(0, len(raw), 1 << 20):
        a = raw[at : at + (1 << 20) + 2].astype(np.uint32)
        g = (a[:-2] * np.uint32(66049) + a[1:-1] * np.uint32(257) + a[2:]) * np.uint32(0x9E3779B1)
        out[: 2 * size] += np.bincount(g >> np.uint32(19), minlength=2 * size)
    h = cache.array(words_of(text))
    out[2 * size : 3 * size] += np.bincount((h % np.uint64(size)).astype(np.int64), minlength=size)
    if len(h) > 1:
        again = h[1:] == h[:-1]
        pair = (mixed(h[:-1]) + h[1:]) % np.uint64(size - 1)
        out[3 * size :] += np.bincount(np.where(again, size - 1, pair.astype(np.int64)), minlength=size)
    return out


def log_ratio(target: np.ndarray, raw: np.ndarray) -> np.ndarray:
    """Per bucket log p_target - log p_raw, each model smoothed and normalised within its kind of n-gram."""
    parts, q = [], DIMS // 4
    for lo, hi in ((0, 2 * q), (2 * q, 3 * q), (3 * q, DIMS)):
        t, r = target[lo:hi] + 0.5, raw[lo:hi] + 0.5
        parts.append(np.log(t / t.sum()) - np.log(r / r.sum()))
    return np.concatenate(parts)


def _batched(df: DataFrame, fn, schema: str) -> DataFrame:
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        cache = WordHash()
        for b in batches:
            yield fn(b, cache)
        cache.clear()
        settle()

    return df.mapInPandas(run, schema)


def _total(texts: DataFrame) -> np.ndarray:
    """Sum of counts over all texts; each task sends one row per bucket that it met."""
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        cache, total = WordHash(), np.zeros(DIMS, np.int64)
        for b in batches:
            for t in b["text"]:
                total += counts(t, cache)
        cache.clear()
        settle()
        at = np.flatnonzero(total)
        yield pd.DataFrame({"k": at, "n": total[at]})

    got = texts.select("text").mapInPandas(run, "k long, n long").groupBy("k").agg(F.sum("n").alias("n")).toPandas()
    out = np.zeros(DIMS, np.int64)
    out[got["k"]] = got["n"]
    return out


def cut_between(s: np.ndarray, y: np.ndarray) -> float:
    """The weight that tells most labelled rows apart: good ones at or above it, bad ones below, half way between two rows."""
    order = np.argsort(s, kind="stable")
    s, y = s[order], y[order]
    wrong = np.append(0, np.cumsum(y)) + (len(y) - y.sum() - np.append(0, np.cumsum(1 - y)))
    wrong[1:-1][s[1:] == s[:-1]] = len(y) + 1
    i = int(wrong.argmin())
    return float(s[0] - 1 if i == 0 else s[-1] + 1 if i == len(s) else (s[i - 1] + s[i]) / 2)


def resample(docs: DataFrame, labels: DataFrame, carry: list[str] | None = None, keep: float | None = None, seed: int = 23) -> DataFrame:
    """Weigh every document by how much likelier the model of good text makes it than the model of raw text, and keep k by Gumbel top-k.

    docs: doc_id, text and others (`carry` names those handed through as struct `doc`; default all). labels:
    doc_id, quality (a document with several labels counts as bad if one says so). The target model comes from
    at most LABELLED labelled texts, chosen by hash; the raw model from all texts. A document's log weight is
    log p_target - log p_raw over all its n-grams, for a stretch of PASSAGE of them, so that texts of any length
    compare (long texts hold more n-grams that no labelled text has; a plain sum would take them for bad); with Gumbel noise from a hash of id and
    text the k largest sums are a sample without replacement in proportion to the weights.
    k: `keep` times the rows, else the number of documents on the good side of the weight that tells most labelled
    rows apart; labels say how many, the weights which.

    Returns doc, doc_id, log_weight, gumbel_key, selected. Null or blank text: no evidence, log weight 0. Equal keys are
    taken by id. Rows without an id draw noise of their own. Without labels of both kinds nothing is known and all is kept.
    """
    scratch = Scratch(docs.sparkSession)
    names = docs.columns if carry is None else carry
    marks = (
        labels.where("quality IS NOT NULL AND doc_id IS NOT NULL").groupBy("doc_id").agg(F.min("quality").alias("__q"))
        .orderBy(F.xxhash64(F.col("doc_id"), F.lit(3)), "doc_id").limit(LABELLED).select(F.col("doc_id").alias("__id"), "__q")
    )
    seen = scratch.keep(docs.select("doc_id", "text").join(F.broadcast(marks), F.col("doc_id") == F.col("__id")).select("text", "__q"))
    raw, target = _total(docs), _total(seen.where("__q = 1"))
    ratio = docs.sparkSession.sparkContext.broadcast(log_ratio(target, raw).astype(np.float32))

    def weight(text: str | None, cache: WordHash) -> float:
        c = counts(text, cache)
        return PASSAGE * float(c @ ratio.value) / max(int(c.sum()), SHORTEST)

    fitted = _batched(seen, lambda b, cache: pd.DataFrame({"s": [weight(t, cache) for t in b["text"]], "y": b["__q"]}), "s double, y double").toPandas().sort_values(["s", "y"])
    sure = len(set(fitted["y"] > 0)) > 1
    cut = cut_between(fitted["s"].to_numpy(), (fitted["y"].to_numpy() > 0).astype(np.int64)) if sure else 0.0

    @F.pandas_udf("double")
    def weights(parts: Iterator[pd.Series]) -> Iterator[pd.Series]:
        cache = WordHash()
        for texts in parts:
            yield pd.Series([weight(t, cache) for t in texts], dtype=float)
        cache.clear()
        settle()

    rows = docs.select(
        "doc_id", F.monotonically_increasing_id().alias("__row"), F.xxhash64("text").alias("__h"), weights("text").alias("log_weight"),
        *([F.struct(*[F.col(f"`{c}`") for c in names]).alias("doc")] if names else []),
    )
    u = unit("doc_id", "__h", F.when(F.col("doc_id").isNull(), F.col("__row")), seed=seed)
    rows = scratch.keep(rows.withColumn("gumbel_key", F.col("log_weight") - F.log(-F.log(u))))
    scratch.drop(seen)
    n, good = rows.agg(F.count("*"), F.sum((F.col("log_weight") >= cut).cast("long"))).first()
    k = round(keep * n) if keep is not None else good if sure else n
    columns = [c for c in ("doc", "doc_id", "log_weight", "gumbel_key") if c in rows.columns]
    ranked = rows.select(
        *columns, F.lit("all").alias("__g"), (0.5 - F.atan((F.col("gumbel_key") - cut) / 50) / math.pi).alias("__z"), F.struct("doc_id", "__row").alias("__tie"),
        F.lit(1).cast("long").alias("__a"), F.lit(k or 0).cast("long").alias("__b"), F.lit(n).cast("long").alias("__n"),
    )
    return take_in_order(scratch, ranked).select(*columns, F.col("__taken").alias("selected"))
