"""Mixing sources to target weights by Pareto order sampling (DataFrame functions only)."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import WORD, Scratch, unit
from .ranking import take_in_order

#: Weights by place of the source in code-point order, repeating; the most copies of a document.
WEIGHTS, MOST = (5, 2, 1), 3
#: Power of a document's length by which its inclusion odds fall, and halvings in the search for a source's odds.
TILT, HALVINGS = 0.5, 60


def source_targets(sizes: DataFrame, weights: tuple[int, ...] = WEIGHTS, most: int = MOST) -> DataFrame:
    """(__source, source_size, target) for rows (__source, __size).

    Sources share the total size by weight; none gets more than `most` times its size, the excess goes to the
    others by weight. The fixed point is found by filling: sources in order of the level at which they
    saturate, the first that does not saturate sets the level for it and all after it. One row per source.
    """
    per = sizes.groupBy("__source").agg(F.sum("__size").alias("source_size"), F.count("*").alias("__n"))
    place = F.row_number().over(Window.orderBy(F.col("__source").isNull(), "__source")) - 1
    weight = F.element_at(F.array(*[F.lit(float(x)) for x in weights]), (place % len(weights)).cast("int") + 1)
    per = per.withColumn("__w", weight).withColumn("__cap", F.col("source_size") * F.lit(float(most)))
    per = per.withColumn("__level", F.col("__cap") / F.col("__w"))
    order = Window.orderBy("__level", F.col("__source").isNull(), "__source")
    everything = Window.partitionBy()
    above = order.rowsBetween(Window.unboundedPreceding, -1)
    per = (
        per.withColumn("__left", F.sum(F.col("source_size").cast("double")).over(everything) - F.coalesce(F.sum("__cap").over(above), F.lit(0.0)))
        .withColumn("__rest", F.sum("__w").over(everything) - F.coalesce(F.sum("__w").over(above), F.lit(0.0)))
        .withColumn("__fill", F.col("__left") / F.col("__rest"))
        .withColumn("__open", F.col("__fill") <= F.col("__level"))
        .withColumn("__at", F.min(F.when(F.col("__open"), F.struct("__level", "__fill"))).over(everything))
    )
    target = F.when(F.col("__at").isNull() | (F.col("__level") < F.col("__at.__level")), F.col("__cap")).otherwise(
        F.least(F.col("__cap"), F.col("__at.__fill") * F.col("__w"))
    )
    return per.select("__source", "source_size", "__n", target.alias("target"))


def _length_odds(size):
    """Log odds that a document's length adds: its length to the power of -TILT, by powers of two."""
    return F.floor(F.log2(F.greatest(size, F.lit(1)))) * F.lit(-TILT * math.log(2))


def inclusion_odds(base: DataFrame, targets: DataFrame, most: int = MOST) -> DataFrame:
    """(__s, source_size, target, __n, __whole, __words, __level) per source.

    __whole copies of every document are certain; __words of the target are left for the draw. A document's log
    inclusion odds are __level plus what its length adds; the level is the one at which the expected words are
    __words, found by halving over the source's sums per power of two of the length (some thirty numbers).
    """
    sums = base.groupBy("__source", _length_odds(F.col("__size")).alias("o")).agg(F.sum("__size").alias("w"))
    lists = sums.groupBy("__source").agg(F.collect_list(F.struct("o", "w")).alias("__sums")).withColumnRenamed("__source", "__s")
    per = targets.join(lists, F.col("__source").eqNullSafe(F.col("__s"))).drop("__source")
    rate = F.when(F.col("source_size") > 0, F.col("target") / F.col("source_size")).otherwise(F.lit(0.0))
    per = per.withColumn("__whole", F.least(F.floor(rate), F.lit(most)))
    per = per.withColumn("__words", F.greatest(F.round(F.col("target") - F.col("__whole") * F.col("source_size")), F.lit(0)).cast("long"))

    def halve(ends, _):
        mid = (ends["lo"] + ends["hi"]) / 2
        expected = F.aggregate("__sums", F.lit(0.0), lambda acc, e: acc + e["w"] / (1 + F.exp(-(mid + e["o"]))))
        return F.when(expected < F.col("__words"), F.struct(mid.alias("lo"), ends["hi"].alias("hi"))).otherwise(F.struct(ends["lo"].alias("lo"), mid.alias("hi")))

    search = F.aggregate(F.sequence(F.lit(1), F.lit(HALVINGS)), F.struct(F.lit(-60.0).alias("lo"), F.lit(60.0).alias("hi")), halve, lambda ends: ends["hi"])
    return per.withColumn("__level", search).drop("__sums")


def mix(docs: DataFrame, carry: list[str] | None = None, weights: tuple[int, ...] = WEIGHTS, most: int = MOST, seed: int = 17) -> DataFrame:
    """Decide how often each document is taken.

    docs: doc_id, text, source and any other columns; `carry` names those to hand through (default: all).
    Returns the carried columns as struct `doc`, with doc_id, size, source_size, target, copies, taken, and of the
    draw: inclusion (probability), pareto_rank.

    A source takes target/size words a word. The whole part is given to all its documents as certain copies.
    The rest is a Pareto order sample of unequal probabilities: the inclusion odds of a document fall with the
    root of its length (so the words go to more documents), at a level that makes the expected words those that are
    left of the target. Its rank is its random odds u/(1-u) over its inclusion odds p/(1-p), and documents are taken in
    order of rank up to a fixed size in words: one that does not fit is passed over. u is a hash of id, text and seed, so
    reruns agree; without an id the row's place among the input files counts too, so that no two such rows draw alike.
    Rows equal in id and text draw the same u and are told apart by their place.

    Null or blank text: size 0, takes 0 words. Null source: a source of its own, last. Empty table: no rows.
    """
    scratch = Scratch(docs.sparkSession)
    names = docs.columns if carry is None else carry
    base = scratch.keep(docs.select(
        F.struct(*[F.col(f"`{c}`") for c in names]).alias("doc") if names else F.lit(None).cast("string").alias("doc"),
        F.col("doc_id"), F.col("source").alias("__source"), F.monotonically_increasing_id().alias("__row"), F.xxhash64("text").alias("__h"),
        F.coalesce(F.regexp_count("text", F.lit(WORD)), F.lit(0)).cast("long").alias("__size"),
    ))
    targets = scratch.keep(source_targets(base.select("__source", "__size"), weights, most))
    rows = base.join(scratch.keep(inclusion_odds(base, targets, most)), F.col("__source").eqNullSafe(F.col("__s")))
    u = unit("doc_id", "__h", F.when(F.col("doc_id").isNull(), F.col("__row")), seed=seed)
    log_odds = F.col("__level") + _length_odds(F.col("__size"))
    log_rank = F.log(u) - F.log1p(-u) - log_odds
    rows = rows.select(
        "doc", "doc_id", "__size", "source_size", "target", "__whole",
        (1 / (1 + F.exp(-log_odds))).alias("inclusion"), F.exp(log_rank).alias("pareto_rank"),
        F.coalesce(F.concat(F.lit("s"), F.col("__source")), F.lit("n")).alias("__g"),
        # rank over one plus rank: the same order, between 0 and 1
        (1 / (1 + F.exp(-log_rank))).alias("__z"),
        F.struct(F.col("doc_id"), F.col("__size"), F.col("__row")).alias("__tie"),
        F.col("__size").alias("__a"), F.col("__words").alias("__b"), "__n",
    )
    rows = scratch.keep(rows)
    scratch.drop(base, targets)
    rows = take_in_order(scratch, rows)
    copies = (F.col("__whole") + F.when(F.col("__taken") & (F.col("__whole") < most), 1).otherwise(0)).cast("int")
    return rows.select(
        "doc", "doc_id", F.col("__size").alias("size"), "source_size", "target",
        copies.alias("copies"), (copies * F.col("__size")).cast("long").alias("taken"), "inclusion", "pareto_rank",
    )


def mixed_documents(docs: DataFrame, **options) -> DataFrame:
    """The documents as the mix takes them: a document with k copies comes k times, one with none is left out."""
    out = mix(docs, **options).where("copies > 0")
    return out.select("doc", F.explode(F.sequence(F.lit(1), F.col("copies"))).alias("__copy")).select("doc.*")
