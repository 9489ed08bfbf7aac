"""Exact selection by rank without sorting all rows: histogram descent to the row at which a budget runs out."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import Scratch

#: Buckets of one level of the descent, and rows of a group that one last window may hold on average, levels.
FAN, SMALL, LEVELS = 256, 256, 3


def _ends(scratch: Scratch, rows: DataFrame) -> DataFrame:
    """(__g, __end, __rest): per group whose amounts exceed its budget the first row in order that does not fit, and what is left before it.

    Each level sums amounts per bucket of ranks (pre-aggregated, at most FAN sums a group) and goes down into
    the bucket where the budget runs out; only that bucket's rows meet in a window.
    """
    most = rows.agg(F.max("__n")).first()[0] or 0
    cur = rows.select("__g", "__z", F.struct("__z", "__tie").alias("__at"), "__a", "__b", "__n")
    names, level = cur.columns, 0
    while most > SMALL * FAN**level and level < LEVELS:
        n = F.when(F.col("__n") > SMALL * FAN**level, F.lit(FAN)).otherwise(F.lit(1))
        parts = cur.withColumn("__k", F.least(F.floor(F.col("__z") * n), n - 1).cast("int"))
        sums = (
            parts.groupBy("__g", "__k").agg(F.sum("__a").alias("__s"), F.first("__b").alias("__b"))
            .withColumn("__upto", F.sum("__s").over(Window.partitionBy("__g").orderBy("__k")))
        )
        edge = scratch.keep(
            sums.where(F.col("__upto") > F.col("__b"))
            .groupBy("__g").agg(F.min(F.struct("__k", (F.col("__upto") - F.col("__s")).alias("__before"))).alias("__e"))
            .select("__g", F.col("__e.__k").alias("__edge"), F.col("__e.__before").alias("__before"))
        )
        cur = scratch.keep(
            parts.join(edge, "__g").where(F.col("__k") == F.col("__edge"))
            .withColumn("__z", F.col("__z") * n - F.col("__k")).withColumn("__b", F.col("__b") - F.col("__before")).select(*names)
        )
        level += 1
    w = Window.partitionBy("__g").orderBy("__at").rowsBetween(Window.unboundedPreceding, 0)
    over = cur.withColumn("__run", F.sum("__a").over(w)).where(F.col("__run") > F.col("__b"))
    first = F.min(F.struct("__at", (F.col("__b") - F.col("__run") + F.col("__a")).alias("__rest")))
    return scratch.keep(over.groupBy("__g").agg(first.alias("__e")).select("__g", F.col("__e.__at").alias("__end"), F.col("__e.__rest").alias("__rest")))


def take_in_order(scratch: Scratch, rows: DataFrame) -> DataFrame:
    """Add `__taken`: whether the row is among those that its group takes in order while they fit the budget.

    rows has `__g` (group, not null), `__z` (rank in [0, 1), smallest first), `__tie` (order within equal
    ranks, unique), `__a` (amount, not negative), `__b` (the group's budget) and `__n` (the group's rows), and
    is cheap to read repeatedly. A row that does not fit is passed over, and the same descent runs over the
    later rows that fit what is left, until none does. A group ends at one of the rows passed over and
    takes a single later row instead where that brings the sum nearer to the budget. A descent reads amounts and ranks only; per group there is a
    list of the rows passed over, and what was left at each.
    """
    at, steps = F.struct("__z", "__tie"), None
    slim = rows.select("__g", "__z", "__tie", "__a", "__b", "__n")
    cur = slim
    while True:
        ends = _ends(scratch, cur)
        steps = ends if steps is None else steps.unionAll(ends)
        later = cur.drop("__b", "__n").join(F.broadcast(ends), "__g").where((at > F.col("__end")) & F.col("__a").between(1, F.col("__rest")))
        later = scratch.keep(later.select("__g", "__z", "__tie", "__a", F.col("__rest").alias("__b")))
        cur = later.join(F.broadcast(later.groupBy("__g").agg(F.count("*").alias("__n"))), "__g")
        if later.isEmpty():
            break
    passed = F.broadcast(scratch.keep(steps.groupBy("__g").agg(F.array_sort(F.collect_list(F.struct("__end", "__rest"))).alias("__passed"))))

    def decided(some: DataFrame) -> DataFrame:
        # a row is held against what was left at the last row passed over before it
        before = F.element_at(F.filter("__passed", lambda e: e["__end"] <= at), -1)
        free = F.col("__passed").isNull() | (at < F.col("__passed")[0]["__end"])
        own = F.exists("__passed", lambda e: e["__end"] == at)
        fits = F.col("__a").between(1, before["__rest"])
        return some.join(passed, "__g", "left").withColumn("__taken", F.coalesce(free | (~own & fits), F.lit(False)))

    # where the sum comes nearer to the budget, a group stops at a row passed over and takes one row more
    held = slim.where("__a > 0").join(passed, "__g")
    gap = F.array_min(F.transform(F.filter("__passed", lambda e: e["__end"] <= at), lambda e: F.struct(F.abs(F.col("__a") - e["__rest"]).alias("__off"), e["__end"].alias("__cut"))))
    near = held.groupBy("__g").agg(F.min(F.when(gap.isNotNull(), F.struct(gap.alias("__gap"), at.alias("__more")))).alias("__s"), F.first(F.array_min(F.transform("__passed", lambda e: e["__rest"]))).alias("__short"))
    near = near.where(F.col("__s.__gap.__off") < F.col("__short")).select("__g", F.col("__s.__gap.__cut").alias("__cut"), F.col("__s.__more").alias("__more"))
    out = decided(rows).join(F.broadcast(scratch.keep(near)), "__g", "left")
    return out.withColumn("__taken", F.when(at >= F.col("__cut"), at == F.col("__more")).otherwise(F.col("__taken"))).select(*rows.columns, "__taken")
