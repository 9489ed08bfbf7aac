"""Experiment workloads: sweeps over thresholds, partitions and methods, one row of measures per run."""

from __future__ import annotations

import time
from collections.abc import Callable, Iterator
from functools import cache

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..baselines.levelwise import levelwise
from ..baselines.serial_split import serial_split
from ..functions import pack, stats
from ..operators import partition
from ..operators.frequency import frequency, support
from ..sources import collections, workspace
from ..sources.collections import Collection
from .miner import MiningRun, mine

THETAS = ("0.025", "0.05", "0.1", "0.2", "0.4")
RHOS = ("0", "0.00625", "0.0125", "0.05", "0.1", "0.2", "0.4", "0.8", "1")
#: Partition counts a tenth of the published ones, for collections of a few thousand graphs.
PARTS = (8, 9, 10, 11, 12)
MEASURES = (
    "frequent long, candidates long, reported long, losers_reported long, pairs long, false_pos long, tests long, peak_entries long, "
    "filter_bytes long, recount_bytes long, filter_cpu_s double, recount_cpu_s double, filter_s double, recount_s double, total_s double"
)


def measure(run: MiningRun) -> tuple:
    """The measures of a run in the order of MEASURES; sums only reach the driver."""
    cost = {(r["stage"], r["metric"]): r["v"] for r in run.cost().groupBy("stage", "metric").agg(F.sum("value").alias("v")).collect()}
    traffic = {r["stage"]: r for r in run.traffic().collect()}
    reported = run.reports.where("metric IS NULL")
    frequent, candidates = run.result.count(), run.candidates.count()
    return (
        frequent, candidates, reported.count(), reported.where("NOT local_win").count(), traffic["recount"]["rows"] if "recount" in traffic else 0,
        candidates - frequent, int(cost.get(("recount", "tests"), 0)), int(cost.get(("recount", "peak_entries"), 0)),
        int(traffic["filter"]["bytes"]), int(traffic["recount"]["bytes"]) if "recount" in traffic else 0,
        cost.get(("filter", "cpu_s"), 0.0), cost.get(("recount", "recount_cpu_s"), 0.0), run.seconds["filter"], run.seconds["recount"], sum(run.seconds.values()),
    )


def _sweep(spark: SparkSession, runs: list[tuple[tuple, Callable[[], MiningRun]]], keys: str) -> DataFrame:
    return spark.createDataFrame([(*key, *measure(go())) for key, go in runs], f"{keys}, {MEASURES}")


def _graphs(spark: SparkSession, sf_dir: str, name: str = "order", detail: str = "medium") -> Collection:
    return collections.collection(spark, sf_dir, name, detail)


def w1_rho_sweep(spark: SparkSession, sf_dir: str, name: str = "session", max_edges: int | None = None) -> DataFrame:
    """Probability threshold: reported rows fall and candidates rise with it."""
    c = _graphs(spark, sf_dir, name)
    return _sweep(spark, [((rho,), lambda rho=rho: mine(c, "0.1", 10, rho=rho, max_edges=max_edges)) for rho in RHOS], "rho string")


def w2_theta_sweep(spark: SparkSession, sf_dir: str, name: str = "session", max_edges: int | None = None, budget_s: float = 60) -> DataFrame:
    """Support threshold, three systems; seconds are null where the budget ran out."""
    c, rows = _graphs(spark, sf_dir, name), []
    for theta in THETAS:
        for system, go in (("two_round", lambda t: mine(c, t, 10, max_edges=max_edges)), ("serial_split", lambda t: serial_split(c, t, 10, max_edges))):
            run = go(theta)
            m = measure(run)
            rows.append((theta, system, m[0], m[8] + m[9], m[12], m[13], m[14]))
        began = time.time()
        out = levelwise(c, theta, max_edges, budget_s=budget_s)
        rows.append((theta, "levelwise", out.count() if out is not None else None, None, None, None, time.time() - began if out is not None else None))
    return spark.createDataFrame(rows, "theta string, system string, frequent long, bytes long, filter_s double, recount_s double, total_s double")


def w3_parts_sweep(spark: SparkSession, sf_dir: str, name: str = "session") -> DataFrame:
    """Number of partitions."""
    c = _graphs(spark, sf_dir, name)
    runs = [((m, s), lambda m=m, f=f: f(m)) for m in PARTS for s, f in (("two_round", lambda m: mine(c, "0.1", m)), ("serial_split", lambda m: serial_split(c, "0.1", m)))]
    return _sweep(spark, runs, "m int, system string")


def w4_packing(spark: SparkSession, sf_dir: str, name: str = "session") -> DataFrame:
    """Keys with and without compression, and the serial-split miner with raw keys."""
    c = _graphs(spark, sf_dir, name)
    return _sweep(spark, [
        (("packed",), lambda: mine(c, "0.1", 10)), (("raw",), lambda: mine(c, "0.1", 10, packed=False)),
        (("serial_split_raw",), lambda: serial_split(c, "0.1", 10, packed=False)),
    ], "system string")


def w5_recount(spark: SparkSession, sf_dir: str, name: str = "session") -> DataFrame:
    """Recount orders over the support threshold; all losers are left to the recount, so that it has work."""
    c = _graphs(spark, sf_dir, name)
    return _sweep(spark, [((t, s), lambda t=t, s=s: mine(c, t, 10, rho="1", strategy=s)) for t in THETAS for s in ("scan", "down", "up")], "theta string, strategy string")


def w6_collections(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All collections at the default threshold, three systems, patterns up to two edges."""
    rows = []
    for name in ("session", "word", "dom", "neighbour", "chat", "tag"):
        c = _graphs(spark, sf_dir, name)
        total = sum(mine(c, "0.1", 10, max_edges=2).seconds.values())
        serial = sum(serial_split(c, "0.1", 10, 2).seconds.values())
        began = time.time()
        levelwise(c, "0.1", 2).count()
        level = time.time() - began
        rows.append((name, c.graphs.count(), total, serial, level, min(serial, level) / total))
    return spark.createDataFrame(rows, "collection string, graphs long, two_round_s double, serial_split_s double, levelwise_s double, ratio double")


def w7_filters(spark: SparkSession, sf_dir: str, name: str = "chat") -> DataFrame:
    """Winners only, everything, winners with the bound, winners and likely losers."""
    c = _graphs(spark, sf_dir, name)
    return _sweep(spark, [
        (("winners",), lambda: mine(c, "0.1", 4, report="winners", use_bound=False)),
        (("everything",), lambda: mine(c, "0.1", 4, report="everything")),
        (("winners_bound",), lambda: mine(c, "0.1", 4, rho="1")), (("selected",), lambda: mine(c, "0.1", 4)),
    ], "filter string")


def w8_floors(spark: SparkSession, sf_dir: str, name: str = "session") -> DataFrame:
    """Report floors by search and by evaluating every count, for the sizes that a collection's partitions have: they agree.

    Graphs are dealt to 10 and to 100 partitions; their sizes reach the driver, as in the miner, and each size is one row of
    a table whose floors are found in tasks. Equal sizes of one deal are one row.
    """
    ids = collections.vertices_of(spark, sf_dir, name).select("graph_id").distinct()
    sizes = {m: [r["count"] for r in partition.assign_random(ids, m).groupBy("pid").count().orderBy("pid").collect()] for m in (10, 100)}

    def find(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            rows = []
            for n, m in zip(b["n_i"].tolist(), b["m"].tolist(), strict=True):
                i = sizes[m].index(n)
                direct = stats.direct_floors(i, sizes[m], "0.1", RHOS)
                rows += [(n, m, rho, stats.report_floor(i, sizes[m], "0.1", rho), d) for rho, d in zip(RHOS, direct, strict=True)]
            yield pd.DataFrame(rows, columns=["n_i", "m", "rho", "floor", "direct_floor"])

    asked = spark.createDataFrame([(n, m) for m in sizes for n in sorted(set(sizes[m]))], "n_i int, m int")
    return asked.repartition(64).mapInPandas(find, "n_i int, m int, rho string, floor int, direct_floor int")


def w8_looseness(spark: SparkSession, sf_dir: str, name: str = "session") -> DataFrame:
    """Upper bound less count per candidate size, and how many reported losers won elsewhere."""
    c = _graphs(spark, sf_dir, name)
    run = mine(c, "0.1", 10, rho="0.2")
    more = run.counted.where("metric IS NULL").groupBy("code").agg(F.sum("f_i").alias("more")) if run.counted is not None else None
    rows = run.candidates if more is None else run.candidates.join(more, "code", "left")
    exact = F.col("known_sum") + (F.coalesce("more", F.lit(0)) if more is not None else F.lit(0))
    won = run.reports.where("local_win").select("code").distinct().withColumn("won", F.lit(True))
    losers = run.reports.where("metric IS NULL AND NOT local_win").join(won, "code", "left").groupBy("n_edges").agg(F.count("*").alias("losers"), F.count("won").alias("helped"))
    loose = rows.withColumn("loose", F.col("upper") - exact).groupBy("n_edges").agg(F.avg("loose").alias("mean"), F.percentile_approx("loose", 0.9).alias("p90"), F.max("loose").alias("most"))
    return loose.join(losers, "n_edges", "left")


def w8_calibration(spark: SparkSession, sf_dir: str, name: str = "session") -> DataFrame:
    """The model's bound against the share of losers that did win elsewhere, by tenth of the bound."""
    c = _graphs(spark, sf_dir, name)
    run = mine(c, "0.1", 10, rho="0")
    table = [(i, f, min(1.0, stats.win_elsewhere_bound(f, i, run.sizes.n, "0.1"))) for i, n in enumerate(run.sizes.n) for f in range(1, run.sizes.local_min[i])]
    model = spark.createDataFrame(table, "pid int, f_i long, bound double")
    won = run.reports.where("local_win").select("code").distinct().withColumn("won", F.lit(1))
    losers = run.reports.where("metric IS NULL AND NOT local_win").join(F.broadcast(model), ["pid", "f_i"]).join(won, "code", "left")
    return losers.groupBy(F.least(F.floor(F.col("bound") * 10), F.lit(9)).cast("int").alias("tenth")).agg(F.count("*").alias("losers"), F.avg("bound").alias("bound"), F.avg(F.coalesce("won", F.lit(0))).alias("won_elsewhere"))


def w9_lookup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """How many word graphs hold the word pairs that start each benchmark item: containment as edge-set inclusion."""
    return collections.edges_of(spark, sf_dir, "word").join(_benchmark_pairs(spark, sf_dir), ["a", "b"]).groupBy("item_id", "a", "b").agg(F.count_distinct("graph_id").alias("frequency"))


def _benchmark_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    pairs = r"""SELECT DISTINCT item_id, least(w, x) AS a, greatest(w, x) AS b FROM (SELECT item_id, w, lead(w) OVER (PARTITION BY item_id ORDER BY pos) AS x
      FROM (SELECT item_id, regexp_extract_all(lower(text), r'\p{L}+', 0) AS ws FROM {benchmark}) LATERAL VIEW posexplode(ws) t AS pos, w) q WHERE w <> x"""
    return workspace.run(spark, sf_dir, pairs)


_W9_DUCK = r"""WITH {with}, es AS ({edges}), bp AS (SELECT DISTINCT item_id, least(w, x) AS a, greatest(w, x) AS b FROM (SELECT item_id, w, lead(w) OVER (PARTITION BY item_id ORDER BY pos) AS x
      FROM (SELECT item_id, generate_subscripts(ws, 1) AS pos, unnest(ws) AS w FROM (SELECT item_id, regexp_extract_all(lower(text), '\p{L}+', 0) AS ws FROM benchmark))) q WHERE w <> x)
      SELECT item_id, bp.a AS a, bp.b AS b, CAST(count(DISTINCT graph_id) AS BIGINT) AS frequency FROM es JOIN bp ON es.a = bp.a AND es.b = bp.b GROUP BY item_id, bp.a, bp.b"""


def w10_classes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Support of word pairs per quality and toxicity class, with totals."""
    pairs = collections.edges_of(spark, sf_dir, "word").join(workspace.table(spark, sf_dir, "labels"), F.col("graph_id") == F.col("doc_id"))
    return pairs.rollup("a", "b", "quality", "toxic").agg(F.count_distinct("graph_id").alias("graphs"), F.grouping_id().cast("long").alias("level")).where("graphs >= 10").fillna(-1, ["quality", "toxic"])


_W10_DUCK = """WITH {with}, es AS ({edges}) SELECT a, b, coalesce(quality, -1) AS quality, coalesce(toxic, -1) AS toxic, CAST(count(DISTINCT graph_id) AS BIGINT) AS graphs, CAST(grouping(a, b, labels.quality, labels.toxic) AS BIGINT) AS level
      FROM es JOIN labels ON graph_id = doc_id GROUP BY ROLLUP (a, b, labels.quality, labels.toxic) HAVING count(DISTINCT graph_id) >= 10"""


def _whole_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(graph_id, a, b): the distinct pairs of neighbouring words of each whole document, made distinct inside the row before any shuffle."""
    ws = workspace.table(spark, sf_dir, "documents").select(F.col("doc_id").alias("graph_id"), F.regexp_extract_all(F.lower("text"), F.lit(r"\p{L}+"), F.lit(0)).alias("ws"))
    follow = F.zip_with("ws", F.slice("ws", 2, F.greatest(F.size("ws") - 1, F.lit(0))), lambda w, x: F.when(w != x, F.concat(F.least(w, x), F.lit(" "), F.greatest(w, x))))
    pair = F.split(F.col("pair"), " ")
    return ws.select("graph_id", F.explode(F.array_distinct(follow)).alias("pair")).where("pair IS NOT NULL").select("graph_id", pair[0].alias("a"), pair[1].alias("b"))


def w9_lookup_whole(spark: SparkSession, sf_dir: str) -> DataFrame:
    """w9_lookup over all words of the documents; the SQL of w9_lookup itself reads 120 words and 200 labels."""
    return _whole_pairs(spark, sf_dir).join(_benchmark_pairs(spark, sf_dir), ["a", "b"]).groupBy("item_id", "a", "b").agg(F.count_distinct("graph_id").alias("frequency"))


def w10_classes_whole(spark: SparkSession, sf_dir: str) -> DataFrame:
    """w10_classes over all words of the documents; the SQL of w10_classes itself reads 120 words and 200 labels."""
    pairs = _whole_pairs(spark, sf_dir).join(workspace.table(spark, sf_dir, "labels"), F.col("graph_id") == F.col("doc_id"))
    return pairs.rollup("a", "b", "quality", "toxic").agg(F.count_distinct("graph_id").alias("graphs"), F.grouping_id().cast("long").alias("level")).where("graphs >= 10").fillna(-1, ["quality", "toxic"])


def w11_scale(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Growing shares of the order collection: time and traffic."""
    c = _graphs(spark, sf_dir)
    share = lambda k: Collection(c.graphs.where(F.pmod(F.xxhash64("graph_id", F.lit(1)), F.lit(4)) < k), c.vertex_names, c.edge_names)
    return _sweep(spark, [((k,), lambda k=k: mine(share(k), "0.1", 10)) for k in (1, 2, 4)], "quarters int")


def pack_bits(spark: SparkSession, sf_dir: str, name: str = "session") -> DataFrame:
    """Bits of each frequent pattern packed and raw, and whether the key reads back."""
    c = _graphs(spark, sf_dir, name)
    rows = []
    for r in mine(c, "0.1", 10).result.select("code", "text").toLocalIterator():
        p = pack.decode(bytes(r["code"]))
        rows.append((r["text"], len(p[1]), pack.bits(p), pack.raw_bits(p, 32), pack.raw_bits(p, 64), pack.encode(p) == bytes(r["code"])))
    return spark.createDataFrame(rows, "text string, n_edges int, packed_bits int, raw32_bits int, raw64_bits int, reads_back boolean")


def partition_sizes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sizes, thresholds and floors of ten partitions of the order collection."""
    split = partition.assign_random(_graphs(spark, sf_dir).graphs, 10)
    return partition.sizes(split, 10, "0.1", "0.05").frame(spark)


def contains_sql(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Frequency by containment tests alone: patterns sent to all graphs."""
    c = _graphs(spark, sf_dir, "chat")
    found = mine(c, "0.1", 4, max_edges=3).result.select("code", "text", "n_vertices", "n_edges")
    n = c.graphs.count()
    return frequency(c.graphs, found).join(found, "code").select("text", "n_vertices", "n_edges", "frequency", F.round(support(F.col("frequency"), n).cast("double"), 6).alias("support"))


@cache
def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {f.__name__: f for f in (w1_rho_sweep, w2_theta_sweep, w3_parts_sweep, w4_packing, w5_recount, w6_collections, w7_filters, w8_floors, w8_looseness, w8_calibration, w9_lookup, w10_classes, w9_lookup_whole, w10_classes_whole, w11_scale, pack_bits, partition_sizes, contains_sql)}


def oracle_sql() -> dict[str, str]:
    from ..operators import relational

    with_, _, edges = collections.duck_long("word")
    fill = lambda s: s.replace("{with}", with_).replace("{edges}", edges)
    whole_with, _, whole_edges = collections.duck_long("word_whole")
    whole = lambda s: s.replace("{with}", whole_with).replace("{edges}", whole_edges)
    return {"w9_lookup_whole": whole(_W9_DUCK), "w10_classes_whole": whole(_W10_DUCK), "w9_lookup": fill(_W9_DUCK), "w10_classes": fill(_W10_DUCK), "contains_sql": relational.frequent("chat", list(relational.SHAPES), "0.1", True)}
