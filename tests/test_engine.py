"""The miner in all variants against its ground truths, edge cases, plans, and the registered queries against DuckDB."""

import duckdb
import pytest
from pyspark.sql import functions as F

from motifs import registry
from motifs.baselines.levelwise import levelwise
from motifs.baselines.serial_split import serial_split
from motifs.baselines.single_node import brute, single_node
from motifs.functions.udfs import register
from motifs.operators import partition
from motifs.operators.localminer import TreeFirstMiner
from motifs.plans.miner import mine
from motifs.sources import collections
from motifs.sources.collections import Collection

from .conftest import SF

GRAPH = "graph_id long, v_labels array<int>, edges array<struct<u:int,v:int,l:int>>"


@pytest.fixture(scope="module")
def chat(spark):
    return collections.collection(spark, SF, "chat")


@pytest.fixture(scope="module")
def session(spark):
    return collections.collection(spark, SF, "session")


def answer(result):
    return {(r["text"], r["frequency"]) for r in result.select("text", "frequency").collect()}


def test_all_miners_agree(session):
    truth = answer(single_node(session, "0.1", 3).result)
    assert truth
    assert truth == answer(brute(session, "0.1", 3, 3).result)
    assert truth == answer(levelwise(session, "0.1", 3))
    assert truth == answer(serial_split(session, "0.1", 4, 3).result)
    for options in ({"rho": "0"}, {"rho": "1"}, {"rho": "0.2", "strategy": "down"}, {"rho": "0.8", "strategy": "scan"}, {"packed": False}, {"seed": 7}, {"m": 7},
                    {"closure": True}, {"lattice_caps": True, "rho": "0.4"}, {"lattice_caps": True, "rho": "1"}, {"prefilter_edges": True}, {"miner": TreeFirstMiner()}, {"report": "winners", "use_bound": False}):
        run = mine(session, "0.1", **({"m": 4, "max_edges": 3} | options))
        assert answer(run.result) == truth, options
        keep = run.candidates.select("code")
        assert run.result.join(keep, "code", "left_anti").isEmpty()
        if options.get("report") != "winners":
            assert run.candidates.where(F.col("upper") < F.col("known_sum")).isEmpty()


def test_rho_trades_reports_for_candidates(session):
    runs = [mine(session, "0.1", 4, rho=r, max_edges=3) for r in ("0", "0.05", "0.4", "1")]
    reported = [r.reports.where("metric IS NULL").count() for r in runs]
    candidates = [r.candidates.count() for r in runs]
    assert reported == sorted(reported, reverse=True) and candidates == sorted(candidates)


def tiny(spark, rows):
    return Collection(spark.createDataFrame(rows, GRAPH), list("ABC"), list("xy"))


def test_edge_cases(spark):
    assert mine(tiny(spark, []), "0.5", 3).result.count() == 0
    lone = [(1, [0], []), (2, [0, 1], [(0, 1, 0)]), (3, [0, 1], [(0, 1, 0)])]
    assert answer(mine(tiny(spark, lone), "0.5", 8).result) == {("A-x-B", 2)}
    assert answer(mine(tiny(spark, lone), "0", 1).result) == {("A-x-B", 2)}
    assert answer(mine(tiny(spark, lone), "1", 2).result) == set()
    apart = [(1, [0, 1, 2, 2], [(0, 1, 0), (2, 3, 1)])] * 2
    assert answer(mine(tiny(spark, apart), "1", 2).result) == {("A-x-B", 2), ("C-y-C", 2)}


def test_directed_edges_keep_their_way(spark):
    rows = [(1, [0, 1], [(0, 1, 0)]), (2, [0, 1], [(1, 0, 0)]), (3, [0, 1], [(0, 1, 0)])]
    counts = mine(tiny(spark, rows), "0.3", 2, directed=True).result.select("frequency").collect()
    assert sorted(r[0] for r in counts) == [1, 2]


def test_sizes_and_partitions(spark, chat):
    split = partition.assign_random(chat.graphs, 5)
    assert sum(partition.sizes(split, 5, "0.1", "0.05").n) == chat.graphs.count()
    assert [r[0] for r in partition.assign_random(chat.graphs, 5).select("pid").collect()] == [r[0] for r in split.select("pid").collect()]
    even = partition.sizes(partition.assign_balanced(chat.graphs, 5), 5, "0.1", None).n
    assert max(even) - min(even) <= 1


def test_sql_functions(spark, chat):
    register(spark)
    chat.graphs.where("size(edges) = 1").createOrReplaceTempView("small")
    n = spark.table("small").count()
    got = spark.sql("SELECT motif_pack(v_labels, edges) AS code, v_labels, edges FROM small").selectExpr("motif_contains(code, v_labels, edges) AS c", "size(motif_unpack(code).v_labels) AS k")
    assert got.where("c AND k = 2").count() == n
    assert spark.sql("SELECT s.* FROM small, LATERAL sub_patterns(v_labels, edges, 2) s").count() == n


def test_bound_aggregates_before_the_shuffle(spark, chat):
    run = mine(chat, "0.1", 3, max_edges=2)
    from motifs.operators.filter_round import bound

    text = bound(run.reports, run.sizes, run.min_count)._jdf.queryExecution().toString()
    assert "partial_sum" in text and "BroadcastHashJoin" in text and "CartesianProduct" not in text


def test_scan_prunes_and_pushes(spark):
    text = registry.queries()["src_prune"](spark, SF)._jdf.queryExecution().toString()
    assert "PushedFilters: [IsNotNull" in text and "l_comment" not in text and "ReadSchema: struct<l_orderkey:bigint,l_quantity:double,l_returnflag:string>" in text


SAMPLE = ("mine_chat", "levelwise_chat", "mine_session", "mine_tag", "profile_order", "paths3_session", "filter_bound_edges_session", "work_list_edges_session",
          "support_rollup", "last_error_asof", "range_gap", "fold_sql", "array_functions", "stream_tumbling", "stream_sessions", "stream_transition_state", "stream_interval_join", "contains_sql")


@pytest.mark.parametrize("name", SAMPLE)
def test_queries_against_duckdb(spark, name):
    con = duckdb.connect()
    for t in ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    got = registry.queries()[name](spark, SF).toPandas()
    want = con.execute(registry.oracle_sql()[name]).df()
    columns = sorted(want.columns)
    assert sorted(got.columns) == columns
    rows = lambda df: sorted(tuple(map(str, r)) for r in df[columns].itertuples(index=False, name=None))
    assert rows(got) == rows(want)


def test_every_oracle_has_a_query():
    assert set(registry.oracle_sql()) <= set(registry.queries())
