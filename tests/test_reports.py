"""Queries over reports, nested collections and late events against their twins."""

import duckdb
import pytest

from motifs import registry
from motifs.operators import reports
from motifs.sources import collections
from motifs.sources.workspace import TABLES

from .conftest import SF

NAMES = [*reports.QUERIES, "union_by_name", "neighbours_topk", "dom_rows", "stream_late"]


def _sorted(columns, rows):
    at = sorted(range(len(columns)), key=lambda i: columns[i])
    return sorted(columns), sorted((tuple(r[i] for i in at) for r in rows), key=repr)


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    yield con
    con.close()


@pytest.mark.parametrize("name", NAMES)
def test_equal_to_the_twin(spark, duck, name):
    df = registry.queries()[name](spark, SF)
    want = duck.execute(registry.oracle_sql()[name])
    columns = [d[0] for d in want.description]
    assert _sorted(df.columns, [tuple(r) for r in df.collect()]) == _sorted(columns, want.fetchall())


def test_hints_choose_the_join(spark):
    plan = lambda name: registry.queries()[name](spark, SF)._jdf.queryExecution().toString()
    assert "ShuffledHashJoin" in plan("shuffle_hash_reports")
    hinted = plan("merge_join_reports")
    assert "SortMergeJoin" in hinted and "ShuffledHashJoin" not in hinted


def test_candidates_come_by_size(spark):
    got = [(r["n_edges"], r["text"]) for r in registry.queries()["order_candidates"](spark, SF).collect()]
    assert got == sorted(got) and {n for n, _ in got} == {1, 2}


def test_dom_rows_hold_the_edges_of_the_collection(spark):
    rows = spark.read.parquet(f"{SF}/pages.parquet").select("page_id", "html")
    got = {(r["page_id"], str(r["parent"]), str(r["vertex"])) for r in collections.dom_rows(rows).where("parent IS NOT NULL").collect()}
    assert got == {(r["graph_id"], r["a"], r["b"]) for r in collections.edges_of(spark, SF, "dom").collect()}
