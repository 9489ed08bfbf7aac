"""Graphs of whole documents, built from single rows, against those from the long forms."""

import pytest

from motifs.operators import filter_round
from motifs.sources import collections

TEXTS = ["b a b c", "a b  a-b", "c a, b", "", None, "x", "c c b É é", "A b c", "b c d", "12 3", "a b", "d c b a", "ａ 𝐛 é z"]


def folder(spark, path, ids):
    spark.createDataFrame(list(zip(ids, TEXTS, strict=True)), "doc_id long, text string").coalesce(1).write.parquet(f"{path}/documents.parquet")
    return str(path)


def from_joins(spark, at):
    return collections.from_long(collections.vertices_of(spark, at, "word_whole"), collections.edges_of(spark, at, "word_whole"))


def rows(c):
    return sorted((r["graph_id"] if r["graph_id"] is not None else -1, r["v_labels"], [tuple(e) for e in r["edges"]]) for r in c.graphs.collect()), list(c.vertex_names)


@pytest.mark.parametrize("named, words", [(100_000, 500_000), (3, 4)])
def test_graphs_of_single_rows_are_those_of_the_joins(spark, tmp_path, monkeypatch, named, words):
    at = folder(spark, tmp_path, range(len(TEXTS)))
    monkeypatch.setattr(collections, "ALPHABET", named)
    monkeypatch.setattr(collections, "WORDS", words)
    want = rows(from_joins(spark, at))
    monkeypatch.setattr(collections, "from_long", None)
    got = collections.collection(spark, at, "word_whole")
    assert rows(got) == want and len(want[0]) == 10
    plan = got.graphs._jdf.queryExecution().toString()
    assert "Join" not in plan


@pytest.mark.parametrize("ids", [[0, 1, 2, 3, 4, 5, 6, 7, 8, 9, 0, 1, 2], [None, *range(12)]])
def test_documents_of_several_rows_go_through_the_joins(spark, tmp_path, ids):
    at = folder(spark, tmp_path, ids)
    assert rows(collections.collection(spark, at, "word_whole")) == rows(from_joins(spark, at))


def test_common_edges_stay_and_rare_ones_go_without_joins(spark):
    graph = "graph_id long, v_labels array<int>, edges array<struct<u:int,v:int,l:int>>"
    data = [(g, [0, 1, 9 + g, 1], [(0, 1, 0), (1, 2, 0), (2, 3, 1), (0, 3, g)]) for g in range(4)]
    graphs = spark.createDataFrame([*data, (7, [], []), (8, [0], [])], graph)
    for directed in (False, True):
        out = filter_round.drop_rare_edges(graphs, 3, directed)
        assert out.dtypes == graphs.dtypes and "Join" not in out._jdf.queryExecution().toString()
        kept = {r["graph_id"]: ([tuple(e) for e in r["edges"]], r["v_labels"]) for r in out.collect()}
        assert kept == {**{g: ([e for e in es if {e[0], e[1]} <= {0, 1, 3} and e[2] == 0], ls) for g, ls, es in data}, 7: ([], []), 8: ([], [0])}
        none = filter_round.drop_rare_edges(graphs, 5, directed)
        assert sorted(r["graph_id"] for r in none.collect()) == [0, 1, 2, 3, 7, 8] and not any(r["edges"] for r in none.collect())
        assert filter_round.drop_rare_edges(graphs.where("graph_id > 6"), 1, directed).count() == 2
