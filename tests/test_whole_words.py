"""The filter round over whole words against its joins."""

import pytest

from motifs import registry
from motifs.operators import relational
from motifs.sources import workspace


@pytest.fixture
def folder(spark, tmp_path):
    texts = ["b a b c", "a b  a-b", "c a, b", "", None, "x", "c c b É é", "A b c", "b c d", "12 3", "a b", "d c b a"]
    spark.createDataFrame([(i * 7, t) for i, t in enumerate(texts)], "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    return str(tmp_path)


@pytest.mark.parametrize("what", relational.FILTERS)
def test_rows_of_one_document_need_no_join(spark, folder, what):
    want = workspace.run(spark, folder, relational.filters("word_whole", what, registry.THETA, registry.PARTS, False))
    got = registry.queries()[f"{what}_word_whole"](spark, folder)
    assert got.dtypes == want.dtypes and sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect()))
    assert "FROM vs" in relational.filters("word_whole", what, "0.1", 10, True)
    assert got._jdf.queryExecution().toString().count("regexp_extract_all") < want._jdf.queryExecution().toString().count("regexp_extract_all")
