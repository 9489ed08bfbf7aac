"""Collections with more labels than have a name of their own."""

import pytest

from motifs import registry
from motifs.baselines.levelwise import levelwise
from motifs.sources import collections


@pytest.fixture
def long_forms(spark):
    """Six graphs: a common chain a-b-c and, in each, words that no other graph has."""
    vs = [(g, w, w) for g in range(6) for w in ("a", "b", "c", f"x{g}", f"y{g}")]
    es = [(g, *p, "n") for g in range(6) for p in (("a", "b"), ("b", "c"), ("c", f"x{g}"), (f"x{g}", f"y{g}"))]
    return spark.createDataFrame(vs, "graph_id long, vkey string, label string"), spark.createDataFrame(es, "graph_id long, a string, b string, label string")


def test_labels_beyond_the_alphabet_change_no_pattern(long_forms, monkeypatch):
    of = lambda found: sorted((r["text"], r["frequency"]) for r in found.collect())
    whole = collections.from_long(*long_forms)
    want = of(levelwise(whole, "0.5"))
    assert want == [("a-n-b", 6), ("b(-n-a,-n-c)", 6), ("b-n-c", 6)]
    monkeypatch.setattr(collections, "ALPHABET", 3)
    few = collections.from_long(*long_forms)
    assert few.vertex_names == ["a", "b", "c"]
    assert of(levelwise(few, "0.5")) == want == of(registry.mine(few, "0.5", 2).result)


def test_a_pattern_of_a_label_without_a_name_is_an_error(long_forms, monkeypatch):
    monkeypatch.setattr(collections, "ALPHABET", 3)
    few = collections.from_long(*long_forms)
    with pytest.raises(Exception, match="beyond the 3 most frequent"):
        levelwise(few, "0.1").collect()
