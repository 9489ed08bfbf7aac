"""Queries that do the whole job where the SQL of their namesakes reads a part."""

import re
from collections import defaultdict

from motifs import registry

from .conftest import SF


def test_word_pairs_of_whole_texts(spark):
    words = lambda t: re.findall(r"[^\W\d_]+", (t or "").lower())
    pairs = lambda ws: {tuple(sorted(p)) for p in zip(ws, ws[1:], strict=False) if p[0] != p[1]}
    rows = lambda t: spark.read.parquet(f"{SF}/{t}.parquet").collect()
    hold = defaultdict(set)
    for r in rows("documents"):
        for p in pairs(words(r["text"])):
            hold[p].add(r["doc_id"])
    want = {(r["item_id"], *p): len(hold[p]) for r in rows("benchmark") for p in pairs(words(r["text"])) if p in hold}
    query = registry.queries()
    got = {(r["item_id"], r["a"], r["b"]): r["frequency"] for r in query["w9_lookup_whole"](spark, SF).collect()}
    assert got == want and len(got) > query["w9_lookup"](spark, SF).count()
    edges = query["edge_table_word_whole"](spark, SF).select("graph_id", "a", "b").collect()
    assert {(g, *p) for p, gs in hold.items() for g in gs} == {tuple(r) for r in edges}
    top = {(r["a"], r["b"]): r["graphs"] for r in query["w10_classes_whole"](spark, SF).where("level = 3").collect()}
    labelled = {r["doc_id"] for r in rows("labels")}
    assert top == {p: len(gs & labelled) for p, gs in hold.items() if len(gs & labelled) >= 10}


def test_whole_miners_grow_until_no_pattern_is_left(spark):
    query = registry.queries()
    of = lambda name: {(r["text"], r["n_edges"], r["frequency"]) for r in query[name](spark, SF).collect()}
    whole = of("mine_order_whole")
    assert max(n for _, n, _ in whole) > registry.EDGES and {r for r in whole if r[1] <= registry.EDGES} == of("mine_order")
    assert whole == of("levelwise_order_whole")
