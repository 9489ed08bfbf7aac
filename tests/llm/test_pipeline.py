"""The pipeline stage by stage against brute force on the smallest tables."""

import re
from collections import Counter

import corpus_pipeline
from motifs.llm import simhash

from .test_operators import SF, brute_fingerprint, brute_repeats, check_packing, filled

WORDS = re.compile(r"[^\x20\x09-\x0D]+")


def test_stages_follow_each_other(spark, tmp_path):
    docs, seen = spark.read.parquet(f"{SF}/documents.parquet"), {}
    columns = docs.columns
    for name, stage in corpus_pipeline.STAGES:
        before = docs.collect()
        stage(spark, docs, SF).write.parquet(str(tmp_path / name))
        docs = spark.read.parquet(str(tmp_path / name))
        seen[name] = before, docs.collect()
        assert name == "packing" or docs.columns == columns
    before, after = seen["quality"]
    bad = {r["doc_id"] for r in spark.read.parquet(f"{SF}/labels.parquet").where("quality = 0").collect()}
    assert len({r["doc_id"] for r in after} & bad) <= 0.2 * len(bad) and len(after) >= 0.7 * len(before)
    before, after = seen["near_duplicates"]
    prints = {r["doc_id"]: brute_fingerprint(r["text"]) for r in before}
    kept = sorted(r["doc_id"] for r in after)
    assert all(not any((prints[i] ^ prints[j]).bit_count() <= simhash.NEAR for j in kept if j < i) for i in kept)
    assert all(any((prints[i] ^ prints[j]).bit_count() <= simhash.NEAR for j in prints if j < i) for i in prints if i not in kept)
    before, after = seen["repeated_passages"]
    want = {r["doc_id"]: (r["text"] if not n else k) for r, (_, n, k) in zip(before, brute_repeats([r["text"] for r in before]), strict=True)}
    assert {r["doc_id"]: r["text"] for r in after} == want
    before, after = seen["mixing"]
    size = lambda rows: Counter({s: sum(len(WORDS.findall(r["text"])) for r in rows if r["source"] == s) for s in {r["source"] for r in rows}})
    goal, got = filled(size(before)), size(after)
    assert sum(abs(got[s] - goal[s]) for s in goal) <= 0.06 * sum(goal.values()) and max(Counter(r["doc_id"] for r in after).values()) <= 3
    before, after = seen["packing"]
    assert sum(r["doc_tokens"] for r in after if r["start"] == 0) == sum(r["length"] for r in after)
    assert sum(r["start"] == 0 for r in after) == len(before)
    once = {r["doc_id"]: r["text"] for r in before if Counter(x["doc_id"] for x in before)[r["doc_id"]] == 1}
    from motifs.llm.queries import tokenizer_path

    assert check_packing(after, once, tokenizer_path()) > 0.95


def test_run_is_the_chain(spark):
    out = corpus_pipeline.run(spark, SF)
    assert out.count() > 0 and {"doc_id", "start", "length", "sequence_id", "offset"} <= set(out.columns)
