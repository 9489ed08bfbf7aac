"""Operators whose method decides the result: counts of what the method did, and equality with a plain draw."""

import numpy as np
import pytest

from motifs.llm import mixing, simhash

from .test_operators import SF, check_simhash


def plain_take(rows):
    """Rows (order, amount) in order under a budget: take what fits; where one row more ends nearer to the budget, end there."""
    def take(rows, budget):
        rest = limit = budget
        taken, passed = set(), []
        for at, a in sorted(rows):
            if a <= rest and (a or not passed):
                taken.add(at)
                rest -= a
            elif rest < a <= limit or not passed:
                passed.append((at, rest))
                limit = rest
        best = min(((abs(a - r), end, at) for at, a in rows if a for end, r in passed if end <= at), default=None)
        if best and best[0] < min(r for _, r in passed):
            taken = {at for at in taken if at < best[1]} | {best[2]}
        return taken

    return take(*rows)


@pytest.mark.parametrize("seed", [17, 4])
def test_mix_is_the_plain_pareto_draw(spark, seed):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    got = mixing.mix(docs, carry=["source"], seed=seed).collect()
    for source in {r["doc"]["source"] for r in got}:
        rows = [r for r in got if r["doc"]["source"] == source]
        whole = min(int(rows[0]["target"] // rows[0]["source_size"]), 3)
        budget = max(round(rows[0]["target"] - whole * rows[0]["source_size"]), 0)
        assert sum(r["inclusion"] * r["size"] for r in rows) == pytest.approx(budget, abs=1.0)
        taken = plain_take(([((r["pareto_rank"] / (1 + r["pareto_rank"]), r["doc_id"]), r["size"]) for r in rows], budget))
        want = {r["doc_id"]: whole + ((r["pareto_rank"] / (1 + r["pareto_rank"]), r["doc_id"]) in taken and whole < 3) for r in rows}
        assert {r["doc_id"]: r["copies"] for r in rows if r["size"]} == {r["doc_id"]: want[r["doc_id"]] for r in rows if r["size"]}
    by_size = sorted((r["size"], r["inclusion"]) for r in got if r["doc"]["source"] == source)
    assert by_size[0][1] > by_size[-1][1]


def test_inclusion_rates_of_the_draw():
    """Over many draws documents come as often as their inclusion probability says, but for the few at the end of the budget."""
    rng = np.random.default_rng(1)
    size = rng.choice([20, 90, 400, 1500], 3000)
    odds = -mixing.TILT * np.log(2) * np.floor(np.log2(size))
    lo, hi, budget = -60.0, 60.0, 0.4 * size.sum()
    for _ in range(mixing.HALVINGS):
        mid = (lo + hi) / 2
        lo, hi = (mid, hi) if (size / (1 + np.exp(-(mid + odds)))).sum() < budget else (lo, mid)
    p, times = 1 / (1 + np.exp(-(hi + odds))), np.zeros(3000)
    for _ in range(120):
        u = rng.random(3000)
        rank = u / (1 - u) / (p / (1 - p))
        taken = plain_take((list(zip(zip(rank.tolist(), range(3000), strict=True), size.tolist(), strict=True)), int(budget)))
        times[[i for _, i in taken]] += 1
    for s in np.unique(size):
        assert times[size == s].mean() / 120 == pytest.approx(p[size == s].mean(), abs=0.02)


def test_rows_without_an_id_draw_apart(spark):
    rows = spark.range(400).selectExpr("cast(null as long) AS doc_id", "'a b c d' AS text", "if(id < 300, 'x', 'y') AS source")
    got = mixing.mix(rows, carry=["source"]).select("doc.source", "pareto_rank", "taken", "target").collect()
    assert len({r["pareto_rank"] for r in got}) == 400
    for s in "xy":
        assert abs(sum(r["taken"] for r in got if r["source"] == s) - next(r["target"] for r in got if r["source"] == s)) <= 4


def test_gray_index_carries_groups_of_any_size():
    rng = np.random.default_rng(2)
    for n in (2, 3, 17, 900):
        f = np.unique(rng.integers(0, 2**62, n, dtype=np.int64))
        f = np.unique(np.append(f, f[: max(n // 3, 1)] ^ 5)).astype(np.uint64)
        index = simhash.GrayIndex(f)
        got = {(min(i, j), max(i, j)) for a, b in index.pairs(4) for i, j in zip(a.tolist(), b.tolist(), strict=True)}
        assert got == {(i, int(j)) for i in range(len(f)) for j in np.flatnonzero(np.bitwise_count(f[i] ^ f) <= 4) if j > i}
        assert index.opened > 0 and index.compared >= len(got)
    assert index.pruned > 0 and index.compared < len(f) * (len(f) - 1) / 2


def test_gray_index_keeps_groups_apart():
    f, group = np.array([1, 3, 1, 7, 9], np.uint64), np.array([5, 5, 8, 8, 9])
    got = {frozenset((int(i), int(j))) for a, b in simhash.GrayIndex(f, group).pairs(4) for i, j in zip(a, b, strict=True)}
    assert got == {frozenset((0, 1)), frozenset((2, 3))}


def test_links_pass_through_documents_without_an_id(spark, monkeypatch):
    prints = {"left": 0, "bridge": 0b1111, "right": 0b11111111, "far": 2**60 - 1}
    import pandas as pd

    from motifs.llm import common

    scratch = common.Scratch(spark)
    links = simhash.similar(scratch, spark.createDataFrame([(v,) for v in prints.values()], "f long"))
    assert {r["node"] for r in common.components(scratch, links).collect()} == {0, 0b1111, 0b11111111}
    monkeypatch.setattr(simhash, "_fingerprints", lambda texts: pd.Series([{"left": 0, "bridge": 15, "right": 255, "far": 2**60 - 1}[t] for t in texts]))
    docs = spark.createDataFrame([(7, "left"), (None, "bridge"), (9, "right"), (11, "far")], "doc_id long, text string")
    got = {r["doc"]["text"]: r["component_id"] for r in simhash.near_duplicates(docs).collect()}
    assert got == {"left": 7, "bridge": 7, "right": 7, "far": 11}
    assert sorted(r["text"] for r in simhash.one_of_each(docs).collect()) == ["far", "left"]


def test_simhash_of_a_hot_group_in_blocks(spark):
    rng = np.random.default_rng(3)
    words = [f"w{i}" for i in rng.integers(0, 900, 120)]
    rows = [(i, " ".join([*words[:60], f"x{i % 5}", *words[61:]])) for i in range(60)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    check_simhash(rows, simhash.near_duplicates(docs, carry=[], block=4).collect())


def test_rolling_hash_is_the_plain_polynomial():
    from motifs.llm import common, substrings

    h = np.random.default_rng(4).integers(0, 2**63, 90, dtype=np.int64).astype(np.uint64)
    for n in (1, 2, 8, 35, 90, 91):
        want = [0] * max(90 - n + 1, 0)
        for i in range(len(want)):
            for x in h[i : i + n].tolist():
                want[i] = (want[i] * 0x9E3779B97F4A7C15 + x) % 2**64
        assert substrings._rolling(h, n).tolist() == common.mixed(np.array(want, np.uint64)).tolist()


def test_the_automaton_decides_by_words():
    from motifs.llm import substrings

    rng = np.random.default_rng(5)
    words = [f"w{i}".encode() for i in rng.integers(0, 4000, 98)]
    held = substrings.Passages([b" ".join(words)])
    for a, b in ((0, 35), (17, 52), (63, 98), (5, 98), (40, 74), (0, 34)):
        text = [b"x", *words[a:b], b"y", *words[50:60]]
        assert held.marks([text])[0].tolist() == [False, *[b - a >= 35] * (b - a), *[False] * 11]
    assert not substrings.Passages([]).marks([words])[0].any()
    again = [b"a", b"b"] * 60
    assert substrings.Passages([b" ".join(again[:36])]).marks([again])[0].all()


def test_repeats_need_the_automaton(spark, monkeypatch):
    """Without the automaton's matches nothing is removed: codes only say where passages go."""
    import __spark_entry__  # noqa: F401  (workers then get functions by value, as patched here)
    from motifs.llm import substrings

    text = " ".join(f"v{i}" for i in range(60))
    docs = spark.createDataFrame([(1, text), (2, "head " + text), (3, "other")], "doc_id long, text string")
    assert sorted(r["n_removed"] for r in substrings.remove_repeats(docs).collect()) == [0, 60, 60]

    class Silent(substrings.Passages):
        """Passages whose automaton is empty."""

        def __init__(self, texts):
            super().__init__([])

    monkeypatch.setattr(substrings, "Passages", Silent)
    assert sorted(r["n_removed"] for r in substrings.remove_repeats(docs).collect()) == [0, 0, 0]


def test_quality_weights_are_the_log_ratio_of_the_models(spark):
    from motifs.llm import common, quality

    docs, labels = spark.read.parquet(f"{SF}/documents.parquet"), spark.read.parquet(f"{SF}/labels.parquet")
    mark = {r["doc_id"]: r["quality"] for r in labels.collect()}
    cache, rows = common.WordHash(), docs.collect()
    by = {r["doc_id"]: quality.counts(r["text"], cache) for r in rows}
    good = sum(c for i, c in by.items() if mark.get(i) == 1)
    ratio = quality.log_ratio(good, sum(by.values())).astype(np.float32)
    want = {i: 200 * float(c @ ratio) / max(int(c.sum()), 20) for i, c in by.items()}
    got = {r["doc_id"]: r for r in quality.resample(docs, labels, carry=[]).collect()}
    assert all(got[i]["log_weight"] == pytest.approx(w, abs=1e-3) for i, w in want.items())
    noise = sorted(r["gumbel_key"] - r["log_weight"] for r in got.values())
    assert -2.5 < noise[0] and abs(np.mean(noise) - 0.5772) < 0.3  # a Gumbel variable has the mean 0.5772
    cut = quality.cut_between(np.array([want[i] for i in mark]), np.array([mark[i] for i in mark]))
    assert sum(r["selected"] for r in got.values()) == sum(w >= cut for w in want.values())


def test_cut_between_labelled_rows():
    from motifs.llm import quality

    assert quality.cut_between(np.array([1.0, 5.0, 2.0, 9.0]), np.array([0, 1, 0, 1])) == 3.5
    assert quality.cut_between(np.array([3.0, 4.0]), np.array([1, 0])) in (2.0, 5.0)


def test_quality_rows_without_an_id_draw_apart(spark):
    from motifs.llm import quality

    rows = spark.createDataFrame([(None, "same text here")] * 50, "doc_id long, text string")
    got = quality.resample(rows, spark.createDataFrame([], "doc_id long, quality int"), keep=0.5, carry=[]).collect()
    assert len({r["gumbel_key"] for r in got}) == 50 and sum(r["selected"] for r in got) == 25


def test_links_of_doubles_as_small_as_they_come(spark):
    from motifs.llm import neighbours

    x = [[1e-60, 0.0], [1e-60, 1e-62], [0.0, 1e-60], [1e-200, 0.0], [1e200, 1e198], [1.0, 0.49], [1.0, 0.4843221048378525], [1.0, 0.4843221048378527]]
    rows = spark.createDataFrame(list(enumerate(x)), "vec_id long, embedding array<double>")
    y = np.array(x) / np.abs(x).max(1, keepdims=True)
    y /= np.linalg.norm(y, axis=1, keepdims=True)
    near = y @ y.T >= 0.9
    np.fill_diagonal(near, False)
    got = {r["vec_id"]: r for r in neighbours.link_vectors(rows).collect()}
    assert [got[i]["n_links"] for i in range(len(x))] == near.sum(1).tolist()
    assert all(r["audited_recall"] == 1.0 for r in got.values())
