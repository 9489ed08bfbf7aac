"""Inputs on which an operator once stopped before the whole job."""

import numpy as np

from motifs.llm import neighbours

from .test_operators import brute_links, vectors


def test_links_between_full_lists_are_found(spark):
    rng = np.random.default_rng(8)
    a, other = np.linalg.qr(rng.normal(size=(64, 2)))[0].T
    b = 0.93 * a + np.sqrt(1 - 0.93**2) * other
    x = np.concatenate([c + rng.normal(size=(100, 64)) * 0.008 for c in (a, b)]).astype(np.float32).astype(float)
    near = brute_links(x)
    assert near.sum() > 30000
    got = {r["vec_id"]: r for r in neighbours.link_vectors(vectors(spark, x)).collect()}
    assert [got[i]["n_links"] for i in range(200)] == near.sum(1).tolist()
    assert {r["component_id"] for r in got.values()} == {0} and sum(r["kept"] for r in got.values()) == 1


def test_budget_left_by_a_long_row_is_filled(spark, monkeypatch):
    from pyspark.sql import functions as F

    from motifs.llm.common import Scratch
    from motifs.llm.ranking import take_in_order

    amounts = [(i, (i + 0.5) / 301, 20000 if i == 180 else 100) for i in range(301)]
    amounts += [(1000 + i, (i + 0.5) / 5, a) for i, a in enumerate((700, 900, 250, 60, 0))]
    rows = spark.createDataFrame([("a" if i < 1000 else "b", z, a, 25000 if i < 1000 else 1000, 301 if i < 1000 else 5, i) for i, z, a in amounts], "__g string, __z double, __a long, __b long, __n long, id long")
    got = take_in_order(Scratch(spark), rows.withColumn("__tie", F.struct("id"))).where("__taken").groupBy("__g").agg(F.sum("__a"), F.sort_array(F.collect_list("id"))).collect()
    assert {r[0]: r[1] for r in got} == {"a": 25000, "b": 1010}
    assert next(r[2] for r in got if r[0] == "b") == [1000, 1002, 1003]
