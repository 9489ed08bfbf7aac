"""Reports of the order collection from counts made order by order, against their joins."""

import pytest

from motifs import registry
from motifs.operators import ordercounts, reports
from motifs.sources import workspace

TABLES = {
    "region": ("r_regionkey long, r_name string", [(0, "ASIA"), (1, "EUROPE")]),
    "nation": ("n_nationkey long, n_regionkey long", [(0, 0), (1, 1), (2, 7)]),
    "customer": ("c_custkey long, c_nationkey long, c_mktsegment string", [(1, 0, "M"), (2, 1, None), (3, 2, "M")]),
    "supplier": ("s_suppkey long, s_nationkey long", [(1, 0), (2, 1), (3, 2)]),
    "part": ("p_partkey long, p_size long, p_type string", [(1, 3, "t"), (2, 40, "t"), (3, None, "t")]),
    # order 4 has no lines, 5 no customer, 6 only lines without a part or place, 7 is missing, 8's customer has no place
    "orders": ("o_orderkey long, o_custkey long, o_orderpriority string", [(1, 1, "p"), (2, 2, "p"), (3, 1, "p"), (4, 1, "p"), (5, 9, "p"), (6, 2, "p"), (8, 3, "p"), (11, 1, "p")]),
    "lineitem": (
        "l_orderkey long, l_partkey long, l_suppkey long, l_returnflag string",
        [(1, 1, 1, "A"), (1, 1, 2, "R"), (1, 2, 1, "A"), (1, 3, 2, "N"), (2, 1, 1, "A"), (2, 2, 1, "A"), (3, 3, 2, "R"), (5, 1, 1, "A"), (6, 9, 1, "A"), (6, 1, 3, "A"), (7, 2, 2, "R"), (7, 1, 2, "A"), (8, 1, 2, "N"), (11, 1, 1, "A")],
    ),
}


def _write(spark, folder, more=()):
    for name, (schema, rows) in TABLES.items():
        spark.createDataFrame(rows + [r for t, r in more if t == name], schema).write.parquet(f"{folder}/{name}.parquet")
    return str(folder)


@pytest.mark.parametrize("more", [(), (("orders", (1, 2, "p")), ("lineitem", (1, 2, 2, None)))], ids=["keys", "odd keys"])
def test_counts_of_single_rows_are_those_of_the_joins(spark, tmp_path, more):
    folder = _write(spark, tmp_path, more)
    counts = ordercounts.local_counts(spark, folder, reports.PARTS)
    assert (counts is None) == bool(more)
    for what in reports.BY_COUNTS:
        want = workspace.run(spark, folder, reports.spark_sql("order", what, "0.1"))
        got = registry.queries()[what](spark, folder)
        assert got.dtypes == want.dtypes and sorted(map(repr, got.collect())) == sorted(map(repr, want.collect())), what
