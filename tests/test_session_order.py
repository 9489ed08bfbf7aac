"""Session queries against their twins where seconds hide what decides a gap, and events of one moment have no id."""

import duckdb
import pytest

from motifs import registry

NAMES = (
    "edge_table", "edge_codes", "local_support_edges", "filter_bound_edges", "paths2", "paths3", "mine", "levelwise",
    "mine_directed", "mine_raw_keys_directed", "lattice_caps_directed", "prefilter_edges_directed",
)


@pytest.fixture(scope="module")
def events(tmp_path_factory):
    """Ten users: a gap of 43,199.3 s between whole seconds 43,200 apart, one of 43,200 s, and two events of one moment, one of them without an id."""
    folder = tmp_path_factory.mktemp("events")
    moments = ("02 00:00:00.9', 'view'", "02 12:00:00.2', 'error'", "03 00:00:00.2', 'buy'", "03 00:00:00.2', 'view'", "03 11:59:59.9', 'error'")
    rows = [f"({'NULL' if i == 3 else u * 10 + i}, {u}, TIMESTAMP '2024-01-{at})" for u in range(10) for i, at in enumerate(moments)]
    with duckdb.connect() as con:
        con.execute(f"COPY (SELECT * FROM (VALUES {', '.join(rows)}) e(event_id, user_id, ts, event_type)) TO '{folder}/events.parquet'")
        con.execute(f"CREATE VIEW events AS SELECT * FROM '{folder}/events.parquet'")
        yield str(folder), con


@pytest.mark.parametrize("name", NAMES)
def test_rows_are_those_of_the_twin(spark, events, name):
    folder, con = events
    want = con.execute(registry.oracle_sql()[f"{name}_session"])
    columns = [d[0] for d in want.description]
    rows = sorted(want.fetchall())
    assert rows and sorted(tuple(r) for r in registry.queries()[f"{name}_session"](spark, folder).select(*columns).collect()) == rows
