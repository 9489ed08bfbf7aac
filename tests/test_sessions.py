"""Gaps between events against the twin, to the microsecond and in any time zone."""

import duckdb
import pytest

from motifs import registry


@pytest.fixture
def events(tmp_path):
    rows = "(1, TIMESTAMP '2024-01-02 00:00:00.9', 7, 'view'), (2, TIMESTAMP '2024-01-02 12:00:00.2', 7, 'error'), (3, TIMESTAMP '2024-01-03 00:00:00.2', 7, 'view'), (4, TIMESTAMP '2024-03-30 20:00:00', 8, 'view'), (5, TIMESTAMP '2024-03-31 07:59:59.999999', 8, 'view'), (6, TIMESTAMP '2024-03-31 19:59:59.999999', 8, 'view')"
    with duckdb.connect() as con:
        con.execute(f"COPY (SELECT * FROM (VALUES {rows}) e(event_id, ts, user_id, event_type)) TO '{tmp_path}/events.parquet'")
        con.execute(f"CREATE VIEW events AS SELECT * FROM '{tmp_path}/events.parquet'")
        yield str(tmp_path), con


@pytest.mark.parametrize("zone", ["UTC", "Europe/Berlin"])
def test_gaps_are_those_of_the_twin(spark, events, zone):
    folder, con = events
    before = spark.conf.get("spark.sql.session.timeZone")
    spark.conf.set("spark.sql.session.timeZone", zone)
    try:
        for name in ("edge_table_session", "edge_codes_session", "support_edges_session"):
            want = con.execute(registry.oracle_sql()[name])
            columns = [d[0] for d in want.description]
            got = sorted(tuple(r) for r in registry.queries()[name](spark, folder).select(*columns).collect())
            assert got == sorted(want.fetchall()), name
    finally:
        spark.conf.set("spark.sql.session.timeZone", before)
