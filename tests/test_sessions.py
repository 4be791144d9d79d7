"""Sessions of a stream: the whole table by SQL, odd events too, without state or rows that pile up."""

import duckdb
import pytest

import __spark_entry__ as entry
from tests.test_queries import SF

CASES = {
    "none": "FALSE",
    "a whole gap, null users, ties": "ts IS NOT NULL",
    "events without a time": "TRUE",
}
EVENTS = """SELECT id::BIGINT AS event_id, ts::TIMESTAMP AS ts, u::BIGINT AS user_id, kind::VARCHAR AS event_type, 1.0::DOUBLE AS value, NULL::VARCHAR AS props FROM (VALUES
  (1, '2024-01-01 00:00:00', 1, 'click'), (2, '2024-01-01 00:30:00', 1, 'view'), (3, '2024-01-01 00:59:59.999999', 1, 'click'), (4, '2024-01-01 05:00:00', NULL, 'click'),
  (5, '2024-01-01 05:10:00', NULL, NULL), (6, '2024-01-31 23:50:00', NULL, 'view'), (7, '2024-01-31 23:50:00', 2, 'view'), (8, '2024-01-31 23:50:00', 2, 'click'),
  (9, NULL, 3, 'click'), (10, NULL, 1, NULL)) t(id, ts, u, kind)"""


COLUMNS = ["user_id", "sessions", "n", "clicks"]


def rows(frame) -> list[tuple]:
    return sorted((tuple(r) for r in frame.select(*COLUMNS).collect()), key=str)


def by_sql(sf: str) -> list[tuple]:
    con = duckdb.connect()
    con.execute(f"CREATE VIEW events AS SELECT * FROM '{sf}/events.parquet'")
    return sorted(con.execute(f"SELECT {', '.join(COLUMNS)} FROM ({entry.oracle_sql()['stream_session_users']})").fetchall(), key=str)


@pytest.mark.parametrize("case", CASES)
def test_odd_sessions(spark, tmp_path, case):
    duckdb.connect().execute(f"COPY (SELECT * FROM ({EVENTS}) WHERE {CASES[case]}) TO '{tmp_path}/events.parquet'")
    assert rows(entry.queries()["stream_session_users"](spark, str(tmp_path))) == by_sql(str(tmp_path))


def test_closed_sessions_leave_state_for_files(spark):
    provider = spark.conf.get("spark.sql.streaming.stateStore.providerClass")
    got = entry.queries()["stream_session_users"](spark, SF)
    written = [f for f in got.inputFiles() if "/drained-" in f]
    assert written and "grove_sessions" not in [t.name for t in spark.catalog.listTables()]  # nothing is held by the driver
    state = spark.read.format("statestore").load(written[0].split("/rows/")[0] + "/state")
    assert state.count() == 1  # the session of the closing row
    assert rows(got) == by_sql(SF)
    assert spark.conf.get("spark.sql.streaming.stateStore.providerClass") == provider
