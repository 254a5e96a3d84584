"""Sessions of a stream, which are too many for the driver."""

import shutil

import duckdb
import pytest

from lakeindex.workloads import registry

#: user, minute; 60 minutes after another one is still the same session, a second more is not; over a year lies between some.
EVENTS = [(1, 0), (1, 60), (1, 120), (1, 181), (2, 5), (2, 700_000), (3, 0), (3, 600_000), (3, 600_060), (3, 600_121)]


@pytest.mark.parametrize("given", [EVENTS, []])
def test_sessions_are_appended_to_files(spark, sf_dir, tmp_path, given):
    d = str(shutil.copytree(sf_dir, tmp_path / "sf"))
    con, rows = duckdb.connect(), ", ".join(str(x) for x in given) or "(0, 0)"
    con.execute(f"CREATE TABLE events AS SELECT (row_number() OVER ())::BIGINT AS event_id, TIMESTAMP '2024-01-01' + to_minutes(m) AS ts, u::BIGINT AS user_id, 'view' AS event_type, 1.0::DOUBLE AS value, '{{}}' AS props FROM (VALUES {rows}) t(u, m) WHERE {bool(given)}")
    (tmp_path / "sf/events.parquet").chmod(0o644)
    con.execute(f"COPY events TO '{d}/events.parquet' (FORMAT parquet)")
    df = registry.queries()["st_session"](spark, d)
    assert not given or df.inputFiles()  # a memory sink has none: its rows are on the driver
    assert sorted(map(tuple, df.collect())) == sorted(con.execute(registry.oracle_sql()["st_session"]).fetchall())
