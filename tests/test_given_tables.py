"""Queries on small given tables against their SQL: their rows come from the table."""

import duckdb
import pytest

import __spark_entry__ as entry

TABLES = {
    "lineitem": "SELECT * FROM (VALUES ('A', 3.0), ('A', 12.0), ('N', 4.0), ('N', 4.0), ('R', 7.0), ('R', NULL)) t(l_returnflag, l_quantity)",
    "documents": "SELECT i::BIGINT AS doc_id, CASE WHEN i > 3 THEN 'en' END AS lang, 'x' AS text FROM (VALUES (0), (3), (8), (14)) t(i)",
    "events": "SELECT i AS event_id, CASE WHEN i < 60 THEN '{\"k\": ' || (i % 30) * 3 || '}' END AS props FROM range(70) r(i)",
}


@pytest.mark.parametrize("name", ["poset_lge", "poset_mce", "recursive_sequence", "source_generator", "synth_er_edges"])
def test_rows_come_from_the_given_table(spark, tmp_path, name):
    db = duckdb.connect()
    for t, sql in TABLES.items():
        db.execute(f"CREATE TABLE {t} AS {sql}")
        db.execute(f"COPY {t} TO '{tmp_path}/{t}.parquet' (FORMAT parquet)")
    want = db.execute(entry.oracle_sql()[name])
    columns, rows = [c[0] for c in want.description], want.fetchall()
    got = entry.queries()[name](spark, str(tmp_path))
    assert got.columns == columns and rows
    assert sorted(map(tuple, got.collect()), key=str) == sorted(rows, key=str)
