"""SQL twins of single operators on made rows that the given tables lack: odd spans, nulls, capped sources, repeats."""

import random

import duckdb

from reuse_graph.llm import mixing, pii

PIECES = [
    "GB82 WEST 1234 5698 7654 32", "GB82WEST12345698765432", "DE89370400440532013000", "DE89 3704 0044 0532 0130 01", "XGB82WEST12345698765432",
    "123-45-6789", "taxpayer (123-45-6789)", "ssn: 219-09-9999", "000-12-3456", "123-00-4567", "1123-45-6789", "123-45-6789-", "4111 1111 1111 1111", "4111-1111-1111-1112", "5500005555555559",
    "a.b+c@host.example.org", "@x.y", "a@b", "a@b.c@d.e", "10.0.0.255", "10.0.0.256", "1.2.3.4.5.6.7.8", "0001.002.3.4", "+44 (20) 7946-0958", "+1 2", "+49.30.1234567",
    "iban", "SSN", "Social Security", "card", "hotel", "tel", "ip", "e-mail", "é😀", "½", "_tel_", "AND", "OK", "x", "\n", "", " ", "  ", ",", "7",
]


def twin(sql, rows, types):
    con = duckdb.connect()
    con.execute(f"CREATE TABLE documents ({types})")
    if rows:
        con.executemany(f"INSERT INTO documents VALUES ({', '.join('?' for _ in rows[0])})", rows)
    found = con.sql(sql)
    return found.columns, sorted(map(repr, found.fetchall()))


def of_spark(df, columns):
    return sorted(repr(tuple(r)) for r in df.select(*columns).collect())


def test_personal_data_equals_its_twin(spark, tmp_path):
    rng = random.Random(41)
    rows = [(i, "".join(rng.choice(PIECES) + rng.choice(["", " ", " ", "-", "x" * rng.randrange(60)]) for _ in range(rng.randrange(1, 12)))) for i in range(1500)]
    rows += [(0, rows[0][1]), (1, None), (None, "a@b.c"), (2, "")]
    columns, want = twin(pii.ORACLE_SQL, rows, "doc_id BIGINT, text VARCHAR")
    assert sum("iban" in w for w in want) > 50 and sum("national_id" in w for w in want) > 10
    spark.createDataFrame(rows, "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    assert of_spark(pii.op5_personal_data(spark, str(tmp_path)), columns) == want


def test_mix_equals_its_twin(spark, tmp_path):
    rng = random.Random(42)
    many = [(i, " ".join("w" * rng.randrange(1, 4) for _ in range(rng.randrange(0, 80))), rng.choice(["a", "b", "b", "b", "b", "c", None, "ü", "𝔸", "tiny"] if i % 40 == 0 else ["b", "b", "c", None])) for i in range(700)]
    many += [*many[:30], (3, None, "a"), (None, "x y z", "a"), (5, "other text", None), (6, "", "empty"), (7, None, "null only")]
    for name, rows in (("many", many), ("none", []), ("blank", [(1, None, "a"), (2, "", None)])):
        columns, want = twin(mixing.ORACLE_SQL, rows, "doc_id BIGINT, text VARCHAR, source VARCHAR")
        spark.createDataFrame(rows, "doc_id long, text string, source string").write.parquet(f"{tmp_path}/{name}/documents.parquet")
        assert of_spark(mixing.op9_source_mix(spark, f"{tmp_path}/{name}"), columns) == want
