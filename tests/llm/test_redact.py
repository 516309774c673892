from reuse_graph.llm import pii

COLUMNS = "doc_id long, text string, kind string, spans array<int>"


def test_each_row_is_redacted_by_itself(spark):
    rows = [(1, "mail a@b.org", "k", [1]), (1, "from 10.0.0.1 to +49 170 1234567", None, None), (1, "mail a@b.org", "k", [1]), (None, None, "x", []), (2, "", "x", [2])]
    got = [tuple(r) for r in pii.redact(spark.createDataFrame(rows, COLUMNS)).collect()]
    want = [(1, "mail <email>", "k", [1]), (1, "from <ip> to <phone>", None, None), (1, "mail <email>", "k", [1]), (None, None, "x", []), (2, "", "x", [2])]
    assert sorted(got, key=str) == sorted(want, key=str)
    only = pii.redact(spark.createDataFrame(rows[1:2], COLUMNS), kinds=("ip",), least=0.9)
    assert [r["text"] for r in only.collect()] == [rows[1][1]]  # no context word lifts the ip to 0.9
    assert pii.redact(spark.createDataFrame([], COLUMNS)).collect() == []


def test_overlapping_spans_go_as_one():
    assert pii.redacted("host a@10.0.0.1 x", ("email", "ip"), 0.0) == "host <email> x"
    assert pii.redacted("a@b.org,c@d.org", pii.BASE, 0.0) == "<email>,<email>"
