import hashlib

from arrivalcast.llm import exact


def test_groups(spark):
    rows = [(4, "a b"), (2, "ab"), (7, " a\tb\n"), (1, "A b"), (3, None), (9, ""), (8, "\x0b\x0c\r"), (6, "é "), (5, "é"), (11, "é")]
    got = {r.doc_id: r for r in exact.exact_groups(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert {i: r.keep_id for i, r in got.items()} == {4: 7, 2: 7, 7: 7, 1: 1, 3: 8, 9: 8, 8: 8, 6: 6, 5: 5, 11: 5}
    assert got[2].group_size == 3 and got[8].kept and not got[9].kept
    assert got[4].text_sha256 == hashlib.sha256(b"ab").hexdigest()


def test_edge_cases(spark):
    schema = "doc_id long, text string, keep_id int"
    assert exact.exact_groups(spark.createDataFrame([], schema)).count() == 0
    rows = [(None, "x", 1), (0, "x", 1), (-5, "x", 1), (None, "y" * 200_000, 1), (2**63 - 1, "z", 1), (-(2**63), "w", 1), (2, "x", 1), (2, "x", 1)]
    got = sorted(((r.doc_id, r.keep_id, r.group_size) for r in exact.exact_groups(spark.createDataFrame(rows, schema)).collect()), key=str)
    assert (None, -5, 5) in got and (0, -5, 5) in got and (None, None, 1) in got
    assert (2**63 - 1, 2**63 - 1, 1) in got and (-(2**63), -(2**63), 1) in got
