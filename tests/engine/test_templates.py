import random

import pandas as pd
import pytest
from pyspark.sql import functions as F

from arrivalcast.functions import templating as T
from arrivalcast.functions.udfs import template_exact
from arrivalcast.operators import history
from arrivalcast.sources import traces
from arrivalcast.sources.tables import even, read

ZOO = [
    ("SELECT a FROM t2 WHERE a_1 = 'it''s' AND b > -3.5e2", "select a from t2 where a_1=? and b>?"),
    ("select a from t2 where a_1 = 'x'   AND b > 7 ;", "select a from t2 where a_1=? and b>?"),
    ("SELECT a -1 FROM t WHERE h = 0x1F", "select a -? from t where h=?"),
    ("SELECT a FROM t WHERE b IN (1, 2,3)", "select a from t where b in(?)"),
    ("INSERT INTO t (a) VALUES (1,'x'), (2, 'y')", "insert into t(a)values(?,?)"),
    ("INSERT INTO t (a) VALUES (NULL, TRUE)", "insert into t(a)values(?,?)"),
    ("UPDATE t SET a = 5 WHERE c BETWEEN -1 AND 2", "update t set a=? where c between ? and ?"),
    ("SELECT 1 -- note 5\n FROM t /* 6 */ LIMIT 3", "select ? from t limit ?"),
    ("", ""),
    (None, None),
]


def test_zoo(spark):
    df = spark.createDataFrame([(a, b) for a, b in ZOO], "sql_text string, want string")
    rows = df.select("want", T.template(F.col("sql_text")).alias("got"), template_exact("sql_text").alias("exact"), T.template(T.template(F.col("sql_text"))).alias("again")).collect()
    for r in rows:
        assert r.got == r.want and r.exact == r.want and r.again == r.want
    assert isinstance(pd.Series([1]), pd.Series)


def test_batches_and_literals(spark):
    df = spark.createDataFrame([("INSERT INTO t (a, b) VALUES (1, 'x'), (2, 'y''z'), (3, NULL)",), ("SELECT 1",)], "s string")
    rows = df.select(T.tuples(F.col("s")).alias("n"), T.literals(F.col("s")).alias("l")).collect()
    assert [r.n for r in rows] == [3, 0] and rows[0].l == ["1", "'x'", "2", "'y''z'", "3"]


def log_rows(spark, rows):
    return spark.createDataFrame(rows, "query_id long, minute long, func string, shape int, sql_text string")


def test_history_keeps_totals(spark):
    log = log_rows(spark, [(i, i * 37 % 50_000, "f", 0, f"SELECT a FROM t WHERE b = {i}" if i % 3 else "DELETE FROM t") for i in range(3000)] + [(9999, 1, "f", 0, None)])
    minute = history.count(log)
    assert minute.agg(F.sum("n")).first()[0] == 3000
    small = history.compact(minute, 60_000)
    assert small.agg(F.sum("n")).first()[0] == 3000 and small.count() < minute.count()
    assert {r.res_minutes for r in small.collect()} <= {1, 60, 1440}
    dense = history.densify(history.count(log, 60), 0, 6000, 60)
    assert dense.count() == 2 * 100


def test_reservoir_is_a_bounded_mergeable_sample(spark):
    log = log_rows(spark, [(i, 0, "f", 0, f"SELECT a FROM t WHERE b = {i}") for i in range(500)] + [(1000, 0, "f", 0, "DELETE FROM t")])
    got = history.reservoir(log, 20).collect()
    assert sorted(r.slot for r in got if r.params) == list(range(1, 21)) and len(got) == 21
    again = history.reservoir(log.repartition(7), 20).collect()
    assert {(r.template_id, r.slot, r.query_id) for r in got} == {(r.template_id, r.slot, r.query_id) for r in again}
    seen = [0] * 500
    for seed in range(30):
        for r in history.reservoir(log, 20, seed).where("query_id < 500").collect():
            seen[r.query_id] += 1
    assert sum(seen) == 600 and max(seen) <= 8


def test_semantic_twins_merge(spark):
    log = log_rows(spark, [(1, 0, "f", 0, "SELECT a, b FROM t WHERE x = 1 AND y > 2"), (2, 0, "f", 1, "SELECT b, a FROM t WHERE y > 5 AND x = 3"), (3, 0, "f", 2, "SELECT a FROM t WHERE x = 1")])
    classes = history.semantic_classes(history.facts(history.dictionary(log))).collect()
    assert len(classes) == 3 and len({r.class_id for r in classes}) == 2


def test_exact_parser_reads_all_forms(spark):
    log = log_rows(spark, [(1, 0, "f", 0, "SELECT a FROM t WHERE x = 1"), (2, 0, "f", 0, "UPDATE t SET a = 1 WHERE b = 2"), (3, 0, "f", 0, "DELETE FROM t WHERE b = 2"), (4, 0, "f", 0, "INSERT INTO t (a, b) VALUES (1, 2)"), (5, 0, "f", 0, "NOT SQL AT ALL")])
    roots = history.parsed_kind(spark, history.dictionary(log)).collect()
    assert sum(r.root is None for r in roots) == 1


def test_brackets_that_change_nothing_go(spark):
    same = [
        ["select a from t where a = 1 and b > 2", "select a from t where (a=1)and(b>2)", "SELECT a FROM t WHERE((a = 1) AND (b > 2))", "select a from t where ((a = 5 and b > 7)) ;"],
        ["select a from t where a in (1, 2) and b like 'x'", "select a from t where (a in (3)) and (b like 'y')", "select a from t where ((a in (3)) and b like 'y')"],
        ["select a from t where a = 1 and b = 2 and c = 3", "select a from t where a = 1 and (b = 2 and c = 3)"],
        ["select a from t where a between 1 and 2", "select a from t where (a between 1 and 2)"],
    ]
    apart = ["select a from t where (a = 1 or b = 2) and c = 3", "select a from t where a = 1 or b = 2 and c = 3", "select sum(a) from t", "select a from t where f(a) = 1"]
    read = lambda texts: [r.t for r in spark.createDataFrame([(x,) for x in texts], "x string").select(T.template(F.col("x")).alias("t")).collect()]
    for group in same:
        assert len(set(read(group))) == 1, read(group)
    assert len(set(read(apart))) == 4


def test_trees_of_templates(spark):
    rows = spark.createDataFrame([("a", "select x from t where y=?"), ("b", "select sum(x)from t join u on t.a=u.b group by x"), ("c", "no such statement")], "template_id string, template string")
    got = {r.template_id: (r.root, r.nodes, r.tables) for r in history.parsed_kind(spark, rows).collect()}
    assert got["a"] == ("Project", ["Project", "Filter", "UnresolvedRelation"], ["t"])
    assert got["b"][0] == "Aggregate" and got["b"][2] == ["t", "u"] and got["c"] == (None, None, None)


@pytest.mark.parametrize("trace", ["cyclic", "spiky", "evolving", "raw"])
def test_folded_log_says_the_same(spark, trace):
    table = {"spiky": "orders", "evolving": "lineitem"}.get(trace, "events")
    read(spark, "/root/testdata/sf0.001", table).createOrReplaceTempView(table)
    want = spark.sql(traces.log_sql(trace, "spark")).select("query_id", "minute", "func", "shape", "sql_text")
    got = traces.query_log(spark, "/root/testdata/sf0.001", trace)
    assert got.count() == want.count() > 0 and got.exceptAll(want).isEmpty()
    folded = traces.folded_log(spark, "/root/testdata/sf0.001", trace)
    assert folded.agg(F.sum("copies")).first()[0] == want.count()
    rows = lambda df: sorted(map(tuple, df.collect()))
    assert rows(history.count(folded, 1440)) == rows(history.count(want, 1440))
    assert rows(history.dictionary(folded)) == rows(history.dictionary(want))


def test_bare_texts_have_the_template_of_the_statement(spark):
    rng = random.Random(5)
    parts = ["'", "''", "-", "--", "/*", "*/", "\n", " ", "  ", ",", "(", ")", "=", "<", "5", "12", "0", "0x1f", "1.5", ".5", "5.", "1e5", "2e-3", "e", "and ", "between ", "in(", "values(", "where ", "a_1", "?", ";", "null", "+", "*", "/", "'a 5'", "limit ", "'it''s 7'", "-3", "5K", "é"]
    texts = [(a,) for a, _ in ZOO] + [("".join(rng.choice(parts) for _ in range(rng.randint(1, 14))),) for _ in range(5000)]
    df = spark.createDataFrame(texts, "x string")
    assert df.where(~T.template(T.bare(F.col("x"))).eqNullSafe(T.template(F.col("x")))).isEmpty()
    log = spark.createDataFrame([(f"SELECT a FROM t WHERE b = {i} AND c > -{i}.5 AND d = 'x{i}' -- {i}",) for i in range(500)], "x string")
    assert log.select(T.bare(F.col("x"))).distinct().count() == 1


def test_moments_merge_over_texts(spark):
    rows = [(f"SELECT a FROM t WHERE b = {i}" + (" ;" if i % 2 else "") + ("  " if i % 3 else ""), float(i * i) if i % 5 else None) for i in range(1, 60)] + [("DELETE FROM t", 4.0), (None, 1.0)]
    df = spark.createDataFrame(rows, "sql_text string, v double")
    want = {r.t: (r.n, r.m, r.s) for r in df.where("sql_text is not null").groupBy(T.template_id(F.col("sql_text")).alias("t")).agg(F.count("v").alias("n"), F.avg("v").alias("m"), F.stddev_samp("v").alias("s")).collect()}
    got = {r.template_id: (r.n, r["mean"], r.spread) for r in history.moments(df, F.col("v")).collect()}
    assert got.keys() == want.keys() and all(got[k] == pytest.approx(want[k]) for k in got)


def test_count_runs_the_chain_once_for_many_intervals(spark):
    rows = [(i, minute, f"SELECT a FROM t WHERE b = {i} AND c1 = {sign}{i % 3}.5") for i, (minute, sign) in enumerate((m, s) for m in range(-5, 5000, 7) for s in ("", "-"))]
    rows += [(-1, 3, None), (-2, 4000, "")]
    log = spark.createDataFrame(rows, "query_id long, minute long, sql_text string")
    found = history.count(log, 2)
    want = log.where("sql_text is not null").groupBy(T.template_id(F.col("sql_text")).alias("template_id"), (F.floor(F.col("minute") / 2) * 2).alias("bucket")).count()
    assert sorted(map(tuple, found.collect())) == sorted(map(tuple, want.collect()))
    plan = found._jdf.queryExecution().optimizedPlan().toString()
    assert plan.index("Generate explode") < plan.index("regexp_replace")  # the chain stands below what deals the intervals
    assert "regexp_replace" not in plan[: plan.index("Generate explode")]


def test_plain_numbers_of_bare(spark):
    old = r"(?=[0-9])(?<=[\s=<>(,*/]|(?<![a-z0-9_?.])[+-])[0-9]+(?:\.[0-9]+)?(?:e[-+]?[0-9]+)?(?=[\s,;)=<>+*/-]|$)"
    rng = random.Random(7)
    texts = [("".join(rng.choice("0123a.e+-= ,()?_\n;") for _ in range(rng.randrange(25))),) for _ in range(5000)]
    rows = spark.createDataFrame(texts, "t string")
    assert rows.where(F.regexp_replace("t", old, "0") != F.regexp_replace("t", T.PLAIN, "0")).count() == 0


@pytest.mark.parametrize("size, dealt", [(100_000, False), (500, True)])
def test_rows_of_one_row_group_are_spread(spark, tmp_path, size, dealt):
    """A file of many splits whose rows lie in one row group gives every task its part of the statements."""
    import pyarrow.parquet as pq

    pq.write_table(pq.read_table("/root/testdata/sf0.01/events.parquet"), tmp_path / "events.parquet", row_group_size=size)
    whole = traces.folded_log(spark, "/root/testdata/sf0.01").agg(F.count(F.lit(1)), F.sum(F.xxhash64("sql_text") % 1000)).first()
    spark.conf.set("spark.sql.files.maxPartitionBytes", "16k")
    spark.conf.set("spark.sql.files.openCostInBytes", "4k")
    try:
        rows = read(spark, str(tmp_path), "events")
        assert rows.rdd.getNumPartitions() >= 4 and even(rows, 4) is dealt
        log = traces.folded_log(spark, str(tmp_path))
        held = [r["count"] for r in log.groupBy(F.spark_partition_id()).count().collect()]
        assert len(held) >= 4 and max(held) * 4 <= 2 * sum(held)
        assert log.agg(F.count(F.lit(1)), F.sum(F.xxhash64("sql_text") % 1000)).first() == whole
    finally:
        spark.conf.unset("spark.sql.files.maxPartitionBytes")
        spark.conf.unset("spark.sql.files.openCostInBytes")


@pytest.mark.parametrize("trace", ["cyclic", "spiky"])
def test_profile_holds_dictionary_and_counts(spark, trace):
    """What one pass counts gives the same templates, first and last minutes and arrivals as a pass for each."""
    log = traces.folded_log(spark, "/root/testdata/sf0.001", trace)
    held = history.profile(log, 10).localCheckpoint()
    own, whole = history.listed(held), history.dictionary(log)
    assert own.columns == whole.columns and own.dtypes == whole.dtypes
    assert sorted(own.collect()) == sorted(whole.collect())
    assert sorted(held.select("template_id", "bucket", "n").collect()) == sorted(history.count(log, 10).collect())
