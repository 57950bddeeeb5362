from pyspark.sql import functions as F

from arrivalcast.operators import history
from arrivalcast.streaming import ingest

SCHEMA = "query_id long, minute long, func string, shape int, sql_text string"


def test_stream_equals_batch_and_drops_late_rows(spark, tmp_path):
    base = 18_000_000
    parts = [[(i, base + i, "f", 0, f"SELECT {i} FROM t") for i in range(100)], [(200 + i, base + 500 + i, "f", 0, f"SELECT {i} FROM t") for i in range(100)], [(999, base + 3, "f", 0, "SELECT 1 FROM t"), (1000, base + 2000, "f", 0, "SELECT 2 FROM t")]]
    for k, rows in enumerate(parts):
        spark.createDataFrame(rows, SCHEMA).coalesce(1).write.parquet(f"file://{tmp_path}/in{k}")
        target = tmp_path / "all"
        target.mkdir(exist_ok=True)
        for f in (tmp_path / f"in{k}").glob("*.parquet"):
            f.rename(target / f"{k}.parquet")
        import os
        os.utime(target / f"{k}.parquet", (1000 + k, 1000 + k))
    got = ingest.drained(ingest.tumbling(ingest.log_stream(spark, f"file://{tmp_path}/all"), 10))
    closed = spark.createDataFrame([r for p in parts[:2] for r in p], SCHEMA)
    want = history.count(closed, 10)
    assert {(r.template_id, int(r.start.timestamp()) // 60 - 10_519_200, r.n) for r in got.collect()} == {(r.template_id, r.bucket, r.n) for r in want.collect()}
    assert got.agg(F.sum("n")).first()[0] == 200


def test_reservoir_is_uniform(spark, tmp_path):
    rows = [(i, 18_000_000, "f", 0, f"SELECT {i} FROM t{i // 1000 % 60}") for i in range(60_000)]
    spark.createDataFrame(rows, SCHEMA).coalesce(1).write.parquet(f"file://{tmp_path}/in")
    got = ingest.drained(ingest.reservoir(ingest.log_stream(spark, f"file://{tmp_path}/in"), 20), "update").collect()
    assert len(got) == 60 and all(r.seen == 1000 and len(set(r["sample"])) == 20 and {q // 1000 for q in r["sample"]} == {r["sample"][0] // 1000} for r in got)
    thirds = [sum(q % 1000 // 334 == part for r in got for q in r["sample"]) for part in range(3)]
    assert sum(thirds) == 1200 and all(320 < n < 480 for n in thirds)


def test_queries_that_made_their_input_up_read_events(spark):
    from arrivalcast.plans import QUERIES

    for name in ("feat_points", "w16_trigger"):
        plan = QUERIES[name](spark, "/root/testdata/sf0.001")._jdf.queryExecution().executedPlan().toString()
        assert "events.parquet" in plan
    calls = QUERIES["w16_trigger"](spark, "/root/testdata/sf0.001").collect()
    assert len(calls) > 30 and all(0 < r.delay_minutes <= 600 and r.unseen > 0.2 for r in calls)
    assert "fc_registry" not in QUERIES
