import random

import pytest
from pyspark.sql import functions as F

from arrivalcast.llm import mixing


def reshared(sizes, weights=(3, 1, 2)):
    """Targets by resharing the excess until none is above its cap."""
    order = sorted((s for s in sizes if s is not None)) + [None] * (None in sizes)
    w = {s: weights[i % 3] for i, s in enumerate(order)}
    total, fixed, free = 1.5 * sum(sizes.values()), {}, set(order)
    while free:
        rest = total - sum(fixed.values())
        give = {s: rest * w[s] / sum(w[x] for x in free) for s in free}
        over = {s for s in free if give[s] > 2 * sizes[s]}
        if not over:
            return fixed | give
        fixed |= {s: 2.0 * sizes[s] for s in over}
        free -= over
    return fixed


def test_targets_and_taken(spark):
    rng = random.Random(4)
    docs = [(i, " ".join("w" * rng.randrange(1, 4) for _ in range(rng.randrange(60))), rng.choice(["a"] * 20 + ["b", "ü", "z", None, "tiny"])) for i in range(2000)]
    docs += [(5000, None, "nothing"), (5001, "x " * 4000, "a"), (None, "q r", "b")]
    rows = mixing.plan(spark.createDataFrame(docs, "doc_id long, text string, source string").withColumn("size", F.lit("clash"))).collect()
    assert len(rows) == len(docs)
    sizes = {}
    for _, t, s in docs:
        sizes[s] = sizes.get(s, 0) + len((t or "").split())
    want = reshared(sizes)
    for s in sizes:
        own = [r for r in rows if r.source == s]
        assert all(r.target == pytest.approx(want[s]) and r.source_size == sizes[s] for r in own)
        assert abs(sum(r.taken for r in own) - want[s]) <= max(r.size for r in own) / 2 + 1e-6
        assert all(0 <= r.copies <= 2 and len(r.positions) == r.copies and all(0 <= p <= 1 for p in r.positions) for r in own)


def test_inverse_of_the_integral(spark):
    for schedule in mixing.SCHEDULES + (((0.0, 0.0), (0.25, 2.0), (0.5, 0.0), (1.0, 0.0)),):
        def integral(t):
            done = 0.0
            for (a, v), (b, w) in zip(schedule, schedule[1:]):
                x = min(max(t - a, 0.0), b - a)
                done += v * x + (w - v) / (b - a) * x * x / 2
            return done

        got = spark.range(1, 100).select((F.col("id") / 100).alias("u")).select("u", mixing.invert(schedule, F.col("u")).alias("t")).collect()
        for r in got:
            assert integral(r.t) / integral(1.0) == pytest.approx(r.u, abs=1e-9)


def test_mix_keeps_columns_and_repeats(spark):
    docs = spark.createDataFrame([(i, "w " * (i + 1), f"s{i % 4}", i) for i in range(200)], "doc_id long, text string, source string, position int")
    out = mixing.mix(docs)
    assert out.columns == docs.columns
    want = {r.doc_id: r.copies for r in mixing.plan(docs).collect() if r.copies}
    assert {r.doc_id: r["count"] for r in out.groupBy("doc_id").count().collect()} == want
    odd = spark.createDataFrame([(None, "a b", "s"), (None, "a b", "s"), (None, None, "t"), (7, "c", "s"), (7, "d e f", "s"), (7, "c", "t")], "doc_id long, text string, source string")
    assert mixing.mix(odd).count() == sum(r.copies for r in mixing.plan(odd).collect())
    assert mixing.plan(docs.limit(0)).count() == 0 and mixing.mix(docs.limit(0)).count() == 0


def test_rows_that_are_the_same_are_counted_and_dealt(spark):
    """No window holds them one by one, yet each has its row and the mix takes as many as planned."""
    from arrivalcast.llm.shared import unfolded

    same = spark.range(25_000).selectExpr("cast(null as long) doc_id", "'a b c' text", "'s' source", "id % 2 extra")
    other = spark.range(500).selectExpr("id doc_id", "repeat('x ', int(id % 40)) text", "concat('s', id % 3) source", "id extra")
    docs = same.unionByName(other)
    rows = mixing.plan(docs)
    assert rows.count() == 25_500 and rows.where("doc_id is null").count() == 25_000
    assert rows.where("doc_id is null").agg(F.max("alike")).first()[0] == 12_500
    target, taken = rows.where("source = 's'").agg(F.first("target"), F.sum("taken")).first()
    assert abs(target - taken) <= 1.5
    want = rows.groupBy("doc_id").agg(F.sum("copies").alias("n")).where("n > 0")
    got = mixing.mix(docs).groupBy("doc_id").agg(F.count(F.lit(1)).alias("n"))
    assert sorted(map(tuple, got.collect()), key=str) == sorted(map(tuple, want.collect()), key=str)
    assert {r.extra for r in mixing.mix(docs).where("doc_id is null").select("extra").distinct().collect()} == {0, 1}
    dealt = unfolded(spark.createDataFrame([("a", 7), ("b", 1), ("c", 3)], "k string, n long"), "n", 7, most=3).select("k", "i").collect()
    assert sorted(map(tuple, dealt)) == [("a", i) for i in range(7)] + [("b", 0)] + [("c", i) for i in range(3)]
