from arrivalcast.operators import cluster
from arrivalcast.plans import chain


def test_epochs_in_one_pass_equal_epochs_one_by_one(spark, monkeypatch):
    d, rows = "/root/testdata/sf0.001", lambda df: sorted(map(tuple, df.collect()))
    monkeypatch.setitem(chain.GRID, "spiky", (*chain.GRID["spiky"][:2], 450))
    jobs = spark.sparkContext.statusTracker()
    spark.sparkContext.setJobGroup("epochs", "epochs")
    got = rows(chain.epochs(spark, d, "spiky", 0.8))
    assert len(jobs.getJobIdsForGroup("epochs")) < 30
    monkeypatch.setattr(cluster, "BATCH_BYTES", 0)
    want = rows(chain.epochs(spark, d, "spiky", 0.8000000001))
    spark.sparkContext.setLocalProperty("spark.jobGroup.id", None)
    assert got == want and len({r[0] for r in got}) == 5


def test_split_reads_its_series(spark):
    from arrivalcast.plans import QUERIES

    plan = QUERIES["fc_split"](spark, "/root/testdata/sf0.001")._jdf.queryExecution().optimizedPlan().toString()
    assert "parquet" in plan


def test_small_sets_are_ranked_as_large_ones(spark, monkeypatch):
    from arrivalcast.operators import cluster
    from arrivalcast.plans import chain

    d = "/root/testdata/sf0.001"
    asked = lambda rho: sorted(map(tuple, chain.discovered(spark, d, "evolving", rho).collect()))
    whole, small = cluster.epoch, asked(0.9)
    assert small and chain._ranked  # the way without jobs, which the next lines shut off
    monkeypatch.setattr(chain, "_kept", {k: v for k, v in chain._kept.items() if k[2] != "clusters"})
    monkeypatch.setattr(cluster, "BATCH_BYTES", 0)
    monkeypatch.setattr(cluster, "epoch", lambda previous, own, rho: whole(previous, own, rho, batch=1024))
    assert asked(0.9) == small
