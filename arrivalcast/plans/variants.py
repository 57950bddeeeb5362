"""Queries of variants and ablations that have no place elsewhere."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..operators import cluster, features, forecast, history, metrics
from ..streaming import ingest
from . import chain
from . import forecasts as fc
from .registry import class_features, folded, query
from .surrounding import stream


@query()
def cl_logical(spark, d):
    """Clusters by statement form, rho tuned so that the three largest hold about 70 % of the volume."""
    names = cluster.keep(history.dictionary(folded(spark, d)), "dictionary")  # read in every round
    f = cluster.keep(features.logical(history.facts(names)).select(F.col("template_id").alias("class_id"), "vec", F.lit(0).alias("first")), "logical")
    rho, found = cluster.match_volume(f, names.select(F.col("template_id").alias("class_id"), F.col("total").alias("n")), 0.7, rounds=4)
    return found.withColumn("rho", F.lit(rho))


@query()
def cl_dbscan_incremental(spark, d):
    """On-line DBSCAN: the labels before and after a sixth of the templates arrives."""
    f = cluster.keep(class_features(spark, d), "features")
    before = cluster.dbscan(f.where("class_id % 6 < 5"), cluster.RHO, 4)
    after = cluster.dbscan_insert(before, f.where("class_id % 6 = 5"), cluster.RHO, 4)
    return before.select("class_id", F.col("label").alias("old")).join(after.select("class_id", "label"), "class_id", "full")


@query()
def feat_physical(spark, d):
    """Estimated rows read with and without the best index, the features that are not used further."""
    return fc.costed(spark, d).groupBy("query").agg(F.min("index_cost").alias("rows_with_index"), F.max("scan_cost").alias("rows_read"))


@query()
def fc_cv(spark, d):
    """Cross-validation over time: three folds, three lengths of input, all models that have one, two horizons."""
    jobs = [(f"p{p}", m, p, h, s, s + 84, 336) for m in ("lr", "kr", "fnn", "rnn", "psrnn") for h in (1, 24) for p in (12, 24, 48) for s in (336, 420, 504)]
    return metrics.log_mse(forecast.forecast(chain.series(spark, d, "cyclic", until=336), jobs))


@query()
def param_reservoir_stream(spark, d):
    """Sequential reservoir of parameters as stream state; the last state of each template."""
    updates = ingest.drained(ingest.reservoir(stream(spark, d)), "update")
    return updates.groupBy("template_id").agg(F.max("seen").alias("seen"), F.max_by(F.size("sample"), "seen").alias("held"))


@query()
def tpl_canonical(spark, d):
    """Templates as the fast pass makes them, and how Spark's parser reads each."""
    names = cluster.keep(history.dictionary(folded(spark, d)), "dictionary")  # read twice
    return history.parsed_kind(spark, names).select("template_id", "root").join(names.select("template_id", "template"), "template_id")
