"""Measures: accuracy, coverage, stability, spikes, quality of clusters."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

EPSILON = 1e-12


def log_mse(forecasts: DataFrame, by=("label", "model", "horizon")) -> DataFrame:
    """ln of the mean squared error in count space, floored; n says over how many values."""
    error = F.pow(F.col("actual") - F.col("yhat"), F.lit(2.0))
    return forecasts.groupBy(*by).agg(F.log(F.greatest(F.avg(error), F.lit(EPSILON))).alias("log_mse"), F.count(F.lit(1)).alias("n"))


def coverage(volumes: DataFrame, top: int = 5) -> DataFrame:
    """(k, coverage): mean over days of the k largest clusters' share; volumes (day, cluster_id, n)."""
    order, whole = Window.partitionBy("day").orderBy(F.desc("n"), "cluster_id"), Window.partitionBy("day")
    daily = volumes.withColumn("k", F.row_number().over(order)).withColumn("part", F.sum("n").over(order.rowsBetween(Window.unboundedPreceding, 0)) / F.sum("n").over(whole))
    filled = daily.where(F.col("k") <= top).groupBy("day").agg(F.max("part").alias("most"), F.map_from_entries(F.collect_list(F.struct("k", "part"))).alias("m"))
    return filled.select("day", F.explode(F.sequence(F.lit(1), F.lit(top))).alias("k"), "m", "most").groupBy("k").agg(F.avg(F.coalesce(F.try_element_at("m", F.col("k")), F.col("most"))).alias("coverage"))


def top_changes(volumes: DataFrame, k: int = 5) -> DataFrame:
    """(changes, days): how many of the k largest clusters were not among them the day before."""
    order = Window.partitionBy("day").orderBy(F.desc("n"), "cluster_id")
    top = volumes.withColumn("r", F.row_number().over(order)).where(F.col("r") <= k).select("day", "cluster_id")
    before = top.select((F.col("day") + 1).alias("day"), "cluster_id", F.lit(1).alias("was"))
    known = top.select((F.col("day") + 1).alias("day")).distinct()
    daily = top.join(known, "day", "left_semi").join(before, ["day", "cluster_id"], "left").groupBy("day").agg(F.sum(F.when(F.col("was").isNull(), 1).otherwise(0)).alias("changes"))
    return daily.groupBy("changes").agg(F.count(F.lit(1)).alias("days"))


def league(scores: DataFrame) -> DataFrame:
    """(model, best, worst): share of trials (label, horizon) that a model wins and loses."""
    first, last = Window.partitionBy("label", "horizon").orderBy("log_mse", "model"), Window.partitionBy("label", "horizon").orderBy(F.desc("log_mse"), "model")
    ranked = scores.withColumn("a", F.row_number().over(first)).withColumn("b", F.row_number().over(last))
    return ranked.groupBy("model").agg(F.avg(F.when(F.col("a") == 1, 1.0).otherwise(0.0)).alias("best"), F.avg(F.when(F.col("b") == 1, 1.0).otherwise(0.0)).alias("worst"), F.count(F.lit(1)).alias("trials"))


def spikes(forecasts: DataFrame, threshold: float, by=("label", "model")) -> DataFrame:
    """Spikes are actual values above a threshold: share forecast above it, and predicted over actual peak."""
    hit = F.sum(F.when((F.col("actual") > threshold) & (F.col("yhat") > threshold), 1).otherwise(0))
    return forecasts.groupBy(*by).agg(F.try_divide(hit.cast("double"), F.sum(F.when(F.col("actual") > threshold, 1).otherwise(0))).alias("recall"), F.try_divide(F.max("yhat"), F.max("actual")).alias("peak_ratio"))


def purity(assigned: DataFrame, truth: DataFrame) -> DataFrame:
    """One row: share of classes that belong to the main planted function of their cluster."""
    cells = assigned.join(truth, "class_id").groupBy("cluster_id", "func").agg(F.count(F.lit(1)).alias("n"))
    main = cells.groupBy("cluster_id").agg(F.max("n").alias("main"), F.sum("n").alias("all"))
    return main.agg((F.sum("main") / F.sum("all")).alias("purity"), F.count(F.lit(1)).alias("clusters"))


def adjusted_rand(assigned: DataFrame, truth: DataFrame) -> DataFrame:
    """One row: agreement on pairs of classes beyond chance, 1 for the same clusters; from counts of pairs, none is formed."""
    pairs = lambda c: F.col(c) * (F.col(c) - 1) / 2.0
    cells = assigned.join(truth, "class_id").groupBy("cluster_id", "func").agg(F.count(F.lit(1)).alias("n"))
    rows = cells.groupBy("cluster_id").agg(F.sum("n").alias("n")).agg(F.sum(pairs("n")).alias("a"), F.sum("n").alias("n"))
    columns = cells.groupBy("func").agg(F.sum("n").alias("n")).agg(F.sum(pairs("n")).alias("b"))
    both = cells.agg(F.sum(pairs("n")).alias("c")).crossJoin(rows).crossJoin(columns)
    chance = F.col("a") * F.col("b") / pairs("n")
    return both.select(F.coalesce(F.try_divide(F.col("c") - chance, (F.col("a") + F.col("b")) / 2.0 - chance), F.lit(1.0)).alias("adjusted_rand"))


def reduction(log: DataFrame, assigned: DataFrame) -> DataFrame:
    """One row: statements, templates, clusters and statements per cluster."""
    n = log.agg(F.count(F.lit(1)).alias("queries"), F.count_distinct("template_id").alias("templates"))
    return n.crossJoin(assigned.agg(F.count_distinct("cluster_id").alias("clusters"))).withColumn("ratio", F.col("queries") / F.col("clusters"))


def trajectory(frame: DataFrame, k: int = 3) -> DataFrame:
    """(component, variance): share of variance of the kernel's inputs on their first principal components."""
    from pyspark.ml.feature import PCA
    from pyspark.ml.functions import array_to_vector

    rows = frame.select(array_to_vector(F.transform("x", lambda v: v.cast("double"))).alias("features"))
    variance = PCA(k=k, inputCol="features", outputCol="out").fit(rows).explainedVariance.toArray()
    return frame.sparkSession.createDataFrame([(i + 1, float(v)) for i, v in enumerate(variance)], "component int, variance double")


def path_length(frame: DataFrame) -> DataFrame:
    """One row (component 0): mean length of a step of the kernel's input, over the mean distance from the center of all."""
    from ..functions.vectors import distance

    pairs = frame.select("t", "x").join(frame.select((F.col("t") - 1).alias("t"), F.col("x").alias("y")), "t")
    center = frame.select(F.posexplode("x").alias("i", "v")).groupBy("i").agg(F.avg("v").alias("v")).agg(F.transform(F.array_sort(F.collect_list(F.struct("i", "v"))), lambda s: s["v"]).alias("c"))
    step = pairs.agg(F.avg(distance(F.col("x"), F.col("y"))).alias("step"))
    wide = frame.crossJoin(F.broadcast(center)).agg(F.avg(distance(F.col("x"), F.col("c"))).alias("wide"))
    return step.crossJoin(wide).select(F.lit(0).alias("component"), F.try_divide("step", "wide").alias("variance"))


def spike_distances(frame: DataFrame, season: int, top: int = 10) -> DataFrame:
    """One row (component -1): how far the inputs before the highest outputs are from those a season earlier, over their distance from inputs half a season off."""
    from ..functions.vectors import distance

    high = frame.orderBy(F.desc("y"), "t").limit(top).select("t", "x")
    near = lambda shift: high.join(frame.select((F.col("t") + shift).alias("t"), F.col("x").alias("z")), "t").agg(F.avg(distance(F.col("x"), F.col("z"))).alias(f"d{shift}"))
    return near(season).crossJoin(near(season // 2)).select(F.lit(-1).alias("component"), F.try_divide(f"d{season}", f"d{season // 2}").alias("variance"))
