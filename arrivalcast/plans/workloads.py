"""The experiments, each on the derived traces; every one returns a small report table.

All of them start from the templates and clusters that the chain finds; planted truth is
read by measures only (purity).
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Window
from pyspark.sql import functions as F

from ..operators import cluster, forecast, history, metrics
from ..sources import traces
from ..sources.tables import read
from . import chain
from . import forecasts as fc
from .registry import START, log, query, templated

TRACES = ("cyclic", "spiky", "evolving")
RHOS = (0.5, 0.6, 0.7, 0.8, 0.9)


def union(parts):
    return reduce(lambda a, b: a.unionByName(b), parts)


def by_trace(make, traces=TRACES):
    return union([make(t).withColumn("trace", F.lit(t)) for t in traces])


def by_cluster(found):
    return found.groupBy("day", "cluster_id").agg(F.sum("n").alias("n"))


@query()
def w02_reduction(spark, d):
    """Statements, templates, mean clusters of an epoch and statements for each cluster, on all traces."""

    def one(t):
        whole = chain.counts(spark, d, t).agg(F.sum("n").alias("queries"), F.count_distinct("class_id").alias("templates"))
        many = chain.epochs(spark, d, t).groupBy("day").agg(F.count_distinct("cluster_id").alias("c")).agg(F.avg("c").alias("clusters"))
        return whole.crossJoin(many).withColumn("ratio", F.col("queries") / F.col("clusters"))

    return by_trace(one)


@query()
def w03_top_cluster(spark, d):
    """Center of the largest cluster and its four largest members, by hour."""
    start, step, steps = chain.GRID["cyclic"]
    f = cluster.keep(chain.vectors(spark, chain.counts(spark, d, "cyclic"), start, start + steps * step, step), "features")
    found = cluster.epoch(None, f)
    totals = f.select("class_id", F.col("volume").alias("n"))
    top = cluster.volumes(found, totals).where("rank = 1").select("cluster_id")
    members = found.join(top, "cluster_id").join(f, "class_id")
    four = members.withColumn("r", F.row_number().over(Window.orderBy(F.desc("volume"), "class_id"))).where("r <= 4")
    center = cluster.centers(members.select("class_id", "cluster_id"), f).select(F.lit("center").alias("line"), "vec")
    return four.select(F.col("class_id").alias("line"), "vec").unionByName(center).select("line", F.posexplode("vec").alias("t", "n"))


@query()
def w04_coverage(spark, d):
    """Share of the volume in the k largest clusters, mean over all epochs of each trace."""
    return by_trace(lambda t: metrics.coverage(by_cluster(chain.epochs(spark, d, t))))


@query()
def w05_stability(spark, d):
    """Clusters among the largest five that were not there an epoch before, over all epochs of each trace."""
    return by_trace(lambda t: metrics.top_changes(by_cluster(chain.epochs(spark, d, t))))


def trials(spark, d):
    """Forecasts of all models on three traces and seven horizons each."""

    def make():
        out = []
        for t in TRACES:
            at, end, _ = chain.TESTS[t]
            p, horizons, steps, season = (fc.P, fc.HORIZONS, 504, 168) if t == "cyclic" else (14, tuple(range(1, 8)), 730, 7)
            out.append(forecast.forecast(chain.series(spark, d, t), [(t, m, p, h, at, end, steps) for m in fc.MODELS for h in horizons], season))
        return forecast.with_combined(cluster.keep(union(out), "trials"))

    return chain.once(spark, (d, "trials"), make)


@query()
def w06_models(spark, d):
    """ln MSE of each model, trace and horizon."""
    return metrics.log_mse(trials(spark, d))


@query()
def w06_league(spark, d):
    """How often each model is best and worst."""
    return metrics.league(metrics.log_mse(trials(spark, d)))


@query()
def w07_curves(spark, d):
    """Actual and hybrid forecast of the largest cluster, one hour and one week ahead."""
    return trials(spark, d).where("label = 'cyclic' and model = 'hybrid' and cluster_id = 0 and horizon in (1, 168)").select("horizon", "t", "yhat", "actual")


def season(year: int) -> tuple[int, int]:
    """First step of the season of deadlines of a year and the one behind it."""
    at = chain._days("1995-01-01", f"{year}-11-15")
    return at, at + 47


def spike(spark, d, year: int = 2000, gammas=(1.5,)):
    """Week-ahead forecasts of the clusters known before a season of deadlines, with the hybrid for each gamma."""
    at, end = season(year)

    def make():
        return forecast.forecast(chain.series(spark, d, "spiky", until=at), [(str(year), m, 21, 7, at, end, -1) for m in ("lr", "rnn", "kr")], 7)

    made = chain.once(spark, (d, "spike", year), make)
    out = [forecast.with_combined(made).where("model <> 'hybrid'")]
    for g in gammas:
        out.append(forecast.with_combined(made, g).where("model = 'hybrid'").withColumn("model", F.lit(f"hybrid_{g}")))
    return union(out)


@query()
def w08_spikes(spark, d):
    """Spike recall, peak ratio and how many days the forecast peak is off, on two seasons."""
    rows = union([spike(spark, d, y) for y in (1999, 2000)])
    total = rows.groupBy("label", "model", "t").agg(F.sum("yhat").alias("yhat"), F.sum("actual").alias("actual"))
    level = total.groupBy("label").agg((3 * F.percentile("actual", 0.5)).alias("level"))
    marked = total.join(level, "label").withColumn("yhat", F.try_divide("yhat", "level")).withColumn("actual", F.try_divide("actual", "level"))
    late = total.groupBy("label", "model").agg((F.max_by("t", "yhat") - F.max_by("t", "actual")).alias("peak_days_off"))
    return metrics.spikes(marked, 1.0).join(late, ["label", "model"])


@query(name="fc_hybrid_spike")
def fc_hybrid_spike(spark, d):
    return spike(spark, d).where("model = 'hybrid_1.5'")


@query()
def w09_intervals(spark, d):
    """ln MSE by hour and training time for five intervals: linear, recurrent and their ensemble, one hour and one day ahead.

    The input is a day, at most 48 intervals.
    """

    def make():
        out = []
        for m in (10, 20, 30, 60, 120):
            series = chain.series(spark, d, "cyclic", minutes=m)
            p, at = min(48, 1440 // m), chain.TESTS["cyclic"][0] * 60 // m
            horizons = sorted({max(1, 60 // m), 1440 // m})
            made = forecast.forecast(series, [(str(m), model, p, h, at, -1, at) for model in ("lr", "rnn") for h in horizons])
            made = made.unionByName(forecast.ensemble(*[made.where(F.col("model") == x) for x in ("lr", "rnn")]).withColumn("model", F.lit("ensemble")).select(*made.columns))
            parts = max(1, m // 60)
            ahead = F.when(F.col("horizon") * m >= 1440, 24).otherwise(1)
            hourly = made.select("label", "model", ahead.alias("horizon"), "cluster_id", F.explode(F.sequence(F.col("t") * m, F.col("t") * m + m - 1, F.lit(min(m, 60)))).alias("x"), (F.col("yhat") / parts).alias("yhat"), (F.col("actual") / parts).alias("actual"))
            scores = metrics.log_mse(hourly.groupBy("label", "model", "horizon", "cluster_id", F.floor(F.col("x") / 60).alias("h")).agg(F.sum("yhat").alias("yhat"), F.sum("actual").alias("actual")))
            cost = forecast.fit_costs(series, ["lr", "rnn"], p, max(1, 60 // m), at).select("model", "seconds")
            out.append(scores.join(cost, "model", "left"))
        return union(out)

    return chain.once(spark, (d, "intervals"), make)


@query()
def w10_overhead(spark, d):
    """What each component takes, measured in this session: seconds for all and for a statement, bytes that it keeps.

    Seconds are wall time of the job for the pre-processor and the clusterer, CPU time of the fit, mean over
    seven horizons, for the models; bytes are files written or pickled parameters.
    """

    def make():
        import time

        out, start = [], time.perf_counter()
        made = cluster.keep(history.count(log(spark, d), 1), "overhead")
        spent = time.perf_counter() - start
        statements = made.agg(F.sum("n")).first()[0]
        out.append(("preprocess", spent, spent / statements, size_of(spark, made), statements))
        begun, step, _ = chain.GRID["cyclic"]
        f = cluster.keep(chain.vectors(spark, chain.counts(spark, d, "cyclic"), begun, begun + chain.TESTS["cyclic"][0] * step, step), "features")
        start = time.perf_counter()
        found = cluster.epoch(None, f)
        out.append(("cluster", time.perf_counter() - start, None, size_of(spark, found), None))
        series = chain.series(spark, d, "cyclic")
        costs = union([forecast.fit_costs(series, list(fc.MODELS[:6]), fc.P, h, fc.SPLIT) for h in fc.HORIZONS])
        for r in costs.groupBy("model").agg(F.avg("cpu_seconds").alias("s"), F.avg("bytes").alias("b")).collect():
            out.append((r.model, r.s, None, int(r.b), None))
        return spark.createDataFrame(out, "component string, seconds double, seconds_per_statement double, bytes long, statements long")

    return make()


def size_of(spark, kept) -> int:
    """Bytes of the files behind a kept table."""
    total, conf = 0, spark._jsc.hadoopConfiguration()
    for f in kept.inputFiles():
        path = spark._jvm.org.apache.hadoop.fs.Path(f)
        total += path.getFileSystem(conf).getFileStatus(path).getLen()
    return total


@query()
def w11_index_policies(spark, d):
    """Mean latency of the first and last four steps under each policy, on two systems."""
    rows = fc.ix_replay_policies(spark, d).withColumn("part", F.when(F.col("step") < 4, "start").when(F.col("step") >= 12, "end")).where("part is not null")
    return rows.groupBy("trace", "policy", "part").agg((F.sum(F.col("n") * F.col("latency")) / F.sum("n")).alias("latency"))


@query()
def w12_logical_features(spark, d):
    """Arrival against logical features: latency over all steps, and indexes that only one of the two builds."""
    rows = fc.ix_replay_policies(spark, d).where("policy <> 'static'")
    latency = rows.groupBy("trace", "policy").agg((F.sum(F.col("n") * F.col("latency")) / F.sum("n")).alias("latency"))
    built = fc.ix_policies(spark, d).where("policy <> 'static' and step >= 0").select("trace", "policy", "tbl", "col")
    both = built.groupBy("trace", "tbl", "col").agg(F.count_distinct("policy").alias("p"), F.min("policy").alias("policy"))
    alone = both.where("p = 1").groupBy("trace", "policy").agg(F.count(F.lit(1)).alias("only_here"))
    many = built.groupBy("trace", "policy").agg(F.count(F.lit(1)).alias("indexes"))
    return latency.join(many, ["trace", "policy"], "left").join(alone, ["trace", "policy"], "left").fillna(0, ["indexes", "only_here"])


@query()
def w13_rho(spark, d):
    """Coverage of the three largest clusters and error of their forecasts for five thresholds, on all traces.

    ``normalised``: mean squared error one step ahead, divided by the mean square of what is forecast.
    """

    def one(t):
        start, step, steps = chain.GRID[t]
        at, end, _ = chain.TESTS[t]
        found = cluster.keep(union([chain.discovered(spark, d, t, rho).withColumn("rho", F.lit(rho)) for rho in RHOS]), "found")
        # the three largest of each threshold, numbered apart, so that all series come of one pass over the counts
        top = found.where("rank < 3").select("class_id", (F.array_position(F.array(*[F.lit(r) for r in RHOS]), F.col("rho")) * 3 - 3 + F.col("rank")).alias("cluster_id"))
        lines = cluster.keep(chain.dense(spark, chain.counts(spark, d, t).join(F.broadcast(top), "class_id"), start, step, steps), "series")
        own = [lines.where(F.col("cluster_id").between(3 * i, 3 * i + 2)) for i in range(len(RHOS))]
        made = union([forecast.forecast(line, [(str(rho), "lr", 24 if t == "cyclic" else 14, 1, at, end, 504)]) for line, rho in zip(own, RHOS)])
        off = F.pow(F.col("yhat") - F.col("actual"), F.lit(2.0))
        error = made.groupBy(F.col("label").cast("double").alias("rho")).agg((F.avg(off) / F.avg(F.pow("actual", F.lit(2.0)))).alias("normalised"), F.log(F.avg(off)).alias("log_mse"))
        held = found.groupBy("rho").agg((F.sum(F.when(F.col("rank") < 3, F.col("n"))) / F.sum("n")).alias("coverage"), F.count_distinct("cluster_id").alias("clusters"))
        return held.join(error, "rho", "left").select("coverage", "clusters", "normalised", "log_mse", "rho")

    return by_trace(one)


@query()
def w14_pca(spark, d):
    """Principal components of the kernel's inputs on the spiky trace; how far the path goes, and how near spikes of two years are."""
    at, _ = season(2000)
    frame = forecast.lag_frame(chain.series(spark, d, "spiky", until=at).where("cluster_id = 0"), 21, 7)
    return metrics.trajectory(frame).unionByName(metrics.path_length(frame)).unionByName(metrics.spike_distances(frame, 365))


@query()
def w15_gamma(spark, d):
    """ln MSE of the hybrid on and off the spikes, for three gammas."""
    rows = spike(spark, d, 2000, (1.0, 1.5, 2.0)).where("model like 'hybrid%'")
    level = 3 * F.percentile("actual", 0.5).over(Window.partitionBy("cluster_id"))
    marked = rows.withColumn("on", F.when(F.col("actual") > level, "spike").otherwise("rest"))
    return metrics.log_mse(marked, ("model", "on"))


PHASE, PHASES = 600, (6, 20, 10, 35, 15, 50, 25, 8)


def noisy(spark):
    """(class_id, t, n): eight phases of ten hours by the minute; each runs four statements of its own, with noise and bursts."""
    rates = F.element_at(F.array(*[F.lit(float(r)) for r in PHASES]), (F.floor(F.col("t") / PHASE) + 1).cast("int"))
    piece = lambda i: F.conv(F.substring(F.md5(F.col("t").cast("string")), 1 + 7 * i, 7), 16, 10).cast("double") / float(1 << 28)
    z = F.sqrt(F.lit(3.0)) * (piece(0) + piece(1) + piece(2) + piece(3) - 2)
    burst = F.conv(F.substring(F.md5(F.concat(F.col("t").cast("string"), F.lit("a"))), 1, 7), 16, 10).cast("double") / float(1 << 28) < 0.01
    n = F.greatest(F.lit(0.0), F.round(rates + F.sqrt(rates / 2) * z)) * F.when(burst, 10).otherwise(1)
    rows = spark.range(PHASE * len(PHASES)).select(F.col("id").alias("t")).withColumn("all", n.cast("long")).withColumn("k", F.explode(F.sequence(F.lit(0), F.lit(3))))
    own = F.floor(F.col("all") / 4) + F.when(F.col("k") < F.col("all") % 4, 1).otherwise(0)
    return rows.select(F.concat(F.floor(F.col("t") / PHASE).cast("string"), F.lit("-"), F.col("k").cast("string")).alias("class_id"), "t", own.cast("long").alias("n")).where("n > 0")


@query()
def w16_noisy(spark, d):
    """Noisy load: minute interval, one hour ahead, fitted anew every hour on the ten hours before; mean volume of each phase."""

    def make():
        total = noisy(spark).groupBy("t").agg(F.sum("n").alias("n"))
        series = spark.range(PHASE * len(PHASES)).select(F.lit(0).cast("long").alias("cluster_id"), F.col("id").alias("t")).join(total, "t", "left").fillna(0, ["n"])
        parts = [(f"{i}", m, 30, 60, PHASE * i + 60 * j, PHASE * i + 60 * j + 60, PHASE) for i in range(1, len(PHASES)) for j in range(10) for m in ("lr", "kr", "rnn")]
        made = forecast.with_combined(cluster.keep(forecast.forecast(series, parts, PHASE), "noisy"))
        return made.groupBy(F.col("label").cast("int").alias("phase"), "model").agg(F.avg("yhat").alias("mean_forecast"), F.avg("actual").alias("mean_actual"))

    return chain.once(spark, (d, "noisy"), make)


def noisy_events(spark, d):
    """(class_id, t, n): the given events as the noisy load, by the minute; a phase of ten hours runs four statements of its own.

    What arrives in a minute is weighed by the rate of its phase and by the bursts of ``noisy``.
    """
    t = F.expr(traces.TOKENS["spark"]["minute"].format("ts")) - START
    rows = read(spark, d, "events").select(t.alias("t"), (F.col("event_id") % 4).alias("k")).groupBy("t", "k").agg(F.count(F.lit(1)).alias("n"))
    phase = F.floor(F.col("t") / PHASE)
    rate = F.element_at(F.array(*[F.lit(r) for r in PHASES]), (F.pmod(phase, F.lit(len(PHASES))) + 1).cast("int"))
    burst = F.conv(F.substring(F.md5(F.concat(F.col("t").cast("string"), F.lit("a"))), 1, 7), 16, 10).cast("double") / float(1 << 28) < 0.01
    return rows.select(F.concat(phase.cast("string"), F.lit("-"), F.col("k").cast("string")).alias("class_id"), "t", (F.col("n") * rate * F.when(burst, 10).otherwise(1)).cast("long").alias("n"))


@query()
def w16_trigger(spark, d):
    """Minutes from each change of phase until the share of unseen statements in ten minutes calls for new clusters, on the given events.

    The templates are known that came before the last clustering; a slot in which more than a fifth of the
    statements have others starts one.
    """
    rows = noisy_events(spark, d).withColumn("slot", F.floor(F.col("t") / 10))
    first = rows.groupBy("class_id").agg(F.min("slot").alias("born"))
    seen = rows.join(F.broadcast(first), "class_id").groupBy("slot").agg((F.sum(F.when(F.col("born") == F.col("slot"), F.col("n")).otherwise(0)) / F.sum("n")).alias("unseen"))
    calls = seen.where("unseen > 0.2 and slot > 0").select(F.floor(F.col("slot") * 10 / PHASE).cast("int").alias("phase"), "unseen", (F.col("slot") * 10 + 10).alias("minute"))
    return calls.groupBy("phase").agg((F.min("minute") - F.first("phase") * PHASE).alias("delay_minutes"), F.max("unseen").alias("unseen"), F.count(F.lit(1)).alias("calls"))


@query()
def w17_ablations(spark, d):
    """Purity and adjusted Rand index of on-line clusters, K-means and DBSCAN of templates against the planted functions."""
    start, step, steps = chain.GRID["cyclic"]
    f = cluster.keep(chain.vectors(spark, chain.counts(spark, d, "cyclic"), start, start + steps * step, step), "features")
    truth = templated(spark, d).groupBy(F.col("template_id").alias("class_id")).agg(F.min("func").alias("func"))
    found = {"online": cluster.epoch(None, f), "kmeans": cluster.kmeans(f, 5), "dbscan": cluster.dbscan(f, cluster.RHO, 4).where("label is not null").select("class_id", F.col("label").alias("cluster_id"))}
    truth = cluster.keep(truth, "truth")
    kept = {k: cluster.keep(a.select("class_id", F.col("cluster_id").cast("string").alias("cluster_id")), "found") for k, a in found.items()}
    return union([metrics.purity(a, truth).crossJoin(metrics.adjusted_rand(a, truth)).withColumn("method", F.lit(k)) for k, a in kept.items()])
