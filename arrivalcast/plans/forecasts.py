"""Queries of the forecaster, the index advisor and the accuracy measures."""

from __future__ import annotations

import uuid

import numpy as np
import pandas as pd
from pyspark.sql import Window
from pyspark.sql import functions as F

from ..operators import advisor, cluster, features, forecast, history, metrics
from ..sources.catalog import shared_folder
from ..sources.tables import read
from . import chain
from .registry import CLASSES_SQL, HOURS, NUMBER_SQL, SERIES_SQL, START, class_counts, folded, func_series, log, log_of, number, query, templates_of

LOG = log_of()
#: Steps of the cyclic trace: training ends after three weeks.
SPLIT, P = 504, 24

for _m in (10, 20, 30, 60, 120):

    @query(f"SELECT {NUMBER_SQL} AS cluster_id, CAST(floor(minute / {_m}) * {_m} AS BIGINT) AS bucket, count(*) AS n FROM {LOG} q GROUP BY 1, 2", f"fc_rebin_{_m}")
    def fc_rebin(spark, d, m=_m):
        rows = log(spark, d).groupBy(number().alias("cluster_id"), F.col("minute").alias("bucket")).agg(F.count(F.lit(1)).alias("n"))
        return history.rebin(rows, m)

    @query(f"SELECT cluster_id, CAST(floor(bucket / 60) AS BIGINT) AS hour, round(sum(n), 6) AS n FROM (SELECT {NUMBER_SQL} AS cluster_id, {'minute' if _m <= 60 else 'unnest([CAST(floor(minute / 120) * 120 AS BIGINT), CAST(floor(minute / 120) * 120 + 60 AS BIGINT)])'} AS bucket, {'1.0' if _m <= 60 else '0.5'} AS n FROM {LOG} q) x GROUP BY 1, 2", f"fc_to_hour_{_m}")
    def fc_to_hour(spark, d, m=_m):
        """Values of any interval by hour: shorter ones summed, longer ones split evenly."""
        rows = fc_rebin(spark, d, m)
        parts = max(1, m // 60)
        each = rows.select("cluster_id", F.explode(F.sequence(F.col("bucket"), F.col("bucket") + m - 1, F.lit(min(m, 60)))).alias("bucket"), (F.col("n") / parts).alias("n"))
        return each.groupBy("cluster_id", F.floor(F.col("bucket") / 60).cast("long").alias("hour")).agg(F.round(F.sum("n"), 6).alias("n"))


_FRAME = f"(SELECT cluster_id, t, n, lead(n, 1) OVER w AS y, lag(n, 1) OVER w AS x1, lag(n, 2) OVER w AS x2 FROM {SERIES_SQL} s WINDOW w AS (PARTITION BY cluster_id ORDER BY t))"
_LAGS = f"(SELECT cluster_id, t, [CAST(x2 AS DOUBLE), CAST(x1 AS DOUBLE), CAST(n AS DOUBLE)] AS x, y FROM {_FRAME} f WHERE x2 IS NOT NULL AND y IS NOT NULL)"


def lags(spark, d, p=3, h=1):
    return forecast.lag_frame(func_series(spark, d), p, h).withColumn("x", F.transform("x", lambda v: v.cast("double")))


@query(f"SELECT cluster_id, t, array_to_string(list_transform(x, lambda v: CAST(CAST(v AS BIGINT) AS VARCHAR)), ',') AS x, y FROM {_LAGS} l")
def fc_lag_frame(spark, d):
    return lags(spark, d).select("cluster_id", "t", F.array_join(F.transform("x", lambda v: v.cast("long").cast("string")), ",").alias("x"), "y")


@query(f"SELECT cluster_id, t, round(ln(1 + n), 6) AS logged, n AS back FROM {SERIES_SQL} s")
def fc_log_roundtrip(spark, d):
    return func_series(spark, d).select("cluster_id", "t", F.round(F.log1p("n"), 6).alias("logged"), F.round(F.greatest(F.lit(0.0), F.expm1(F.log1p("n")))).cast("long").alias("back"))


@query(f"SELECT CASE WHEN t < {SPLIT} THEN 'train' ELSE 'test' END AS part, count(*) AS rows, min(t) AS first, max(t) AS last FROM {SERIES_SQL} s GROUP BY 1")
def fc_split(spark, d):
    filled = F.count(F.when(F.col("n") >= 0, 1))  # counts the values of the series, which a bare count would leave unread
    return func_series(spark, d).groupBy(F.when(F.col("t") < SPLIT, "train").otherwise("test").alias("part")).agg(filled.alias("rows"), F.min("t").alias("first"), F.max("t").alias("last"))


def by_cluster(frame, fit, schema):
    """``fit`` on the frame of each cluster: one small task for each modelled cluster."""
    return frame.groupBy("cluster_id").applyInPandas(fit, schema)


@query(f"SELECT cluster_id, round(regr_slope(ln(1 + y), ln(1 + n)), 6) AS slope, round(regr_intercept(ln(1 + y), ln(1 + n)), 6) AS intercept FROM {_FRAME} f WHERE y IS NOT NULL AND t + 1 < {SPLIT} GROUP BY 1")
def fc_lr_lag1(spark, d):
    """What ``fit_lr`` learns from one lag, read off its predictions at 0 and 1."""

    def fit(pdf):
        x, y = np.log1p(np.array(pdf["x"].tolist(), float)), np.log1p(pdf[["y"]].to_numpy(float))
        low, high = forecast.fit_lr(x[:, :, None], y, 1e-12)(np.array([[[0.0]], [[1.0]]]))[:, 0]
        return pd.DataFrame({"cluster_id": pdf["cluster_id"].iloc[:1], "slope": [round(high - low, 6)], "intercept": [round(low, 6)]})

    return by_cluster(lags(spark, d, 1).where(F.col("t") + 1 < SPLIT), fit, "cluster_id long, slope double, intercept double")


@query(f"SELECT cluster_id, round(regr_slope(y, n), 6) AS ar, round(regr_intercept(y, n), 6) AS constant FROM {_FRAME} f WHERE y IS NOT NULL AND t + 1 >= 26 GROUP BY 1")
def fc_ar1(spark, d):
    """What ``arma`` learns without shocks; its first 26 steps are those that a long autoregression needs."""

    def fit(pdf):
        constant, ar, _, _ = forecast.arma(pdf.sort_values("t")["n"].to_numpy(float), 1, 0, 0.0)
        return pd.DataFrame({"cluster_id": pdf["cluster_id"].iloc[:1], "ar": [round(ar[0], 6)], "constant": [round(constant, 6)]})

    return by_cluster(func_series(spark, d), fit, "cluster_id long, ar double, constant double")


def _kernel_sql(z: str, shift: str = "x") -> str:
    far = "" if shift == "x" else f"list_transform(x, lambda v: v + {shift})"
    return f"""WITH l AS (SELECT * FROM {_LAGS} l), te AS (SELECT cluster_id, t, {far or 'x'} AS tx FROM l WHERE t >= {SPLIT}), tr AS (SELECT cluster_id, x, y FROM l WHERE t + 1 < {SPLIT}),
p AS (SELECT te.cluster_id, te.t, y, list_sum(list_transform(list_zip(x, tx), lambda q: (q[1] - q[2]) * (q[1] - q[2]))) AS d2 FROM tr JOIN te ON tr.cluster_id = te.cluster_id),
w AS (SELECT cluster_id, t, y, exp(min({z}) OVER (PARTITION BY cluster_id, t) - {z}) AS w FROM p)
SELECT cluster_id, t, round(sum(w * y) / sum(w), 4) AS yhat FROM w GROUP BY 1, 2"""


def kernel(spark, d, kind, shift=0.0):
    """Forecasts of ``fit_kr`` for all steps behind the split."""

    def fit(pdf):
        train, test = pdf[pdf["t"] + 1 < SPLIT], pdf[pdf["t"] >= SPLIT]
        cut = lambda f: np.array(f["x"].tolist(), float)[:, :, None]
        yhat = forecast.fit_kr(cut(train), train[["y"]].to_numpy(float), 5.0, kind)(cut(test) + shift)[:, 0]
        return pd.DataFrame({"cluster_id": test["cluster_id"], "t": test["t"], "yhat": yhat.round(4)})

    return by_cluster(lags(spark, d), fit, "cluster_id long, t long, yhat double")


@query(_kernel_sql("d2 / 50.0"))
def fc_kr(spark, d):
    return kernel(spark, d, "gaussian")


@query(_kernel_sql("sqrt(d2) / 5.0"))
def fc_kr_exp(spark, d):
    return kernel(spark, d, "exponential")


@query(_kernel_sql("d2 / 50.0", "100000.0"))
def fc_kr_far(spark, d):
    return kernel(spark, d, "gaussian", 100000.0)


@query(_kernel_sql("d2 / 50.0"))
def fc_kr_join(spark, d):
    """The same rule as a join and two sums, for training sets beyond one task."""
    frame = lags(spark, d)
    return forecast.kernel_join(frame.where(F.col("t") + 1 < SPLIT), frame.where(F.col("t") >= SPLIT), 5.0).withColumn("yhat", F.round("yhat", 4))


_NAIVE = f"(SELECT cluster_id, t, lag(n, 24) OVER w AS naive, lag(n, 168) OVER w AS seasonal, n AS actual FROM {SERIES_SQL} s WINDOW w AS (PARTITION BY cluster_id ORDER BY t))"


def naive(spark, d):
    w = Window.partitionBy("cluster_id").orderBy("t")
    return func_series(spark, d).select("cluster_id", "t", F.lag("n", 24).over(w).alias("naive"), F.lag("n", 168).over(w).alias("seasonal"), F.col("n").alias("actual")).where(F.col("t") >= SPLIT)


@query(f"SELECT cluster_id, t, naive AS yhat FROM {_NAIVE} v WHERE t >= {SPLIT}")
def fc_naive(spark, d):
    return naive(spark, d).select("cluster_id", "t", F.col("naive").alias("yhat"))


@query(f"SELECT cluster_id, t, seasonal AS yhat FROM {_NAIVE} v WHERE t >= {SPLIT}")
def fc_seasonal_naive(spark, d):
    return naive(spark, d).select("cluster_id", "t", F.col("seasonal").alias("yhat"))


def given(spark, d, name):
    return naive(spark, d).select(F.lit(24).alias("horizon"), "t", "cluster_id", F.col(name).cast("double").alias("yhat"))


@query(f"SELECT 24 AS horizon, t, cluster_id, (naive + seasonal) / 2.0 AS yhat FROM {_NAIVE} v WHERE t >= {SPLIT}")
def fc_ensemble(spark, d):
    return forecast.ensemble(given(spark, d, "naive"), given(spark, d, "seasonal"))


@query(f"WITH e AS (SELECT cluster_id, avg((naive - actual) * (naive - actual)) + 1 AS a, avg((seasonal - actual) * (seasonal - actual)) + 1 AS b FROM {_NAIVE} v WHERE t BETWEEN 336 AND {SPLIT - 1} GROUP BY 1) SELECT v.cluster_id, t, round((naive / a + seasonal / b) / (1 / a + 1 / b), 6) AS yhat FROM {_NAIVE} v JOIN e ON v.cluster_id = e.cluster_id WHERE t >= {SPLIT}")
def fc_ens_weighted(spark, d):
    """The variant that weighs by past error."""
    w = Window.partitionBy("cluster_id").orderBy("t")
    rows = func_series(spark, d).select("cluster_id", "t", F.lag("n", 24).over(w).alias("naive"), F.lag("n", 168).over(w).alias("seasonal"), F.col("n").alias("actual"))
    error = lambda c: F.avg((F.col(c) - F.col("actual")) * (F.col(c) - F.col("actual"))) + 1
    past = rows.where(F.col("t").between(336, SPLIT - 1)).groupBy("cluster_id").agg(error("naive").alias("a"), error("seasonal").alias("b"))
    return rows.where(F.col("t") >= SPLIT).join(F.broadcast(past), "cluster_id").select("cluster_id", "t", F.round((F.col("naive") / F.col("a") + F.col("seasonal") / F.col("b")) / (1 / F.col("a") + 1 / F.col("b")), 6).alias("yhat"))


@query(f"SELECT 24 AS horizon, t, cluster_id, CAST(CASE WHEN seasonal > 2.5 * naive THEN seasonal ELSE naive END AS DOUBLE) AS yhat, CASE WHEN seasonal > 2.5 * naive THEN 'kr' ELSE 'ensemble' END AS source FROM {_NAIVE} v WHERE t >= {SPLIT}")
def fc_hybrid(spark, d):
    return forecast.hybrid(given(spark, d, "naive"), given(spark, d, "seasonal"))


@query(f"SELECT c.class_id, s.t, round(s.n * c.share, 6) AS yhat FROM (SELECT class_id, cluster_id, n / sum(n) OVER (PARTITION BY cluster_id) AS share FROM (SELECT class_id, cluster_id, sum(n) AS n FROM {CLASSES_SQL} c GROUP BY 1, 2) x) c JOIN {SERIES_SQL} s ON s.cluster_id = c.cluster_id WHERE s.t >= {SPLIT}")
def fc_to_templates(spark, d):
    counts = class_counts(spark, d)
    part = cluster.shares(counts.select("class_id", "cluster_id").distinct(), counts.groupBy("class_id").agg(F.sum("n").alias("n")))
    return func_series(spark, d).where(F.col("t") >= SPLIT).join(F.broadcast(part), "cluster_id").select("class_id", "t", F.round(F.col("n") * F.col("share"), 6).alias("yhat"))


@query(f"SELECT cluster_id, max(t) AS t, max_by(n, t) AS n FROM {SERIES_SQL} s GROUP BY 1")
def fc_latest(spark, d):
    return func_series(spark, d).groupBy("cluster_id").agg(F.max("t").alias("t"), F.max_by("n", "t").alias("n"))


HORIZONS = (1, 12, 24, 48, 72, 120, 168)
MODELS = ("lr", "kr", "rnn", "fnn", "psrnn", "arma", "naive", "seasonal")


def made(spark, d, models=MODELS, horizons=HORIZONS, label="cyclic"):
    """Forecasts of the largest discovered clusters of the cyclic trace."""
    return forecast.forecast(chain.series(spark, d, "cyclic"), [(label, m, P, h, SPLIT, -1, 504) for m in models for h in horizons])


for _model in (*MODELS, "lr_single"):

    @query(name=f"fc_model_{_model}")
    def fc_model(spark, d, m=_model):
        return metrics.log_mse(made(spark, d, (m,), (1, 24)))


@query()
def fc_horizons(spark, d):
    return metrics.log_mse(made(spark, d, ("lr",)))


@query()
def fc_joint_vs_single(spark, d):
    return metrics.log_mse(made(spark, d, ("lr", "lr_single"), (1, 24, 168)))


@query(f"SELECT round(ln(greatest(avg((actual - naive) * (actual - naive)), 1e-12)), 6) AS log_mse, count(*) AS n FROM {_NAIVE} v WHERE t >= {SPLIT}")
def m_log_mse(spark, d):
    rows = naive(spark, d).select(F.lit("x").alias("label"), F.lit("naive").alias("model"), F.lit(24).alias("horizon"), F.col("naive").alias("yhat"), "actual")
    return metrics.log_mse(rows).select(F.round("log_mse", 6).alias("log_mse"), "n")


@query(f"SELECT cluster_id, round(avg((actual - naive) * (actual - naive)) / avg((actual - seasonal) * (actual - seasonal)), 6) AS ratio FROM {_NAIVE} v WHERE t >= {SPLIT} GROUP BY 1")
def m_norm_mse(spark, d):
    error = lambda c: F.avg((F.col("actual") - F.col(c)) * (F.col("actual") - F.col(c)))
    return naive(spark, d).groupBy("cluster_id").agg(F.round(error("naive") / error("seasonal"), 6).alias("ratio"))


_SCORES = f"(SELECT CAST(cluster_id AS VARCHAR) AS label, m AS model, e AS log_mse FROM (SELECT cluster_id, ln(greatest(avg((actual - naive) ** 2), 1e-12)) AS a, ln(greatest(avg((actual - seasonal) ** 2), 1e-12)) AS b FROM {_NAIVE} v WHERE t >= {SPLIT} GROUP BY 1) x, (SELECT unnest(['naive', 'seasonal']) AS m) y, (SELECT 1) z(o), LATERAL (SELECT CASE WHEN m = 'naive' THEN a ELSE b END AS e) q)"


@query(f"SELECT model, avg(CASE WHEN r = 1 THEN 1.0 ELSE 0.0 END) AS best, avg(CASE WHEN q = 1 THEN 1.0 ELSE 0.0 END) AS worst, count(*) AS trials FROM (SELECT *, row_number() OVER (PARTITION BY label ORDER BY log_mse, model) AS r, row_number() OVER (PARTITION BY label ORDER BY log_mse DESC, model) AS q FROM {_SCORES} s) x GROUP BY 1")
def m_league(spark, d):
    rows = naive(spark, d).select(F.col("cluster_id").cast("string").alias("label"), F.lit(24).alias("horizon"), "actual", F.explode(F.create_map(F.lit("naive"), "naive", F.lit("seasonal"), "seasonal")).alias("model", "yhat"))
    return metrics.league(metrics.log_mse(rows))


@query(f"SELECT cluster_id, round(sum(CASE WHEN actual > 20 AND naive > 20 THEN 1.0 ELSE 0.0 END) / nullif(sum(CASE WHEN actual > 20 THEN 1 ELSE 0 END), 0), 6) AS recall, round(max(naive) / max(actual), 6) AS peak_ratio FROM {_NAIVE} v WHERE t >= {SPLIT} GROUP BY 1")
def m_spikes(spark, d):
    rows = naive(spark, d).select("cluster_id", F.col("naive").cast("double").alias("yhat"), F.col("actual").cast("double").alias("actual"))
    return metrics.spikes(rows, 20, ("cluster_id",)).select("cluster_id", F.round("recall", 6).alias("recall"), F.round("peak_ratio", 6).alias("peak_ratio"))


@query()
def m_trajectory(spark, d):
    return metrics.trajectory(lags(spark, d, P).where("cluster_id = 0"))


# --- index advisor ------------------------------------------------------------------------------

_ASKED = advisor.asked_sql(f"(SELECT DISTINCT md5(template) AS template_id, template FROM {templates_of()} x)")
_LOADS = f"(SELECT md5(template) AS query, count(*) AS n FROM {templates_of()} x GROUP BY 1)"
_STATS = "(" + " UNION ALL ".join(f"SELECT '{t}' AS tbl, '{c}' AS col, count(*) AS rows, count(DISTINCT {c}) AS ndv FROM {t}" for t, c in advisor.columns()) + ")"
_COST = f"(SELECT w.*, s.rows * 1.0 AS scan_cost, log2(s.rows) + s.rows * least(1.0, CASE op WHEN 'eq' THEN 1.0 / ndv WHEN 'in' THEN 3.0 / ndv WHEN 'like' THEN 0.1 ELSE 1.0 / 3 END) AS index_cost FROM (SELECT p.*, l.n AS weight FROM {_ASKED} p JOIN {_LOADS} l ON l.query = p.query) w JOIN {_STATS} s ON s.tbl = w.tbl AND s.col = w.col)"


def costed(spark, d, trace: str = "cyclic"):
    """Costs of every comparison of the templates of a trace, weighed by their statements."""
    names = chain.dictionary(spark, d, trace)
    rows = advisor.asked(names).join(names.select(F.col("template_id").alias("query"), F.col("total").alias("weight")), "query")
    stats = chain.once(spark, (d, "statistics"), lambda: advisor.statistics({t: read(spark, d, t) for t in {c[0] for c in advisor.columns()}}))
    return advisor.costs(rows, stats)


@query(f"SELECT query, tbl, col, op, weight, round(scan_cost, 6) AS scan_cost, round(index_cost, 6) AS index_cost FROM {_COST} c")
def ix_cost(spark, d):
    return costed(spark, d).select("query", "tbl", "col", "op", "weight", F.round("scan_cost", 6).alias("scan_cost"), F.round("index_cost", 6).alias("index_cost"))


@query(f"SELECT query, tbl, col, round(scan_cost - index_cost, 6) AS benefit FROM (SELECT *, row_number() OVER (PARTITION BY query ORDER BY index_cost, tbl, col) AS r FROM {_COST} c WHERE scan_cost > index_cost) x WHERE r = 1")
def ix_candidates(spark, d):
    return advisor.candidates(costed(spark, d)).select("query", "tbl", "col", F.round("benefit", 6).alias("benefit"))


@query(f"WITH o AS (SELECT DISTINCT tbl, col FROM (SELECT *, row_number() OVER (PARTITION BY query ORDER BY index_cost, tbl, col) AS r FROM {_COST} c WHERE scan_cost > index_cost) x WHERE r = 1) SELECT c.tbl, c.col, round(sum(weight * greatest(0, scan_cost - index_cost)), 4) AS gain FROM {_COST} c JOIN o ON o.tbl = c.tbl AND o.col = c.col GROUP BY 1, 2 ORDER BY 3 DESC, 1, 2 LIMIT 1")
def ix_greedy_first(spark, d):
    return spark.createDataFrame(advisor.greedy(costed(spark, d), 1), "tbl string, col string, gain double").withColumn("gain", F.round("gain", 4))


@query()
def ix_greedy(spark, d):
    return spark.createDataFrame([(i, *x) for i, x in enumerate(advisor.greedy(costed(spark, d)))], "step int, tbl string, col string, gain double")


#: Steps that are replayed.
STEPS = 16


def loads_ahead(spark, d, trace: str, groups, steps: int = STEPS) -> list[dict]:
    """For each step behind the split the forecast statements of each template.

    ``groups``: (class_id, cluster_id, n), templates with their cluster and their statements before the split. The
    series of each cluster is forecast one step and twelve ahead by the linear model, and dealt to its members.
    """
    start, step, whole = chain.GRID[trace]
    at = chain.TESTS[trace][0]
    p = 24 if trace == "cyclic" else 14
    groups = cluster.keep(groups, "groups")
    rows = chain.counts(spark, d, trace).join(F.broadcast(groups.select("class_id", "cluster_id")), "class_id")
    made = forecast.forecast(chain.dense(spark, rows, start, step, whole), [("x", "lr", p, h, at, at + steps + 12, 504) for h in (1, 12)])
    part = cluster.shares(groups.select("class_id", "cluster_id"), groups.select("class_id", "n"))
    own = made.where(((F.col("horizon") == 1) & (F.col("t") < at + steps)) | ((F.col("horizon") == 12) & (F.col("t") >= at + 12)))
    own = own.withColumn("step", F.when(F.col("horizon") == 1, F.col("t") - at).otherwise(F.col("t") - at - 12)).join(part, "cluster_id")
    # the coming step counts twice as much as the one half a day on
    found = own.groupBy("step", "class_id").agg(F.sum(F.col("yhat") * F.col("share") * F.when(F.col("horizon") == 1, 2).otherwise(1)).alias("n"))
    out: list[dict] = [{} for _ in range(steps)]
    for r in found.collect():  # steps x templates of the modelled clusters
        out[int(r.step)][r.class_id] = r.n
    return out


def logical_groups(spark, d, trace: str):
    """(class_id, cluster_id, n): templates of the largest clusters by form, rho set so that these hold the volume that AUTO's clusters hold."""
    top = chain.discovered(spark, d, trace)
    k = chain.covering(spark, d, trace)
    totals = top.select("class_id", "n")
    target = top.agg((F.sum(F.when(F.col("rank") < k, F.col("n"))) / F.sum("n")).alias("x")).first().x
    names = chain.dictionary(spark, d, trace)
    seen = names.join(totals.select(F.col("class_id").alias("template_id")), "template_id", "left_semi")
    form = cluster.keep(features.logical(history.facts(seen)).select(F.col("template_id").alias("class_id"), "vec", F.lit(0).alias("first")), "logical")
    _, found = cluster.match_volume(form, totals, target, k, rounds=6)
    kept = cluster.volumes(found, totals).where(F.col("rank") <= k).select("cluster_id")
    return found.join(F.broadcast(kept), "cluster_id").join(totals, "class_id").select("class_id", "cluster_id", "n")


def policies(spark, d, trace: str = "cyclic", steps: int = STEPS):
    """(policy, step, tbl, col) of AUTO, STATIC and AUTO-LOGICAL over the first steps behind the split.

    All start with the key indexes. STATIC builds as many at once as AUTO does in time, for a fixed sample of the
    statements before the split; it sees nothing behind it.
    """

    def make():
        rows = advisor.listed(costed(spark, d, trace))
        names = chain.dictionary(spark, d, trace)
        writes = history.facts(names).where("stmt_type <> 'SELECT'").select("template_id", F.try_element_at("tables", F.lit(1)).alias("tbl")).where("tbl is not null").collect()
        kinds = {r.template_id: r.tbl for r in writes}
        sizes = {r.tbl: r["rows"] for r in costed(spark, d, trace).select("tbl", "rows").distinct().collect()}
        k = chain.covering(spark, d, trace)
        groups = {"auto": chain.discovered(spark, d, trace).where(F.col("rank") < k).select("class_id", "cluster_id", "n"), "auto_logical": logical_groups(spark, d, trace)}
        out = [(p, -1, t, c) for p in ("auto", "auto_logical", "static") for t, c in advisor.KEYS]
        for p, own in groups.items():
            out += [(p, s, t, c) for s, t, c in advisor.auto(rows, loads_ahead(spark, d, trace, own, steps), steps, advisor.KEYS, kinds, sizes)]
        start, step, _ = chain.GRID[trace]
        end = start + chain.TESTS[trace][0] * step
        sample = history.dictionary(log(spark, d, trace).where((F.col("minute") < end) & (F.pmod(F.xxhash64("query_id"), F.lit(20)) == 0)))
        weight = {r.template_id: float(r.total) for r in sample.select("template_id", "total").collect()}
        many = sum(1 for x in out if x[0] == "auto" and x[1] >= 0)
        out += [("static", -1, t, c) for t, c, _ in advisor.choose(rows, weight, many, advisor.KEYS, advisor.upkeep(weight, kinds, sizes))]
        return spark.createDataFrame(out, POLICY)

    return chain.once(spark, (d, "policies", trace, steps), make)


POLICY = "policy string, step int, tbl string, col string"
SYSTEMS = ("cyclic", "spiky")


@query()
def ix_policies(spark, d):
    """Indexes of each policy on both systems; step -1 is what is there from the start."""
    parts = [policies(spark, d, t).withColumn("trace", F.lit(t)) for t in SYSTEMS]
    return parts[0].unionByName(parts[1])


@query()
def ix_replay_policies(spark, d):
    """Latency and throughput of each step under each policy, on both systems."""
    out = None
    for trace in SYSTEMS:
        start, step, _ = chain.GRID[trace]
        loads = chain.counts(spark, d, trace).select(F.col("class_id").alias("query"), F.col("bucket").alias("minute"), "n")
        built = policies(spark, d, trace)
        for p in ("auto", "static", "auto_logical"):
            one = advisor.replay(loads, costed(spark, d, trace), built.where(F.col("policy") == p), start + chain.TESTS[trace][0] * step, STEPS, step)
            one = one.withColumn("policy", F.lit(p)).withColumn("trace", F.lit(trace))
            out = one if out is None else out.unionByName(one)
    return out


_BUILT = "(VALUES (-1, 'orders', 'o_custkey'), (2, 'part', 'p_partkey'), (4, 'lineitem', 'l_orderkey')) b(since, tbl, col)"


@query(f"""WITH o AS (SELECT c.query, c.scan_cost, c.index_cost, b.since FROM {_COST} c LEFT JOIN {_BUILT} ON b.tbl = c.tbl AND b.col = c.col),
k AS (SELECT query, step, min(CASE WHEN since <= step THEN index_cost ELSE scan_cost END) AS cost FROM o CROSS JOIN (SELECT unnest(range(16)) AS step) g GROUP BY 1, 2),
l AS (SELECT CAST(floor((minute - {START + SPLIT * 60}) / 60) AS INTEGER) AS step, md5(template) AS query, count(*) AS n FROM {templates_of()} q GROUP BY 1, 2)
SELECT l.step, CAST(sum(n) AS BIGINT) AS n, round(sum(n * cost) / sum(n), 4) AS latency FROM l JOIN k ON k.query = l.query AND k.step = l.step GROUP BY 1""")
def ix_replay(spark, d):
    built = spark.createDataFrame([(-1, "orders", "o_custkey"), (2, "part", "p_partkey"), (4, "lineitem", "l_orderkey")], "step int, tbl string, col string")
    loads = chain.counts(spark, d, "cyclic").select(F.col("class_id").alias("query"), F.col("bucket").alias("minute"), "n")
    return advisor.replay(loads, costed(spark, d), built, START + SPLIT * 60, 16).select("step", "n", F.round("latency", 4).alias("latency"))


@query("SELECT count(*) AS n, round(sum(o_totalprice), 2) AS total FROM orders WHERE o_custkey BETWEEN 100 AND 200")
def ix_layout(spark, d):
    """A range read from the copy that is clustered on its column, the analogue of using an index."""
    path = f"{shared_folder(spark)}/layout-{uuid.uuid4().hex}"
    advisor.apply_layout(read(spark, d, "orders"), path, "o_custkey")
    return spark.read.parquet(path).where(F.col("o_custkey").between(100, 200)).agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("o_totalprice"), 2).alias("total"))


@query(f"SELECT count(*) AS differing FROM (SELECT tbl, col FROM (SELECT *, row_number() OVER (PARTITION BY query ORDER BY index_cost, tbl, col) AS r FROM {_COST} c WHERE scan_cost > index_cost) x WHERE r = 1 EXCEPT SELECT tbl, col FROM {_BUILT}) y")
def m_ix_diff(spark, d):
    built = spark.createDataFrame([("orders", "o_custkey"), ("part", "p_partkey"), ("lineitem", "l_orderkey")], "tbl string, col string")
    return advisor.candidates(costed(spark, d)).select("tbl", "col").subtract(built).agg(F.count(F.lit(1)).alias("differing"))
