"""Queries of the pre-processor, the features and the clusterer."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from ..functions import templating as T
from ..functions.vectors import cosine, cosine_masked, distance
from ..operators import cluster, features, history, metrics
from ..sources import traces
from ..sources.tables import read
from . import chain
from .registry import CLASSES_SQL, HOURS, NUMBER_SQL, START, class_counts, class_features, folded, func_series, log, log_of, number, query, templated, templates_of

LOG, TPL = log_of(), templates_of()
FLOOR = lambda m: f"CAST(floor(minute / {m}) * {m} AS BIGINT)"
HIST = lambda m: f"(SELECT md5(template) AS template_id, {FLOOR(m)} AS bucket, count(*) AS n FROM {TPL} x GROUP BY 1, 2)"

for _trace in ("cyclic", "spiky", "evolving", "raw"):

    @query(f"SELECT func, shape, count(*) AS n, min(minute) AS first, max(minute) AS last, CAST(sum(length(sql_text)) AS BIGINT) AS chars FROM {log_of(_trace)} q GROUP BY 1, 2", f"src_query_log_{_trace}")
    def src_query_log(spark, d, trace=_trace):
        return log(spark, d, trace).groupBy("func", "shape").agg(F.count(F.lit(1)).alias("n"), F.min("minute").alias("first"), F.max("minute").alias("last"), F.sum(F.length("sql_text")).alias("chars"))

    @query(f"SELECT md5(template) AS template_id, min(template) AS template, min(minute) AS first_seen, max(minute) AS last_seen, count(*) AS total, {T.statement_type_sql('min(template)')} AS stmt_type FROM {templates_of(_trace)} x GROUP BY 1", f"tpl_dictionary_{_trace}")
    def tpl_dictionary(spark, d, trace=_trace):
        return history.dictionary(folded(spark, d, trace))

    @query(f"SELECT {T.statement_type_sql('sql_text')} AS stmt_type, count(*) AS n, round(count(*) * 1.0 / sum(count(*)) OVER (), 6) AS part, round(count(*) * 1.0 / max(max(d)) OVER (), 6) AS per_day FROM (SELECT sql_text, (SELECT count(DISTINCT floor(minute / 1440)) FROM {log_of(_trace)} z) AS d FROM {log_of(_trace)} q) y GROUP BY 1", f"m_trace_summary_{_trace}")
    def m_trace_summary(spark, d, trace=_trace):
        rows = log(spark, d, trace)
        days = rows.agg(F.count_distinct(F.floor(F.col("minute") / 1440)).alias("d"))
        by = rows.groupBy(T.statement_type(F.col("sql_text")).alias("stmt_type")).agg(F.count(F.lit(1)).alias("n"))
        return by.crossJoin(F.broadcast(days)).select("stmt_type", "n", F.round(F.col("n") / F.sum("n").over(Window.partitionBy()), 6).alias("part"), F.round(F.col("n") / F.col("d"), 6).alias("per_day"))

    @query(f"SELECT day, CAST(sum(new) OVER (ORDER BY day) AS BIGINT) AS known FROM (SELECT CAST(floor(f / 1440) AS BIGINT) AS day, count(*) AS new FROM (SELECT md5(template) AS id, min(minute) AS f FROM {templates_of(_trace)} x GROUP BY 1) y GROUP BY 1) z", f"m_cum_templates_{_trace}")
    def m_cum_templates(spark, d, trace=_trace):
        first = history.dictionary(folded(spark, d, trace)).groupBy(F.floor(F.col("first_seen") / 1440).cast("long").alias("day")).agg(F.count(F.lit(1)).alias("new"))
        return first.select("day", F.sum("new").over(Window.orderBy("day")).alias("known"))


for _verb, _name in (("SELECT", "tpl_where"), ("UPDATE", "tpl_set"), ("INSERT", "tpl_values")):

    @query(f"SELECT template, count(*) AS n, CAST(min(len({T.literals_sql('sql_text')})) AS INTEGER) AS n_params FROM {TPL} x WHERE {T.statement_type_sql('sql_text')} = '{_verb}' GROUP BY 1", _name)
    def tpl_of_kind(spark, d, verb=_verb):
        rows = templated(spark, d).where(T.statement_type(F.col("sql_text")) == verb)
        return rows.groupBy("template").agg(F.count(F.lit(1)).alias("n"), F.min(F.size(T.literals(F.col("sql_text")))).alias("n_params"))


@query(f"SELECT template, {T.tuples_sql('sql_text')} AS n_tuples, count(*) AS n FROM {TPL} x WHERE {T.statement_type_sql('sql_text')} = 'INSERT' GROUP BY 1, 2")
def tpl_batch_insert(spark, d):
    return templated(spark, d).where(T.statement_type(F.col("sql_text")) == "INSERT").groupBy("template", T.tuples(F.col("sql_text")).alias("n_tuples")).agg(F.count(F.lit(1)).alias("n"))


@query(f"SELECT template, count(*) AS n FROM {TPL} x WHERE template LIKE '%in(?)%' GROUP BY 1")
def tpl_in_list(spark, d):
    return templated(spark, d).where(F.col("template").like("%in(?)%")).groupBy("template").agg(F.count(F.lit(1)).alias("n"))


@query(f"SELECT func, shape, count(DISTINCT template) AS templates, count(DISTINCT sql_text) AS texts FROM {TPL} x GROUP BY 1, 2")
def tpl_normalize(spark, d):
    return templated(spark, d).groupBy("func", "shape").agg(F.count_distinct("template").alias("templates"), F.count_distinct("sql_text").alias("texts"))


@query()
def tpl_ast_facts(spark, d):
    """The tree of each template and, beside it, the tables that the fast pass reads off its text."""
    names = cluster.keep(history.dictionary(folded(spark, d)), "dictionary")  # read twice
    quick = history.facts(names).select("template_id", F.array_join(F.array_sort("tables"), ",").alias("quick_tables"))
    parsed = history.parsed_kind(spark, names).select("template_id", "root", F.array_join("nodes", " ").alias("nodes"), F.array_join("tables", ",").alias("tables"))
    return parsed.join(quick, "template_id")


@query()
def tpl_facts(spark, d):
    return history.facts(history.dictionary(folded(spark, d)))


for _m, _name in ((1, "hist_minute"), (60, "hist_hour"), (1440, "hist_day")):

    @query(f"SELECT * FROM {HIST(_m)} h", _name)
    def hist(spark, d, m=_m):
        return history.count(folded(spark, d), m)


NOW = START + HOURS * 60
_SIZE = f"CASE WHEN {NOW} - bucket > {20 * 1440} THEN 1440 WHEN {NOW} - bucket > {7 * 1440} THEN 60 ELSE 1 END"


@query(f"SELECT template_id, CAST({_SIZE} AS INTEGER) AS res_minutes, CAST(floor(bucket / ({_SIZE})) * ({_SIZE}) AS BIGINT) AS bucket, CAST(sum(n) AS BIGINT) AS n FROM {HIST(1)} h GROUP BY 1, 2, 3")
def hist_compact(spark, d):
    return history.compact(history.count(folded(spark, d)), NOW, ((20 * 1440, 1440), (7 * 1440, 60)))


@query(f"SELECT k.template_id, g.bucket, coalesce(h.n, 0) AS n FROM (SELECT DISTINCT template_id FROM {HIST(60)} a) k CROSS JOIN (SELECT unnest(range({START}, {START + HOURS * 60}, 60)) AS bucket) g LEFT JOIN {HIST(60)} h ON h.template_id = k.template_id AND h.bucket = g.bucket")
def hist_dense(spark, d):
    rows = cluster.keep(history.count(folded(spark, d), 60), "history")  # read twice
    return history.densify(rows, START, START + HOURS * 60, 60)


@query(f"SELECT template_id, CAST(slot AS INTEGER) AS slot, query_id, prio, array_to_string(params, '|') AS params FROM (SELECT *, row_number() OVER (PARTITION BY template_id ORDER BY prio, query_id) AS slot FROM (SELECT md5(template) AS template_id, query_id, md5('42:' || CAST(query_id AS VARCHAR)) AS prio, {T.literals_sql('sql_text')} AS params FROM {TPL} x) y) z WHERE slot <= 20")
def param_bottomk(spark, d):
    return history.reservoir(log(spark, d), 20).withColumn("params", F.array_join("params", "|"))


@query(f"""WITH p AS (SELECT md5(template) AS template_id, query_id, TRY_CAST({T.literals_sql('sql_text')}[1] AS DOUBLE) AS v FROM {TPL} x),
r AS (SELECT *, row_number() OVER (PARTITION BY template_id ORDER BY md5('42:' || CAST(query_id AS VARCHAR)), query_id) AS slot FROM p)
SELECT template_id, round(avg(v), 6) AS mean_all, round(avg(v) FILTER (WHERE slot <= 20), 6) AS mean_sample, round(stddev_samp(v), 4) AS spread_all, round(stddev_samp(v) FILTER (WHERE slot <= 20), 4) AS spread_sample, count(v) FILTER (WHERE slot <= 20) AS n FROM r GROUP BY 1""")
def param_spread(spark, d):
    """Mean and spread of each template's first constant, over all statements and in the sample: what the sample keeps of them."""
    value = F.expr("try_cast(params AS double)")
    drawn = history.reservoir(log(spark, d), 20).select("template_id", F.try_element_at("params", F.lit(1)).alias("params")).select("template_id", value.alias("v"))
    sample = drawn.groupBy("template_id").agg(F.round(F.avg("v"), 6).alias("mean_sample"), F.round(F.stddev_samp("v"), 4).alias("spread_sample"), F.count("v").alias("n_sample"))
    every = history.moments(log(spark, d), F.regexp_extract("sql_text", T.LITERAL, 0).try_cast("double"))
    every = every.select("template_id", F.round("mean", 6).alias("mean_all"), F.round("spread", 4).alias("spread_all"))
    return every.join(sample, "template_id").select("template_id", "mean_all", "mean_sample", "spread_all", "spread_sample", F.col("n_sample").alias("n"))


_FACTS = f"""(SELECT template_id, {T.statement_type_sql('template')} AS stmt_type, list_distinct(regexp_extract_all(template, '\\b(?:from|join|update|into) ([a-z_]+)', 1)) AS tables,
  regexp_replace(regexp_extract(template, '\\bwhere (.*?)( group by| order by| limit|$)', 1), 'between \\? and \\?', 'between ?', 'g') AS condition, regexp_extract(template, '^select (.*?) ?\\bfrom ', 1) AS shown
  FROM (SELECT DISTINCT md5(template) AS template_id, template FROM {TPL} x) y)"""


@query(f"""SELECT template_id, min(template_id) OVER (PARTITION BY stmt_type, array_to_string(list_sort(tables), ','), array_to_string(list_sort(string_split(condition, ' and ')), ','), array_to_string(list_sort(string_split(shown, ',')), ',')) AS class_id FROM {_FACTS} f""")
def sem_classes(spark, d):
    return history.semantic_classes(history.facts(history.dictionary(folded(spark, d))))


@query(f"SELECT CAST(floor((minute - {START}) / 1) AS BIGINT) AS minute_no, count(*) AS n FROM {LOG} q WHERE minute < {START + 72 * 60} GROUP BY 1")
def m_rate_curve(spark, d):
    return log(spark, d).where(F.col("minute") < START + 72 * 60).groupBy((F.col("minute") - START).alias("minute_no")).agg(F.count(F.lit(1)).alias("n"))


@query(f"SELECT count(*) AS queries, count(DISTINCT template) AS templates, count(DISTINCT func) AS clusters, count(*) * 1.0 / count(DISTINCT func) AS ratio FROM {TPL} x")
def m_reduction(spark, d):
    rows = templated(spark, d)
    planted = rows.select(F.col("template_id").alias("class_id"), number().alias("cluster_id")).distinct()
    return metrics.reduction(rows, planted)


# --- features ----------------------------------------------------------------------------------

_POINTS = f"(SELECT row_number() OVER (ORDER BY bucket) - 1 AS pos, bucket FROM (SELECT unnest(range({START}, {START + HOURS * 60}, 60)) AS bucket ORDER BY md5('42:' || CAST(bucket AS VARCHAR)) LIMIT 10000) p)"


_HOUR = f"CAST(floor({traces.TOKENS['duckdb']['minute'].format('ts')} / 60) * 60 AS BIGINT)"


@query(f"SELECT CAST(row_number() OVER (ORDER BY bucket) - 1 AS INTEGER) AS pos, bucket FROM (SELECT bucket FROM (SELECT DISTINCT {_HOUR} AS bucket FROM events) e ORDER BY md5('42:' || CAST(bucket AS VARCHAR)) LIMIT 10000) p")
def feat_points(spark, d):
    """Points drawn from the hours in which anything was sent."""
    minute = F.expr(traces.TOKENS["spark"]["minute"].format("ts"))
    return features.drawn_points(read(spark, d, "events").select((F.floor(minute / 60) * 60).cast("long").alias("bucket")).distinct())


@query(f"SELECT k.template_id, CAST(p.pos AS INTEGER) AS pos, CAST(coalesce(h.n, 0) AS DOUBLE) AS x FROM (SELECT DISTINCT template_id FROM {HIST(60)} a) k CROSS JOIN {_POINTS} p LEFT JOIN {HIST(60)} h ON h.template_id = k.template_id AND h.bucket = p.bucket")
def feat_arrival(spark, d):
    points = features.sample_points(spark, START, START + HOURS * 60, 60)
    rows = cluster.keep(history.count(folded(spark, d), 60), "history")  # read twice
    return features.arrival(rows, points).select("template_id", F.posexplode("vec").alias("pos", "x"))


_PAIR = "round(coalesce(least(1.0, sum(a.n * b.n) / nullif(sqrt(sum(a.n * a.n)) * sqrt(sum(b.n * b.n)), 0)), 0.0), 6)"


@query(f"SELECT a.class_id, b.class_id AS other, {_PAIR} AS sim FROM {CLASSES_SQL} a JOIN {CLASSES_SQL} b ON a.t = b.t AND a.class_id < b.class_id GROUP BY 1, 2")
def sim_pairs(spark, d):
    f = class_features(spark, d)
    a, b = f.select("class_id", "vec"), f.select(F.col("class_id").alias("other"), F.col("vec").alias("w"))
    return a.join(b, F.col("class_id") < F.col("other")).select("class_id", "other", F.round(cosine(F.col("vec"), F.col("w")), 6).alias("sim"))


@query(f"SELECT a.class_id, b.class_id AS other, {_PAIR} AS sim FROM {CLASSES_SQL} a JOIN {CLASSES_SQL} b ON a.t = b.t AND a.class_id < b.class_id WHERE a.t >= 600 GROUP BY 1, 2")
def sim_new_template(spark, d):
    f = class_features(spark, d)
    a, b = f.select("class_id", "vec"), f.select(F.col("class_id").alias("other"), F.col("vec").alias("w"))
    return a.join(b, F.col("class_id") < F.col("other")).select("class_id", "other", F.round(cosine_masked(F.col("vec"), F.col("w"), F.lit(600)), 6).alias("sim"))


@query()
def feat_logical(spark, d):
    return features.logical(history.facts(history.dictionary(folded(spark, d)))).select("template_id", F.posexplode("vec").alias("pos", "x"))


@query()
def dist_logical(spark, d):
    f = cluster.keep(features.logical(history.facts(cluster.keep(history.dictionary(folded(spark, d)), "dictionary"))), "logical")  # each is read twice
    a, b = f.select("template_id", "vec"), f.select(F.col("template_id").alias("other"), F.col("vec").alias("w"))
    return a.join(b, F.col("template_id") < F.col("other")).select("template_id", "other", F.round(distance(F.col("vec"), F.col("w")), 6).alias("dist"))


# --- clusters ----------------------------------------------------------------------------------

_CENTERS = f"(SELECT cluster_id, t, avg(n) AS x FROM {CLASSES_SQL} a GROUP BY 1, 2)"
_TO_CENTER = f"(SELECT a.class_id, a.cluster_id AS own, c.cluster_id, least(1.0, sum(a.n * c.x) / (sqrt(sum(a.n * a.n)) * sqrt(sum(c.x * c.x)))) AS sim FROM {CLASSES_SQL} a JOIN {_CENTERS} c ON a.t = c.t GROUP BY 1, 2, 3)"


def planted(spark, d):
    """Features with the planted function as cluster, and the centers of these clusters."""
    f = class_features(spark, d)
    return f, cluster.centers(f.select("class_id", "cluster_id"), f.drop("cluster_id"))


@query(f"SELECT cluster_id, CAST(t AS INTEGER) AS pos, round(x, 6) AS x FROM {_CENTERS} c")
def cl_centers(spark, d):
    return planted(spark, d)[1].select("cluster_id", F.posexplode("vec").alias("pos", "x")).withColumn("x", F.round("x", 6))


@query(f"SELECT class_id, cluster_id, round(sim, 6) AS sim FROM (SELECT *, row_number() OVER (PARTITION BY class_id ORDER BY sim DESC, cluster_id) AS r FROM {_TO_CENTER} s) x WHERE r = 1 AND sim > 0.8")
def cl_step1_assign(spark, d):
    f, c = planted(spark, d)
    return cluster.nearest(f.drop("cluster_id"), c).where(F.col("sim") > cluster.RHO).withColumn("sim", F.round("sim", 6))


@query(f"SELECT class_id, cluster_id, round(sim, 6) AS sim FROM (SELECT *, row_number() OVER (PARTITION BY class_id ORDER BY sim DESC, cluster_id) AS r FROM {_TO_CENTER} s) x WHERE r = 1")
def cl_nearest(spark, d):
    f, c = planted(spark, d)
    return cluster.nearest(f.drop("cluster_id"), c, "kdtree").withColumn("sim", F.round("sim", 6))


@query(f"SELECT class_id, cluster_id, round(sim, 6) AS sim FROM {_TO_CENTER} s WHERE own = cluster_id AND sim <= 0.98")
def cl_step2_evict(spark, d):
    f, c = planted(spark, d)
    own = f.join(F.broadcast(c.withColumnRenamed("vec", "c")), "cluster_id").withColumn("sim", cosine(F.col("vec"), F.col("c")))
    return own.where(F.col("sim") <= 0.98).select("class_id", "cluster_id", F.round("sim", 6).alias("sim"))


@query(f"SELECT a.cluster_id AS a, b.cluster_id AS b, round(least(1.0, sum(a.x * b.x) / (sqrt(sum(a.x * a.x)) * sqrt(sum(b.x * b.x)))), 6) AS sim FROM {_CENTERS} a JOIN {_CENTERS} b ON a.t = b.t AND a.cluster_id < b.cluster_id GROUP BY 1, 2 HAVING least(1.0, sum(a.x * b.x) / (sqrt(sum(a.x * a.x)) * sqrt(sum(b.x * b.x)))) > 0.05")
def cl_step3_pairs(spark, d):
    c = planted(spark, d)[1]
    a, b = c.select(F.col("cluster_id").alias("a"), "vec"), c.select(F.col("cluster_id").alias("b"), F.col("vec").alias("w"))
    return a.join(b, F.col("a") < F.col("b")).withColumn("sim", cosine(F.col("vec"), F.col("w"))).where(F.col("sim") > 0.05).select("a", "b", F.round("sim", 6).alias("sim"))


@query(f"SELECT md5(template) AS template_id FROM {templates_of('evolving')} x GROUP BY 1 HAVING {traces.minute_of('2001-11-04')} - max(minute) <= 10080")
def cl_retire(spark, d):
    return cluster.retire(history.dictionary(folded(spark, d, "evolving")), traces.minute_of("2001-11-04")).select("template_id")


@query()
def cl_epoch(spark, d):
    f = class_features(spark, d).drop("cluster_id")
    return cluster.epoch(cluster.epoch(None, f), f)


@query()
def m_purity(spark, d):
    f = class_features(spark, d)
    found = cluster.epoch(None, f.drop("cluster_id"))
    return metrics.purity(found, f.select("class_id", F.col("cluster_id").alias("func")))


_RELEASE = traces.minute_of("1999-05-01")


@query(f"WITH known AS (SELECT DISTINCT template FROM {templates_of('evolving')} x WHERE minute < {_RELEASE}) SELECT count(*) AS n, round(avg(CASE WHEN k.template IS NULL THEN 1.0 ELSE 0.0 END), 6) AS unseen FROM {templates_of('evolving')} y LEFT JOIN known k ON y.template = k.template WHERE minute BETWEEN {_RELEASE} AND {_RELEASE + 43199}")
def cl_trigger(spark, d):
    rows = chain.counts(spark, d, "evolving").withColumnRenamed("class_id", "template_id")  # by day; the slice is thirty whole days
    return cluster.unseen_share(rows.where(F.col("bucket").between(_RELEASE, _RELEASE + 43199)), rows.where(F.col("bucket") < _RELEASE)).select("n", F.round("unseen", 6).alias("unseen"))


@query(f"SELECT class_id FROM (SELECT a.class_id, b.class_id AS other, sum(a.n * b.n) / (sqrt(sum(a.n * a.n)) * sqrt(sum(b.n * b.n))) AS sim FROM {CLASSES_SQL} a JOIN {CLASSES_SQL} b ON a.t = b.t GROUP BY 1, 2) s WHERE sim > 0.8 GROUP BY 1 HAVING count(*) >= 4")
def cl_dbscan_core(spark, d):
    found = cluster.dbscan(class_features(spark, d), cluster.RHO, 4)
    return found.where("label is not null").select("class_id")


@query()
def cl_dbscan(spark, d):
    return cluster.dbscan(class_features(spark, d), cluster.RHO, 4).select("class_id", "label")


@query()
def cl_kmeans(spark, d):
    return cluster.kmeans(class_features(spark, d).drop("cluster_id"), 5)


_VOLUMES = f"(SELECT cluster_id, n_members, volume, row_number() OVER (ORDER BY volume DESC, cluster_id) AS rank, volume / sum(volume) OVER () AS share, (sum(volume) OVER (ORDER BY volume DESC, cluster_id) - volume) / sum(volume) OVER () AS before FROM (SELECT cluster_id, count(DISTINCT class_id) AS n_members, CAST(sum(n) AS BIGINT) AS volume FROM {CLASSES_SQL} c GROUP BY 1) v)"
_RANKED = "cluster_id, n_members, volume, CAST(rank AS INTEGER) AS rank, round(share, 6) AS share, round(before, 6) AS before"


def ranked(spark, d):
    counts = class_counts(spark, d)
    return cluster.volumes(counts.select("class_id", "cluster_id").distinct(), counts.groupBy("class_id").agg(F.sum("n").alias("n")))


def rounded(df):
    return df.withColumn("share", F.round("share", 6)).withColumn("before", F.round("before", 6))


@query(f"SELECT {_RANKED} FROM {_VOLUMES} v")
def cl_volume_rank(spark, d):
    return rounded(ranked(spark, d))


@query(f"SELECT {_RANKED} FROM {_VOLUMES} v WHERE rank <= 3")
def cl_topk(spark, d):
    return rounded(cluster.prune(ranked(spark, d), 3))


@query(f"SELECT {_RANKED} FROM {_VOLUMES} v WHERE before < 0.95")
def cl_cover95(spark, d):
    return rounded(cluster.prune(ranked(spark, d)))


@query(f"SELECT cluster_id, t AS bucket, CAST(sum(n) AS BIGINT) AS n, round(sum(n) / 6.0, 6) AS mean_rate FROM {CLASSES_SQL} c GROUP BY 1, 2 HAVING sum(n) > 0")
def cl_series(spark, d):
    counts = class_counts(spark, d)
    return cluster.series(counts.select("class_id", "cluster_id").distinct(), counts.select("class_id", F.col("t").alias("bucket"), "n")).withColumn("mean_rate", F.round("mean_rate", 6))


@query(f"SELECT class_id, cluster_id, round(n / sum(n) OVER (PARTITION BY cluster_id), 6) AS share FROM (SELECT class_id, cluster_id, sum(n) AS n FROM {CLASSES_SQL} c GROUP BY 1, 2) x")
def cl_shares(spark, d):
    counts = class_counts(spark, d)
    return cluster.shares(counts.select("class_id", "cluster_id").distinct(), counts.groupBy("class_id").agg(F.sum("n").alias("n"))).withColumn("share", F.round("share", 6))


@query(f"WITH b AS (SELECT DISTINCT {NUMBER_SQL} * 6 + shape AS class_id, {NUMBER_SQL} AS old FROM {LOG} q WHERE minute < {START + 600}), a AS (SELECT DISTINCT {NUMBER_SQL} * 6 + shape AS class_id, CASE WHEN shape = 5 THEN 99 ELSE {NUMBER_SQL} END AS new FROM {LOG} q) SELECT class_id, old, new FROM b FULL JOIN a USING (class_id) WHERE old IS DISTINCT FROM new")
def cl_changed(spark, d):
    rows = log(spark, d).select((number() * 6 + F.col("shape")).alias("class_id"), number().alias("cluster_id"), "shape", "minute")
    before = rows.where(F.col("minute") < START + 600).select("class_id", "cluster_id").distinct()
    after = rows.select("class_id", F.when(F.col("shape") == 5, F.lit(99).cast("long")).otherwise(F.col("cluster_id")).alias("cluster_id")).distinct()
    return cluster.changed(before, after)


_DAILY = f"(SELECT CAST(floor(t / 24) AS BIGINT) AS day, cluster_id, CAST(sum(n) AS BIGINT) AS n FROM {CLASSES_SQL} c GROUP BY 1, 2 HAVING sum(n) > 0)"


@query(f"WITH r AS (SELECT *, row_number() OVER (PARTITION BY day ORDER BY n DESC, cluster_id) AS k, sum(n) OVER (PARTITION BY day ORDER BY n DESC, cluster_id) / sum(n) OVER (PARTITION BY day) AS part FROM {_DAILY} v) SELECT CAST(g.k AS INTEGER) AS k, round(avg(coalesce(r.part, 1.0)), 6) AS coverage FROM (SELECT DISTINCT day FROM r) d CROSS JOIN (SELECT unnest(range(1, 6)) AS k) g LEFT JOIN r ON r.day = d.day AND r.k = g.k GROUP BY 1")
def m_coverage_k(spark, d):
    daily = func_series(spark, d).groupBy(F.floor(F.col("t") / 24).cast("long").alias("day"), "cluster_id").agg(F.sum("n").alias("n")).where("n > 0")
    return metrics.coverage(daily).withColumn("coverage", F.round("coverage", 6))


@query(f"WITH r AS (SELECT day, cluster_id FROM (SELECT *, row_number() OVER (PARTITION BY day ORDER BY n DESC, cluster_id) AS k FROM {_DAILY} v) x WHERE k <= 2), c AS (SELECT r.day, CAST(sum(CASE WHEN p.day IS NULL THEN 1 ELSE 0 END) AS BIGINT) AS changes FROM r LEFT JOIN r p ON p.day = r.day - 1 AND p.cluster_id = r.cluster_id WHERE r.day > 0 GROUP BY 1) SELECT changes, count(*) AS days FROM c GROUP BY 1")
def m_top_changes(spark, d):
    daily = func_series(spark, d).groupBy(F.floor(F.col("t") / 24).cast("long").alias("day"), "cluster_id").agg(F.sum("n").alias("n")).where("n > 0")
    return metrics.top_changes(daily, 2)


