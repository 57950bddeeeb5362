"""Queries of the relational, string, date and streaming operators around the methods."""

from __future__ import annotations

import uuid

from pyspark.sql import Window
from pyspark.sql import functions as F

from ..functions import templating as T
from ..functions.udfs import Tokens, log_mse_udaf, register, template_exact
from ..sources import tables
from ..sources.catalog import shared_folder
from ..sources.tables import read
from ..streaming import ingest
from .registry import NUMBER_SQL, START, func_series, log, log_of, query, templates_of

LOG = log_of()


def scratch(spark, name: str) -> str:
    """A new folder in the shared place."""
    return f"{shared_folder(spark)}/{name}-{uuid.uuid4().hex}"


NAMES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


@query(" UNION ALL ".join(f"SELECT '{t}' AS tbl, count(*) AS n FROM {t}" for t in NAMES))
def src_tables(spark, d):
    out = None
    for t in NAMES:
        one = read(spark, d, t).agg(F.count(F.lit(1)).alias("n")).select(F.lit(t).alias("tbl"), "n")
        out = one if out is None else out.unionByName(one)
    return out


_COUNTS = f"SELECT func, shape, count(*) AS n, CAST(sum(length(sql_text)) AS BIGINT) AS chars FROM {LOG} q GROUP BY 1, 2"


def _counted(rows):
    return rows.groupBy("func", "shape").agg(F.count(F.lit(1)).alias("n"), F.sum(F.length("sql_text")).alias("chars"))


@query(_COUNTS)
def src_json_log(spark, d):
    path = scratch(spark, "json")
    log(spark, d).write.json(path)
    return _counted(tables.json_log(spark, path).where("corrupt is null"))


@query(_COUNTS)
def src_csv_log(spark, d):
    path = scratch(spark, "csv")
    log(spark, d).write.option("header", True).option("escape", '"').option("quoteAll", True).csv(path)
    return _counted(tables.csv_log(spark, path))


@query(f"SELECT CAST(floor(minute / 1440) AS BIGINT) AS day, count(*) AS n FROM {LOG} q WHERE minute >= {START + 20 * 1440} GROUP BY 1")
def snk_history_by_day(spark, d):
    """History written with a folder for each day; the read prunes days."""
    from ..operators.history import count

    path = scratch(spark, "history")
    tables.write_history(count(log(spark, d)).select("template_id", F.col("bucket").alias("minute"), "n", F.floor(F.col("bucket") / 1440).cast("long").alias("day")), path)
    return spark.read.parquet(path).where(F.col("day") >= START // 1440 + 20).groupBy(F.col("day").cast("long").alias("day")).agg(F.sum("n").alias("n"))


@query("SELECT o_orderkey, o_totalprice FROM orders WHERE o_orderdate BETWEEN TIMESTAMP '1996-01-01' AND TIMESTAMP '1996-01-31' AND o_orderpriority IN ('1-URGENT', '2-HIGH')")
def op_filter_range(spark, d):
    return read(spark, d, "orders").where(F.col("o_orderdate").between(F.lit("1996-01-01").cast("timestamp_ntz"), F.lit("1996-01-31").cast("timestamp_ntz")) & F.col("o_orderpriority").isin("1-URGENT", "2-HIGH")).select("o_orderkey", "o_totalprice")


@query("SELECT CASE WHEN o_totalprice < 100000 THEN 'low' WHEN o_totalprice < 250000 THEN 'mid' ELSE 'high' END AS band, count(*) AS n FROM orders GROUP BY 1")
def op_case(spark, d):
    return read(spark, d, "orders").groupBy(F.when(F.col("o_totalprice") < 100000, "low").when(F.col("o_totalprice") < 250000, "mid").otherwise("high").alias("band")).agg(F.count(F.lit(1)).alias("n"))


@query("SELECT c_mktsegment, count(*) AS n FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY 1")
def op_join_inner(spark, d):
    return read(spark, d, "orders").join(read(spark, d, "customer"), F.col("o_custkey") == F.col("c_custkey")).groupBy("c_mktsegment").agg(F.count(F.lit(1)).alias("n"))


@query("SELECT c_custkey, count(o_orderkey) AS n FROM customer LEFT JOIN orders ON o_custkey = c_custkey GROUP BY 1")
def op_join_left(spark, d):
    return read(spark, d, "customer").join(read(spark, d, "orders"), F.col("o_custkey") == F.col("c_custkey"), "left").groupBy("c_custkey").agg(F.count("o_orderkey").alias("n"))


@query("SELECT n_nationkey, s.k AS suppliers FROM nation FULL JOIN (SELECT s_nationkey + 3 AS key, count(*) AS k FROM supplier GROUP BY 1) s ON n_nationkey = s.key")
def op_join_full(spark, d):
    s = read(spark, d, "supplier").groupBy((F.col("s_nationkey") + 3).alias("key")).agg(F.count(F.lit(1)).alias("suppliers"))
    return read(spark, d, "nation").join(s, F.col("n_nationkey") == F.col("key"), "full").select("n_nationkey", "suppliers")


@query("SELECT count(*) AS n FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders)")
def op_semi(spark, d):
    return read(spark, d, "customer").join(read(spark, d, "orders"), F.col("o_custkey") == F.col("c_custkey"), "left_semi").agg(F.count(F.lit(1)).alias("n"))


@query("SELECT c_custkey FROM customer WHERE c_custkey NOT IN (SELECT o_custkey FROM orders WHERE o_custkey IS NOT NULL)")
def op_anti(spark, d):
    return read(spark, d, "customer").join(read(spark, d, "orders"), F.col("o_custkey") == F.col("c_custkey"), "left_anti").select("c_custkey")


@query("SELECT a.n_nationkey AS a, b.n_nationkey AS b FROM nation a JOIN nation b ON a.n_nationkey < b.n_nationkey AND a.n_regionkey > b.n_regionkey")
def op_theta_pairs(spark, d):
    n = read(spark, d, "nation")
    a, b = n.select(F.col("n_nationkey").alias("a"), F.col("n_regionkey").alias("ra")), n.select(F.col("n_nationkey").alias("b"), F.col("n_regionkey").alias("rb"))
    return a.join(b, (F.col("a") < F.col("b")) & (F.col("ra") > F.col("rb"))).select("a", "b")


_WINDOWS = f"(SELECT i AS window_id, {START} + i * 700 AS since, {START} + i * 700 + 1000 AS until FROM (SELECT unnest(range(60)) AS i) g)"


@query(f"SELECT window_id, count(*) AS n FROM {LOG} q JOIN {_WINDOWS} w ON q.minute >= w.since AND q.minute < w.until GROUP BY 1")
def op_interval_join(spark, d):
    """Range join made an equi-join: both sides go to the day bins they touch."""
    w = spark.range(60).select(F.col("id").alias("window_id"), (START + F.col("id") * 700).alias("since"), (START + F.col("id") * 700 + 1000).alias("until"))
    binned = w.withColumn("bin", F.explode(F.sequence(F.floor(F.col("since") / 1440), F.floor((F.col("until") - 1) / 1440))))
    rows = log(spark, d).select("minute", F.floor(F.col("minute") / 1440).alias("bin"))
    return rows.join(binned, "bin").where((F.col("minute") >= F.col("since")) & (F.col("minute") < F.col("until"))).groupBy("window_id").agg(F.count(F.lit(1)).alias("n"))


@query(f"SELECT event_id, e_model AS model FROM (SELECT event_id, ts, (SELECT max(i) FROM (SELECT unnest(range(200)) AS i) g WHERE TIMESTAMP '2024-01-01' + to_hours(CAST(5 * i AS INTEGER)) <= ts) AS e_model FROM events) x")
def op_asof(spark, d):
    """As-of join: both sides in one stream by time, the last model carried on, day by day with its opening state."""
    minute = F.expr(f"timestampdiff(MINUTE, TIMESTAMP_NTZ '1990-01-01 00:00:00', ts) - {START}").cast("long")
    models = spark.range(200).select(F.lit(None).cast("long").alias("event_id"), (F.col("id") * 300).alias("m"), F.col("id").alias("model"))
    opening = models.where(F.col("m") % 1440 >= 1140).withColumn("day", F.floor(F.col("m") / 1440) + 1)  # the last of a day opens the next
    rows = read(spark, d, "events").select("event_id", minute.alias("m"), F.lit(None).cast("long").alias("model"))
    both = rows.unionByName(models).withColumn("day", F.floor(F.col("m") / 1440)).unionByName(opening)
    w = Window.partitionBy("day").orderBy("m", F.col("event_id").asc_nulls_first(), "model").rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn("model", F.last("model", ignorenulls=True).over(w)).where("event_id is not null").select("event_id", "model")


@query("SELECT l_returnflag, count(*) AS n, round(sum(l_quantity), 2) AS qty, round(avg(l_discount), 6) AS disc, min(l_shipdate) = max(l_shipdate) AS same, count(*) FILTER (WHERE l_quantity > 25) AS big FROM lineitem GROUP BY 1")
def op_agg_basic(spark, d):
    return read(spark, d, "lineitem").groupBy("l_returnflag").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("l_quantity"), 2).alias("qty"), F.round(F.avg("l_discount"), 6).alias("disc"), (F.min("l_shipdate") == F.max("l_shipdate")).alias("same"), F.count_if(F.col("l_quantity") > 25).alias("big"))


@query("SELECT event_type, count(DISTINCT user_id) AS users FROM events GROUP BY 1")
def op_distinct(spark, d):
    return read(spark, d, "events").groupBy("event_type").agg(F.count_distinct("user_id").alias("users"))


@query()
def op_distinct_approx(spark, d):
    return read(spark, d, "events").groupBy("event_type").agg(F.approx_count_distinct("user_id", 0.02).alias("users"))


@query("SELECT o_orderpriority, count(*) FILTER (WHERE o_orderstatus = 'F') AS f, count(*) FILTER (WHERE o_orderstatus = 'O') AS o, count(*) FILTER (WHERE o_orderstatus = 'P') AS p FROM orders GROUP BY 1")
def op_pivot(spark, d):
    return read(spark, d, "orders").groupBy("o_orderpriority").pivot("o_orderstatus", ["F", "O", "P"]).count().select("o_orderpriority", *[F.coalesce(c, F.lit(0)).alias(c.lower()) for c in "FOP"])


@query("SELECT event_type, round(quantile_cont(value, 0.5), 6) AS median, round(quantile_cont(value, 0.9), 6) AS p90 FROM events GROUP BY 1")
def op_percentile(spark, d):
    return read(spark, d, "events").groupBy("event_type").agg(F.round(F.percentile("value", 0.5), 6).alias("median"), F.round(F.percentile("value", 0.9), 6).alias("p90"))


for _kind, _group in (("cube", "CUBE (l_returnflag, l_linestatus)"), ("rollup", "ROLLUP (l_returnflag, l_linestatus)"), ("grouping_sets", "GROUPING SETS ((l_returnflag), (l_linestatus))")):

    @query(f"SELECT l_returnflag, l_linestatus, CAST(grouping(l_returnflag) * 2 + grouping(l_linestatus) AS BIGINT) AS level, count(*) AS n FROM lineitem GROUP BY {_group}", f"op_{_kind}")
    def op_groups(spark, d, kind=_kind):
        rows, cols = read(spark, d, "lineitem"), ["l_returnflag", "l_linestatus"]
        grouped = rows.cube(*cols) if kind == "cube" else rows.rollup(*cols) if kind == "rollup" else rows.groupingSets([["l_returnflag"], ["l_linestatus"]], *cols)
        return grouped.agg(F.grouping_id().alias("level"), F.count(F.lit(1)).alias("n"))


@query("SELECT o_orderkey, row_number() OVER w AS rn, rank() OVER v AS rk, dense_rank() OVER v AS dr, ntile(4) OVER w AS quarter FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey), v AS (PARTITION BY o_custkey ORDER BY o_orderpriority)")
def op_rank(spark, d):
    w, v = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey"), Window.partitionBy("o_custkey").orderBy("o_orderpriority")
    return read(spark, d, "orders").select("o_orderkey", F.row_number().over(w).alias("rn"), F.rank().over(v).alias("rk"), F.dense_rank().over(v).alias("dr"), F.ntile(4).over(w).alias("quarter"))


@query("SELECT event_id, lag(event_id) OVER w AS before, lead(event_id) OVER w AS after, first_value(event_id) OVER w AS first FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
def op_lag_lead(spark, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return read(spark, d, "events").select("event_id", F.lag("event_id").over(w).alias("before"), F.lead("event_id").over(w).alias("after"), F.first("event_id").over(w).alias("first"))


_SER = f"(SELECT {NUMBER_SQL} AS cluster_id, CAST(floor((minute - {START}) / 60) AS BIGINT) AS t, count(*) AS n FROM {LOG} q GROUP BY 1, 2)"


@query(f"SELECT cluster_id, t, round(avg(n) OVER (PARTITION BY cluster_id ORDER BY t ROWS BETWEEN 5 PRECEDING AND CURRENT ROW), 6) AS mean6 FROM {_SER} s")
def op_moving_avg(spark, d):
    w = Window.partitionBy("cluster_id").orderBy("t").rowsBetween(-5, 0)
    return func_series(spark, d).where("n > 0").select("cluster_id", "t", F.round(F.avg("n").over(w), 6).alias("mean6"))


@query(f"SELECT cluster_id, t, CAST(sum(n) OVER (PARTITION BY cluster_id ORDER BY t RANGE BETWEEN 24 PRECEDING AND CURRENT ROW) AS BIGINT) AS day_sum FROM {_SER} s")
def op_range_frame(spark, d):
    w = Window.partitionBy("cluster_id").orderBy("t").rangeBetween(-24, 0)
    return func_series(spark, d).where("n > 0").select("cluster_id", "t", F.sum("n").over(w).alias("day_sum"))


@query("SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 10")
def op_topk(spark, d):
    return read(spark, d, "orders").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(10).select("o_orderkey", "o_totalprice")


@query("SELECT o_orderpriority, o_orderkey FROM (SELECT *, row_number() OVER (PARTITION BY o_orderpriority ORDER BY o_totalprice DESC, o_orderkey) AS r FROM orders) x WHERE r <= 3")
def op_topk_group(spark, d):
    w = Window.partitionBy("o_orderpriority").orderBy(F.desc("o_totalprice"), "o_orderkey")
    return read(spark, d, "orders").withColumn("r", F.row_number().over(w)).where("r <= 3").select("o_orderpriority", "o_orderkey")


_DAY = lambda i: f"SELECT DISTINCT func, shape FROM {LOG} q WHERE floor((minute - {START}) / 1440) = {i}"


def _day(spark, d, i):
    return log(spark, d).where(F.floor((F.col("minute") - START) / 1440) == i).select("func", "shape").distinct()


@query(f"SELECT * FROM ({_DAY(5)}) a UNION ALL SELECT * FROM ({_DAY(6)}) b")
def op_union(spark, d):
    return _day(spark, d, 5).unionByName(_day(spark, d, 6))


@query(f"SELECT * FROM ({_DAY(4)}) a INTERSECT SELECT * FROM ({_DAY(5)}) b")
def op_intersect(spark, d):
    return _day(spark, d, 4).intersect(_day(spark, d, 5))


@query(f"SELECT * FROM ({_DAY(4)}) a EXCEPT SELECT * FROM ({_DAY(5)}) b")
def op_except(spark, d):
    return _day(spark, d, 4).subtract(_day(spark, d, 5))


@query("SELECT p_partkey, upper(p_brand) AS u, length(p_name) AS n, substr(p_name, 1, 3) AS head, md5(p_name) AS h, replace(p_type, ' ', '_') AS r FROM part")
def fn_string(spark, d):
    return read(spark, d, "part").select("p_partkey", F.upper("p_brand").alias("u"), F.length("p_name").alias("n"), F.substring("p_name", 1, 3).alias("head"), F.md5("p_name").alias("h"), F.replace(F.col("p_type"), F.lit(" "), F.lit("_")).alias("r"))


@query("SELECT event_id, hour(ts) AS h, month(ts) AS m, isodow(ts) - 1 AS w, date_diff('minute', TIMESTAMP '2024-01-01', date_trunc('hour', ts)) AS trunc FROM events")
def fn_date(spark, d):
    return read(spark, d, "events").select("event_id", F.hour("ts").alias("h"), F.month("ts").alias("m"), F.weekday("ts").cast("long").alias("w"), F.expr("timestampdiff(MINUTE, TIMESTAMP_NTZ '2024-01-01 00:00:00', CAST(date_trunc('HOUR', ts) AS TIMESTAMP_NTZ))").alias("trunc"))


@query("SELECT event_id, round(ln(1 + value), 6) AS l, round(sqrt(abs(value)), 6) AS s, floor(value)::BIGINT AS f, round(greatest(value, 50.0), 6) AS g FROM events")
def fn_math(spark, d):
    return read(spark, d, "events").select("event_id", F.round(F.log1p("value"), 6).alias("l"), F.round(F.sqrt(F.abs("value")), 6).alias("s"), F.floor("value").cast("long").alias("f"), F.round(F.greatest("value", F.lit(50.0)), 6).alias("g"))


@query("SELECT vec_id, len(embedding) AS n, round(CAST(list_sum(list_transform(embedding, lambda x: CAST(x AS DOUBLE) * x)) AS DOUBLE), 5) AS norm, len(list_filter(embedding, lambda x: x > 0)) AS positive FROM embeddings")
def fn_array(spark, d):
    return read(spark, d, "embeddings").select("vec_id", F.size("embedding").cast("long").alias("n"), F.round(F.aggregate("embedding", F.lit(0.0), lambda s, x: s + x.cast("double") * x), 5).alias("norm"), F.size(F.filter("embedding", lambda x: x > 0)).cast("long").alias("positive"))


@query("SELECT event_type, CAST(json_extract_string(props, '$.k') AS INTEGER) AS k, count(*) AS n FROM events GROUP BY 1, 2")
def fn_json(spark, d):
    return read(spark, d, "events").groupBy("event_type", F.get_json_object("props", "$.k").cast("int").alias("k")).agg(F.count(F.lit(1)).alias("n"))


@query("SELECT event_type, count(*) AS n FROM events GROUP BY 1")
def fn_map(spark, d):
    counts = read(spark, d, "events").groupBy("event_type").agg(F.count(F.lit(1)).alias("n"))
    as_map = counts.agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m"))  # one entry for each of a few types
    return as_map.select(F.explode("m").alias("event_type", "n"))


@query(f"SELECT stmt, count(*) AS n FROM (SELECT {T.statement_type_sql('sql_text')} AS stmt FROM {LOG} q) x GROUP BY 1")
def sql_views(spark, d):
    """Plain SQL over a registered view of the log."""
    log(spark, d).createOrReplaceTempView("query_log")
    return spark.sql(r"SELECT regexp_extract(upper(sql_text), '^\\s*([A-Z]+)', 1) AS stmt, count(*) AS n FROM query_log GROUP BY 1")


@query(f"SELECT template, count(*) AS n FROM {templates_of()} x GROUP BY 1")
def udf_template(spark, d):
    register(spark)
    return log(spark, d).groupBy(template_exact("sql_text").alias("template")).agg(F.count(F.lit(1)).alias("n"))


@query(f"SELECT cluster_id, round(ln(greatest(avg((n - 10.0) ** 2), 1e-12)), 6) AS log_mse FROM {_SER} s GROUP BY 1")
def udaf_log_mse(spark, d):
    rows = func_series(spark, d).where("n > 0").select("cluster_id", F.col("n").cast("double").alias("n"), F.lit(10.0).alias("p"))
    return rows.groupBy("cluster_id").agg(F.round(log_mse_udaf("n", "p"), 6).alias("log_mse"))


@query()
def udtf_tokens(spark, d):
    from pyspark.sql.functions import col

    texts = log(spark, d).where("shape = 0").select("sql_text").distinct()
    return texts.lateralJoin(Tokens(col("sql_text").outer())).groupBy("token").agg(F.count(F.lit(1)).alias("n"))


# --- streams: each against the batch statement of the same ---------------------------------------


def stream(spark, d, files: int = 4):
    """The cyclic log as files, read as a stream in one step, as their order in time is not known."""
    path = scratch(spark, "stream")
    log(spark, d).repartitionByRange(files, "minute").sortWithinPartitions("minute").write.parquet(path)
    return ingest.log_stream(spark, path, per_trigger=1000)


_T = "CAST(floor(minute / {0}) * {0} AS BIGINT)"


def _minute():
    return ((F.unix_timestamp("start") - 631152000) / 60).cast("long")


def _final(delay_minutes: int, end: str) -> str:
    """Windows that a watermark behind the newest row has passed."""
    return f"{end} <= (SELECT max(minute) FROM {LOG} z) - {delay_minutes}"


@query(f"SELECT template_id, bucket, n FROM (SELECT md5(template) AS template_id, {_T.format(60)} AS bucket, count(*) AS n FROM {templates_of()} x GROUP BY 1, 2) y WHERE {_final(60, 'bucket + 60')}")
def st_tumbling(spark, d):
    return ingest.drained(ingest.tumbling(stream(spark, d), 60)).select("template_id", _minute().alias("bucket"), "n")


@query(f"SELECT func, bucket, count(*) AS n FROM (SELECT func, {_T.format(10)} - 10 * k AS bucket FROM {LOG} q, (SELECT unnest(range(6)) AS k) g) x WHERE {_final(60, 'bucket + 60')} GROUP BY 1, 2")
def st_sliding(spark, d):
    return ingest.drained(ingest.sliding(stream(spark, d))).select("func", _minute().alias("bucket"), "n")


@query(f"SELECT func, CAST(min(minute) AS BIGINT) AS bucket, count(*) AS n FROM (SELECT *, sum(fresh) OVER (PARTITION BY func ORDER BY minute, query_id) AS s FROM (SELECT *, CASE WHEN minute - lag(minute) OVER (PARTITION BY func ORDER BY minute, query_id) <= 30 THEN 0 ELSE 1 END AS fresh FROM {LOG} q) x) y GROUP BY func, s HAVING {_final(60, 'max(minute) + 30')}")
def st_session(spark, d):
    return ingest.drained(ingest.session(stream(spark, d))).select("func", _minute().alias("bucket"), "n")


@query(f"SELECT func, count(*) AS n FROM {LOG} q GROUP BY 1")
def st_dedup(spark, d):
    """Each row twice in the files; duplicates go."""
    path = scratch(spark, "stream")
    rows = log(spark, d)
    rows.unionByName(rows).repartitionByRange(3, "minute", "query_id").sortWithinPartitions("minute").write.parquet(path)
    return ingest.drained(ingest.deduplicated(ingest.log_stream(spark, path, per_trigger=1000))).groupBy("func").agg(F.count(F.lit(1)).alias("n"))


@query(f"SELECT {NUMBER_SQL} AS cluster_id, count(*) AS n FROM {LOG} q WHERE {NUMBER_SQL} < 3 GROUP BY 1")
def st_static_join(spark, d):
    """A stream joined with a table of classes."""
    classes = spark.createDataFrame([(f, i) for i, f in enumerate(("view", "click", "purchase"))], "func string, cluster_id long")
    joined = stream(spark, d).join(F.broadcast(classes), "func").select("cluster_id", "query_id")
    return ingest.drained(joined).groupBy("cluster_id").agg(F.count(F.lit(1)).alias("n"))


