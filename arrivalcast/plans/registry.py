"""Registry of queries and the inputs that several of them share."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import templating as T
from ..operators import history
from ..sources import traces

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}
#: First minute and hours of the cyclic trace.
START, HOURS = traces.minute_of("2024-01-01"), 720


def query(sql: str | None = None, name: str | None = None):
    """Registers a query under its function's name, with its DuckDB twin if it has one."""

    def add(f):
        QUERIES[name or f.__name__] = f
        if sql is not None:
            SQL[name or f.__name__] = sql
        return f

    return add


def log_of(trace: str = "cyclic") -> str:
    return f"({traces.log_sql(trace)})"


def templates_of(trace: str = "cyclic") -> str:
    return f"(SELECT *, {T.template_sql('sql_text')} AS template FROM {log_of(trace)} g)"


NUMBER_SQL = "CASE func " + " ".join(f"WHEN '{f}' THEN {i}" for i, f in enumerate(traces.FUNCS)) + " END"
#: cluster_id (number of the function), t (hour), n: dense.
SERIES_SQL = f"""(SELECT c.cluster_id, g.t, coalesce(h.n, 0) AS n
  FROM (SELECT unnest(range(5)) AS cluster_id) c CROSS JOIN (SELECT unnest(range({HOURS})) AS t) g
  LEFT JOIN (SELECT {NUMBER_SQL} AS cluster_id, CAST(floor((minute - {START}) / 60) AS BIGINT) AS t, count(*) AS n FROM {log_of()} q GROUP BY 1, 2) h ON h.cluster_id = c.cluster_id AND h.t = g.t)"""
#: class_id, cluster_id, t, n: dense over hours for each statement shape.
CLASSES_SQL = f"""(SELECT c.class_id, c.cluster_id, g.t, coalesce(h.n, 0) AS n
  FROM (SELECT a.f * 6 + b.s AS class_id, a.f AS cluster_id FROM (SELECT unnest(range(5)) AS f) a CROSS JOIN (SELECT unnest(range(6)) AS s) b) c CROSS JOIN (SELECT unnest(range({HOURS})) AS t) g
  LEFT JOIN (SELECT {NUMBER_SQL} * 6 + shape AS class_id, CAST(floor((minute - {START}) / 60) AS BIGINT) AS t, count(*) AS n FROM {log_of()} q GROUP BY 1, 2) h ON h.class_id = c.class_id AND h.t = g.t)"""


def number(col=None):
    col = F.col("func") if col is None else col
    out = F.lit(None).cast("long")
    for i, f in enumerate(traces.FUNCS):
        out = F.when(col == f, F.lit(i).cast("long")).otherwise(out)
    return out


def log(spark, d, trace="cyclic") -> DataFrame:
    return traces.query_log(spark, d, trace)


def folded(spark, d, trace="cyclic") -> DataFrame:
    """The log for what counts statements: equal ones of an invocation in one row, ``copies`` says how many."""
    return traces.folded_log(spark, d, trace)


def templated(spark, d, trace="cyclic") -> DataFrame:
    return history.with_template(log(spark, d, trace))


def hour(col="minute"):
    return F.floor((F.col(col) - START) / 60).cast("long")


def func_series(spark, d) -> DataFrame:
    """(cluster_id, t, n): hourly counts of each planted function of the cyclic trace, dense."""
    counts = log(spark, d).groupBy(number().alias("cluster_id"), hour().alias("t")).agg(F.count(F.lit(1)).alias("n"))
    grid = spark.range(5).select(F.col("id").alias("cluster_id")).crossJoin(spark.range(HOURS).select(F.col("id").alias("t")))
    return grid.join(counts, ["cluster_id", "t"], "left").select("cluster_id", "t", F.coalesce("n", F.lit(0)).alias("n"))


def class_counts(spark, d) -> DataFrame:
    """(class_id, cluster_id, t, n) of each statement shape, sparse; cluster_id is the planted function."""
    return log(spark, d).groupBy((number() * 6 + F.col("shape")).alias("class_id"), number().alias("cluster_id"), hour().alias("t")).agg(F.count(F.lit(1)).alias("n"))


def class_features(spark, d) -> DataFrame:
    """(class_id, cluster_id, vec, first, volume) over all hours."""
    m = class_counts(spark, d).groupBy("class_id", "cluster_id").agg(F.map_from_entries(F.collect_list(F.struct("t", "n"))).alias("m"), F.min("t").alias("first"), F.sum("n").alias("volume"))
    vec = F.transform(F.sequence(F.lit(0), F.lit(HOURS - 1)), lambda t: F.coalesce(F.try_element_at("m", t.cast("long")), F.lit(0)).cast("double"))
    return m.select("class_id", "cluster_id", vec.alias("vec"), F.lit(0).alias("first"), "volume")


