"""Templates, arrival history and parameter samples of a log (query_id, minute, sql_text).

All first passes are map-side: bare text and minute are columns of the scan, and partial
aggregation leaves a few rows for each template and interval for the shuffle. A log whose
rows stand for several equal statements says how many in ``copies``.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import templating as T


def with_template(log: DataFrame) -> DataFrame:
    """The log with ``template`` and ``template_id``; rows without a statement go."""
    rows = log.where("sql_text is not null").withColumn("template", T.template(F.col("sql_text")))
    return rows.withColumn("template_id", F.md5("template"))


def by_template(log: DataFrame, keys: list, aggregates: dict, part=None, named: bool = False) -> DataFrame:
    """``aggregates`` (name -> (first pass over rows, second over its results)) by template and ``keys``.

    Rows are grouped by their bare texts first, a few for each template, so the chain of expressions runs once a group
    and not once a statement. ``part``: a column made of the keys; groups of a text with one value of it go through the
    chain together, so it should hold a bounded number of them. ``named`` keeps the template beside its key.
    """
    firsts = [first.alias(name) for name, (first, _) in aggregates.items() if first is not None]
    # nulls go by a count behind the grouping: a condition on the text would be pushed down and the text made twice
    rows = log.withColumn("bare", T.bare(F.col("sql_text"))).groupBy("bare", *keys).agg(F.count("bare").alias("filled"), *firsts).where("filled > 0")
    names = [c for c in rows.columns if c not in aggregates and c not in ("bare", "filled")]
    if part is not None:
        own = [c for c in rows.columns if c not in ("bare", "filled")]
        rows = rows.groupBy("bare", part.alias("part")).agg(F.collect_list(F.struct(*own)).alias("cells"))
        rows = rows.select(T.template(F.col("bare")).alias("template"), "cells")  # a step of its own, or it would run behind the explosion
        rows = rows.select("template", F.md5("template").alias("template_id"), "cells")
        rows = rows.select("template_id", "template", F.explode("cells").alias("cell")).select("template_id", "template", "cell.*")
    else:
        rows = rows.withColumn("template", T.template(F.col("bare"))).withColumn("template_id", F.md5("template"))
    return rows.groupBy("template_id", *(["template"] if named else []), *names).agg(*[second.alias(name) for name, (_, second) in aggregates.items()])


def number(log: DataFrame):
    """Statements of a group: rows, or their ``copies`` where a row stands for several."""
    return F.sum(F.col("copies").cast("long")) if "copies" in log.columns else F.count(F.lit(1))


def dictionary(log: DataFrame) -> DataFrame:
    """template_id, template, stmt_type, first_seen, last_seen, total."""
    aggregates = {"first_seen": (F.min("minute"), F.min("first_seen")), "last_seen": (F.max("minute"), F.max("last_seen")), "total": (number(log), F.sum("total"))}
    rows = by_template(log, [], aggregates | {"template": (None, F.min("template"))})
    return rows.select("template_id", "template", "first_seen", "last_seen", "total").withColumn("stmt_type", T.statement_type(F.col("template")))


def count(log: DataFrame, minutes: int = 1, key: str = "template_id") -> DataFrame:
    """(key, bucket, n): arrivals for each interval of so many minutes, bucket = its first minute."""
    bucket = (F.floor(F.col("minute") / minutes) * minutes).cast("long").alias("bucket")
    if key == "template_id":
        return by_template(log, [bucket], {"n": (number(log), F.sum("n"))}, F.floor(F.col("bucket") / (minutes * 1024)))
    return log.groupBy(key, bucket).agg(number(log).alias("n"))


def profile(log: DataFrame, minutes: int) -> DataFrame:
    """(template_id, template, bucket, n, first_seen, last_seen): ``count`` and what ``dictionary`` needs, in one pass over the log."""
    bucket = (F.floor(F.col("minute") / minutes) * minutes).cast("long").alias("bucket")
    aggregates = {"n": (number(log), F.sum("n")), "first_seen": (F.min("minute"), F.min("first_seen")), "last_seen": (F.max("minute"), F.max("last_seen"))}
    return by_template(log, [bucket], aggregates, F.floor(F.col("bucket") / (minutes * 1024)), named=True)


def listed(profiled: DataFrame) -> DataFrame:
    """``dictionary`` of what ``profile`` has counted."""
    rows = profiled.groupBy("template_id", "template").agg(F.min("first_seen").alias("first_seen"), F.max("last_seen").alias("last_seen"), F.sum("n").alias("total"))
    return rows.withColumn("stmt_type", T.statement_type(F.col("template")))


def compact(history: DataFrame, now: int, tiers=((7 * 1440, 60), (30 * 1440, 1440))) -> DataFrame:
    """Ages history: rows older than a tier's age (minutes) move to its coarser interval; totals stay."""
    size = F.lit(1)
    for age, minutes in sorted(tiers):
        size = F.when(F.lit(now) - F.col("bucket") > age, minutes).otherwise(size)
    sized = history.withColumn("res_minutes", size)
    return sized.groupBy("template_id", "res_minutes", (F.floor(F.col("bucket") / F.col("res_minutes")) * F.col("res_minutes")).cast("long").alias("bucket")).agg(F.sum("n").alias("n"))


def calendar(spark, start: int, end: int, minutes: int) -> DataFrame:
    """(bucket) of each interval from ``start`` up to but without ``end``."""
    return spark.range(start // minutes, -(-end // minutes)).select((F.col("id") * minutes).alias("bucket"))


def densify(history: DataFrame, start: int, end: int, minutes: int, key: str = "template_id") -> DataFrame:
    """(key, bucket, n) with zeros; for the few series that are modelled, never for a whole history."""
    grid = history.select(key).distinct().crossJoin(F.broadcast(calendar(history.sparkSession, start, end, minutes)))
    return grid.join(history.where(F.col("bucket").between(start, end - 1)), [key, "bucket"], "left").select(key, "bucket", F.coalesce("n", F.lit(0)).alias("n"))


def rebin(series: DataFrame, minutes: int, key: str = "cluster_id") -> DataFrame:
    return series.groupBy(key, (F.floor(F.col("bucket") / minutes) * minutes).cast("long").alias("bucket")).agg(F.sum("n").alias("n"))


def reservoir(log: DataFrame, k: int = 20, seed: int = 42) -> DataFrame:
    """k statements' constants for each template, uniform without replacement.

    The k smallest hashes of (seed, query_id). Statements are counted by bare text and first byte of the hash; only those
    up to the byte in which a text's k-th lies are sorted, so neither the log is sorted nor a frequent template a hot key.
    """
    prio = F.md5(F.concat_ws(":", F.lit(str(seed)), F.col("query_id").cast("string")))
    rows = log.select("query_id", "sql_text", prio.alias("prio"), T.bare(F.col("sql_text")).alias("bare")).withColumn("byte", F.substring("prio", 1, 2))
    cells = rows.groupBy("bare", "byte").agg(F.count("bare").alias("c")).where("c > 0")
    before = F.sum("c").over(Window.partitionBy("bare").orderBy("byte")) - F.col("c")
    last = cells.withColumn("before", before).where(F.col("before") < k).groupBy(F.col("bare").alias("text")).agg(F.max("byte").alias("last"))
    # null-safe, as a condition on the text would be pushed down and the text made twice
    few = rows.join(F.broadcast(last), F.col("bare").eqNullSafe(F.col("text"))).where(F.col("byte") <= F.col("last")).withColumn("template_id", T.template_id(F.col("bare")))
    merged = Window.partitionBy("template_id").orderBy("prio", "query_id")
    return few.withColumn("slot", F.row_number().over(merged)).where(F.col("slot") <= k).select("template_id", "slot", "query_id", "prio", T.literals(F.col("sql_text")).alias("params"))


def moments(log: DataFrame, value) -> DataFrame:
    """(template_id, n, mean, spread) of a value of each statement: sums of squares by bare text, then merged around the template's mean."""
    rows = log.select(T.bare(F.col("sql_text")).alias("bare"), value.alias("v")).groupBy("bare").agg(F.count("bare").alias("filled"), F.count("v").alias("n"), F.avg("v").alias("m"), F.var_samp("v").alias("s")).where("filled > 0")
    whole = Window.partitionBy("template_id")
    rows = rows.withColumn("template_id", T.template_id(F.col("bare"))).withColumn("mean", F.try_divide(F.sum(F.col("n") * F.col("m")).over(whole), F.sum("n").over(whole)))
    squares = F.coalesce((F.col("n") - 1) * F.col("s"), F.lit(0.0)) + F.col("n") * F.pow(F.col("m") - F.col("mean"), F.lit(2.0))
    both = rows.groupBy("template_id").agg(F.sum("n").alias("n"), F.max("mean").alias("mean"), F.sum(squares).alias("q"))
    return both.select("template_id", "n", "mean", F.when(F.col("n") > 1, F.sqrt(F.col("q") / (F.col("n") - 1))).alias("spread"))


def semantic_classes(facts: DataFrame) -> DataFrame:
    """(template_id, class_id): templates of one type, same tables, predicates and projections."""
    key = F.md5(F.concat_ws("|", "stmt_type", F.concat_ws(",", F.sort_array("tables")), F.concat_ws(",", F.sort_array("predicates")), F.concat_ws(",", F.sort_array("projections"))))
    keyed = facts.withColumn("key", key)
    return keyed.join(keyed.groupBy("key").agg(F.min("template_id").alias("class_id")), "key").select("template_id", "class_id")


def facts(templates: DataFrame) -> DataFrame:
    """Tables, predicates, projections and clause counts of distinct templates (template_id, template)."""
    t = F.col("template")
    grab = lambda p, g=1: F.regexp_extract_all(t, F.lit(p), F.lit(g))
    tables = F.array_distinct(grab(r"\b(?:from|join|update|into) ([a-z_]+)"))
    where = F.regexp_extract(t, r"\bwhere (.*?)( group by| order by| limit|$)", 1)
    whole = F.regexp_replace(where, r"between \? and \?", "between ?")
    predicates = F.when(where == "", F.array().cast("array<string>")).otherwise(F.split(whole, " and "))
    projections = F.split(F.regexp_extract(t, r"^select (.*?) ?\bfrom ", 1), ",")
    clauses = [F.size(grab(rf"\b{c}\b", 0)).alias(f"n_{c.split(' ')[0]}") for c in ("join", "where", "group by", "order by", "having", "limit")]
    return templates.select("template_id", "template", T.statement_type(t).alias("stmt_type"), tables.alias("tables"), predicates.alias("predicates"), projections.alias("projections"), F.size(grab(r"\b(sum|avg|count|min|max)\(", 0)).alias("n_aggregates"), *clauses)


def parsed_kind(spark, templates: DataFrame) -> DataFrame:
    """(template_id, root, nodes, tables): the tree that Spark's own parser makes of each distinct template.

    ``nodes``: names of its operators from the root down, ``tables``: what it reads or writes. Null where the
    statement is of another dialect. Only distinct templates, hundreds to thousands of rows, pass through the
    driver.
    """
    parser = spark._jsparkSession.sessionState().sqlParser()

    def walk(node, names, tables):
        names.append(node.nodeName())
        if names[-1] == "UnresolvedRelation":
            tables.append(node.tableName())
        below = node.children()
        for k in range(below.size()):
            walk(below.apply(k), names, tables)

    rows = []
    for r in templates.select("template_id", "template").collect():
        text = r.template.replace("values(?", "values (?").replace(")from", ") from").replace(")values", ") values")
        names: list[str] = []
        tables: list[str] = []
        try:
            walk(parser.parsePlan(text), names, tables)
            rows.append((r.template_id, names[0], names, sorted(set(tables))))
        except Exception:  # noqa: BLE001  a statement of another dialect
            rows.append((r.template_id, None, None, None))
    return spark.createDataFrame(rows, "template_id string, root string, nodes array<string>, tables array<string>")
