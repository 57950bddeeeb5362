"""Index advice as a consumer of forecasts, with a what-if cost model in place of a DBMS.

Workload rows: (query, tbl, col, op, weight), a row for each column that a template compares; stats:
(tbl, col, rows, ndv). A scan costs the rows of its table, an index on a column costs
log2(rows) + rows x selectivity. Only relative order is claimed.
"""

from __future__ import annotations

import re

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..sources.traces import SHAPES

OWNER = {"o_": "orders", "c_": "customer", "l_": "lineitem", "p_": "part", "s_": "supplier", "n_": "nation", "r_": "region"}
EVENTS = ("event_id", "user_id", "event_type", "ts", "value")
#: Key columns, whose indexes are there from the start.
KEYS = (("customer", "c_custkey"), ("events", "event_id"), ("nation", "n_nationkey"), ("orders", "o_orderkey"), ("part", "p_partkey"), ("region", "r_regionkey"), ("supplier", "s_suppkey"))
#: Patterns that Java and RE2 read alike: a template's condition, and the comparisons in it.
CONDITION = r" where (.*?)( group by| order by| limit|$)"
COMPARISON = r"([a-z_]+)(=|<|>| between | like | in\()"


def owner(col: Column) -> Column:
    """Table of a column, null for columns of no known table."""
    out = F.when(col.isin(*EVENTS), "events")
    for prefix, tbl in OWNER.items():
        out = out.when(col.startswith(prefix), tbl)
    return out


def asked(templates: DataFrame) -> DataFrame:
    """(query, tbl, col, op), a row for each column that a template (template_id, template) compares in its condition."""
    found = F.regexp_extract_all(F.regexp_extract("template", CONDITION, 1), F.lit(COMPARISON), F.lit(0))
    rows = templates.select(F.col("template_id").alias("query"), F.explode(found).alias("c")).withColumn("col", F.regexp_extract("c", "^([a-z_]+)", 1))
    op = F.when(F.col("c").endswith("="), "eq").when(F.col("c").endswith("in("), "in").when(F.col("c").endswith(" like "), "like").otherwise("range")
    return rows.select("query", owner(F.col("col")).alias("tbl"), "col", op.alias("op")).where("tbl is not null").distinct()


def asked_sql(templates: str) -> str:
    """DuckDB twin of ``asked`` over a relation (template_id, template)."""
    tables = " ".join(f"WHEN starts_with(col, '{p}') THEN '{t}'" for p, t in OWNER.items())
    events = ", ".join(f"'{c}'" for c in EVENTS)
    return f"""(SELECT DISTINCT * FROM (SELECT query, CASE WHEN col IN ({events}) THEN 'events' {tables} END AS tbl, col,
  CASE WHEN c LIKE '%=' THEN 'eq' WHEN c LIKE '%in(' THEN 'in' WHEN c LIKE '% like ' THEN 'like' ELSE 'range' END AS op
  FROM (SELECT template_id AS query, c, regexp_extract(c, '^([a-z_]+)', 1) AS col FROM (SELECT template_id, unnest(regexp_extract_all(regexp_extract(template, '{CONDITION}', 1), '{COMPARISON}')) AS c FROM {templates} t) u) v) w WHERE tbl IS NOT NULL)"""


def columns() -> list[tuple[str, str]]:
    """(tbl, col) that the statements of the logs compare."""
    found = set()
    for text in (s.lower() for shapes in SHAPES for s in shapes):
        where = re.search(r" where (.*?)( group by| order by| limit|$)", text)
        for col in re.findall(r"([a-z_]+) (?:=|<|>|between|like|in)", where[1] if where else ""):
            tbl = "events" if col in EVENTS else OWNER.get(col[:2])
            found |= {(tbl, col)} if tbl else set()
    return sorted(found)


def statistics(tables: dict[str, DataFrame]) -> DataFrame:
    """(tbl, col, rows, ndv): one aggregate for each table over the predicate columns only."""
    out = None
    for tbl in sorted({t for t, _ in columns()}):
        cols = [c for t, c in columns() if t == tbl]
        one = tables[tbl].agg(F.count(F.lit(1)).alias("rows"), *[F.count_distinct(c).alias(c) for c in cols])
        long = one.select(F.lit(tbl).alias("tbl"), "rows", F.explode(F.map_from_arrays(F.array(*[F.lit(c) for c in cols]), F.array(*cols))).alias("col", "ndv"))
        out = long if out is None else out.unionByName(long)
    return out.select("tbl", "col", "rows", "ndv")


def costs(workload: DataFrame, stats: DataFrame) -> DataFrame:
    """Workload rows with scan_cost, index_cost and benefit."""
    selectivity = F.when(F.col("op") == "eq", F.try_divide(F.lit(1.0), F.col("ndv"))).when(F.col("op") == "in", F.try_divide(F.lit(3.0), F.col("ndv"))).when(F.col("op") == "like", F.lit(0.1)).otherwise(F.lit(1 / 3))
    rows = workload.join(F.broadcast(stats), ["tbl", "col"])
    rows = rows.withColumn("scan_cost", F.col("rows").cast("double")).withColumn("index_cost", F.log2(F.col("rows").cast("double")) + F.col("rows") * F.least(F.lit(1.0), selectivity))
    return rows.withColumn("benefit", F.greatest(F.lit(0.0), F.col("scan_cost") - F.col("index_cost")))


def candidates(costed: DataFrame) -> DataFrame:
    """Best index of each query that helps it."""
    best = Window.partitionBy("query").orderBy("index_cost", "tbl", "col")
    return costed.where("benefit > 0").withColumn("r", F.row_number().over(best)).where("r = 1").drop("r")


def listed(costed: DataFrame) -> list[tuple]:
    """(query, tbl, col, scan_cost, index_cost, offered) for the driver: a row for each comparison of a distinct template, thousands at most."""
    best = candidates(costed).select("tbl", "col").distinct().withColumn("offered", F.lit(True))
    return [(r.query, r.tbl, r.col, r.scan_cost, r.index_cost, bool(r.offered)) for r in costed.join(F.broadcast(best), ["tbl", "col"], "left").select("query", "tbl", "col", "scan_cost", "index_cost", "offered").collect()]


def choose(rows: list[tuple], weight: dict, budget: int, have=(), writes: dict | None = None) -> list[tuple[str, str, float]]:
    """Up to ``budget`` indexes by largest weighted saving, given those at hand.

    ``rows`` as ``listed``; ``weight``: statements of each query; ``writes``: what it costs for the load to keep
    an index of each table up to date.
    """
    now: dict = {}
    for q, t, c, scan, cost, _ in rows:
        now[q] = min(now.get(q, scan), cost if (t, c) in have else scan)
    chosen: list[tuple[str, str, float]] = []
    taken = set(have)
    while len(chosen) < budget:
        gain: dict = {}
        for q, t, c, _, cost, offered in rows:
            if offered and (t, c) not in taken:
                gain[t, c] = gain.get((t, c), -(writes or {}).get(t, 0.0)) + weight.get(q, 0.0) * max(0.0, now[q] - cost)
        if not gain or max(gain.values()) <= 0:
            break
        best = min(gain, key=lambda k: (-gain[k], k))
        chosen.append((*best, gain[best]))
        taken.add(best)
        for q, t, c, _, cost, _ in rows:
            if (t, c) == best:
                now[q] = min(now[q], cost)
    return chosen


def greedy(costed: DataFrame, budget: int = 20, have=()) -> list[tuple[str, str, float]]:
    """``choose`` for the weights of ``costed``."""
    return choose(listed(costed), {r.query: float(r.weight) for r in costed.select("query", "weight").distinct().collect()}, budget, have)


def upkeep(load: dict, kinds: dict, sizes: dict) -> dict:
    """Cost of keeping one index of each table up to date under a load: log2(rows) for each statement that writes the table.

    ``kinds``: query -> table that it writes.
    """
    from math import log2

    out: dict = {}
    for q, n in load.items():
        if q in kinds:
            out[kinds[q]] = out.get(kinds[q], 0.0) + n * log2(max(2, sizes.get(kinds[q], 2)))
    return out


def auto(rows: list[tuple], loads: list[dict], budget: int = 20, have=(), kinds: dict | None = None, sizes: dict | None = None) -> list[tuple[int, str, str]]:
    """(step, tbl, col): one index a step, for the load that the step's forecast gives each query."""
    built, out = list(have), []
    for step, load in enumerate(loads):
        if len(out) >= budget:
            break
        found = choose(rows, load, 1, built, upkeep(load, kinds or {}, sizes or {}))
        if found:
            built.append(found[0][:2])
            out.append((step, *found[0][:2]))
    return out


def replay(loads: DataFrame, costed: DataFrame, built: DataFrame, start: int, steps: int, step_minutes: int = 60) -> DataFrame:
    """(step, n, latency, throughput): each statement costs the least of its indexes built by its step.

    ``loads``: (query, minute, n); ``built``: (step, tbl, col), a step below 0 for what is there from the start; an
    as-of condition on a broadcast configuration of at most some dozens of rows.
    """
    options = costed.join(F.broadcast(built.select(F.col("step").alias("since"), "tbl", "col")), ["tbl", "col"], "left")
    grid = options.select("query", "scan_cost", "index_cost", "since").crossJoin(loads.sparkSession.range(steps).select(F.col("id").cast("int").alias("step")))
    cost = grid.groupBy("query", "step").agg(F.min(F.when(F.col("since") <= F.col("step"), F.col("index_cost")).otherwise(F.col("scan_cost"))).alias("cost"))
    rows = loads.withColumn("step", F.floor((F.col("minute") - start) / step_minutes).cast("int")).where(F.col("step").between(0, steps - 1))
    done = rows.groupBy("step", "query").agg(F.sum("n").alias("n")).join(F.broadcast(cost), ["query", "step"])
    return done.groupBy("step").agg(F.sum("n").alias("n"), (F.sum(F.col("n") * F.col("cost")) / F.sum("n")).alias("latency")).withColumn("throughput", F.lit(1e6) / F.col("latency"))


def apply_layout(table: DataFrame, path: str, col: str) -> None:
    """The analogue of building an index: a copy clustered on a column, so that row groups are skipped."""
    table.repartitionByRange(col).sortWithinPartitions(col).write.mode("overwrite").option("parquet.bloom.filter.enabled#" + col, "true").parquet(path)
