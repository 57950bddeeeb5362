"""Feature vectors of templates or classes: arrival rates at sampled points, and logical counts."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .history import calendar


def sample_points(spark, start: int, now: int, minutes: int = 60, k: int = 10_000, seed: int = 42) -> DataFrame:
    """(pos, bucket): at most k interval starts of [start, now), the same for all templates, in time order."""
    return drawn_points(calendar(spark, start, now, minutes), k, seed)


def drawn_points(buckets: DataFrame, k: int = 10_000, seed: int = 42) -> DataFrame:
    """(pos, bucket): at most k of the distinct ``buckets``, in time order."""
    drawn = buckets.orderBy(F.md5(F.concat_ws(":", F.lit(str(seed)), F.col("bucket").cast("string")))).limit(k)
    return drawn.select((F.row_number().over(Window.orderBy("bucket")) - 1).alias("pos"), "bucket")


def arrival(history: DataFrame, points: DataFrame, key: str = "template_id") -> DataFrame:
    """(key, vec, first): rates at the points; ``first`` is the first point at or after the first arrival."""
    sampled = history.join(F.broadcast(points), "bucket").groupBy(key).agg(F.map_from_entries(F.collect_list(F.struct("pos", "n"))).alias("m"))
    born = history.groupBy(key).agg(F.min("bucket").alias("born"))
    spans = points.agg(F.count(F.lit(1)).alias("size"), F.collect_list("bucket").alias("at"))
    rows = born.join(sampled, key, "left").crossJoin(F.broadcast(spans))
    vec = F.transform(F.sequence(F.lit(0), F.col("size") - 1), lambda p: F.coalesce(F.try_element_at(F.coalesce("m", F.map_from_arrays(F.array().cast("array<int>"), F.array().cast("array<bigint>"))), p.cast("int")), F.lit(0)).cast("double"))
    return rows.select(key, vec.alias("vec"), F.size(F.filter("at", lambda b: b < F.col("born"))).alias("first"))


def logical(facts: DataFrame) -> DataFrame:
    """(template_id, vec): type, tables and column words one-hot, clause and aggregate counts."""
    words = F.array_union(F.array(F.concat(F.lit("type:"), "stmt_type")), F.transform("tables", lambda t: F.concat(F.lit("table:"), t)))
    words = F.array_union(words, F.transform(F.array_distinct(F.regexp_extract_all("template", F.lit(r"\b[a-z]_[a-z]+\b"), F.lit(0))), lambda c: F.concat(F.lit("column:"), c)))
    tokens = facts.withColumn("words", words)
    vocabulary = tokens.select(F.explode("words").alias("w")).agg(F.sort_array(F.collect_set("w")).alias("vocabulary"))
    counts = [F.col(c).cast("double") for c in ("n_aggregates", "n_join", "n_where", "n_group", "n_order", "n_having", "n_limit")]
    return tokens.crossJoin(F.broadcast(vocabulary)).select("template_id", F.concat(F.transform("vocabulary", lambda w: F.array_contains("words", w).cast("double")), F.array(*counts)).alias("vec"))
