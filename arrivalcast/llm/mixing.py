"""Mixing sources to target weights along a time-varying curriculum.

Targets: a share of all words is dealt to the sources by weight; no source gives more
than ``cap`` times its size, and what it can't give goes to the others (water level).
Documents: a source's documents form a stream in the order of a hash; whole passes and
then a prefix of the stream are taken. Positions: each source's weight is a piecewise
linear schedule over training time; its integral says which fraction of the source is
demanded by then, and inverting that at a document's place in its stream gives the
document's training position. Rows are then range-sorted by position.

Running sums over a source use hash buckets: sums by bucket, a running sum over the
buckets, and a running sum inside each bucket, so a source with a third of all rows
is spread over thousands of groups. Rows that are the same throughout are counted
before that and numbered after it, so they are one row in a bucket however many they are.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .shared import saved, unfolded

WEIGHTS = (3.0, 1.0, 2.0)
#: (time, relative weight) knots for each weight in turn: rising, falling, steady.
SCHEDULES = (((0.0, 0.5), (1.0, 1.5)), ((0.0, 1.5), (0.5, 0.5), (1.0, 0.5)), ((0.0, 1.0), (1.0, 1.0)))
SHARE, CAP, DIGITS = 1.5, 2.0, 3


def word_count(text: Column) -> Column:
    """Number of words, runs outside x20 and x09 to x0D; null has none."""
    bare = F.regexp_replace(text, r"^[ \t-\r]+|[ \t-\r]+$", "")
    return F.when(F.coalesce(F.length(bare), F.lit(0)) == 0, F.lit(0)).otherwise(F.size(F.split(bare, r"[ \t-\r]+"))).cast("long")


def invert(schedule, u: Column) -> Column:
    """Time at which the schedule's integral, as a fraction of the whole, reaches ``u``."""
    parts, done = [], 0.0
    for (t0, w0), (t1, w1) in zip(schedule, schedule[1:]):
        if t1 <= t0 or min(w0, w1) < 0:
            raise ValueError("knots must go forward in time with weights of at least 0")
        area = (t1 - t0) * (w0 + w1) / 2
        parts.append((done, done + area, t0, t1, w0, w1))
        done += area
    if not done:
        raise ValueError("a schedule needs some weight")
    out = F.lit(float(schedule[-1][0]))
    for a, b, t0, t1, w0, w1 in reversed(parts):
        need = u * F.lit(done) - F.lit(a)
        slope = (w1 - w0) / (t1 - t0)
        # need = w0 x + slope x^2 / 2, in the form without cancellation
        x = F.lit(2.0) * need / (F.lit(w0) + F.sqrt(F.greatest(F.lit(0.0), F.lit(w0 * w0) + F.lit(2.0 * slope) * need)))
        inside = F.when(need <= 0, F.lit(t0)).otherwise(F.least(F.lit(t1), F.lit(t0) + x))
        out = F.when(u * F.lit(done) <= F.lit(b), inside).otherwise(out)
    return out


def targets(sizes: DataFrame, weights=WEIGHTS, share: float = SHARE, cap: float = CAP) -> DataFrame:
    """(source, source_size) -> rank, weight_no, source, source_size, target; one row for each source."""
    rank = F.row_number().over(Window.orderBy(F.col("source").asc_nulls_last()))
    ranked = sizes.withColumn("rank", rank).withColumn("weight_no", F.pmod(F.col("rank") - 1, F.lit(len(weights))).cast("int"))
    ranked = ranked.withColumn("weight", F.element_at(F.array(*map(F.lit, weights)), F.col("weight_no") + 1)).withColumn("most", F.col("source_size") * F.lit(float(cap)))
    whole, before = Window.partitionBy(), Window.orderBy("ratio", "rank").rowsBetween(Window.unboundedPreceding, -1)
    levels = (
        ranked.withColumn("ratio", F.col("most") / F.col("weight"))
        .withColumn("left", F.sum("source_size").over(whole) * F.lit(float(share)) - F.coalesce(F.sum("most").over(before), F.lit(0.0)))
        .withColumn("level", F.col("left") / (F.sum("weight").over(whole) - F.coalesce(F.sum("weight").over(before), F.lit(0.0))))
    )
    first = F.first(F.when(F.col("ratio") >= F.col("level"), F.col("level")), ignorenulls=True).over(Window.orderBy("ratio", "rank").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing))
    return levels.withColumn("water", first).select("rank", "weight_no", "source", "source_size", F.least("most", F.col("weight") * F.coalesce("water", F.col("ratio"))).alias("target"))


def _marked(docs: DataFrame) -> DataFrame:
    """``docs`` with ``__id`` and ``__mark``, a hash of all columns."""
    plain = [F.sort_array(F.map_entries(f.name)) if f.dataType.typeName() == "map" else F.col(f.name) for f in docs.schema]
    return docs.withColumn("__id", F.col("doc_id").cast("long")).withColumn("__mark", F.xxhash64(*plain))


def _counted(docs: DataFrame, seed: int) -> tuple[DataFrame, int]:
    """One row for all rows that are the same: doc_id, mark, source, size, key, bucket, alike (how many); and the most that are."""
    lone = F.when(F.col("__id").isNull(), F.md5(F.coalesce(F.col("text"), F.lit(""))))
    rows = _marked(docs).select(F.col("__id").alias("doc_id"), F.col("__mark").alias("mark"), F.col("source").cast("string").alias("source"), word_count(F.col("text")).alias("size"), lone.alias("lone"))
    rows = rows.groupBy("doc_id", "mark", "source", "size", "lone").agg(F.count(F.lit(1)).alias("alike"))
    key = F.md5(F.concat_ws(":", F.lit(str(seed)), F.coalesce(F.col("doc_id").cast("string"), F.concat(F.lit("-"), "lone"))))
    rows = saved(rows.withColumn("key", key).withColumn("bucket", F.substring("key", 1, DIGITS)).drop("lone"), "sizes")
    return rows, rows.agg(F.max("alike")).first()[0] or 0


def _placed(rows: DataFrame, largest: int, weights, schedules, share: float, cap: float) -> DataFrame:
    """``plan`` for counted rows, with mark and alike."""
    if len(weights) != len(schedules):
        raise ValueError("each weight needs a schedule")
    by_source = saved(targets(rows.groupBy("source").agg(F.sum(F.col("size") * F.col("alike")).alias("source_size")), weights, share, cap), "targets")
    dealt = rows.join(by_source.withColumnRenamed("source", "s"), F.col("source").eqNullSafe(F.col("s"))).drop("s").withColumn("words", F.col("size") * F.col("alike"))
    sums = dealt.groupBy("rank", "bucket").agg(F.sum("words").alias("n"))
    starts = saved(sums.withColumn("start", F.sum("n").over(Window.partitionBy("rank").orderBy("bucket")) - F.col("n")).select("rank", "bucket", "start"), "starts")
    inside = Window.partitionBy("rank", "bucket").orderBy("key", "doc_id", "size", "mark").rowsBetween(Window.unboundedPreceding, -1)
    placed = dealt.withColumn("within", F.coalesce(F.sum("words").over(inside), F.lit(0))).join(starts, ["rank", "bucket"])
    placed = unfolded(placed, "alike", largest).withColumn("at", F.col("start") + F.col("within") + F.col("i") * F.col("size") + F.col("size") / 2)
    passes = F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size"))).otherwise(0)
    placed = placed.withColumn("passes", passes).withColumn("copies", (F.col("passes") + F.when(F.col("at") <= F.col("target") - F.col("passes") * F.col("source_size"), 1).otherwise(0)).cast("int"))
    placed = placed.withColumn("copies", F.when(F.col("source_size") > 0, F.col("copies")).otherwise(0))
    u = lambda k: F.least(F.lit(1.0), (k * F.col("source_size") + F.col("at")) / F.col("target"))
    numbers = F.when(F.col("copies") > 0, F.sequence(F.lit(0), F.col("copies") - 1)).otherwise(F.array().cast("array<int>"))

    def position(k):
        out = F.lit(None).cast("double")
        for n, schedule in enumerate(schedules):
            out = F.when(F.col("weight_no") == n, invert(schedule, u(k))).otherwise(out)
        return out

    return placed.select("doc_id", "mark", "alike", "key", "size", "source", "source_size", "target", "copies", (F.col("size") * F.col("copies")).alias("taken"), F.transform(numbers, position).alias("positions"))


def plan(docs: DataFrame, weights=WEIGHTS, schedules=SCHEDULES, share: float = SHARE, cap: float = CAP, seed: int = 42) -> DataFrame:
    """One row for each row of ``docs`` (doc_id, text, source).

    Returns doc_id, mark (a hash of the whole row), alike (rows that are the same), key, size, source,
    source_size, target, copies, taken (copies x size) and positions, the training time of each copy.
    Copies are whole, so a source's taken words are within half its largest document of the target.
    Null and empty texts have size 0, very long ones are counted whole; a null source is a source of its
    own and sorts last; rows that repeat a doc_id share a place in the order and are then told
    apart by size and content, those without one are placed by their text. A source without words has
    target 0 and gives its rows no copies. An empty table gives no rows. Further columns only tell rows
    apart.
    """
    return _placed(*_counted(docs, seed), weights, schedules, share, cap)


def mix(docs: DataFrame, weights=WEIGHTS, schedules=SCHEDULES, share: float = SHARE, cap: float = CAP, seed: int = 42) -> DataFrame:
    """The rows of ``docs`` as training takes them: each as often as ``plan`` says, sorted by position.

    The columns are those of ``docs``. Rows that are the same throughout are one row here that is taken
    for all of them; no group of rows is numbered. Nulls, empty and long texts, ties and empty tables as in ``plan``.
    """
    rows, largest = _counted(docs, seed)
    places = _placed(rows, largest, weights, schedules, share, cap).where("copies > 0").select("doc_id", "mark", "alike", F.explode("positions").alias("__position"))
    marked = _marked(docs)
    if largest > 1:
        places = saved(places, "places")
    single = places.where("alike = 1").drop("alike").withColumnRenamed("doc_id", "__own")
    both = marked.join(single, (marked["__mark"] == single["mark"]) & marked["__id"].eqNullSafe(single["__own"])).select(*[marked[c] for c in docs.columns], marked["__id"], "__position")
    if largest > 1:
        several = places.where("alike > 1").select(F.col("doc_id").alias("__own"), "mark", "__position")
        keys = saved(rows.where("alike > 1").select(F.col("doc_id").alias("__own"), "mark"), "repeated")
        found = marked.join(keys, (marked["__mark"] == keys["mark"]) & marked["__id"].eqNullSafe(keys["__own"]), "left_semi")
        once = found.groupBy("__id", "__mark").agg(F.first(F.struct(*[F.col(f"`{c}`") for c in docs.columns])).alias("__row"))
        taken = once.join(several, (once["__mark"] == several["mark"]) & once["__id"].eqNullSafe(several["__own"]))
        both = both.unionByName(taken.select(*[F.col("__row")[c].alias(c) for c in docs.columns], "__id", "__position"))
    return both.orderBy("__position", "__id").select(*[F.col(f"`{c}`") for c in docs.columns])


def shares(docs: DataFrame) -> DataFrame:
    """``plan`` as the query returns it, by first position, documents not taken last."""
    return plan(docs).select("doc_id", "size", "source_size", "target", "taken", "copies", F.try_element_at("positions", F.lit(1)).alias("position")).orderBy(F.col("position").asc_nulls_last(), "doc_id")


SQL = """
WITH rows AS (
  SELECT doc_id, source, md5('42:' || coalesce(CAST(doc_id AS VARCHAR), '-' || md5(coalesce(text, '')))) AS key,
         CAST(CASE WHEN coalesce(trim(regexp_replace(text, '[\\x20\\x09-\\x0D]+', ' ', 'g'), ' '), '') = '' THEN 0
              ELSE len(string_split(trim(regexp_replace(text, '[\\x20\\x09-\\x0D]+', ' ', 'g'), ' '), ' ')) END AS BIGINT) AS size
  FROM documents),
src AS (
  SELECT *, 2.0 * source_size AS most, 2.0 * source_size / weight AS ratio FROM (
    SELECT source, source_size, rn, CASE (rn - 1) % 3 WHEN 0 THEN 3.0 WHEN 1 THEN 1.0 ELSE 2.0 END AS weight FROM (
      SELECT source, CAST(sum(size) AS DOUBLE) AS source_size, row_number() OVER (ORDER BY source NULLS LAST) AS rn FROM rows GROUP BY source))),
lev AS (
  SELECT *, (1.5 * sum(source_size) OVER () - coalesce(sum(most) OVER w, 0.0)) / (sum(weight) OVER () - coalesce(sum(weight) OVER w, 0.0)) AS level
  FROM src WINDOW w AS (ORDER BY ratio, rn ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
water AS (SELECT min_by(level, (ratio, rn)) AS water FROM lev WHERE ratio >= level),
tgt AS (SELECT source, rn, source_size, least(most, weight * coalesce(water, ratio)) AS target FROM lev, water),
run AS (
  SELECT doc_id, size, rn, source_size, target,
         coalesce(sum(size) OVER (PARTITION BY rn ORDER BY key, doc_id, size ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) + size / 2 AS mid
  FROM rows JOIN tgt ON rows.source IS NOT DISTINCT FROM tgt.source),
cnt AS (
  SELECT *, CASE WHEN source_size > 0 THEN CAST(floor(target / source_size) AS BIGINT) + CASE WHEN mid <= target - floor(target / source_size) * source_size THEN 1 ELSE 0 END ELSE 0 END AS copies FROM run),
pos AS (SELECT *, least(1.0, mid / target) AS u FROM cnt)
SELECT doc_id, size, CAST(source_size AS BIGINT) AS source_size, target, CAST(size * copies AS BIGINT) AS taken, CAST(copies AS INTEGER) AS copies,
  CASE WHEN copies = 0 THEN NULL
    WHEN (rn - 1) % 3 = 0 THEN CASE WHEN u <= 0 THEN 0.0 ELSE least(1.0, 2.0 * u / (0.5 + sqrt(0.25 + 2.0 * u))) END
    WHEN (rn - 1) % 3 = 1 THEN CASE WHEN u * 0.75 <= 0 THEN 0.0 WHEN u * 0.75 <= 0.5 THEN least(0.5, 2.0 * (u * 0.75) / (1.5 + sqrt(greatest(0.0, 2.25 - 4.0 * (u * 0.75)))))
      ELSE least(1.0, 0.5 + 2.0 * (u * 0.75 - 0.5) / (0.5 + sqrt(0.25))) END
    ELSE CASE WHEN u <= 0 THEN 0.0 ELSE least(1.0, 2.0 * u / (1.0 + sqrt(1.0))) END END AS position
FROM pos
"""
