"""The chain from a log to forecasts: each step works on what the one before found.

Statements become templates and counts, counts become features, features clusters; the
largest clusters' series are forecast. Planted truth of the logs is not read here.
The counts of a log are made once in a session and kept in the shared folder.
"""

from __future__ import annotations

from datetime import datetime

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import cluster, features, history
from ..sources import traces
from ..sources.catalog import keep, kept_only


def _days(a: str, b: str) -> int:
    return (datetime.fromisoformat(b) - datetime.fromisoformat(a)).days


#: First minute, minutes of a step and steps of each trace.
GRID = {
    "cyclic": (traces.minute_of("2024-01-01"), 60, 720),
    "spiky": (traces.minute_of("1995-01-01"), 1440, _days("1995-01-01", "2001-08-02")),
    "evolving": (traces.minute_of("1995-01-02"), 1440, _days("1995-01-02", "2001-11-05")),
}
#: Steps between epochs and steps of features: a day and a week, a quarter and a year.
EPOCHS = {"cyclic": (24, 168), "spiky": (90, 360), "evolving": (90, 360)}
#: First step to forecast, last one and clusters that are modelled.
TESTS = {
    "cyclic": (504, 720, 3),
    "spiky": (_days("1995-01-01", "2000-11-15"), _days("1995-01-01", "2001-01-01"), 3),
    "evolving": (_days("1995-01-02", "2001-08-01"), _days("1995-01-02", "2001-09-17"), 5),
}
_kept: dict[tuple, DataFrame] = {}


def once(spark: SparkSession, key: tuple, make) -> DataFrame:
    """What ``make`` gives, kept; made again only if its files are gone."""
    key = (spark.sparkContext.applicationId, *key)
    if key in _kept:
        path = spark._jvm.org.apache.hadoop.fs.Path(_kept[key].inputFiles()[0]) if _kept[key].inputFiles() else None
        if path is not None and path.getFileSystem(spark._jsc.hadoopConfiguration()).exists(path):
            return _kept[key]
    _kept[key] = kept_only(make, "-".join(str(k) for k in key[2:] if isinstance(k, (str, int)))[:60].replace("/", "_"))
    return _kept[key]


def profile(spark, d: str, trace: str) -> DataFrame:
    """Templates of a log and their counts by ten minutes or days: the one pass over its statements, made once."""
    minutes = 10 if trace == "cyclic" else 1440
    return once(spark, (d, "profile", trace, minutes), lambda: history.profile(traces.folded_log(spark, d, trace), minutes))


def dictionary(spark, d: str, trace: str) -> DataFrame:
    """``history.dictionary`` of the log of a trace, from the pass that counts it."""
    return once(spark, (d, "dictionary", trace), lambda: history.listed(profile(spark, d, trace)))


def counts(spark, d: str, trace: str, minutes: int | None = None) -> DataFrame:
    """(class_id, bucket, n): arrivals of each template for each interval."""
    fine = profile(spark, d, trace).select(F.col("template_id").alias("class_id"), "bucket", "n")
    minutes = minutes or GRID[trace][1]
    return history.rebin(fine, minutes, "class_id")


def vectors(spark, rows: DataFrame, start: int, now: int, step: int) -> DataFrame:
    """(class_id, vec, first, volume) of the templates seen from ``start`` to ``now``."""
    window = rows.where(F.col("bucket").between(start, now - 1))
    volume = window.groupBy("class_id").agg(F.sum("n").alias("volume"))
    return features.arrival(window, features.sample_points(spark, start, now, step), "class_id").join(volume, "class_id")


def _epoch_cells(rows: DataFrame, trace: str) -> DataFrame:
    """(e, class_id, at, n, volume): the filled steps (as pairs of lists) of each template in the features' time of each epoch, all in one pass."""
    start, step, steps = GRID[trace]
    every, span = EPOCHS[trace]
    i = F.floor((F.col("bucket") - start) / step)
    first, last = F.floor(i / every), F.least(F.floor((i + span) / every) - 1, F.lit(steps // every - 1))
    seen = rows.where(F.col("bucket") >= start).select("class_id", "n", i.alias("i"), first.alias("a"), last.alias("z")).where("a <= z")
    each = seen.select("class_id", "n", "i", F.explode(F.sequence("a", "z")).alias("e"))
    at = F.col("i") - F.greatest(F.lit(0), (F.col("e") + 1) * every - span)
    return each.groupBy("e", "class_id").agg(F.collect_list(F.struct(at.alias("pos"), "n")).alias("at"), F.sum("n").alias("volume"))


def _small_epochs(spark, cells: DataFrame, trace: str, rho: float) -> DataFrame:
    """``epochs`` where the templates of an epoch are one batch: a bounded read for each, no job for each step."""
    _, _, steps = GRID[trace]
    every, span = EPOCHS[trace]
    own, out = {}, []
    for e in range(steps // every):
        held = []
        found = cells.where(F.col("e") == e).orderBy(F.desc("volume"), "class_id").collect()
        for r in found:
            vec = np.zeros(min((e + 1) * every, span))
            for pos, n in r["at"]:
                vec[pos] = n
            held.append((r.class_id, vec, min(pos for pos, _ in r["at"])))
        known = {r.class_id for r in found}
        own = cluster.small_step(held, {k: c for k, c in own.items() if k in known}, max(own.values(), default=0) + 1, rho)
        out += [(e, r.class_id, own[r.class_id], r.volume) for r in found]
    return spark.createDataFrame(out, "day int, class_id string, cluster_id long, n long")


def epochs(spark, d: str, trace: str, rho: float = cluster.RHO) -> DataFrame:
    """(day, class_id, cluster_id, n): the clusters at the end of each epoch of the whole trace, and their volume in its features' time."""
    start, step, steps = GRID[trace]
    every, span = EPOCHS[trace]

    def make():
        rows = counts(spark, d, trace)
        cells = keep(_epoch_cells(rows, trace), "cells")
        most = cells.groupBy("e").count().agg(F.max("count")).first()[0] or 0
        if most <= 1024 and most * span * 8 <= cluster.BATCH_BYTES:
            return _small_epochs(spark, cells, trace, rho)
        before, out = None, None
        for e, end in enumerate(range(every, steps + 1, every)):
            now = start + end * step
            own = keep(vectors(spark, rows, max(start, now - span * step), now, step), "vectors")
            before = cluster.epoch(before, own, rho)
            part = before.join(own, "class_id").select(F.lit(e).alias("day"), "class_id", "cluster_id", F.col("volume").alias("n"))
            out = part if out is None else out.unionByName(part)
        return out

    return once(spark, (d, "epochs", trace, str(rho)), make)


def _ranked(spark, own: DataFrame, rho: float) -> DataFrame:
    """``discovered`` where the templates are one batch: a bounded read, no job for each step."""
    held = own.orderBy(F.desc("volume"), "class_id").collect()
    made = cluster.small_step([(r.class_id, np.array(r.vec, float), r["first"]) for r in held], {}, 1, rho)
    total: dict[int, int] = {}
    for r in held:
        total[made[r.class_id]] = total.get(made[r.class_id], 0) + r.volume
    rank = {c: i for i, c in enumerate(sorted(total, key=lambda c: (-total[c], c)))}
    return spark.createDataFrame([(r.class_id, made[r.class_id], rank[made[r.class_id]], r.volume) for r in held], "class_id string, cluster_id long, rank long, n long")


def discovered(spark, d: str, trace: str, rho: float = cluster.RHO, until: int | None = None) -> DataFrame:
    """(class_id, cluster_id, rank, n): clusters found on what was seen up to step ``until``, ranked by volume from 0."""
    start, step, _ = GRID[trace]
    until = TESTS[trace][0] if until is None else until

    def make():
        now = start + until * step
        # one table of features for all thresholds
        own = once(spark, (d, "vectors", trace, until), lambda: vectors(spark, counts(spark, d, trace), max(start, now - 720 * step), now, step))
        many, size = cluster.width(own)
        if many <= 1024 and many * size * 8 <= cluster.BATCH_BYTES:
            return _ranked(spark, own, rho)
        found = cluster.epoch(None, own, rho)
        totals = own.select("class_id", F.col("volume").alias("n"))
        return found.join(totals, "class_id").join(cluster.volumes(found, totals).select("cluster_id", (F.col("rank") - 1).cast("long").alias("rank")), "cluster_id").select("class_id", "cluster_id", "rank", "n")

    return once(spark, (d, "clusters", trace, str(rho), until), make)


def covering(spark, d: str, trace: str, share: float = 0.95) -> int:
    """How many of the largest discovered clusters hold a share of the volume."""
    by = sorted(((r.n, r["rank"]) for r in discovered(spark, d, trace).groupBy("rank").agg(F.sum("n").alias("n")).collect()), key=lambda x: x[1])
    total, held = sum(n for n, _ in by), 0
    for k, (n, _) in enumerate(by, 1):
        held += n
        if held >= share * total:
            return k
    return len(by)


def dense(spark, rows: DataFrame, start: int, step: int, steps: int) -> DataFrame:
    """(cluster_id, t, n) with a row for each of ``steps`` steps; for the few clusters that are modelled."""
    at = rows.groupBy("cluster_id", F.floor((F.col("bucket") - start) / step).cast("long").alias("t")).agg(F.sum("n").alias("n"))
    grid = rows.select("cluster_id").distinct().crossJoin(F.broadcast(spark.range(steps).select(F.col("id").alias("t"))))
    return grid.join(at, ["cluster_id", "t"], "left").select("cluster_id", "t", F.coalesce("n", F.lit(0)).cast("long").alias("n"))


def series(spark, d: str, trace: str, k: int | None = None, rho: float = cluster.RHO, until: int | None = None, minutes: int | None = None) -> DataFrame:
    """(cluster_id, t, n): the k largest discovered clusters, named by their rank, dense over the whole trace."""
    start, step, steps = GRID[trace]
    k = TESTS[trace][2] if k is None else k
    minutes = minutes or step

    def make():
        top = discovered(spark, d, trace, rho, until).where(F.col("rank") < k).select("class_id", F.col("rank").alias("cluster_id"))
        return dense(spark, counts(spark, d, trace, minutes).join(F.broadcast(top), "class_id"), start, minutes, steps * step // minutes)

    return once(spark, (d, "series", trace, k, str(rho), until or 0, minutes), make)
