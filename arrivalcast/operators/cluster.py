"""On-line clustering of templates by the shape of their arrival rates, and its baselines.

Features: (class_id, vec, first). Assignments: (class_id, cluster_id). Centers: (cluster_id, vec).
Vectors are compared by matrix products against blocks of bounded size that are
broadcast one by one. Of what no center takes, a bounded batch is placed one template
after another on the driver, because there a new cluster can attract the next one; the
new centers are then broadcast and take what they can of the rest, until none is left.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.vectors import cosine, distance
from ..sources.catalog import keep
from .graph import components

RHO = 0.8
#: Most bytes of vectors in one block; of centers that are merged on the driver; of templates placed one by one.
BLOCK_BYTES, DRIVER_BYTES, BATCH_BYTES = 64_000_000, 256_000_000, 32_000_000


def centers(assigned: DataFrame, features: DataFrame) -> DataFrame:
    """Mean vector of the members of each cluster."""
    cells = assigned.join(features, "class_id").select("cluster_id", F.posexplode("vec").alias("pos", "x"))
    means = cells.groupBy("cluster_id", "pos").agg(F.avg("x").alias("x"))
    return means.groupBy("cluster_id").agg(F.transform(F.array_sort(F.collect_list(F.struct("pos", "x"))), lambda s: s["x"]).alias("vec"))


def similarity(a, b, first=0, feature: str = "arrival"):
    """Similarity of two numpy vectors from position ``first`` on."""
    a, b = a[first:], b[first:]
    if feature == "logical":
        return 1 / (1 + float(np.linalg.norm(a - b)))
    n = np.linalg.norm(a) * np.linalg.norm(b)
    return min(1.0, float(a @ b) / n) if n else 0.0


class KdTree:
    """Nearest unit vectors by splitting on the widest coordinate; exact, with pruning."""

    def __init__(self, points: np.ndarray, leaf: int = 16):
        self.points, self.leaf = points, leaf
        self.root = self._build(np.arange(len(points)))

    def _build(self, at):
        if len(at) <= self.leaf:
            return at
        own = self.points[at]
        axis = int(np.argmax(own.max(0) - own.min(0)))
        cut = float(np.median(own[:, axis]))
        left = own[:, axis] <= cut
        if left.all() or not left.any():
            return at
        return axis, cut, self._build(at[left]), self._build(at[~left])

    def nearest(self, q: np.ndarray) -> int:
        best, found = np.inf, -1
        stack = [(0.0, self.root)]
        while stack:
            bound, node = stack.pop()
            if bound > best:
                continue
            if isinstance(node, tuple):
                axis, cut, low, high = node
                near, far = (low, high) if q[axis] <= cut else (high, low)
                stack.append((max(bound, (q[axis] - cut) ** 2), far))
                stack.append((bound, near))
                continue
            for i in node:
                d = float(((self.points[i] - q) ** 2).sum())
                if d < best - 1e-12 or abs(d - best) <= 1e-12 and i < found:
                    best, found = d, int(i)
        return found


def similarities(v: np.ndarray, c: np.ndarray, first: np.ndarray | None = None, feature: str = "arrival") -> np.ndarray:
    """Similarity of each row of ``v``, from its position ``first`` on, to each row of ``c``."""
    out = np.zeros((len(v), len(c)))
    starts = np.zeros(len(v), int) if first is None else first
    for f in np.unique(starts):
        rows = starts == f
        x, y = v[rows, f:], c[:, f:]
        if feature == "logical":
            d2 = (x**2).sum(1)[:, None] + (y**2).sum(1)[None] - 2 * x @ y.T
            out[rows] = 1 / (1 + np.sqrt(np.maximum(0, d2)))
        else:
            norms = np.linalg.norm(x, axis=1)[:, None] * np.linalg.norm(y, axis=1)[None]
            out[rows] = np.minimum(1.0, np.divide(x @ y.T, norms, out=np.zeros((len(x), len(y))), where=norms > 0))
    return out


def width(features: DataFrame) -> tuple[int, int]:
    """Rows and length of the vectors."""
    r = features.agg(F.count(F.lit(1)).alias("n"), F.max(F.size("vec")).alias("d")).first()
    return r.n, r.d or 0


def blocks(table: DataFrame, key: str, most: int | None = None):
    """(rows by key, matrix of their vectors) in pieces of about BLOCK_BYTES; any other columns come along in the rows."""
    n, d = width(table)
    many = -(-n * d * 8 * 3 // (2 * (most or BLOCK_BYTES)))
    for b in range(max(1, many)):
        own = table if many <= 1 else table.where(F.pmod(F.xxhash64(key), F.lit(many)) == b)
        rows = own.orderBy(key).collect()
        if rows:
            yield rows, np.array([r.vec for r in rows], float)


def against(features: DataFrame, others: DataFrame, key: str, schema: str, look, most: int | None = None) -> DataFrame | None:
    """``look(pdf, vectors, rows, matrix)`` for all batches of ``features`` and all blocks of ``others``; None if there are no others."""
    spark, out = features.sparkSession, None
    for rows, matrix in blocks(others, key, most):
        shared = spark.sparkContext.broadcast(([r.asDict() | {"vec": None} for r in rows], matrix))

        def run(batches, shared=shared):
            own, c = shared.value
            for pdf in batches:
                if len(pdf):
                    yield look(pdf, np.array(pdf["vec"].tolist(), float), own, c)

        part = features.mapInPandas(run, schema)
        out = part if out is None else out.unionByName(part)
    return out


def nearest(features: DataFrame, middle: DataFrame, index: str = "brute", feature: str = "arrival", apart: bool = False) -> DataFrame:
    """(class_id, cluster_id, sim): the most similar center of each vector; ties to the smallest id.

    ``brute``: matrix product; ``kdtree``: exact tree on unit vectors; ``join``: blocks so small that a
    center table of any size is walked through. ``apart``: a class isn't its own center.
    """
    kind = features.schema["class_id"].dataType.simpleString()
    schema = f"class_id {kind}, cluster_id long, sim double"

    def look(pdf, v, rows, c):
        import pandas as pd

        ids = np.array([r["cluster_id"] for r in rows])
        first = pdf["first"].to_numpy(int) if "first" in pdf else np.zeros(len(pdf), int)
        if index == "kdtree" and feature == "arrival" and not first.any():
            norm = np.linalg.norm(c, axis=1, keepdims=True)
            tree = KdTree(c / np.where(norm == 0, 1, norm))
            length = np.linalg.norm(v, axis=1, keepdims=True)
            unit = v / np.where(length == 0, 1, length)
            at = np.array([tree.nearest(x) if n else 0 for x, n in zip(unit, length[:, 0])])
            sim = np.minimum(1.0, (tree.points[at] * unit).sum(1))
        else:
            sims = similarities(v, c, first, feature)
            if apart:
                sims[pdf["class_id"].to_numpy()[:, None] == ids[None]] = -1
            at = np.argmax(np.round(sims, 12), axis=1)
            sim = sims[np.arange(len(v)), at]
        return pd.DataFrame({"class_id": pdf["class_id"], "cluster_id": ids[at], "sim": sim})

    found = against(features, middle, "cluster_id", schema, look, width(middle)[1] * 16 + 1 if index == "join" else None)
    if found is None:
        return features.sparkSession.createDataFrame([], schema)
    best = F.max(F.struct(F.round("sim", 12).alias("r"), (-F.col("cluster_id")).alias("c"), "sim"))
    return found.groupBy("class_id").agg(best.alias("b")).select("class_id", (-F.col("b.c")).alias("cluster_id"), "b.sim")


def place(rest: list, middles: dict[int, np.ndarray], rho: float, fresh: int, feature: str = "arrival") -> dict:
    """One after another (``rest``: (class_id, vec, first) in order): best center above rho, else a new cluster.

    Centers of new clusters move with their members; those given stay as they are.
    """
    out, ids = {}, sorted(middles)
    if not rest:
        return out
    size = len(rest[0][1])
    c = np.zeros((len(ids) + len(rest), size))
    for k, i in enumerate(ids):
        c[k] = middles[i]
    given, many = len(ids), np.zeros(len(c))
    for name, vec, first in rest:
        sims = np.round(similarities(vec[None], c[: len(ids)], np.array([first]), feature)[0], 12) if ids else np.zeros(0)
        k = int(np.argmax(sims)) if len(sims) and sims.max() > rho else len(ids)
        if k == len(ids):
            ids.append(fresh)
            fresh += 1
        out[name] = ids[k]
        if k >= given:
            many[k] += 1
            c[k] += (vec - c[k]) / many[k]
            middles[ids[k]] = c[k].copy()
    return out


def merges(middles: dict[int, np.ndarray], sizes: dict[int, int], rho: float, feature: str = "arrival") -> dict[int, int]:
    """Greedy: the most similar pair of centers above rho becomes one, with the smaller id, until none is left.

    All similarities are computed once; a merge only renews those of the center that it moves.
    """
    ids = sorted(middles)
    into: dict[int, int] = {}
    if len(ids) < 2:
        return into
    c, n = np.array([middles[i] for i in ids], float), np.array([sizes[i] for i in ids], float)
    sims = np.round(similarities(c, c, None, feature), 12)
    sims[np.tril_indices(len(ids))] = -1.0  # a pair stands at (smaller, greater)
    row_best = sims.max(1)
    while True:
        a = int(np.argmax(row_best))
        if row_best[a] <= rho:
            break
        b = int(np.argmax(sims[a]))
        c[a] = (c[a] * n[a] + c[b] * n[b]) / (n[a] + n[b])
        n[a] += n[b]
        into[ids[b]] = ids[a]
        sims[b, :] = sims[:, b] = -1.0
        fresh = np.round(similarities(c[[a]], c, None, feature)[0], 12)
        gone = np.array([i in into for i in ids])
        fresh[gone] = -1.0
        sims[a, a + 1 :], sims[:a, a] = fresh[a + 1 :], fresh[:a]
        row_best = np.where(gone, -1.0, sims.max(1))
    final = lambda k: final(into[k]) if k in into else k
    return {k: final(k) for k in into}


def merge_far(assigned: DataFrame, rows: DataFrame, rho: float, feature: str) -> DataFrame:
    """Merging where the centers don't fit on the driver: in rounds, every two that are each other's most similar above rho."""
    while True:
        middle = keep(centers(assigned, rows), "centers")
        best = keep(nearest(middle.select(F.col("cluster_id").alias("class_id"), "vec"), middle, "brute", feature, True).where(F.col("sim") > rho), "best")
        mutual = best.join(best.select(F.col("class_id").alias("cluster_id"), F.col("cluster_id").alias("back")), "cluster_id").where((F.col("class_id") == F.col("back")) & (F.col("class_id") < F.col("cluster_id")))
        moved = keep(mutual.select("cluster_id", F.col("class_id").alias("target")), "moved")
        if moved.isEmpty():
            return assigned
        assigned = keep(assigned.join(moved, "cluster_id", "left").select("class_id", F.coalesce("target", "cluster_id").alias("cluster_id")), "merged")


def epoch(previous: DataFrame | None, features: DataFrame, rho: float = RHO, feature: str = "arrival", index: str = "brute", batch: int | None = None) -> DataFrame:
    """Assignments (class_id, cluster_id) after one period: evict and place, then merge.

    ``features`` may carry ``volume``: unplaced templates are taken by volume, then id, ``batch`` at a time
    (as many as BATCH_BYTES hold); what the new centers of a batch don't take waits for the next. Members
    at or below rho from their own center are placed anew once; what that moves waits for the next
    period. Retired templates are those that ``features`` no longer has.
    """
    spark = features.sparkSession
    kind = features.schema["class_id"].dataType.simpleString()
    volume = F.col("volume") if "volume" in features.columns else F.lit(0)
    rows = keep(features.select("class_id", "vec", F.col("first") if "first" in features.columns else F.lit(0).alias("first"), volume.alias("volume")), "rows")
    count, size = width(rows)
    if batch is None and count * size * 8 <= BATCH_BYTES and count <= 1024:
        return _small_epoch(previous, rows, rho, feature)
    batch = batch or max(1, min(1024, BATCH_BYTES // (8 * max(1, size))))
    parts, rest, fresh = [], rows, 1
    if previous is not None and not previous.isEmpty():
        known = keep(previous.join(rows.select("class_id"), "class_id", "left_semi"), "known")
        middle = keep(centers(known, rows), "centers")
        own = known.join(rows, "class_id").join(middle.withColumnRenamed("vec", "c"), "cluster_id")
        sim = cosine(F.col("vec"), F.col("c")) if feature == "arrival" else 1 / (1 + distance(F.col("vec"), F.col("c")))
        stay = keep(own.where(sim > rho).select("class_id", "cluster_id"), "stay")
        loose = keep(rows.join(stay, "class_id", "left_anti"), "loose")
        near = keep(nearest(loose, middle, index, feature).where(F.col("sim") > rho).select("class_id", "cluster_id"), "near")
        parts, rest = [stay, near], keep(loose.join(near, "class_id", "left_anti"), "rest")
        fresh = (previous.agg(F.max("cluster_id")).first()[0] or 0) + 1
    while True:
        waiting = [(r.class_id, np.array(r.vec, float), r["first"]) for r in rest.orderBy(F.desc("volume"), "class_id").select("class_id", "vec", "first").limit(batch).collect()]
        middles: dict[int, np.ndarray] = {}
        made = place(waiting, middles, rho, fresh, feature)
        placed = spark.createDataFrame(list(made.items()), f"class_id {kind}, cluster_id long")
        parts.append(placed)
        if len(waiting) < batch:
            break
        fresh = max(made.values()) + 1
        rest = keep(rest.join(placed, "class_id", "left_anti"), "rest")
        new = spark.createDataFrame([(k, v.tolist()) for k, v in middles.items()], "cluster_id long, vec array<double>")
        taken = keep(nearest(rest, new, index, feature).where(F.col("sim") > rho).select("class_id", "cluster_id"), "taken")
        parts.append(taken)
        rest = keep(rest.join(taken, "class_id", "left_anti"), "rest")
    assigned = parts[0]
    for part in parts[1:]:
        assigned = assigned.unionByName(part)
    assigned = keep(assigned, "placed")
    clusters = assigned.select("cluster_id").distinct().count()
    if clusters * size * 8 > DRIVER_BYTES:
        return merge_far(assigned, rows, rho, feature)
    now = {r.cluster_id: np.array(r.vec, float) for r in centers(assigned, rows).collect()}
    sizes = {r.cluster_id: r["count"] for r in assigned.groupBy("cluster_id").count().collect()}
    into = merges(now, sizes, rho, feature)
    if not into:
        return assigned
    moved = spark.createDataFrame(list(into.items()), "cluster_id long, target long")
    return keep(assigned.join(F.broadcast(moved), "cluster_id", "left").select("class_id", F.coalesce("target", "cluster_id").alias("cluster_id")), "epoch")


def _small_epoch(previous: DataFrame | None, rows: DataFrame, rho: float, feature: str) -> DataFrame:
    """``epoch`` for templates that are one batch: the same steps on matrices of checked size, without a job for each."""
    spark, kind = rows.sparkSession, rows.schema["class_id"].dataType.simpleString()
    held = rows.orderBy(F.desc("volume"), "class_id").collect()
    own = {} if previous is None else {r.class_id: r.cluster_id for r in previous.join(F.broadcast(rows.select("class_id")), "class_id", "left_semi").collect()}
    fresh = 1 if previous is None else (previous.agg(F.max("cluster_id")).first()[0] or 0) + 1
    made = small_step([(r.class_id, np.array(r.vec, float), r["first"]) for r in held], own, fresh, rho, feature)
    return keep(spark.createDataFrame(list(made.items()), f"class_id {kind}, cluster_id long"), "epoch")


def small_step(held: list, own: dict, fresh: int, rho: float = RHO, feature: str = "arrival") -> dict:
    """Clusters of ``held`` ((class_id, vec, first) by volume, then id), given those of the period before and the next free number."""
    v, out = {name: vec for name, vec, _ in held}, {}

    def means(assigned):
        members: dict[int, list] = {}
        for c in sorted(assigned):
            members.setdefault(assigned[c], []).append(v[c])
        return {k: np.mean(x, axis=0) for k, x in members.items()}, {k: len(x) for k, x in members.items()}

    middle, _ = means(own)
    ids = sorted(middle)
    c = np.array([middle[i] for i in ids]) if ids else None
    rest = []
    for name, vec, first in held:
        if name in own and similarities(vec[None], middle[own[name]][None], None, feature)[0, 0] > rho:
            out[name] = own[name]
            continue
        sims = np.round(similarities(vec[None], c, np.array([first]), feature)[0], 12) if ids else np.zeros(1)
        if sims.max() > rho:
            out[name] = ids[int(np.argmax(sims))]
        else:
            rest.append((name, vec, first))
    out |= place(rest, {}, rho, fresh, feature)
    into = merges(*means(out), rho, feature)
    return {k: into.get(i, i) for k, i in out.items()}


def match_volume(features: DataFrame, volumes: DataFrame, target: float, k: int = 3, feature: str = "logical", rounds: int = 8) -> tuple[float, DataFrame]:
    """Bisection on rho until the k largest clusters hold a share of the volume near ``target``."""
    low, high, best = 0.0, 1.0, None
    total = volumes.agg(F.sum("n")).first()[0]
    for _ in range(rounds):
        rho = (low + high) / 2
        found = epoch(None, features, rho, feature)
        top = found.join(volumes, "class_id").groupBy("cluster_id").agg(F.sum("n").alias("n")).orderBy(F.desc("n")).limit(k).agg(F.sum("n")).first()[0]
        gap = top / total - target
        if best is None or abs(gap) < abs(best[0]):
            best = (gap, rho, found)
        low, high = (rho, high) if gap > 0 else (low, rho)
    return best[1], best[2]


def unseen_share(log_slice: DataFrame, known: DataFrame) -> DataFrame:
    """One row: share of statements whose template is not known; above a threshold it is time to cluster again.

    A row of the slice is a statement, or ``n`` of them where it has that column.
    """
    marked = log_slice.join(F.broadcast(known.select("template_id").distinct().withColumn("seen", F.lit(1))), "template_id", "left")
    many = F.col("n") if "n" in log_slice.columns else F.lit(1).cast("long")
    return marked.select("seen", many.alias("n")).agg(F.coalesce(F.sum("n"), F.lit(0)).alias("n"), (F.sum(F.when(F.col("seen").isNull(), F.col("n")).otherwise(0)) / F.sum("n")).alias("unseen"))


def retire(templates: DataFrame, now: int, idle: int = 7 * 1440) -> DataFrame:
    return templates.where(F.lit(now) - F.col("last_seen") <= idle)


def volumes(assigned: DataFrame, totals: DataFrame) -> DataFrame:
    """cluster_id, n_members, volume, rank, share and cumulative share before it, largest first."""
    rows = assigned.join(totals, "class_id").groupBy("cluster_id").agg(F.count(F.lit(1)).alias("n_members"), F.sum("n").alias("volume"))
    order, whole = Window.orderBy(F.desc("volume"), "cluster_id"), Window.partitionBy()
    rows = rows.withColumn("rank", F.row_number().over(order)).withColumn("share", F.col("volume") / F.sum("volume").over(whole))
    return rows.withColumn("before", (F.sum("volume").over(order) - F.col("volume")) / F.sum("volume").over(whole))


def prune(ranked: DataFrame, k: int | None = None, coverage: float = 0.95) -> DataFrame:
    """The k largest clusters, or the fewest that cover a share of the volume."""
    return ranked.where(F.col("rank") <= k) if k else ranked.where(F.col("before") < coverage)


def series(assigned: DataFrame, history: DataFrame) -> DataFrame:
    """(cluster_id, bucket, n, mean_rate): total and mean rate over members."""
    members = assigned.groupBy("cluster_id").agg(F.count(F.lit(1)).alias("members"))
    total = history.join(F.broadcast(assigned), "class_id").groupBy("cluster_id", "bucket").agg(F.sum("n").alias("n"))
    return total.join(members, "cluster_id").select("cluster_id", "bucket", "n", (F.col("n") / F.col("members")).alias("mean_rate"))


def shares(assigned: DataFrame, totals: DataFrame) -> DataFrame:
    w = Window.partitionBy("cluster_id")
    return assigned.join(totals, "class_id").select("class_id", "cluster_id", (F.col("n") / F.sum("n").over(w)).alias("share"))


def changed(before: DataFrame, after: DataFrame) -> DataFrame:
    """Templates whose cluster is another one, new ones and gone ones."""
    both = before.withColumnRenamed("cluster_id", "old").join(after.withColumnRenamed("cluster_id", "new"), "class_id", "full")
    return both.where(~F.col("old").eqNullSafe(F.col("new")))


def _near_counts(rows: DataFrame, others: DataFrame, eps_sim: float) -> DataFrame:
    """(class_id, n): how many of ``others`` are nearer than the threshold."""
    kind = rows.schema["class_id"].dataType.simpleString()

    def look(pdf, v, own, c):
        import pandas as pd

        return pd.DataFrame({"class_id": pdf["class_id"], "n": (similarities(v, c) > eps_sim).sum(1)})

    found = against(rows, others, "class_id", f"class_id {kind}, n long", look)
    zero = rows.select("class_id", F.lit(0).cast("long").alias("n"))
    return (zero if found is None else found.unionByName(zero)).groupBy("class_id").agg(F.sum("n").alias("n"))


def _near_labels(rows: DataFrame, cores: DataFrame, eps_sim: float, other: bool) -> DataFrame | None:
    """(class_id, label): the smallest label of the cores near a row; if ``other``, of those with another label than its own."""
    kind = rows.schema["class_id"].dataType.simpleString()

    def look(pdf, v, own, c):
        import pandas as pd

        labels = np.array([r["label"] for r in own])
        order = np.argsort(labels, kind="stable")
        near = (similarities(v, c) > eps_sim)[:, order]
        if other:
            near &= pdf["label"].to_numpy()[:, None] != labels[order][None]
        some = near.any(1)
        return pd.DataFrame({"class_id": pdf["class_id"][some], "label": labels[order][np.argmax(near, axis=1)][some]})

    found = against(rows, cores, "class_id", f"class_id {kind}, label {kind}", look)
    return None if found is None else found.groupBy("class_id").agg(F.min("label").alias("label"))


def _linked(cores: DataFrame, seeds: DataFrame | None, eps_sim: float) -> DataFrame:
    """``cores`` (class_id, vec, label) with one label for all that are near each other, however long the chain.

    Each round joins every row to the smallest other label near it and contracts what that links, so labels at
    least halve where links are left. ``seeds``: the only rows whose links are new.
    """
    while True:
        rows = cores if seeds is None else cores.join(seeds, "class_id", "left_semi")
        found = _near_labels(rows, cores, eps_sim, True)
        if found is None:
            return cores
        edges = keep(rows.select("class_id", F.col("label").alias("src")).join(found.withColumnRenamed("label", "dst"), "class_id").select("src", "dst").distinct(), "edges")
        if edges.isEmpty():
            return cores
        roots = components(edges).select(F.col("node").alias("label"), "root")
        cores = keep(cores.join(roots, "label", "left").select("class_id", "vec", F.coalesce("root", "label").alias("label")), "cores")


def _labelled(state: DataFrame, cores: DataFrame, eps_sim: float) -> DataFrame:
    """``state`` (class_id, vec, n) with the label of a core or of the smallest-labelled core near by, null for outliers."""
    around = state.join(cores, "class_id", "left_anti")
    found = _near_labels(around, cores, eps_sim, False)
    labels = cores.select("class_id", "label") if found is None else cores.select("class_id", "label").unionByName(found)
    return keep(state.join(labels, "class_id", "left").select("class_id", "vec", "n", "label"), "labels")


def dbscan(features: DataFrame, eps_sim: float = RHO, min_pts: int = 2) -> DataFrame:
    """Baseline (class_id, vec, n, label): clusters of core objects and what lies near one; label null for outliers.

    ``n``: objects nearer than the threshold, itself included; no table of near pairs is made.
    """
    rows = keep(features.select("class_id", "vec"), "rows")
    state = keep(rows.join(_near_counts(rows, rows, eps_sim), "class_id"), "counts")
    cores = keep(state.where(F.col("n") >= min_pts).select("class_id", "vec", F.col("class_id").alias("label")), "cores")
    return _labelled(state, _linked(cores, None, eps_sim), eps_sim)


def dbscan_insert(state: DataFrame, fresh: DataFrame, eps_sim: float = RHO, min_pts: int = 2) -> DataFrame:
    """On-line DBSCAN: ``state`` as ``dbscan`` gives it, after ``fresh`` (class_id, vec) has come.

    Only links of objects that became cores are sought; they may join clusters that were apart.
    """
    new = keep(fresh.select("class_id", "vec").join(state, "class_id", "left_anti"), "fresh")
    old = state.select("class_id", "vec", "n")
    every = keep(old.select("class_id", "vec").unionByName(new), "every")
    more = old.join(_near_counts(old, new, eps_sim).withColumnRenamed("n", "m"), "class_id").select("class_id", "vec", (F.col("n") + F.col("m")).alias("n"))
    now = keep(more.unionByName(new.join(_near_counts(new, every, eps_sim), "class_id")), "counts")
    was = state.where(F.col("n") >= min_pts).select("class_id", "label")
    cores = now.where(F.col("n") >= min_pts).join(was, "class_id", "left")
    seeds = keep(cores.where("label is null").select("class_id"), "seeds")
    cores = keep(cores.select("class_id", "vec", F.coalesce("label", "class_id").alias("label")), "cores")
    linked = _linked(cores, seeds, eps_sim)
    # the smallest member names a cluster, also where a new one is smaller than all before
    names = linked.groupBy("label").agg(F.min("class_id").alias("name"))
    named = keep(linked.join(names, "label").select("class_id", "vec", F.col("name").alias("label")), "named")
    return _labelled(now, named, eps_sim)


def kmeans(features: DataFrame, k: int, seed: int = 42) -> DataFrame:
    """Baseline (class_id, cluster_id) by cosine K-means."""
    from pyspark.ml.clustering import KMeans
    from pyspark.ml.functions import array_to_vector

    rows = features.where(F.exists("vec", lambda x: x != 0)).select("class_id", array_to_vector("vec").alias("features"))
    return KMeans(k=k, seed=seed, distanceMeasure="cosine").fit(rows).transform(rows).select("class_id", F.col("prediction").cast("long").alias("cluster_id"))
