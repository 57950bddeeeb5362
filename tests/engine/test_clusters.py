import numpy as np
import pytest
from pyspark.sql import functions as F

from arrivalcast.functions.vectors import cosine, cosine_masked
from arrivalcast.operators import cluster


def feats(spark, vectors, volume=None):
    rows = [(i, [float(x) for x in v], 0, float((volume or {}).get(i, 1))) for i, v in vectors.items()]
    return spark.createDataFrame(rows, "class_id long, vec array<double>, first int, volume double")


def planted(rng, groups=4, each=6, size=60):
    base = [np.maximum(0, rng.normal(0, 1, size)) * (rng.random(size) < 0.4) for _ in range(groups)]
    return {g * each + k: base[g] * (k + 1) + rng.random(size) * 0.05 for g in range(groups) for k in range(each)}


def groups(assigned):
    out = {}
    for r in assigned.collect():
        out.setdefault(r.cluster_id, set()).add(r.class_id)
    return sorted(map(sorted, out.values()))


def test_cosine_by_hand(spark):
    rows = [([1.0, 0.0, 2.0], [2.0, 0.0, 4.0]), ([1.0, 0.0, 0.0], [0.0, 3.0, 0.0]), ([0.0, 0.0, 0.0], [1.0, 1.0, 1.0]), ([9.0, 1.0, 1.0], [0.0, 1.0, 1.0])]
    df = spark.createDataFrame(rows, "a array<double>, b array<double>")
    got = df.select(cosine(F.col("a"), F.col("b")).alias("s"), cosine_masked(F.col("a"), F.col("b"), F.lit(1)).alias("m")).collect()
    assert [round(r.s, 6) for r in got[:3]] == [1.0, 0.0, 0.0]
    assert got[3].m == pytest.approx(1.0) and got[3].s == pytest.approx(2 / (83**0.5 * 2**0.5))


def test_epoch_finds_planted_groups_and_repeats(spark):
    v = planted(np.random.default_rng(3))
    f = feats(spark, v)
    first = cluster.epoch(None, f)
    assert groups(first) == [[g * 6 + k for k in range(6)] for g in range(4)]
    second = cluster.epoch(first, f)
    assert {(r.class_id, r.cluster_id) for r in second.collect()} == {(r.class_id, r.cluster_id) for r in first.collect()}
    # a template whose pattern changes moves; one that is gone leaves; a new one joins
    v[1] = v[7] * 3
    v[99] = v[20]
    del v[0]
    third = cluster.epoch(second, feats(spark, v))
    found = groups(third)
    assert any({1, 7, 8} <= set(g) for g in found) and any({99, 20} <= set(g) for g in found) and all(0 not in g for g in found)


def test_extreme_thresholds(spark):
    v = {i: [1.0, 2.0, 3.0 + i] for i in range(6)} | {6: [1.0, 2.0, 3.0]}
    assert len(groups(cluster.epoch(None, feats(spark, v), 1.0))) == 7
    assert len(groups(cluster.epoch(None, feats(spark, v), 0.0))) == 1
    assert groups(cluster.epoch(None, feats(spark, {0: [1, 0], 1: [0, 1]}), 0.0)) == [[0], [1]]


def test_members_are_above_rho_after_a_pass():
    rng = np.random.default_rng(5)
    v = list(planted(rng, 5, 8).items())
    middles = {}
    made = cluster.place([(i, x, 0) for i, x in v], middles, 0.8, 1)
    assert len(set(made.values())) == 5
    assert all(cluster.similarity(x, middles[made[i]]) > 0.8 for i, x in v)


def test_merge_is_greedy_and_keeps_the_older_id():
    a, b, c = np.array([1.0, 0.0]), np.array([1.0, 0.1]), np.array([0.0, 1.0])
    assert cluster.merges({1: a, 2: b, 3: c}, {1: 2, 2: 2, 3: 1}, 0.8) == {2: 1}
    assert cluster.merges({1: a, 2: c}, {1: 1, 2: 1}, 0.8) == {}


def test_tree_equals_brute_force(spark):
    rng = np.random.default_rng(8)
    points = rng.normal(0, 1, (200, 12))
    points /= np.linalg.norm(points, axis=1, keepdims=True)
    tree = cluster.KdTree(points)
    for q in rng.normal(0, 1, (100, 12)):
        q /= np.linalg.norm(q)
        assert tree.nearest(q) == int(np.argmin(((points - q) ** 2).sum(1)))
    v = planted(rng)
    middle = spark.createDataFrame([(int(i), [float(x) for x in v[i]]) for i in (0, 6, 12, 18)], "cluster_id long, vec array<double>")
    want = None
    for index in ("brute", "kdtree", "join"):
        got = {(r.class_id, r.cluster_id, round(r.sim, 9)) for r in cluster.nearest(feats(spark, v), middle, index).collect()}
        want = want or got
        assert got == want and len(got) == 24


def test_dbscan_against_plain(spark):
    rng = np.random.default_rng(9)
    v = planted(rng, 3, 5) | {90: rng.random(60) * np.r_[np.zeros(30), np.ones(30)]}
    got = {r.class_id: r.label for r in cluster.dbscan(feats(spark, v), 0.8, 3).collect()}
    near = {i: [j for j in v if cluster.similarity(v[i], v[j]) > 0.8] for i in v}
    core = [i for i in v if len(near[i]) >= 3]
    for i in v:
        reached = [j for j in near[i] if j in core]
        assert (got[i] is None) == (not reached)
    assert len({x for x in got.values() if x is not None}) == 3


def test_volumes_and_pruning(spark):
    a = spark.createDataFrame([(1, 1), (2, 1), (3, 2), (4, 3)], "class_id long, cluster_id long")
    n = spark.createDataFrame([(1, 50), (2, 30), (3, 17), (4, 3)], "class_id long, n long")
    ranked = cluster.volumes(a, n)
    assert [(r.cluster_id, r.volume, r["rank"]) for r in ranked.orderBy("rank").collect()] == [(1, 80, 1), (2, 17, 2), (3, 3, 3)]
    assert {r.cluster_id for r in cluster.prune(ranked).collect()} == {1, 2}
    assert {r.cluster_id for r in cluster.prune(ranked, 1).collect()} == {1}


def plain_labels(v, eps, min_pts):
    """DBSCAN by its definition: class -> smallest core of its cluster, the smallest such for what lies near several, None for outliers."""
    near = {i: [j for j in v if cluster.similarity(v[i], v[j]) > eps] for i in v}
    core = {i for i in v if len(near[i]) >= min_pts}
    label = {}
    for i in sorted(core):
        if i not in label:
            todo = [i]
            while todo:
                k = todo.pop()
                if k not in label:
                    label[k] = i
                    todo += [j for j in near[k] if j in core]
    return {i: label[i] if i in core else min((label[j] for j in near[i] if j in core), default=None) for i in v}


def fan(n, step=0.12):
    """Vectors in a plane, each near only its neighbours: one long chain."""
    return {i: np.array([np.cos(step * k), np.sin(step * k)]) for i, k in enumerate(np.random.default_rng(1).permutation(n))}


def test_dbscan_follows_long_chains(spark, monkeypatch):
    v = {i: x for i, x in fan(13).items()}
    # 60 steps need more than two dimensions: chain them through ever new coordinates
    size, chain = 80, {}
    for k in range(60):
        x = np.zeros(size)
        x[k : k + 6] = 1.0
        chain[(k * 37) % 60] = x
    for data, eps in ((v, 0.99), (chain, 0.8)):
        got = {r.class_id: r.label for r in cluster.dbscan(feats(spark, data), eps, 2).collect()}
        assert got == plain_labels(data, eps, 2)
    assert set(plain_labels(chain, 0.8, 2).values()) == {0}
    monkeypatch.setattr(cluster, "BLOCK_BYTES", 10_000)  # several blocks
    assert {r.class_id: r.label for r in cluster.dbscan(feats(spark, chain), 0.8, 2).collect()} == plain_labels(chain, 0.8, 2)


def test_online_dbscan_equals_the_batch(spark):
    rng = np.random.default_rng(12)
    v = {int(i): np.abs(rng.normal(0, 1, 5)) + 0.01 for i in rng.permutation(60)}
    ids = list(v)
    first, more, last = ids[:30], ids[30:45], ids[45:]
    state = cluster.dbscan(feats(spark, {i: v[i] for i in first}), 0.95, 4)
    for fresh in (more, last):
        state = cluster.dbscan_insert(state, feats(spark, {i: v[i] for i in fresh}), 0.95, 4)
    want = plain_labels(v, 0.95, 4)
    assert {r.class_id: r.label for r in state.collect()} == want and len(set(want.values())) > 2


def test_batches_equal_the_plain_version(spark):
    rng = np.random.default_rng(14)
    v = planted(rng, 9, 5, 40)
    volume = {i: float(rng.integers(1, 50)) for i in v}
    got = {r.class_id: r.cluster_id for r in cluster.epoch(None, feats(spark, v, volume), 0.8, batch=4).collect()}
    rest, fresh, want = sorted(v, key=lambda i: (-volume[i], i)), 1, {}
    while rest:
        middles = {}
        made = cluster.place([(i, v[i], 0) for i in rest[:4]], middles, 0.8, fresh)
        want |= made
        fresh = max(made.values()) + 1
        left = []
        for i in rest[4:]:
            best = max((round(cluster.similarity(v[i], c), 12), -k) for k, c in middles.items())
            if best[0] > 0.8:
                want[i] = -best[1]
            else:
                left.append(i)
        rest = left
    sizes = {k: list(want.values()).count(k) for k in set(want.values())}
    into = cluster.merges({k: np.mean([v[i] for i in v if want[i] == k], axis=0) for k in sizes}, sizes, 0.8)
    assert got == {i: into.get(k, k) for i, k in want.items()} and len(set(got.values())) == 9


def test_merging_is_the_greedy_rule(spark):
    rng = np.random.default_rng(15)
    for _ in range(15):
        middles = {int(k): np.abs(rng.normal(0, 1, 4)) for k in rng.permutation(30)[:14]}
        sizes = {k: int(rng.integers(1, 9)) for k in middles}
        m, n, into = dict(middles), dict(sizes), {}
        while True:
            pairs = [(round(cluster.similarity(m[a], m[b]), 12), -a, -b) for a in m for b in m if a < b]
            best = max(pairs, default=(-1, 0, 0))
            if best[0] <= 0.9:
                break
            a, b = -best[1], -best[2]
            m[a] = (m[a] * n[a] + m[b] * n[b]) / (n[a] + n[b])
            n[a] += n[b]
            into[b] = a
            del m[b]
        top = lambda k: top(into[k]) if k in into else k  # noqa: E731, B023
        assert cluster.merges(middles, sizes, 0.9) == {k: top(k) for k in into}


def test_merging_without_the_driver(spark, monkeypatch):
    v = planted(np.random.default_rng(3))
    monkeypatch.setattr(cluster, "DRIVER_BYTES", 1)
    assert groups(cluster.epoch(None, feats(spark, v))) == [[g * 6 + k for k in range(6)] for g in range(4)]


def test_one_batch_on_matrices_equals_the_distributed_steps(spark):
    rng = np.random.default_rng(17)
    v = planted(rng, 6, 5, 50)
    small = big = None
    for _ in range(3):
        f = feats(spark, v, {i: float(rng.integers(1, 9)) for i in v})
        small, big = cluster.epoch(small, f), cluster.epoch(big, f, batch=5000)
        assert {(r.class_id, r.cluster_id) for r in small.collect()} == {(r.class_id, r.cluster_id) for r in big.collect()}
        for i in rng.choice(sorted(v), 6, replace=False):
            v[int(i)] = v[int(rng.choice(sorted(v)))] * 2 + rng.random(50) * 0.3
        v[100 + len(v)] = np.maximum(0, rng.normal(0, 1, 50))
        del v[min(v)]
