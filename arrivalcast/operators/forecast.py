"""Forecasting models on cluster series.

Only the few modelled clusters get here, so a training matrix (intervals x clusters) is
small whatever the log; models of different horizons are independent tasks. Inputs are
log1p of counts, outputs expm1, clipped at 0. A training row is used only if its target
had been seen when the test begins.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

#: Linear, memory, kernel.
REGISTRY = {"lr": (True, False, False), "arma": (True, True, False), "kr": (False, False, True), "rnn": (False, True, False), "fnn": (False, False, False), "psrnn": (False, True, True)}
GAMMA = 1.5


def lag_frame(series: DataFrame, p: int, h: int, block: int = 512) -> DataFrame:
    """(cluster_id, t, x, y): the last p values up to step t and the value at t + h; steps are dense integers.

    Windows run inside blocks of steps, each with the overlap it needs, so no window spans a whole history.
    """
    home = F.floor(F.col("t") / block)
    spread = series.withColumn("home", home).withColumn("b", F.explode(F.array_distinct(F.array(home, F.floor((F.col("t") - h) / block), F.floor((F.col("t") + p - 1) / block)))))
    w = Window.partitionBy("cluster_id", "b").orderBy("t")
    rows = spread.select("cluster_id", "t", "home", "b", F.collect_list("n").over(w.rowsBetween(-(p - 1), 0)).alias("x"), F.lead("n", h).over(w).alias("y"))
    return rows.where((F.col("home") == F.col("b")) & (F.size("x") == p) & F.col("y").isNotNull()).select("cluster_id", "t", "x", "y")


def kernel_join(train: DataFrame, test: DataFrame, bandwidth: float, kernel: str = "gaussian") -> DataFrame:
    """(cluster_id, t, yhat): kernel-weighted mean of training outputs, as a join and two sums.

    Distances are shifted by the nearest one, so far points fall back to it instead of dividing 0 by 0.
    """
    d2 = F.aggregate(F.zip_with("x", "tx", lambda a, b: (a - b) * (a - b)), F.lit(0.0), lambda s, v: s + v)
    pairs = train.select("cluster_id", "x", "y").join(test.select("cluster_id", "t", F.col("x").alias("tx")), "cluster_id").withColumn("d2", d2)
    z = F.col("d2") / (2 * bandwidth * bandwidth) if kernel == "gaussian" else F.sqrt("d2") / bandwidth
    near = Window.partitionBy("cluster_id", "t")
    weighed = pairs.withColumn("z", z).withColumn("w", F.exp(F.min("z").over(near) - F.col("z")))
    return weighed.groupBy("cluster_id", "t").agg((F.sum(F.col("w") * F.col("y")) / F.sum("w")).alias("yhat"))


def _keys(made: DataFrame) -> list[str]:
    return [c for c in ("label", "horizon", "t", "cluster_id", "actual") if c in made.columns]


def ensemble(a: DataFrame, b: DataFrame) -> DataFrame:
    """Equal mean of two forecasts (horizon, t, cluster_id, yhat; label and actual if there)."""
    keys = _keys(a)
    return a.select(*keys, "yhat").join(b.select(*keys, F.col("yhat").alias("other")), keys).select(*keys, ((F.col("yhat") + F.col("other")) / 2).alias("yhat"))


def hybrid(ens: DataFrame, kr: DataFrame, gamma: float = GAMMA, mode: str = "excess", scope: str = "cluster") -> DataFrame:
    """The kernel's forecast where it is above the ensemble's by more than gamma, with its source."""
    keys = _keys(ens)
    both = ens.select(*keys, "yhat").join(kr.select(*keys, F.col("yhat").alias("kr")), keys)
    factor = 1 + gamma if mode == "excess" else gamma
    whole = Window.partitionBy(*[k for k in keys if k in ("label", "horizon", "t")])
    above = F.col("kr") > factor * F.col("yhat") if scope == "cluster" else F.sum("kr").over(whole) > factor * F.sum("yhat").over(whole)
    return both.select(*keys, F.when(above, F.col("kr")).otherwise(F.col("yhat")).alias("yhat"), F.when(above, "kr").otherwise("ensemble").alias("source"))


# --- numpy models: x (N, p, C) and y (N, C) in log space -------------------------------------------


def _kept(predict, kept):
    """A prediction function with what it has to keep, as ``kept``."""
    predict.kept = kept
    return predict


def fit_lr(x, y, ridge: float = 1e-6):
    """Closed-form linear map from all lags of all clusters; its prediction function."""
    a = np.column_stack([x.reshape(len(x), -1), np.ones(len(x))])
    w = np.linalg.solve(a.T @ a + ridge * np.eye(a.shape[1]), a.T @ y)
    return _kept(lambda z: np.column_stack([z.reshape(len(z), -1), np.ones(len(z))]) @ w, w)


def fit_lr_single(x, y, ridge: float = 1e-6):
    """One model for each cluster, on its own lags."""
    own = [fit_lr(x[:, :, [c]], y[:, [c]], ridge) for c in range(y.shape[1])]
    return _kept(lambda z: np.column_stack([f(z[:, :, [c]]) for c, f in enumerate(own)]), [f.kept for f in own])


def fit_kr(x, y, bandwidth: float | None = None, kernel: str = "gaussian"):
    """Kernel regression; without a bandwidth the best of a few by leaving one training row out."""
    flat = x.reshape(len(x), -1)

    def distances(q):
        return np.maximum(0, (q**2).sum(1)[:, None] + (flat**2).sum(1)[None] - 2 * q @ flat.T)

    def weights(d2, b):
        z = d2 / (2 * b * b) if kernel == "gaussian" else np.sqrt(d2) / b
        return np.exp(z.min(1, keepdims=True) - z)

    if bandwidth is None:
        d2 = distances(flat)
        middle = float(np.median(np.sqrt(d2[d2 > 0]))) if (d2 > 0).any() else 1.0
        np.fill_diagonal(d2, np.inf)
        trial = []
        for b in (middle / 8, middle / 4, middle / 2, middle):
            w = weights(d2, b)
            trial.append((float(((w @ y / w.sum(1, keepdims=True) - y) ** 2).mean()), b))
        bandwidth = min(trial)[1] if len(x) > 1 else middle

    def run(q):
        w = weights(distances(q.reshape(len(q), -1)), bandwidth)
        return w @ y / w.sum(1, keepdims=True)

    return _kept(run, (flat, y, bandwidth))


class V:
    """A value with its gradient: enough of reverse-mode differentiation for small networks."""

    def __init__(self, data, back=(), grad_fn=None):
        self.data, self.back, self.fn, self.grad = data, back, grad_fn, None

    def __add__(self, o):
        return V(self.data + o.data, (self, o), lambda g: (_fit(g, self.data), _fit(g, o.data)))

    def __mul__(self, o):
        return V(self.data * o.data, (self, o), lambda g: (_fit(g * o.data, self.data), _fit(g * self.data, o.data)))

    def __matmul__(self, o):
        return V(self.data @ o.data, (self, o), lambda g: (g @ o.data.T, self.data.T @ g))

    def tanh(self):
        t = np.tanh(self.data)
        return V(t, (self,), lambda g: (g * (1 - t * t),))

    def sigmoid(self):
        s = 1 / (1 + np.exp(-np.clip(self.data, -30, 30)))
        return V(s, (self,), lambda g: (g * s * (1 - s),))

    def cut(self, a, b):
        def back(g):
            out = np.zeros_like(self.data)
            out[:, a:b] = g
            return (out,)

        return V(self.data[:, a:b], (self,), back)

    def outer(self, o):
        n, i, j = len(self.data), self.data.shape[1], o.data.shape[1]
        made = (self.data[:, :, None] * o.data[:, None, :]).reshape(n, i * j)
        return V(made, (self, o), lambda g: ((g.reshape(n, i, j) * o.data[:, None, :]).sum(2), (g.reshape(n, i, j) * self.data[:, :, None]).sum(1)))

    def unit(self):
        n = np.sqrt((self.data**2).sum(1, keepdims=True) + 1e-8)
        u = self.data / n
        return V(u, (self,), lambda g: ((g - u * (g * u).sum(1, keepdims=True)) / n,))

    def backward(self, g):
        order, seen = [], set()
        stack = [(self, False)]
        while stack:
            v, done = stack.pop()
            if done:
                order.append(v)
            elif id(v) not in seen:
                seen.add(id(v))
                stack.append((v, True))
                stack += [(b, False) for b in v.back]
        self.grad = g
        for v in reversed(order):
            if v.fn and v.grad is not None:
                for b, x in zip(v.back, v.fn(v.grad)):
                    b.grad = x if b.grad is None else b.grad + x


def _fit(g, like):
    while g.ndim > like.ndim:
        g = g.sum(0)
    for axis, n in enumerate(like.shape):
        if n == 1 and g.shape[axis] != 1:
            g = g.sum(axis, keepdims=True)
    return g


def train(forward, weights: dict[str, np.ndarray], x, y, epochs: int = 40, batch: int = 64, rate: float = 0.01, patience: int = 5, seed: int = 42):
    """Adam on squared error, stopped when the last fifth in time no longer improves; the best weights' prediction."""
    rng = np.random.default_rng(seed)
    cut = max(1, int(len(x) * 0.8))
    first, second = ({k: np.zeros_like(v) for k, v in weights.items()} for _ in range(2))
    predict = lambda w, z: forward({k: V(v) for k, v in w.items()}, z).data
    check = (lambda w: float(((predict(w, x[cut:]) - y[cut:]) ** 2).mean())) if cut < len(x) else (lambda w: float(((predict(w, x) - y) ** 2).mean()))
    best, kept, waited, step = check(weights), {k: v.copy() for k, v in weights.items()}, 0, 0
    for _ in range(epochs):
        order = rng.permutation(cut)
        for a in range(0, cut, batch):
            at = order[a : a + batch]
            vs = {k: V(v) for k, v in weights.items()}
            out = forward(vs, x[at])
            out.backward(2 * (out.data - y[at]) / out.data.size)
            step += 1
            for k, v in vs.items():
                if v.grad is None:
                    continue
                g = np.clip(v.grad, -1, 1)
                first[k] = 0.9 * first[k] + 0.1 * g
                second[k] = 0.999 * second[k] + 0.001 * g * g
                weights[k] = weights[k] - rate * (first[k] / (1 - 0.9**step)) / (np.sqrt(second[k] / (1 - 0.999**step)) + 1e-8)
        now = check(weights)
        if now < best - 1e-6:
            best, kept, waited = now, {k: v.copy() for k, v in weights.items()}, 0
        else:
            waited += 1
            if waited >= patience:
                break
    return _kept(lambda z: predict(kept, z), kept)


def lstm(z, v: dict[str, V], layers: int) -> V:
    """Last hidden state of the top layer over the embedded steps of z (N, p, C), as one value with its own way back.

    Layers run one after another over all steps, so what a layer takes from below is a single product. The columns of a
    layer's weights are its gates: input, forget, output, candidate.
    """
    n, p, c = z.shape
    logistic = lambda a: 1 / (1 + np.exp(-np.clip(a, -30, 30)))
    flat = z.transpose(1, 0, 2).reshape(p * n, c)
    below, runs = flat @ v["e"].data + v["eb"].data, []
    for layer in range(layers):
        u = v[f"h{layer}"].data
        k = len(u)
        fed = (below @ v[f"x{layer}"].data + v[f"b{layer}"].data).reshape(p, n, 4 * k)
        gates, hidden, memory, shown = np.empty((p, n, 4 * k)), np.zeros((p + 1, n, k)), np.zeros((p + 1, n, k)), np.empty((p, n, k))
        for t in range(p):
            g = fed[t] + hidden[t] @ u
            gates[t, :, : 3 * k], gates[t, :, 3 * k :] = logistic(g[:, : 3 * k]), np.tanh(g[:, 3 * k :])
            i, f, o, new = (gates[t, :, j * k : (j + 1) * k] for j in range(4))
            memory[t + 1] = f * memory[t] + i * new
            shown[t] = np.tanh(memory[t + 1])
            hidden[t + 1] = o * shown[t]
        runs.append((below, gates, hidden, memory, shown))
        below = hidden[1:].reshape(p * n, k)
    names = ["e", "eb"] + [f"{a}{layer}" for layer in range(layers) for a in "xhb"]

    def back(grad):
        found, above = {}, None
        for layer in reversed(range(layers)):
            below, gates, hidden, memory, shown = runs[layer]
            u = v[f"h{layer}"].data
            k = len(u)
            slope = gates * (1 - gates)
            slope[:, :, 3 * k :] = 1 - gates[:, :, 3 * k :] ** 2
            bend, d = 1 - shown**2, np.empty((p, n, 4 * k))
            dh, dm = np.zeros((n, k)), np.zeros((n, k))
            for t in reversed(range(p)):
                if above is not None:
                    dh = dh + above[t]
                elif t == p - 1:
                    dh = grad
                i, f, o, new = (gates[t, :, j * k : (j + 1) * k] for j in range(4))
                dm = dm + dh * o * bend[t]
                d[t, :, :k], d[t, :, k : 2 * k], d[t, :, 2 * k : 3 * k], d[t, :, 3 * k :] = dm * new, dm * memory[t], dh * shown[t], dm * i
                d[t] *= slope[t]
                dm, dh = dm * f, d[t] @ u.T
            flow = d.reshape(p * n, 4 * k)
            found[f"x{layer}"], found[f"h{layer}"], found[f"b{layer}"] = below.T @ flow, hidden[:-1].reshape(p * n, k).T @ flow, flow.sum(0, keepdims=True)
            above = (flow @ v[f"x{layer}"].data.T).reshape(p, n, -1)
        rest = above.reshape(p * n, -1)
        found |= {"e": flat.T @ rest, "eb": rest.sum(0, keepdims=True)}
        return tuple(found[name] for name in names)

    return V(runs[-1][2][-1], tuple(v[name] for name in names), back)


def fit_rnn(x, y, embed: int = 25, layers: int = 2, cells: int = 20, seed: int = 42, **options):
    """Linear embedding, LSTM layers, linear output."""
    rng = np.random.default_rng(seed)
    c = x.shape[2]
    glorot = lambda i, o: rng.normal(0, (2 / (i + o)) ** 0.5, (i, o))
    w = {"e": glorot(c, embed), "eb": np.zeros((1, embed)), "o": glorot(cells, y.shape[1]), "ob": y.mean(0, keepdims=True)}
    for layer in range(layers):
        w |= {f"x{layer}": glorot(embed if layer == 0 else cells, 4 * cells), f"h{layer}": glorot(cells, 4 * cells), f"b{layer}": np.concatenate([np.zeros((1, cells)), np.ones((1, cells)), np.zeros((1, 2 * cells))], 1)}

    def forward(v, z):
        return lstm(z, v, layers) @ v["o"] + v["ob"]

    return train(forward, w, x, y, seed=seed, **options)


def fit_fnn(x, y, hidden: int = 32, seed: int = 42, **options):
    """One hidden layer on all lags."""
    rng = np.random.default_rng(seed)
    n = x.shape[1] * x.shape[2]
    w = {"a": rng.normal(0, n**-0.5, (n, hidden)), "ab": np.zeros((1, hidden)), "o": rng.normal(0, hidden**-0.5, (hidden, y.shape[1])), "ob": y.mean(0, keepdims=True)}
    return train(lambda v, z: (V(z.reshape(len(z), -1)) @ v["a"] + v["ab"]).tanh() @ v["o"] + v["ob"], w, x, y, seed=seed, **options)


def fit_psrnn(x, y, features: int = 24, state: int = 12, ridge: float = 1e-2, seed: int = 42, **options):
    """Predictive-state network: two ridge regressions give the start, gradient steps refine it.

    Stage one predicts features of the coming steps from features of the past; its leading directions
    are the state. Stage two regresses the next state on the product of state and observation.
    """
    rng = np.random.default_rng(seed)
    n, p, c = x.shape
    scale = float(np.median(np.abs(x - x.mean((0, 1))))) or 1.0
    omega, phase = rng.normal(0, 1 / (scale * c**0.5 * 4), (c, features)), rng.uniform(0, 2 * np.pi, features)
    phi = lambda z: np.cos(z @ omega + phase) * (2 / features) ** 0.5
    f = phi(x)
    k = max(1, min(4, p // 3))
    ends = range(k, p - k)
    past = np.concatenate([f[:, t - k : t].reshape(n, -1) for t in ends])
    coming = np.concatenate([f[:, t : t + k].reshape(n, -1) for t in ends])
    solve = lambda a, b: np.linalg.solve(a.T @ a + ridge * np.eye(a.shape[1]), a.T @ b)
    denoised = past @ solve(past, coming)
    basis = np.linalg.svd(denoised - denoised.mean(0), full_matrices=False)[2][:state].T
    state = basis.shape[1]
    q = (denoised @ basis).reshape(len(ends), n, state)
    q /= np.linalg.norm(q, axis=2, keepdims=True) + 1e-8
    before = np.concatenate([(q[i][:, :, None] * f[:, t][:, None, :]).reshape(n, -1) for i, t in enumerate(list(ends)[:-1])])
    update = solve(before, np.concatenate(list(q[1:])))

    def forward(v, z):
        g, s = phi(z), v["q0"] + V(np.zeros((len(z), state)))
        for t in range(z.shape[1]):
            s = (s.outer(V(g[:, t])) @ v["u"]).unit()
        return s @ v["o"] + v["ob"]

    w = {"q0": q[0].mean(0, keepdims=True), "u": update, "o": np.zeros((state, y.shape[1])), "ob": y.mean(0, keepdims=True)}
    s = np.repeat(w["q0"], n, 0)
    for t in range(p):
        s = (s[:, :, None] * f[:, t][:, None, :]).reshape(n, -1) @ update
        s /= np.linalg.norm(s, axis=1, keepdims=True) + 1e-8
    w["o"] = solve(s, y - y.mean(0))
    return train(forward, w, x, y, seed=seed, rate=0.003, **options)


def arma(series: np.ndarray, p: int, q: int, ridge: float = 1e-6):
    """(constant, ar, ma, residuals) by two least squares: a long autoregression gives the shocks."""
    long = min(max(p, q) + 24, max(1, len(series) // 4))
    lags = lambda s, k, n: np.column_stack([s[n - j : len(s) - j] for j in range(1, k + 1)]) if k else np.zeros((len(s) - n, 0))
    a = np.column_stack([np.ones(len(series) - long), lags(series, long, long)])
    e = np.zeros(len(series))
    e[long:] = series[long:] - a @ np.linalg.solve(a.T @ a + ridge * np.eye(a.shape[1]), a.T @ series[long:])
    n = long + max(p, q)
    b = np.column_stack([np.ones(len(series) - n), lags(series, p, n), lags(e, q, n)])
    w = np.linalg.solve(b.T @ b + ridge * np.eye(b.shape[1]), b.T @ series[n:])
    ma = w[p + 1 :]
    size = float(np.abs(ma).sum())  # shocks can only be filtered back if the moving average is invertible
    return w[0], w[1 : p + 1], ma * min(1.0, 0.95 / size) if size else ma, e


def arma_ahead(known: np.ndarray, model, h: int):
    """Value h steps behind the end of ``known`` (or of each of its rows); shocks are filtered along it, later ones are 0."""
    c, ar, ma, _ = model
    values, shocks = list(known.T), [0.0] * known.shape[-1]
    for t in range(max(len(ar), len(ma)), len(values)):
        shock = values[t] - c - sum(a * values[t - 1 - i] for i, a in enumerate(ar)) - sum(m * shocks[t - 1 - i] for i, m in enumerate(ma))
        shocks[t] = np.clip(shock, -1e6, 1e6)
    for _ in range(h):
        values.append(np.clip(c + sum(a * values[-1 - i] for i, a in enumerate(ar)) + sum(m * shocks[-1 - i] for i, m in enumerate(ma)), -1e6, 1e6))
        shocks.append(0.0)
    return values[-1]


FITS = {"lr": fit_lr, "lr_single": fit_lr_single, "kr": fit_kr, "rnn": fit_rnn, "fnn": fit_fnn, "psrnn": fit_psrnn}


def forecast_matrix(counts: np.ndarray, model: str, p: int, h: int, start: int, end: int | None = None, train_steps: int | None = None, season: int = 168) -> tuple[np.ndarray, np.ndarray]:
    """(targets, predictions) for steps start .. end - 1, each made h steps before it, from counts (T, C)."""
    end = len(counts) if end is None else end
    logs = np.log1p(counts)
    targets = np.arange(max(start, p + h - 1), end)
    if model == "naive":
        return targets, counts[targets - h]
    if model == "seasonal":
        back = -(-h // season) * season
        return targets, counts[np.maximum(targets - back, 0)]
    if model == "arma":
        out = np.zeros((len(targets), counts.shape[1]))
        for c in range(counts.shape[1]):
            low = 0 if train_steps is None else max(0, start - train_steps)
            fitted = arma(logs[low:start, c], 2, 1)
            ends = targets - h + 1
            sizes = np.minimum(ends, max(4 * p, 96))
            for size in np.unique(sizes):  # windows of one length go together
                at = np.flatnonzero(sizes == size)
                out[at, c] = arma_ahead(logs[ends[at][:, None] - size + np.arange(size), c], fitted, h)
        return targets, np.maximum(0, np.expm1(np.clip(out, -50, 20)))
    windows = lambda ends: np.stack([logs[e - p + 1 : e + 1] for e in ends])
    low = p - 1 if train_steps is None else max(p - 1, start - train_steps)
    ends = np.arange(low, start - h)
    if len(ends) < 2:
        return targets, counts[targets - h]
    predict = FITS[model](windows(ends), logs[ends + h])
    return targets, np.maximum(0, np.expm1(np.clip(predict(windows(targets - h)), -50, 20)))


#: Most cells of a matrix of steps and modelled clusters, which every task holds.
CELLS = 20_000_000


def matrix_of(series: DataFrame) -> tuple[np.ndarray, list]:
    """(counts by step and cluster, cluster ids) of the modelled clusters; more than CELLS cells are refused before they are read."""
    size = series.agg(F.count_distinct("cluster_id").alias("c"), F.max("t").alias("t")).first()
    if size.c * ((size.t or 0) + 1) > CELLS:
        raise ValueError(f"{size.c} clusters x {size.t + 1} steps: prune the clusters or forecast them in groups")
    pdf = series.select("cluster_id", "t", "n").toPandas().pivot(index="t", columns="cluster_id", values="n").fillna(0).sort_index()
    return pdf.to_numpy(float), list(pdf.columns)


def forecast(series: DataFrame, jobs: list[tuple], season: int = 168) -> DataFrame:
    """(label, model, horizon, t, cluster_id, yhat, actual) for jobs (label, model, p, h, start, end, train_steps).

    ``series``: (cluster_id, t, n) of the modelled clusters, dense steps from 0. Each job is a task of
    its own; the matrix they share is (steps x modelled clusters), small by construction.
    """
    spark = series.sparkSession
    shared = spark.sparkContext.broadcast(matrix_of(series))
    plan = spark.createDataFrame([(i, *j) for i, j in enumerate(jobs)], "job int, label string, model string, p int, h int, start int, stop int, steps int").repartition(len(jobs), "job")

    def run(batches):
        import pandas as pd

        counts, ids = shared.value
        for batch in batches:
            for j in batch.itertuples():
                t, y = forecast_matrix(counts, j.model, j.p, j.h, j.start, j.stop if j.stop > 0 else None, j.steps if j.steps > 0 else None, season)
                yield pd.DataFrame({"label": j.label, "model": j.model, "horizon": np.int32(j.h), "t": np.repeat(t, len(ids)), "cluster_id": np.tile(ids, len(t)), "yhat": y.reshape(-1), "actual": counts[t].reshape(-1)})

    return plan.mapInPandas(run, "label string, model string, horizon int, t long, cluster_id long, yhat double, actual double")


def with_combined(made: DataFrame, gamma: float = GAMMA) -> DataFrame:
    """The forecasts with two more models: ensemble of lr and rnn, and hybrid of that and kr."""
    one = lambda m: made.where(F.col("model") == m)
    ens = ensemble(one("lr"), one("rnn"))
    hyb = hybrid(ens, one("kr"), gamma).drop("source")
    return made.unionByName(ens.withColumn("model", F.lit("ensemble")).select(*made.columns)).unionByName(hyb.withColumn("model", F.lit("hybrid")).select(*made.columns))


def fit_costs(series: DataFrame, models: list[str], p: int, h: int, steps: int) -> DataFrame:
    """(model, seconds, cpu_seconds, bytes): what fitting each model on the first ``steps`` steps takes, a task for each, and the pickled parameters."""
    spark = series.sparkSession
    counts, _ = matrix_of(series.where(F.col("t") < steps))
    shared = spark.sparkContext.broadcast(counts)

    def run(batches):
        import pickle
        import time

        import pandas as pd

        logs = np.log1p(shared.value)
        ends = np.arange(p - 1, len(logs) - h)
        x, y = np.stack([logs[e - p + 1 : e + 1] for e in ends]), logs[ends + h]
        for batch in batches:
            for m in batch["model"]:
                wall, cpu = time.perf_counter(), time.process_time()
                if m == "arma":
                    kept = [arma(logs[:, c], 2, 1)[:3] for c in range(logs.shape[1])]
                else:
                    kept = FITS[m](x, y).kept
                yield pd.DataFrame({"model": [m], "seconds": [time.perf_counter() - wall], "cpu_seconds": [time.process_time() - cpu], "bytes": [len(pickle.dumps(kept))]})

    return spark.createDataFrame([(m,) for m in models], "model string").repartition(len(models), "model").mapInPandas(run, "model string, seconds double, cpu_seconds double, bytes long")
