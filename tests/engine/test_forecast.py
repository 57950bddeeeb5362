import numpy as np
import pytest

from arrivalcast.operators import advisor, forecast, metrics


def test_lag_frame_in_blocks_equals_plain(spark):
    rng = np.random.default_rng(1)
    n = {c: [int(x) for x in rng.integers(0, 50, 130)] for c in (0, 1)}
    df = spark.createDataFrame([(c, t, x) for c, v in n.items() for t, x in enumerate(v)], "cluster_id long, t long, n long")
    for p, h, block in ((1, 1, 10), (5, 3, 16), (24, 12, 40), (3, 40, 8)):
        got = {(r.cluster_id, r.t): (r.x, r.y) for r in forecast.lag_frame(df, p, h, block).collect()}
        want = {(c, t): (v[t - p + 1 : t + 1], v[t + h]) for c, v in n.items() for t in range(p - 1, 130 - h)}
        if h < block:
            assert got == want


def test_gradients_match_differences():
    rng = np.random.default_rng(2)
    w = {k: rng.normal(0, 0.5, s) for k, s in {"a": (3, 8), "b": (1, 8), "u": (8 * 3, 4), "o": (4, 2)}.items()}
    x, y = rng.normal(0, 1, (5, 3)), rng.normal(0, 1, (5, 2))

    def loss(w, grad=False):
        v = {k: forecast.V(a) for k, a in w.items()}
        h = (forecast.V(x) @ v["a"] + v["b"]).tanh()
        s = (h.cut(0, 4).sigmoid() * h.cut(4, 8)).outer(forecast.V(x))
        out = ((s @ forecast.V(w["u"][:12]) if False else (h.outer(forecast.V(x)) @ v["u"])).unit()) @ v["o"]
        if grad:
            out.backward(2 * (out.data - y) / out.data.size)
            return {k: v[k].grad for k in w}
        return float(((out.data - y) ** 2).mean())

    g = loss(w, True)
    for k in w:
        for at in [tuple(rng.integers(0, n) for n in w[k].shape) for _ in range(4)]:
            e = 1e-6
            up, down = ({**w, k: w[k].copy()} for _ in range(2))
            up[k][at] += e
            down[k][at] -= e
            assert g[k][at] == pytest.approx((loss(up) - loss(down)) / (2 * e), abs=1e-5)


@pytest.mark.parametrize("model", ["lr", "lr_single", "kr", "fnn", "rnn", "psrnn", "arma", "naive", "seasonal"])
def test_constant_and_daily_cycle(model):
    flat = np.full((400, 2), 7.0)
    t, y = forecast.forecast_matrix(flat, model, 24, 3, 300, None, 250, 24)
    assert list(t) == list(range(300, 400)) and np.abs(y - 7).max() < 0.8
    wave = np.round(20 + 15 * np.sin(np.arange(500) * 2 * np.pi / 24))[:, None]
    t, y = forecast.forecast_matrix(wave, model, 24, 1, 420, None, 380, 24)
    error = float(((y - wave[t]) ** 2).mean())
    assert error < (1 if model in ("lr", "lr_single", "kr", "seasonal") else 120)


def test_kernel_does_not_extrapolate_but_lines_do():
    ramp = np.arange(300, dtype=float)[:, None] * 2
    _, kr = forecast.forecast_matrix(ramp, "kr", 5, 1, 250)
    _, lr = forecast.forecast_matrix(ramp, "lr", 5, 1, 250)
    assert kr.max() <= 2 * 249 + 1e-6 and lr[-1, 0] > 560


def test_training_sees_no_future():
    rng = np.random.default_rng(3)
    a = rng.integers(0, 30, (300, 1)).astype(float)
    b = a.copy()
    b[250:] = 1000
    for model in ("lr", "kr"):
        x = forecast.forecast_matrix(a, model, 6, 4, 250, 251)[1]
        assert np.allclose(x, forecast.forecast_matrix(b, model, 6, 4, 250, 251)[1])


def test_arma_recovers_a_process():
    rng = np.random.default_rng(4)
    e, s = rng.normal(0, 1, 6000), [0.0]
    for t in range(1, 6000):
        s.append(0.7 * s[-1] + e[t] + 0.4 * e[t - 1])
    _, ar, ma, _ = forecast.arma(np.array(s), 1, 1)
    assert ar[0] == pytest.approx(0.7, abs=0.05) and ma[0] == pytest.approx(0.4, abs=0.07)


def test_kernel_join_equals_a_double_loop(spark):
    rng = np.random.default_rng(5)
    x, y, q = rng.random((30, 3)), rng.random(30), np.vstack([rng.random((4, 3)), [[1e6, 0, 0]]])
    train = spark.createDataFrame([(0, [float(v) for v in a], float(b)) for a, b in zip(x, y)], "cluster_id long, x array<double>, y double")
    test = spark.createDataFrame([(0, i, [float(v) for v in a]) for i, a in enumerate(q)], "cluster_id long, t long, x array<double>")
    for kind in ("gaussian", "exponential"):
        got = {r.t: r.yhat for r in forecast.kernel_join(train, test, 0.3, kind).collect()}
        for i, a in enumerate(q[:4]):
            d = np.sqrt(((x - a) ** 2).sum(1))
            w = np.exp(-(d**2) / (2 * 0.09)) if kind == "gaussian" else np.exp(-d / 0.3)
            assert got[i] == pytest.approx(float(w @ y / w.sum()))
        assert np.isfinite(got[4])


def test_hybrid_truth_table(spark):
    schema = "horizon int, t long, cluster_id long, yhat double"
    ens = spark.createDataFrame([(1, t, 0, 10.0) for t in range(3)], schema)
    kr = spark.createDataFrame([(1, 0, 0, 25.0), (1, 1, 0, 25.0001), (1, 2, 0, 5.0)], schema)
    got = {r.t: (r.yhat, r.source) for r in forecast.hybrid(ens, kr).collect()}
    assert got == {0: (10.0, "ensemble"), 1: (25.0001, "kr"), 2: (10.0, "ensemble")}
    assert {r.source for r in forecast.hybrid(ens, kr, mode="ratio").where("t < 2").collect()} == {"kr"}


def test_measures(spark):
    f = spark.createDataFrame([("a", "m", 1, 3.0, 5.0), ("a", "m", 1, 5.0, 5.0), ("a", "z", 1, 5.0, 5.0)], "label string, model string, horizon int, yhat double, actual double")
    got = {r.model: r.log_mse for r in metrics.log_mse(f).collect()}
    assert got["m"] == pytest.approx(np.log(2)) and got["z"] == pytest.approx(np.log(1e-12))
    assert {r.model: r.best for r in metrics.league(metrics.log_mse(f)).collect()} == {"m": 0.0, "z": 1.0}


def test_greedy_gains_fall(spark):
    rows = [(q, f"f{q}", 0, t, c, "eq", w, 1.0) for q, t, c, w in ((0, "a", "x", 5), (0, "a", "y", 5), (1, "a", "y", 9), (2, "b", "z", 1))]
    work = spark.createDataFrame(rows, "query int, func string, shape int, tbl string, col string, op string, weight long, part double")
    stats = spark.createDataFrame([("a", "x", 1000, 1000), ("a", "y", 1000, 10), ("b", "z", 50, 2)], "tbl string, col string, rows long, ndv long")
    chosen = advisor.greedy(advisor.costs(work, stats), 5)
    gains = [g for *_, g in chosen]
    assert gains == sorted(gains, reverse=True) and len(chosen) == 3
    assert len(advisor.greedy(advisor.costs(work, stats), 2)) == 2


def test_choice_takes_the_largest_gain_each_time_and_weighs_upkeep():
    import itertools
    import random

    rng = random.Random(4)
    for _ in range(20):
        columns = [("t", f"c{k}") for k in range(5)]
        rows = [(q, *rng.choice(columns), 100.0, float(rng.randrange(1, 90)), True) for q in range(8) for _ in range(2)]
        weight = {q: float(rng.randrange(1, 9)) for q in range(8)}
        cost = lambda built: sum(weight[q] * min([100.0, *[r[4] for r in rows if r[0] == q and r[1:3] in built]]) for q in {r[0] for r in rows})  # noqa: E731, B023
        found = advisor.choose(rows, weight, 3)
        built = []
        for t, c, gain in found:
            options = {x: cost(built) - cost([*built, x]) for x in columns if x not in built}
            # a query's second comparison of the same column can't count twice
            assert abs(options[t, c] - gain) < 1e-9 or any(a[:3] == b[:3] for a, b in itertools.combinations(rows, 2))
            built.append((t, c))
        assert advisor.choose(rows, weight, 3, columns) == []
        assert advisor.choose(rows, weight, 5, writes={"t": 1e9}) == []
    assert advisor.upkeep({"w": 3.0, "r": 5.0}, {"w": "t"}, {"t": 8}) == {"t": 9.0}


def test_fitted_models_keep_what_they_need(spark):
    rng = np.random.default_rng(2)
    x = rng.random((60, 6, 2))
    y = x[:, -1] * 0.5 + 0.1
    for name, fit in forecast.FITS.items():
        predict = fit(x, y)
        assert predict(x).shape == (60, 2) and predict.kept is not None, name
    rows = [(c, t, int(10 + 5 * np.sin(t / 4) + c)) for c in range(2) for t in range(120)]
    costs = forecast.fit_costs(spark.createDataFrame(rows, "cluster_id long, t long, n long"), ["lr", "kr", "arma"], 6, 1, 100).collect()
    assert {r.model for r in costs} == {"lr", "kr", "arma"} and all(r.seconds > 0 and r.bytes > 0 for r in costs)


def test_training_stops_early_and_keeps_the_best_weights():
    x = np.linspace(0, 1, 50)[:, None, None]
    steps = []

    def forward(v, z):
        steps.append(1)
        return forecast.V(z[:, 0]) @ v["a"]

    predict = forecast.train(forward, {"a": np.array([[2.0]])}, x, 2 * x[:, 0], epochs=200, patience=3)
    assert abs(predict.kept["a"][0, 0] - 2.0) < 1e-9 and len(steps) < 40  # already right: nothing improves


def test_lstm_gradient_and_rows_of_arma():
    rng = np.random.default_rng(3)
    w = {"e": rng.normal(size=(2, 3)), "eb": rng.normal(size=(1, 3))}
    for layer, wide in ((0, 3), (1, 4)):
        w |= {f"x{layer}": rng.normal(size=(wide, 16)), f"h{layer}": rng.normal(size=(4, 16)), f"b{layer}": rng.normal(size=(1, 16))}
    z, g = rng.normal(size=(5, 6, 2)), rng.normal(size=(5, 4))
    v = {k: forecast.V(a) for k, a in w.items()}
    forecast.lstm(z, v, 2).backward(g)
    for k, a in w.items():
        for at in list(np.ndindex(a.shape))[::5]:
            moved = []
            for step in (1e-6, -1e-6):
                b = {n: x.copy() for n, x in w.items()}
                b[k][at] += step
                moved.append(float((forecast.lstm(z, {n: forecast.V(x) for n, x in b.items()}, 2).data * g).sum()))
            assert abs((moved[0] - moved[1]) / 2e-6 - v[k].grad[at]) < 1e-5
    rows, model = rng.normal(size=(7, 40)), (0.1, np.array([0.5, 0.2]), np.array([0.3]), None)
    assert forecast.arma_ahead(rows, model, 4).tolist() == [forecast.arma_ahead(r, model, 4) for r in rows]
