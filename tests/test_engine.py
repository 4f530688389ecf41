"""The learner on hand-checked examples, windows against each other, measures on known curves, and baselines."""

import itertools

import numpy as np
import pandas as pd
import pytest
from pyspark.sql import functions as F

from clickbasin.operators import baselines, costs, evaluation, examples, features, init_weights, learner, reduce
from clickbasin.operators.examples import DAY, MINUTE, WindowPlan


@pytest.fixture(scope="module")
def toy(spark):
    x = spark.createDataFrame([(1, 0, 1.0), (1, 1, 2.0), (2, 0, 3.0), (3, 1, 1.0)], "eid bigint, j int, x double").cache()
    y = spark.createDataFrame([(1, 0, 2), (2, 0, 1), (3, 1, 4)], "eid bigint, k int, y bigint").cache()
    return x, y, examples.feature_totals(x).cache(), examples.target_totals(y).cache()


def as_dict(df):
    return {(r["k"], r["j"]): r["w"] for r in df.collect()}


def test_target_start_keeps_totals(toy):
    x, y, u, t = toy
    w = init_weights.init_target(x, y, u, t)
    assert as_dict(w)[(0, 0)] == pytest.approx(5 * 3 / (5 * 4 + 4 * 3))
    assert all(abs(r["gap"]) < 1e-12 for r in init_weights.conservation(w, u, t).collect())
    both = init_weights.init_feature(x, y, u)
    assert all(abs(r["gap"]) < 1e-12 for r in init_weights.conservation(both, u, t).collect())


def test_plans_agree_and_likelihood_grows(toy):
    x, y, u, t = toy
    w = init_weights.init_target(x, y, u, t)
    ex = examples.to_sparse(x, y)
    got = [as_dict(learner.step(x, y, w, u, p, ex)) for p in ("long", "vector", "broadcast")]
    for other in got[1:]:
        assert other.keys() == got[0].keys()
        assert all(other[k] == pytest.approx(v) for k, v in got[0].items())
    m = learner.fit(x, y, ex, max_iter=3, trace=True, plan="long")
    lls = [ll for _, ll in m.history]
    assert all(b >= a - 1e-9 for a, b in itertools.pairwise(lls))


def test_fit_equals_local_numpy(toy):
    x, y, _, _ = toy
    m = learner.fit(x, y, examples.to_sparse(x, y), max_iter=17)
    local = learner.fit_local(x.toPandas(), y.toPandas())
    for (k, j), v in as_dict(m.weights).items():
        assert v == pytest.approx(local[k, j])


def test_bigram_key_round_trip(spark):
    df = spark.createDataFrame([(0, 0), (7, 2**31 - 1), (1000, 5)], "k int, j int").select("k", "j", learner.bigram_key("k", "j").alias("c"))
    assert all(r["k"] == r["a"] and r["j"] == r["b"] for r in df.select("k", "j", learner.key_target("c").alias("a"), learner.key_feature("c").alias("b")).collect())


@pytest.mark.parametrize("half_life", [None, 3 * DAY])
def test_window_methods_agree(spark, half_life):
    plan = WindowPlan(tau0=10 * DAY, step=DAY, target_len=DAY, feature_len=4 * DAY, slides=5, gap=6 * MINUTE)
    edges = [10 * DAY - 6 * MINUTE, 6 * DAY - 6 * MINUTE, 10 * DAY - 6 * MINUTE - 1, 20 * DAY]
    rng = np.random.default_rng(3)
    rows = [(u, int(e), int(j), 1) for u in (1, 2) for e, j in zip(list(rng.integers(5 * DAY, 15 * DAY, 40)) + edges, rng.integers(0, 4, 44), strict=True)]
    enc = spark.createDataFrame(rows, "user_id bigint, us bigint, j int, cnt bigint").cache()
    slides = spark.createDataFrame([(1, 0), (1, 3), (2, 4), (2, 1)], "user_id bigint, win bigint")
    got = [
        {(r["user_id"], r["win"], r["j"]): r["x"] for r in examples.features(enc, plan, slides, m, half_life).collect()}
        for m in ("naive", "explode", "delta", "scan")
    ]
    assert got[0]
    for other in got[1:]:
        assert other.keys() == got[0].keys()
        assert all(other[k] == pytest.approx(v, rel=1e-9) for k, v in got[0].items())


def test_scan_moves_each_pointer_once():
    plan = WindowPlan(tau0=100, step=1, target_len=1, feature_len=10, slides=1000)
    us = np.arange(100)
    _, moves = examples.scan_user(us, us % 3, np.ones(100, np.int64), np.arange(1000), plan, None)
    assert moves <= 2 * len(us)


def test_index_size_and_latency(spark):
    rows = [("ad", f"a{i}", 1) for i in range(4)] + [("page", "p", 1)] + [("query", f"q{i}", 1) for i in range(2)]
    d = features.build_dictionaries(spark.createDataFrame(rows, "etype string, entity string, touch bigint"))
    assert features.feature_dimension(d).first()[0] == 2 * 4 + 1 + 3 * 2 == features.feature_index(d).count()
    assert costs.latency_minutes(WindowPlan(0, MINUTE, 6 * MINUTE, DAY, 1, 6 * MINUTE)) == 9
    assert costs.matrix_bytes(500, 200_000) == 400_000_000
    with pytest.raises(ValueError):
        reduce.check_resolution(7 * MINUTE, WindowPlan(0, DAY, DAY, DAY, 1))


def test_curve_measures(spark):
    rows = [(0, 0.9, 3, 1), (0, 0.5, 1, 1), (0, 0.1, 0, 2)]
    s = spark.createDataFrame(rows, "cat int, score double, clicks bigint, views bigint")
    c = evaluation.roc_curve(s)
    assert evaluation.roc_area(c).first()["area"] == pytest.approx(0.25 * 0.375 + 0.25 * 0.875 + 0.5)
    assert evaluation.relative_precision_at(c, 0.25).first()["precision"] == pytest.approx(3.0)
    flat = evaluation.roc_curve(s.withColumn("score", F.lit(1.0)))
    assert evaluation.roc_area(flat).first()["area"] == pytest.approx(0.5)
    assert evaluation.ctr_lift(c, flat, 0.25).first()["lift"] == pytest.approx(2.0)


def test_signed_least_squares_is_best_of_all_active_sets():
    rng = np.random.default_rng(5)
    for _ in range(20):
        m = rng.normal(size=(30, 5))
        target = m @ rng.normal(size=5) + rng.normal(size=30)
        a, b, sign = m.T @ m, m.T @ target, np.array([0, 1, 1, -1, -1])
        x = baselines.signed_least_squares(a, b, sign)
        best = np.inf
        for keep in itertools.product([0, 1], repeat=4):
            p = np.array([True, *map(bool, keep)])
            z = np.zeros(5)
            z[p] = np.linalg.solve(a[np.ix_(p, p)], b[p])
            if (sign * z >= -1e-12).all():
                best = min(best, z @ a @ z / 2 - b @ z)
        assert (sign * x >= -1e-9).all()
        assert x @ a @ x / 2 - b @ x == pytest.approx(best, rel=1e-6)


def test_planted_signal_is_found(spark):
    rng = np.random.default_rng(9)
    n, m = 400, 6
    X = rng.poisson(1.0, (n, m)) * (rng.random((n, m)) < 0.6)
    w = np.array([0.0, 0.0, 1.5, 0.0, 0.2, 0.0])
    y = rng.poisson(X @ w)
    xs = pd.DataFrame([(i, j, float(X[i, j])) for i in range(n) for j in range(m) if X[i, j]], columns=["eid", "j", "x"])
    ys = pd.DataFrame([(i, 0, int(y[i])) for i in range(n) if y[i]], columns=["eid", "k", "y"])
    got = learner.fit_local(xs, ys, 60)[0]
    assert got.argmax() == 2 and got[2] == pytest.approx(1.5, rel=0.25)


def test_newton_fit_equals_plain_loops_and_keeps_weights_above_zero(spark):
    xs = {(1, 0): 1.0, (1, 1): 2.0, (2, 0): 3.0, (3, 1): 1.0, (4, 0): 40.0}
    ys, w = {(1, 0): 2, (2, 0): 1, (3, 1): 4}, {(k, j): 1.0 + k + j for k in (0, 1) for j in (0, 1)}
    x = spark.createDataFrame([(*k, v) for k, v in xs.items()], "eid bigint, j int, x double")
    y = spark.createDataFrame([(*k, v) for k, v in ys.items()], "eid bigint, k int, y bigint")
    start, u = spark.createDataFrame([(*k, v) for k, v in w.items()], "k int, j int, w double"), examples.feature_totals(x)
    assert 0.0 in as_dict(baselines.newton_diagonal_step(x, y, start, u)).values()
    total = {j: sum(v for (_, f), v in xs.items() if f == j) for j in (0, 1)}
    for _ in range(3):
        mu = {(e, k): sum(w.get((k, j), 0) * v for (i, j), v in xs.items() if i == e) for e, k in ys}
        new = {}
        for k, j in w:
            seen = [(xs[e, j], n, mu[e, c]) for (e, c), n in ys.items() if c == k and (e, j) in xs]
            if hess := sum(n * v * v / m / m for v, n, m in seen):
                new[k, j] = max(w[k, j] + (sum(n * v / m for v, n, m in seen) - total[j]) / hess, 0.1 * w[k, j])
        w = new
    assert all(v > 0 for v in w.values())
    assert as_dict(baselines.newton_fit(x, y, start, u, 3)) == pytest.approx(w)
    lls = [{r["k"]: r["ll"] for r in learner.log_likelihood(x, y, v, u).collect()} for v in (start, baselines.newton_fit(x, y, start, u, 2, (1.0, 0.5, 0.125, 0.0)))]
    assert all(lls[1][k] >= ll - 1e-9 for k, ll in lls[0].items())
