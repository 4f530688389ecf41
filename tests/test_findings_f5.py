"""Finding F5 of the third round: prefixes of w1_data_size share one index, and the sums of the linear baseline are small expressions."""

import numpy as np
import pytest

from clickbasin.operators import baselines, reduce
from clickbasin.plans import workloads

SMALL = "/root/testdata/sf0.001"


def test_f5_prefixes_share_one_index(spark, monkeypatch):
    made = []
    monkeypatch.setattr(workloads.features, "touch_counts", lambda *a, f=workloads.features.touch_counts: made.append(1) or f(*a))
    monkeypatch.setattr(workloads, "evaluate", lambda s, *a, **kw: {"events": s.encoded.count()})
    got = [r["events"] for r in workloads.data_size(spark, SMALL).collect()]
    assert len(made) == 1 and got == sorted(got) and got[-1] == workloads.Trial(spark, SMALL).behavior.count()


def test_f5_shared_index_gives_the_results_of_own_ones(spark, monkeypatch):
    d, thetas = "/root/testdata/sf0.01", dict.fromkeys(workloads.THETAS, 1)
    found = {}
    monkeypatch.setattr(workloads, "evaluate", lambda s, t, f=workloads.evaluate: found.setdefault(len(found), f(s, t, steps=3)) if len(found) < 2 else {})
    workloads.data_size(spark, d)
    trial = workloads.Trial(spark, d, buckets=workloads.TEST_BUCKETS)
    s = trial.train(behavior=reduce.take_buckets(trial.behavior, 0, 64), thetas=thetas)
    test = workloads.Setting(spark, d, workloads.EVAL, half_life=workloads.HALF_LIFE, behavior=trial.tested)
    test.index = s.index
    m = s.fitted(3)
    population = workloads.scoring.smoothing_from_population(m.target_totals.withColumnRenamed("t_total", "y"))
    own = workloads.evaluation.roc_curve(test.labelled(m.weights, population))
    want = workloads.evaluation.weighted_report(workloads.evaluation.roc_area(own), workloads.evaluation.ctr_lift(own, trial.linear, workloads.REACH), own).first()
    assert found[1]["n_examples"] == s.sparse.count() > 0
    assert found[1]["roc"] == pytest.approx(want["roc"], nan_ok=True) and found[1]["lift"] == pytest.approx(np.nan if want["lift"] is None else want["lift"], nan_ok=True)


def test_f5_gram_equals_plain_sums_and_is_no_wide_expression(spark):
    rng = np.random.default_rng(3)
    x, cat = rng.integers(0, 5, (50, 13)).astype(float), rng.integers(0, 3, 50)
    design = spark.createDataFrame([(int(c), *map(float, r)) for c, r in zip(cat, x, strict=True)], "cat int, " + ", ".join(f"{n} double" for n in baselines.NAMES[1:])).repartition(4)
    full = np.c_[np.ones(50), x]
    for by, groups in (((), [((), full)]), (("cat",), [((c,), full[cat == c]) for c in range(3)])):
        got = baselines.gram(design, by)
        assert got.columns == [*by, "a", "b", "s"]
        want = {(*k, a, b): g[:, i] @ g[:, j] for k, g in groups for i, a in enumerate(baselines.NAMES) for j, b in enumerate(baselines.NAMES) if i <= j}
        assert {tuple(r)[:-1]: r["s"] for r in got.collect()} == want
        assert got._jdf.queryExecution().executedPlan().toString().count("sum(") < 10
