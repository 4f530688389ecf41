"""Findings of the third round: fits of few jobs, workloads that make what they share once, and results that stay off the driver."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from clickbasin.operators import examples, learner, scoring
from clickbasin.plans import workloads
from clickbasin.streaming import online

SMALL = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def rows(spark):
    rng = np.random.default_rng(1)
    x = [(e, int(j), float(v)) for e in range(60) for j, v in zip(rng.choice(20, 6, False), rng.integers(1, 5, 6), strict=True)]
    y = [(e, int(k), int(v)) for e in range(62) for k, v in zip(rng.choice(4, 2, False), rng.integers(0, 4, 2), strict=True)]
    return spark.createDataFrame(x, "eid bigint, j int, x double").cache(), spark.createDataFrame(y, "eid bigint, k int, y bigint").cache()


def jobs(spark, name, run):
    sc = spark.sparkContext
    sc.setJobGroup(name, name)
    out = run()
    sc.setJobGroup("other", "other")
    return out, len(sc.statusTracker().getJobIdsForGroup(name))


def cells(w):
    return {(r["k"], r["j"]): r["w"] for r in w.collect() if r["w"]}


def test_f2_a_small_fit_takes_no_job_a_step(spark, rows):
    x, y = rows
    ex = examples.to_sparse(x, y).cache()
    ex.count()
    learner.fit(x, y, ex, max_iter=3)
    few, n = jobs(spark, "f2-few", lambda: learner.fit(x, y, ex, max_iter=3))
    many, n_many = jobs(spark, "f2-many", lambda: learner.fit(x, y, ex, max_iter=30))
    assert n == n_many
    assert cells(few.weights).keys() >= cells(many.weights).keys()


@pytest.mark.parametrize("most", [8_000_000, 0])
def test_f2_packed_steps_equal_relational_ones(spark, rows, monkeypatch, most):
    x, y = rows
    ex = examples.to_sparse(x, y).repartition(3)
    monkeypatch.setattr(learner, "ONE_TASK", most)
    got, want = cells(learner.fit(x, y, ex, max_iter=4).weights), cells(learner.fit(x, y, ex, max_iter=4, plan="long").weights)
    assert got.keys() == want.keys()
    assert all(got[c] == pytest.approx(want[c]) for c in want)


def test_f4_traced_fit_takes_no_job_a_step(spark, rows):
    x, y = rows
    ex = examples.to_sparse(x, y).cache()
    ex.count()
    learner.fit(x, y, ex, max_iter=3, trace=True)
    few, n = jobs(spark, "f4-few", lambda: learner.fit(x, y, ex, max_iter=3, trace=True))
    many, n_many = jobs(spark, "f4-many", lambda: learner.fit(x, y, ex, max_iter=30, trace=True))
    assert n == n_many and [s for s, _ in many.history] == list(range(31))
    assert np.array(many.history[:4]) == pytest.approx(np.array(few.history))


@pytest.mark.parametrize("most", [8_000_000, 0])
@pytest.mark.parametrize("init", ["target", "feature_example", "random"])
def test_f4_trace_equals_relational_one(rows, monkeypatch, most, init):
    x, y = rows
    ex = examples.to_sparse(x, y)
    monkeypatch.setattr(learner, "ONE_TASK", most)
    got, want = (learner.fit(x, y, ex, init=init, max_iter=2, trace=True, plan=p).history for p in ("auto", "long"))
    assert np.array(got) == pytest.approx(np.array(want))


@pytest.fixture(scope="module")
def trial(spark):
    return workloads.Trial(spark, SMALL)


def train(trial):
    return trial.train(thetas=dict.fromkeys(workloads.THETAS, 2))


def test_f3_settings_share_the_evaluation_day(spark, trial, monkeypatch):
    made = []
    monkeypatch.setattr(workloads.baselines, "linear_clickability", lambda b, *a, f=workloads.baselines.linear_clickability: made.append(1) or f(b, *a))
    one = train(trial).written()
    got = [workloads.evaluate(train(trial).sharing(one.index, one.encoded), trial, steps=2) for _ in range(2)]
    assert len(made) == 1
    assert got[0]["n_examples"] == got[1]["n_examples"] > 0
    assert trial.examples(one.index, one.encoded).x is trial.examples(one.index, one.encoded).x


def test_f3_means_of_seen_categories_equal_those_of_all(trial):
    s = train(trial)
    seen, every = s.seen(), scoring.predict_means(s.x, s.w0)
    want = every.withColumn("cat", F.floor(F.col("k") / 2).cast("int")).join(seen.select("eid", "cat"), ["eid", "cat"], "left_semi")
    got, want = ({(r["eid"], r["k"]): r["mu"] for r in df.collect()} for df in (scoring.predict_seen_means(s.x, s.w0, seen), want))
    assert got and got == pytest.approx(want)


@pytest.fixture
def indexed(monkeypatch):
    """How often users are counted, while nothing is fitted."""
    made = []
    monkeypatch.setattr(workloads.features, "touch_counts", lambda *a, f=workloads.features.touch_counts: made.append(1) or f(*a))
    monkeypatch.setattr(workloads, "evaluate", lambda s, *a, **kw: {"same": s.encoded is not None})
    return made


def test_f6_window_sizes_share_index_and_encoded_events(spark, indexed):
    assert workloads.window_size(spark, SMALL).count() == 4 and len(indexed) == 1


def test_f9_sampling_rates_share_index_and_encoded_events(spark, indexed):
    assert workloads.sampling(spark, SMALL).count() == 7 and len(indexed) == 1


def test_f8_local_trainer_takes_no_rows_to_the_driver(spark, rows, monkeypatch):
    x, y = rows
    want = learner.fit_local(x.toPandas(), y.toPandas())
    got = cells(learner.fit_in_one_task(x, y, chunk_bytes=400))
    assert len(got) == (want != 0).sum() and all(v == pytest.approx(want[c]) for c, v in got.items())
    monkeypatch.setattr(learner, "fit_local", None)
    assert workloads.local_trainer(spark, SMALL.replace("0.001", "0.01")).first()["largest_gap"] < 1e-9


def test_f7_appended_rows_stay_off_the_driver(spark, tmp_path):
    spark.range(100).withColumn("ts", F.current_timestamp()).write.parquet(str(tmp_path / "in"))
    src = spark.readStream.schema("id bigint, ts timestamp").parquet(str(tmp_path / "in"))
    got = online.run_to_end(online.without_repeats(src.union(src), "id"), "f7_sink", str(tmp_path / "checkpoint"))
    assert got.inputFiles() and sorted(r["id"] for r in got.collect()) == list(range(100))


def test_f5_data_sizes_read_the_log_once(spark, indexed, monkeypatch):
    read = []
    monkeypatch.setattr(workloads.tables, "behavior", lambda *a, f=workloads.tables.behavior: read.append(1) or f(*a))
    assert workloads.data_size(spark, SMALL).count() == 5 and len(read) == 1
