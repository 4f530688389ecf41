"""The experiment setting and its workloads: data size, features, windows, sampling, latency, starts, links and more."""

from __future__ import annotations

import datetime
from dataclasses import replace
from functools import cached_property

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from clickbasin.operators import baselines, costs, evaluation, examples, features, init_weights, learner, reduce, scoring
from clickbasin.operators.examples import DAY, MINUTE, WindowPlan
from clickbasin.operators.init_weights import rounded
from clickbasin.sources import tables


def at(day: str) -> int:
    return int(datetime.datetime.fromisoformat(day).replace(tzinfo=datetime.UTC).timestamp()) * 1_000_000


PLAN = WindowPlan(tau0=at("2024-01-22"), step=DAY, target_len=DAY, feature_len=21 * DAY, slides=7)
EVAL_DAY = at("2024-01-29")
EVAL = WindowPlan(tau0=EVAL_DAY, step=6 * MINUTE, target_len=6 * MINUTE, feature_len=28 * DAY, slides=240, gap=6 * MINUTE)
NO_GAP = WindowPlan(tau0=EVAL_DAY, step=MINUTE, target_len=MINUTE, feature_len=28 * DAY, slides=1440)
HALF_LIFE = 14 * DAY
THETA = 10
THETAS = {"ad": THETA, "page": THETA, "query": THETA}
with_ = replace


class Setting:
    """One training setting over the event log; each step is made when asked for."""

    def __init__(self, spark: SparkSession, d: str, plan: WindowPlan = PLAN, method: str = "delta", half_life: int | None = None, init: str = "target",
                 thetas: dict | None = None, behavior: DataFrame | None = None, sampling: tuple[float, float] = (1.0, 0.0), robots: int | None = None):
        self.spark, self.d, self.plan, self.method, self.half_life, self.init = spark, d, plan, method, half_life, init
        self.thetas, self.given, self.sampling, self.robots = thetas or THETAS, behavior, sampling, robots

    @cached_property
    def behavior(self) -> DataFrame:
        rows = reduce.project_behavior(tables.behavior(self.spark, self.d)) if self.given is None else self.given
        return rows.withColumn("us", tables.micros("ts"))

    @cached_property
    def index(self) -> DataFrame:
        return features.index_for(self.behavior, self.thetas)

    @cached_property
    def encoded(self) -> DataFrame:
        return features.encode(self.behavior, self.index).select("user_id", "us", "j", "cnt")

    @cached_property
    def targets(self) -> DataFrame:
        return examples.make_targets(self.behavior, tables.taxonomy(self.spark, self.d), self.plan)

    @cached_property
    def strata(self) -> DataFrame:
        wins = examples.boundaries(self.spark, self.plan).select("win")
        grid = self.behavior.select("user_id").distinct().join(F.broadcast(wins), how="cross")
        return examples.strata(grid, self.targets)

    @cached_property
    def slides(self) -> DataFrame:
        view, negative = self.sampling
        if (view, negative) == (1.0, 0.0):
            return examples.active(self.targets)
        return examples.sample_strata(self.strata, view, negative).select("user_id", "win")

    @cached_property
    def x(self) -> DataFrame:
        rows = examples.with_id(examples.features(self.encoded, self.plan, self.slides, self.method, self.half_life), self.plan)
        return rows if self.robots is None else examples.drop_robots(rows, self.robots)

    @cached_property
    def y(self) -> DataFrame:
        rows = self.targets if self.sampling == (1.0, 0.0) else self.targets.join(self.slides, ["user_id", "win"], "left_semi")
        rows = examples.with_id(rows, self.plan).select("eid", "k", "y")
        return rows if self.robots is None else rows.join(self.x.select("eid").distinct(), "eid", "left_semi")

    @cached_property
    def sparse(self) -> DataFrame:
        return examples.to_sparse(self.x, self.y)

    @cached_property
    def u(self) -> DataFrame:
        return examples.feature_totals(self.x)

    @cached_property
    def t(self) -> DataFrame:
        return examples.target_totals(self.y)

    @cached_property
    def w0(self) -> DataFrame:
        return learner.first_weights(self.x, self.y, self.u, self.t, self.init)

    def sharing(self, index: DataFrame, encoded: DataFrame) -> Setting:
        """Takes an index and encoded events made before from the same behaviour and thresholds."""
        self.index, self.encoded = index, encoded
        return self

    def written(self) -> Setting:
        """Index and encoded events, written once for all that reads them."""
        self.index = learner.kept(self.index)
        self.encoded = learner.kept(self.encoded)
        return self

    def held(self) -> Setting:
        """Keeps examples, and the targets that make them, on disk or in memory for several passes."""
        self.targets = self.targets.persist()
        self.x, self.y = self.x.persist(), self.y.persist()
        self.sparse = self.sparse.persist()
        return self

    def released(self) -> None:
        for rows in (self.targets, self.x, self.y, self.sparse):
            rows.unpersist()

    def step(self, plan: str, reg=None) -> DataFrame:
        return learner.step(self.x, self.y, self.w0, self.u, plan, self.sparse if plan != "long" else None, reg)

    def update_parts(self):
        return self.w0, learner.numerators_long(self.x, self.y, self.w0), self.u

    def fitted(self, steps: int, **kw) -> learner.Model:
        self.held()
        try:
            return learner.fit(self.x, self.y, self.sparse, init=self.init, max_iter=steps, **kw)
        finally:
            self.released()

    def ctr(self, w: DataFrame | None = None) -> DataFrame:
        return scoring.predict_ctr(scoring.predict_means(self.x, self.w0 if w is None else w), scoring.smoothing_from_population(self.y))

    def seen(self) -> DataFrame:
        """eid, cat, clicks, views of examples and categories with a click or view."""
        return self.y.withColumn("cat", F.floor(F.col("k") / 2).cast("int")).groupBy("eid", "cat").agg(
            F.sum(F.when(F.col("k") % 2 == 0, F.col("y")).otherwise(0)).alias("clicks"), F.sum(F.when(F.col("k") % 2 == 1, F.col("y")).otherwise(0)).alias("views")
        )

    def labelled(self, w: DataFrame | None = None, smoothing: DataFrame | None = None) -> DataFrame:
        """eid, cat, score, clicks, views of examples and categories with a click or view; without history the score is alpha / beta."""
        seen = self.seen()
        means = scoring.predict_seen_means(self.x, self.w0 if w is None else w, seen)
        rows = scoring.score_rows(seen, means, scoring.smoothing_from_population(self.y) if smoothing is None else smoothing)
        return rows.select("eid", "cat", rounded("ctr", 9).alias("score"), "clicks", "views")

    def curve(self, init: str | None = None) -> DataFrame:
        return evaluation.roc_curve((self if init is None else Setting(self.spark, self.d, self.plan, self.method, self.half_life, init)).labelled())

    def online(self) -> DataFrame:
        return scoring.online_linear_batch(self.encoded, self.w0, HALF_LIFE, PLAN.tau0)

    def design(self, p: dict) -> DataFrame:
        return baselines.linear_design(self.behavior, self.behavior.where("ftype = 'ad_click'"), self.behavior, p["cut_us"], p["history_us"], p["response_us"])


#: Of 512 user buckets those that are tested where the training buckets vary; the next day's events are no one's training data.
TEST_BUCKETS = (0, 32)
REACH = 0.1


class Trial:
    """What the settings of a workload share: the behaviour, and the evaluation day with its examples, categories seen and linear baseline. Each is written once."""

    def __init__(self, spark: SparkSession, d: str, plan: WindowPlan = EVAL, buckets: tuple[int, int] | None = None, half_life: int = HALF_LIFE, like: Trial | None = None):
        self.spark, self.d, self.plan, self.buckets, self.half_life = spark, d, plan, buckets, half_life
        if like is not None:
            self.behavior, self.base = like.behavior, like.base
        self.made: list[tuple[DataFrame, DataFrame]] = []

    @cached_property
    def behavior(self) -> DataFrame:
        return learner.kept(reduce.project_behavior(tables.behavior(self.spark, self.d)))

    @cached_property
    def base(self) -> DataFrame:
        """user_id, cat, score of the linear baseline on the evaluation day, fitted on the day before."""
        b = self.behavior.withColumn("us", tables.micros("ts"))
        return learner.kept(baselines.linear_clickability(b, tables.taxonomy(self.spark, self.d), EVAL_DAY - DAY, EVAL_DAY))

    @cached_property
    def tested(self) -> DataFrame:
        return self.behavior if self.buckets is None else reduce.take_buckets(self.behavior, *self.buckets)

    @cached_property
    def targets(self) -> DataFrame:
        return learner.kept(Setting(self.spark, self.d, self.plan, behavior=self.tested).targets)

    @cached_property
    def linear(self) -> DataFrame:
        """The baseline's curve over the examples of the day."""
        seen = self.setting().seen().withColumn("user_id", F.floor(F.col("eid") / self.plan.slides))
        return learner.kept(evaluation.roc_curve(seen.join(self.base, ["user_id", "cat"], "left").fillna(0.0, ["score"])))

    def setting(self) -> Setting:
        out = Setting(self.spark, self.d, self.plan, half_life=self.half_life, behavior=self.tested)
        out.targets = self.targets
        return out

    def train(self, plan: WindowPlan = PLAN, **kw) -> Setting:
        return Setting(self.spark, self.d, plan, **{"behavior": self.behavior, "half_life": self.half_life} | kw)

    def examples(self, index: DataFrame, encoded: DataFrame | None = None) -> Setting:
        """The day's examples by an index, written once for all settings that share it; ``encoded``: the tested behaviour by that index, if made."""
        known = [x for i, x in self.made if i is index]
        out = self.setting()
        out.index = index
        if encoded is not None:
            out.encoded = encoded
        out.x = known[0] if known else learner.kept(out.x)
        self.made = [(index, out.x)]
        return out

    def curve(self, train: Setting, model: learner.Model) -> DataFrame:
        """The model's curve over the examples of the evaluation day."""
        test = self.examples(train.index, train.encoded if train.given is self.tested else None)
        population = scoring.smoothing_from_population(model.target_totals.withColumnRenamed("t_total", "y"))
        return learner.kept(evaluation.roc_curve(test.labelled(model.weights, population)))


def evaluate(train: Setting, trial: Trial, steps: int = 17) -> dict:
    """Fits, then scores the evaluation day: examples, ROC area by clicks, CTR lift over the linear baseline by views, seconds to make examples and to fit."""
    generate, n = costs.timed(lambda: train.held().sparse.count())
    seconds, model = costs.timed(lambda: train.fitted(steps))
    own = trial.curve(train, model)
    report = evaluation.weighted_report(evaluation.roc_area(own), evaluation.ctr_lift(own, trial.linear, REACH), own).first()
    none = float("nan")
    return {"n_examples": n, "roc": none if report["roc"] is None else float(report["roc"]), "lift": none if report["lift"] is None else float(report["lift"]), "generate_seconds": generate, "seconds": seconds}


def _table(spark: SparkSession, rows: list[dict]) -> DataFrame:
    from pyspark.sql import Row

    return spark.createDataFrame([Row(**r) for r in rows])


def data_size(spark, d):
    """Nested prefixes of the user buckets, tested on the same 32 buckets of the next day.

    One user is enough to put an entity into the index, so that of all users has every feature of each prefix and of the tested users, who are
    in all prefixes; only the numbers of features are others. A feature that no example of a prefix has gets no weight.
    """
    out, trial, thetas = [], Trial(spark, d, buckets=TEST_BUCKETS), dict.fromkeys(THETAS, 1)
    trial.behavior = learner.kept(reduce.project_behavior(tables.behavior(spark, d)).withColumn("bucket", reduce.bucket_of()))
    touch = learner.kept(features.touch_counts(trial.behavior))
    index = learner.kept(features.feature_index(features.build_dictionaries(features.select_by_threshold(touch, thetas))))
    encoded = learner.kept(features.encode(trial.train().behavior, index).select("user_id", "us", "j", "cnt", "bucket"))

    def part(rows: DataFrame, lo: int, hi: int) -> DataFrame:
        return rows.where((F.col("bucket") >= lo) & (F.col("bucket") < hi)).drop("bucket")

    trial.tested = part(trial.behavior, *TEST_BUCKETS)
    trial.examples(index, part(encoded, *TEST_BUCKETS))
    for n in (32, 64, 128, 256, 512):
        s = trial.train(behavior=part(trial.behavior, 0, n), thetas=thetas).sharing(index, part(encoded, 0, n))
        out.append({"buckets": n} | evaluate(s, trial))
    return _table(spark, out)


def local_trainer(spark, d):
    """The non-parallel trainer, in one task, on one weekly window against the engine's fit: seconds, and the largest difference of weights."""
    s = Setting(spark, d, with_(PLAN, step=7 * DAY, target_len=7 * DAY, slides=1)).held()
    a, w = costs.timed(lambda: learner.kept(learner.fit_in_one_task(s.x, s.y)))
    b, m = costs.timed(lambda: s.fitted(17))
    both = m.weights.join(w.withColumnRenamed("w", "own"), ["k", "j"], "left")
    gap = both.agg(F.max(F.abs(F.coalesce("own", F.lit(0.0)) - F.col("w")))).first()[0]
    return _table(spark, [{"local_seconds": a, "engine_seconds": b, "largest_gap": float("nan") if gap is None else gap}])


def feature_dimension(spark, d):
    out, trial = [], Trial(spark, d)
    touch = learner.kept(features.touch_counts(trial.behavior))
    for ad, page in ((1, 1), (15, 10), (25, 15), (30, 20), (35, 25)):
        thetas = {"ad": ad, "page": page, "query": THETA}
        s = trial.train(thetas=thetas)
        s.index = features.feature_index(features.build_dictionaries(features.select_by_threshold(touch, thetas)))
        out.append({"ad": ad, "page": page, "m": s.written().index.count()} | evaluate(s, trial))
    return _table(spark, out)


def window_size(spark, d):
    out, trial = [], Trial(spark, d)
    one = trial.train().written()
    for name, size, n in (("15min", 15 * MINUTE, 672), ("1h", 60 * MINUTE, 168), ("1d", DAY, 7), ("1w", 7 * DAY, 1)):
        s = trial.train(with_(PLAN, step=size, target_len=size, slides=n)).sharing(one.index, one.encoded)
        out.append({"window": name} | evaluate(s, trial))
    return _table(spark, out)


def sampling(spark, d):
    """Rates of negative and of view-only examples; ``strata`` says how many examples of each kind there are."""
    out, trial = [], Trial(spark, d)
    one = trial.train().written()
    one.targets = learner.kept(one.targets)
    one.strata = learner.kept(one.strata)
    sizes = {r["stratum"]: r["n"] for r in one.strata.groupBy("stratum").agg(F.count("*").alias("n")).collect()}  # three numbers
    for negative, view in ((0.0, 1.0), (0.2, 1.0), (0.5, 1.0), (1.0, 1.0), (0.0, 0.5), (0.0, 0.2), (0.0, 0.0)):
        s = trial.train(sampling=(view, negative)).sharing(one.index, one.encoded)
        s.targets, s.strata = one.targets, one.strata
        out.append({"negative": negative, "view": view, "strata": str(sorted(sizes.items()))} | evaluate(s, trial))
    return _table(spark, out)


def latency(spark, d):
    trial = Trial(spark, d)
    s = trial.train().written()
    days = [("gap", trial), ("no_gap", Trial(spark, d, NO_GAP, like=trial))]
    return _table(spark, [{"setting": n, "latency_minutes": costs.latency_minutes(t.plan)} | evaluate(s, t) for n, t in days])


def latency_curve(spark, d):
    """setting, reach, recall of the category with most clicks on the evaluation day, with and without the gap."""
    trial, out = Trial(spark, d), None
    s = trial.train().written()
    model = s.fitted(17)
    for name, t in (("gap", trial), ("no_gap", Trial(spark, d, NO_GAP, like=trial))):
        own = t.curve(s, model)
        most = own.groupBy("cat").agg(F.max("clicks").alias("c")).orderBy(F.desc("c"), "cat").limit(1)
        one = own.join(F.broadcast(most), "cat", "left_semi").select(F.lit(name).alias("setting"), "cat", "reach", "recall")
        out = one if out is None else out.unionByName(one)
    return out


def against_linear(spark, d):
    """cat, areas of the model and of the linear baseline, and the CTR lift at a tenth of the views."""
    trial = Trial(spark, d)
    s = trial.train().written()
    own, linear = trial.curve(s, s.fitted(17)), trial.linear
    rows = evaluation.roc_area(own).withColumnRenamed("area", "model_area").join(evaluation.roc_area(linear).withColumnRenamed("area", "linear_area"), "cat")
    return rows.join(evaluation.ctr_lift(own, linear, REACH), "cat", "left")


def links(spark, d):
    """ROC area of Poisson regressions on a user's intensities in a category, with an identity and with an exponential link."""
    b = reduce.project_behavior(tables.behavior(spark, d)).withColumn("us", tables.micros("ts"))
    designs = [learner.kept(baselines.category_design(b, tables.taxonomy(spark, d), **baselines.plan_long(cut))) for cut in (EVAL_DAY - DAY, EVAL_DAY)]
    cols, out = [f"n_{f}" for f in baselines.FTYPES], []
    for link in ("identity", "log"):
        seconds, fit = costs.timed(lambda link=link: baselines.log_link(designs[0].withColumn("y", F.col("y") + F.lit(1e-3)), cols, "y", link))
        score = F.lit(float(fit.intercept))
        for c, w in zip(cols, fit.coefficients, strict=True):
            score = score + F.lit(float(w)) * F.col(c)
        rows = designs[1].select(F.lit(0).alias("cat"), (F.exp(score) if link == "log" else score).alias("score"), F.col("y").alias("clicks"), (1 - F.col("y")).alias("views"))
        area = evaluation.roc_area(evaluation.roc_curve(rows)).first()
        out.append({"link": link, "area": float("nan") if area is None or area["area"] is None else float(area["area"]), "seconds": seconds})
    return _table(spark, out)


def starts(spark, d):
    """Log-likelihood at the start and after steps, for each first weighting."""
    out, one = [], Setting(spark, d)
    one.x, one.y = learner.kept(one.x), learner.kept(one.y)
    one.sparse = learner.kept(one.sparse)
    for init in ("target", "feature", "feature_global", "feature_example", "uniform", "random"):
        m = learner.fit(one.x, one.y, one.sparse, init=init, max_iter=17, trace=True)
        out.append({"init": init} | {f"ll{n}": ll for n, ll in m.history})
    return _table(spark, out)


def sparseness(spark, d):
    s = Setting(spark, d, half_life=HALF_LIFE)
    m, n = s.fitted(17), s.index.count()
    w = costs.sparseness_weights(m.weights, n).agg(F.avg("eta").alias("e"), F.avg((F.col("eta") <= 0.5).cast("double")).alias("h")).first()
    return _table(spark, [{"weights_eta": w["e"], "half_or_less": w["h"], "examples_eta": costs.sparseness_examples(s.x, n).first()[0], "matrix_bytes": costs.matrix_bytes(12, n)}])


def many_targets(spark, d):
    """Targets by brand, and by category and brand, in one batch."""
    out = []
    b = tables.taxonomy(spark, d)
    log = learner.kept(reduce.project_behavior(tables.behavior(spark, d)))
    one = Setting(spark, d, behavior=log).written()
    for name, level in (("category", "category"), ("brand", "subcategory"), ("both", None)):
        label = F.concat_ws("/", "category", "subcategory") if level is None else F.col(level)
        code = features.F.dense_rank().over(features.Window.orderBy("label")) - 1  # a few hundred labels
        codes = b.select(label.alias("label")).distinct().withColumn("c", code)
        tax = b.withColumn("label", label).join(F.broadcast(codes), "label").select("entity", (2 * F.col("c")).alias("k_click"), (2 * F.col("c") + 1).alias("k_view"))
        s = Setting(spark, d, behavior=log).sharing(one.index, one.encoded)
        s.targets = learner.kept(examples.make_targets(s.behavior, learner.kept(tax), s.plan))
        seconds, m = costs.timed(lambda s=s: s.fitted(17))
        out.append({"level": name, "targets": m.target_totals.count(), "weights": m.weights.count(), "seconds": seconds})
    return _table(spark, out)


def load_balance(spark, d):
    s = Setting(spark, d)
    return costs.load_skew(s.x, s.y)


def reduction_chain(spark, d):
    s = Setting(spark, d)
    return reduce.reduction_report({"raw": tables.events(spark, d), "behavior": s.behavior, "hourly": reduce.aggregate_periods(s.behavior, 60 * MINUTE), "encoded": s.encoded, "examples": s.slides})


def causality(spark, d):
    trial = Trial(spark, d)
    one = trial.train().written()
    return _table(spark, [{"training": n} | evaluate(trial.train(p).sharing(one.index, one.encoded), trial) for n, p in (("causal", PLAN), ("non_causal", PLAN.non_causal()))])


def selection(spark, d):
    """Overlap of the forty best entities of a type by users, by events and by information."""
    b = reduce.project_behavior(tables.behavior(spark, d))
    clicks = b.where("ftype = 'ad_click'")
    by = {"users": features.select_top_n(features.touch_counts(b), 40), "events": features.select_top_n(features.touch_counts(b, "event"), 40), "information": features.select_by_mi(b, clicks, b, 40)}
    out = None
    for n, df in by.items():
        one = df.join(by["users"].select("etype", "entity"), ["etype", "entity"], "left_semi").groupBy("etype").agg(F.count("*").alias("shared")).withColumn("criterion", F.lit(n))
        out = one if out is None else out.unionByName(one)
    return out


def retail(spark, d):
    """Returns among order lines, by month: the binding whose CTR is a true ratio."""
    plan = WindowPlan(tau0=at("2000-01-01"), step=30 * DAY, target_len=30 * DAY, feature_len=1095 * DAY, slides=12)
    b = tables.retail_behavior(spark, d)
    s = Setting(spark, d, plan, behavior=b, thetas={"ad": 2, "page": 2, "query": 2})
    return scoring.population_ctr(s.y)


def replay(spark, d):
    """Online scores at the end of the log against a recomputation from all events."""
    s = Setting(spark, d).held()
    w = s.fitted(17).weights
    end = EVAL_DAY + DAY
    a = scoring.snapshot_scores(scoring.online_linear_batch(s.encoded, w, HALF_LIFE, PLAN.tau0), end, HALF_LIFE)
    fade = F.pow(F.lit(2.0), (F.col("us") - end) / float(HALF_LIFE))
    b = s.encoded.where(F.col("us") < end).join(w, "j").groupBy("user_id", "k").agg(F.sum(F.col("w") * F.col("cnt") * fade).alias("full"))
    return a.join(b, ["user_id", "k"]).agg(F.count("*").alias("pairs"), F.max(F.abs(F.col("lam") - F.col("full"))).alias("largest_gap"))


QUERIES = {
    "w1_data_size": data_size, "w2_local_trainer": local_trainer, "w3_feature_dimension": feature_dimension, "w4_window_size": window_size,
    "w5_sampling": sampling, "w6_latency": latency, "w6_latency_curve": latency_curve, "w7_linear": against_linear, "w15_links": links, "w8_starts": starts, "w9_sparseness": sparseness, "w10_many_targets": many_targets,
    "w11_load_balance": load_balance, "w12_reduction": reduction_chain, "w13_causality": causality, "w14_replay": replay, "w16_selection": selection, "w17_retail": retail,
}
__all__ = ["QUERIES", "Setting", "init_weights"]
