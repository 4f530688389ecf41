"""Scores from fitted weights: means, smoothed CTR, incremental updates under decay, and qualification of users."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def predict_means(x: DataFrame, w: DataFrame) -> DataFrame:
    """eid, k, mu for every target that shares a feature with the example."""
    return x.join(w, "j").groupBy("eid", "k").agg(F.sum(F.col("w") * F.col("x")).alias("mu"))


def predict_seen_means(x: DataFrame, w: DataFrame, seen: DataFrame) -> DataFrame:
    """eid, k, mu as ``predict_means``, of only those categories of an example that ``seen`` (eid, cat) names."""
    named = w.withColumn("cat", F.floor(F.col("k") / 2).cast("int"))
    met = x.select("eid", "j", "x").join(seen.select("eid", "cat").distinct(), "eid").join(named, ["j", "cat"])
    return met.groupBy("eid", "k").agg(F.sum(F.col("w") * F.col("x")).alias("mu"))


def population_ctr(y: DataFrame) -> DataFrame:
    """cat, clicks, views, ctr."""
    rows = y.withColumn("cat", F.floor(F.col("k") / 2).cast("int")).groupBy("cat").agg(
        F.sum(F.when(F.col("k") % 2 == 0, F.col("y")).otherwise(0)).alias("clicks"), F.sum(F.when(F.col("k") % 2 == 1, F.col("y")).otherwise(0)).alias("views")
    )
    return rows.withColumn("ctr", F.try_divide("clicks", "views"))


def smoothing_from_population(y: DataFrame, beta: float = 1.0, per_category: bool = True) -> DataFrame:
    """cat, alpha, beta with alpha / beta the population's CTR, of the category or of all."""
    pop = population_ctr(y)
    if not per_category:
        pop = pop.join(F.broadcast(pop.agg((F.sum("clicks") / F.sum("views")).alias("all"))), how="cross").withColumn("ctr", F.col("all"))
    return pop.select("cat", (F.coalesce("ctr", F.lit(0.0)) * beta).alias("alpha"), F.lit(float(beta)).alias("beta"))


def predict_ctr(means: DataFrame, smoothing: DataFrame, examples: DataFrame | None = None) -> DataFrame:
    """eid, cat, mu_click, mu_view, ctr = (mu_click + alpha) / (mu_view + beta).

    With ``examples`` (eid) every example is scored in every category, and one without history gets alpha / beta.
    """
    wide = means.withColumn("cat", F.floor(F.col("k") / 2).cast("int")).groupBy("eid", "cat").agg(
        F.sum(F.when(F.col("k") % 2 == 0, F.col("mu")).otherwise(0.0)).alias("mu_click"), F.sum(F.when(F.col("k") % 2 == 1, F.col("mu")).otherwise(0.0)).alias("mu_view")
    )
    s = F.broadcast(smoothing)  # one row a category
    if examples is None:
        rows = wide.join(s, "cat")
    else:
        grid = examples.select("eid", F.explode(F.array(*[F.lit(r[0]) for r in smoothing.select("cat").orderBy("cat").collect()])).alias("cat"))
        rows = grid.join(wide, ["eid", "cat"], "left").join(s, "cat").fillna(0.0, ["mu_click", "mu_view"])
    return rows.select("eid", "cat", "mu_click", "mu_view", ((F.col("mu_click") + F.col("alpha")) / (F.col("mu_view") + F.col("beta"))).alias("ctr"))


def score_rows(rows: DataFrame, means: DataFrame, smoothing: DataFrame) -> DataFrame:
    """``rows`` (eid, cat, ..) with ctr; one whose example shares no feature with the category's targets gets alpha / beta."""
    wide = means.withColumn("cat", F.floor(F.col("k") / 2).cast("int")).groupBy("eid", "cat").agg(
        F.sum(F.when(F.col("k") % 2 == 0, F.col("mu")).otherwise(0.0)).alias("mu_click"), F.sum(F.when(F.col("k") % 2 == 1, F.col("mu")).otherwise(0.0)).alias("mu_view")
    )
    met = rows.join(wide, ["eid", "cat"], "left").join(F.broadcast(smoothing), "cat", "left").fillna({"mu_click": 0.0, "mu_view": 0.0, "alpha": 0.0, "beta": 1.0})
    return met.withColumn("ctr", (F.col("mu_click") + F.col("alpha")) / (F.col("mu_view") + F.col("beta"))).drop("mu_click", "mu_view", "alpha", "beta")


def _decay(us: Column, half_life_us: float) -> Column:
    return F.pow(F.lit(2.0), us / F.lit(half_life_us))


def online_linear_batch(encoded: DataFrame, w: DataFrame, half_life_us: float, anchor_us: int) -> DataFrame:
    """user_id, k, us, lam: the linear-link score after each event, lam <- lam * decay + w x, as one running sum.

    The sum of w x 2^(t_e) is independent of the order of events, so late ones need no replay; times
    count from ``anchor_us`` to stay in range.
    """
    v = encoded.join(w, "j").groupBy("user_id", "k", "us").agg(F.sum(F.col("w") * F.col("cnt")).alias("dv"))
    run = Window.partitionBy("user_id", "k").orderBy("us").rowsBetween(Window.unboundedPreceding, 0)
    grown = F.sum(F.col("dv") * _decay(F.col("us") - anchor_us, half_life_us)).over(run)
    return v.select("user_id", "k", "us", (grown * _decay(F.lit(anchor_us) - F.col("us"), half_life_us)).alias("lam"))


def online_exp_batch(encoded: DataFrame, w: DataFrame, half_life_us: float, anchor_us: int) -> DataFrame:
    """The exponential-link contrast: the same recurrence on log lam, so each score costs a logarithm and an exponential."""
    return online_linear_batch(encoded, w, half_life_us, anchor_us).withColumn("lam", F.exp("lam"))


def snapshot_scores(scores: DataFrame, at_us: int, half_life_us: float) -> DataFrame:
    """user_id, k, lam at a time: each pair's last score before it, decayed to it."""
    last = scores.where(F.col("us") < at_us).groupBy("user_id", "k").agg(F.max_by("lam", "us").alias("lam"), F.max("us").alias("us"))
    return last.select("user_id", "k", (F.col("lam") * _decay(F.col("us") - at_us, half_life_us)).alias("lam"))


def qualify(scores: DataFrame, thresholds: DataFrame) -> DataFrame:
    """Rows of ``scores`` (.., cat, ctr) above their category's threshold (cat, threshold)."""
    return scores.join(F.broadcast(thresholds), "cat").where("ctr > threshold").drop("threshold")


def threshold_for_reach(curve: DataFrame, reach: float) -> DataFrame:
    """cat, threshold: the lowest score whose reach does not exceed the one wanted."""
    return curve.where(F.col("reach") <= reach).groupBy("cat").agg(F.min("score").alias("threshold"))


def threshold_for_ctr(curve: DataFrame, ctr: float) -> DataFrame:
    """cat, threshold: the lowest score at which the users above it still have the CTR wanted."""
    return curve.where(F.col("cumulative_ctr") >= ctr).groupBy("cat").agg(F.min("score").alias("threshold"))


def top_categories(scores: DataFrame, n: int) -> DataFrame:
    r = F.row_number().over(Window.partitionBy("eid").orderBy(F.desc("ctr"), "cat"))
    return scores.withColumn("rank", r).where(F.col("rank") <= n)


def reach_ctr_tradeoff(curve: DataFrame) -> DataFrame:
    """Adds revenue, the product of reach and CTR at each threshold."""
    return curve.withColumn("revenue", F.col("reach") * F.col("cumulative_ctr"))
