"""Examples from sliding windows: a feature window, a gap and a target window, moved over every user's events.

Slide i has its target in [tau0 + i step, + target_len) and its features in the feature_len before
the gap before that. Closed forms say which slides an event enters and leaves, so no slide is
looped over. ``features`` has four ways to the same counts:

scan     sorts a user's events once and moves pointers; a shared map is subtracted from, decayed and
         added to, and read at the slides that have a target;
delta    each event adds at its first slide and subtracts after its last; running sums give segments
         that join the slides asked for. No Python, two rows an event;
explode  each event is repeated for each of its slides; right for few slides a window;
naive    every event meets every slide, as a check.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, replace

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

DAY = 86_400_000_000
MINUTE = 60_000_000


@dataclass(frozen=True)
class WindowPlan:
    """Sizes in microseconds; ``slides`` target windows from ``tau0`` on, ``step`` apart."""

    tau0: int
    step: int
    target_len: int
    feature_len: int
    slides: int
    gap: int = 0

    @property
    def causal(self) -> bool:
        return self.gap >= 0

    def non_causal(self) -> WindowPlan:
        """Features end where the target ends."""
        return replace(self, gap=-self.target_len)

    def _floor(self, us: Column, shift: int) -> Column:
        d = us + F.lit(shift - self.tau0)
        return ((d - F.pmod(d, F.lit(self.step))) / F.lit(self.step)).cast("bigint")

    def first(self, us: Column) -> Column:
        """First slide that has an event as a feature."""
        return F.greatest(F.lit(0), self._floor(us, self.gap) + 1)

    def last(self, us: Column) -> Column:
        """One past the last slide that has an event as a feature."""
        return F.least(F.lit(self.slides), self._floor(us, self.gap + self.feature_len) + 1)

    def target_first(self, us: Column) -> Column:
        return F.greatest(F.lit(0), self._floor(us, -self.target_len) + 1)

    def target_last(self, us: Column) -> Column:
        return F.least(F.lit(self.slides), self._floor(us, 0) + 1)

    def feature_end(self, win: Column) -> Column:
        return F.lit(self.tau0 - self.gap) + win * F.lit(self.step)

    @property
    def latency_us(self) -> float:
        """Expected time from the last feature to a target: the gap and half a target window."""
        return self.gap + self.target_len / 2


def boundaries(spark: SparkSession, plan: WindowPlan) -> DataFrame:
    """win, feature_lo, feature_hi, target_lo, target_hi."""
    hi = F.lit(plan.tau0) + F.col("id") * F.lit(plan.step)
    return spark.range(plan.slides).select(
        F.col("id").alias("win"), (hi - F.lit(plan.gap + plan.feature_len)).alias("feature_lo"), (hi - F.lit(plan.gap)).alias("feature_hi"),
        hi.alias("target_lo"), (hi + F.lit(plan.target_len)).alias("target_hi"),
    )


def make_targets(behavior: DataFrame, taxonomy: DataFrame, plan: WindowPlan) -> DataFrame:
    """user_id, win, k, y: clicks and views of categorised ads in each target window. ``behavior`` has us."""
    ads = behavior.where(F.col("ftype").isin("ad_click", "ad_view")).join(F.broadcast(taxonomy.select("entity", "k_click", "k_view")), "entity")
    k = F.when(F.col("ftype") == "ad_click", F.col("k_click")).otherwise(F.col("k_view"))
    lo, hi = plan.target_first(F.col("us")), plan.target_last(F.col("us"))
    rows = ads.select("user_id", k.alias("k"), "cnt", lo.alias("lo"), hi.alias("hi")).where("lo < hi")
    return rows.select("user_id", F.explode(F.sequence("lo", F.col("hi") - 1)).alias("win"), "k", "cnt").groupBy("user_id", "win", "k").agg(F.sum("cnt").alias("y"))


def active(targets: DataFrame) -> DataFrame:
    return targets.select("user_id", "win").distinct()


def _decayed(plan: WindowPlan, half_life_us: int | None, us: Column, win: Column) -> Column:
    if half_life_us is None:
        return F.col("cnt").cast("double")
    return F.col("cnt") * F.pow(F.lit(2.0), (us - plan.feature_end(win)) / F.lit(float(half_life_us)))


def features(encoded: DataFrame, plan: WindowPlan, slides: DataFrame | None = None, method: str = "delta", half_life_us: int | None = None) -> DataFrame:
    """user_id, win, j, x of the slides asked for (None: all), from ``encoded`` (user_id, us, j, cnt)."""
    return {"naive": _naive, "explode": _explode, "delta": _delta, "scan": _scan}[method](encoded, plan, slides, half_life_us)


def _naive(encoded, plan, slides, half_life_us):
    b = boundaries(encoded.sparkSession, plan).select("win", "feature_lo", "feature_hi")
    met = encoded.join(F.broadcast(b), (F.col("us") >= F.col("feature_lo")) & (F.col("us") < F.col("feature_hi")))
    met = met if slides is None else met.join(slides, ["user_id", "win"], "left_semi")
    return met.groupBy("user_id", "win", "j").agg(F.sum(_decayed(plan, half_life_us, F.col("us"), F.col("win"))).alias("x"))


def _explode(encoded, plan, slides, half_life_us):
    rows = encoded.withColumn("lo", plan.first(F.col("us"))).withColumn("hi", plan.last(F.col("us"))).where("lo < hi")
    met = rows.withColumn("win", F.explode(F.sequence("lo", F.col("hi") - 1)))
    met = met if slides is None else met.join(slides, ["user_id", "win"], "left_semi")
    return met.groupBy("user_id", "win", "j").agg(F.sum(_decayed(plan, half_life_us, F.col("us"), F.col("win"))).alias("x"))


def _delta(encoded, plan, slides, half_life_us):
    us = F.col("us")
    scaled = F.col("cnt").cast("double") if half_life_us is None else F.col("cnt") * F.pow(F.lit(2.0), (us - F.lit(plan.tau0 - plan.gap)) / F.lit(float(half_life_us)))
    rows = encoded.select("user_id", "j", "cnt", scaled.alias("v"), plan.first(us).alias("lo"), plan.last(us).alias("hi")).where("lo < hi")
    ends = rows.select("user_id", "j", F.explode(F.array(F.struct(F.col("lo").alias("at"), F.col("v").alias("dv"), F.col("cnt").alias("dn")), F.struct(F.col("hi").alias("at"), (-F.col("v")).alias("dv"), (-F.col("cnt")).alias("dn")))).alias("e"))
    steps = ends.groupBy("user_id", "j", F.col("e.at").alias("at")).agg(F.sum("e.dv").alias("dv"), F.sum("e.dn").alias("dn"))
    w = Window.partitionBy("user_id", "j").orderBy("at")
    runs = steps.select(
        "user_id", "j", "at", F.lead("at", 1, plan.slides).over(w).alias("to"),
        F.sum("dv").over(w.rowsBetween(Window.unboundedPreceding, 0)).alias("v"), F.sum("dn").over(w.rowsBetween(Window.unboundedPreceding, 0)).alias("n"),
    ).where("n > 0 and at < to")  # the whole multiplicity says when a feature is gone; its decayed sum may keep a residue
    if slides is None:
        met = runs.withColumn("win", F.explode(F.sequence("at", F.col("to") - 1)))
    else:
        met = runs.join(slides, (runs.user_id == slides.user_id) & (slides.win >= runs["at"]) & (slides.win < runs["to"])).drop(slides.user_id)
    x = F.col("v") if half_life_us is None else F.col("v") * F.pow(F.lit(2.0), (F.lit(plan.tau0 - plan.gap) - plan.feature_end(F.col("win"))) / F.lit(float(half_life_us)))
    return met.select("user_id", "win", "j", x.alias("x"))


def scan_user(us: np.ndarray, j: np.ndarray, cnt: np.ndarray, wins: np.ndarray, plan: WindowPlan, half_life_us: int | None) -> tuple[list, int]:
    """Rows (win, j, x) of one user's slides ``wins`` (ascending) and how often a pointer moved. Events are sorted by time."""
    held: dict[int, float] = {}
    many: dict[int, int] = {}
    enter = leave = moves = 0
    before = None
    out = []
    for win in wins.tolist():
        hi = plan.tau0 + win * plan.step - plan.gap
        lo = hi - plan.feature_len
        if before is not None and half_life_us is not None:
            fade = 2.0 ** ((before - hi) / half_life_us)
            for k in held:
                held[k] *= fade
        while enter < len(us) and us[enter] < hi:
            k, c = int(j[enter]), int(cnt[enter])
            held[k] = held.get(k, 0.0) + c * (1.0 if half_life_us is None else 2.0 ** ((us[enter] - hi) / half_life_us))
            many[k] = many.get(k, 0) + c
            enter += 1
            moves += 1
        while leave < enter and us[leave] < lo:
            k, c = int(j[leave]), int(cnt[leave])
            many[k] -= c
            if many[k]:
                held[k] -= c * (1.0 if half_life_us is None else 2.0 ** ((us[leave] - hi) / half_life_us))
            else:
                del many[k], held[k]
            leave += 1
            moves += 1
        out.extend((win, k, x) for k, x in held.items())
        before = hi
    return out, moves


def _scan(encoded, plan, slides, half_life_us):
    asked = slides.withColumn("us", F.lit(None).cast("bigint")).withColumn("j", F.lit(-1)).withColumn("cnt", F.lit(0).cast("bigint")) if slides is not None else None
    rows = encoded.select("user_id", "us", "j", "cnt", F.lit(None).cast("bigint").alias("win"))
    if asked is not None:
        rows = rows.unionByName(asked.select("user_id", "us", "j", "cnt", F.col("win").cast("bigint").alias("win")))
    all_wins = asked is None

    def user(g: pd.DataFrame) -> pd.DataFrame:
        ev = g[g["win"].isna()].sort_values("us", kind="stable")
        wins = np.arange(plan.slides) if all_wins else np.sort(g["win"].dropna().astype(np.int64).unique())
        got, _ = scan_user(ev["us"].to_numpy(np.int64), ev["j"].to_numpy(np.int64), ev["cnt"].to_numpy(np.int64), wins, plan, half_life_us)
        return pd.DataFrame(got, columns=["win", "j", "x"]).assign(user_id=g["user_id"].iloc[0])[["user_id", "win", "j", "x"]]

    def batches(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        """Users of a partition sorted by user; a user that goes over the end of a batch is carried on."""
        rest = None
        for b in frames:
            b = b if rest is None else pd.concat([rest, b])
            if not len(b):
                continue
            last = b["user_id"].iloc[-1]
            rest = b[b["user_id"] == last]
            done = [user(g) for _, g in b[b["user_id"] != last].groupby("user_id")]
            if done:
                yield pd.concat(done)
        if rest is not None and len(rest):
            yield user(rest)

    return rows.repartition("user_id").sortWithinPartitions("user_id").mapInPandas(batches, "user_id bigint, win bigint, j int, x double")


def with_id(rows: DataFrame, plan: WindowPlan) -> DataFrame:
    """Adds eid, a number of the (user, slide) pair."""
    return rows.withColumn("eid", F.col("user_id") * F.lit(plan.slides) + F.col("win"))


def drop_robots(x: DataFrame, most: int, key: str = "eid") -> DataFrame:
    """Rows of examples with at most ``most`` distinct features."""
    fine = x.groupBy(key).agg(F.count("*").alias("n")).where(F.col("n") <= most).select(key)
    return x.join(fine, key, "left_semi")


def strata(slides: DataFrame, targets: DataFrame) -> DataFrame:
    """user_id, win, stratum of every slide: click, view (only) or negative. Even targets are clicks."""
    seen = targets.groupBy("user_id", "win").agg(F.max((F.col("k") % 2 == 0).cast("int")).alias("c"))
    s = F.when(F.col("c") == 1, "click").when(F.col("c") == 0, "view").otherwise("negative")
    return slides.join(seen, ["user_id", "win"], "left").select("user_id", "win", s.alias("stratum"))


def unit_hash(*parts: str | Column, seed: int = 42) -> Column:
    """A number in [0, 1) from an MD5, which SQL engines can repeat."""
    text = F.concat_ws(":", *[F.col(p).cast("string") if isinstance(p, str) else p for p in parts], F.lit(str(seed)))
    return F.conv(F.substring(F.md5(text.cast("binary")), 1, 8), 16, 10).cast("bigint") / F.lit(float(2**32))


def sample_strata(rows: DataFrame, view: float, negative: float, seed: int = 42, reweight: bool = False) -> DataFrame:
    """Clicks stay; view-only and negative slides stay at their rates. ``reweight`` adds the inverse rate as ``weight``."""
    rate = F.when(F.col("stratum") == "click", 1.0).when(F.col("stratum") == "view", view).otherwise(negative)
    kept = rows.where(unit_hash("user_id", "win", seed=seed) < rate)
    return kept.withColumn("weight", 1 / rate) if reweight else kept


def feature_totals(x: DataFrame) -> DataFrame:
    return x.groupBy("j").agg(F.sum("x").alias("u_total"))


def target_totals(y: DataFrame) -> DataFrame:
    return y.groupBy("k").agg(F.sum("y").alias("t_total"))


def to_sparse(x: DataFrame, y: DataFrame) -> DataFrame:
    """eid with two pairs of equal-length arrays, sorted by index: xi, xv and yi, yv."""
    xs = x.groupBy("eid").agg(F.sort_array(F.collect_list(F.struct("j", "x"))).alias("s")).select("eid", F.col("s.j").alias("xi"), F.col("s.x").alias("xv"))
    ys = y.groupBy("eid").agg(F.sort_array(F.collect_list(F.struct("k", F.col("y").cast("double").alias("y")))).alias("s")).select("eid", F.col("s.k").alias("yi"), F.col("s.y").alias("yv"))
    return xs.join(ys, "eid")


def to_long(examples: DataFrame) -> tuple[DataFrame, DataFrame]:
    x = examples.select("eid", F.inline(F.arrays_zip("xi", "xv"))).toDF("eid", "j", "x")
    return x, examples.select("eid", F.inline(F.arrays_zip("yi", "yv"))).toDF("eid", "k", "y")
