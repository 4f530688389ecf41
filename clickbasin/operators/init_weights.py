"""First weights from co-occurrence counts. Long tables: x (eid, j, x), y (eid, k, y), u (j, u_total), t (k, t_total)."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def cooccurrence(x: DataFrame, y: DataFrame, share: bool = False) -> DataFrame:
    """k, j, b: sums of y x over examples; with ``share`` of y x / s, where s is the example's sum of counts."""
    if share:
        s = x.groupBy("eid").agg(F.sum("x").alias("s")).where("s <> 0")
        x = x.join(s, "eid").select("eid", "j", (F.col("x") / F.col("s")).alias("x"))
    return x.join(y, "eid").groupBy("k", "j").agg(F.sum(F.col("y") * F.col("x")).alias("b"))


def init_feature(x: DataFrame, y: DataFrame, u: DataFrame, variant: str = "both") -> DataFrame:
    """k, j, w. ``global``: b / u; ``example``: sum of y x / s; ``both``: that over u, which keeps the sum of w u at the target's total."""
    b = cooccurrence(x, y, share=variant != "global")
    if variant == "example":
        return b.select("k", "j", F.col("b").alias("w"))
    return b.join(u, "j").select("k", "j", F.try_divide("b", "u_total").alias("w")).where("w is not null")


def init_target(x: DataFrame, y: DataFrame, u: DataFrame, t: DataFrame, share: bool = False) -> DataFrame:
    """k, j, w = b t / sum over j of b u: each target's weights as its share of all it co-occurs with."""
    b = cooccurrence(x, y, share)
    norm = b.join(u, "j").groupBy("k").agg(F.sum(F.col("b") * F.col("u_total")).alias("z"))
    return b.join(norm, "k").join(t, "k").select("k", "j", (F.col("b") * F.col("t_total") / F.col("z")).alias("w")).where("w is not null")


def init_uniform(x: DataFrame, y: DataFrame, u: DataFrame, t: DataFrame) -> DataFrame:
    """Equal weights on each target's co-occurring features, scaled to its total."""
    b = cooccurrence(x, y).join(u, "j")
    norm = b.groupBy("k").agg(F.sum("u_total").alias("z"))
    return b.join(norm, "k").join(t, "k").select("k", "j", (F.col("t_total") / F.col("z")).alias("w"))


def init_random(x: DataFrame, y: DataFrame, u: DataFrame, t: DataFrame, seed: int = 42) -> DataFrame:
    """Hash-random weights in place of equal ones, scaled alike."""
    from .examples import unit_hash

    b = cooccurrence(x, y).join(u, "j").withColumn("r", unit_hash("k", "j", seed=seed) + F.lit(1e-6))
    norm = b.groupBy("k").agg(F.sum(F.col("r") * F.col("u_total")).alias("z"))
    return b.join(norm, "k").join(t, "k").select("k", "j", (F.col("r") * F.col("t_total") / F.col("z")).alias("w"))


def conservation(w: DataFrame, u: DataFrame, t: DataFrame) -> DataFrame:
    """k, total, t_total, gap: the sum of w u should equal the target's total."""
    total = w.join(u, "j").groupBy("k").agg(F.sum(F.col("w") * F.col("u_total")).alias("total"))
    return total.join(t, "k").withColumn("gap", F.col("total") - F.col("t_total"))


def rounded(c: str | Column, digits: int = 6) -> Column:
    return F.round(F.col(c) if isinstance(c, str) else c, digits) + F.lit(0.0)
