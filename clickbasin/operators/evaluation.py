"""Click-view ROC curves, their area, relative precision, CTR lift at fixed reach, and averages over categories.

Input: (cat, score, clicks, views), one row a scored example and category. Equal scores are one point
of the curve. Views define reach, clicks the recall gained.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def roc_curve(scored: DataFrame, bins: int | None = None) -> DataFrame:
    """cat, score, reach (view recall), recall (click recall), cumulative_ctr, clicks, views at each distinct score.

    ``bins`` rounds scores down to that many levels a unit, so a curve has a bounded number of points; the
    area then changes by half the sum of click and view shares of each level at most.
    """
    s = scored if bins is None else scored.withColumn("score", F.floor(F.col("score") * bins) / bins)
    points = s.groupBy("cat", "score").agg(F.sum("clicks").alias("c"), F.sum("views").alias("v"))
    run = Window.partitionBy("cat").orderBy(F.desc("score")).rowsBetween(Window.unboundedPreceding, 0)
    total = points.groupBy("cat").agg(F.sum("c").alias("tc"), F.sum("v").alias("tv"))
    sums = points.select("cat", "score", F.sum("c").over(run).alias("clicks"), F.sum("v").over(run).alias("views")).join(total, "cat")
    return sums.select(
        "cat", "score", F.try_divide("views", "tv").alias("reach"), F.try_divide("clicks", "tc").alias("recall"),
        F.try_divide("clicks", "views").alias("cumulative_ctr"), "clicks", "views",
    )


def roc_area(curve: DataFrame) -> DataFrame:
    """cat, area by trapezoids from the origin."""
    w = Window.partitionBy("cat").orderBy(F.desc("score"))
    steps = curve.select("cat", "reach", "recall", F.lag("reach", 1, 0.0).over(w).alias("r0"), F.lag("recall", 1, 0.0).over(w).alias("c0"))
    return steps.groupBy("cat").agg(F.sum((F.col("reach") - F.col("r0")) * (F.col("recall") + F.col("c0")) / 2).alias("area"))


def recall_at(curve: DataFrame, reach: float) -> DataFrame:
    """cat, recall at a reach, interpolated between points."""
    w = Window.partitionBy("cat").orderBy(F.desc("score"))
    s = curve.select("cat", "reach", "recall", F.lag("reach", 1, 0.0).over(w).alias("r0"), F.lag("recall", 1, 0.0).over(w).alias("c0"))
    hit = s.where((F.col("r0") < reach) & (F.col("reach") >= reach))
    part = (F.lit(reach) - F.col("r0")) / (F.col("reach") - F.col("r0"))
    return hit.groupBy("cat").agg(F.min(F.col("c0") + part * (F.col("recall") - F.col("c0"))).alias("recall"))


def relative_precision_at(curve: DataFrame, reach: float) -> DataFrame:
    """cat, precision: CTR of the top slice over the population's, which is recall over reach."""
    return recall_at(curve, reach).select("cat", (F.col("recall") / reach).alias("precision"))


def ctr_lift(model: DataFrame, base: DataFrame, reach: float) -> DataFrame:
    """cat, lift of one curve over another at equal reach."""
    a, b = relative_precision_at(model, reach).withColumnRenamed("precision", "pm"), relative_precision_at(base, reach).withColumnRenamed("precision", "pb")
    return a.join(b, "cat").select("cat", (F.try_divide("pm", "pb") - 1).alias("lift"))


def weighted_report(area: DataFrame, lift: DataFrame, curve: DataFrame) -> DataFrame:
    """roc weighted by clicks and lift weighted by views, over categories."""
    mass = curve.groupBy("cat").agg(F.max("clicks").alias("clicks"), F.max("views").alias("views"))
    rows = mass.join(area, "cat", "left").join(lift, "cat", "left")
    return rows.agg(
        F.try_divide(F.sum(F.col("area") * F.col("clicks")), F.sum(F.when(F.col("area").isNotNull(), F.col("clicks")))).alias("roc"),
        F.try_divide(F.sum(F.col("lift") * F.col("views")), F.sum(F.when(F.col("lift").isNotNull(), F.col("views")))).alias("lift"),
    )
