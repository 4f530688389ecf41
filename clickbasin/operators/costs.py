"""Cost measures: work of window maintenance, weight reads, combiner ratios, sparseness, memory, load balance and latency."""

from __future__ import annotations

import time

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .examples import MINUTE, WindowPlan, active, make_targets


def active_examples(behavior: DataFrame, taxonomy: DataFrame, plans: dict[str, WindowPlan]) -> DataFrame:
    """name, n: user-slides with a click or view, for each plan."""
    out = None
    for name, p in plans.items():
        one = active(make_targets(behavior, taxonomy, p)).agg(F.count("*").alias("n")).select(F.lit(name).alias("name"), "n")
        out = one if out is None else out.unionByName(one)
    return out


def scan_cost(encoded: DataFrame, plan: WindowPlan) -> DataFrame:
    """events, moves of pointers (an entering and a leaving one an event, at most), naive touches (slides an event lies in)."""
    us = F.col("us")
    lo, hi = plan.first(us), plan.last(us)
    inside = F.when(hi > lo, hi - lo).otherwise(0)
    rows = encoded.select(inside.alias("n"), F.when(hi > lo, F.when(hi < plan.slides, 2).otherwise(1)).otherwise(0).alias("m"))
    return rows.agg(F.count("*").alias("events"), F.sum("m").alias("moves"), F.sum("n").alias("naive"))


def block_of(eid: Column | str, block: int) -> Column:
    e = F.col(eid) if isinstance(eid, str) else eid
    return F.floor(e / block).cast("bigint")


def weight_reads(y: DataFrame, block: int) -> DataFrame:
    """naive reads (a vector for each active pair) and cached reads (one for each target of a block of examples)."""
    naive = y.agg(F.count("*").alias("naive"))
    cached = y.select(block_of("eid", block).alias("b"), "k").distinct().agg(F.count("*").alias("cached"))
    return naive.join(cached, how="cross")


def combine_ratio(x: DataFrame, y: DataFrame, block: int) -> DataFrame:
    """Bigrams emitted, and those left after adding up within a block."""
    rows = x.select("eid", "j").join(y.select("eid", "k"), "eid").withColumn("b", block_of("eid", block))
    left = rows.select("b", "k", "j").distinct().agg(F.count("*").alias("combined"))
    return rows.agg(F.count("*").alias("emitted")).join(left, how="cross")


def sparseness_weights(w: DataFrame, m: int) -> DataFrame:
    """k, eta: share of zeros in each target's weights."""
    return w.groupBy("k").agg((1 - F.sum((F.col("w") > 0).cast("int")) / F.lit(float(m))).alias("eta"))


def sparseness_examples(x: DataFrame, m: int) -> DataFrame:
    """Mean share of zeros of an example's features."""
    n = x.groupBy("eid").agg(F.count("*").alias("n"))
    return n.agg(F.avg(1 - F.col("n") / F.lit(float(m))).alias("eta"))


def matrix_bytes(targets: int, features: int, width: int = 4) -> int:
    return targets * features * width


def vector_capacity(memory: int, width: int = 4) -> int:
    return memory // width


def memory_model(spark: SparkSession) -> DataFrame:
    """The dense matrix against one vector at a time, for stated sizes."""
    rows = [("matrix_500_x_200k", matrix_bytes(500, 200_000)), ("floats_in_200mb", vector_capacity(200_000_000)), ("vector_150k", matrix_bytes(1, 150_000))]
    return spark.createDataFrame(rows, "what string, n bigint")


def load_skew(x: DataFrame, y: DataFrame) -> DataFrame:
    """by, skew: largest over mean number of bigrams a key, for keys by target, by feature, and by both."""
    rows = x.select("eid", "j").join(y.select("eid", "k"), "eid")
    out = None
    for name, keys in (("k", ["k"]), ("j", ["j"]), ("kj", ["k", "j"])):
        one = rows.groupBy(*keys).agg(F.count("*").alias("n")).agg((F.max("n") / F.avg("n")).alias("skew")).select(F.lit(name).alias("by"), "skew")
        out = one if out is None else out.unionByName(one)
    return out


def latency_minutes(plan: WindowPlan) -> float:
    return plan.latency_us / MINUTE


def timed(work) -> tuple[float, object]:
    began = time.perf_counter()
    out = work()
    return time.perf_counter() - began, out
