"""Data reduction: projection, counts per period, merging of feeds, user buckets, and reports of volume."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from clickbasin.sources.tables import micros

KEY = ["user_id", "period", "ftype", "entity"]


def project_behavior(raw: DataFrame) -> DataFrame:
    """Only what later stages read, at the first scan."""
    return raw.select("user_id", "ts", "ftype", "entity", "cnt").where("user_id is not null and entity is not null and ftype is not null")


def aggregate_periods(behavior: DataFrame, span_us: int) -> DataFrame:
    """Counts per user, period, feature type and entity; periods are numbered from the epoch. Neither decays nor categorises."""
    us = micros("ts")
    period = ((us - F.pmod(us, F.lit(span_us))) / F.lit(span_us)).cast("bigint")
    return project_behavior(behavior).groupBy("user_id", period.alias("period"), "ftype", "entity").agg(F.sum("cnt").alias("cnt"))


def merge_feeds(*feeds: DataFrame) -> DataFrame:
    """Period counts of several feeds; entries of an equal key become one."""
    out = feeds[0]
    for f in feeds[1:]:
        out = out.unionByName(f)
    return out.groupBy(*KEY).agg(F.sum("cnt").alias("cnt"))


def nested(periods: DataFrame) -> DataFrame:
    """One record per user and period with its sorted list of (ftype, entity, cnt)."""
    return periods.groupBy("user_id", "period").agg(F.sort_array(F.collect_list(F.struct("ftype", "entity", "cnt"))).alias("entries"))


def rollup_periods(periods: DataFrame, factor: int) -> DataFrame:
    """Counts of ``factor`` times longer periods."""
    return periods.groupBy("user_id", F.expr(f"period div {factor}").alias("period"), "ftype", "entity").agg(F.sum("cnt").alias("cnt"))


def check_resolution(span_us: int, plan) -> None:
    """A period must divide the step, the windows and the gap, or boundaries would cut through it."""
    for name in ("step", "target_len", "feature_len", "gap", "tau0"):
        if getattr(plan, name) % span_us:
            raise ValueError(f"a period of {span_us} us does not divide {name}")


def record_length_stats(periods: DataFrame, by: list[str]) -> DataFrame:
    """Records and entries a record, keyed by ``by``: keying by user alone gives fewer, longer records."""
    sizes = periods.groupBy(*by).agg(F.count("*").alias("n"))
    return sizes.agg(F.count("*").alias("records"), F.max("n").alias("longest"), F.sum("n").alias("entries"))


def bucket_of(user: str = "user_id", n: int = 512) -> Column:
    """Hash bucket of a user, from the first 32 bits of its MD5, which SQL engines can repeat."""
    return (F.conv(F.substring(F.md5(F.col(user).cast("string").cast("binary")), 1, 8), 16, 10).cast("bigint") % n).cast("int")


def take_buckets(df: DataFrame, lo: int, hi: int, n: int = 512) -> DataFrame:
    return df.where((bucket_of(n=n) >= lo) & (bucket_of(n=n) < hi))


def bucket_sizes(behavior: DataFrame, n: int = 512) -> DataFrame:
    return behavior.groupBy(bucket_of(n=n).alias("bucket")).agg(F.countDistinct("user_id").alias("users"), F.count("*").alias("events"))


def reduction_report(stages: dict[str, DataFrame]) -> DataFrame:
    """Rows of each stage."""
    out = None
    for name, df in stages.items():
        one = df.agg(F.count("*").alias("n_rows")).select(F.lit(name).alias("stage"), "n_rows")
        out = one if out is None else out.unionByName(one)
    return out
