"""Readers and bindings: given tables as one behaviour log with a fixed schema.

``behavior(user_id, ts, ftype, entity, cnt)`` is what every method reads. Times are TIMESTAMP in UTC
(Parquet holds them without a zone). ``us`` is the same time in microseconds.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

BEHAVIOR = T.StructType([
    T.StructField("user_id", T.LongType()), T.StructField("ts", T.TimestampType()), T.StructField("ftype", T.StringType()),
    T.StructField("entity", T.StringType()), T.StructField("cnt", T.LongType()),
])

#: Feature types in index order, with the dictionary that each shares.
LAYOUT = [
    ("ad_click", "ad"), ("ad_view", "ad"), ("page_view", "page"),
    ("search", "query"), ("organic_click", "query"), ("sponsored_click", "query"),
]


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir.rstrip('/')}/{name}.parquet")


def micros(c: Column | str) -> Column:
    return F.unix_micros(F.col(c) if isinstance(c, str) else c)


def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))


def ad_key() -> Column:
    return F.get_json_object("props", "$.k")


def feature_type(event_type: str = "event_type", event_id: str = "event_id") -> Column:
    """The event log's types read as the six feature types."""
    t = F.col(event_type)
    return (
        F.when(t == "click", "ad_click").when(t == "view", "ad_view").when(t == "signup", "page_view").when(t == "purchase", "search")
        .when((t == "error") & (F.col(event_id) % 2 == 0), "organic_click").when(t == "error", "sponsored_click")
    )


def as_behavior(raw: DataFrame) -> DataFrame:
    """Binding A: the event log; ads and pages are known by ``k``, queries by the whole part of ``value``."""
    ftype = feature_type()
    entity = F.when(ftype.isin("ad_click", "ad_view", "page_view"), ad_key()).otherwise(F.floor("value").cast("string"))
    return raw.select("user_id", "ts", ftype.alias("ftype"), entity.alias("entity"), F.lit(1).cast("bigint").alias("cnt")).where("ftype is not null")


def behavior(spark: SparkSession, sf_dir: str) -> DataFrame:
    return as_behavior(events(spark, sf_dir))


def retail_behavior(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Binding B: order lines as views, returns as clicks, suppliers as pages, part names as queries."""
    line = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey", "l_returnflag", "l_linestatus", "l_discount")
    order = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", F.col("o_orderdate").cast("timestamp").alias("ts"))
    part = table(spark, sf_dir, "part").select("p_partkey", "p_name")
    wide = line.join(order, F.col("l_orderkey") == F.col("o_orderkey")).join(part, F.col("l_partkey") == F.col("p_partkey"))
    ad, name = F.col("l_partkey").cast("string"), F.col("p_name")

    def one(ftype: str, entity: Column, when: Column | None = None) -> Column:
        made = F.struct(F.lit(ftype).alias("ftype"), entity.alias("entity"))
        return made if when is None else F.when(when, made)

    kinds = F.array(
        one("ad_view", ad), one("ad_click", ad, F.col("l_returnflag") == "R"), one("page_view", F.col("l_suppkey").cast("string")), one("search", name),
        one("organic_click", name, F.col("l_linestatus") == "O"), one("sponsored_click", name, F.col("l_discount") >= 0.09),
    )
    rows = wide.select(F.col("o_custkey").alias("user_id"), "ts", F.explode(F.filter(kinds, lambda k: k.isNotNull())).alias("k"))
    return rows.select("user_id", "ts", "k.ftype", "k.entity", F.lit(1).cast("bigint").alias("cnt"))


def taxonomy(spark: SparkSession, sf_dir: str) -> DataFrame:
    """entity -> category and subcategory of an ad, with the indices of its two targets (2 c: clicks, 2 c + 1: views)."""
    part = table(spark, sf_dir, "part").select(F.col("p_partkey").cast("string").alias("entity"), F.col("p_type").alias("category"), F.col("p_brand").alias("subcategory"))
    names = part.select("category").distinct().groupBy().agg(F.array_sort(F.collect_set("category")).alias("names"))  # a handful of categories
    c = (F.array_position("names", F.col("category")) - 1).cast("int")
    return part.join(F.broadcast(names)).select("entity", "category", "subcategory", (c * 2).alias("k_click"), (c * 2 + 1).alias("k_view"))


def tokens(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Binding C: example_id (doc_id), token, cnt of lower-cased letter runs."""
    docs = table(spark, sf_dir, "documents").select("doc_id", F.explode(F.split(F.lower("text"), "[^a-z]+")).alias("token"))
    return docs.where("token <> ''").groupBy("doc_id", "token").agg(F.count("*").alias("cnt"))


def dialogue(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Binding D: words of a conversation with their speaker as feature type and the turn as an integer clock."""
    words = table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", F.explode(F.split(F.lower("text"), "[^a-z]+")).alias("entity"))
    return words.where("entity <> ''").groupBy("conv_id", "turn", F.col("role").alias("ftype"), "entity").agg(F.count("*").alias("cnt"))


def pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Binding E: page_id with host, first path part and language."""
    url = F.col("url")
    return table(spark, sf_dir, "pages").select(
        "page_id", F.regexp_extract(url, r"^[a-z]+://([^/?#]+)", 1).alias("host"), F.regexp_extract(url, r"^[a-z]+://[^/?#]+/([^/?#]*)", 1).alias("head"),
        F.regexp_extract("html", 'lang="([a-z]+)"', 1).alias("lang"),
    )
