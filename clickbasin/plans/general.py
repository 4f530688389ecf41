"""Operators around the methods, each with its SQL: joins, grouping sets, windows, sessions, sets, strings, and streams."""

from __future__ import annotations

import tempfile

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from clickbasin.operators.examples import DAY, MINUTE
from clickbasin.sources import tables

QUERIES: dict = {}
SQL: dict[str, str] = {}


def add(name: str, sql: str | None = None):
    def put(f):
        QUERIES[name] = f
        if sql is not None:
            SQL[name] = sql
        return f

    return put


def _ev(spark, d) -> DataFrame:
    return tables.events(spark, d).withColumn("us", tables.micros("ts"))


@add("op_join_inner", "select p_type, count(*) n from events join part on p_partkey = json_extract_string(props, '$.k')::bigint group by 1")
def _(spark, d):
    part = tables.table(spark, d, "part").select("p_partkey", "p_type")
    return _ev(spark, d).withColumn("k", tables.ad_key().cast("bigint")).join(part, F.col("k") == F.col("p_partkey")).groupBy("p_type").agg(F.count("*").alias("n"))


@add("op_join_left", "select c_custkey, count(event_id) n from customer left join events on user_id = c_custkey group by 1")
def _(spark, d):
    c, e = tables.table(spark, d, "customer").select("c_custkey"), _ev(spark, d).groupBy("user_id").agg(F.count("*").alias("m"))
    return c.join(e, c.c_custkey == e.user_id, "left").select("c_custkey", F.coalesce("m", F.lit(0)).alias("n"))


@add("op_join_anti", "select c_custkey from customer where c_custkey not in (select user_id from events where event_type = 'click')")
def _(spark, d):
    e = _ev(spark, d).where("event_type = 'click'").select("user_id")
    return tables.table(spark, d, "customer").select("c_custkey").join(e, F.col("c_custkey") == F.col("user_id"), "left_anti")


@add("op_join_semi", "select c_custkey from customer where c_custkey in (select user_id from events where event_type = 'click')")
def _(spark, d):
    e = _ev(spark, d).where("event_type = 'click'").select("user_id")
    return tables.table(spark, d, "customer").select("c_custkey").join(e, F.col("c_custkey") == F.col("user_id"), "left_semi")


@add("op_interval_join", f"""select v.user_id, epoch_us(v.ts) view_us, epoch_us(c.ts) click_us from events v join events c on v.user_id = c.user_id and v.event_type = 'view' and c.event_type = 'click'
and epoch_us(c.ts) >= epoch_us(v.ts) and epoch_us(c.ts) <= epoch_us(v.ts) + {720 * MINUTE}""")
def _(spark, d):
    e = _ev(spark, d)
    v = e.where("event_type = 'view'").select("user_id", F.col("us").alias("view_us"))
    c = e.where("event_type = 'click'").select("user_id", F.col("us").alias("click_us"))
    return v.join(c, "user_id").where((F.col("click_us") >= F.col("view_us")) & (F.col("click_us") <= F.col("view_us") + 720 * MINUTE))


@add("op_asof_join", "select c.event_id, epoch_us(v.ts) view_us from (select * from events where event_type = 'click') c asof left join (select * from events where event_type = 'view') v on c.user_id = v.user_id and c.ts >= v.ts")
def _(spark, d):
    e = _ev(spark, d).where("event_type in ('click', 'view')")
    w = Window.partitionBy("user_id").orderBy("us", F.desc("event_type")).rowsBetween(Window.unboundedPreceding, 0)
    last = F.last(F.when(F.col("event_type") == "view", F.col("us")), ignorenulls=True).over(w)
    return e.withColumn("view_us", last).where("event_type = 'click'").select("event_id", "view_us")


@add("op_rollup", "select event_type, c_mktsegment, count(*) n, grouping(event_type, c_mktsegment)::bigint g from events join customer on user_id = c_custkey group by rollup (event_type, c_mktsegment)")
def _(spark, d):
    c = tables.table(spark, d, "customer").select("c_custkey", "c_mktsegment")
    return _ev(spark, d).join(c, F.col("user_id") == F.col("c_custkey")).rollup("event_type", "c_mktsegment").agg(F.count("*").alias("n"), F.grouping_id().cast("bigint").alias("g"))


@add("op_cube", "select event_type, c_mktsegment, count(*) n from events join customer on user_id = c_custkey group by cube (event_type, c_mktsegment)")
def _(spark, d):
    c = tables.table(spark, d, "customer").select("c_custkey", "c_mktsegment")
    return _ev(spark, d).join(c, F.col("user_id") == F.col("c_custkey")).cube("event_type", "c_mktsegment").agg(F.count("*").alias("n"))


@add("op_aggregates", "select event_type, count(*) n, count(distinct user_id) users, round(avg(value), 6) mean6, round(stddev_samp(value), 6) dev6, min_by(user_id, epoch_us(ts)) first_user, count(*) filter (value > 50) high from events group by 1")
def _(spark, d):
    return _ev(spark, d).groupBy("event_type").agg(
        F.count("*").alias("n"), F.countDistinct("user_id").alias("users"), F.round(F.avg("value"), 6).alias("mean6"), F.round(F.stddev_samp("value"), 6).alias("dev6"),
        F.min_by("user_id", "us").alias("first_user"), F.count_if(F.col("value") > 50).alias("high"),
    )


@add("op_percentile", "select event_type, round(quantile_cont(value, 0.9), 6) p90 from events group by 1")
def _(spark, d):
    return _ev(spark, d).groupBy("event_type").agg(F.round(F.percentile("value", 0.9), 6).alias("p90"))


@add("op_pivot", "select user_id, count(*) filter (event_type = 'click') click, count(*) filter (event_type = 'view') \"view\" from events group by 1")
def _(spark, d):
    return _ev(spark, d).groupBy("user_id").pivot("event_type", ["click", "view"]).agg(F.count("event_id")).fillna(0)


@add("op_window_rank", "select event_id, row_number() over w rn, rank() over w rk, ntile(4) over w nt from events window w as (partition by user_id order by ts, event_id)")
def _(spark, d):
    w = Window.partitionBy("user_id").orderBy("us", "event_id")
    return _ev(spark, d).select("event_id", F.row_number().over(w).cast("bigint").alias("rn"), F.rank().over(w).cast("bigint").alias("rk"), F.ntile(4).over(w).cast("bigint").alias("nt"))


@add("op_window_range", f"select event_id, count(*) over (partition by user_id order by epoch_us(ts) range between {7 * DAY} preceding and current row) n from events")
def _(spark, d):
    w = Window.partitionBy("user_id").orderBy("us").rangeBetween(-7 * DAY, 0)
    return _ev(spark, d).select("event_id", F.count("*").over(w).alias("n"))


SESSIONS = f"""with g as (select user_id, epoch_us(ts) us, case when epoch_us(ts) - lag(epoch_us(ts)) over (partition by user_id order by ts) <= {1440 * MINUTE} then 0 else 1 end s from events),
n as (select *, sum(s) over (partition by user_id order by us rows unbounded preceding) sid from g)
select user_id, min(us) start_us, max(us) last_us, count(*) n from n group by user_id, sid"""


@add("op_sessions", SESSIONS)
def _(spark, d):
    w = Window.partitionBy("user_id").orderBy("us")
    gap = F.col("us") - F.lag("us").over(w)
    e = _ev(spark, d).withColumn("s", F.when(gap <= 1440 * MINUTE, 0).otherwise(1))
    e = e.withColumn("sid", F.sum("s").over(w.rowsBetween(Window.unboundedPreceding, 0)))
    return e.groupBy("user_id", "sid").agg(F.min("us").alias("start_us"), F.max("us").alias("last_us"), F.count("*").alias("n")).drop("sid")


@add("op_set_ops", "select user_id from (select user_id from events where event_type = 'click' except select user_id from events where event_type = 'signup') union select user_id from (select user_id from events where value > 99 intersect select user_id from events where value < 1)")
def _(spark, d):
    e = _ev(spark, d)
    u = lambda c: e.where(c).select("user_id")
    return u("event_type = 'click'").subtract(u("event_type = 'signup'")).union(u("value > 99").intersect(u("value < 1"))).distinct()


@add("op_top_per_user", "select user_id, event_id, value from (select *, row_number() over (partition by user_id order by value desc, event_id) r from events) where r <= 3")
def _(spark, d):
    w = Window.partitionBy("user_id").orderBy(F.desc("value"), "event_id")
    return _ev(spark, d).withColumn("r", F.row_number().over(w)).where("r <= 3").select("user_id", "event_id", "value")


@add("op_dates", "select date_trunc('week', ts)::date week_start, count(*) n from events group by 1")
def _(spark, d):
    return _ev(spark, d).groupBy(F.to_date(F.date_trunc("week", "ts")).alias("week_start")).agg(F.count("*").alias("n"))


@add("op_tokens", "select token, sum(cnt)::bigint n, count(*) docs from (select doc_id, token, count(*) cnt from (select doc_id, unnest(regexp_split_to_array(lower(text), '[^a-z]+')) token from documents) where token <> '' group by all) group by 1 having count(*) >= 10")
def _(spark, d):
    return tables.tokens(spark, d).groupBy("token").agg(F.sum("cnt").alias("n"), F.count("*").alias("docs")).where("docs >= 10")


@add("op_dialogue", "select role ftype, count(distinct conv_id) convs, count(*) turns from conversations where length(regexp_replace(lower(text), '[^a-z]', '', 'g')) > 0 group by 1")
def _(spark, d):
    t = tables.dialogue(spark, d)
    return t.groupBy("ftype").agg(F.countDistinct("conv_id").alias("convs"), F.countDistinct("conv_id", "turn").alias("turns"))


@add("op_urls", "select regexp_extract(url, '^[a-z]+://([^/?#]+)', 1) host, count(*) n from pages group by 1")
def _(spark, d):
    return tables.pages(spark, d).groupBy("host").agg(F.count("*").alias("n"))


@add("op_retail_binding", "select 'ad_click' ftype, count(*) n from lineitem where l_returnflag = 'R' union all select 'ad_view', count(*) from lineitem union all select 'page_view', count(*) from lineitem union all select 'search', count(*) from lineitem union all select 'organic_click', count(*) from lineitem where l_linestatus = 'O' union all select 'sponsored_click', count(*) from lineitem where l_discount >= 0.09")
def _(spark, d):
    return tables.retail_behavior(spark, d).groupBy("ftype").agg(F.count("*").alias("n"))


@add("op_join_full", "select coalesce(c_custkey, user_id) user_id, c_custkey is not null known, coalesce(n, 0) n from (select * from customer where c_mktsegment = 'BUILDING') full join (select user_id, count(*) n from events where event_type = 'click' group by 1) on c_custkey = user_id")
def _(spark, d):
    c = tables.table(spark, d, "customer").where("c_mktsegment = 'BUILDING'").select("c_custkey")
    e = _ev(spark, d).where("event_type = 'click'").groupBy("user_id").agg(F.count("*").alias("n"))
    return c.join(e, c.c_custkey == e.user_id, "full").select(F.coalesce("c_custkey", "user_id").alias("user_id"), F.col("c_custkey").isNotNull().alias("known"), F.coalesce("n", F.lit(0)).alias("n"))


@add("op_join_right", "select c_custkey, count(event_id) n from (select * from events where event_type = 'view') right join customer on user_id = c_custkey group by 1")
def _(spark, d):
    e = _ev(spark, d).where("event_type = 'view'").groupBy("user_id").agg(F.count("*").alias("m"))
    return e.join(tables.table(spark, d, "customer").select("c_custkey"), F.col("user_id") == F.col("c_custkey"), "right").select("c_custkey", F.coalesce("m", F.lit(0)).alias("n"))


@add("op_self_join", "select a.event_type first_type, b.event_type next_type, count(*) n from (select *, row_number() over (partition by user_id order by ts, event_id) i from events) a join (select *, row_number() over (partition by user_id order by ts, event_id) i from events) b on a.user_id = b.user_id and b.i = a.i + 1 group by all")
def _(spark, d):
    e = _ev(spark, d).withColumn("i", F.row_number().over(Window.partitionBy("user_id").orderBy("us", "event_id"))).select("user_id", "event_type", "i")
    a, b = e.withColumnRenamed("event_type", "first_type"), e.select("user_id", F.col("event_type").alias("next_type"), (F.col("i") - 1).alias("i"))
    return a.join(b, ["user_id", "i"]).groupBy("first_type", "next_type").agg(F.count("*").alias("n"))


@add("op_lateral_join", "select event_id, h from events, lateral (select unnest([1, 24, 168]) h) where value >= h")
def _(spark, d):
    return _ev(spark, d).select("event_id", "value", F.explode(F.array(*map(F.lit, (1, 24, 168)))).alias("h")).where("value >= h").select("event_id", "h")


@add("op_unpivot", "select user_id, kind, n from (select user_id, count(*) filter (event_type = 'click') click, count(*) filter (event_type = 'view') \"view\" from events group by 1) unpivot (n for kind in (click, \"view\"))")
def _(spark, d):
    wide = _ev(spark, d).groupBy("user_id").agg(F.count_if(F.col("event_type") == "click").alias("click"), F.count_if(F.col("event_type") == "view").alias("view"))
    return wide.unpivot("user_id", ["click", "view"], "kind", "n")


@add("op_nulls", "select user_id, count(c) filled, count(*) - count(c) empty, coalesce(max(c), -1) most, coalesce(nullif(user_id % 3, 0), 9) code from (select user_id, case when event_type = 'click' then value end c from events) group by user_id")
def _(spark, d):
    c = F.when(F.col("event_type") == "click", F.col("value"))
    by = _ev(spark, d).groupBy("user_id").agg(F.count(c).alias("filled"), F.count_if(c.isNull()).alias("empty"), F.coalesce(F.max(c), F.lit(-1.0)).alias("most"))
    return by.withColumn("code", F.coalesce(F.nullif(F.col("user_id") % 3, F.lit(0)), F.lit(9)))


@add("op_window_distribution", "select event_id, dense_rank() over w dr, round(percent_rank() over w, 6) pr, round(cume_dist() over w, 6) cd, lead(event_id) over (partition by user_id order by ts, event_id) next_id, first_value(event_id) over (partition by user_id order by ts, event_id) first_id from events window w as (partition by user_id order by event_type)")
def _(spark, d):
    w, t = Window.partitionBy("user_id").orderBy("event_type"), Window.partitionBy("user_id").orderBy("us", "event_id")
    return _ev(spark, d).select(
        "event_id", F.dense_rank().over(w).cast("bigint").alias("dr"), F.round(F.percent_rank().over(w), 6).alias("pr"), F.round(F.cume_dist().over(w), 6).alias("cd"),
        F.lead("event_id").over(t).alias("next_id"), F.first("event_id").over(t).alias("first_id"),
    )


@add("op_sketches")
def _(spark, d):
    return _ev(spark, d).groupBy("event_type").agg(F.approx_count_distinct("user_id").alias("users"), F.percentile_approx("value", 0.5).alias("median"))


# --- streams, run to their end over the table
def _folder(spark, d) -> str:
    """Streams read folders: the events table written as one, to the shared folder if the cluster names one."""
    base = spark.conf.get("spark.checkpoint.dir", None) or tempfile.mkdtemp(prefix="clickbasin-")
    path = f"{base}/stream-{abs(hash((d, tempfile.mktemp())))}"
    tables.table(spark, d, "events").repartition(4).write.parquet(path)
    return path


def _run(spark, d, build, mode: str = "complete") -> DataFrame:
    from clickbasin.streaming import online

    path = _folder(spark, d)
    src = online.event_stream(spark, path, tables.table(spark, d, "events").schema)
    name = f"sink_{abs(hash(path))}"
    return online.run_to_end(build(online, src), name, f"{path}-checkpoint", mode)


@add("s_periods", f"select epoch_us(ts) // {DAY} * {DAY} start_us, user_id, event_type ftype, json_extract_string(props, '$.k') entity, count(*) cnt from events group by all")
def _(spark, d):
    def build(online, src):
        return online.stream_periods(src.select("user_id", "ts", F.col("event_type").alias("ftype"), tables.ad_key().alias("entity"), F.lit(1).cast("bigint").alias("cnt")))

    return _run(spark, d, build)


@add("s_ctr_tumbling", f"select epoch_us(ts) // {DAY} * {DAY} start_us, (epoch_us(ts) // {DAY} + 1) * {DAY} end_us, count(*) filter (event_type = 'click') clicks, count(*) filter (event_type = 'view') views from events group by all")
def _(spark, d):
    return _run(spark, d, lambda online, src: online.stream_ctr(src.select("user_id", "ts", F.concat(F.lit("ad_"), "event_type").alias("ftype")), "1 day"))


@add("s_ctr_sliding", f"select s start_us, s + {2 * DAY} end_us, count(*) filter (event_type = 'click') clicks, count(*) filter (event_type = 'view') views from (select event_type, unnest([epoch_us(ts) // {DAY} * {DAY}, (epoch_us(ts) // {DAY} - 1) * {DAY}]) s from events) group by all")
def _(spark, d):
    return _run(spark, d, lambda online, src: online.stream_ctr(src.select("user_id", "ts", F.concat(F.lit("ad_"), "event_type").alias("ftype")), "2 days", "1 day"))


@add("s_dedup", "select event_id, user_id from events")
def _(spark, d):
    return _run(spark, d, lambda online, src: online.without_repeats(src.union(src), delay="40 days").select("event_id", "user_id"), "append")


@add("s_sessions", f"""with g as (select user_id, epoch_us(ts) us, event_type, case when epoch_us(ts) - lag(epoch_us(ts)) over (partition by user_id order by ts) < {DAY} then 0 else 1 end s from events),
n as (select *, sum(s) over (partition by user_id order by us rows unbounded preceding) sid from g)
select user_id, min(us) start_us, max(us) + {DAY} end_us, count(*) filter (event_type = 'click') clicks, count(*) filter (event_type = 'view') views from n group by user_id, sid""")
def _(spark, d):
    def build(online, src):
        return online.stream_ctr(src.select("user_id", "ts", F.concat(F.lit("ad_"), "event_type").alias("ftype")), "", session_gap="1 day")

    return _run(spark, d, build)


@add("s_attribution", f"""select v.user_id, json_extract_string(v.props, '$.k') entity, epoch_us(v.ts) view_us, epoch_us(c.ts) click_us from events v join events c on v.user_id = c.user_id
and json_extract_string(v.props, '$.k') = json_extract_string(c.props, '$.k') and v.event_type = 'view' and c.event_type = 'click' and epoch_us(c.ts) >= epoch_us(v.ts) and epoch_us(c.ts) <= epoch_us(v.ts) + {10 * DAY}""")
def _(spark, d):
    def build(online, src):
        e = src.select("user_id", "ts", "event_type", tables.ad_key().alias("entity"))
        return online.attribute(e.where("event_type = 'view'"), e.where("event_type = 'click'"), "10 days", "40 days")

    return _run(spark, d, build, "append")


@add("s_online_linear", f"""with e as (select user_id, epoch_us(ts) us, json_extract_string(props, '$.k')::int j from events), g as (select user_id, j % 3 k, us, j / 100.0 w from e where j between 0 and 99),
t as (select user_id, k, max(us) last_us from g group by 1, 2)
select user_id, k, round(sum(w * pow(2.0::double, (us - last_us) / (14.0 * {DAY}))), 6) lam, last_us us from g join t using (user_id, k) group by user_id, k, last_us""")
def _(spark, d):
    w = spark.range(100).select(F.col("id").cast("int").alias("j"), (F.col("id") % 3).cast("int").alias("k"), (F.col("id") / 100).alias("w"))

    def build(online, src):
        rows = src.select("user_id", tables.micros("ts").alias("us"), tables.ad_key().cast("int").alias("j"), F.lit(1).alias("cnt"))
        return online.online_scores(rows, w, 14.0 * DAY)

    got = _run(spark, d, build, "update")
    newest = F.max_by("lam", F.struct("us", "lam"))  # a late event leaves the time as it is and raises the score
    return got.groupBy("user_id", "k").agg(F.round(newest, 6).alias("lam"), F.max("us").alias("us"))
