"""All queries of the CTR engine by name, with their SQL oracles.

The default setting transposes the paper's to the event log: 21-day features, seven sliding one-day
targets from 2024-01-22, entities of ten touching users or more, target-normalised first weights.
Oracles are chained common table expressions from the templates below.
"""

from __future__ import annotations

import re

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from clickbasin.operators import baselines, costs, evaluation, examples, features, init_weights, learner, reduce, scoring
from clickbasin.operators.examples import DAY, MINUTE, WindowPlan
from clickbasin.operators.init_weights import rounded
from clickbasin.sources import tables

from . import general, workloads
from .workloads import EVAL_DAY, HALF_LIFE, PLAN, THETA, Setting

Q: dict = {}
SQL: dict[str, str] = {}

BASE = """
b as (select user_id, us, ftype, entity, 1::bigint cnt from (
  select user_id, epoch_us(ts) us,
    case event_type when 'click' then 'ad_click' when 'view' then 'ad_view' when 'signup' then 'page_view' when 'purchase' then 'search'
      when 'error' then case when event_id % 2 = 0 then 'organic_click' else 'sponsored_click' end end ftype,
    case when event_type in ('click', 'view', 'signup') then json_extract_string(props, '$.k') else cast(cast(floor(value) as bigint) as varchar) end entity
  from events) where ftype is not null and entity is not null and user_id is not null),
e as (select *, case when ftype in ('ad_click', 'ad_view') then 'ad' when ftype = 'page_view' then 'page' else 'query' end etype from b),
tax as (select p_partkey::varchar entity, p_type category, p_brand subcategory, 2 * c k_click, 2 * c + 1 k_view
  from part join (select p_type, row_number() over (order by p_type) - 1 c from (select distinct p_type from part)) using (p_type))"""

INDEX = f"""
touch as (select etype, entity, count(distinct user_id) touch from e group by all),
dict as (select etype, entity, touch, row_number() over (partition by etype order by touch desc, entity) - 1 eidx from touch where touch >= {THETA}),
size as (select count(*) filter (etype = 'ad') a, count(*) filter (etype = 'page') p, count(*) filter (etype = 'query') q from dict),
fi as (select ftype, entity, eidx + case ftype when 'ad_click' then 0 when 'ad_view' then a when 'page_view' then 2 * a when 'search' then 2 * a + p
    when 'organic_click' then 2 * a + p + q else 2 * a + p + 2 * q end j
  from dict join (values ('ad_click', 'ad'), ('ad_view', 'ad'), ('page_view', 'page'), ('search', 'query'), ('organic_click', 'query'), ('sponsored_click', 'query')) l(ftype, etype) using (etype), size),
enc as (select user_id, us, j, cnt from b join fi using (ftype, entity))"""


def windows_sql(p: WindowPlan, value: str = "sum(cnt)::double") -> str:
    return f"""
s as (select unnest(generate_series(0, {p.slides - 1})) win),
xa as (select user_id, win, j, {value} x from enc join s on us >= {p.tau0 - p.gap - p.feature_len} + win * {p.step} and us < {p.tau0 - p.gap} + win * {p.step} group by all),
yl as (select user_id, win, case ftype when 'ad_click' then k_click else k_view end k, cnt from b join tax using (entity)
  join s on us >= {p.tau0} + win * {p.step} and us < {p.tau0 + p.target_len} + win * {p.step} where ftype in ('ad_click', 'ad_view')),
yy as (select user_id, win, k, sum(cnt)::bigint y from yl group by all),
x as (select user_id * {p.slides} + win eid, j, x from xa where (user_id, win) in (select (user_id, win) from yy)),
y as (select user_id * {p.slides} + win eid, k, y from yy)"""


def decayed(p: WindowPlan) -> str:
    return f"sum(cnt * pow(2.0, (us - ({p.tau0 - p.gap} + win * {p.step})) / {float(HALF_LIFE)}))"


TOTALS = """
u as (select j, sum(x) u_total from x group by j),
t as (select k, sum(y) t_total from y group by k),
co as (select k, j, sum(y * x) b from x join y using (eid) group by all),
z as (select k, sum(b * u_total) z from co join u using (j) group by k),
w0 as (select k, j, b * t_total / z w from co join z using (k) join t using (k))"""


def steps_sql(n: int, den: str = "u_total") -> str:
    out = []
    for i in range(n):
        out.append(f"""
mu{i} as (select eid, k, sum(w * x) mu from y join x using (eid) join w{i} using (k, j) group by all),
nu{i} as (select k, j, sum(y / mu * x) num from y join mu{i} using (eid, k) join x using (eid) group by all),
w{i + 1} as (select k, j, w * num / ({den}) w from w{i} join nu{i} using (k, j) join u using (j))""")
    return ",".join(out)


def chain(*parts: str) -> str:
    """Common table expressions, and a query that may begin with more of them."""
    more = re.match(r"\s*\w+ as \(", parts[-1])
    return "with " + ",".join(parts[:-1]) + (", " if more else "\n") + parts[-1]


def add(name: str, sql: str | None = None):
    def put(f):
        Q[name] = f
        if sql is not None:
            SQL[name] = sql
        return f

    return put


def fit_sql(query: str) -> str:
    return chain(BASE, INDEX, windows_sql(PLAN), TOTALS, query)


W6 = "select k::int k, j::int j, round(w, 6) w6 from {}"


def w6(w: DataFrame) -> DataFrame:
    return w.select(F.col("k").cast("int").alias("k"), F.col("j").cast("int").alias("j"), rounded("w").alias("w6"))


# --- reduction
@add("m1_project", chain(BASE, "select user_id, ftype, entity, count(*) n from b group by all"))
def _(spark, d):
    return reduce.project_behavior(tables.behavior(spark, d)).groupBy("user_id", "ftype", "entity").agg(F.count("*").alias("n"))


@add("m1_period_counts", chain(BASE, f"select user_id, us // {60 * MINUTE} period, ftype, entity, sum(cnt)::bigint cnt from b group by all"))
def _(spark, d):
    return reduce.aggregate_periods(tables.behavior(spark, d), 60 * MINUTE)


@add("m1_merge_feeds", chain(BASE, f"select user_id, us // {DAY} period, ftype, entity, 2 * sum(cnt)::bigint cnt from b group by all"))
def _(spark, d):
    p = reduce.aggregate_periods(tables.behavior(spark, d), DAY)
    return reduce.merge_feeds(p, p)


@add("m1_rollup", chain(BASE, f"select user_id, us // {7 * DAY} period, ftype, entity, sum(cnt)::bigint cnt from b group by all"))
def _(spark, d):
    return reduce.rollup_periods(reduce.aggregate_periods(tables.behavior(spark, d), DAY), 7)


@add("m1_bucket_sizes", chain(BASE, "select (concat('0x', substr(md5(user_id::varchar), 1, 8))::bigint % 512)::int bucket, count(distinct user_id) users, count(*) events from b group by 1"))
def _(spark, d):
    return reduce.bucket_sizes(tables.behavior(spark, d))


@add("m1_reduction", chain(BASE, f"""p as (select count(*) n from (select distinct user_id, us // {DAY}, ftype, entity from b))
select 'raw' stage, count(*) n_rows from b union all select 'day', n from p union all select 'users', count(distinct user_id) from b"""))
def _(spark, d):
    b = tables.behavior(spark, d)
    return reduce.reduction_report({"raw": b, "day": reduce.aggregate_periods(b, DAY), "users": b.select("user_id").distinct()})


@add("m1_record_length", chain(BASE, f"""p as (select distinct user_id, us // {DAY} period, ftype, entity from b), n as (select user_id, period, count(*) n from p group by all), m as (select user_id, count(*) n from p group by all)
select 'period' by_key, count(*) records, max(n) longest, sum(n)::bigint entries from n union all select 'user', count(*), max(n), sum(n)::bigint from m"""))
def _(spark, d):
    p = reduce.aggregate_periods(tables.behavior(spark, d), DAY)
    a, b = reduce.record_length_stats(p, ["user_id", "period"]), reduce.record_length_stats(p, ["user_id"])
    return a.select(F.lit("period").alias("by_key"), "*").unionByName(b.select(F.lit("user").alias("by_key"), "*"))


# --- features
@add("m2_touch_user", chain(BASE, "select etype, entity, count(distinct user_id) touch from e group by all"))
def _(spark, d):
    return features.touch_counts(tables.behavior(spark, d))


@add("m2_touch_event", chain(BASE, "select etype, entity, sum(cnt)::bigint touch from e group by all"))
def _(spark, d):
    return features.touch_counts(tables.behavior(spark, d), "event")


@add("m2_touch_approx")
def _(spark, d):
    return features.touch_counts(tables.behavior(spark, d), "approx")


@add("m2_threshold", chain(BASE, INDEX, "select etype, entity, touch from dict"))
def _(spark, d):
    return features.select_by_threshold(features.touch_counts(tables.behavior(spark, d)), workloads.THETAS)


@add("m2_precut", chain(BASE, INDEX, "select etype, entity, touch from dict"))
def _(spark, d):
    return features.select_by_threshold(features.precut_touch(tables.behavior(spark, d), workloads.THETAS), workloads.THETAS)


@add("m2_probe", chain(BASE, INDEX, """h as (select touch, count(*) n from touch where etype = 'query' group by touch), o as (select touch, sum(n) over (order by touch desc) kept from h)
select 'query' etype, 100::bigint wanted, min(touch) theta, coalesce(max(kept), 0)::bigint kept from o where kept <= 100"""))
def _(spark, d):
    return features.probe_threshold(features.touch_counts(tables.behavior(spark, d)), "query", 100)


@add("m2_topn", chain(BASE, INDEX, "select etype, entity, touch from (select *, row_number() over (partition by etype order by touch desc, entity) r from touch) where r <= 50"))
def _(spark, d):
    return features.select_top_n(features.touch_counts(tables.behavior(spark, d)), 50)


@add("m2_mi", chain(BASE, """us as (select count(distinct user_id) n from b), pos as (select distinct user_id from b where ftype = 'ad_click' and us >= 1706400000000000), np as (select count(*) p from pos),
c as (select etype, entity, count(distinct user_id) n1, count(distinct user_id) filter (user_id in (select user_id from pos)) n11 from e group by all),
m as (select etype, entity, case when n11 > 0 then n11 / n * ln(n11 * n / (n1 * p)) else 0 end + case when n1 - n11 > 0 then (n1 - n11) / n * ln((n1 - n11) * n / (n1 * (n - p))) else 0 end
  + case when p - n11 > 0 then (p - n11) / n * ln((p - n11) * n / ((n - n1) * p)) else 0 end + case when n - n1 - p + n11 > 0 then (n - n1 - p + n11) / n * ln((n - n1 - p + n11) * n / ((n - n1) * (n - p))) else 0 end mi
  from (select etype, entity, n1::double n1, n11::double n11, n::double n, p::double p from c, us, np))
select etype, entity, round(mi, 6) mi6 from m"""))
def _(spark, d):
    b = tables.behavior(spark, d)
    clicks = b.where((F.col("ftype") == "ad_click") & (tables.micros("ts") >= 1706400000000000))
    return features.select_by_mi(b, clicks, b, 1_000_000_000).select("etype", "entity", rounded("mi").alias("mi6"))


@add("m2_dictionary", chain(BASE, INDEX, "select etype, entity, eidx::int eidx from dict"))
def _(spark, d):
    return features.build_dictionaries(features.select_by_threshold(features.touch_counts(tables.behavior(spark, d)), workloads.THETAS)).select("etype", "entity", "eidx")


@add("m2_feature_index", chain(BASE, INDEX, "select ftype, entity, j::int j from fi"))
def _(spark, d):
    return Setting(spark, d).index


@add("m2_encoded", chain(BASE, INDEX, "select user_id, us, j::int j, cnt from enc"))
def _(spark, d):
    return Setting(spark, d).encoded.select("user_id", "us", "j", "cnt")


# --- examples
@add("m3_boundaries", f"select win, {PLAN.tau0 - PLAN.feature_len} + win * {DAY} feature_lo, {PLAN.tau0} + win * {DAY} feature_hi, {PLAN.tau0} + win * {DAY} target_lo, {PLAN.tau0} + (win + 1) * {DAY} target_hi from (select unnest(generate_series(0, 6)) win)")
def _(spark, d):
    return examples.boundaries(spark, PLAN)


for _m in ("naive", "explode", "delta", "scan"):

    @add(f"m3_features_{_m}", chain(BASE, INDEX, windows_sql(PLAN), "select eid, j::int j, x from x"))
    def _(spark, d, m=_m):
        return Setting(spark, d, method=m).x.select("eid", "j", "x")

    @add(f"m3_decayed_{_m}", chain(BASE, INDEX, windows_sql(PLAN, decayed(PLAN)), "select eid, j::int j, round(x, 6) x6 from x"))
    def _(spark, d, m=_m):
        return Setting(spark, d, method=m, half_life=HALF_LIFE).x.select("eid", "j", rounded("x").alias("x6"))


def _plan_query(name: str, plan: WindowPlan) -> None:
    @add(name, chain(BASE, INDEX, windows_sql(plan), "select eid, j::int j, x from x"))
    def _(spark, d):
        return Setting(spark, d, plan=plan).x.select("eid", "j", "x")


_plan_query("m3_noncausal", PLAN.non_causal())
_plan_query("m3_gap", workloads.with_(PLAN, gap=6 * MINUTE))
_plan_query("m3_overlap", workloads.with_(PLAN, step=DAY // 2, slides=13))


@add("m3_targets", chain(BASE, INDEX, windows_sql(PLAN), "select user_id, win, k::int k, y from yy"))
def _(spark, d):
    return Setting(spark, d).targets.select("user_id", "win", "k", "y")


@add("m3_active", chain(BASE, INDEX, windows_sql(PLAN), "select distinct user_id, win from yy"))
def _(spark, d):
    return Setting(spark, d).slides


@add("m3_robots", chain(BASE, INDEX, windows_sql(PLAN), "select eid, j::int j, x from x where eid in (select eid from x group by eid having count(*) <= 50)"))
def _(spark, d):
    return examples.drop_robots(Setting(spark, d).x, 50).select("eid", "j", "x")


_STRATA = """al as (select user_id, win from (select distinct user_id from b), s),
st as (select user_id, win, case max(case when k % 2 = 0 then 1 when k is not null then 0 end) when 1 then 'click' when 0 then 'view' else 'negative' end stratum from al left join yy using (user_id, win) group by all)"""
_UNIT = "concat('0x', substr(md5(concat_ws(':', user_id::varchar, win::varchar, '42')), 1, 8))::bigint / 4294967296.0"


@add("m3_strata", chain(BASE, INDEX, windows_sql(PLAN), _STRATA, "select user_id, win, stratum from st"))
def _(spark, d):
    return Setting(spark, d).strata


@add("m3_sampled", chain(BASE, INDEX, windows_sql(PLAN), _STRATA, f"select user_id, win, stratum from st where {_UNIT} < case stratum when 'click' then 1.0 when 'view' then 0.5 else 0.2 end"))
def _(spark, d):
    return examples.sample_strata(Setting(spark, d).strata, view=0.5, negative=0.2)


@add("m3_totals", fit_sql("select 'u' kind, j::int id, u_total total from u union all select 't', k::int, t_total::double from t"))
def _(spark, d):
    s = Setting(spark, d)
    u = examples.feature_totals(s.x).select(F.lit("u").alias("kind"), F.col("j").alias("id"), F.col("u_total").alias("total"))
    return u.unionByName(examples.target_totals(s.y).select(F.lit("t").alias("kind"), F.col("k").alias("id"), F.col("t_total").cast("double").alias("total")))


@add("m3_sparse_rows", fit_sql("""xs as (select eid, string_agg(concat(j, '=', x::bigint), ' ' order by j) xs from x group by eid), ys as (select eid, string_agg(concat(k, '=', y), ' ' order by k) ys from y group by eid)
select eid, xs, ys from xs join ys using (eid)"""))
def _(spark, d):
    e = Setting(spark, d).sparse
    text = lambda i, v: F.array_join(F.zip_with(i, v, lambda a, b: F.concat(a.cast("string"), F.lit("="), b.cast("bigint").cast("string"))), " ")
    return e.select("eid", text("xi", "xv").alias("xs"), text("yi", "yv").alias("ys"))


# --- first weights
@add("m4_bigrams", fit_sql("select k::int k, j::int j, b from co"))
def _(spark, d):
    s = Setting(spark, d)
    return init_weights.cooccurrence(s.x, s.y)


_SHARE = "sx as (select eid, sum(x) sx from x group by eid), sh as (select k, j, sum(y * x / sx) b from x join y using (eid) join sx using (eid) group by all)"
SQL["m4_init_feature"] = fit_sql(_SHARE + "\nselect k::int k, j::int j, round(b / u_total, 6) w6 from sh join u using (j)")
SQL["m4_init_feature_example"] = fit_sql(_SHARE + "\nselect k::int k, j::int j, round(b, 6) w6 from sh")
SQL["m4_init_feature_global"] = fit_sql("select k::int k, j::int j, round(b / u_total, 6) w6 from co join u using (j)")
SQL["m4_init_target"] = fit_sql(W6.format("w0"))
SQL["m4_init_uniform"] = fit_sql("uz as (select k, sum(u_total) z from co join u using (j) group by k)\nselect k::int k, j::int j, round(t_total / z, 6) w6 from co join uz using (k) join t using (k)")
SQL["m4_init_random"] = fit_sql("""rn as (select k, j, b, u_total, ('0x' || left(md5(k::int::varchar || ':' || j::int::varchar || ':42'), 8))::bigint / 4294967296.0 + 1e-6 r from co join u using (j)),
rz as (select k, sum(r * u_total) z from rn group by k)
select k::int k, j::int j, round(r * t_total / z, 6) w6 from rn join rz using (k) join t using (k)""")
for _n, _i in (("m4_init_feature", "feature"), ("m4_init_feature_global", "feature_global"), ("m4_init_feature_example", "feature_example"), ("m4_init_target", "target"), ("m4_init_uniform", "uniform"), ("m4_init_random", "random")):

    @add(_n)
    def _(spark, d, i=_i):
        return w6(Setting(spark, d, init=i).w0)


@add("m4_conservation", fit_sql("select k::int k, round(sum(w * u_total), 6) total6, t_total::bigint t_total from w0 join u using (j) join t using (k) group by k, t_total"))
def _(spark, d):
    s = Setting(spark, d)
    return init_weights.conservation(s.w0, s.u, s.t).select("k", rounded("total").alias("total6"), F.col("t_total").cast("bigint").alias("t_total"))


# --- the recurrence
def after(n: int, select: str, den: str = "u_total") -> str:
    return chain(BASE, INDEX, windows_sql(PLAN), TOTALS, steps_sql(n, den), select)


for _p in ("long", "vector", "broadcast"):

    @add(f"m5_step1_{_p}", after(1, W6.format("w1")))
    def _(spark, d, p=_p):
        return w6(Setting(spark, d).step(p))


@add("m5_step3", after(3, W6.format("w3")))
def _(spark, d):
    return w6(Setting(spark, d).fitted(3).weights)


@add("m5_fit17", re.sub(r"\b((?:mu|nu|w)\d+|x|y|u) as \(", r"\1 as materialized (", after(17, "select k::int k, j::int j, round(w, 5) w5 from w17")))
def _(spark, d):
    w = Setting(spark, d).fitted(17).weights
    return w.select(F.col("k").cast("int").alias("k"), F.col("j").cast("int").alias("j"), rounded("w", 5).alias("w5"))


@add("m5_l1", after(1, W6.format("w1"), "u_total + 0.5"))
def _(spark, d):
    return w6(Setting(spark, d).step("long", ("l1", 0.5)))


@add("m5_l2", after(1, "select k::int k, j::int j, round((-u_total + sqrt(u_total * u_total + 4 * 0.5 * w0.w * num)) / (2 * 0.5), 6) w6 from w0 join nu0 using (k, j) join u using (j)"))
def _(spark, d):
    return w6(Setting(spark, d).step("long", ("l2", 0.5)))


@add("m5_unit_l1", after(1, "select k::int k, j::int j, round(w / sum(w) over (partition by k), 6) w6 from w1"))
def _(spark, d):
    return w6(learner.update(*Setting(spark, d).update_parts(), ("unit_l1", 0.0)))


@add("m5_loglik", after(1, """f as (select k, sum(y * ln(mu) - ln(gamma(y + 1))) fit from y join mu0 using (eid, k) group by k), tt as (select k, sum(w * u_total) total from w0 join u using (j) group by k)
select k::int k, round(fit - total, 5) ll5 from f join tt using (k)"""))
def _(spark, d):
    s = Setting(spark, d)
    return learner.log_likelihood(s.x, s.y, s.w0, s.u).select("k", rounded("ll", 5).alias("ll5"))


@add("m5_gradient", after(1, "select k::int k, j::int j, round(num - u_total, 6) g6 from nu0 join u using (j)"))
def _(spark, d):
    s = Setting(spark, d)
    return learner.gradient(s.x, s.y, s.w0, s.u).select("k", "j", rounded("g").alias("g6"))


@add("m5_kkt", after(1, "select k::int k, round(max(abs(num - u_total)), 6) kkt6 from nu0 join u using (j) group by k"))
def _(spark, d):
    s = Setting(spark, d)
    return learner.kkt_residual(learner.gradient(s.x, s.y, s.w0, s.u)).select("k", rounded("kkt").alias("kkt6"))


@add("m5_bigram_key", fit_sql("select (k::bigint << 32) | j::bigint kj, k::int k, j::int j from co"))
def _(spark, d):
    s = Setting(spark, d)
    kj = init_weights.cooccurrence(s.x, s.y).select(learner.bigram_key("k", "j").alias("kj"))
    return kj.select("kj", learner.key_target("kj").alias("k"), learner.key_feature("kj").alias("j"))


@add("m5_dot_sparse", after(1, "select eid, k::int k, round(mu, 6) mu6 from mu0"))
def _(spark, d):
    s = Setting(spark, d)
    met = s.sparse.select("eid", "xi", "xv", F.explode("yi").alias("k")).join(learner.weight_maps(s.w0), "k")
    return met.select("eid", "k", rounded(learner.dot_map(F.col("wm"), F.col("xi"), F.col("xv"))).alias("mu6"))


@add("m5_pmf", "select n::int n, m::double mu, round(exp(n * ln(m) - m - ln(gamma(n + 1))), 9) p9 from (select unnest(generate_series(0, 8)) n), (select unnest([0.05, 0.5, 2.0]) m)")
def _(spark, d):
    grid = spark.range(9).select(F.col("id").cast("int").alias("n"), F.explode(F.array(F.lit(0.05), F.lit(0.5), F.lit(2.0))).alias("mu"))
    return grid.select("n", "mu", rounded(learner.poisson_pmf(F.col("n"), F.col("mu")), 9).alias("p9"))


# --- scoring
MEANS = "me as (select eid, k, sum(w * x) mu from x join w0 using (j) group by all)"
CTR = """pop as (select k // 2 cat, sum(y) filter (k % 2 = 0) clicks, sum(y) filter (k % 2 = 1) views from y group by 1),
ct as (select eid, m.cat, (mc + coalesce(clicks, 0) / views) / (mv + 1.0) ctr from (select eid, k // 2 cat, coalesce(sum(mu) filter (k % 2 = 0), 0) mc, coalesce(sum(mu) filter (k % 2 = 1), 0) mv from me group by 1, 2) m join pop using (cat))"""


@add("m6_means", chain(BASE, INDEX, windows_sql(PLAN), TOTALS, MEANS, "select eid, k::int k, round(mu, 6) mu6 from me"))
def _(spark, d):
    s = Setting(spark, d)
    return scoring.predict_means(s.x, s.w0).select("eid", "k", rounded("mu").alias("mu6"))


@add("m6_ctr", chain(BASE, INDEX, windows_sql(PLAN), TOTALS, MEANS, CTR, "select eid, cat::int cat, round(ctr, 6) ctr6 from ct"))
def _(spark, d):
    return Setting(spark, d).ctr().select("eid", "cat", rounded("ctr").alias("ctr6"))


@add("m6_population_ctr", chain(BASE, INDEX, windows_sql(PLAN), TOTALS, MEANS, CTR, "select cat::int cat, clicks::bigint clicks, views::bigint views, round(clicks / views, 6) ctr6 from pop"))
def _(spark, d):
    return scoring.population_ctr(Setting(spark, d).y).select("cat", "clicks", "views", rounded("ctr").alias("ctr6"))


@add("m6_new_user", chain(BASE, INDEX, windows_sql(PLAN), TOTALS, MEANS, CTR, "select -1::bigint eid, cat::int cat, round(clicks / views, 6) ctr6 from pop"))
def _(spark, d):
    s = Setting(spark, d)
    nobody = spark.createDataFrame([(-1,)], "eid bigint")
    return scoring.predict_ctr(scoring.predict_means(s.x, s.w0), scoring.smoothing_from_population(s.y), nobody).select("eid", "cat", rounded("ctr").alias("ctr6"))


_ONLINE = f"""dv as (select user_id, k, us, sum(w * cnt) dv from enc join w0 using (j) group by all),
on_ as (select a.user_id, a.k, a.us, sum(b.dv * pow(2.0, (b.us - a.us) / {float(HALF_LIFE)})) lam from dv a join dv b on a.user_id = b.user_id and a.k = b.k and b.us <= a.us group by all)"""


@add("m6_online_linear", chain(BASE, INDEX, windows_sql(PLAN), TOTALS, _ONLINE, "select user_id, k::int k, us, round(lam, 6) lam6 from on_"))
def _(spark, d):
    return Setting(spark, d).online().select("user_id", "k", "us", rounded("lam").alias("lam6"))


@add("m6_online_exp", chain(BASE, INDEX, windows_sql(PLAN), TOTALS, _ONLINE, "select user_id, k::int k, us, round(exp(lam), 5) lam5 from on_"))
def _(spark, d):
    s = Setting(spark, d)
    return scoring.online_exp_batch(s.encoded, s.w0, HALF_LIFE, PLAN.tau0).select("user_id", "k", "us", rounded("lam", 5).alias("lam5"))


@add("m6_snapshot", chain(BASE, INDEX, windows_sql(PLAN), TOTALS, _ONLINE, f"select user_id, k::int k, round(sum(dv * pow(2.0, (us - {EVAL_DAY}) / {float(HALF_LIFE)})), 6) lam6 from dv where us < {EVAL_DAY} group by all"))
def _(spark, d):
    return scoring.snapshot_scores(Setting(spark, d).online(), EVAL_DAY, HALF_LIFE).select("user_id", "k", rounded("lam").alias("lam6"))


SEEN = "se as (select eid, k // 2 cat, coalesce(sum(y) filter (k % 2 = 0), 0) clicks, coalesce(sum(y) filter (k % 2 = 1), 0) views from y group by 1, 2)"
LABELLED = "sc as (select se.eid, se.cat, round(coalesce(ctr, coalesce(pop.clicks / pop.views, 0)), 9) score, se.clicks, se.views from se left join ct using (eid, cat) left join pop on pop.cat = se.cat)"
CURVE = """pt as (select cat, score, sum(clicks) c, sum(views) v from sc group by all),
cu as (select cat, score, sum(v) over w / sum(v) over (partition by cat) reach, sum(c) over w / sum(c) over (partition by cat) recall, sum(c) over w clicks, sum(v) over w views from pt window w as (partition by cat order by score desc rows unbounded preceding)),
st as (select *, lag(reach, 1, 0) over v r0, lag(recall, 1, 0) over v c0 from cu window v as (partition by cat order by score desc)),
ar as (select cat, sum((reach - r0) * (recall + c0) / 2) area from st group by cat),
pr as (select cat, min(c0 + (0.1 - r0) / (reach - r0) * (recall - c0)) / 0.1 prec from st where r0 < 0.1 and reach >= 0.1 group by cat)"""
_SCORED = (BASE, INDEX, windows_sql(PLAN), TOTALS, MEANS, CTR, SEEN)
_EVAL = (*_SCORED, LABELLED, CURVE)


def again(sql: str, names: str) -> str:
    """``sql`` with its tables ``names`` under names that end in 2, to stand beside the first."""
    return re.sub(rf"\b({names.replace(' ', '|')})\b(?!\s*\()", r"\g<1>2", sql)


_BESIDE = "w0 me ct sc pt cu st ar pr"
_UNIFORM = "uz as (select k, sum(u_total) z from co join u using (j) group by k),\nw02 as (select k, j, t_total / z w from co join uz using (k) join t using (k))"
_LIFT = (*_EVAL, _UNIFORM, again(MEANS, _BESIDE), again(CTR.split("\n", 1)[1], _BESIDE), again(LABELLED, _BESIDE), again(CURVE, _BESIDE))


@add("m6_qualify", chain(*_EVAL, "select eid, cat::int cat from sc where score > 0.9"))
def _(spark, d):
    s = Setting(spark, d).labelled()
    limits = s.select("cat").distinct().withColumn("threshold", F.lit(0.9))
    return scoring.qualify(s.withColumnRenamed("score", "ctr"), limits).select("eid", "cat")


@add("m6_threshold_reach", chain(*_EVAL, "select cat::int cat, round(min(score), 6) threshold6 from cu where reach <= 0.2 group by cat"))
def _(spark, d):
    return scoring.threshold_for_reach(Setting(spark, d).curve(), 0.2).select("cat", rounded("threshold").alias("threshold6"))


@add("m6_threshold_ctr", chain(*_EVAL, "select cat::int cat, round(min(score), 6) threshold6 from cu where views > 0 and clicks / views >= 1.2 group by cat"))
def _(spark, d):
    return scoring.threshold_for_ctr(Setting(spark, d).curve(), 1.2).select("cat", rounded("threshold").alias("threshold6"))


@add("m6_top_categories", chain(*_EVAL, "select eid, cat::int cat, rank::int rank from (select eid, cat, row_number() over (partition by eid order by score desc, cat) rank from (select eid, cat, round(ctr, 9) score from ct)) where rank <= 2"))
def _(spark, d):
    return scoring.top_categories(Setting(spark, d).ctr().withColumn("ctr", rounded("ctr", 9)), 2).select("eid", "cat", "rank")


@add("m6_tradeoff", chain(*_EVAL, "select cat::int cat, round(score, 6) score6, round(reach * clicks / views, 6) revenue6 from cu where views > 0"))
def _(spark, d):
    t = scoring.reach_ctr_tradeoff(Setting(spark, d).curve().where("views > 0"))
    return t.select("cat", rounded("score").alias("score6"), rounded("revenue").alias("revenue6"))


# --- evaluation
@add("a1_roc_curve", chain(*_EVAL, "select cat::int cat, round(score, 6) score6, round(reach, 6) reach6, round(recall, 6) recall6 from cu"))
def _(spark, d):
    return Setting(spark, d).curve().select("cat", rounded("score").alias("score6"), rounded("reach").alias("reach6"), rounded("recall").alias("recall6"))


@add("a2_roc_area", chain(*_EVAL, "select cat::int cat, round(area, 6) area6 from ar"))
def _(spark, d):
    return evaluation.roc_area(Setting(spark, d).curve()).select("cat", rounded("area").alias("area6"))


@add("a3_precision", chain(*_EVAL, "select cat::int cat, round(prec, 6) precision6 from pr"))
def _(spark, d):
    return evaluation.relative_precision_at(Setting(spark, d).curve(), 0.1).select("cat", rounded("precision").alias("precision6"))


@add("a6_weighted", chain(*_LIFT, "m as (select cat, max(clicks) c, max(views) v from cu group by cat), li as (select cat, pr.prec / pr2.prec - 1 lift from pr join pr2 using (cat))",
     "select round(sum(area * c) / sum(c) filter (area is not null), 6) roc6, round(sum(lift * v) / sum(v) filter (lift is not null), 6) lift6 from m left join ar using (cat) left join li using (cat)"))
def _(spark, d):
    s = Setting(spark, d)
    c, base = s.curve(), s.curve(init="uniform")
    return evaluation.weighted_report(evaluation.roc_area(c), evaluation.ctr_lift(c, base, 0.1), c).select(rounded("roc").alias("roc6"), rounded("lift").alias("lift6"))


@add("a4_lift", chain(*_LIFT, "select cat::int cat, round(pr.prec / pr2.prec - 1, 6) lift6 from pr join pr2 using (cat)"))
def _(spark, d):
    s = Setting(spark, d)
    return evaluation.ctr_lift(s.curve(), s.curve(init="uniform"), 0.1).select("cat", rounded("lift").alias("lift6"))


@add("a9_binned_roc", chain(*_SCORED, LABELLED.replace("sc as", "fs as"), "sc as (select eid, cat, floor(score * 256) / 256 score, clicks, views from fs)", CURVE, "select cat::int cat, round(area, 6) area6 from ar"))
def _(spark, d):
    return evaluation.roc_area(evaluation.roc_curve(Setting(spark, d).labelled(), bins=256)).select("cat", rounded("area").alias("area6"))


# --- costs
_sizes = {"15min": (15 * MINUTE, 672), "1h": (60 * MINUTE, 168), "1d": (DAY, 7), "1w": (7 * DAY, 1)}


@add("c2_active_by_window", chain(BASE, " union all ".join(f"select '{n}' name, count(*) n from (select distinct user_id, (us - {PLAN.tau0}) // {s} from b join tax using (entity) where ftype in ('ad_click', 'ad_view') and us >= {PLAN.tau0} and us < {PLAN.tau0 + 7 * DAY})" for n, (s, _c) in _sizes.items())))
def _(spark, d):
    plans = {n: workloads.with_(PLAN, step=s, target_len=s, slides=c) for n, (s, c) in _sizes.items()}
    return costs.active_examples(Setting(spark, d).behavior, tables.taxonomy(spark, d), plans)


@add("c3_dimension", chain(BASE, INDEX, "select (2 * a + p + 3 * q)::bigint m from size"))
def _(spark, d):
    return features.feature_dimension(features.select_by_threshold(features.touch_counts(tables.behavior(spark, d)), workloads.THETAS)).select(F.col("m").cast("bigint").alias("m"))


@add("c4_strata", chain(BASE, INDEX, windows_sql(PLAN), _STRATA, "select stratum, count(*) n from st group by 1"))
def _(spark, d):
    return Setting(spark, d).strata.groupBy("stratum").agg(F.count("*").alias("n"))


@add("c5_scan_cost", chain(BASE, INDEX, f"""i as (select greatest(0, floor((us - {PLAN.tau0}) / {float(DAY)})::bigint + 1) lo, least(7, floor((us - {PLAN.tau0} + {PLAN.feature_len}) / {float(DAY)})::bigint + 1) hi from enc)""",
                           "select count(*) events, sum(case when hi > lo then case when hi < 7 then 2 else 1 end else 0 end)::bigint moves, sum(case when hi > lo then hi - lo else 0 end)::bigint naive from i"))
def _(spark, d):
    return costs.scan_cost(Setting(spark, d).encoded, PLAN)


@add("c6_weight_reads", fit_sql("select count(*) naive, count(distinct (eid // 64, k)) cached from y"))
def _(spark, d):
    return costs.weight_reads(Setting(spark, d).y, 64)


@add("c7_combine_ratio", fit_sql("select count(distinct (eid // 64, k, j)) combined, count(*) emitted from x join y using (eid)"))
def _(spark, d):
    s = Setting(spark, d)
    return costs.combine_ratio(s.x, s.y, 64)


@add("c8_sparseness", fit_sql("select k::int k, round(1 - count(*) / (select 2 * a + p + 3 * q from size), 6) eta6 from w0 where w > 0 group by k"))
def _(spark, d):
    s = Setting(spark, d)
    return costs.sparseness_weights(s.w0, s.index.count()).select("k", rounded("eta").alias("eta6"))


@add("c9_memory", "select * from (values ('matrix_500_x_200k', 400000000::bigint), ('floats_in_200mb', 50000000::bigint), ('vector_150k', 600000::bigint)) v(what, n)")
def _(spark, d):
    return costs.memory_model(spark)


@add("c10_skew", fit_sql("""g as (select k, j from x join y using (eid))
select 'k' "by", round(max(n) / avg(n), 6) skew6 from (select count(*) n from g group by k) union all select 'j', round(max(n) / avg(n), 6) from (select count(*) n from g group by j) union all select 'kj', round(max(n) / avg(n), 6) from (select count(*) n from g group by k, j)"""))
def _(spark, d):
    s = Setting(spark, d)
    return costs.load_skew(s.x, s.y).select("by", rounded("skew").alias("skew6"))


@add("c11_latency", "select 9.0::double gapped, 0.5::double immediate")
def _(spark, d):
    a, b = WindowPlan(0, 6 * MINUTE, 6 * MINUTE, DAY, 1, 6 * MINUTE), WindowPlan(0, MINUTE, MINUTE, DAY, 1)
    return spark.createDataFrame([(costs.latency_minutes(a), costs.latency_minutes(b))], "gapped double, immediate double")


# --- baselines
_HIST = {"long": baselines.plan_long(EVAL_DAY), "short": baselines.plan_short(EVAL_DAY)}


def _design_sql(p: dict) -> str:
    cols = ", ".join(f"count(*) filter (ftype = '{f}')::double n_{f}, max(us) filter (ftype = '{f}') l_{f}" for f in baselines.FTYPES)
    outs = ", ".join([f"coalesce(n_{f}, 0.0) n_{f}" for f in baselines.FTYPES] + [f"round(coalesce({p['cut_us']} - l_{f}, {p['history_us']}) / {float(DAY)}, 6) r_{f}" for f in baselines.FTYPES])
    return chain(BASE, f"""h as (select user_id, {cols} from b where us >= {p['cut_us'] - p['history_us']} and us < {p['cut_us']} group by 1),
cl as (select distinct user_id, 1.0::double y from b where ftype = 'ad_click' and us >= {p['cut_us']} and us < {p['cut_us'] + p['response_us']})""", f"select user_id, {outs}, coalesce(y, 0.0)::double y from (select distinct user_id from b) left join h using (user_id) left join cl using (user_id)")


for _n, _p in _HIST.items():

    @add(f"b1_design_{_n}", _design_sql(_p))
    def _(spark, d, p=_p):
        x = Setting(spark, d).design(p)
        return x.select("user_id", *[f"n_{f}" for f in baselines.FTYPES], *[rounded(f"r_{f}").alias(f"r_{f}") for f in baselines.FTYPES], "y")


def _gram_sql(p: dict) -> str:
    cols = ", ".join(f"count(*) filter (ftype = '{f}')::double n_{f}, max(us) filter (ftype = '{f}') l_{f}" for f in baselines.FTYPES)
    outs = ", ".join([f"coalesce(n_{f}, 0.0) n_{f}" for f in baselines.FTYPES] + [f"coalesce({p['cut_us']} - l_{f}, {p['history_us']}) / {float(DAY)} r_{f}" for f in baselines.FTYPES])
    names = baselines.NAMES
    cells = " union all ".join(f"select cat, '{a}' a, '{b}' b, round(sum({a} * {b}), 4) s4 from de group by cat" for i, a in enumerate(names) for b in names[i:])
    return chain(BASE, f"""ev as (select b.*, k_click // 2 cat from b join tax using (entity)),
h as (select user_id, cat, {cols} from ev where us >= {p['cut_us'] - p['history_us']} and us < {p['cut_us']} group by 1, 2),
cl as (select distinct user_id, cat, 1.0::double y from ev where ftype = 'ad_click' and us >= {p['cut_us']} and us < {p['cut_us'] + p['response_us']}),
gr as (select * from (select distinct user_id from b), (select distinct k_click // 2 cat from tax)),
de as materialized (select cat, 1.0::double one, {outs}, coalesce(y, 0.0)::double y from gr left join h using (user_id, cat) left join cl using (user_id, cat))""", f"select cat::int cat, a, b, s4 from ({cells})")


@add("b1_gram", _gram_sql(_HIST["long"]))
def _(spark, d):
    s = Setting(spark, d)
    x = baselines.category_design(s.behavior, tables.taxonomy(spark, d), **_HIST["long"])
    return baselines.gram(x, ("cat",)).select("cat", "a", "b", rounded("s", 4).alias("s4"))


@add("b1_category_fit")
def _(spark, d):
    coefs = baselines.fit_by_category(baselines.category_design(Setting(spark, d).behavior, tables.taxonomy(spark, d), **_HIST["long"]))
    return spark.createDataFrame([(c, n, v) for c, x in sorted(coefs.items()) for n, v in x.items()], "cat int, name string, coef double")


@add("b1_fit")
def _(spark, d):
    coef = baselines.fit_sign_constrained(baselines.gram(Setting(spark, d).design(_HIST["long"])))
    return spark.createDataFrame(sorted(coef.items()), "name string, coef double")


@add("b1_clickability")
def _(spark, d):
    return baselines.linear_clickability(Setting(spark, d).behavior, tables.taxonomy(spark, d), EVAL_DAY - DAY, EVAL_DAY)


@add("b6_gradient_step", after(1, "select k::int k, j::int j, round(greatest(w0.w + 0.0001 * (num - u_total), 0), 6) w6 from w0 join nu0 using (k, j) join u using (j)"))
def _(spark, d):
    s = Setting(spark, d)
    return w6(baselines.gradient_step(s.x, s.y, s.w0, s.u, 0.0001))


@add("b7_newton_diag_step", after(1, """hs as (select k, j, sum(y / (mu * mu) * x * x) h from y join mu0 using (eid, k) join x using (eid) group by all)
select k::int k, j::int j, round(greatest(w0.w + (num - u_total) / h, 0), 6) w6 from w0 join nu0 using (k, j) join hs using (k, j) join u using (j)"""))
def _(spark, d):
    s = Setting(spark, d)
    return w6(baselines.newton_diagonal_step(s.x, s.y, s.w0, s.u))


@add("b8_loglink")
def _(spark, d):
    x = Setting(spark, d).design(_HIST["long"])
    m = baselines.log_link(x, [f"n_{f}" for f in baselines.FTYPES], "y")
    return spark.createDataFrame([(f, float(c)) for f, c in zip(baselines.FTYPES, m.coefficients, strict=True)], "ftype string, coef double")


@add("b11_population", chain(*_SCORED, "sc as (select se.eid, se.cat, pop.clicks / pop.views score, se.clicks, se.views from se join pop on pop.cat = se.cat)", CURVE, "select cat::int cat, round(area, 6) area6 from ar"))
def _(spark, d):
    s = Setting(spark, d)
    rows = baselines.population_scores(s.seen(), scoring.population_ctr(s.y))
    return evaluation.roc_area(evaluation.roc_curve(rows)).select("cat", rounded("area").alias("area6"))


@add("b11_random", chain(*_SCORED, "sc as (select eid, cat, ('0x' || left(md5(eid::bigint::varchar || ':0:' || cat::int::varchar || ':42'), 8))::bigint / 4294967296.0 score, clicks, views from se)", CURVE, "select cat::int cat, round(area, 6) area6 from ar"))
def _(spark, d):
    rows = Setting(spark, d).seen().withColumn("user_id", F.col("eid")).withColumn("win", F.lit(0))
    return evaluation.roc_area(evaluation.roc_curve(baselines.random_scores(rows))).select("cat", rounded("area").alias("area6"))


@add("b6_gradient_fit")
def _(spark, d):
    s = Setting(spark, d)
    w = baselines.gradient_fit(s.x, s.y, learner.kept(s.w0), learner.kept(s.u), 5, 0.0001)
    return learner.log_likelihood(s.x, s.y, w, s.u)


@add("b7_newton_diag_fit")
def _(spark, d):
    s = Setting(spark, d)
    w = baselines.newton_fit(s.x, s.y, learner.kept(s.w0), learner.kept(s.u), 5, (1.0, 0.5, 0.25, 0.125, 0.0625, 0.015625, 0.0))
    return learner.log_likelihood(s.x, s.y, w, s.u)


# --- ways to deal the work out: all give the same step
@add("b5_by_target", after(1, W6.format("w1")))
def _(spark, d):
    s = Setting(spark, d)
    return w6(learner.update(s.w0, learner.numerators_vector(s.sparse, s.w0, salts=1), s.u))


@add("b5_by_feature", after(1, W6.format("w1")))
def _(spark, d):
    s = Setting(spark, d)
    return w6(learner.update(s.w0, learner.numerators_by_feature(s.x, s.y, s.w0), s.u))


@add("m5_step1_salted", after(1, W6.format("w1")))
def _(spark, d):
    s = Setting(spark, d)
    return w6(learner.update(s.w0, learner.numerators_vector(s.sparse, s.w0, salts=16), s.u))


def queries() -> dict:
    return Q | workloads.QUERIES | general.QUERIES


def oracle_sql() -> dict[str, str]:
    return {k: v for k, v in (SQL | general.SQL).items() if k in queries()}
