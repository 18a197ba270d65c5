"""Surrounding operators: joins, aggregations, windows, sets, strings, arrays, UDFs, SQL and plans, each as one
small query that a monitor's user needs around the detector."""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from spanwatch.functions.rates import normal_cdf
from spanwatch.operators import series as SR
from spanwatch.operators.search import detect
from spanwatch.operators.thresholds import fixed_thresholds
from spanwatch.plans.spec import MonitorSpec
from spanwatch.sources import tables as IO
from spanwatch.sources.tables import read_table as rd

from . import inputs as I

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}

HOUR = "cast(epoch_us(ts) // 3600000000 as bigint)"


def query(name: str, sql: str | None = None) -> Callable[[Query], Query]:
    def add(f: Query) -> Query:
        QUERIES[name] = f
        if sql:
            SQL[name] = sql
        return f

    return add


def _hour(c: str = "ts"):
    return F.expr(f"timestampdiff(HOUR, timestamp_ntz'1970-01-01 00:00:00', {c})")


def _cents(c: str = "value"):
    return SR.cents(c)


# Projection and filter.
@query("filter_events", "select event_id, user_id, value from events where ts >= timestamp '2024-01-10' and ts < timestamp '2024-01-12' and event_type in ('view', 'purchase') and value between 10 and 90")
def filter_events(spark, d):
    return rd(spark, d, "events").where("ts >= timestamp_ntz'2024-01-10 00:00:00' and ts < timestamp_ntz'2024-01-12 00:00:00' and event_type in ('view', 'purchase') and value between 10 and 90").select("event_id", "user_id", "value")


@query("case_levels", "select case when value < 10 then 'low' when value < 100 then 'mid' else 'high' end as band, count(*) as n from events where value is not null group by 1")
def case_levels(spark, d):
    band = F.when(F.col("value") < 10, "low").when(F.col("value") < 100, "mid").otherwise("high")
    return rd(spark, d, "events").where("value is not null").groupBy(band.alias("band")).agg(F.count("*").alias("n"))


# Joins.
@query("join_broadcast", "select n_name, count(*) as n from customer join nation on c_nationkey = n_nationkey group by n_name")
def join_broadcast(spark, d):
    return rd(spark, d, "customer").join(F.broadcast(rd(spark, d, "nation")), F.col("c_nationkey") == F.col("n_nationkey")).groupBy("n_name").agg(F.count("*").alias("n"))


@query("join_smj", "select o_orderpriority, count(*) as n, cast(sum(l_quantity) as bigint) as qty from orders join lineitem on o_orderkey = l_orderkey group by 1")
def join_smj(spark, d):
    return rd(spark, d, "orders").hint("merge").join(rd(spark, d, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey")).groupBy("o_orderpriority").agg(F.count("*").alias("n"), F.sum("l_quantity").cast("long").alias("qty"))


@query("join_shuffle_hash", "select p_brand, cast(sum(l_quantity) as bigint) as qty from part join lineitem on p_partkey = l_partkey group by 1")
def join_shuffle_hash(spark, d):
    return rd(spark, d, "lineitem").join(rd(spark, d, "part").hint("shuffle_hash"), F.col("p_partkey") == F.col("l_partkey")).groupBy("p_brand").agg(F.sum("l_quantity").cast("long").alias("qty"))


_SPANS = "spans as (select event_id as span_id, user_id, ts as lo, ts + interval 2 hour as hi from events where event_type = 'error')"


@query("join_range_bucketed", f"with {_SPANS} select span_id, count(*) as n from spans s join events e on e.user_id = s.user_id and e.ts >= s.lo and e.ts < s.hi group by span_id")
def join_range_bucketed(spark, d):
    """Events within two hours of an error of the same user: an equi-join on hour cells with the rest as residual."""
    e = rd(spark, d, "events").select("event_id", "user_id", "ts", "event_type").withColumn("cell", _hour())
    spans = e.where("event_type = 'error'").select(F.col("event_id").alias("span_id"), F.col("user_id").alias("u"), F.col("ts").alias("lo"), (F.col("ts") + F.expr("interval 2 hours")).alias("hi"), F.explode(F.sequence("cell", F.col("cell") + 2)).alias("c"))
    on = (F.col("user_id") == F.col("u")) & (F.col("cell") == F.col("c")) & (F.col("ts") >= F.col("lo")) & (F.col("ts") < F.col("hi"))
    return spans.join(e, on).groupBy("span_id").agg(F.count("*").alias("n"))


@query("join_asof", "select e.event_id, p.value as last_value from (select * from events where event_type = 'error') e asof join (select user_id, ts, value from events where event_type <> 'error') p on e.user_id = p.user_id and e.ts >= p.ts")
def join_asof(spark, d):
    """Last value before each error: a union and a running last(), no join at all."""
    e = rd(spark, d, "events").select("event_id", "user_id", "ts", "event_type", F.when(F.col("event_type") != "error", F.col("value")).alias("price"))
    last = F.last("price", ignorenulls=True).over(Window.partitionBy("user_id").orderBy("ts").rowsBetween(Window.unboundedPreceding, 0))
    return e.withColumn("last_value", last).where("event_type = 'error' and last_value is not null").select("event_id", "last_value")


@query("join_semi_labels", "select doc_id, lang from documents d where exists (select 1 from labels l where l.doc_id = d.doc_id and quality = 1)")
def join_semi_labels(spark, d):
    return rd(spark, d, "documents").join(rd(spark, d, "labels").where("quality = 1"), "doc_id", "left_semi").select("doc_id", "lang")


@query("join_anti_labels", "select doc_id from documents d where not exists (select 1 from labels l where l.doc_id = d.doc_id)")
def join_anti_labels(spark, d):
    return rd(spark, d, "documents").join(rd(spark, d, "labels"), "doc_id", "left_anti").select("doc_id")


_A, _B = "select t, v as a from ({}) where v > 2".format(I.COUNT_MINUTE.sql), "select t, v as b from ({}) where v > 20000".format(I.VOLUME_MINUTE.sql)


@query("join_full_outer", f"select t, coalesce(a, 0) as a, coalesce(b, 0) as b from ({_A}) full outer join ({_B}) using (t)")
def join_full_outer(spark, d):
    a = I.COUNT_MINUTE.make(spark, d).where("v > 2").select("t", F.col("v").alias("a"))
    b = I.VOLUME_MINUTE.make(spark, d).where("v > 20000").select("t", F.col("v").alias("b"))
    return a.join(b, "t", "full_outer").fillna(0, ["a", "b"]).select("t", "a", "b")


@query("join_theta", "select a.r_name as low, b.r_name as high from region a join region b on a.r_regionkey < b.r_regionkey")
def join_theta(spark, d):
    r = rd(spark, d, "region")
    return r.alias("a").join(F.broadcast(r.alias("b")), F.col("a.r_regionkey") < F.col("b.r_regionkey")).select(F.col("a.r_name").alias("low"), F.col("b.r_name").alias("high"))


@query("join_self_offset", f"with s as ({I.VOLUME_MINUTE.sql}) select a.t, b.v - a.v as change from s a join s b on b.t = a.t + 5")
def join_self_offset(spark, d):
    s = I.VOLUME_MINUTE.make(spark, d)
    later = s.select((F.col("t") - 5).alias("t"), F.col("v").alias("w"))
    return s.join(later, "t").select("t", (F.col("w") - F.col("v")).alias("change"))


# Aggregations.
@query("agg_rollup_time", f"select coalesce(event_type, 'all') as event_type, coalesce(day, -1) as day, count(*) as n from (select event_type, {HOUR} // 24 as day from events) group by rollup (event_type, day)")
def agg_rollup_time(spark, d):
    return rd(spark, d, "events").withColumn("day", F.floor(_hour() / 24)).rollup("event_type", "day").agg(F.count("*").alias("n")).fillna("all", ["event_type"]).fillna(-1, ["day"])


@query("agg_cube_brand", "select coalesce(p_brand, 'all') as p_brand, coalesce(l_returnflag, 'all') as l_returnflag, cast(sum(l_quantity) as bigint) as qty from lineitem join part on l_partkey = p_partkey group by cube (p_brand, l_returnflag)")
def agg_cube_brand(spark, d):
    return rd(spark, d, "lineitem").join(rd(spark, d, "part"), F.col("l_partkey") == F.col("p_partkey")).cube("p_brand", "l_returnflag").agg(F.sum("l_quantity").cast("long").alias("qty")).fillna("all")


@query("agg_grouping_sets", "select coalesce(l_returnflag, 'all') as l_returnflag, coalesce(l_linestatus, 'all') as l_linestatus, count(*) as n from lineitem group by grouping sets ((l_returnflag), (l_linestatus), ())")
def agg_grouping_sets(spark, d):
    return rd(spark, d, "lineitem").groupingSets([["l_returnflag"], ["l_linestatus"], []], "l_returnflag", "l_linestatus").agg(F.count("*").alias("n")).fillna("all")


@query("agg_distinct", "select event_type, count(distinct user_id) as users, count(distinct user_id) filter (where value > 50) as big from events group by 1")
def agg_distinct(spark, d):
    return rd(spark, d, "events").groupBy("event_type").agg(F.countDistinct("user_id").alias("users"), F.countDistinct(F.when(F.col("value") > 50, F.col("user_id"))).alias("big"))


@query("agg_pivot_type", "select user_id, count(*) filter (where event_type = 'error') as error, count(*) filter (where event_type = 'view') as view from events group by user_id")
def agg_pivot_type(spark, d):
    return rd(spark, d, "events").groupBy("user_id").pivot("event_type", ["error", "view"]).agg(F.count("event_id")).fillna(0)


@query("agg_unpivot", "select l_returnflag, what, total from (select l_returnflag, cast(sum(l_quantity) as bigint) as qty, count(*) as n from lineitem group by 1) unpivot (total for what in (qty, n))")
def agg_unpivot(spark, d):
    g = rd(spark, d, "lineitem").groupBy("l_returnflag").agg(F.sum("l_quantity").cast("long").alias("qty"), F.count("*").alias("n"))
    return g.unpivot("l_returnflag", ["qty", "n"], "what", "total")


@query("agg_percentile", "select event_type, round(quantile_cont(value, 0.98), 6) as p98, round(median(value), 6) as p50 from events group by 1")
def agg_percentile(spark, d):
    return rd(spark, d, "events").groupBy("event_type").agg(F.round(F.expr("percentile(value, 0.98)"), 6).alias("p98"), F.round(F.expr("percentile(value, 0.5)"), 6).alias("p50"))


@query("agg_min_by", "select user_id, arg_min(event_id, ts) as first_event, arg_max(event_id, ts) as last_event from events group by 1")
def agg_min_by(spark, d):
    return rd(spark, d, "events").groupBy("user_id").agg(F.min_by("event_id", "ts").alias("first_event"), F.max_by("event_id", "ts").alias("last_event"))


@query("agg_moments", "select l_returnflag, count(*) as n, round(stddev_samp(l_quantity), 6) as sd, round(corr(l_quantity, l_extendedprice), 6) as r from lineitem group by 1")
def agg_moments(spark, d):
    return rd(spark, d, "lineitem").groupBy("l_returnflag").agg(F.count("*").alias("n"), F.round(F.stddev_samp("l_quantity"), 6).alias("sd"), F.round(F.corr("l_quantity", "l_extendedprice"), 6).alias("r"))


@query("agg_sketches")
def agg_sketches(spark, d):
    """Approximate: distinct users of days merged to weeks by sketch union, and an approximate quantile."""
    days = rd(spark, d, "events").groupBy(F.floor(_hour() / 24).alias("day")).agg(F.hll_sketch_agg("user_id").alias("sketch"), F.expr("approx_percentile(value, 0.9)").alias("p90"))
    return days.groupBy(F.floor(F.col("day") / 7).alias("week")).agg(F.hll_sketch_estimate(F.hll_union_agg("sketch")).alias("users"), F.max("p90").alias("p90"))


_DISTINCT = " union all ".join(f"select {lvl} as lvl, t // {1 << (lvl - 1)} - {back} as j, user_id from (select {HOUR} - 473352 as t, user_id from events)" for lvl in (2, 4, 6) for back in (0, 1))


@query("monitor_distinct", f"select lvl, j, count(distinct user_id) as agg from ({_DISTINCT}) where j >= 0 group by lvl, j having count(distinct user_id) >= 60")
def monitor_distinct(spark, d):
    """Distinct users per window of the overlapping pyramid (a monotone aggregate): windows with 60 or more."""
    t = (_hour() - 473_352).alias("t")
    events = rd(spark, d, "events").select(t, "user_id").distinct()
    each = F.array(*(F.struct(F.lit(lvl).alias("lvl"), (F.shiftright("t", lvl - 1) - back).alias("j")) for lvl in (2, 4, 6) for back in (0, 1)))
    return events.select("user_id", F.explode(each).alias("x")).select("x.*", "user_id").where("j >= 0").groupBy("lvl", "j").agg(F.countDistinct("user_id").alias("agg")).where("agg >= 60")


# Windows, sort, top-k.
@query("win_rank_bursts", f"with s as ({I.BY_TYPE.sql}) select event_type, t, v, rank() over w as r, dense_rank() over w as dr from s window w as (partition by event_type order by v desc) qualify rank() over w <= 3")
def win_rank_bursts(spark, d):
    w = Window.partitionBy("event_type").orderBy(F.desc("v"))
    return I.BY_TYPE.make(spark, d).select("event_type", "t", "v", F.rank().over(w).cast("long").alias("r"), F.dense_rank().over(w).cast("long").alias("dr")).where("r <= 3")


@query("win_lag_gap", f"with s as ({I.BY_TYPE.sql}) select event_type, t, coalesce(t - lag(t) over (partition by event_type order by t), -1) as gap, coalesce(lead(v) over (partition by event_type order by t), -1) as next_v from s")
def win_lag_gap(spark, d):
    w = Window.partitionBy("event_type").orderBy("t")
    return I.BY_TYPE.make(spark, d).select("event_type", "t", F.coalesce(F.col("t") - F.lag("t").over(w), F.lit(-1)).alias("gap"), F.coalesce(F.lead("v").over(w), F.lit(-1)).alias("next_v"))


@query("win_running", f"with s as ({I.BY_TYPE.sql}) select event_type, t, cast(sum(v) over (partition by event_type order by t) as bigint) as total from s")
def win_running(spark, d):
    return I.BY_TYPE.make(spark, d).select("event_type", "t", F.sum("v").over(Window.partitionBy("event_type").orderBy("t")).alias("total"))


@query("win_range_frame", f"with s as ({I.BY_TYPE.sql}) select event_type, t, cast(sum(v) over (partition by event_type order by t range between 5 preceding and current row) as bigint) as recent from s")
def win_range_frame(spark, d):
    return I.BY_TYPE.make(spark, d).select("event_type", "t", F.sum("v").over(Window.partitionBy("event_type").orderBy("t").rangeBetween(-5, 0)).alias("recent"))


@query("win_ntile", "select c_custkey, c_mktsegment, ntile(4) over (partition by c_mktsegment order by c_acctbal, c_custkey) as quarter from customer")
def win_ntile(spark, d):
    return rd(spark, d, "customer").select("c_custkey", "c_mktsegment", F.ntile(4).over(Window.partitionBy("c_mktsegment").orderBy("c_acctbal", "c_custkey")).cast("long").alias("quarter"))


@query("win_distribution", "select s_suppkey, round(percent_rank() over w, 6) as pr, round(cume_dist() over w, 6) as cd, first_value(s_suppkey) over w as low from supplier window w as (partition by s_nationkey order by s_acctbal, s_suppkey)")
def win_distribution(spark, d):
    w = Window.partitionBy("s_nationkey").orderBy("s_acctbal", "s_suppkey")
    return rd(spark, d, "supplier").select("s_suppkey", F.round(F.percent_rank().over(w), 6).alias("pr"), F.round(F.cume_dist().over(w), 6).alias("cd"), F.first("s_suppkey").over(w).alias("low"))


@query("topk_windows", f"with s as ({I.VOLUME_MINUTE.sql}) select t, v from s order by v desc, t limit 20")
def topk_windows(spark, d):
    return I.VOLUME_MINUTE.make(spark, d).orderBy(F.desc("v"), "t").limit(20)


@query("topk_per_key", f"with s as ({I.BY_USER.sql}) select user_id, t, v from s qualify row_number() over (partition by user_id order by v desc, t) <= 2")
def topk_per_key(spark, d):
    place = F.row_number().over(Window.partitionBy("user_id").orderBy(F.desc("v"), "t"))
    return I.BY_USER.make(spark, d).withColumn("place", place).where("place <= 2").select("user_id", "t", "v")


# Sets.
_U = "select distinct user_id from events where event_type = "


@query("set_union", f"({_U}'error') union ({_U}'purchase')")
def set_union(spark, d):
    e = rd(spark, d, "events")
    return e.where("event_type = 'error'").select("user_id").union(e.where("event_type = 'purchase'").select("user_id")).distinct()


@query("set_intersect", f"({_U}'error') intersect ({_U}'purchase')")
def set_intersect(spark, d):
    e = rd(spark, d, "events")
    return e.where("event_type = 'error'").select("user_id").intersect(e.where("event_type = 'purchase'").select("user_id"))


@query("set_except", "(select n_nationkey as k from nation) except (select s_nationkey as k from supplier where s_acctbal < 0)")
def set_except(spark, d):
    return rd(spark, d, "nation").select(F.col("n_nationkey").alias("k")).subtract(rd(spark, d, "supplier").where("s_acctbal < 0").select(F.col("s_nationkey").alias("k")))


# Strings, dates, numbers, arrays, maps.
@query("str_tokens", "select lang, count(*) as tokens, count(distinct w) as words from (select lang, unnest(regexp_extract_all(lower(text), '[a-z]+')) as w from documents) group by lang")
def str_tokens(spark, d):
    words = rd(spark, d, "documents").select("lang", F.explode(F.regexp_extract_all(F.lower("text"), F.lit("[a-z]+"), F.lit(0))).alias("w"))
    return words.groupBy("lang").agg(F.count("*").alias("tokens"), F.countDistinct("w").alias("words"))


@query("str_html_mentions", "select page_id, len(regexp_extract_all(regexp_replace(lower(html), '<[^>]*>', ' ', 'g'), '[a-z]+')) as words from pages")
def str_html_mentions(spark, d):
    plain = F.regexp_replace(F.lower("html"), "<[^>]*>", " ")
    return rd(spark, d, "pages").select("page_id", F.size(F.regexp_extract_all(plain, F.lit("[a-z]+"), F.lit(0))).cast("long").alias("words"))


@query("turn_mentions", "select turn, count(*) as turns, cast(sum(len(regexp_extract_all(lower(text), '[a-z]+'))) as bigint) as words from conversations group by turn")
def turn_mentions(spark, d):
    return rd(spark, d, "conversations").groupBy("turn").agg(F.count("*").alias("turns"), F.sum(F.regexp_count(F.lower("text"), F.lit("[a-z]+"))).cast("long").alias("words"))


@query("benchmark_terms", "select w as term, count(distinct item_id) as items from (select item_id, unnest(regexp_extract_all(lower(text), '[a-z]+')) as w from benchmark) group by w having count(distinct item_id) >= 3")
def benchmark_terms(spark, d):
    words = rd(spark, d, "benchmark").select("item_id", F.explode(F.regexp_extract_all(F.lower("text"), F.lit("[a-z]+"), F.lit(0))).alias("term"))
    return words.groupBy("term").agg(F.countDistinct("item_id").alias("items")).where("items >= 3")


@query("date_bucket", "select cast(year(l_shipdate) as int) as y, cast(month(l_shipdate) as int) as m, count(*) as n from lineitem group by 1, 2")
def date_bucket(spark, d):
    return rd(spark, d, "lineitem").groupBy(F.year("l_shipdate").alias("y"), F.month("l_shipdate").alias("m")).agg(F.count("*").alias("n"))


@query("date_session_gap", "with g as (select user_id, ts, case when ts - lag(ts) over (partition by user_id order by ts) <= interval 6 hour then 0 else 1 end as fresh from events), r as (select *, sum(fresh) over (partition by user_id order by ts) as run from g) select user_id, cast(run as bigint) as run, count(*) as n from r group by all")
def date_session_gap(spark, d):
    w = Window.partitionBy("user_id").orderBy("ts")
    fresh = F.when(F.col("ts") - F.lag("ts").over(w) <= F.expr("interval 6 hours"), 0).otherwise(1)
    return rd(spark, d, "events").select("user_id", "ts", fresh.alias("fresh")).withColumn("run", F.sum("fresh").over(w)).groupBy("user_id", "run").agg(F.count("*").alias("n"))


@query("math_levels", f"with s as ({I.VOLUME_MINUTE.sql}) select cast(floor(log2(v)) as int) as lvl, count(*) as n, max(v) as top from s where v > 0 group by 1")
def math_levels(spark, d):
    return I.VOLUME_MINUTE.make(spark, d).where("v > 0").groupBy(F.floor(F.log2("v")).cast("int").alias("lvl")).agg(F.count("*").alias("n"), F.max("v").alias("top"))


@query("array_prefix", f"with s as ({I.HOURLY.sql}) select t // 24 as day, t, cast(sum(v) over (partition by t // 24 order by t) as bigint) as prefix from s")
def array_prefix(spark, d):
    """Prefix sums of a day by array functions."""
    days = I.HOURLY.make(spark, d).groupBy(F.floor(F.col("t") / 24).alias("day")).agg(F.sort_array(F.collect_list(F.struct("t", "v"))).alias("e"))
    sums = F.transform("e", lambda x, i: F.struct(x["t"].alias("t"), F.aggregate(F.slice("e", 1, i + 1), F.lit(0).cast("long"), lambda a, y: a + y["v"]).alias("prefix")))
    return days.select("day", F.inline(sums))


@query("map_profile", "select user_id, cast(coalesce(sum(n) filter (where event_type = 'error'), 0) as bigint) as errors, count(*) as kinds from (select user_id, event_type, count(*) as n from events group by 1, 2) group by 1")
def map_profile(spark, d):
    per = rd(spark, d, "events").groupBy("user_id", "event_type").agg(F.count("*").alias("n"))
    maps = per.groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m"))
    return maps.select("user_id", F.coalesce(F.try_element_at("m", F.lit("error")), F.lit(0)).alias("errors"), F.size("m").cast("long").alias("kinds"))


# User-defined functions.
@query("udf_normal_cdf")
def udf_normal_cdf(spark, d):
    """Of the events' values, as deviations from their mean in units of the mean (down to tenths), how many there are and the normal
    model's share below."""
    cents = rd(spark, d, "events").select(_cents().alias("c")).where("c is not null")
    whole = cents.agg(F.count("*").alias("n"), F.sum("c").alias("s"))
    tenths = cents.groupBy("c").agg(F.count("*").alias("k")).crossJoin(whole).select("k", F.floor((F.col("c") * F.col("n") - F.col("s")) * 10 / F.col("s")).alias("tenth"))
    x = F.col("tenth") / 10
    return tenths.groupBy("tenth").agg(F.sum("k").alias("events")).select(x.alias("x"), "events", F.round(normal_cdf(x), 9).alias("cdf"))


@query("udaf_spread", "select event_type, round(max(value) - min(value), 6) as spread from events group by 1")
def udaf_spread(spark, d):
    @F.pandas_udf("double")
    def spread(v: pd.Series) -> float:
        return float(v.max() - v.min())

    return rd(spark, d, "events").groupBy("event_type").agg(F.round(spread("value"), 6).alias("spread"))


@query("udtf_bursts", f"with s as ({I.BY_TYPE.sql}), b as (select event_type, t, v, t - row_number() over (partition by event_type order by t) as g from s where v >= 3) select event_type, min(t) as first_t, max(t) as last_t, cast(sum(v) as bigint) as total from b group by event_type, g")
def udtf_bursts(spark, d):
    """Runs of busy units per key, by a table function over a partitioned, ordered table."""

    @F.udtf(returnType="event_type string, first_t bigint, last_t bigint, total bigint")
    class Runs:
        def __init__(self):
            self.run = None

        def eval(self, row):
            if row["v"] < 3:
                return
            if self.run and row["t"] == self.run[2] + 1:
                self.run[2] = row["t"]
                self.run[3] += row["v"]
            else:
                if self.run:
                    yield tuple(self.run)
                self.run = [row["event_type"], row["t"], row["t"], row["v"]]

        def terminate(self):
            if self.run:
                yield tuple(self.run)

    name = f"burst_runs_{uuid.uuid4().hex}"
    spark.udtf.register(name, Runs)
    I.BY_TYPE.make(spark, d).createOrReplaceTempView(f"series_{name}")
    return spark.sql(f"select * from {name}(table(series_{name}) partition by event_type order by t)")


@query("map_in_pandas", "select event_type, count(*) as n from events where value > 50 group by 1")
def map_in_pandas(spark, d):
    def keep(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for p in parts:
            yield p[p["value"] > 50]

    return rd(spark, d, "events").select("event_type", "value").mapInPandas(keep, "event_type string, value double").groupBy("event_type").agg(F.count("*").alias("n"))


# SQL, plans, files.
@query("sql_detect", f"with s as ({I.COUNT_MINUTE.sql}), d as (select cast(g.t as bigint) as t, coalesce(v, 0) as v from range(43200) g(t) left join s using (t)), y as (select t as t_start, cast(sum(v) over (order by t rows between current row and 9 following) as bigint) as agg from d) select t_start, agg from y where agg >= 9 and t_start + 10 <= 43200")
def sql_detect(spark, d):
    """The detector's alarms through a view and SQL with a named parameter."""
    alarms = detect(I.COUNT_MINUTE.make(spark, d), fixed_thresholds(spark, {10: 9}), MonitorSpec("count", (10,), I.COUNT_MINUTE.n))
    return spark.sql("select t_start, agg from {alarms} where agg >= :least", alarms=alarms, args={"least": 9})


_LEVELS = "recursive l(lvl, size) as (select 1, cast(2 as bigint) union all select lvl + 1, size * 2 from l where lvl < 20)"


@query("sql_recursive_levels", f"with {_LEVELS}, s as ({I.COUNT_MINUTE.sql}) select lvl, size, count(distinct t // size) as blocks from l, s group by lvl, size")
def sql_recursive_levels(spark, d):
    """Levels by recursion, and how many blocks of each hold events."""
    return spark.sql(f"with {_LEVELS} select lvl, size, count(distinct t div size) as blocks from l, {{s}} group by lvl, size", s=I.COUNT_MINUTE.make(spark, d))


@query("io_roundtrip", f"select t, v from ({I.COUNT_MINUTE.sql}) where t between 1000 and 3000")
def io_roundtrip(spark, d):
    """A series written by time chunk and read back in part: whole chunks are pruned."""
    import tempfile

    top = spark.conf.get("spark.checkpoint.dir", None) or tempfile.mkdtemp(prefix="spanwatch-")
    path = f"{top.rstrip('/')}/series-{uuid.uuid4().hex}"
    IO.save_series(I.COUNT_MINUTE.make(spark, d), path, 1 << 12)
    return IO.load_series(spark, path, 1_000, 3_000, 1 << 12).select("t", "v")


@query("hopping_only", f"with s as ({I.COUNT_MINUTE.sql}) select lvl, count(*) as alarms from (select lvl, j, sum(v) as v from (" + " union all ".join(f"select {lvl} as lvl, t // {1 << (lvl - 1)} - {back} as j, v from s" for lvl in (3, 5) for back in (0, 1)) + ") where j >= 0 group by lvl, j) where v >= lvl * 3 group by lvl")
def hopping_only(spark, d):
    """Only hopping windows of two fixed sizes: what a fixed choice of lengths finds."""
    from spanwatch.functions.aggregates import KINDS
    from spanwatch.operators.pyramid import overlap_pyramid

    p = overlap_pyramid(I.COUNT_MINUTE.make(spark, d), [3, 5], KINDS["count"])
    return p.where(F.col("v") >= F.col("lvl") * 3).groupBy("lvl").agg(F.count("*").alias("alarms"))
