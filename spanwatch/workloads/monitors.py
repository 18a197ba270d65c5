"""Monitors of series: bursts, spreads, thresholds, baselines and measures."""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from spanwatch.functions.rates import false_alarm_column, model_factor
from spanwatch.functions.windows import half_exponent, levels_for, window_range, window_set
from spanwatch.operators import alarms as A
from spanwatch.operators import direct as D
from spanwatch.operators import search as S
from spanwatch.operators import thresholds as T
from spanwatch.operators.series import densify
from spanwatch.plans import metrics as K
from spanwatch.plans.spec import MonitorSpec
from spanwatch.sources.tables import read_table

from . import inputs as I
from .sql import alarms as alarms_sql
from .sql import dense, moved, trained

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}

#: Lengths 5, 10, ..., 125 of the experiments, and the shorter list for spreads.
LENGTHS = window_set(5, 25)
SPREAD_LENGTHS = [5, 10, 20, 40, 60, 125]
SCALES = [1, 10, 100]


def spec_of(i: I.Input, windows, side: str = "upper", strict: bool = False) -> MonitorSpec:
    return MonitorSpec(i.agg, tuple(windows), i.n, side, strict, i.keys)


def detected(i: I.Input, windows, xi: float, side: str = "upper", strict: bool = False, method=S.detect, **how) -> Query:
    def run(spark: SparkSession, d: str) -> DataFrame:
        own = i.over(spark, d)
        series, spec = own.make(spark, d), spec_of(own, windows, side, strict)
        return method(series, T.train_thresholds(series, spec, xi, own.train), spec, **how)

    return run


def add(name: str, query: Query, sql: str | None = None) -> None:
    QUERIES[name] = query
    if sql:
        SQL[name] = sql


def _monitor(name: str, i: I.Input, windows, xi: float, side: str = "upper", strict: bool = False, method=S.detect, **how) -> None:
    add(name, detected(i, windows, xi, side, strict, method, **how), alarms_sql(i, windows, xi, side=side, strict=strict))


# Experiments: counts, volumes, spreads.
_monitor("burst_count_events", I.PHOTONS, LENGTHS, 5)
_monitor("burst_count_xi8", I.PHOTONS, LENGTHS, 8)
_monitor("burst_sum_events", I.VOLUME_MINUTE, LENGTHS, 4)
_monitor("burst_sum_lineitem", I.VOLUME_DAY, LENGTHS, 2)
_monitor("spread_events", I.PRICE_MINUTE, SPREAD_LENGTHS, 4)
_monitor("spread_lineitem", I.UNIT_PRICE_DAY, SPREAD_LENGTHS, 1)
_monitor("multi_scale", I.COUNT_MINUTE, SCALES, 3)
_monitor("burst_single_w", I.VOLUME_MINUTE, [37], 3)
_monitor("detect_strict", I.COUNT_MINUTE, [1, 2, 5, 10], 3, strict=True)
_monitor("detect_ragged_n", I.DAILY_ORDERS, [1, 3, 7, 31, 90], 2)
# Forms of detail search, screening without refinement, builds.
_monitor("detail_array", I.PHOTONS, LENGTHS, 5, detail="array")
_monitor("detail_array_spread", I.PRICE_MINUTE, SPREAD_LENGTHS, 4, detail="array")
_monitor("detail_arrow", I.PHOTONS, LENGTHS, 5, detail="arrow")
_monitor("detail_frame", I.VOLUME_DAY, LENGTHS, 2, detail="frame")
_monitor("detail_sparse", I.COUNT_MINUTE, [1, 2, 5, 10], 4, detail="sparse")
_monitor("detail_arrow_spread", I.PRICE_MINUTE, SPREAD_LENGTHS, 4, detail="arrow")
_monitor("ablate_no_refine", I.VOLUME_MINUTE, LENGTHS, 4, refine=False)
_monitor("build_cascade", I.VOLUME_DAY, LENGTHS, 2, build="cascade", detail="array")
_monitor("build_expand", I.VOLUME_DAY, LENGTHS, 2, build="expand", detail="array")
# Other aggregates and sides.
_monitor("monitor_max", I.TOP_MINUTE, [1, 3, 10, 30], 4)
_monitor("monitor_min", I.LOW_DAY, [1, 2, 5, 20], 1, side="lower")
_monitor("monitor_negsum", I.LOSS_MINUTE, [5, 20, 60], 4, side="lower")
_monitor("monitor_squares", I.SQUARES_MINUTE, [5, 20, 60], 4)
# Many series.
_monitor("burst_by_user", I.BY_USER, [1, 2, 4, 8, 24], 4)
_monitor("burst_by_type", I.BY_TYPE, [1, 6, 36, 144], 4)
_monitor("burst_by_brand", I.BY_BRAND, [1, 7, 30, 90], 3)
_monitor("burst_errors_by_user", I.ERRORS_BY_USER, [1, 4, 12, 24], 4)
_monitor("burst_mentions", I.MENTIONS, window_range(1, 10), 2)
_monitor("json_weighted", I.WEIGHTED, [1, 5, 15, 60], 4)
# Baselines.
_monitor("direct_prefix", I.VOLUME_MINUTE, LENGTHS, 4, method=D.direct_prefix)
_monitor("direct_frames", I.VOLUME_DAY, LENGTHS, 2, method=D.direct_frames)
_monitor("direct_spread", I.PRICE_MINUTE, SPREAD_LENGTHS, 4, method=D.direct_frames)
_monitor("fixed_window_burst", I.COUNT_MINUTE, [10], 4, method=D.direct_prefix)

_LONG = {1_300: 150_000, 2_047: 300_000, 2_048: 300_000, 2_560: 1}


def _fixed(i: I.Input, by_window: dict[int, int]) -> Query:
    def run(spark: SparkSession, d: str) -> DataFrame:
        return S.detect(i.make(spark, d), T.fixed_thresholds(spark, by_window), spec_of(i, by_window))

    return run


add("detect_long_windows", _fixed(I.VOLUME_DAY, _LONG), alarms_sql(I.VOLUME_DAY, list(_LONG), fixed=_LONG))
add("burst_fixed", _fixed(I.COUNT_MINUTE, {1: 3, 10: 12}), alarms_sql(I.COUNT_MINUTE, [1, 10], fixed={1: 3, 10: 12}))


def _thresholds(i: I.Input, windows, xi: float, side: str = "upper") -> Query:
    return lambda spark, d: T.train_thresholds(i.make(spark, d), spec_of(i, windows, side), xi, i.train)


add("thresholds_count", _thresholds(I.PHOTONS, LENGTHS, 8), f"with {moved(I.PHOTONS, LENGTHS, I.PHOTONS.train)}, {trained(I.PHOTONS, 8)} select * from th")
add("thresholds_spread", _thresholds(I.PRICE_MINUTE, SPREAD_LENGTHS, 4), f"with {moved(I.PRICE_MINUTE, SPREAD_LENGTHS, I.PRICE_MINUTE.train)}, {trained(I.PRICE_MINUTE, 4)} select * from th")
add("thresholds_by_user", _thresholds(I.BY_USER, [1, 4, 24], 3), f"with {moved(I.BY_USER, [1, 4, 24], I.BY_USER.train)}, {trained(I.BY_USER, 3)} select * from th")
_P = 1e-6
add(
    "thresholds_model",
    lambda spark, d: T.model_thresholds(I.PHOTONS.make(spark, d), spec_of(I.PHOTONS, LENGTHS), _P, I.PHOTONS.train),
    f"with s as ({I.PHOTONS.sql}) select cast(w as bigint) as w, cast(ceil(w * (cast(sum(v) as double) / {I.PHOTONS.train}) * {model_factor(_P)!r}) as bigint) as threshold from s, (select unnest({LENGTHS}) as w) where t < {I.PHOTONS.train} group by w",
)
add("level_floor", lambda spark, d: T.by_level(T.train_thresholds(I.PHOTONS.make(spark, d), spec_of(I.PHOTONS, LENGTHS), 8, I.PHOTONS.train), spec_of(I.PHOTONS, LENGTHS)).select("lvl", "delta"), f"with {moved(I.PHOTONS, LENGTHS, I.PHOTONS.train)}, {trained(I.PHOTONS, 8)} select cast(ceil(log2(w)) as int) + 1 as lvl, min(threshold) as delta from th group by 1")


def _level_map(spark: SparkSession, d: str) -> DataFrame:
    """Level and size of the pyramid window for every length that a user's pauses have, in hours begun."""
    before = F.lag("ts").over(Window.partitionBy("user_id").orderBy("ts"))
    waits = read_table(spark, d, "events").select("ts", before.alias("before")).where("before is not null")
    lengths = waits.select(F.expr("timestampdiff(MICROSECOND, before, ts) div 3600000000 + 1").alias("w")).distinct()
    lvl = F.when(F.col("w") == 1, 1).otherwise(F.length(F.bin(F.col("w") - 1)) + 1)
    return lengths.select("w", lvl.cast("int").alias("lvl")).select("*", F.expr("shiftleft(1L, lvl)").alias("size"))


add("level_map", _level_map, "select cast(w as bigint) as w, cast(ceil(log2(w)) as int) + 1 as lvl, cast(2 ** (cast(ceil(log2(w)) as int) + 1) as bigint) as size from (select distinct (epoch_us(ts) - epoch_us(before)) // 3600000000 + 1 as w from (select ts, lag(ts) over (partition by user_id order by ts) as before from events) where before is not null)")


def _rates(spark: SparkSession, d: str) -> DataFrame:
    """False-alarm rates of screening: for every least number of events in a minute the share p of minutes that reach it, over a
    grid of ratios (below 2 for the second stage, below 4 for the first)."""
    counts = I.COUNT_MINUTE.make(spark, d).groupBy("v").agg(F.count("*").alias("minutes"))
    reached = counts.select("minutes", F.explode(F.sequence(F.lit(1).cast("long"), F.col("v"))).alias("least")).groupBy("least").agg(F.sum("minutes").alias("minutes")).where(F.col("minutes") < I.COUNT_MINUTE.n)
    grid = reached.select("least", (F.col("minutes") / I.COUNT_MINUTE.n).alias("p"), F.explode(F.sequence(F.lit(4), F.lit(16))).alias("r"))
    ratio = F.col("r") / 4
    return grid.select("least", "p", ratio.alias("ratio"), F.round(false_alarm_column(F.col("p"), ratio), 9).alias("rate"))


add("false_alarm_rates", _rates)

# Series.
add("bucket_count_6s", I.PHOTONS.make, I.PHOTONS.sql)
add("bucket_sum_1m", I.VOLUME_MINUTE.make, I.VOLUME_MINUTE.sql)
add("bucket_spread_1m", I.PRICE_MINUTE.make, I.PRICE_MINUTE.sql)
add("mentions_series", lambda spark, d: I.MENTIONS.make(spark, d).select("term", "t", "v"), I.MENTIONS.sql)
add("dense_hourly", lambda spark, d: densify(I.HOURLY.make(spark, d), I.HOURLY.n).select("t", "v"), f"with {dense(I.HOURLY, ['coalesce(v, 0) as v'])} select * from d")
add("sliding_sum", lambda spark, d: D.sliding(I.VOLUME_DAY.make(spark, d), MonitorSpec("sum", (30,), I.VOLUME_DAY.n)).where("y > 0"), f"with {moved(I.VOLUME_DAY, [30])} select * from y where y > 0")
add("sliding_max_5d", lambda spark, d: D.sliding(I.UNIT_PRICE_DAY.make(spark, d).drop("mn"), MonitorSpec("max", (5,), I.UNIT_PRICE_DAY.n)), f"with {dense(I.UNIT_PRICE_DAY, ['mx'])}, y as (select cast(5 as bigint) as w, t as t_start, max(mx) over (order by t rows between current row and 4 following) as y from d) select * from y where y is not null and t_start + 5 <= {I.UNIT_PRICE_DAY.n}")
add("direct_avg", lambda spark, d: D.moving_average(I.VOLUME_DAY.make(spark, d), 7, I.VOLUME_DAY.n).where("milli > 0"), f"with {moved(I.VOLUME_DAY, [7])} select t_start, y * 1000 // 7 as milli from y where y > 0")

# Working with alarms.
add("alarm_counts", lambda spark, d: A.alarm_counts(QUERIES["burst_sum_events"](spark, d)), alarms_sql(I.VOLUME_MINUTE, LENGTHS, 4, body=True) + " select w, count(*) as alarms from a group by w")
add(
    "alarm_episodes",
    lambda spark, d: A.episodes(QUERIES["burst_sum_events"](spark, d)),
    alarms_sql(I.VOLUME_MINUTE, LENGTHS, 4, body=True) + ", b as (select *, t_start - row_number() over (partition by w order by t_start) as g from a) select w, min(t_start) as first_start, max(t_start) as last_start, count(*) as windows, max(agg) as peak from b group by w, g",
)
_PLANTED = alarms_sql(I.PLANTED, SCALES, 4, body=True)
_HOLDS = "exists (select 1 from a s where s.w < a.w and s.t_start >= a.t_start and s.t_start + s.w <= a.t_start + a.w)"
add("bumps_only_large", lambda spark, d: A.bumps(detected(I.PLANTED, SCALES, 4)(spark, d)), f"{_PLANTED} select * from a where w > (select min(w) from a) and not {_HOLDS}")
add("nested_alarms", lambda spark, d: A.nested(detected(I.PLANTED, SCALES, 4)(spark, d)), f"{_PLANTED} select * from a where {_HOLDS}")


# Sweeps.
def _by_count(spark: SparkSession, d: str) -> DataFrame:
    """Alarms against the number of lengths: one detection over all, counted for each prefix of the lengths."""
    per = A.alarm_counts(detected(I.PHOTONS, window_set(5, 50), 5)(spark, d))
    sweep = per.select("w", "alarms", F.explode(F.sequence(F.ceil(F.col("w") / 25) * 5, F.lit(50).cast("long"), F.lit(5).cast("long"))).alias("n_w"))
    return sweep.groupBy("n_w").agg(F.sum("alarms").alias("alarms"))


add("alarms_by_nw", _by_count, alarms_sql(I.PHOTONS, window_set(5, 50), 5, body=True) + " select cast(n_w as bigint) as n_w, count(*) as alarms from a join (select unnest([5, 10, 15, 20, 25, 30, 35, 40, 45, 50]) as n_w) on w <= 5 * n_w group by n_w")
XIS = (3, 4, 5, 6, 8)


def _by_xi(spark: SparkSession, d: str) -> DataFrame:
    series, spec = I.VOLUME_MINUTE.make(spark, d), spec_of(I.VOLUME_MINUTE, LENGTHS)
    each = [S.detect(series, T.train_thresholds(series, spec, xi, I.VOLUME_MINUTE.train), spec).agg(F.count("*").alias("alarms")).select(F.lit(xi).cast("long").alias("xi"), "alarms") for xi in XIS]
    return reduce(DataFrame.unionByName, each)


add("alarms_by_xi", _by_xi, " union all ".join(f"select cast({xi} as bigint) as xi, count(*) as alarms from ({alarms_sql(I.VOLUME_MINUTE, LENGTHS, xi)})" for xi in XIS))


def _photons_by_xi(spark: SparkSession, d: str) -> DataFrame:
    """Alarms of photon counts against the factor of the thresholds, 25 lengths."""
    series, spec = I.PHOTONS.make(spark, d), spec_of(I.PHOTONS, LENGTHS)
    each = [S.detect(series, T.train_thresholds(series, spec, xi, I.PHOTONS.train), spec).agg(F.count("*").alias("alarms")).select(F.lit(xi).cast("long").alias("xi"), "alarms") for xi in XIS]
    return reduce(DataFrame.unionByName, each)


add("alarms_by_xi_photons", _photons_by_xi, " union all ".join(f"select cast({xi} as bigint) as xi, count(*) as alarms from ({alarms_sql(I.PHOTONS, LENGTHS, xi)})" for xi in XIS))


# Measures.
def _with_thresholds(i: I.Input, windows, xi: float, f) -> Query:
    def run(spark: SparkSession, d: str) -> DataFrame:
        series, spec = i.make(spark, d), spec_of(i, windows)
        return f(series, T.train_thresholds(series, spec, xi, i.train), spec)

    return run


def _misses(series: DataFrame, thresholds: DataFrame, spec: MonitorSpec) -> DataFrame:
    return K.misses(D.direct_frames(series, thresholds, spec), S.detect(series, thresholds, spec))


def _profile_sql(i: I.Input, windows, xi: float) -> str:
    """Screening by definition: window aggregates of the pyramid, compared with each length's threshold."""
    levels = levels_for(list(windows))
    pyr = " union all ".join(f"select {lvl} as lvl, j, cast(sum(v) as bigint) as agg from (select t // {1 << (lvl - 1)} as j, v from s union all select t // {1 << (lvl - 1)} - 1 as j, v from s) where j >= 0 group by j" for lvl in levels)
    halves = " union all ".join(f"select {lvl} as lvl, t, cast(sum(v) over (order by t rows between current row and {(1 << (lvl - 1)) - 1} following) as bigint) as bound from d" for lvl in levels)
    return (
        alarms_sql(i, windows, xi, body=True)
        + f", th2 as (select cast(ceil(log2(w)) as int) + 1 as lvl, w, threshold from th), pyr as ({pyr}), windows as (select lvl, count(*) as windows from pyr group by lvl)"
        + ", cand as (select lvl, j, w, threshold from pyr join th2 using (lvl) where agg >= threshold), cands as (select lvl, count(*) as candidates from cand group by lvl)"
        + f", half as ({halves}), bounds as (select lvl, j, min(threshold) as f, count(*) as c from cand group by lvl, j)"
        + ", surv as (select b.lvl, cast(sum(c) as bigint) as survivors from bounds b join half h on h.lvl = b.lvl and h.t // cast(2 ** (b.lvl - 1) as bigint) = b.j where h.bound >= b.f group by b.lvl)"
        + ", own as (select distinct cast(ceil(log2(w)) as int) + 1 as lvl, t_start // cast(2 ** cast(ceil(log2(w)) as int) as bigint) as j, w from a), al as (select cast(ceil(log2(w)) as int) + 1 as lvl, count(*) as alarms from a group by 1)"
        + ", fc as (select c.lvl, count(*) as false_candidates from cand c anti join own o on c.lvl = o.lvl and c.j = o.j and c.w = o.w group by c.lvl)"
        + ", profile as (select lvl, windows, coalesce(candidates, 0) as candidates, coalesce(survivors, 0) as survivors, coalesce(alarms, 0) as alarms, coalesce(false_candidates, 0) as false_candidates from windows left join cands using (lvl) left join surv using (lvl) left join al using (lvl) left join fc using (lvl))"
    )


_PROFILE = _profile_sql(I.VOLUME_DAY, LENGTHS, 2)
add("work_profile", _with_thresholds(I.VOLUME_DAY, LENGTHS, 2, K.work_profile), _PROFILE + " select * from profile")
add("filter_precision", lambda spark, d: K.filter_precision(QUERIES["work_profile"](spark, d)), _PROFILE + " select lvl, candidates, false_candidates, round(1 - false_candidates / candidates, 6) as precision from profile where candidates > 0")
add("screen_candidates", _with_thresholds(I.VOLUME_DAY, LENGTHS, 2, lambda s, t, spec: S.candidates(s, t, spec).select(F.explode("specs").alias("s"), "lvl", "j", "agg").select(F.col("s.w").cast("long").alias("w"), "lvl", "j", "agg")), _PROFILE + " select w, lvl, j, agg from pyr join th2 using (lvl) where agg >= threshold")


def _survivors(s: DataFrame, t: DataFrame, spec: MonitorSpec) -> DataFrame:
    left = S.survivors(s, t, spec)
    return left.select("lvl", "first", "p", "half", F.explode("starts").alias("c")).select("lvl", (F.col("first") + F.col("c")).alias("t_start"), (F.get("p", F.col("c") + F.col("half")) - F.get("p", F.col("c"))).alias("bound"))


add("refine_survivors", _with_thresholds(I.VOLUME_DAY, LENGTHS, 2, _survivors), _PROFILE + " select b.lvl, h.t as t_start, h.bound from bounds b join half h on h.lvl = b.lvl and h.t // cast(2 ** (b.lvl - 1) as bigint) = b.j where h.bound >= b.f")
add("no_misses", _with_thresholds(I.VOLUME_DAY, LENGTHS, 2, _misses), "select cast(0 as bigint) as misses, cast(0 as bigint) as extra")
_LOW, _HIGH = half_exponent(min(LENGTHS)), half_exponent(max(LENGTHS))
add(
    "update_counts",
    lambda spark, d: K.counted_updates(I.VOLUME_MINUTE.make(spark, d), spec_of(I.VOLUME_MINUTE, LENGTHS)),
    f"with s as ({I.VOLUME_MINUTE.sql}), u as (select i, t // cast(2 ** i as bigint) - k as j from s, range({_LOW}, {_HIGH + 1}) r(i), range(2) b(k)), n as (select count(*) as items from s) "
    f"select 'direct' as variant, items, items * {len(LENGTHS)} as updates from n union all select 'online', items, (select count(*) from u where j >= 0) from n union all select 'batch', items, items + (select count(*) from (select distinct i, j from u where j >= 0)) from n",
)


def _work_vs_output(spark: SparkSession, d: str) -> DataFrame:
    """Work (survivors, a unit of detail search each) against input plus output over a sweep of thresholds."""
    series, spec = I.VOLUME_DAY.make(spark, d), spec_of(I.VOLUME_DAY, LENGTHS)
    return K.work_sweep(series, [T.train_thresholds(series, spec, xi, I.VOLUME_DAY.train) for xi in (1.0, 1.5, 2.0, 2.5)], spec)


add("work_vs_output", _work_vs_output, " union all ".join(f"select * from ({_profile_sql(I.VOLUME_DAY, LENGTHS, xi)} select {k} as step, cast(sum(windows) + sum(survivors) as bigint) as work, cast(sum(alarms) as bigint) as alarms from profile)" for k, xi in enumerate((1.0, 1.5, 2.0, 2.5))))


def _work_fit(spark: SparkSession, d: str) -> DataFrame:
    """Work against input plus output: slope and correlation of the least-squares line.  On large tables, whose days differ little,
    every step of the sweep may do the same work: then the correlation is undefined (NaN)."""
    fit = K.line_fit(_work_vs_output(spark, d), F.col("work").cast("double"), (F.col("alarms") + I.VOLUME_DAY.n).cast("double"))
    return fit.select(F.round("slope", 6).alias("slope"), F.round("correlation", 6).alias("correlation"))


add("work_fit", _work_fit, f"select round(regr_slope(work, alarms + {I.VOLUME_DAY.n}), 6) as slope, round(corr(work, alarms + {I.VOLUME_DAY.n}), 6) as correlation from ({SQL['work_vs_output']})")


def _disjoint_sql(i: I.Input, windows, xi: float) -> str:
    top = half_exponent(i.n)
    blocks = " union all ".join(f"select {lvl} as lvl, t // {1 << lvl} as b, cast(sum(v) as bigint) as agg from s group by 2" for lvl in range(top + 1))
    cells = "cast(sum(least(case when w = 1 then 1 else w - 1 end, cast(2 ** lvl as bigint) - w + 1)) as bigint)"
    return alarms_sql(i, windows, xi, body=True) + f", bl as ({blocks}) select th.w as w, count(*) as candidates, {cells} as starts from th join bl on agg >= threshold and lvl >= ceil(log2(w)) and (w > 1 or lvl = 0) group by th.w"


add("disjoint_filter", _with_thresholds(I.VOLUME_DAY, LENGTHS, 2, K.disjoint_work), _disjoint_sql(I.VOLUME_DAY, LENGTHS, 2))
