"""Pyramids, Haar decompositions, planes and window models."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from spanwatch.functions.aggregates import KINDS
from spanwatch.functions.windows import half_exponent
from spanwatch.operators import haar as H
from spanwatch.operators import models as M
from spanwatch.operators import pyramid as P
from spanwatch.operators import spatial as G
from spanwatch.operators import thresholds as T
from spanwatch.operators.series import downsample
from spanwatch.plans.spec import MonitorSpec
from spanwatch.sources.tables import read_table

from . import inputs as I
from .streams import _folder

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}


def add(name: str, query: Query, sql: str | None = None) -> None:
    QUERIES[name] = query
    if sql:
        SQL[name] = sql


LEVELS = [1, 2, 3, 4, 5, 6, 7]
_SUM = KINDS["sum"]
_S = f"with s as ({I.VOLUME_MINUTE.sql})"
_OVERLAP = f"{_S} select lvl, j, cast(sum(v) as bigint) as v from (" + " union all ".join(f"select {lvl} as lvl, t // {1 << (lvl - 1)} - {back} as j, v from s" for lvl in LEVELS for back in (0, 1)) + ") where j >= 0 group by lvl, j"
for _build, _name in (("cascade", "overlap_pyramid"), ("expand", "overlap_pyramid_expand"), ("rollup", "overlap_pyramid_rollup")):
    add(_name, lambda spark, d, b=_build: P.overlap_pyramid(I.VOLUME_MINUTE.make(spark, d), LEVELS, _SUM, build=b), _OVERLAP)
_DISJOINT = " union all ".join(f"select {lvl} as lvl, t // {1 << lvl} as b, v from s" for lvl in LEVELS)
add("disjoint_pyramid", lambda spark, d: P.blocks(I.VOLUME_MINUTE.make(spark, d), LEVELS, _SUM), f"{_S} select lvl, b, cast(sum(v) as bigint) as v from ({_DISJOINT}) group by lvl, b")
add("disjoint_pyramid_cascade", lambda spark, d: P.block_cascade(I.VOLUME_MINUTE.make(spark, d), LEVELS, _SUM), SQL["disjoint_pyramid"])
add("downsample_level", lambda spark, d: downsample(P.overlap_pyramid(I.VOLUME_MINUTE.make(spark, d), [5], _SUM)).select((F.col("j") / 2).cast("long").alias("b"), "v"), f"{_S} select t // 32 as b, cast(sum(v) as bigint) as v from s group by 1")
add("spread_pyramid", lambda spark, d: P.overlap_pyramid(I.PRICE_MINUTE.make(spark, d), [3, 6], KINDS["spread"]), f"with s as ({I.PRICE_MINUTE.sql}) select lvl, j, min(mn) as mn, max(mx) as mx from (" + " union all ".join(f"select {lvl} as lvl, t // {1 << (lvl - 1)} - {back} as j, mn, mx from s" for lvl in (3, 6) for back in (0, 1)) + ") where j >= 0 group by lvl, j")


def _sizes(spark: SparkSession, d: str) -> DataFrame:
    """Per level the windows that both pyramids really keep, counted over the volume by minutes."""
    series, levels = I.VOLUME_MINUTE.make(spark, d), list(range(1, half_exponent(I.VOLUME_MINUTE.n) + 1))
    disjoint = P.blocks(series, levels, _SUM).groupBy("lvl").agg(F.count("*").alias("disjoint"))
    return disjoint.join(P.overlap_pyramid(series, levels, _SUM).groupBy("lvl").agg(F.count("*").alias("overlap")), "lvl")


_HALF = "cast(2 ** (l - 1) as bigint)"
add("pyramid_size", _sizes, f"{_S} select cast(l as int) as lvl, count(distinct t // (2 * {_HALF})) as disjoint, count(distinct case when t // {_HALF} >= k then t // {_HALF} - k end) as overlap from s, range(1, {half_exponent(I.VOLUME_MINUTE.n) + 1}) r(l), range(2) b(k) group by l")


def _containment(spark: SparkSession, d: str) -> DataFrame:
    """Windows of lengths 1 to 64 from every minute with events that their pyramid window doesn't hold, or holds too loosely."""
    each = I.COUNT_MINUTE.make(spark, d).select(F.col("t").alias("c"), F.explode(F.sequence(F.lit(1), F.lit(64))).alias("w"))
    half = F.element_at(F.create_map(*(x for w in range(1, 65) for x in (F.lit(w), F.lit(1 << half_exponent(w)).cast("long")))), F.col("w"))
    j = F.floor(F.col("c") / half)
    held = (j * half <= F.col("c")) & (F.col("c") + F.col("w") <= (j + 2) * half) & ((half * 2 < F.col("w") * 4) | (F.col("w") == 1))
    return each.agg(F.sum((~held).cast("long")).alias("violations"))


add("containment_check", _containment, f"with s as ({I.COUNT_MINUTE.sql}), e as (select t as c, w, cast(2 ** ceil(log2(w)) as bigint) as half from s, range(1, 65) r(w)) select cast(sum(case when (c // half) * half <= c and c + w <= (c // half + 2) * half and (2 * half < 4 * w or w = 1) then 0 else 1 end) as bigint) as violations from e")


def _disjoint_misses(spark: SparkSession, d: str) -> DataFrame:
    """Per length the hours with events, of 1024, whose window crosses a block boundary at every level but the root."""
    each = I.HOURLY.make(spark, d).select(F.col("t").alias("c"), F.explode(F.sequence(F.lit(1).cast("long"), F.lit(128).cast("long"))).alias("w")).where("c + w <= 1024")
    crosses = F.floor(F.col("c") / 512) != F.floor((F.col("c") + F.col("w") - 1) / 512)
    return each.groupBy("w").agg(F.count("*").alias("windows"), F.sum(crosses.cast("long")).alias("only_root"))


add("disjoint_miss_rate", _disjoint_misses, f"with s as ({I.HOURLY.sql}) select cast(w as bigint) as w, count(*) as windows, cast(sum(case when t // 512 <> (t + w - 1) // 512 then 1 else 0 end) as bigint) as only_root from s, range(1, 129) a(w) where t + w <= 1024 group by w")

def _stored_pyramid(spark: SparkSession, d: str) -> DataFrame:
    """The pyramid stored in three appends, cut at odd places, and loaded."""
    path = f"{_folder(spark)}/pyramid"
    series = I.VOLUME_MINUTE.make(spark, d)
    cuts = [0, 14_401, 30_003, I.VOLUME_MINUTE.n]
    for i, (lo, hi) in enumerate(zip(cuts, cuts[1:])):
        P.save_pyramid(P.overlap_pyramid(series.where((F.col("t") >= lo) & (F.col("t") < hi)), LEVELS, _SUM), path, str(i))
    return P.load_pyramid(spark, path, _SUM, levels=LEVELS)


add("stored_pyramid", _stored_pyramid, _OVERLAP)

# Haar decomposition of hourly counts.
N = I.HOURLY.n
TOP = N.bit_length() - 1


def _haar(spark: SparkSession, d: str) -> DataFrame:
    return H.haar_decompose(I.HOURLY.make(spark, d), N)


_HAAR = f"with s as ({I.HOURLY.sql}), h as (" + " union all ".join(f"select {lvl} as lvl, t // {1 << lvl} as pos, sum(v) / sqrt({1 << lvl}) as avg, sum(case when t // {1 << (lvl - 1)} % 2 = 0 then v else -v end) / sqrt({1 << lvl}) as diff from s group by 2" for lvl in range(1, TOP + 1)) + ")"
_ROUND = "round(avg, 6) + 0.0 as avg, round(diff, 6) + 0.0 as diff"
add("haar_levels", lambda spark, d: _haar(spark, d).select("lvl", "pos", (F.round("avg", 6) + 0.0).alias("avg"), (F.round("diff", 6) + 0.0).alias("diff")), f"{_HAAR} select lvl, pos, {_ROUND} from h")
add("haar_roundtrip", lambda spark, d: H.haar_reconstruct(_haar(spark, d), N).select("t", F.round("v").cast("long").alias("v")), f"with s as ({I.HOURLY.sql}) select cast(g.t as bigint) as t, coalesce(v, 0) as v from range({N}) g(t) left join s using (t)")
_KEEP = 32
_TOPK = f"{_HAAR}, k as (select * from h order by round(abs(diff), 6) desc, lvl desc, pos limit {_KEEP})"
add("haar_topk", lambda spark, d: H.haar_compact(_haar(spark, d), N, _KEEP).select("lvl", "pos", (F.round("diff", 6) + 0.0).alias("diff")), f"{_TOPK} select lvl, pos, round(diff, 6) + 0.0 as diff from k")
add("haar_error", lambda spark, d: H.haar_error(_haar(spark, d), H.haar_compact(_haar(spark, d), N, _KEEP)).select(F.round("squared_error", 3).alias("squared_error")), f"{_TOPK} select round(sum(diff * diff), 3) as squared_error from h where not exists (select 1 from k where k.lvl = h.lvl and k.pos = h.pos)")

# Planes.
SIDE = 64
SQUARES = [5, 10, 25]
_E = I.embedding_cells_sql()


def _squares_sql(cells: str, windows: list[int], agg: str = "sum", axes: str = "xy", side: int = SIDE) -> str:
    near = " and ".join(f"c.{a} between g.{a} and g.{a} + w - 1" for a in axes)
    spine = ", ".join(f"range({side}) g{a}({a})" for a in axes)
    grid = ", ".join(f"cast(g{a}.{a} as bigint) as {a}" for a in axes)
    fits = " and ".join(f"g.{a} + w <= {side}" for a in axes)
    by = ", ".join(f"g.{a}" for a in axes)
    return f"cells as ({cells}), w as (select cast(unnest({windows}) as bigint) as w), g as (select {grid} from {spine}), y as (select w, {by}, cast({agg}(c.v) as bigint) as s from g, w join cells c on {near} where {fits} group by w, {by})"


add("grid_lineitem", I.lineitem_cells, I.LINEITEM_CELLS_SQL)
add("grid_embeddings", I.embedding_cells, _E)
_BLOCKS = " union all ".join(f"select {lvl} as lvl, x // {1 << lvl} as bx, y // {1 << lvl} as by, v from cells" for lvl in (1, 2, 3, 4))
add("plane_disjoint", lambda spark, d: P.blocks(I.embedding_cells(spark, d), [1, 2, 3, 4], _SUM, axes=("x", "y")).select("lvl", F.col("bx").alias("jx"), F.col("by").alias("jy"), F.col("v").alias("agg")), f'with cells as ({_E}), b as ({_BLOCKS.replace("as by", "as b_y")}) select lvl, bx as jx, b_y as jy, cast(sum(v) as bigint) as agg from b group by all')
_FAMILIES = " union all ".join(f"select {lvl} as lvl, x // {1 << (lvl - 1)} - {a} as jx, y // {1 << (lvl - 1)} - {b} as jy, v from cells" for lvl in (1, 2, 3, 4) for a in (0, 1) for b in (0, 1))
add("plane_overlap", lambda spark, d: P.overlap_pyramid(I.embedding_cells(spark, d), [1, 2, 3, 4], _SUM, axes=("x", "y")).withColumnRenamed("v", "agg"), f"with cells as ({_E}) select lvl, jx, jy, cast(sum(v) as bigint) as agg from ({_FAMILIES}) where jx >= 0 and jy >= 0 group by lvl, jx, jy")


def _p98(cells: DataFrame, windows: list[int]) -> DataFrame:
    return T.percentile_thresholds(G.squares(cells, windows, SIDE), 0.98, value="value")


_P98 = "th as (select w, cast(ceil(quantile_cont(s, 0.98)) as bigint) as threshold from y group by w)"
add("spatial_p98", lambda spark, d: _p98(I.embedding_cells(spark, d), SQUARES), f"with {_squares_sql(_E, SQUARES)}, {_P98} select * from th")


def _plane(make, windows: list[int], method) -> Query:
    def run(spark: SparkSession, d: str) -> DataFrame:
        cells = make(spark, d)
        return method(cells, _p98(cells, windows), MonitorSpec("sum", tuple(windows), SIDE))

    return run


add("burst_plane_embeddings", _plane(I.embedding_cells, SQUARES, G.detect_plane), f"with {_squares_sql(_E, SQUARES)}, {_P98} select w, x, y, s as agg, threshold from y join th using (w) where s >= threshold")
add("burst_plane_lineitem", _plane(I.lineitem_cells, [3, 6], G.detect_plane), f"with {_squares_sql(I.LINEITEM_CELLS_SQL, [3, 6])}, {_P98} select w, x, y, s as agg, threshold from y join th using (w) where s >= threshold")
add("direct_plane", _plane(I.embedding_cells, SQUARES, G.direct_plane), SQL["burst_plane_embeddings"])
add(
    "plane_max",
    lambda spark, d: G.detect_plane(I.embedding_cells(spark, d).withColumnRenamed("v", "mx"), T.fixed_thresholds(spark, {4: 4, 8: 5}), MonitorSpec("max", (4, 8), SIDE)),
    f"with {_squares_sql(_E, [4, 8], 'max')} select w, x, y, s as agg, cast(case w when 4 then 4 else 5 end as bigint) as threshold from y where s >= case w when 4 then 4 else 5 end",
)
_CUBE = I.embedding_cells_sql(3)
add(
    "burst_cube3",
    lambda spark, d: G.detect_plane(I.embedding_cells(spark, d, 3), T.fixed_thresholds(spark, {6: 9, 9: 18}), MonitorSpec("sum", (6, 9), SIDE), ("x", "y", "z")),
    f"with {_squares_sql(_CUBE, [6, 9], axes='xyz')} select w, x, y, z, s as agg, cast(case w when 6 then 9 else 18 end as bigint) as threshold from y where s >= case w when 6 then 9 else 18 end",
)

# Window models and point monitoring.
_LANDMARK = 1_826  # 2000-01-01 in days since the origin
add("point_alarm", lambda spark, d: M.point_alarms(read_table(spark, d, "events"), F.col("value") < 1.0).select("event_id", "user_id", "value"), "select event_id, user_id, value from events where value < 1.0")
add(
    "point_first_crossing",
    lambda spark, d: M.first_crossing(read_table(spark, d, "events").where("ts >= timestamp_ntz'2024-01-05 00:00:00'"), F.col("value") < 10.0, "user_id", ["ts", "event_id"], "value").select("user_id", "event_id", "value"),
    "select user_id, event_id, value from events where ts >= timestamp '2024-01-05' and value < 10.0 qualify row_number() over (partition by user_id order by ts, event_id) = 1",
)
_O = f"with s as ({I.DAILY_ORDERS.sql})"
add("landmark_avg", lambda spark, d: M.landmark(I.DAILY_ORDERS.make(spark, d), _LANDMARK).select("units", "total", F.expr("total div units").alias("avg")), f"{_O} select count(*) as units, cast(sum(v) as bigint) as total, cast(sum(v) // count(*) as bigint) as avg from s where t >= {_LANDMARK}")
add("landmark_running", lambda spark, d: M.landmark_running(I.DAILY_ORDERS.make(spark, d), _LANDMARK, 8), f"{_O} select t, cast(sum(v) over (order by t) as bigint) as total from s where t >= {_LANDMARK}")
add(
    "damped_avg",
    lambda spark, d: M.damped(I.DAILY_ORDERS.make(spark, d), 0.9, 8).select("t", F.round("damped", 2).alias("damped")),
    f"with recursive s as ({I.DAILY_ORDERS.sql}), o as (select t, cast(v as double) as v, row_number() over (order by t) as k from s), r as (select k, t, v as a from o where k = 1 union all select o.k, o.t, 0.9::double * r.a + (1 - 0.9::double) * o.v from r join o on o.k = r.k + 1) select t, round(a, 2) as damped from r",
)
