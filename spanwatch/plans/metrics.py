"""Cost and accuracy measures of a monitor."""

from __future__ import annotations

import time
from collections.abc import Callable, Sequence
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from spanwatch.functions.aggregates import reaches
from spanwatch.functions.windows import half_exponent, levels_for
from spanwatch.operators.pyramid import blocks, overlap_pyramid
from spanwatch.operators.search import candidates, detect, survivors
from spanwatch.operators.series import chunk_size, chunk_with_halo
from spanwatch.sources.tables import to_noop

from .spec import MonitorSpec


def _level(w: str, spec: MonitorSpec):
    return F.element_at(F.create_map(*(x for v in spec.windows for x in (F.lit(v).cast("long"), F.lit(half_exponent(v) + 1)))), F.col(w))


def work_profile(series: DataFrame, thresholds: DataFrame, spec: MonitorSpec) -> DataFrame:
    """Per level: windows kept, (window, length) candidates, survivors of the second stage per length, alarms,
    and candidates whose own starts hold no alarm."""
    chunk, reach = chunk_size(spec.windows)
    pyramid = overlap_pyramid(series, levels_for(list(spec.windows)), spec.kind, spec.keys)
    windows = pyramid.groupBy("lvl").agg(F.count("*").alias("windows"))
    hits = candidates(series, thresholds, spec)
    each = hits.select(*spec.keys, "lvl", "j", F.explode("specs").alias("s")).select(*spec.keys, "lvl", "j", F.col("s.w").cast("long").alias("w"))
    left = survivors(series, thresholds, spec).groupBy("lvl").agg(F.sum(F.size("starts") * F.size("specs")).cast("long").alias("survivors"))
    alarms = detect(series, thresholds, spec)
    owned = alarms.withColumn("lvl", _level("w", spec)).withColumn("j", F.expr("shiftright(t_start, lvl - 1)"))
    counted = owned.groupBy("lvl").agg(F.count("*").alias("alarms"))
    missed = each.join(owned.select(*spec.keys, "lvl", "j", "w").distinct(), [*spec.keys, "lvl", "j", "w"], "left_anti").groupBy("lvl").agg(F.count("*").alias("false_candidates"))
    out = windows.join(each.groupBy("lvl").agg(F.count("*").alias("candidates")), "lvl", "left").join(left, "lvl", "left").join(counted, "lvl", "left").join(missed, "lvl", "left")
    return out.fillna(0)


def work_sweep(series: DataFrame, thresholds: Sequence[DataFrame], spec: MonitorSpec) -> DataFrame:
    """Per table of thresholds (step, from 0): the work, which is windows kept and survivors of the second stage per length, and the
    alarms; as the sums of work_profile(), without its other measures.  Null for a series without windows."""
    windows = overlap_pyramid(series, levels_for(list(spec.windows)), spec.kind, spec.keys).agg(F.count("*").alias("windows"))
    none = F.lit(0).cast("long")
    parts = [windows.select(F.explode(F.array(*(F.lit(k) for k in range(len(thresholds))))).alias("step"), "windows", none.alias("survivors"), none.alias("alarms"))]
    for k, table in enumerate(thresholds):
        left = survivors(series, table, spec).agg(F.sum(F.size("starts") * F.size("specs")).cast("long").alias("survivors"))
        alarms = detect(series, table, spec).agg(F.count("*").alias("alarms"))
        parts.append(left.select(F.lit(k).alias("step"), none.alias("windows"), "survivors", none.alias("alarms")))
        parts.append(alarms.select(F.lit(k).alias("step"), none.alias("windows"), none.alias("survivors"), "alarms"))
    total = reduce(DataFrame.unionByName, parts).groupBy("step").agg(*(F.sum(c).alias(c) for c in ("windows", "survivors", "alarms")))
    kept = lambda c: F.when(F.col("windows") > 0, c)
    return total.select("step", kept(F.col("windows") + F.col("survivors")).alias("work"), kept(F.col("alarms")).alias("alarms"))


def filter_precision(profile: DataFrame) -> DataFrame:
    """Share of candidates that held an alarm, per level."""
    return profile.where("candidates > 0").select("lvl", "candidates", "false_candidates", F.round(1 - F.col("false_candidates") / F.col("candidates"), 6).alias("precision"))


def line_fit(rows: DataFrame, y: Column, x: Column) -> DataFrame:
    """One row: slope and correlation of the least-squares line.  As in SQL, NaN where a spread of zero leaves one undefined (a
    built-in correlation divides by that zero and fails), null without rows."""
    nan = F.lit(float("nan"))
    spread = F.stddev_pop(y) * F.stddev_pop(x)
    slope = F.when(F.var_pop(x) == 0, nan).otherwise(F.regr_slope(y, x))
    return rows.agg(slope.alias("slope"), F.when(spread == 0, nan).otherwise(F.covar_pop(y, x) / spread).alias("correlation"))


def misses(direct: DataFrame, found: DataFrame) -> DataFrame:
    """One row: alarms of the direct method that the detector lacks, and the other way round."""
    names = direct.columns
    lost = direct.exceptAll(found.select(names)).agg(F.count("*").alias("misses"))
    extra = found.select(names).exceptAll(direct).agg(F.count("*"))
    return lost.withColumn("extra", extra.scalar())


def update_counts(series: DataFrame, spec: MonitorSpec) -> DataFrame:
    """Updates of window states that each streaming form makes over a dense series of n units: variant, items, updates."""
    low, high = min(levels_for(list(spec.windows))) - 1, max(levels_for(list(spec.windows))) - 1
    n = spec.n
    lazy = n + sum((n + (1 << i) - 1) >> i for i in range(low, high + 1))
    rows = [("direct", n, n * len(spec.windows)), ("online", n, 2 * n * (high - low + 1)), ("batch", n, lazy)]
    return series.sparkSession.createDataFrame(rows, "variant string, items bigint, updates bigint")


def counted_updates(series: DataFrame, spec: MonitorSpec) -> DataFrame:
    """As update_counts(), counted over the units that the series really has: an update of every length for each (direct), of every
    window of the pyramid that holds it (online), or one and then the states written (batch)."""
    halves = [lvl - 1 for lvl in levels_for(list(spec.windows))]
    items = series.agg(F.count("*").alias("items"))
    held = sum(F.when(F.shiftright("t", i) >= 1, 2).otherwise(1) for i in halves)
    online = series.agg(F.coalesce(F.sum(held), F.lit(0)).cast("long").alias("online"))
    lazy = states_written(series, spec).agg(F.coalesce(F.sum("states"), F.lit(0)).alias("states"))
    n = F.col("items")
    rows = [("direct", n * len(spec.windows)), ("online", F.col("online")), ("batch", n + F.col("states"))]
    each = F.array(*(F.struct(F.lit(v).alias("variant"), n.alias("items"), u.cast("long").alias("updates")) for v, u in rows))
    return items.crossJoin(online).crossJoin(lazy).select(F.inline(each))


def states_written(series: DataFrame, spec: MonitorSpec) -> DataFrame:
    """Per level the window states that the pyramid really writes, counted: over a dense series the levels sum to the
    updates of the batch form beyond one for each item."""
    return overlap_pyramid(series, levels_for(list(spec.windows)), spec.kind, spec.keys).groupBy("lvl").agg(F.count("*").alias("states"))


def disjoint_work(series: DataFrame, thresholds: DataFrame, spec: MonitorSpec) -> DataFrame:
    """Per length what a filter by disjoint blocks leaves: w, candidates, starts.

    A window lies in the least block that holds it, across whose middle it runs; so without a loss every block from the length's
    level up to the whole series must be compared, and where one reaches the threshold the starts across its middle searched."""
    top = half_exponent(spec.n)
    made = blocks(series, list(range(top + 1)), spec.kind, spec.keys).withColumn("agg", spec.kind.value())
    least = F.ceil(F.log2("w"))
    wanted = thresholds.select(*spec.keys, "w", "threshold", F.explode(F.sequence(least.cast("int"), F.when(F.col("w") == 1, least.cast("int")).otherwise(top))).alias("lvl"))
    hit = made.join(wanted if spec.keys else F.broadcast(wanted), [*spec.keys, "lvl"]).where(reaches(F.col("agg"), F.col("threshold"), spec.side, spec.strict))
    across = F.when(F.col("w") == 1, 1).otherwise(F.col("w") - 1)
    inside = F.pow(F.lit(2.0), F.col("lvl")).cast("long") - F.col("w") + 1
    return hit.groupBy(*spec.keys, "w").agg(F.count("*").alias("candidates"), F.sum(F.least(across, inside)).cast("long").alias("starts"))


def report_delay(reported: DataFrame) -> DataFrame:
    """Per length the longest wait of a stream, in units, from the end of an alarm's window to the moment when it was reported;
    the bound of the lazy form, the power of two from the length on; and how many alarms waited that long or longer."""
    wait = F.col("reported") - F.col("t_start") - F.col("w")
    bound = F.pow(F.lit(2.0), F.ceil(F.log2("w"))).cast("long")
    each = reported.select("w", wait.alias("delay"), bound.alias("bound"))
    return each.groupBy("w").agg(F.max("delay").cast("long").alias("delay"), F.max("bound").alias("bound"), F.sum((F.col("delay") >= F.col("bound")).cast("long")).alias("late"))


def timed(make: Callable[[], DataFrame]) -> float:
    """Seconds to compute every row."""
    began = time.perf_counter()
    to_noop(make())
    return time.perf_counter() - began


def speedup(direct_s: float, detector_s: float) -> float:
    return direct_s / detector_s


def build_and_detail(series: DataFrame, thresholds: DataFrame, spec: MonitorSpec) -> tuple[float, float]:
    """Seconds to build the pyramid, and of the whole detection beyond that."""
    chunk, reach = chunk_size(spec.windows)
    build = timed(lambda: overlap_pyramid(chunk_with_halo(series, chunk, reach, spec.keys), levels_for(list(spec.windows)), spec.kind, (*spec.keys, "chunk")))
    whole = timed(lambda: detect(series, thresholds, spec))
    return build, max(0.0, whole - build)
