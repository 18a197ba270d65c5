"""Direct methods: every length at every start.  Baselines of the detector, and the way for aggregates that
aren't monotone."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from spanwatch.functions.aggregates import reaches
from spanwatch.plans.spec import MonitorSpec

from .series import chunk_size, chunk_with_halo
from .thresholds import attach, moving

_OVER = {"sum": F.sum, "min": F.min, "max": F.max}


def _pick(moved: DataFrame, thresholds: DataFrame, spec: MonitorSpec) -> DataFrame:
    """Alarms among (keys, w, t_start, y)."""
    table = thresholds.select(*spec.keys, "w", "threshold")
    got = attach(moved, table, [*spec.keys, "w"], spec.keys).where(reaches(F.col("y"), F.col("threshold"), spec.side, spec.strict))
    return got.select(*spec.keys, F.col("w").cast("long").alias("w"), "t_start", F.col("y").alias("agg"), "threshold")


def direct_prefix(series: DataFrame, thresholds: DataFrame, spec: MonitorSpec) -> DataFrame:
    """Running sums, one difference for each length and start (min and max: a slice each)."""
    return _pick(moving(series, spec, spec.n), thresholds, spec)


def frames(series: DataFrame, spec: MonitorSpec) -> DataFrame:
    """Rows (keys, w, t_start, y) by a window frame for each length, every frame summed anew."""
    chunk, reach = chunk_size(spec.windows)
    chunked = chunk_with_halo(series, chunk, reach, spec.keys)
    by = [*spec.keys, "chunk"]
    spine = chunked.select(*by).distinct().withColumn("t", F.explode(F.sequence(F.col("chunk") * chunk, F.col("chunk") * chunk + chunk + reach - 1)))
    dense = spine.join(chunked, [*by, "t"], "left")
    out = None
    for w in spec.windows:
        frame = Window.partitionBy(*by).orderBy("t").rangeBetween(0, w - 1)
        one = dense.select(*by, "t", *(_OVER[how](c).over(frame).alias(c) for c, how in spec.kind.parts)).where((F.col("t") < (F.col("chunk") + 1) * chunk) & (F.col("t") + w <= spec.n))
        one = one.select(*spec.keys, F.lit(w).cast("long").alias("w"), F.col("t").alias("t_start"), spec.kind.value().alias("y")).where("y is not null")
        out = one if out is None else out.unionByName(one)
    return out


def direct_frames(series: DataFrame, thresholds: DataFrame, spec: MonitorSpec) -> DataFrame:
    """Brute force: every window recomputed."""
    return _pick(frames(series, spec), thresholds, spec)


def sliding(series: DataFrame, spec: MonitorSpec) -> DataFrame:
    """F of every window of fixed lengths: keys, w, t_start, y."""
    return moving(series, spec, spec.n)


def moving_average(series: DataFrame, w: int, n: int, keys: tuple[str, ...] = ()) -> DataFrame:
    """Averages of w units (not monotone: direct only), in thousandths as exact integers: keys, t_start, milli."""
    spec = MonitorSpec("signed_sum", (w,), n, keys=keys)
    return moving(series, spec, n).select(*keys, "t_start", F.expr(f"cast((y * 1000 - pmod(y * 1000, {w})) div {w} as bigint)").alias("milli"))
