"""Thresholds: tables (keys..., w, threshold), with integer thresholds where the aggregate is an integer.

For an integer F, "at least f" equals "at least the next integer from f on", so thresholds are stored as that
integer (the integer below for alarms on the lower side).
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from spanwatch.functions.rates import model_factor
from spanwatch.functions.windows import half_exponent
from spanwatch.plans.spec import MonitorSpec

from .series import array_columns, chunk_arrays, chunk_size, chunk_with_halo, window_value


def fixed_thresholds(spark: SparkSession, by_window: dict[int, int]) -> DataFrame:
    return spark.createDataFrame([(w, int(f)) for w, f in by_window.items()], "w bigint, threshold bigint")


def moving(series: DataFrame, spec: MonitorSpec, n: int) -> DataFrame:
    """Rows (keys, w, t_start, y): F of every window that holds a value, inside the first n units."""
    chunk, reach = chunk_size(spec.windows)
    arrays = chunk_arrays(chunk_with_halo(series.where(F.col("t") < n), chunk, reach, spec.keys), spec.kind, chunk, reach, spec.keys)
    each = arrays.select(*spec.keys, "chunk", *array_columns(spec.kind), F.explode(F.array(*(F.lit(w) for w in spec.windows))).alias("w"))
    last = F.least(F.lit(chunk - 1).cast("long"), F.lit(n) - F.col("w") - F.col("chunk") * chunk).cast("int")
    starts = F.when(last >= 0, F.sequence(F.lit(0), last))
    values = F.transform(starts, lambda c: F.struct(c.alias("c"), window_value(spec.kind, c, F.col("w")).alias("y")))
    out = each.select(*spec.keys, "chunk", "w", F.explode(values).alias("x"))
    return out.select(*spec.keys, F.col("w").cast("long").alias("w"), (F.col("chunk") * chunk + F.col("x.c")).alias("t_start"), F.col("x.y").alias("y")).where("y is not null")


def moments(moved: DataFrame, spec: MonitorSpec, n_train: int) -> DataFrame:
    """Rows (keys, w, n_train, s1, s2): exact moments.  For sums, windows without a value count as zero."""
    whole = "decimal(38,0)"
    got = moved.groupBy(*spec.keys, "w").agg(F.count("*").alias("n"), F.sum("y").alias("s1"), F.sum(F.col("y").cast(whole) * F.col("y").cast(whole)).cast(whole).alias("s2"))
    n = F.lit(n_train) - F.col("w") + 1 if spec.kind.additive else F.col("n")
    return got.withColumn("n_train", n.cast("long")).select(*spec.keys, "w", "n_train", "s1", "s2")


def deviation_threshold(n: Column, s1: Column, s2: Column, xi: float, side: str) -> Column:
    """Mean plus (lower side: minus) xi sample standard deviations, rounded to the integer that decides."""
    whole = "decimal(38,0)"
    var = (n.cast(whole) * s2.cast(whole) - s1.cast(whole) * s1.cast(whole)).cast("double") / (n.cast("double") * (n.cast("double") - 1))
    mean = s1.cast("double") / n.cast("double")
    return F.ceil(mean + xi * F.sqrt(var)) if side == "upper" else F.floor(mean - xi * F.sqrt(var))


def train_thresholds(series: DataFrame, spec: MonitorSpec, xi: float, n_train: int) -> DataFrame:
    """Rows (keys, w, n_train, sum_y, threshold) learnt from the first n_train units; none where a sum has
    nothing to learn from (every window would reach a threshold of zero)."""
    m = moments(moving(series, spec, n_train), spec, n_train)
    f = deviation_threshold(F.col("n_train"), F.col("s1"), F.col("s2"), xi, spec.side)
    seen = m.where("n_train > 1 and s1 > 0") if spec.kind.additive and spec.side == "upper" else m.where("n_train > 1")
    return seen.select(*spec.keys, "w", "n_train", F.col("s1").cast("long").alias("sum_y"), f.cast("long").alias("threshold"))


def model_thresholds(series: DataFrame, spec: MonitorSpec, p: float, n_train: int) -> DataFrame:
    """Rows (w, threshold): expected aggregate, from the history's mean, times the model's factor."""
    total = series.where(F.col("t") < n_train).agg(F.coalesce(F.sum("v"), F.lit(0)).alias("s"))
    each = total.select("s", F.explode(F.array(*(F.lit(w).cast("long") for w in spec.windows))).alias("w"))
    return each.select("w", F.ceil(F.col("w") * (F.col("s").cast("double") / n_train) * model_factor(p)).cast("long").alias("threshold"))


def percentile_thresholds(moved: DataFrame, q: float, keys: tuple[str, ...] = (), exact: bool = True, value: str = "y") -> DataFrame:
    """Rows (keys, w, threshold): the q-quantile of F over all windows of each length."""
    f = F.expr(f"percentile({value}, {q})") if exact else F.expr(f"approx_percentile({value}, {q}, 10000)")
    return moved.groupBy(*keys, "w").agg(F.ceil(f).cast("long").alias("threshold"))


def by_level(thresholds: DataFrame, spec: MonitorSpec) -> DataFrame:
    """Rows (keys, lvl, delta, specs): per level the threshold that decides whether to look at all (the least,
    on the lower side the greatest), and the lengths with theirs."""
    level = F.element_at(F.create_map(*(x for w in spec.windows for x in (F.lit(w).cast("long"), F.lit(half_exponent(w) + 1)))), F.col("w"))
    pick = F.min if spec.side == "upper" else F.max
    return thresholds.withColumn("lvl", level).groupBy(*spec.keys, "lvl").agg(pick("threshold").alias("delta"), F.sort_array(F.collect_list(F.struct(F.col("w").cast("int").alias("w"), F.col("threshold").alias("f")))).alias("specs"))


def attach(df: DataFrame, table: DataFrame, on: list[str], keys: tuple[str, ...]) -> DataFrame:
    """Join with a threshold table: broadcast where it has a row per length at most; by shuffle per key."""
    return df.join(table if keys else F.broadcast(table), on)
