"""Window models and point monitoring: latest value, landmark, sliding and damped windows."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


#: Chunks of a group.
GROUP_BITS = 8


def point_alarms(df: DataFrame, domain: Column) -> DataFrame:
    """Rows whose value lies in the alarm domain."""
    return df.where(domain)


def first_crossing(df: DataFrame, domain: Column, key: str, order: list[str], *columns: str) -> DataFrame:
    """Per key the first row in the domain."""
    return df.where(domain).groupBy(key).agg(F.min(F.struct(*order, *columns)).alias("x")).select(key, *(F.col(f"x.{c}") for c in (*order, *columns)))


def landmark(series: DataFrame, first: int, kind: str = "sum") -> DataFrame:
    """One row: aggregate of the units from ``first`` on: units, total."""
    return series.where(F.col("t") >= first).agg(F.count("*").alias("units"), F.coalesce(getattr(F, kind)("v"), F.lit(0)).alias("total"))


def landmark_running(series: DataFrame, first: int, chunk_bits: int = 16) -> DataFrame:
    """Running total since the landmark for each unit: t, total; three levels, units in chunks in groups,
    of which one task sees a row per group (2^(chunk_bits + GROUP_BITS) units)."""
    rows = series.where(F.col("t") >= first).withColumn("chunk", F.shiftright("t", chunk_bits))
    sums = rows.groupBy("chunk").agg(F.sum("v").alias("s"))
    groups = sums.groupBy(F.shiftright("chunk", GROUP_BITS).alias("g")).agg(F.sum("s").alias("s"))
    starts = groups.select("g", (F.sum("s").over(Window.orderBy("g")) - F.col("s")).alias("start"))
    within = F.sum("s").over(Window.partitionBy("g").orderBy("chunk")) - F.col("s")
    offsets = sums.withColumn("g", F.shiftright("chunk", GROUP_BITS)).withColumn("inside", within).join(starts, "g").select("chunk", (F.col("inside") + F.col("start")).alias("offset"))
    inside = F.sum("v").over(Window.partitionBy("chunk").orderBy("t").rowsBetween(Window.unboundedPreceding, 0))
    return rows.withColumn("inside", inside).join(offsets, "chunk").select("t", (F.col("inside") + F.col("offset")).alias("total"))


def damped(series: DataFrame, p: float, chunk_bits: int = 10) -> DataFrame:
    """Damped average after each unit that has a value: t, damped.  A new value weighs 1 - p, the average so
    far p; the first value starts it.  Chunks fold to affine pairs, which combine to groups; one task sees a row
    per group, and only so many groups back as still weigh more than rounding."""
    depth = math.ceil(math.log(1e-18) / math.log(p))
    rows = series.select("t", F.col("v").cast("double").alias("v"), F.shiftright("t", chunk_bits).alias("chunk"))
    held = rows.groupBy("chunk").agg(F.sort_array(F.collect_list(F.struct("t", "v"))).alias("e"))
    step = lambda acc, x: F.lit(p) * acc + F.lit(1 - p) * x["v"]
    pairs = held.select("chunk", "e", F.shiftright("chunk", GROUP_BITS).alias("g"), F.pow(F.lit(p), F.size("e").cast("double")).alias("scale"), F.aggregate("e", F.lit(0.0), step).alias("shift"))
    # Chunks fold to a pair for their group, groups over those before them; then each chunk over its own group.
    fold = lambda history, start: F.aggregate(history, start, lambda acc, x: x["scale"] * acc + x["shift"])
    group = pairs.groupBy("g").agg(F.sort_array(F.collect_list(F.struct("chunk", "scale", "shift"))).alias("c"), F.min(F.struct("chunk", F.col("e")[0]["v"].alias("v"))).alias("head"))
    group = group.select("g", F.aggregate("c", F.lit(1.0), lambda acc, x: acc * x["scale"]).alias("scale"), fold("c", F.lit(0.0)).alias("shift"), F.col("head.v").alias("first"))
    before = Window.orderBy("g").rowsBetween(-depth, -1)
    first = F.first("first").over(Window.orderBy("g").rowsBetween(Window.unboundedPreceding, 0))
    entered = group.select("g", fold(F.collect_list(F.struct("scale", "shift")).over(before), first).alias("enter"))
    inside = F.collect_list(F.struct("scale", "shift")).over(Window.partitionBy("g").orderBy("chunk").rowsBetween(Window.unboundedPreceding, -1))
    seeded = pairs.withColumn("past", inside).join(entered, "g").withColumn("seed", fold("past", F.col("enter")))
    folded = F.aggregate(
        "e",
        F.struct(F.col("seed").alias("a"), F.expr("cast(array() as array<struct<t:bigint,damped:double>>)").alias("out")),
        lambda acc, x: F.struct((F.lit(p) * acc["a"] + F.lit(1 - p) * x["v"]).alias("a"), F.concat(acc["out"], F.array(F.struct(x["t"].alias("t"), (F.lit(p) * acc["a"] + F.lit(1 - p) * x["v"]).alias("damped")))).alias("out")),
        lambda acc: acc["out"],
    )
    return seeded.select(F.inline(folded))
