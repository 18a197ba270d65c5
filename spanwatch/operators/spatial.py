"""Bursts on a plane: all w x w squares whose aggregate reaches the threshold of w.

The plane's pyramid has four shifted families a level; a square at (x, y) belongs to the window (x >> i, y >> i).
Cells are dealt by square chunks with a halo on the right, above, and at the corner.
"""

from __future__ import annotations

from itertools import product

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from spanwatch.functions.aggregates import reaches
from spanwatch.functions.windows import half_exponent, levels_for
from spanwatch.plans.spec import MonitorSpec

from .pyramid import overlap_pyramid, window_columns
from .search import screen
from .thresholds import by_level

LEAST_CHUNK = 64


def gridify(df: DataFrame, **axes: Column) -> DataFrame:
    """Dots to cells: axes..., v = dots in the cell."""
    return df.select(*(c.cast("long").alias(a) for a, c in axes.items())).groupBy(*axes).agg(F.count("*").alias("v"))


def chunk_plane(cells: DataFrame, axes: tuple[str, ...], chunk: int, reach: int, keys: tuple[str, ...] = ()) -> DataFrame:
    bits = chunk.bit_length() - 1
    names = [f"c{a}" for a in axes]
    out = cells
    for a, n in zip(axes, names):
        own = F.shiftright(a, bits)
        near = F.when(F.col(a).bitwiseAND(F.lit(chunk - 1)) < reach, F.array(own, own - 1)).otherwise(F.array(own))
        out = out.withColumn(n, F.explode(near)).where(F.col(n) >= 0)
    return out.repartition(*keys, *names)


def candidates(cells: DataFrame, thresholds: DataFrame, spec: MonitorSpec, axes: tuple[str, ...] = ("x", "y")) -> tuple[DataFrame, DataFrame, int]:
    """(screened windows with chunk columns, chunked cells, chunk)."""
    top = half_exponent(max(spec.windows))
    chunk, reach = max(LEAST_CHUNK, 1 << (top + 1)), 1 << top
    bits = chunk.bit_length() - 1
    chunked = chunk_plane(cells, axes, chunk, reach, spec.keys)
    by = (*spec.keys, *(f"c{a}" for a in axes))
    made = overlap_pyramid(chunked, levels_for(list(spec.windows)), spec.kind, by, "rollup", axes)
    for a, j in zip(axes, window_columns(axes)):
        made = made.where(F.expr(f"shiftright({j}, {bits + 1} - lvl) = c{a}"))
    return screen(made, by_level(thresholds, spec), spec, tuple(f"c{a}" for a in axes)), chunked, chunk


def detect_plane(cells: DataFrame, thresholds: DataFrame, spec: MonitorSpec, axes: tuple[str, ...] = ("x", "y")) -> DataFrame:
    """Alarms: keys, w, axes..., agg, threshold.  Detail: the cells of a hit's blocks go to the starts
    whose square they are in, one axis after the other, with sums between (separable)."""
    spec.check()
    hits, chunked, _ = candidates(cells, thresholds, spec, axes)
    by = [*spec.keys, *(f"c{a}" for a in axes)]
    numbers = window_columns(axes)
    each = hits.select(*by, "lvl", *numbers, F.explode("specs").alias("s")).select(*by, "lvl", *numbers, "s.w", F.col("s.f").alias("threshold"))
    half = F.expr("shiftleft(1L, lvl - 1)")
    blocks = [f"b{a}" for a in axes]
    cells_at = chunked.withColumn("lvl", F.explode(F.array(*map(F.lit, levels_for(list(spec.windows))))))
    for a, j, b in zip(axes, numbers, blocks):
        each = each.withColumn(b, F.explode(F.array(F.col(j), F.col(j) + 1)))
        cells_at = cells_at.withColumn(b, F.expr(f"shiftright({a}, lvl - 1)"))
    rows = cells_at.join(each, [*by, "lvl", *blocks])
    for k, (a, j) in enumerate(zip(axes, numbers)):
        lo = F.greatest(F.col(j) * half, F.col(a) - F.col("w") + 1)
        hi = F.least((F.col(j) + 1) * half - 1, F.col(a))
        rows = rows.where(lo <= hi).withColumn(f"s{a}", F.explode(F.sequence(lo, hi)))
        done, left = [f"s{x}" for x in axes[: k + 1]], list(axes[k + 1 :])
        rows = rows.groupBy(*by, "lvl", *numbers, "w", "threshold", *done, *left).agg(*spec.kind.merge())
    got = rows.withColumn("agg", spec.kind.value()).where(reaches(F.col("agg"), F.col("threshold"), spec.side, spec.strict))
    for a in axes:
        got = got.where(F.col(f"s{a}") + F.col("w") <= spec.n)
    return got.select(*spec.keys, F.col("w").cast("long").alias("w"), *(F.col(f"s{a}").alias(a) for a in axes), F.col("agg").cast("long").alias("agg"), "threshold")


def squares(cells: DataFrame, windows: list[int], n: int, axes: tuple[str, ...] = ("x", "y"), kind: str = "sum") -> DataFrame:
    """Every w x w square that holds a cell: w, axes..., value.  Direct, one axis after the other."""
    agg = {"sum": F.sum, "max": F.max, "min": F.min}[kind]
    rows = cells.withColumn("w", F.explode(F.array(*(F.lit(w).cast("long") for w in windows))))
    for k, a in enumerate(axes):
        lo, hi = F.greatest(F.lit(0).cast("long"), F.col(a) - F.col("w") + 1), F.least(F.lit(n) - F.col("w"), F.col(a))
        rows = rows.where(lo <= hi).withColumn(f"s{a}", F.explode(F.sequence(lo, hi)))
        rows = rows.groupBy("w", *(f"s{x}" for x in axes[: k + 1]), *axes[k + 1 :]).agg(agg("v").alias("v"))
    return rows.select("w", *(F.col(f"s{a}").alias(a) for a in axes), F.col("v").alias("value"))


def direct_plane(cells: DataFrame, thresholds: DataFrame, spec: MonitorSpec) -> DataFrame:
    """Baseline: a dense table of corner sums; each square is four of them (sums only)."""
    n = spec.n
    spine = cells.sparkSession.range(n + 1).select(F.col("id").alias("x"), F.explode(F.sequence(F.lit(0).cast("long"), F.lit(n).cast("long"))).alias("y"))
    dense = spine.join(cells.select((F.col("x") + 1).alias("x"), (F.col("y") + 1).alias("y"), "v"), ["x", "y"], "left").fillna(0, ["v"])
    rows = dense.withColumn("v", F.sum("v").over(Window.partitionBy("x").orderBy("y")))
    table = rows.withColumn("c", F.sum("v").over(Window.partitionBy("y").orderBy("x"))).select("x", "y", "c")
    sized = table.withColumn("w", F.explode(F.array(*(F.lit(w).cast("long") for w in spec.windows))))
    corners = [sized.select("w", (F.col("x") - dx * F.col("w")).alias("x"), (F.col("y") - dy * F.col("w")).alias("y"), (F.col("c") * (1 if dx == dy else -1)).alias("c")) for dx, dy in product((0, 1), repeat=2)]
    every = corners[0].unionByName(corners[1]).unionByName(corners[2]).unionByName(corners[3])
    got = every.groupBy("w", "x", "y").agg(F.sum("c").alias("agg")).where(f"x >= 0 and y >= 0 and x + w <= {n} and y + w <= {n}")
    return got.join(F.broadcast(thresholds.select(F.col("w").cast("long").alias("w"), "threshold")), "w").where(reaches(F.col("agg"), F.col("threshold"), spec.side, spec.strict)).select("w", "x", "y", "agg", "threshold")
