"""Pyramids of aggregates: disjoint blocks of size 2^i, and windows of two neighbouring blocks, so that
windows of one level overlap by half.  Any number of integer axes; overlapping windows then come in 2^axes
shifted families per level."""

from __future__ import annotations

from collections.abc import Sequence
from itertools import product

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from spanwatch.functions.aggregates import AggKind


def block_columns(axes: Sequence[str]) -> list[str]:
    return ["b"] if tuple(axes) == ("t",) else [f"b{a}" for a in axes]


def window_columns(axes: Sequence[str]) -> list[str]:
    return ["j"] if tuple(axes) == ("t",) else [f"j{a}" for a in axes]


def blocks(series: DataFrame, sizes: Sequence[int], kind: AggKind, keys: Sequence[str] = (), axes: Sequence[str] = ("t",)) -> DataFrame:
    """Rows (keys, lvl, block numbers, state) of disjoint blocks of 2^lvl units for each lvl in ``sizes``:
    one expansion and one aggregation for all levels (no shuffle where rows lie together by ``keys``)."""
    names = block_columns(axes)
    each = F.array(*(F.struct(F.lit(i).alias("lvl"), *(F.shiftright(a, i).alias(n) for a, n in zip(axes, names))) for i in sizes))
    wide = series.select(*keys, *kind.columns, F.explode(each).alias("x")).select(*keys, *kind.columns, "x.*")
    return wide.groupBy(*keys, "lvl", *names).agg(*kind.merge())


def block_cascade(series: DataFrame, sizes: Sequence[int], kind: AggKind, keys: Sequence[str] = (), axes: Sequence[str] = ("t",)) -> DataFrame:
    """As blocks(), each level merged from the level below it."""
    names = block_columns(axes)
    level = series.withColumnsRenamed(dict(zip(axes, names)))
    out, at = None, 0
    for i in sorted(sizes):
        level = level.withColumns({n: F.shiftright(n, i - at) for n in names}).groupBy(*keys, *names).agg(*kind.merge())
        at = i
        own = level.select(*keys, F.lit(i).alias("lvl"), *names, *kind.columns)
        out = own if out is None else out.unionByName(own)
    return out


def windows_of(level_blocks: DataFrame, kind: AggKind, keys: Sequence[str] = (), axes: Sequence[str] = ("t",)) -> DataFrame:
    """Overlapping windows (keys, lvl + 1, window numbers, state) of blocks: each block is in two per axis."""
    names, out = block_columns(axes), window_columns(axes)
    shifts = F.array(*(F.struct(*((F.col(n) - s).alias(o) for n, s, o in zip(names, step, out))) for step in product((0, 1), repeat=len(axes))))
    wide = level_blocks.select(*keys, (F.col("lvl") + 1).alias("lvl"), *kind.columns, F.explode(shifts).alias("x")).select(*keys, "lvl", *kind.columns, "x.*")
    for o in out:
        wide = wide.where(F.col(o) >= 0)
    return wide.groupBy(*keys, "lvl", *out).agg(*kind.merge())


def overlap_pyramid(series: DataFrame, levels: Sequence[int], kind: AggKind, keys: Sequence[str] = (), build: str = "rollup", axes: Sequence[str] = ("t",)) -> DataFrame:
    """Overlapping windows of all ``levels``.

    build: ``rollup`` aggregates blocks of all levels in one pass, then pairs them; ``cascade`` merges each
    level of blocks from the one below (lazy); ``expand`` sends every unit to its windows at once (eager)."""
    halves = [lvl - 1 for lvl in levels]
    if build == "expand":
        out = window_columns(axes)
        each = F.array(*(F.struct(F.lit(i + 1).alias("lvl"), *((F.shiftright(a, i) - s).alias(o) for a, s, o in zip(axes, step, out))) for i in halves for step in product((0, 1), repeat=len(axes))))
        wide = series.select(*keys, *kind.columns, F.explode(each).alias("x")).select(*keys, *kind.columns, "x.*")
        for o in out:
            wide = wide.where(F.col(o) >= 0)
        return wide.groupBy(*keys, "lvl", *out).agg(*kind.merge())
    made = (block_cascade if build == "cascade" else blocks)(series, halves, kind, keys, axes)
    return windows_of(made, kind, keys, axes)


def census(spark, n: int) -> DataFrame:
    """Dense sizes of both pyramids over n = 2^a units: lvl, disjoint, overlap."""
    top = (n - 1).bit_length()
    rows = [(lvl, max(1, n >> lvl), max(1, 2 * (n >> lvl) - 1)) for lvl in range(1, top + 1)]
    return spark.createDataFrame(rows, "lvl int, disjoint bigint, overlap bigint")


def save_pyramid(pyramid: DataFrame, path: str, part: str) -> None:
    """Store the windows made from one part of the series (a day, say); a part that is saved again replaces itself.

    Windows at a part's edges are partial states, and merge with those of its neighbours when they are loaded."""
    pyramid.write.mode("overwrite").partitionBy("lvl").parquet(f"{path}/part={part}")


def load_pyramid(spark, path: str, kind: AggKind, keys: Sequence[str] = (), levels: Sequence[int] | None = None, axes: Sequence[str] = ("t",)) -> DataFrame:
    """The stored windows of all parts, merged; only the wanted levels are read."""
    stored = spark.read.option("basePath", path).parquet(path)
    if levels is not None:
        stored = stored.where(F.col("lvl").isin(*levels))
    return stored.groupBy(*keys, "lvl", *window_columns(axes)).agg(*kind.merge())
