"""Haar decomposition of a series: orthonormal averages and differences, level by level."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def haar_decompose(series: DataFrame, n: int) -> DataFrame:
    """Rows (lvl, pos, avg, diff) for n units (a power of two; beyond the data, zeros).  Level l has n / 2^l
    positions; each is one aggregation of the level below, with the two halves of a pair as signs."""
    top = (n - 1).bit_length()
    level = series.select(F.col("t").alias("pos"), F.col("v").cast("double").alias("avg"))
    out = None
    root2 = F.lit(math.sqrt(2.0))
    for lvl in range(1, top + 1):
        sign = F.when(F.col("pos") % 2 == 0, F.col("avg")).otherwise(-F.col("avg"))
        level = level.groupBy(F.shiftright("pos", 1).alias("pos")).agg((F.sum("avg") / root2).alias("avg"), (F.sum(sign) / root2).alias("diff"))
        own = level.select(F.lit(lvl).alias("lvl"), "pos", "avg", "diff")
        out = own if out is None else out.unionByName(own)
        level = level.select("pos", "avg")
    return out


def haar_reconstruct(coefficients: DataFrame, n: int) -> DataFrame:
    """Rows (t, v) of the series; needs the top average and the differences only.  Missing ones count as 0."""
    top = (n - 1).bit_length()
    level = coefficients.where(F.col("lvl") == top).select("pos", "avg")
    root2 = F.lit(math.sqrt(2.0))
    for lvl in range(top, 0, -1):
        diffs = coefficients.where(F.col("lvl") == lvl).select("pos", "diff")
        both = level.join(diffs, "pos", "full_outer").select("pos", F.coalesce("avg", F.lit(0.0)).alias("avg"), F.coalesce("diff", F.lit(0.0)).alias("diff"))
        halves = F.array(F.struct((F.col("pos") * 2).alias("pos"), ((F.col("avg") + F.col("diff")) / root2).alias("avg")), F.struct((F.col("pos") * 2 + 1).alias("pos"), ((F.col("avg") - F.col("diff")) / root2).alias("avg")))
        level = both.select(F.explode(halves).alias("x")).select("x.*")
    return level.select(F.col("pos").alias("t"), F.col("avg").alias("v"))


def haar_compact(coefficients: DataFrame, n: int, keep: int) -> DataFrame:
    """The ``keep`` differences largest in absolute value (ties: higher level, then position), and the top average."""
    top = (n - 1).bit_length()
    kept = coefficients.select("lvl", "pos", F.when(F.col("lvl") == top, F.col("avg")).alias("avg"), "diff")
    return kept.orderBy(F.desc(F.round(F.abs("diff"), 6)), F.desc("lvl"), "pos").limit(keep)


def haar_error(coefficients: DataFrame, compact: DataFrame) -> DataFrame:
    """One row: squared error of the compact form, which is the energy of the differences left out."""
    rest = coefficients.join(compact.select("lvl", "pos"), ["lvl", "pos"], "left_anti")
    return rest.agg(F.coalesce(F.sum(F.col("diff") * F.col("diff")), F.lit(0.0)).alias("squared_error"))
