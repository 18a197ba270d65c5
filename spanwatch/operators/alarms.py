"""Working with alarms: episodes, alarms across scales, counts."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


#: Starts whose runs are made together.
CHUNK_BITS = 12


def _runs(rows: DataFrame, by: list[str], first: str, last: str) -> DataFrame:
    """``rows`` with column run: neighbours in each group of ``by`` whose starts follow each other."""
    over = Window.partitionBy(*by).orderBy(first)
    fresh = F.coalesce(F.col(first) - F.lag(last).over(over) != 1, F.lit(True))
    return rows.withColumn("run", F.sum(fresh.cast("int")).over(over))


def episodes(alarms: DataFrame, keys: tuple[str, ...] = ()) -> DataFrame:
    """Runs of alarms at neighbouring starts: keys, w, first_start, last_start, windows, peak.

    Runs are made by chunks of starts; only those that touch a chunk's edge, two for a chunk at most, meet to be joined."""
    by, size = [*keys, "w"], 1 << CHUNK_BITS
    inner = _runs(alarms.withColumn("chunk", F.shiftright("t_start", CHUNK_BITS)), [*by, "chunk"], "t_start", "t_start")
    parts = inner.groupBy(*by, "chunk", "run").agg(F.min("t_start").alias("first_start"), F.max("t_start").alias("last_start"), F.count("*").alias("windows"), F.max("agg").alias("peak")).drop("chunk", "run")
    edge = (F.col("first_start") % size == 0) | (F.col("last_start") % size == size - 1)
    joined = _runs(parts.where(edge), by, "first_start", "last_start").groupBy(*by, "run").agg(F.min("first_start").alias("first_start"), F.max("last_start").alias("last_start"), F.sum("windows").alias("windows"), F.max("peak").alias("peak")).drop("run")
    return parts.where(~edge).unionByName(joined)


def _inside(alarms: DataFrame, keys: tuple[str, ...]) -> tuple[DataFrame, DataFrame, object]:
    """Long alarms and shorter ones keyed by coarse cells of their start, with the containment condition."""
    both = alarms.withColumn("m", alarms.agg(F.max("w")).scalar())
    shorter = both.select(*(F.col(k).alias(f"s_{k}") for k in keys), F.col("w").alias("s_w"), F.col("t_start").alias("s_t"), F.floor(F.col("t_start") / F.col("m")).alias("s_cell"))
    cells = F.array_distinct(F.array(F.floor(F.col("t_start") / F.col("m")), F.floor((F.col("t_start") + F.col("w") - 1) / F.col("m"))))
    wide = both.select(*keys, "w", "t_start", "agg", "threshold", F.explode(cells).alias("cell"))
    on = (F.col("cell") == F.col("s_cell")) & (F.col("s_w") < F.col("w")) & (F.col("s_t") >= F.col("t_start")) & (F.col("s_t") + F.col("s_w") <= F.col("t_start") + F.col("w"))
    for k in keys:
        on = on & (F.col(k) == F.col(f"s_{k}"))
    return wide, shorter, on


def nested(alarms: DataFrame, keys: tuple[str, ...] = ()) -> DataFrame:
    """Alarms that hold an alarm of a shorter length; an interval join by cells as long as the longest."""
    wide, shorter, on = _inside(alarms, keys)
    return wide.join(shorter, on, "left_semi").drop("cell").distinct()


def bumps(alarms: DataFrame, keys: tuple[str, ...] = ()) -> DataFrame:
    """Alarms beyond the shortest length that hold no shorter alarm: bursts seen at a long scale only."""
    longer = alarms.where(F.col("w") > alarms.agg(F.min("w")).scalar())
    return longer.join(nested(alarms, keys), [*keys, "w", "t_start", "agg", "threshold"], "left_anti")


def alarm_counts(alarms: DataFrame, *by: str) -> DataFrame:
    return alarms.groupBy(*by, "w").agg(F.count("*").alias("alarms"))
