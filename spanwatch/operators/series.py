"""From rows to series: (keys..., t, state columns), one row for each non-empty time unit.

A long series is cut in chunks of a power of two of units.  A chunk also gets the first ``reach`` units of
the next one, so that whatever starts in it is complete in it; rows are dealt by (keys, chunk), and
nothing after that needs another shuffle, however hot a key is.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from spanwatch.functions.aggregates import AggKind
from spanwatch.functions.windows import half_exponent

LEAST_CHUNK = 512


def cents(c: str | Column) -> Column:
    """Money and measures as exact integers."""
    c = F.col(c) if isinstance(c, str) else c
    return F.round(c * 100).cast("long")


def bucket_of(ts: str, unit_s: float, origin: str) -> Column:
    """Number of whole units since the origin, for a timestamp without zone; also right before the origin."""
    unit = int(unit_s * 1_000_000)
    d = F.expr(f"timestampdiff(MICROSECOND, timestamp_ntz'{origin}', {ts})")
    return ((d - F.pmod(d, F.lit(unit))) / unit).cast("long")


def bucketize(df: DataFrame, t: Column, kind: AggKind, measure: Column | None = None, keys: Sequence[str] = ()) -> DataFrame:
    """Rows to buckets; partial aggregation comes before the only shuffle.  Null measures contribute nothing."""
    rows = df.withColumn("t", t) if measure is None else df.withColumn("t", t).withColumn("_m", measure).where("_m is not null")
    return rows.groupBy(*keys, "t").agg(*kind.init(None if measure is None else F.col("_m")))


def densify(series: DataFrame, n: int, fill: int | None = 0, keys: Sequence[str] = ()) -> DataFrame:
    """A row for every unit 0..n-1; for short series and reports only."""
    spine = series.select(*keys).distinct().withColumn("t", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(n - 1).cast("long")))) if keys else series.sparkSession.range(n).select(F.col("id").alias("t"))
    states = [c for c in series.columns if c not in (*keys, "t")]
    out = spine.join(series, [*keys, "t"], "left")
    return out if fill is None else out.withColumns({c: F.coalesce(c, F.lit(fill)) for c in states})


def downsample(level: DataFrame) -> DataFrame:
    """Every second window of an overlapping level: a disjoint cover."""
    return level.where(F.col("j") % 2 == 0)


def chunk_size(windows: Sequence[int], least: int = LEAST_CHUNK) -> tuple[int, int]:
    """(chunk, reach) for these window lengths."""
    top = half_exponent(max(windows))
    return max(1 << (top + 1), least), 1 << top


def chunk_with_halo(series: DataFrame, chunk: int, reach: int, keys: Sequence[str] = ()) -> DataFrame:
    """The series with column ``chunk``, dealt by (keys, chunk); halo rows are those beyond their chunk."""
    bits = chunk.bit_length() - 1
    own = F.shiftright("t", bits)
    both = F.when(F.col("t").bitwiseAND(F.lit(chunk - 1)) < reach, F.array(own, own - 1)).otherwise(F.array(own))
    return series.withColumn("chunk", F.explode(both)).where("chunk >= 0").repartition(*keys, "chunk")


def chunk_arrays(chunked: DataFrame, kind: AggKind, chunk: int, reach: int, keys: Sequence[str] = ()) -> DataFrame:
    """A row per chunk with dense arrays from its first unit on: running sums (one longer than the chunk with
    its halo), or values with nulls where a unit is empty."""
    by = [*keys, "chunk"]
    end = (F.col("chunk") + 1) * chunk + reach
    if kind.additive:
        running = F.sum("v").over(Window.partitionBy(*by).orderBy("t"))
        rows = chunked.withColumn("v", running)
    else:
        rows = chunked
    held = rows.groupBy(*by).agg(F.sort_array(F.collect_list(F.struct("t", *kind.columns))).alias("e"))
    until = lambda i: F.coalesce(F.get("e", i + 1)["t"], end)
    places = F.sequence(F.lit(0), F.size("e") - 1)
    before = (F.col("e")[0]["t"] - F.col("chunk") * chunk).cast("int")
    if kind.additive:
        spread = F.flatten(F.transform(places, lambda i: F.array_repeat(F.get("e", i)["v"], (until(i) - F.get("e", i)["t"]).cast("int"))))
        arrays = [F.concat(F.array_repeat(F.lit(0).cast("long"), before + 1), spread).alias("p")]
    else:
        none = F.lit(None).cast("long")

        def values(c: str) -> Column:
            gap = lambda i: (until(i) - F.get("e", i)["t"] - 1).cast("int")
            each = F.transform(places, lambda i: F.concat(F.array(F.get("e", i)[c]), F.array_repeat(none, gap(i))))
            return F.concat(F.array_repeat(none, before), F.flatten(each))

        arrays = [values(c).alias(f"d_{c}") for c in kind.columns]
    return held.select(*by, *arrays)


def window_value(kind: AggKind, start: Column, w: Column) -> Column:
    """F of the window at ``start`` (within the chunk), from chunk_arrays(); null if it holds no value."""
    if kind.additive:
        return F.get("p", start + w) - F.get("p", start)
    part = {c: F.slice(f"d_{c}", start + 1, w) for c in kind.columns}
    if len(part) == 2:
        return F.array_max(part["mx"]) - F.array_min(part["mn"])
    return F.array_max(part["mx"]) if "mx" in part else F.array_min(part["mn"])


def array_columns(kind: AggKind) -> list[str]:
    return ["p"] if kind.additive else [f"d_{c}" for c in kind.columns]
