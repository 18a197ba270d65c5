"""Streaming monitors: direct, eager (online) and lazy (batch) forms, for every monotone aggregate and its side.

The stateful forms keep, per key, the buckets of the last 2^(U+1) units and work through time in order: a row
belongs to a unit, a unit is closed when the watermark has passed it, and what a window can no longer need is
dropped.  Long gaps are worked through in slices.  The forms differ in what they touch for each unit, which is counted:

* ``direct``: each length's window that ends with the unit.
* ``online``: the two growing windows of every level; where the older one, which holds all that end with the
  unit, passes the threshold of its level, the lengths are checked in the starts that the unit completes.
* ``batch``: the unit's bucket, and at every 2^i units the window of that level that became complete; it is the
  earliest that holds the starts whose windows ended in its second half, so those are checked if it passes the
  level's threshold: a window of length w waits less than 2^i, the power of two from w on.

The native form has no Python state: a hopping window of size 2^(i+1) and step 2^i for each level is the
overlapping pyramid; append mode gives each window once, complete (lazy), and update mode gives it while it
grows (eager).  native_alarms() sends what passes its level's threshold to the detail search, over buckets that
the stream itself has stored.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle, StreamingQuery

from spanwatch.functions.aggregates import AggKind
from spanwatch.functions.windows import half_exponent, levels_for
from spanwatch.operators.search import detect, screen
from spanwatch.operators.thresholds import by_level, fixed_thresholds
from spanwatch.plans.spec import MonitorSpec

ALARM = "key string, w bigint, t_start bigint, agg bigint, threshold bigint, reported bigint, updates bigint"


def with_time(stream: DataFrame, ts: str = "ts", delay: str = "0 seconds") -> DataFrame:
    """Event time as a timestamp (a watermark needs one with zone; the session's is UTC) with its watermark."""
    return stream.withColumn(ts, F.col(ts).cast("timestamp")).withWatermark(ts, delay)


def unit_of(ts: str, unit_s: int, origin: str):
    return F.floor((F.unix_seconds(ts) - F.unix_seconds(F.lit(origin).cast("timestamp"))) / unit_s)


#: Units of a gap that are worked through at once.
SLICE = 1 << 16


class Units:
    """Dense units from ``first`` on, with the aggregate of any window inside them."""

    def __init__(self, kind: AggKind, first: int, size: int, at: np.ndarray, states: list[np.ndarray], longest: int):
        self.first, self.kind = first, kind
        if kind.additive:
            x = np.zeros(size, np.int64)
            x[at - first] = states[0]
            self.run = np.concatenate([[0], np.cumsum(x)])
            return
        self.tables: list[list[np.ndarray]] = []
        for (_, how), s in zip(kind.parts, states):
            f = np.minimum if how == "min" else np.maximum
            x = np.full(size, _NONE[how], np.int64)
            x[at - first] = s
            levels, h = [x], 1
            while 2 * h <= longest:
                levels.append(f(levels[-1][: len(levels[-1]) - h], levels[-1][h:]))
                h *= 2
            self.tables.append(levels)

    def value(self, lo: np.ndarray, hi: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Aggregates of the windows [lo, hi), all of one length, and where there is one."""
        lo, hi = lo - self.first, hi - self.first
        if self.kind.additive:
            return self.run[hi] - self.run[lo], np.ones(len(lo), bool)
        i = int(hi[0] - lo[0]).bit_length() - 1 if len(lo) else 0
        parts = []
        for (_, how), levels in zip(self.kind.parts, self.tables):
            f = np.minimum if how == "min" else np.maximum
            parts.append(f(levels[i][lo], levels[i][hi - (1 << i)]))
        have = parts[0] != _NONE[self.kind.parts[0][1]]
        return np.where(have, parts[1] - parts[0], 0) if len(parts) == 2 else parts[0], have


_NONE = {"min": np.iinfo(np.int64).max, "max": np.iinfo(np.int64).min}


class Monitor(StatefulProcessor):
    """Buckets in, alarms out, for one key.  ``form``: direct, online or batch."""

    def __init__(self, thresholds: dict[int, int], form: str, spec: MonitorSpec, unit_s: int, origin_s: int):
        self.f, self.form, self.spec, self.n, self.unit_s, self.origin_s = thresholds, form, spec, spec.n, unit_s, origin_s
        self.half = {w: half_exponent(w) for w in thresholds}
        self.levels = [lvl - 1 for lvl in levels_for(list(thresholds))]
        self.reach = 2 << max(self.levels)
        easiest = min if spec.side == "upper" else max
        self.delta = {i: easiest(f for w, f in thresholds.items() if self.half[w] == i) for i in self.levels}

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.handle = handle
        parts = ", ".join(f"{c} bigint" for c in self.spec.kind.columns)
        self.buckets = handle.getMapState("buckets", "t bigint", parts)
        self.clock = handle.getValueState("clock", "next bigint, updates bigint")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:
        for pdf in rows:
            by = pdf.groupby("t")["v"]
            for t, *new in zip(by.groups, *(getattr(by, how)() for _, how in self.spec.kind.parts)):
                old = self.buckets.getValue((int(t),))
                merged = [_MERGE[how](a, int(b)) for (_, how), a, b in zip(self.spec.kind.parts, old, new)] if old else [int(b) for b in new]
                self.buckets.updateValue((int(t),), tuple(merged))
        yield from list(self._advance(key, timerValues))
        self._wake(timerValues)

    def handleExpiredTimer(self, key, timerValues, expiredTimerInfo) -> Iterator[pd.DataFrame]:
        yield from list(self._advance(key, timerValues))
        self._wake(timerValues)

    def _wake(self, timers) -> None:
        """Ask to be called when the watermark has passed another unit, unless the series is at its end."""
        if not self.clock.exists() or self.clock.get()[0] < self.n:
            self.handle.registerTimer(max(timers.getCurrentWatermarkInMs(), 0) + self.unit_s * 1000)

    def _advance(self, key, timers) -> Iterator[pd.DataFrame]:
        """Close every unit that the watermark has passed."""
        until = min(self.n, (timers.getCurrentWatermarkInMs() // 1000 - self.origin_s) // self.unit_s)
        at, updates = self.clock.get() if self.clock.exists() else (0, 0)
        if until <= at:
            return
        held = sorted((t, *v) for (t,), v in self.buckets.iterator())
        units = np.array(held, np.int64).reshape(len(held), 1 + len(self.spec.kind.parts))
        while at < until:
            closed = min(until, at + SLICE)
            first = at - self.reach
            inside = units[(units[:, 0] >= first) & (units[:, 0] < closed)]
            x = Units(self.spec.kind, first, closed - first, inside[:, 0], list(inside[:, 1:].T), self.reach)
            self.updates = updates
            rows = list(getattr(self, f"_{self.form}")(x, at, closed))
            at, updates = closed, self.updates
            if rows:
                pdf = pd.DataFrame(rows, columns=["w", "t_start", "agg", "threshold", "reported"])
                pdf.insert(0, "key", str(key[0]))
                pdf["updates"] = updates
                yield pdf
        for t in units[units[:, 0] < at - self.reach, 0].tolist():
            self.buckets.removeKey((t,))
        self.clock.update((at, updates))

    def _reaches(self, a: np.ndarray, have: np.ndarray, f: int) -> np.ndarray:
        x, y = (a, f) if self.spec.side == "upper" else (-a, -f)
        return have & (x > y if self.spec.strict else x >= y)

    def _ended(self, x: Units, w: int, ends: np.ndarray) -> Iterator[tuple[int, int]]:
        """Alarms (start, aggregate) of length w among the windows with these ends."""
        ends = ends[(ends >= w) & (ends <= self.n)]
        if len(ends):
            a, have = x.value(ends - w, ends)
            for i in np.flatnonzero(self._reaches(a, have, self.f[w])):
                yield int(ends[i] - w), int(a[i])

    def _direct(self, x: Units, at: int, closed: int):
        ends = np.arange(at + 1, closed + 1)
        for w, f in self.f.items():
            self.updates += len(ends)
            for c, a in self._ended(x, w, ends):
                yield w, c, a, f, c + w

    def _online(self, x: Units, at: int, closed: int):
        t = np.arange(at, closed)
        for i in self.levels:
            h = 1 << i
            self.updates += 2 * len(t)
            growing = [((t // h - 1) * h, t + 1)]  # the older of the two windows holds what ends with the unit
            alive = np.zeros(len(t), bool)
            for size in np.unique(t % h):  # windows of one length at a time
                own = t % h == size
                lo, hi = (side[own] for side in growing[0])
                a, have = x.value(lo, hi)
                alive[own] = self._reaches(a, have, self.delta[i])
            for w in (w for w in self.f if self.half[w] == i):
                for c, a in self._ended(x, w, t[alive] + 1):
                    yield w, c, a, self.f[w], c + w

    def _batch(self, x: Units, at: int, closed: int):
        self.updates += closed - at
        for i in self.levels:
            h = 1 << i
            ends = np.arange(at // h + 1, closed // h + 1) * h  # windows [end - 2h, end) that became complete
            if closed == self.n and closed % h:
                ends = np.append(ends, closed)  # the series ends: what is left is complete as well
            self.updates += len(ends)
            if not len(ends):
                continue
            begin = (-(-ends // h) - 2) * h
            full = begin + 2 * h == ends
            alive = np.zeros(len(ends), bool)
            for own in (full, ~full):
                if own.any():
                    a, have = x.value(begin[own], ends[own])
                    alive[own] = self._reaches(a, have, self.delta[i])
            for w in (w for w in self.f if self.half[w] == i):
                for end, start in zip(ends[alive].tolist(), begin[alive].tolist()):
                    for c, a in self._ended(x, w, np.arange(start + h + 1, end + 1)):
                        yield w, c, a, self.f[w], end

    def close(self) -> None:
        pass


_MERGE = {"sum": lambda a, b: a + b, "min": min, "max": max}


def stream_alarms(events: DataFrame, thresholds: dict[int, int], form: str, n: int, unit_s: int, origin: str, key: str | None = None, measure: str | Column | None = None, agg: str = "sum", side: str = "upper") -> DataFrame:
    """Alarms of a stream of events that has a watermark on ``ts``; ``reported`` is the unit at whose end each was told, ``updates``
    the window states written for the key until then."""
    import datetime

    spec = MonitorSpec(agg, tuple(thresholds), n, side)
    spec.check()
    origin_s = int(datetime.datetime.fromisoformat(origin).replace(tzinfo=datetime.timezone.utc).timestamp())
    rows = events.select((F.col(key).cast("string") if key else F.lit("all")).alias("key"), "ts", unit_of("ts", unit_s, origin).alias("t"), (F.lit(1) if measure is None else F.col(measure) if isinstance(measure, str) else measure).cast("long").alias("v"))
    rows = rows.where((F.col("t") >= 0) & (F.col("t") < n + 2) & F.col("v").isNotNull())
    schema = T._parse_datatype_string(ALARM)
    return rows.groupBy("key").transformWithStateInPandas(Monitor(thresholds, form, spec, unit_s, origin_s), schema, "Append", "EventTime")


def level_stream(events: DataFrame, level: int, unit_s: int, measure: str | None = None) -> DataFrame:
    """One level of the overlapping pyramid as a hopping window: (lvl, window, v)."""
    size, step = f"{unit_s << level} seconds", f"{unit_s << (level - 1)} seconds"
    v = F.sum(measure) if measure else F.count("*")
    return events.groupBy(F.window("ts", size, step)).agg(v.cast("long").alias("v")).select(F.lit(level).alias("lvl"), F.col("window.start").alias("start"), F.col("window.end").alias("end"), "v")


def native_alarms(events: DataFrame, thresholds: dict[int, int], n: int, unit_s: int, origin: str, sink: str, checkpoint: str, measure: str | None = None) -> StreamingQuery:
    """Start the lazy form without Python state: one hopping aggregation per level, in append mode, and a tumbling one of units.

    Each micro-batch holds the units and pyramid windows that became complete.  Units are stored by time chunk (``sink``/units).
    Windows that reach their level's threshold go to the detail search, which reads the stored chunks that they touch and
    no others; an alarm is kept where its owner is among the windows, so it is reported once (``sink``/alarms).  A repeated
    batch overwrites its own folders.  Nothing comes to the driver."""
    spark = events.sparkSession
    spec = MonitorSpec("sum", tuple(thresholds), n)
    levels = levels_for(list(thresholds))
    bits = max(levels)
    v = F.sum(measure) if measure else F.count("*")
    units = events.groupBy(F.window("ts", f"{unit_s} seconds")).agg(v.cast("long").alias("v")).select(F.lit(0).alias("lvl"), F.col("window.start").alias("start"), F.col("window.end").alias("end"), "v")
    pyramid = reduce(DataFrame.unionByName, [units, *(level_stream(events, lvl, unit_s, measure) for lvl in levels)])
    table = fixed_thresholds(spark, thresholds)
    own_level = F.element_at(F.create_map(*(x for w in spec.windows for x in (F.lit(w).cast("long"), F.lit(half_exponent(w) + 1)))), F.col("w"))

    def check(batch: DataFrame, number: int) -> None:
        since = F.unix_seconds("start") - F.unix_seconds(F.lit(origin).cast("timestamp"))
        held = batch.persist()
        try:
            fresh = held.where("lvl = 0").select(F.floor(since / unit_s).alias("t"), "v").where(f"t >= 0 and t < {n}")
            fresh.withColumn("chunk", F.shiftright("t", bits)).write.mode("overwrite").partitionBy("chunk").parquet(f"{sink}/units/batch={number}")
            half = F.expr("shiftleft(1L, lvl - 1)")
            complete = held.where("lvl > 0").select("lvl", "v", F.floor(since / (half * unit_s)).alias("j")).where("j >= 0")
            hits = screen(complete, by_level(table, spec), spec).select("lvl", "j").persist()
            touched = hits.select(F.explode(F.sequence(F.shiftright(F.col("j") * half, bits), F.shiftright((F.col("j") + 2) * half - 1, bits))).alias("chunk")).distinct()
            stored = spark.read.schema("t bigint, v bigint, batch bigint, chunk bigint").parquet(f"{sink}/units")
            found = detect(stored.join(touched, "chunk", "left_semi").select("t", "v"), table, spec)
            owned = found.withColumn("lvl", own_level).withColumn("j", F.expr("shiftright(t_start, lvl - 1)")).join(hits, ["lvl", "j"], "left_semi")
            owned.select("w", "t_start", "agg", "threshold").write.mode("overwrite").parquet(f"{sink}/alarms/batch={number}")
            hits.unpersist()
        finally:
            held.unpersist()

    return pyramid.writeStream.foreachBatch(check).outputMode("append").option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def run_to_end(stream: DataFrame, name: str, mode: str, checkpoint: str) -> DataFrame:
    """Run over what the source has, then give the sink's rows (for finite replays).

    Rows of append mode go to files beside the checkpoint, however many there are.  Other modes have no file sink: their
    rows are kept on the driver, so they are for states whose number doesn't grow with the input."""
    spark = stream.sparkSession
    query = stream.writeStream.queryName(name).outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True)
    if mode != "append":
        query.format("memory").start().awaitTermination()
        return spark.table(name)
    rows = f"{checkpoint}-{name}"
    spark.createDataFrame([], stream.schema).write.parquet(rows)  # read where no batch ran
    query.format("parquet").start(rows).awaitTermination()
    return spark.read.schema(stream.schema).parquet(rows)
