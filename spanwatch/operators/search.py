"""Detection: screen the pyramid, refine the starts inside its hits, verify the exact windows.

A start c belongs to the pyramid window number c >> i of its length's level, so no window is examined twice
and no alarm needs deduplication.  A hit implies a survivor's bound and that implies an alarm's aggregate
only from the larger window to the smaller, which is why screening a monotone aggregate loses nothing.

Plan: one shuffle of buckets by (keys, chunk); the pyramid, the screen's hits and the chunks' arrays all keep
that partitioning.  ``detail`` says how hits are searched:

* ``arrow`` (the default): pyramid, screen and search of a chunk in one vectorised pass;
* ``array``: built-in functions over slices of the chunk's dense arrays, one for each hit;
* ``frame``: window frames over the dense units of chunks with hits;
* ``sparse``: a join of the non-empty units with the hits by level and block, for sparse data and short windows.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from spanwatch.functions.aggregates import AggKind, reaches
from spanwatch.functions.windows import half_exponent, levels_for
from spanwatch.plans.spec import MonitorSpec
from spanwatch.sources.tables import check_non_negative

from .pyramid import overlap_pyramid
from .series import array_columns, chunk_arrays, chunk_size, chunk_with_halo, window_value
from .thresholds import attach, by_level

#: Chunk of the vectorised form: large enough to amortise a call, small enough for a worker.
ARROW_CHUNK = 1 << 16


def _alarms(df: DataFrame, spec: MonitorSpec) -> DataFrame:
    return df.select(*spec.keys, F.col("w").cast("long").alias("w"), F.col("t_start").cast("long").alias("t_start"), F.col("agg").cast("long").alias("agg"), F.col("threshold").cast("long").alias("threshold"))


def screen(pyramid: DataFrame, levels: DataFrame, spec: MonitorSpec, extra: tuple[str, ...] = ()) -> DataFrame:
    """Rows (keys, extra, lvl, window numbers, agg, specs): pyramid windows that some length of their level must look at,
    with those lengths; first by the level's own threshold, then by each length's."""
    numbers = [c for c in pyramid.columns if c.startswith("j")]
    hit = attach(pyramid, levels, [*spec.keys, "lvl"], spec.keys).withColumn("agg", spec.kind.value()).where(reaches(F.col("agg"), F.col("delta"), spec.side, spec.strict))
    kept = F.filter("specs", lambda s: reaches(F.col("agg"), s["f"], spec.side, spec.strict))
    return hit.select(*spec.keys, *extra, "lvl", *numbers, "agg", kept.alias("specs"))


def _chunked_pyramid(chunked: DataFrame, spec: MonitorSpec, chunk: int, build: str) -> DataFrame:
    """Overlapping windows owned by each chunk; halo blocks only complete windows that begin in the chunk."""
    by = (*spec.keys, "chunk")
    made = overlap_pyramid(chunked, levels_for(list(spec.windows)), spec.kind, by, build)
    bits = chunk.bit_length() - 1
    return made.where(F.expr(f"shiftright(j, {bits + 1} - lvl) = chunk"))


def candidates(series: DataFrame, thresholds: DataFrame, spec: MonitorSpec, build: str = "rollup") -> DataFrame:
    """Screened windows of the series: keys, chunk, lvl, j, agg, specs."""
    chunk, reach = chunk_size(spec.windows)
    chunked = chunk_with_halo(series, chunk, reach, spec.keys)
    return screen(_chunked_pyramid(chunked, spec, chunk, build), by_level(thresholds, spec), spec, ("chunk",))


def _bounds(spec: MonitorSpec):
    """Threshold that decides a level's screened window: the easiest of its lengths."""
    pick = F.array_min if spec.side == "upper" else F.array_max
    return pick(F.transform("specs", lambda s: s["f"]))


def survivors(series: DataFrame, thresholds: DataFrame, spec: MonitorSpec, build: str = "rollup", refine: bool = True) -> DataFrame:
    """Rows (keys, lvl, specs, half, first, arrays, bound, starts): the first unit of a hit's starts, the arrays from there on, and
    the starts (from ``first`` on) left after the second stage."""
    chunk, reach = chunk_size(spec.windows)
    chunked = chunk_with_halo(series, chunk, reach, spec.keys)
    hits = screen(_chunked_pyramid(chunked, spec, chunk, build), by_level(thresholds, spec), spec, ("chunk",))
    by = [*spec.keys, "chunk"]
    per_chunk = hits.groupBy(*by).agg(F.collect_list(F.struct("lvl", "j", "specs")).alias("hits"))
    both = chunk_arrays(chunked, spec.kind, chunk, reach, spec.keys).join(per_chunk, by)

    def owned(h):
        """A hit with its own part of the arrays: what its starts, half a window, can reach."""
        half = F.pow(F.lit(2.0), h["lvl"] - 1).cast("long")
        at = (h["j"] * half - F.col("chunk") * chunk).cast("int")
        return F.struct(h["lvl"].alias("lvl"), h["specs"].alias("specs"), half.cast("int").alias("half"), (h["j"] * half).alias("first"), *(F.slice(c, at + 1, (2 * half + 1).cast("int")).alias(c) for c in array_columns(spec.kind)))

    each = both.select(*spec.keys, F.explode(F.transform("hits", owned)).alias("h")).select(*spec.keys, "h.*")
    each = each.withColumn("bound", _bounds(spec))
    starts = F.sequence(F.lit(0), F.col("half") - 1)
    if refine:
        starts = F.filter(starts, lambda c: F.coalesce(reaches(window_value(spec.kind, c, F.col("half")), F.col("bound"), spec.side, spec.strict), F.lit(False)))
    return each.withColumn("starts", starts).where(F.size("starts") > 0)


def _verify(found: DataFrame, spec: MonitorSpec) -> DataFrame:
    each = found.select(*spec.keys, "first", "starts", *array_columns(spec.kind), F.explode("specs").alias("s")).select(*spec.keys, "first", "starts", *array_columns(spec.kind), "s.w", F.col("s.f").alias("threshold"))
    fits = lambda c: F.col("first") + c + F.col("w") <= spec.n
    hits = F.filter("starts", lambda c: F.coalesce(fits(c) & reaches(window_value(spec.kind, c, F.col("w")), F.col("threshold"), spec.side, spec.strict), F.lit(False)))
    rows = F.transform(hits, lambda c: F.struct(c.alias("c"), window_value(spec.kind, c, F.col("w")).alias("agg")))
    out = each.select(*spec.keys, "first", "w", "threshold", F.explode(rows).alias("x"))
    return _alarms(out.select(*spec.keys, "w", (F.col("first") + F.col("x.c")).alias("t_start"), "x.agg", "threshold"), spec)


def detect(series: DataFrame, thresholds: DataFrame, spec: MonitorSpec, detail: str = "arrow", refine: bool = True, build: str = "rollup") -> DataFrame:
    """Alarms: keys..., w, t_start, agg, threshold; every window inside the series that reaches its threshold.  A sum over values
    of the wrong sign, which containment can't screen, fails at run time."""
    spec.check()
    series = check_non_negative(series, spec.kind)
    if detail == "array":
        return _verify(survivors(series, thresholds, spec, build, refine), spec)
    if detail == "arrow":
        return _detect_arrow(series, thresholds, spec, refine)
    chunk, reach = chunk_size(spec.windows)
    chunked = chunk_with_halo(series, chunk, reach, spec.keys)
    hits = screen(_chunked_pyramid(chunked, spec, chunk, build), by_level(thresholds, spec), spec, ("chunk",))
    return (_detail_frame if detail == "frame" else _detail_sparse)(chunked, hits, spec, chunk, reach)


def _detail_frame(chunked: DataFrame, hits: DataFrame, spec: MonitorSpec, chunk: int, reach: int) -> DataFrame:
    by = [*spec.keys, "chunk"]
    wanted = hits.select(*by).distinct()
    spine = wanted.withColumn("t", F.explode(F.sequence(F.col("chunk") * chunk, F.col("chunk") * chunk + chunk + reach - 1)))
    dense = spine.join(chunked, [*by, "t"], "left")
    out = None
    for w in spec.windows:
        frame = Window.partitionBy(*by).orderBy("t").rangeBetween(0, w - 1)
        state = {c: {"sum": F.sum, "min": F.min, "max": F.max}[how](c).over(frame) for c, how in spec.kind.parts}
        one = dense.select(*by, "t", *(e.alias(c) for c, e in state.items())).where(F.col("t") < (F.col("chunk") + 1) * chunk)
        own = hits.select(*by, "j", F.explode("specs").alias("s"), "lvl").where((F.col("s.w") == w) & (F.col("lvl") == half_exponent(w) + 1)).select(*by, "j", F.col("s.f").alias("threshold"))
        got = one.withColumn("j", F.shiftright("t", half_exponent(w))).join(own, [*by, "j"]).withColumn("agg", spec.kind.value()).where(reaches(F.col("agg"), F.col("threshold"), spec.side, spec.strict) & (F.col("t") + w <= spec.n))
        got = got.select(*spec.keys, F.lit(w).alias("w"), F.col("t").alias("t_start"), "agg", "threshold")
        out = got if out is None else out.unionByName(got)
    return _alarms(out, spec)


def _detail_sparse(chunked: DataFrame, hits: DataFrame, spec: MonitorSpec, chunk: int, reach: int) -> DataFrame:
    by = [*spec.keys, "chunk"]
    each = hits.select(*by, "lvl", "j", F.explode("specs").alias("s")).select(*by, "lvl", "j", "s.w", F.col("s.f").alias("threshold"))
    half = F.expr("shiftleft(1L, lvl - 1)")
    held = each.select("*", F.explode(F.array(F.col("j"), F.col("j") + 1)).alias("block"))
    levels = F.explode(F.array(*map(F.lit, levels_for(list(spec.windows))))).alias("lvl")
    units = chunked.select("*", levels).withColumn("block", F.expr("shiftright(t, lvl - 1)"))
    both = units.join(held, [*by, "lvl", "block"])
    lo, hi = F.greatest(F.col("j") * half, F.col("t") - F.col("w") + 1), F.least((F.col("j") + 1) * half - 1, F.col("t"), F.lit(spec.n) - F.col("w"))
    each_start = both.where(lo <= hi).withColumn("t_start", F.explode(F.sequence(lo, hi)))
    got = each_start.groupBy(*by, "w", "threshold", "t_start").agg(*spec.kind.merge()).withColumn("agg", spec.kind.value())
    return _alarms(got.where(reaches(F.col("agg"), F.col("threshold"), spec.side, spec.strict)), spec)


#: Stands for no value in tables of minima (and, negative, of maxima); values lie within half of it.
_NONE = np.int64(1 << 62)


class _ChunkSearch:
    """The three stages on one chunk's dense state arrays, with numpy."""

    def __init__(self, kind: AggKind, side: str, strict: bool, refine: bool):
        self.kind, self.refine = kind, refine
        self.sign = 1 if side == "upper" else -1
        self.strict = strict

    def reach(self, a: np.ndarray, f: float) -> np.ndarray:
        x = a * self.sign
        return x > f * self.sign if self.strict else x >= f * self.sign

    def run(self, t: np.ndarray, states: list[np.ndarray], size: int, reach: int, room: int, specs: dict[int, float]):
        """Alarms (w, start, agg) of a chunk; ``room``: units from the chunk's beginning to the series' end."""
        length = size + reach
        if self.kind.additive:
            dense = np.zeros(length, np.int64)
            dense[t] = states[0]
            run = np.concatenate([[0], np.cumsum(dense)])
        else:
            dense = [np.full(length, _NONE if how == "min" else -_NONE) for _, how in self.kind.parts]
            for d, s in zip(dense, states):
                d[t] = s
        levels: dict[int, list[int]] = {}
        for w in specs:
            levels.setdefault(half_exponent(w), []).append(w)
        tables = None if self.kind.additive else dense
        for i in range(max(levels) + 1):
            h = 1 << i
            if i and tables is not None:  # running min or max over 2^i units
                tables = [(np.minimum if how == "min" else np.maximum)(d[: len(d) - h // 2], d[h // 2 :]) for d, (_, how) in zip(tables, self.kind.parts)]
            if i not in levels:
                continue
            own = levels[i]
            delta = min(self.sign * specs[w] for w in own) * self.sign

            def value(c: np.ndarray, w: int) -> np.ndarray:
                if self.kind.additive:
                    return run[c + w] - run[c]
                parts = [self._over(d0, d, c, w, i, how) for d0, d, (_, how) in zip(dense, tables, self.kind.parts)]
                return parts[1] - parts[0] if len(parts) == 2 else parts[0]

            j = np.arange(0, size, h)
            big = np.minimum(2 * h, length - j)
            wide = (run[j + big] - run[j]) if self.kind.additive else self._wide(tables, j, h, length)
            hit = j[self.reach(wide, delta)]
            if not len(hit):
                continue
            starts = (hit[:, None] + np.arange(h)).reshape(-1)
            starts = starts[starts < room]
            if self.refine:
                starts = starts[self.reach(value(starts, h), delta)]
            for w in own:
                c = starts[starts + w <= room]
                a = value(c, w)
                ok = self.reach(a, specs[w]) & ((a < _NONE) & (a > -_NONE))
                yield w, c[ok], a[ok]

    def _wide(self, tables, j, h, length):
        parts = []
        for d, (_, how) in zip(tables, self.kind.parts):
            a, second = d[np.minimum(j, len(d) - 1)], np.minimum(j + h, len(d) - 1)
            parts.append((np.minimum if how == "min" else np.maximum)(a, d[second]))
        return parts[1] - parts[0] if len(parts) == 2 else parts[0]

    @staticmethod
    def _over(d0, d, c, w, i, how):
        """Over w units: two pieces of a power of two that overlap."""
        f = np.minimum if how == "min" else np.maximum
        if w == 1:
            return d0[c]
        if w == 1 << i:
            return d[c]
        half = 1 << (i - 1)
        piece, k = d0, 1
        while k < half:
            piece = f(piece[: len(piece) - k], piece[k:])
            k *= 2
        return f(piece[c], piece[c + w - half])


def _detect_arrow(series: DataFrame, thresholds: DataFrame, spec: MonitorSpec, refine: bool) -> DataFrame:
    """One row per chunk (sparse units and thresholds) to its alarms."""
    chunk, reach = chunk_size(spec.windows, ARROW_CHUNK)
    chunked = chunk_with_halo(series, chunk, reach, spec.keys)
    by = [*spec.keys, "chunk"]
    held = chunked.groupBy(*by).agg(F.collect_list(F.struct("t", *spec.kind.columns)).alias("e"))
    table = thresholds.groupBy(*spec.keys).agg(F.collect_list(F.struct("w", "threshold")).alias("specs"))
    held = held.join(table, list(spec.keys)) if spec.keys else held.withColumn("specs", table.select("specs").scalar())
    rows = held.where("specs is not null").select(F.struct(*by).alias("key"), F.col("chunk"), *(F.col("e")[c].alias(c) for c in ("t", *spec.kind.columns)), F.col("specs.w").alias("ws"), F.col("specs.threshold").alias("fs"))
    search = _ChunkSearch(spec.kind, spec.side, spec.strict, refine)
    n, columns = spec.n, spec.kind.columns

    def run(batches):
        for b in batches:
            for r in range(b.num_rows):
                base = b.column(1)[r].as_py() * chunk
                flat = [b.column(2 + i)[r].values.to_numpy() for i in range(1 + len(columns))]
                specs = dict(zip(b.column(3 + len(columns))[r].as_py(), b.column(4 + len(columns))[r].as_py()))
                for w, c, a in search.run(flat[0] - base, flat[1:], chunk, reach, n - base, specs):
                    if len(c):
                        yield pa.RecordBatch.from_arrays([b.column(0).take(pa.array([r] * len(c))), pa.array([w] * len(c), pa.int64()), pa.array(c + base, pa.int64()), pa.array(a.astype(np.int64)), pa.array([specs[w]] * len(c), pa.int64())], ["key", "w", "t_start", "agg", "threshold"])

    out = rows.mapInArrow(run, f"key {rows.schema['key'].dataType.simpleString()}, w bigint, t_start bigint, agg bigint, threshold bigint")
    return out.select(*(F.col("key")[k].alias(k) for k in spec.keys), "w", "t_start", "agg", "threshold")
