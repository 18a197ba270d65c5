"""Exactness of detection: against brute force on random series, ties, ragged ends, every form of detail."""

import math

import numpy as np
import pytest
from pyspark.sql import functions as F

from spanwatch.functions.aggregates import KINDS
from spanwatch.operators import alarms as A
from spanwatch.operators import direct as D
from spanwatch.operators import search as S
from spanwatch.operators import series as SR
from spanwatch.operators import thresholds as T
from spanwatch.plans import metrics as K
from spanwatch.plans.spec import MonitorSpec

N = 61
WINDOWS = (1, 2, 3, 4, 5, 8, 9, 16, 30, 31, 33, 60, 61)
VALUE = {"sum": np.sum, "max": np.max, "min": np.min, "spread": lambda x: np.max(x) - np.min(x)}


def random_series(count: int, seed: int) -> dict[int, dict[int, int]]:
    rng = np.random.default_rng(seed)
    return {k: {t: int(v) for t, v in enumerate(rng.integers(0, 6, N)) if rng.random() < (0.3 if k % 2 else 0.9)} for k in range(count)}


def brute(series, thresholds, agg, lower=False, strict=False):
    out = set()
    for k, x in series.items():
        for w in WINDOWS:
            f = thresholds[k, w]
            for c in range(N - w + 1):
                got = [x[t] for t in range(c, c + w) if t in x]
                a = sum(got) if agg == "sum" else VALUE[agg](got) if got else None
                if a is None or (agg == "sum" and not got and f <= 0):
                    continue
                if (a < f if strict else a <= f) if lower else (a > f if strict else a >= f):
                    out.add((k, w, c, int(a), f))
    return out


def frames_of(spark, series, agg, thresholds):
    rows = [(k, t, v) for k, x in series.items() for t, v in x.items()]
    df = spark.createDataFrame(rows, "k bigint, t bigint, x bigint")
    kind = KINDS[agg]
    df = df.select("k", "t", *(F.col("x").alias(c) for c in kind.columns))
    return df, spark.createDataFrame([(k, w, f) for (k, w), f in thresholds.items()], "k bigint, w bigint, threshold bigint")


def rows(df):
    return [tuple(r) for r in df.select("k", "w", "t_start", "agg", "threshold").collect()]


@pytest.mark.parametrize("agg,side,strict", [("sum", "upper", False), ("sum", "upper", True), ("max", "upper", False), ("min", "lower", False), ("spread", "upper", False)])
def test_every_form_equals_brute_force(spark, agg, side, strict):
    series = random_series(24, seed=len(agg))
    rng = np.random.default_rng(7)
    level = {"sum": lambda w: max(1, int(2 * w * rng.uniform(0.5, 1.3))), "max": lambda w: int(rng.integers(3, 6)), "min": lambda w: int(rng.integers(0, 3)), "spread": lambda w: int(rng.integers(1, 6))}[agg]
    thresholds = {(k, w): level(w) for k in series for w in WINDOWS}
    df, table = frames_of(spark, series, agg, thresholds)
    spec = MonitorSpec(agg, WINDOWS, N, side, strict, ("k",))
    want = brute(series, thresholds, agg, side == "lower", strict)
    assert want
    forms = ["array", "arrow"] if agg != "sum" else ["array", "arrow", "frame", "sparse"]
    for detail in forms:
        got = rows(S.detect(df, table, spec, detail=detail))
        assert len(got) == len(set(got)) and set(got) == want, detail
    assert set(rows(S.detect(df, table, spec, refine=False, build="expand"))) == want
    assert set(rows(D.direct_prefix(df, table, spec))) == want
    if agg in ("sum", "spread"):
        assert set(rows(D.direct_frames(df, table, spec))) == want


def test_long_series_over_many_chunks(spark):
    n = 5_000
    rng = np.random.default_rng(3)
    x = {t: int(v) for t, v in enumerate(rng.poisson(0.4, n)) if v}
    df = spark.createDataFrame(list(x.items()), "t bigint, v bigint")
    windows = (1, 7, 64, 100, 129)
    fixed = {1: 4, 7: 9, 64: 41, 100: 57, 129: 70}
    dense = np.array([x.get(t, 0) for t in range(n)])
    run = np.concatenate([[0], np.cumsum(dense)])
    want = {(w, c, int(run[c + w] - run[c])) for w in windows for c in range(n - w + 1) if run[c + w] - run[c] >= fixed[w]}
    for detail in ("array", "arrow"):
        got = S.detect(df, T.fixed_thresholds(spark, fixed), MonitorSpec("sum", windows, n), detail=detail).select("w", "t_start", "agg").collect()
        assert {tuple(r) for r in got} == want and len(got) == len(want)


def test_trained_thresholds_by_definition(spark):
    x = {t: t % 7 for t in range(100) if t % 3}
    df = spark.createDataFrame(list(x.items()), "t bigint, v bigint")
    got = {r.w: r for r in T.train_thresholds(df, MonitorSpec("sum", (1, 4, 10), 100), 2.0, 50).collect()}
    for w in (1, 4, 10):
        y = np.array([sum(x.get(t, 0) for t in range(c, c + w)) for c in range(50 - w + 1)])
        assert got[w].sum_y == y.sum() and got[w].n_train == len(y)
        assert got[w].threshold == math.ceil(y.mean() + 2 * y.std(ddof=1))


def test_guard_refuses_what_containment_cannot_screen(spark):
    for agg, side in (("signed_sum", "upper"), ("sum", "lower"), ("min", "upper"), ("max", "both")):
        with pytest.raises(ValueError):
            MonitorSpec(agg, (1,), 10, side).check()


def test_negative_values_are_found_at_run_time(spark):
    from spanwatch.sources.tables import check_non_negative

    df = spark.createDataFrame([(0, 1), (1, -2)], "t bigint, v bigint")
    with pytest.raises(Exception, match="one sign"):
        check_non_negative(df, KINDS["sum"]).collect()


def test_empty_series_has_no_alarms(spark):
    df = spark.createDataFrame([], "t bigint, v bigint")
    for detail in ("array", "arrow", "frame", "sparse"):
        assert S.detect(df, T.fixed_thresholds(spark, {2: 1}), MonitorSpec("sum", (2,), 10), detail=detail).count() == 0


def test_buckets_before_the_origin_and_null_measures(spark):
    df = spark.sql("select * from values (timestamp_ntz'2023-12-31 23:59:59', 1D), (timestamp_ntz'2024-01-01 00:00:00', 2D), (timestamp_ntz'2024-01-01 00:00:05', null) as x(ts, value)")
    got = SR.bucketize(df, SR.bucket_of("ts", 60, "2024-01-01 00:00:00"), KINDS["sum"], SR.cents("value")).collect()
    assert {(r.t, r.v) for r in got} == {(-1, 100), (0, 200)}


def test_episodes_bumps_and_nested(spark):
    rows_ = [(1, 5, 9, 1), (1, 6, 9, 1), (1, 9, 4, 1), (10, 0, 20, 2), (10, 40, 20, 2)]
    a = spark.createDataFrame(rows_, "w bigint, t_start bigint, agg bigint, threshold bigint")
    e = {(r.w, r.first_start, r.last_start, r.windows, r.peak) for r in A.episodes(a).collect()}
    assert e == {(1, 5, 6, 2, 9), (1, 9, 9, 1, 4), (10, 0, 0, 1, 20), (10, 40, 40, 1, 20)}
    assert [(r.w, r.t_start) for r in A.nested(a).collect()] == [(10, 0)]
    assert [(r.w, r.t_start) for r in A.bumps(a).collect()] == [(10, 40)]


def test_report_delay_counts_the_late():
    from pyspark.sql import SparkSession

    a = SparkSession.active().createDataFrame([(5, 0, 8), (5, 3, 15), (5, 3, 16), (1, 4, 5)], "w bigint, t_start bigint, reported bigint")
    assert {tuple(r) for r in K.report_delay(a).collect()} == {(5, 8, 8, 1), (1, 0, 1, 0)}


def test_lazy_updates_stay_under_two_an_item(spark):
    spec = MonitorSpec("sum", tuple(range(2, 33)), 1024)
    counts = {r.variant: r.updates for r in K.update_counts(spark.createDataFrame([], "t bigint, v bigint"), spec).collect()}
    assert counts["batch"] <= 2 * 1024 and counts["batch"] < counts["online"] < counts["direct"]


def test_states_written_are_counted_by_level(spark):
    spec = MonitorSpec("sum", (3, 5, 9, 12), n=101)
    dense = spark.createDataFrame([(t, 1) for t in range(101)], "t bigint, v bigint")
    got = {r.lvl: r.states for r in K.states_written(dense, spec).collect()}
    assert got == {lvl: len({t >> lvl - 1 for t in range(101)}) for lvl in got} and len(got) > 1
    updates = {r.variant: r.updates for r in K.update_counts(dense, spec).collect()}
    assert sum(got.values()) == updates["batch"] - 101
    assert sum(r.states for r in K.states_written(dense.where("t < 8"), spec).collect()) < sum(got.values())


@pytest.mark.parametrize("pairs", [[(7, 1), (7, 2), (7, 4)], [(1, 7), (2, 7), (4, 7)], [(7, 7)] * 4, [(1, 2), (3, 5), (4, 4)], [(1, 2)], [(None, None)] * 4, []])
def test_line_fit_as_in_sql_also_without_spread(spark, pairs):
    import duckdb

    con = duckdb.connect()
    con.execute("create table t (y bigint, x bigint)")
    for p in pairs:
        con.execute("insert into t values (?, ?)", p)
    df = spark.createDataFrame(pairs, "y bigint, x bigint").repartition(4)
    got = K.line_fit(df, F.col("y").cast("double"), F.col("x").cast("double")).collect()
    want = con.execute("select regr_slope(y, x), corr(y, x) from t").fetchall()
    assert len(got) == 1 and tuple(got[0]) == pytest.approx(want[0], nan_ok=True)
