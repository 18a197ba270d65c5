"""Levels, containment, rates, Haar, models, planes, plans."""

import math

import numpy as np
import pytest

from spanwatch.functions import rates as R
from spanwatch.functions import windows as W
from spanwatch.functions.aggregates import KINDS
from spanwatch.operators import haar as H
from spanwatch.operators import models as M
from spanwatch.operators import pyramid as P
from spanwatch.operators import search as S
from spanwatch.operators import spatial as G
from spanwatch.operators import thresholds as T
from spanwatch.operators.series import chunk_with_halo
from spanwatch.plans.spec import MonitorSpec


def test_every_window_lies_in_its_pyramid_window_less_than_four_times_as_long():
    for w in range(1, 65):
        for c in range(0, 129 - w):
            lvl, j = W.containing_window(c, w)
            assert j << (lvl - 1) <= c and c + w <= (j + 2) << (lvl - 1)
            assert 1 << lvl < 4 * w


def test_window_sets():
    assert W.window_set(5, 3) == [5, 10, 15]
    assert W.window_range(2, 8, 3) == [2, 5, 8]
    assert W.levels_for([1, 2, 3, 4, 5]) == [1, 2, 3, 4]
    with pytest.raises(ValueError):
        W.half_exponent(0)


def test_false_alarm_rate_of_the_worked_example():
    assert abs(R.false_alarm_rate(1e-6, 1.5) - 0.00229) < 1e-4
    assert abs(R.false_alarm_rate(1e-6, 1.0) - 1e-6) < 1e-9


def test_haar_of_eight_values(spark):
    s = spark.createDataFrame([(i, i + 1) for i in range(8)], "t bigint, v bigint")
    c = H.haar_decompose(s, 8).cache()
    top = c.where("lvl = 3").first()
    assert abs(top.avg - 12.7279) < 1e-4 and abs(top["diff"] + 5.6569) < 1e-4
    back = {r.t: r.v for r in H.haar_reconstruct(c, 8).collect()}
    assert all(abs(back[i] - (i + 1)) < 1e-9 for i in range(8))
    kept = H.haar_compact(c, 8, 2)
    assert kept.count() == 2
    assert abs(H.haar_error(c, kept).first().squared_error - sum(r["diff"] ** 2 for r in c.collect() if (r.lvl, r.pos) not in {(k.lvl, k.pos) for k in kept.collect()})) < 1e-9


def test_damped_average_over_chunks(spark):
    v = [float((7 * i) % 11) for i in range(300)]
    s = spark.createDataFrame(list(enumerate(v)), "t bigint, v double")
    a, want = v[0], {0: v[0]}
    for i in range(1, 300):
        a = 0.9 * a + 0.1 * v[i]
        want[i] = a
    got = {r.t: r.damped for r in M.damped(s, 0.9, 4).collect()}
    assert all(abs(got[i] - want[i]) < 1e-9 for i in want)


def test_builds_of_a_pyramid_agree(spark):
    s = spark.createDataFrame([(t, t % 5) for t in range(0, 200, 3)], "t bigint, v bigint")
    made = [{tuple(r) for r in P.overlap_pyramid(s, [1, 3, 5], KINDS["sum"], build=b).select("lvl", "j", "v").collect()} for b in ("rollup", "cascade", "expand")]
    assert made[0] == made[1] == made[2]
    assert {(r.lvl, r.disjoint, r.overlap) for r in P.census(spark, 8).collect()} == {(1, 4, 7), (2, 2, 3), (3, 1, 1)}


@pytest.mark.parametrize("axes", [("x", "y"), ("x", "y", "z")])
def test_planes_equal_brute_force(spark, axes):
    rng = np.random.default_rng(5)
    n = 20 if len(axes) == 2 else 9
    grid = rng.poisson(0.5, (n,) * len(axes))
    cells = [(*map(int, i), int(grid[i])) for i in zip(*np.nonzero(grid))]
    df = spark.createDataFrame(cells, ", ".join([*(f"{a} bigint" for a in axes), "v bigint"]))
    fixed = {1: 3, 3: 9, 4: 13} if len(axes) == 2 else {2: 9, 3: 20}
    want = set()
    for w, f in fixed.items():
        for start in np.ndindex(*(n - w + 1,) * len(axes)):
            a = int(grid[tuple(slice(s, s + w) for s in start)].sum())
            if a >= f:
                want.add((w, *start, a))
    spec = MonitorSpec("sum", tuple(fixed), n)
    got = {(r.w, *(r[a] for a in axes), r.agg) for r in G.detect_plane(df, T.fixed_thresholds(spark, fixed), spec, axes).collect()}
    assert got == want and want
    if len(axes) == 2:
        assert {(r.w, r.x, r.y, r.agg) for r in G.direct_plane(df, T.fixed_thresholds(spark, fixed), spec).collect()} == want


def _plan(df) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def test_plans_have_no_single_partition_or_product(spark):
    s = spark.range(10_000).selectExpr("id as t", "id % 3 as v")
    for detail in ("array", "arrow", "frame", "sparse"):
        plan = _plan(S.detect(s, T.fixed_thresholds(spark, {4: 9, 20: 30}), MonitorSpec("sum", (4, 20), 10_000), detail=detail))
        assert "Cartesian" not in plan and "NestedLoop" not in plan
        # only the thresholds, a row for each length, may meet in one task
        assert all("BroadcastExchange" in part or "partial_" in part for part in plan.split("SinglePartition")[1:])


def test_pyramid_of_a_chunked_series_needs_one_exchange(spark):
    s = spark.range(10_000).selectExpr("id as t", "id % 3 as v")
    plan = _plan(P.overlap_pyramid(chunk_with_halo(s, 512, 64), [2, 4, 6], KINDS["sum"], ("chunk",)))
    assert plan.count("Exchange hashpartitioning") == 1


def test_filter_reaches_the_scan(spark, tmp_path):
    spark.range(1000).selectExpr("id as t", "id as v", "id as other").write.parquet(str(tmp_path / "s"))
    plan = _plan(spark.read.parquet(str(tmp_path / "s")).where("t > 500").groupBy("t").sum("v"))
    assert "PushedFilters: [IsNotNull(t), GreaterThan(t,500)]" in plan and "other" not in plan.split("ReadSchema")[1].split("\n")[0]


def test_model_threshold_factor():
    assert math.isclose(R.model_factor(0.5), 1.0)
