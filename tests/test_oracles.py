"""Registered queries against their SQL on the smallest tables (all of them are compared each round; here one of
each family)."""

import math
import os

import pytest

from spanwatch import workloads

TABLES = "/root/testdata/sf0.001"
PICKED = [
    "burst_count_events", "detail_arrow", "burst_sum_lineitem", "spread_events", "monitor_min", "burst_by_type", "burst_mentions", "thresholds_spread",
    "level_floor", "work_profile", "alarm_episodes", "bumps_only_large", "overlap_pyramid", "haar_levels", "burst_plane_embeddings", "burst_cube3",
    "damped_avg", "stream_online", "stream_native", "join_asof", "agg_cube_brand", "udtf_bursts", "sql_detect",
]

#: Queries that once made their data up.
MOVED = ["containment_check", "disjoint_miss_rate", "false_alarm_rates", "level_map", "pyramid_size", "sql_recursive_levels", "udf_normal_cdf", "update_counts"]


@pytest.fixture(scope="module")
def duck():
    import duckdb

    if not os.path.isdir(TABLES):
        pytest.skip("no test tables")
    con = duckdb.connect()
    for name in os.listdir(TABLES):
        con.execute(f"create view {name.removesuffix('.parquet')} as select * from '{TABLES}/{name}'")
    return con


def plain(rows):
    return sorted(str(tuple(float(v) if isinstance(v, float) else v for v in r)) for r in rows)


@pytest.mark.parametrize("name", PICKED)
def test_query_equals_its_sql(spark, duck, name):
    df = workloads.queries()[name](spark, TABLES)
    columns = sorted(df.columns)
    want = duck.execute(f"select {', '.join(columns)} from ({workloads.oracle_sql()[name]})").fetchall()
    assert plain(map(tuple, df.select(*columns).collect())) == plain(want)


@pytest.mark.parametrize("name", MOVED)
def test_a_given_table_is_read(spark, duck, name):
    df = workloads.queries()[name](spark, TABLES)
    assert any("/root/testdata/" in f for f in df.inputFiles())
    if name in workloads.oracle_sql():
        test_query_equals_its_sql(spark, duck, name)
    else:
        assert 0 < df.count() and all(0 <= r[-1] <= 1 for r in df.collect())


def test_every_query_but_a_few_has_sql():
    without = set(workloads.queries()) - set(workloads.oracle_sql())
    assert without == {"false_alarm_rates", "agg_sketches", "udf_normal_cdf"}
    assert set(workloads.oracle_sql()) <= set(workloads.queries())


def test_mentions_cover_the_whole_table(spark, tmp_path):
    rows = [(i, "the end" if i // 10 % 7 else "no term", "en", "a", 7) for i in range(2_000)] + [(i, "the " * 60, "en", "a", 240) for i in range(2_000, 2_010)]
    spark.createDataFrame(rows, "doc_id bigint, text string, lang string, source string, n_chars bigint").write.parquet(f"{tmp_path}/documents.parquet")
    got = workloads.queries()["burst_mentions"](spark, str(tmp_path)).collect()
    v = [600 if t == 200 else 10 * (t % 7 > 0) for t in range(201)]
    want = set()
    for w in range(1, 11):
        y = [sum(v[t : t + w]) for t in range(201 - w + 1)]
        mean = sum(y) / len(y)
        f = math.ceil(mean + 2 * math.sqrt(sum((x - mean) ** 2 for x in y) / (len(y) - 1)))
        want |= {(w, t, x) for t, x in enumerate(y) if x >= f}
    assert {(r.w, r.t_start, r.agg) for r in got} == want and max(r.t_start for r in got) == 200


@pytest.mark.parametrize("last", [0, 900])
def test_work_that_never_varies_has_no_correlation(spark, tmp_path, last):
    import duckdb

    day = "timestamp_ntz'1995-01-01' + make_interval(0, 0, 0, cast(id as int))"
    spark.range(last).selectExpr(f"{day} as l_shipdate", "cast(1000000 + pmod(xxhash64(id), 1000) - if(id < 700, 0, 1000) as double) as l_quantity").write.parquet(f"{tmp_path}/lineitem.parquet")
    con = duckdb.connect()
    con.execute(f"create view lineitem as select * from '{tmp_path}/lineitem.parquet/*.parquet'")
    got = workloads.queries()["work_fit"](spark, str(tmp_path)).select("slope", "correlation").collect()
    want = con.execute(workloads.oracle_sql()["work_fit"]).fetchall()
    assert tuple(got[0]) == pytest.approx(want[0], nan_ok=True)
    assert tuple(got[0]) == (None, None) if not last else got[0].slope == 0 and math.isnan(got[0].correlation)


def test_work_against_output_joins_no_profiles(spark, duck):
    plan = workloads.queries()["work_vs_output"](spark, TABLES)._jdf.queryExecution().optimizedPlan().toString()
    assert "LeftOuter" not in plan and plan.count("MapInArrow") == 4
    test_query_equals_its_sql(spark, duck, "work_vs_output")
