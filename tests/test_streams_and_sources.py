"""Streaming forms against the offline detector; keyed streams, late rows, sources and sinks."""

import datetime

import pytest
from pyspark.sql import functions as F
from pyspark.sql import types as T

from spanwatch.operators import search as S
from spanwatch.operators import thresholds as TH
from spanwatch.plans.spec import MonitorSpec
from spanwatch.sources import replay, tables
from spanwatch.streaming import monitor as M

ORIGIN = "2024-01-01 00:00:00"
SCHEMA = T.StructType([T.StructField("ts", T.TimestampNTZType()), T.StructField("user", T.StringType()), T.StructField("v", T.LongType())])


@pytest.fixture()
def rocks(spark):
    key = "spark.sql.streaming.stateStore.providerClass"
    spark.conf.set(key, "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    yield
    spark.conf.unset(key)


def at(t):
    return datetime.datetime(2024, 1, 1) + datetime.timedelta(seconds=t)


def batches(spark, path, *parts):
    for i, rows in enumerate(parts):
        spark.createDataFrame(rows, SCHEMA).coalesce(1).write.parquet(f"{path}/in/{i}")
    return M.with_time(spark.readStream.schema(SCHEMA).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").parquet(f"{path}/in"))


FIXED = {1: 4, 3: 7, 8: 14}
N = 96


@pytest.mark.parametrize("form", ["direct", "online", "batch"])
def test_keyed_stream_equals_offline(spark, rocks, tmp_path, form):
    rows = [(at(t), f"u{t % 2}", (t * 7) % 5) for t in range(N)]
    stream = batches(spark, tmp_path, rows[:40], rows[40:41], rows[41:], [(at(5_000), "u0", 0), (at(5_000), "u1", 0)])
    out = M.stream_alarms(stream, FIXED, form, N, 1, ORIGIN, key="user", measure="v")
    got = M.run_to_end(out, f"keyed_{form}", "append", str(tmp_path / "state")).collect()
    series = spark.createDataFrame([(u, t, v) for t, (_, u, v) in enumerate(rows)], "key string, t bigint, v bigint")
    table = spark.createDataFrame([(u, w, f) for u in ("u0", "u1") for w, f in FIXED.items()], "key string, w bigint, threshold bigint")
    want = {tuple(r) for r in S.detect(series, table, MonitorSpec("sum", tuple(FIXED), N, keys=("key",))).collect()}
    assert {(r.key, r.w, r.t_start, r.agg, r.threshold) for r in got} == want and len(got) == len(want) and want
    for r in got:
        half = 1 << (r.w - 1).bit_length()
        delay = r.reported - (r.t_start + r.w)
        assert 0 <= delay < half if form == "batch" else delay == 0


@pytest.mark.parametrize("agg,side,fixed", [("max", "upper", {2: 6, 5: 7}), ("min", "lower", {1: 0, 6: 1}), ("spread", "upper", {3: 6, 9: 7}), ("sum", "upper", {2: 11, 3: 14, 13: 46, 32: 100})])
@pytest.mark.parametrize("form", ["direct", "online", "batch"])
def test_every_aggregate_streams_within_the_bound(agg, side, fixed, form):
    """The forms without Spark around them: many closings, gaps, and a ragged end."""
    import numpy as np

    rng = np.random.default_rng(len(agg))
    n = 203
    data = {t: int(v) for t, v in enumerate(rng.integers(0, 8, n)) if rng.random() < (0.9 if t % 60 < 40 else 0.05)}
    spec = MonitorSpec(agg, tuple(fixed), n, side)
    m = M.Monitor(fixed, form, spec, 1, 0)
    m.updates, got, at = 0, [], 0
    while at < n:
        closed = min(n, at + int(rng.integers(1, 30)))
        first = at - m.reach
        own = np.array(sorted(t for t in data if first <= t < closed), np.int64)
        values = np.array([data[t] for t in own.tolist()], np.int64)
        x = M.Units(spec.kind, first, closed - first, own, [values] * len(spec.kind.parts), m.reach)
        got += list(getattr(m, f"_{form}")(x, at, closed))
        at = closed
    want = set()
    for w, f in fixed.items():
        for c in range(n - w + 1):
            v = [data[t] for t in range(c, c + w) if t in data]
            if v:
                a = {"max": max(v), "min": min(v), "spread": max(v) - min(v), "sum": sum(v)}[agg]
                if a >= f if side == "upper" else a <= f:
                    want.add((w, c, a, f))
    assert {r[:4] for r in got} == want and len(got) == len(want) and want
    for w, c, _, _, reported in got:
        assert 0 <= reported - (c + w) < (1 << (w - 1).bit_length()) if form == "batch" else reported == c + w
    if form == "batch" and min(fixed) > 1:
        assert m.updates <= 2 * n
    if form == "online":
        assert m.updates == 2 * len(m.levels) * n


def test_late_rows_are_left_out(spark, tmp_path):
    stream = batches(spark, tmp_path, [(at(0), "a", 1), (at(10), "a", 1)], [(at(100), "a", 1)], [(at(5), "a", 1)], [(at(500), "a", 1)])
    got = M.run_to_end(M.level_stream(stream, 3, 1), "late", "append", str(tmp_path / "state"))
    counts = {r.start.second: r.v for r in got.where("start >= '2024-01-01' and start < '2024-01-01 00:00:20'").collect()}
    assert counts[0] == 1 and counts[8] == 1


def test_appended_rows_stay_off_the_driver(spark, tmp_path):
    stream = batches(spark, tmp_path, [(at(t), "a", 1) for t in range(6)], [(at(500), "a", 1)])
    got = M.run_to_end(stream.groupBy(F.session_window("ts", "60 seconds"), "user").agg(F.count("*").alias("n")), "kept", "append", str(tmp_path / "state"))
    assert [(r.user, r.n) for r in got.collect()] == [("a", 6)]
    assert got.inputFiles() and not spark.catalog.tableExists("kept")


def test_eager_level_states_only_grow(spark, tmp_path):
    stream = batches(spark, tmp_path, [(at(t), "a", 1) for t in range(6)], [(at(t), "a", 1) for t in range(6, 9)])
    got = M.run_to_end(M.level_stream(stream, 3, 1, "v"), "eager", "update", str(tmp_path / "state"))
    seen = [r.v for r in got.where("start = timestamp'2024-01-01 00:00:00'").collect()]
    assert seen == sorted(seen) and seen[-1] == 8


def test_counts_source_in_batch_and_stream(spark, tmp_path):
    replay.register(spark)
    df = spark.read.format("counts").option("n", 600).option("burst_length", 50).load()
    rows = {r.t: r.v for r in df.collect()}
    assert len(rows) == 600
    alarms = S.detect(df.where("v > 0").select("t", "v"), TH.fixed_thresholds(spark, {40: 50}), MonitorSpec("sum", (40,), 600))
    assert {r.t_start for r in alarms.collect()} & set(range(295, 312))
    stream = spark.readStream.format("counts").option("n", 600).option("burst_length", 50).load()
    query = stream.writeStream.format("memory").queryName("counts").option("checkpointLocation", str(tmp_path / "c")).trigger(processingTime="0 seconds").start()
    try:
        query.processAllAvailable()
    finally:
        query.stop()
    assert {r.t: r.v for r in spark.table("counts").collect()} == rows


def test_files_series_and_columns(spark, tmp_path):
    s = spark.range(100).selectExpr("id * 50 as t", "id as v")
    tables.save_series(s, str(tmp_path / "s"), 1_000)
    part = tables.load_series(spark, str(tmp_path / "s"), 1_200, 2_300, 1_000)
    assert {r.t for r in part.collect()} == {t for t in range(0, 5_000, 50) if 1_200 <= t <= 2_300}
    assert "PartitionFilters: [isnotnull(chunk" in part._jdf.queryExecution().executedPlan().toString()
    s.write.json(str(tmp_path / "j"))
    assert tables.read_files(spark, str(tmp_path / "j"), "json", T._parse_datatype_string("t bigint, v bigint")).agg(F.sum("v")).first()[0] == 4_950
    with pytest.raises(ValueError, match="missing"):
        tables.require_columns(s, "t", "nope")
