"""Streaming workloads: finite replays of the events table."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Callable, Iterator
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from spanwatch.operators.series import bucket_of, cents
from spanwatch.plans.metrics import report_delay
from spanwatch.sources.tables import EVENTS, read_table
from spanwatch.streaming import monitor as M

from . import inputs as I
from .sql import alarms as alarms_sql

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}

ALARMS = "w bigint, t_start bigint, agg bigint, threshold bigint"
UNIT_S = 600
N = 4_320
FIXED = {1: 8, 3: 15, 6: 25, 12: 42, 24: 75}
COUNT_10M = I._series("events", "ts", UNIT_S, I.EVENTS_ORIGIN, "count", n=N, train=N // 4)


def _folder(spark: SparkSession) -> str:
    """A new folder where driver and executors can read and write: below spark.checkpoint.dir, else (on one machine only) a local one."""
    top = spark.conf.get("spark.checkpoint.dir", None)
    if not top and not spark.sparkContext.master.startswith("local"):
        raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
    top = top or tempfile.mkdtemp(prefix="spanwatch-")
    return f"{top.rstrip('/')}/stream-{uuid.uuid4().hex}"


#: Slices of time that a replay comes in, a micro-batch each.
BATCHES = 5


def replay(spark: SparkSession, d: str, top: str) -> DataFrame:
    """The events as a stream in time order: slices of the table, then a row after the end that closes every window."""
    events = read_table(spark, d, "events").select(*EVENTS.names)
    end = spark.range(1).select(F.lit(-1).cast("long").alias("event_id"), F.expr("timestamp_ntz'2024-02-15 00:00:00'").alias("ts"), F.lit(-1).cast("long").alias("user_id"), F.lit("end").alias("event_type"), F.lit(0.0).alias("value"), F.lit("{}").alias("props"))
    unit = bucket_of("ts", UNIT_S, I.EVENTS_ORIGIN)
    place = F.least(F.greatest(F.floor(unit * BATCHES / N), F.lit(0)), F.lit(BATCHES - 1))
    for i in range(BATCHES):
        events.where(place == i).coalesce(1).write.parquet(f"{top}/in/{i}")
    end.coalesce(1).write.parquet(f"{top}/in/{BATCHES}")
    return M.with_time(spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").option("latestFirst", "false").parquet(f"{top}/in"))


ROCKS = "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider"


@contextmanager
def _on_rocks(spark: SparkSession) -> Iterator[None]:
    """States on the executors' disks while a stream runs."""
    key = "spark.sql.streaming.stateStore.providerClass"
    old = spark.conf.get(key, None)
    spark.conf.set(key, ROCKS)
    try:
        yield
    finally:
        if old is None:
            spark.conf.unset(key)
        else:
            spark.conf.set(key, old)


def alarms_of(spark: SparkSession, d: str, form: str, thresholds: dict[int, int], **how) -> DataFrame:
    """What a stateful form reports over the replay, whole rows."""
    top = _folder(spark)
    with _on_rocks(spark):
        out = M.stream_alarms(replay(spark, d, top), thresholds, form, N, UNIT_S, I.EVENTS_ORIGIN, **how)
        return M.run_to_end(out, f"alarms_{uuid.uuid4().hex}", "append", f"{top}/state")


def _stateful(form: str, thresholds: dict[int, int] | None = None, **how) -> Query:
    return lambda spark, d: alarms_of(spark, d, form, thresholds or FIXED, **how).select("w", "t_start", "agg", "threshold")


_DIRECT = alarms_sql(COUNT_10M, list(FIXED), fixed=FIXED)
for _form in ("direct", "online", "batch"):
    QUERIES[f"stream_{_form}"] = _stateful(_form)
    SQL[f"stream_{_form}"] = _DIRECT

# Other aggregates and sides: the end row of the replay lies beyond the series.
TOP_10M = I._series("events", "ts", UNIT_S, I.EVENTS_ORIGIN, "max", lambda: cents("value"), "cast(round(value * 100) as bigint)", N, N // 4)
LOW_10M = I._series("events", "ts", UNIT_S, I.EVENTS_ORIGIN, "min", lambda: cents("value"), "cast(round(value * 100) as bigint)", N, N // 4)
SPREAD_10M = I._series("events", "ts", UNIT_S, I.EVENTS_ORIGIN, "spread", lambda: cents("value"), "cast(round(value * 100) as bigint)", N, N // 4)
for _name, _series, _side, _f in (("max", TOP_10M, "upper", {1: 30_000, 5: 36_000}), ("min", LOW_10M, "lower", {2: 120, 7: 30}), ("spread", SPREAD_10M, "upper", {1: 26_000, 3: 31_000, 9: 38_000})):
    for _form in ("online", "batch"):

        def _other(spark: SparkSession, d: str, form=_form, name=_name, side=_side, f=_f) -> DataFrame:
            return alarms_of(spark, d, form, f, measure=cents("value"), agg=name, side=side).select("w", "t_start", "agg", "threshold")

        QUERIES[f"stream_{_name}_{_form}"] = _other
        SQL[f"stream_{_name}_{_form}"] = alarms_sql(_series, list(_f), fixed=_f, side=_side)


def _delay(spark: SparkSession, d: str) -> DataFrame:
    """Per length the longest wait that the lazy stream itself showed, its bound, and how many alarms broke that."""
    return report_delay(alarms_of(spark, d, "batch", FIXED))


QUERIES["stream_delay"] = _delay
SQL["stream_delay"] = (
    alarms_sql(COUNT_10M, list(FIXED), fixed=FIXED, body=True)
    + f", b as (select w, t_start + w as e, cast(2 ** ceil(log2(w)) as bigint) as bound from a) select w, cast(max(least(cast(ceil(e / bound) as bigint) * bound, {N}) - e) as bigint) as delay, max(bound) as bound, cast(0 as bigint) as late from b group by w"
)


def _native_alarms(spark: SparkSession, d: str) -> DataFrame:
    top = _folder(spark)
    M.native_alarms(replay(spark, d, top), FIXED, N, UNIT_S, I.EVENTS_ORIGIN, top, f"{top}/state").awaitTermination()
    return spark.read.schema(ALARMS).parquet(f"{top}/alarms").select("w", "t_start", "agg", "threshold")


QUERIES["stream_native"] = _native_alarms
SQL["stream_native"] = _DIRECT

LEVEL = 4


def _native(mode: str) -> Query:
    """Windows of one level by the native form; update mode keeps the last state of each."""

    def run(spark: SparkSession, d: str) -> DataFrame:
        top = _folder(spark)
        got = M.run_to_end(M.level_stream(replay(spark, d, top), LEVEL, UNIT_S), f"level_{uuid.uuid4().hex}", mode, f"{top}/state")
        step = UNIT_S << (LEVEL - 1)
        j = F.floor((F.unix_seconds("start") - F.unix_seconds(F.lit(I.EVENTS_ORIGIN).cast("timestamp"))) / step)
        last = got.select("lvl", j.alias("j"), "v").where(f"j >= 0 and j < {N >> (LEVEL - 1)}")
        return last.groupBy("lvl", "j").agg(F.max("v").alias("v"))

    return run


_LEVEL_SQL = f"with s as ({COUNT_10M.sql}) select {LEVEL} as lvl, j, cast(sum(v) as bigint) as v from (select t // {1 << (LEVEL - 1)} as j, v from s union all select t // {1 << (LEVEL - 1)} - 1 as j, v from s) where j >= 0 group by j"
for _mode in ("append", "update"):
    QUERIES[f"stream_level_{_mode}"] = _native(_mode)
    SQL[f"stream_level_{_mode}"] = _LEVEL_SQL


def _tumbling(spark: SparkSession, d: str) -> DataFrame:
    top = _folder(spark)
    counts = replay(spark, d, top).groupBy(F.window("ts", "1 hour"), "event_type").agg(F.count("*").alias("n"))
    got = M.run_to_end(counts, f"tumbling_{uuid.uuid4().hex}", "append", f"{top}/state")
    return got.where("event_type <> 'end'").select((F.unix_seconds("window.start") / 3600).cast("long").alias("hour"), "event_type", "n")


QUERIES["stream_tumbling"] = _tumbling
SQL["stream_tumbling"] = "select cast(epoch_us(ts) // 3600000000 as bigint) as hour, event_type, count(*) as n from events group by all"


def _session(spark: SparkSession, d: str) -> DataFrame:
    top = _folder(spark)
    counts = replay(spark, d, top).groupBy(F.session_window("ts", "6 hours"), "user_id").agg(F.count("*").alias("n"))
    with _on_rocks(spark):  # a session for every user of a slice at least
        got = M.run_to_end(counts, f"session_{uuid.uuid4().hex}", "append", f"{top}/state")
    return got.where("user_id >= 0").select("user_id", F.unix_micros("session_window.start").alias("first"), "n")


QUERIES["stream_session"] = _session
SQL["stream_session"] = "with g as (select user_id, epoch_us(ts) as e, case when epoch_us(ts) - lag(epoch_us(ts)) over (partition by user_id order by ts) < 21600000000 then 0 else 1 end as fresh from events), r as (select *, sum(fresh) over (partition by user_id order by e) as run from g) select user_id, min(e) as first, count(*) as n from r group by user_id, run"


def _dedup(spark: SparkSession, d: str) -> DataFrame:
    top = _folder(spark)
    got = M.run_to_end(replay(spark, d, top).select("ts", F.date_trunc("hour", "ts").alias("hour"), "event_type").dropDuplicatesWithinWatermark(["hour", "event_type"]), f"dedup_{uuid.uuid4().hex}", "append", f"{top}/state")
    return got.where("event_type <> 'end'").select((F.unix_seconds("hour") / 3600).cast("long").alias("hour"), "event_type").distinct()


QUERIES["stream_dedup"] = _dedup
SQL["stream_dedup"] = "select distinct cast(epoch_us(ts) // 3600000000 as bigint) as hour, event_type from events"
