"""Series derived from the given tables: each as a DataFrame and as SQL for the oracle."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from spanwatch.functions.aggregates import KINDS
from spanwatch.operators.series import bucket_of, bucketize, cents
from spanwatch.sources.tables import read_table

EVENTS_ORIGIN = "2024-01-01 00:00:00"
DAYS_ORIGIN = "1995-01-01 00:00:00"


@dataclass(frozen=True)
class Input:
    """``sql`` gives (keys..., t, state columns); ``n`` units; ``train``: units to learn from.
    With ``span`` the series is as long as the table at hand needs, ``n`` at least, and learns from all of it."""

    make: Callable[[SparkSession, str], DataFrame]
    sql: str
    agg: str
    n: int
    train: int
    keys: tuple[str, ...] = ()
    span: Callable[[SparkSession, str], int] | None = None
    sql_n: str | None = None  # the same length as an SQL expression

    def over(self, spark: SparkSession, d: str) -> Input:
        """As it is for the tables in ``d``."""
        if self.span is None:
            return self
        n = max(self.n, self.span(spark, d))
        return replace(self, n=n, train=n)


def _t(ts: str, unit: float, origin: str) -> str:
    return f"cast((epoch_us({ts}) - epoch_us(timestamp '{origin}')) // {int(unit * 1_000_000)} as bigint)"


def _cents(e: str) -> str:
    return f"cast(round({e} * 100) as bigint)"


def _series(table: str, ts: str, unit: float, origin: str, agg: str, measure: Callable[[], Column] | None = None, sql_measure: str = "", n: int = 0, train: int = 0, keys: tuple[str, ...] = (), where: str = "", join=None, sql_from: str = "", key_columns: dict[str, str] | None = None) -> Input:
    key_columns = key_columns or {k: k for k in keys}

    def make(spark: SparkSession, d: str) -> DataFrame:
        df = read_table(spark, d, table)
        if where:
            df = df.where(where)
        if join:
            df = join(spark, d, df)
        return bucketize(df.withColumnsRenamed({v: k for k, v in key_columns.items() if v != k}), bucket_of(ts, unit, origin), KINDS[agg], measure and measure(), keys)

    states = {"count": "count(*) as v", "max": "max(m) as mx", "min": "min(m) as mn", "spread": "min(m) as mn, max(m) as mx", "sumsq": "cast(sum(m * m) as bigint) as v"}.get(agg, "cast(sum(m) as bigint) as v")
    picked = ", ".join([*(f"{v} as {k}" for k, v in key_columns.items()), f"{_t(ts, unit, origin)} as t", f"{sql_measure or 1} as m"])
    by = ", ".join([*keys, "t"])
    sql = f"select {by}, {states} from (select {picked} from {sql_from or table}{' where ' + where if where else ''}) where m is not null group by {by}"
    return Input(make, sql, agg, n, train, keys)


def _brand(spark: SparkSession, d: str, df: DataFrame) -> DataFrame:
    part = read_table(spark, d, "part").select("p_partkey", "p_brand")
    return df.join(part, F.col("l_partkey") == F.col("p_partkey"))


PHOTONS = _series("events", "ts", 6, EVENTS_ORIGIN, "count", n=432_000, train=108_000)
COUNT_MINUTE = _series("events", "ts", 60, EVENTS_ORIGIN, "count", n=43_200, train=10_800)
VOLUME_MINUTE = _series("events", "ts", 60, EVENTS_ORIGIN, "sum", lambda: cents("value"), _cents("value"), 43_200, 10_800)
PRICE_MINUTE = _series("events", "ts", 60, EVENTS_ORIGIN, "spread", lambda: cents("value"), _cents("value"), 43_200, 10_800)
TOP_MINUTE = _series("events", "ts", 60, EVENTS_ORIGIN, "max", lambda: cents("value"), _cents("value"), 43_200, 10_800)
LOW_DAY = _series("lineitem", "l_shipdate", 86_400, DAYS_ORIGIN, "min", lambda: cents(F.col("l_extendedprice") / F.col("l_quantity")), _cents("(l_extendedprice / l_quantity)"), 2_560, 365)
SQUARES_MINUTE = _series("events", "ts", 60, EVENTS_ORIGIN, "sumsq", lambda: cents("value"), _cents("value"), 43_200, 10_800)
LOSS_MINUTE = _series("events", "ts", 60, EVENTS_ORIGIN, "negsum", lambda: -cents("value"), f"-{_cents('value')}", 43_200, 10_800)
VOLUME_DAY = _series("lineitem", "l_shipdate", 86_400, DAYS_ORIGIN, "sum", lambda: F.col("l_quantity").cast("long"), "cast(l_quantity as bigint)", 2_560, 365)
UNIT_PRICE_DAY = _series("lineitem", "l_shipdate", 86_400, DAYS_ORIGIN, "spread", lambda: cents(F.col("l_extendedprice") / F.col("l_quantity")), _cents("(l_extendedprice / l_quantity)"), 2_560, 365)
HOURLY = _series("events", "ts", 3_600, EVENTS_ORIGIN, "count", n=1_024, train=256)
BY_TYPE = _series("events", "ts", 600, EVENTS_ORIGIN, "count", n=4_320, train=1_080, keys=("event_type",))
BY_USER = _series("events", "ts", 3_600, EVENTS_ORIGIN, "count", n=720, train=180, keys=("user_id",))
ERRORS_BY_USER = _series("events", "ts", 3_600, EVENTS_ORIGIN, "count", n=720, train=180, keys=("user_id",), where="event_type = 'error'")
BY_BRAND = _series("lineitem", "l_shipdate", 86_400, DAYS_ORIGIN, "sum", lambda: F.col("l_quantity").cast("long"), "cast(l_quantity as bigint)", 2_560, 365, ("p_brand",), join=_brand, sql_from="lineitem join part on l_partkey = p_partkey")
DAILY_ORDERS = _series("orders", "o_orderdate", 86_400, DAYS_ORIGIN, "sum", lambda: cents("o_totalprice"), _cents("o_totalprice"), 2_560, 365)

TERMS = ("the", "der", "que", "le", "los", "und")


def _mentions(spark: SparkSession, d: str) -> DataFrame:
    words = read_table(spark, d, "documents").select((F.col("doc_id") / 10).cast("long").alias("t"), F.explode(F.regexp_extract_all(F.lower("text"), F.lit("[a-z]+"), F.lit(0))).alias("term"))
    return words.where(F.col("term").isin(*TERMS)).groupBy("term", "t").agg(F.count("*").alias("v"))


def _mentions_span(spark: SparkSession, d: str) -> int:
    return read_table(spark, d, "documents").agg(F.coalesce(F.expr("max(doc_id) div 10 + 1"), F.lit(0))).first()[0]


MENTIONS = Input(_mentions, f"select term, t, count(*) as v from (select cast(doc_id // 10 as bigint) as t, unnest(regexp_extract_all(lower(text), '[a-z]+')) as term from documents) where term in {TERMS} group by term, t", "count", 100, 100, ("term",), _mentions_span, "(select greatest(100, coalesce(max(doc_id), 0) // 10 + 1) from documents)")


def _planted(spark: SparkSession, d: str) -> DataFrame:
    """Minute counts with one event more in each of 200 minutes: a long low plateau."""
    more = spark.range(20_000, 20_200).select(F.col("id").alias("t"), F.lit(1).cast("long").alias("v"))
    return COUNT_MINUTE.make(spark, d).unionByName(more).groupBy("t").agg(F.sum("v").alias("v"))


PLANTED = Input(_planted, f"select t, cast(sum(v) as bigint) as v from (({COUNT_MINUTE.sql}) union all select range as t, 1 as v from range(20000, 20200)) group by t", "count", 43_200, 10_800)


def _weighted(spark: SparkSession, d: str) -> DataFrame:
    events = read_table(spark, d, "events").withColumn("k", F.from_json("props", "k int")["k"])
    return bucketize(events, bucket_of("ts", 60, EVENTS_ORIGIN), KINDS["sum"], F.col("k").cast("long"))


WEIGHTED = Input(_weighted, f"select t, cast(sum(m) as bigint) as v from (select {_t('ts', 60, EVENTS_ORIGIN)} as t, cast(json_extract(props, '$.k') as bigint) as m from events) where m is not null group by t", "sum", 43_200, 10_800)


def lineitem_cells(spark: SparkSession, d: str) -> DataFrame:
    """64 x 64 cells of part and supplier numbers; the span of keys is that of the tables at hand."""
    items = read_table(spark, d, "lineitem")
    both = items.select("l_partkey", "l_suppkey", items.agg(F.max("l_partkey") + 1).scalar().alias("np"), items.agg(F.max("l_suppkey") + 1).scalar().alias("ns"))
    return both.select(F.expr("l_partkey * 64 div np").alias("x"), F.expr("l_suppkey * 64 div ns").alias("y")).groupBy("x", "y").agg(F.count("*").alias("v"))


LINEITEM_CELLS_SQL = "select cast(l_partkey * 64 // np as bigint) as x, cast(l_suppkey * 64 // ns as bigint) as y, count(*) as v from lineitem, (select max(l_partkey) + 1 as np, max(l_suppkey) + 1 as ns from lineitem) group by 1, 2"


def embedding_cells(spark: SparkSession, d: str, axes: int = 2) -> DataFrame:
    names = "xyz"[:axes]
    e = read_table(spark, d, "embeddings").select(*(F.least(F.greatest(F.floor((F.col("embedding")[i].cast("double") + 0.5) * 64), F.lit(0)), F.lit(63)).cast("long").alias(a) for i, a in enumerate(names)))
    return e.groupBy(*names).agg(F.count("*").alias("v"))


def embedding_cells_sql(axes: int = 2) -> str:
    cols = ", ".join(f"cast(least(greatest(floor((cast(embedding[{i + 1}] as double) + 0.5) * 64), 0), 63) as bigint) as {a}" for i, a in enumerate("xyz"[:axes]))
    return f"select *, count(*) as v from (select {cols} from embeddings) group by all"
