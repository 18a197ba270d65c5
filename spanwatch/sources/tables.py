"""Readers and writers.  Filters are given on raw columns, so that they reach the scan."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from spanwatch.functions.aggregates import AggKind

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")

EVENTS = T.StructType(
    [
        T.StructField("event_id", T.LongType()),
        T.StructField("ts", T.TimestampNTZType()),
        T.StructField("user_id", T.LongType()),
        T.StructField("event_type", T.StringType()),
        T.StructField("value", T.DoubleType()),
        T.StructField("props", T.StringType()),
    ]
)


def read_table(spark: SparkSession, folder: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{folder}/{name}.parquet")


def read_files(spark: SparkSession, path: str, form: str, schema: T.StructType, **options) -> DataFrame:
    """CSV, JSON, ORC or Parquet with an explicit schema."""
    return spark.read.format(form).schema(schema).options(**options).load(path)


def require_columns(df: DataFrame, *names: str) -> DataFrame:
    if missing := set(names) - set(df.columns):
        raise ValueError(f"missing columns: {', '.join(sorted(missing))}")
    return df


def save_series(series: DataFrame, path: str, chunk: int = 1 << 20) -> None:
    """A bucketed series as Parquet, partitioned by time chunk, so that later reads prune by chunk."""
    series.withColumn("chunk", F.floor(F.col("t") / chunk)).repartition("chunk").write.partitionBy("chunk").parquet(path)


def load_series(spark: SparkSession, path: str, first: int | None = None, last: int | None = None, chunk: int = 1 << 20) -> DataFrame:
    """A saved series within [first, last]; whole chunks are pruned."""
    df = spark.read.parquet(path)
    if first is not None:
        df = df.where((F.col("chunk") >= first // chunk) & (F.col("t") >= first))
    if last is not None:
        df = df.where((F.col("chunk") <= last // chunk) & (F.col("t") <= last))
    return df.drop("chunk")


def to_noop(df: DataFrame) -> None:
    """Compute every row and keep none: for timing."""
    df.write.format("noop").mode("overwrite").save()


def stream_table(spark: SparkSession, folder: str, name: str, schema: T.StructType = EVENTS, files_per_trigger: int = 1) -> DataFrame:
    """A table's file or files, replayed as a stream."""
    return spark.readStream.schema(schema).option("pathGlobFilter", f"{name}.parquet").option("maxFilesPerTrigger", files_per_trigger).option("recursiveFileLookup", "false").parquet(folder)


def check_non_negative(series: DataFrame, kind: AggKind) -> DataFrame:
    """The series, failing at run time where a value contradicts the aggregate's monotonicity."""
    if kind.name in ("sum", "count", "sumsq"):
        bad = F.col("v") < 0
    elif kind.name == "negsum":
        bad = F.col("v") > 0
    else:
        return series
    return series.withColumn("v", F.when(bad, F.raise_error(F.lit(f"{kind.name} needs values of one sign")).cast("long")).otherwise(F.col("v")))
