"""Mixing sources to target weights by a curriculum that varies over training time.

A source's weight is a schedule over training time u in [0, 1]: base weight times (1 + slope * (2u - 1)).
The integrated schedule says which share of its demand a source has delivered by time u; inverting it at
a document's place in the source's cumulative demand gives the document's training position.  The mix is
sorted by ranges of that position.

Targets: sources, ordered by code point with null last, weigh 1, 2, 3, repeating; they share the whole size
of the table, but none gets more than ``MOST`` times its own size, and what is over is shared again by
weight.  The common level of that sharing is found in closed form over sources in order of room per weight.

Taking: a source is read in passes, in an order fixed by a hash of doc_id; every document has as many whole
passes as fit in the target, the next pass goes as far as the target reaches and cuts one document.

Scale: one scan counts words; only (doc_id, source, size) is shuffled.  Cumulative sizes have two levels,
buckets of the hash and rows within a bucket, so that no task holds a whole source.  The only task that sees
everything works on one row per source.

Defined results: null text has size 0; a null source is a source of its own, ordered last; a source with
size 0 has target 0; repeated rows are rows of their own; null ids come first in their bucket; an empty
table gives no rows; further columns are ignored by mix() and kept by mixed_documents().
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import WORD, cut

WEIGHTS = (1, 2, 3)
MOST = 3
BUCKETS = 4096
#: Change of a source's weight over training, by its place in the order: falling, steady, rising.
SLOPES = (-0.5, 0.0, 0.5)


def _order(doc_id: Column) -> Column:
    """A 32-bit mix of the id, by integer arithmetic that any SQL engine repeats."""
    return F.pmod(F.pmod(F.coalesce(doc_id, F.lit(-1)), F.lit(2147483648)) * F.lit(2654435761), F.lit(4294967296))


def targets(sizes: DataFrame, weights: tuple[int, ...] = WEIGHTS, most: int = MOST) -> DataFrame:
    """Rows (source, source_size, nth, weight, target) of rows (source, size); one task sees a row per source."""
    each = sizes.groupBy("source").agg(F.sum("size").alias("source_size"))
    nth = F.row_number().over(Window.orderBy(F.col("source").asc_nulls_last())) - 1
    each = each.withColumn("nth", nth).withColumn("weight", F.element_at(F.array(*map(F.lit, weights)), (F.col("nth") % len(weights)).cast("int") + 1))
    room = (F.col("source_size") * F.lit(most)).cast("double")
    by_room = Window.orderBy(room / F.col("weight"), "nth")
    above = by_room.rowsBetween(Window.unboundedPreceding, -1)
    rest = by_room.rowsBetween(0, Window.unboundedFollowing)
    whole = Window.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    each = each.withColumn("level", (F.sum("source_size").over(whole) - F.coalesce(F.sum("source_size").over(above), F.lit(0)) * most) / F.sum("weight").over(rest)).withColumn("fits", F.col("level") <= room / F.col("weight"))
    level = F.min(F.when(F.col("fits"), F.struct(room / F.col("weight"), "nth", "level"))).over(whole)["level"]
    return each.withColumn("target", F.least(room, F.col("weight") * level)).select("source", "source_size", "nth", "weight", "target")


def _sized(docs: DataFrame, *keep: str) -> DataFrame:
    return docs.select(F.col("doc_id").cast("long"), F.col("source"), F.coalesce(F.regexp_count("text", F.lit(WORD)), F.lit(0)).cast("long").alias("size"), *keep)


def _taken(sized: DataFrame, weights: tuple[int, ...], most: int) -> DataFrame:
    """``sized`` with source_size, target, taken, and the place of the partial pass in the source's demand."""
    shares = cut(targets(sized, weights, most))
    rows = sized.withColumn("h", _order(F.col("doc_id"))).withColumn("bucket", (F.col("h") / (4294967296 // BUCKETS)).cast("int"))
    sums = rows.groupBy("source", "bucket").agg(F.sum("size").alias("in_bucket"))
    offsets = sums.select("source", "bucket", (F.sum("in_bucket").over(Window.partitionBy("source").orderBy("bucket")) - F.col("in_bucket")).alias("offset"))
    within = Window.partitionBy("source", "bucket").orderBy("h", F.col("doc_id").asc_nulls_first(), "size").rowsBetween(Window.unboundedPreceding, -1)
    rows = rows.withColumn("inside", F.coalesce(F.sum("size").over(within), F.lit(0)))
    same = F.col("a.source").eqNullSafe(F.col("b.source"))
    rows = rows.alias("a").join(offsets.alias("b"), same & (F.col("a.bucket") == F.col("b.bucket"))).select("a.*", (F.col("a.inside") + F.col("b.offset")).alias("before"))
    rows = rows.alias("a").join(shares.alias("b"), same).select("a.*", "b.source_size", "b.nth", "b.target")
    goal = F.round("target").cast("long")
    passes = F.when(F.col("source_size") > 0, F.floor(goal / F.col("source_size"))).otherwise(F.lit(0)).cast("long")
    rows = rows.withColumn("goal", goal).withColumn("passes", passes)
    part = F.col("goal") - F.col("passes") * F.col("source_size") - F.col("before")
    return rows.withColumn("part", F.least(F.greatest(part, F.lit(0)), F.col("size"))).withColumn("taken", F.col("passes") * F.col("size") + F.col("part"))


def position(share: Column, slope: Column) -> Column:
    """Training time at which ``share`` of the source's demand is met: the inverse of (1 - slope) u + slope u^2."""
    lean = F.lit(1.0) - slope
    return F.when(slope == 0, share).otherwise((F.sqrt(lean * lean + slope * share * 4) - lean) / (slope * 2))


def _position(which: Column, slopes: tuple[float, ...]) -> Column:
    slope = F.element_at(F.array(*map(F.lit, slopes)), (F.col("nth") % len(slopes)).cast("int") + 1)
    middle = which * F.col("source_size") + F.col("before") + F.col("size") / 2
    return position(F.when(F.col("goal") > 0, F.least(middle / F.col("goal"), F.lit(1.0))).otherwise(0.0), slope)


def mix(docs: DataFrame, weights: tuple[int, ...] = WEIGHTS, most: int = MOST, slopes: tuple[float, ...] = SLOPES) -> DataFrame:
    """One row per document: doc_id, size, source_size, target, taken, position (of its first copy), sorted by ranges of position."""
    rows = _taken(cut(_sized(docs)), weights, most)
    placed = rows.select("doc_id", "size", "source_size", "target", "taken", _position(F.lit(0), slopes).alias("position"))
    return placed.repartitionByRange("position", "doc_id").sortWithinPartitions("position", "doc_id")


def mixed_documents(docs: DataFrame, weights: tuple[int, ...] = WEIGHTS, most: int = MOST, slopes: tuple[float, ...] = SLOPES) -> DataFrame:
    """The rows of ``docs`` as the mix takes them: repeated for each pass that reaches them (a cut document is
    taken whole, an empty one once), sorted by ranges of training position."""
    plan = cut(_taken(cut(_sized(docs, F.xxhash64("text").alias("key"))), weights, most).select("doc_id", "source", "key", "nth", "size", "before", "source_size", "goal", "passes", "part"))
    plan = plan.groupBy("doc_id", "key", "source").agg(F.first(F.struct("nth", "size", "before", "source_size", "goal", "passes", "part")).alias("x"))
    rows = docs.select(F.struct("*").alias("row"), F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64("text").alias("key"), "source")
    both = rows.alias("a").join(plan.alias("b"), F.col("a.doc_id").eqNullSafe(F.col("b.doc_id")) & (F.col("a.key") == F.col("b.key")) & F.col("a.source").eqNullSafe(F.col("b.source"))).select("a.row", "b.x.*")
    copies = F.when(F.col("size") == 0, F.lit(1)).otherwise(F.col("passes") + (F.col("part") > 0).cast("long"))
    each = both.withColumn("copies", copies).where("copies > 0").withColumn("nth_copy", F.explode(F.sequence(F.lit(0), F.col("copies").cast("int") - 1)))
    placed = each.select("row", _position(F.col("nth_copy"), slopes).alias("position"), "nth_copy")
    return placed.repartitionByRange("position").sortWithinPartitions("position", "row.doc_id", "nth_copy").select("row.*")
