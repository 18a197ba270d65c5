"""Rows of vectors as distinct points, queries as asks, and answers back to rows: shared by the vector searches.

Equal vectors are one point, whatever number of rows holds them.  A point keeps its least ``k`` + 1 distinct ids with
the rows of each (up to ``k``), which is all that a result of ``k`` rows can show of it.  A query row asks by its point;
queries whose id occurs with one vector only share the ask of that point, others ask for themselves and leave out the
points that no other id holds.  Inner products of vectors of different length run over their common components.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import cut, stored


def finite(v: Column) -> Column:
    """A vector, of any length, whose components are all finite numbers."""
    fine = F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))
    return v.isNotNull() & F.coalesce(fine, F.lit(False))


def points_and_asks(rows: DataFrame, k: int, every: int) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Of rows (vec_id, v): points (point, v, ids, id1, id2, sole), queries (query_id, m rows, ask) and asks (ask, point, own, v)."""
    each = rows.groupBy("v", "vec_id").agg(F.count("*").alias("n"))
    place = F.row_number().over(Window.partitionBy("v").orderBy("vec_id"))
    least = each.withColumn("place", place).where(F.col("place") <= k + 1).groupBy("v").agg(F.sort_array(F.collect_list(F.struct("vec_id", F.least("n", F.lit(k)).alias("n")))).alias("ids"))
    one = least.select(F.monotonically_increasing_id().alias("point"), "v", "ids", F.col("ids")[0]["vec_id"].alias("id1"), F.coalesce(F.get("ids", F.lit(1))["vec_id"], F.col("ids")[0]["vec_id"]).alias("id2"), (F.size("ids") == 1).alias("sole"))
    points = stored(one, "points")
    mine = each.where(F.pmod("vec_id", F.lit(every)) == 0).join(points.select("v", "point"), "v").select(F.col("vec_id").alias("query_id"), F.least("n", F.lit(k)).alias("m"), "point")
    several = mine.groupBy("query_id").agg(F.count("*").alias("vectors")).where("vectors > 1").select("query_id", F.lit(True).alias("several"))
    mine = cut(mine.join(several, "query_id", "left").select("query_id", "m", "point", F.when(F.col("several"), F.col("query_id")).alias("own")))
    asks = stored(mine.select("point", "own").distinct().select(F.monotonically_increasing_id().alias("ask"), "point", "own").join(points.select("point", "v"), "point"), "asks")
    named = mine.alias("a").join(asks.select("ask", "point", "own").alias("b"), (F.col("a.point") == F.col("b.point")) & F.col("a.own").eqNullSafe(F.col("b.own"))).select("query_id", "m", "ask")
    return points, cut(named), asks.select("ask", "point", "own", "v")


def best(found: DataFrame, k: int) -> DataFrame:
    """Of rows (ask, point, id, score) the best ``k`` + 1 points of each ask; ties to the smaller id."""
    place = F.row_number().over(Window.partitionBy("ask").orderBy(F.desc("score"), "id", "point"))
    return found.withColumn("place", place).where(F.col("place") <= k + 1).drop("place")


def ranked(queries: DataFrame, found: DataFrame, points: DataFrame, k: int) -> DataFrame:
    """query_id, rank, vec_id, score: the best ``k`` rows of each query among the found points, but its own."""
    wide = queries.join(found.select("ask", "point", "score"), "ask").join(points.select("point", "ids"), "point")
    pairs = wide.select("query_id", "m", "score", F.explode("ids").alias("x")).where("x.vec_id <> query_id").select("query_id", F.col("x.vec_id").alias("vec_id"), "score", (F.col("x.n") * F.col("m")).alias("times"))
    until = F.sum("times").over(Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id").rowsBetween(Window.unboundedPreceding, 0))
    kept = pairs.withColumn("before", until - F.col("times")).where(F.col("before") < k)
    places = F.sequence((F.col("before") + 1).cast("int"), F.least(F.col("before") + F.col("times"), F.lit(k)).cast("int"))
    return kept.select("query_id", F.explode(places).alias("rank"), "vec_id", "score")


def by_dimension(lists: pa.ListArray) -> list[tuple[np.ndarray, np.ndarray]]:
    """Positions and matrix of the vectors of each length."""
    lists = lists.combine_chunks() if isinstance(lists, pa.ChunkedArray) else lists
    flat, ends = lists.values.to_numpy(zero_copy_only=False), lists.offsets.to_numpy()
    sizes = np.diff(ends)
    out = []
    for d in np.unique(sizes):
        at = np.flatnonzero(sizes == d)
        out.append((at, flat[ends[at][:, None] + np.arange(d)]))
    return out


def products(asks: list[tuple[np.ndarray, np.ndarray]], rows: list[tuple[np.ndarray, np.ndarray]], of: int, n: int) -> np.ndarray:
    """Inner products [asks, rows] in double precision, over common components."""
    if len(asks) == len(rows) == 1 and asks[0][1].shape[1] == rows[0][1].shape[1]:
        return asks[0][1] @ rows[0][1].T
    out = np.empty((of, n))
    for a, q in asks:
        for b, x in rows:
            m = min(q.shape[1], x.shape[1])
            out[np.ix_(a, b)] = q[:, :m] @ x[:, :m].T
    return out
