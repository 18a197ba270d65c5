"""Approximate nearest neighbours along shifted space-filling curves.

Every curve orders the vectors by the Hilbert key of a few of their coordinates, after a random rotation and
shift of its own; rows of near keys are near in space.  A curve's order, cut in windows of ``WINDOW`` rows,
is laid out by range partitioning; a query is compared with its own window and the ``reach`` windows on
either side.  Candidates of the curves merge, and the largest exact inner products win.

How far windows must reach depends on the data: vectors that spread evenly over many dimensions are near to
each other on few curves only.  So it is measured, once: for a bounded sample of queries brute force gives the true
neighbours, and the windows of those on every curve tell how far each lies from its query.  From these distances
follows the recall of any choice of curves (two or more) and reach; the choice that reads least with a recall of ``RECALL``
is taken.  On clustered data that is a window or three; on evenly spread data it is much of the table.

Scale: equal vectors are one point of the index.  Points are shuffled once for each curve by key range, and ranks come
from partition counts; a window, or up to ``TOGETHER`` neighbouring ones where queries reach over many, goes with its queries
to a task, which multiplies matrices and returns k + 1 points for a query.  What goes to the driver is the rotation's input, a sample of ``FIT`` vectors, and the windows of ``TRIED``
queries and their neighbours.

Defined results: vectors that are null, zero or hold null or non-finite components take no part, neither as query nor as
candidate; vectors of different length multiply over their common components (keys pad or cut them to the commonest length);
ties go to the smaller vec_id; every row of a repeated vec_id is a query and a candidate of its own, and a query's candidates are the
rows of other ids; null ids take no part; an empty table gives no rows; further columns are ignored.
"""

from __future__ import annotations

from collections import defaultdict
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import stored
from .vectors import best, by_dimension, finite, points_and_asks, products, ranked

K = 20
QUERY_EVERY = 20
CURVES = 4
AXES = 8
BITS = 7
WINDOW = 2048
#: Neighbouring windows that a task may take together where queries reach over many.
TOGETHER = 8
RECALL = 0.95
TRIED = 64
FIT = 4096
SEED = 17


def hilbert_keys(cells: np.ndarray, bits: int) -> np.ndarray:
    """Hilbert index of integer cells [n, axes] with ``bits`` bits each (axes * bits <= 63)."""
    x = cells.astype(np.int64).T.copy()
    axes = len(x)
    q = 1 << (bits - 1)
    while q > 1:  # undo the excess turns of each level, from the coarsest on
        low = q - 1
        for i in range(axes):
            on = (x[i] & q) != 0
            swap = np.where(on, 0, (x[0] ^ x[i]) & low)
            x[0] ^= np.where(on, low, swap)
            x[i] ^= swap
        q >>= 1
    for i in range(1, axes):
        x[i] ^= x[i - 1]
    turn = np.zeros_like(x[0])
    q = 1 << (bits - 1)
    while q > 1:
        turn ^= np.where((x[-1] & q) != 0, q - 1, 0)
        q >>= 1
    x ^= turn
    key = np.zeros_like(x[0])
    for b in range(bits - 1, -1, -1):
        for i in range(axes):
            key = key << 1 | (x[i] >> b & 1)
    return key


class Curves:
    """Rotations, shifts and cell sizes, fitted on a bounded sample."""

    def __init__(self, sample: np.ndarray, curves: int = CURVES, axes: int = AXES, bits: int = BITS, seed: int = SEED):
        rng = np.random.default_rng(seed)
        dim = sample.shape[1]
        self.axes, self.bits = min(axes, dim), bits
        _, _, main = np.linalg.svd(sample - sample.mean(0), full_matrices=True)
        turns = [np.linalg.qr(rng.standard_normal((dim, dim)))[0] for _ in range(curves)]
        self.maps = [main.T[:, : self.axes] if i == 0 and len(sample) > 1 else t[:, : self.axes] for i, t in enumerate(turns)]
        spread = [np.quantile(sample @ m, [0.01, 0.99], axis=0) for m in self.maps]
        self.low = [s[0] - (0.5 + rng.random(self.axes)) * (s[1] - s[0] + 1e-12) / 2 for s in spread]
        self.step = [(s[1] - s[0] + 1e-12) * 2 / (1 << bits) for s in spread]

    def keys(self, x: np.ndarray, curve: int) -> np.ndarray:
        cells = np.clip(np.floor((x @ self.maps[curve] - self.low[curve]) / self.step[curve]), 0, (1 << self.bits) - 1)
        return hilbert_keys(cells, self.bits)


def usable(vectors: DataFrame) -> DataFrame:
    """Rows (vec_id, v) of vectors with finite components that aren't all zero."""
    v = vectors.select(F.col("vec_id").cast("long").alias("vec_id"), F.col("embedding").cast("array<double>").alias("v"))
    return v.where(F.col("vec_id").isNotNull() & finite(F.col("v")) & F.exists("v", lambda x: x != 0))


def _fitted(lists: pa.ListArray, dim: int) -> np.ndarray:
    """Vectors cut or padded with zeros to ``dim`` components."""
    out = np.zeros((len(lists), dim))
    for at, x in by_dimension(lists):
        m = min(dim, x.shape[1])
        out[at, :m] = x[:, :m]
    return out


def _placed(each: DataFrame, curves: Curves, window: int) -> DataFrame:
    """Rows (curve, window, point, v, id1, id2, sole): each point's window on each curve."""
    n, dim = len(curves.maps), curves.maps[0].shape[0]
    more = ["point", "v", "id1", "id2", "sole"]

    def run(batches):
        for b in batches:
            x = _fitted(b.column(1), dim)
            for c in range(n):
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(x), c, np.int32)), pa.array(curves.keys(x, c)), *b.columns], ["curve", "key", *more])

    keyed = each.select(*more).mapInArrow(run, "curve int, key bigint, point bigint, v array<double>, id1 bigint, id2 bigint, sole boolean")
    laid = stored(keyed.repartitionByRange("curve", "key", "point").withColumn("part", F.spark_partition_id()), "curves")
    counts = laid.groupBy("curve", "part").agg(F.count("*").alias("n"))
    offsets = counts.select("curve", "part", (F.sum("n").over(Window.partitionBy("curve").orderBy("part")) - F.col("n")).alias("offset"))
    inside = F.row_number().over(Window.partitionBy("curve", "part").orderBy("key", "point")) - 1
    ranked = laid.withColumn("inside", inside).join(offsets, ["curve", "part"])
    return ranked.select("curve", F.floor((F.col("inside") + F.col("offset")) / window).cast("int").alias("window"), *more)


def _best(s: np.ndarray, ids: np.ndarray, k: int) -> list[np.ndarray]:
    """For each row of scores the positions of the k largest, ties to the smaller id; -inf never counts."""
    out = []
    for row in s:
        at = np.flatnonzero(row >= -np.partition(-row, k - 1)[k - 1]) if len(row) > k else np.arange(len(row))
        at = at[row[at] > -np.inf]
        out.append(at[np.lexsort((ids[at], -row[at]))][:k])
    return out


def _search(placed: DataFrame, asks: DataFrame, curves: tuple[int, ...], reach: int, k: int) -> DataFrame:
    """Rows (ask, point, id, score): the best k + 1 points for each ask within reach on any of the curves."""
    wide = min(max(reach, 1), TOGETHER)
    group = lambda w: F.floor(w / wide).cast("int")
    some = placed.where(F.col("curve").isin(*curves))
    homes = some.select("curve", "window", "point").join(asks.select("ask", "point", "own"), "point")
    near = F.explode(F.sequence(group(F.greatest(F.col("window") - reach, F.lit(0))), group(F.col("window") + reach)))
    some = some.withColumn("window", group(F.col("window")))
    sent = homes.select("curve", near.alias("window"), "ask", "own").join(asks.select("ask", "v"), "ask")
    none = F.lit(None).cast("long")
    both = sent.select("curve", "window", "v", "ask", "own", none.alias("point"), none.alias("id1"), none.alias("id2"), F.lit(False).alias("sole")).union(some.select("curve", "window", "v", none, none, "point", "id1", "id2", "sole"))

    def run(key, table):
        asking = pa.compute.is_valid(table.column("ask"))
        who, rows = table.filter(asking), table.filter(pa.compute.invert(asking))
        out: list[list] = [[], [], [], []]
        if len(who) and len(rows):
            points, id1, id2 = (rows.column(c).to_numpy() for c in ("point", "id1", "id2"))
            sole = rows.column("sole").to_numpy(zero_copy_only=False).astype(bool)
            x = by_dimension(rows.column("v"))
            for at in range(0, len(who), 256):
                part = who.slice(at, 256)
                s = products(by_dimension(part.column("v")), x, len(part), len(rows))
                owns = part.column("own").to_pylist()
                alone = [j for j, own in enumerate(owns) if own is not None]
                for j in alone:
                    s[j, (id1 == owns[j]) & sole] = -np.inf
                for j, (name, hit) in enumerate(zip(part.column("ask").to_numpy(), _best(s, id1, k + 1))):
                    if owns[j] is not None:
                        ids = np.where(id1 == owns[j], id2, id1)
                        hit = _best(s[j : j + 1], ids, k + 1)[0]
                    else:
                        ids = id1
                    for o, v in zip(out, (np.full(len(hit), name), points[hit], ids[hit], s[j, hit])):
                        o.append(v)
        return pa.table({n: pa.array(np.concatenate(o) if o else np.zeros(0), t) for n, o, t in zip(("ask", "point", "id", "score"), out, (pa.int64(), pa.int64(), pa.int64(), pa.float64()))})

    found = both.groupBy("curve", "window").applyInArrow(run, "ask bigint, point bigint, id bigint, score double")
    return best(found.groupBy("ask", "point", "id").agg(F.max("score").alias("score")), k)


def _brute(each: DataFrame, tried: list, k: int) -> DataFrame:
    """Rows (q, point): exact neighbours of a bounded list of points, by one pass over all."""
    names = np.array([r.point for r in tried])
    asked = by_dimension(pa.array([r.v for r in tried], pa.list_(pa.float64())))

    def run(batches):
        for b in batches:
            points = b.column(0).to_numpy()
            s = products(asked, by_dimension(b.column(1)), len(names), len(points))
            s[names[:, None] == points] = -np.inf
            hits = _best(s, points, k)
            yield pa.RecordBatch.from_arrays([pa.array(np.repeat(names, [len(h) for h in hits]), pa.int64()), pa.array(points[np.concatenate(hits)], pa.int64()), pa.array(np.concatenate([s[j, h] for j, h in enumerate(hits)]), pa.float64())], ["q", "point", "score"])

    got = each.select("point", "v").mapInArrow(run, "q bigint, point bigint, score double")
    place = F.row_number().over(Window.partitionBy("q").orderBy(F.desc("score"), "point"))
    return got.withColumn("place", place).where(F.col("place") <= k).select("q", "point")


def least_reading(distances: np.ndarray, windows: int, recall: float) -> tuple[tuple[int, ...], int]:
    """Of windows between queries and their true neighbours, [pairs, curves]: the curves and the reach that read fewest windows
    with that recall.  Two curves at least, unless one window holds all."""
    n = distances.shape[1]
    if windows <= 1 or not len(distances):
        return (0,), 0
    choices = []
    for count in range(min(2, n), n + 1):
        for some in combinations(range(n), count):
            nearest_ = np.sort(distances[:, some].min(axis=1))
            reach = int(nearest_[max(0, int(np.ceil(recall * len(nearest_))) - 1)])
            choices.append((count * min(2 * reach + 1, windows), reach, some))
    _, reach, some = min(choices)
    return some, reach


def chosen(each: DataFrame, placed: DataFrame, asks: DataFrame, k: int, recall: float) -> tuple[tuple[int, ...], int, int]:
    """The curves and the reach for these data, and the number of windows of a curve."""
    windows = placed.agg(F.coalesce(F.max("window"), F.lit(-1))).first()[0] + 1
    tried = each.join(asks.select("point").distinct(), "point", "left_semi").orderBy(F.xxhash64("v"), "point").limit(TRIED).collect()
    if windows <= 1 or not tried:
        return (0,), 0, windows
    true = [(r.q, r.point) for r in _brute(each, tried, k).collect()]
    needed = each.sparkSession.createDataFrame([(p,) for p in sorted({p for pair in true for p in pair})], "point bigint")
    at: dict = defaultdict(dict)
    for r in placed.select("curve", "window", "point").join(F.broadcast(needed), "point").collect():
        at[r.point][r.curve] = r.window
    curves = sorted({c for places in at.values() for c in places})
    distances = np.array([[abs(at[q][c] - at[p][c]) for c in curves] for q, p in true])
    return *least_reading(distances, windows, recall), windows


def nearest(vectors: DataFrame, k: int = K, every: int = QUERY_EVERY, curves: int = CURVES, window: int = WINDOW, recall: float = RECALL) -> DataFrame:
    """query_id, rank, vec_id, score: for each query row the k nearest found among the rows of other ids."""
    each, queries, asks = points_and_asks(usable(vectors), k, every)
    sample = each.orderBy(F.xxhash64("v"), "point").limit(FIT).select("v").collect()
    if not sample:
        return vectors.sparkSession.createDataFrame([], "query_id bigint, rank int, vec_id bigint, score double")
    sizes = [len(r.v) for r in sample]
    dim = max(sorted(set(sizes)), key=sizes.count)
    fitted = _fitted(pa.array([r.v for r in sample], pa.list_(pa.float64())), dim)
    placed = stored(_placed(each, Curves(fitted, curves), window), "windows")
    some, reach, _ = chosen(each, placed, asks, k, recall)
    return ranked(queries, _search(placed, asks, some, reach, k), each, k)
