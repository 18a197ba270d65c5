"""Exact top-k by inner product, in three phases under a uniform threshold.

A vector's components are dealt to ``LISTS`` lists; a row's score is the sum of its local scores, one in each list.

1. Every block of rows gives, for each query and list, its ``DEPTH`` best local scores.  A list's rows are tried
   in falling order of the norm of their part, and a query stops where no later row can enter.
2. The whole scores of the few rows that lead a list are resolved; the (k + 1)-th of them is a cutoff that enough rows
   reach.  A row without a local score of cutoff / LISTS or more stays under it, so each list owes its entries from
   that share on.  Most were given in the first phase; a block is asked again only for the lists of those
   queries whose last given entry still reached the share.
3. Only rows with such an entry are open; their whole scores are resolved, where the rows lie.

Scale: rows are packed in blocks by a hash (all lists of the same rows lie together), queries in blocks as well.
The first phase takes every block of queries to every block of rows; it returns a bounded number of entries for each
query and block.  Later phases move only requests: positions in a block, and the lists that owe more.  The last
returns k + 1 rows for each query and block.  Equal vectors are one point, so a very common one is no heavier.

Defined results: components are floor(1024 x) with x as double; vectors that are null or hold null or non-finite
components take no part; an empty vector's score is 0 with any other; vectors of different length multiply
over their common components; scores are exact integers, and a component or result beyond 64 bits raises an
error that says so; ties go to the smaller vec_id; every row of a repeated vec_id is a query and a candidate of its own, and
a query's candidates are the rows of other ids; null ids take no part; an empty table gives no rows; further columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import cut, stored
from .vectors import best, finite, points_and_asks, ranked

K = 10
QUERY_EVERY = 100
SCALE = 1024
LISTS = 2
#: Entries that each list of a block gives at first.
DEPTH = 128
#: Rows and components of a block at most, rows tried at first (then twice as many, and so on), queries of a block.
ROWS = 8192
COMPONENTS = 1 << 21
STRIDE = 128
QUERIES = 512
_DOUBLE, _LONG = 2.0**53, 2.0**62


def quantised(vectors: DataFrame, scale: int = SCALE) -> DataFrame:
    """Rows (vec_id, v) with integer components."""
    v = vectors.select(F.col("vec_id").cast("long").alias("vec_id"), F.col("embedding").cast("array<double>").alias("v")).where(F.col("vec_id").isNotNull() & finite(F.col("v")))
    fits = lambda x: F.abs(x * scale) < F.lit(2.0**63)
    whole = lambda x: F.when(fits(x), F.floor(x * scale).cast("long")).otherwise(F.raise_error(F.lit("a component does not fit a 64-bit integer")).cast("long"))
    return v.select("vec_id", F.transform("v", whole).alias("v"))


def _packed(rows: DataFrame, by: str, size: int, columns: list[str]) -> DataFrame:
    """Rows (block, h, dim, size, columns as arrays, body): blocks of vectors of one length, by a hash h."""
    n, long = rows.agg(F.count("*"), F.coalesce(F.sum(F.size("v")), F.lit(0))).first()
    count = max(n // size, long // COMPONENTS) + 1
    held = rows.groupBy(F.size("v").alias("dim"), F.pmod(F.xxhash64(by), F.lit(count)).alias("h")).agg(F.sort_array(F.collect_list(F.struct(*columns, "v"))).alias("x"))
    return held.select(F.monotonically_increasing_id().alias("block"), "h", "dim", F.size("x").alias("size"), *(F.col(f"x.{c}").alias(c) for c in columns), F.flatten("x.v").alias("body"))


class Block:
    """Rows and queries of one meeting, with products that are exact: in doubles or longs where those can't round, else in
    Python's integers (and then in one list)."""

    def __init__(self, x: np.ndarray, q: np.ndarray, lists: int):
        m = min(x.shape[1], q.shape[1])
        x, q = x[:, :m], q[:, :m]
        most = float(np.abs(x.astype(float)).max(initial=0)) * float(np.abs(q.astype(float)).max(initial=0)) * max(1, m)
        kind = np.float64 if most < _DOUBLE else np.int64 if most < _LONG else object
        self.x, self.q = x.astype(kind), q.astype(kind)
        count = 1 if kind is object else max(1, min(lists, m))
        self.parts = [slice(int(p[0]), int(p[-1]) + 1) if len(p) else slice(0, 0) for p in np.array_split(np.arange(m), count)]
        self.multiplied = 0
        norm = lambda a: [np.sqrt((a[:, p].astype(float) ** 2).sum(axis=1)) for p in self.parts]
        self.x_norms, self.q_norms = norm(self.x), norm(self.q)

    def times(self, q: np.ndarray, x: np.ndarray, part: slice) -> np.ndarray:
        """Products of queries and rows over a list, counted."""
        self.multiplied += len(q) * len(x) * max(1, part.stop - part.start)
        if not part.stop - part.start:
            return np.zeros((len(q), len(x)), np.int64)
        got = q[:, part] @ x[:, part].T
        return got.astype(np.int64) if got.dtype == np.float64 else got

    def gather(self, nth: int, depth: int) -> tuple[list[np.ndarray], list[np.ndarray]]:
        """For each query the positions and local scores of the best ``depth`` rows of a list, best first."""
        part, norm, of = self.parts[nth], self.x_norms[nth], self.q_norms[nth]
        order = np.argsort(-norm, kind="stable")
        at = [np.zeros(0, np.int64)] * len(self.q)
        got = [np.zeros(0, np.int64)] * len(self.q)
        going = np.arange(len(self.q))
        i, step = 0, STRIDE
        while i < len(order):
            some = order[i : i + step]
            i, step = i + step, 2 * step
            s = self.times(self.q[going], self.x[some], part)
            for j, row in zip(going, s):
                pos, val = np.concatenate([at[j], some]), np.concatenate([got[j], row])
                if len(val) > depth:
                    keep = np.argpartition(-val, depth - 1)[:depth] if val.dtype != object else np.argsort(-val, kind="stable")[:depth]
                    pos, val = pos[keep], val[keep]
                at[j], got[j] = pos, val
            if i < len(order):  # who can still find more?
                bound = of[going] * norm[order[i]] * (1 + 1e-9) + 1
                least = np.array([float(got[j].min()) if len(got[j]) == depth else -np.inf for j in going])
                going = going[least <= bound]
                if not len(going):
                    break
        best_first = [np.argsort(-v, kind="stable") for v in got]
        return [p[o] for p, o in zip(at, best_first)], [v[o] for v, o in zip(got, best_first)]

    def reaching(self, j: int, nth: int, share: float) -> np.ndarray:
        """Positions of the rows whose local score in a list for query j reaches ``share``."""
        maybe = np.flatnonzero(self.x_norms[nth] * self.q_norms[nth][j] * (1 + 1e-9) + 1 >= share)
        rows = self.x if len(maybe) == len(self.x) else self.x[maybe]
        return maybe[self.times(self.q[j : j + 1], rows, self.parts[nth])[0] >= share]

    def whole(self, j: int, at: np.ndarray) -> np.ndarray:
        return self.times(self.q[j : j + 1], self.x[at], slice(0, self.x.shape[1]))[0]


def _longs(a: np.ndarray) -> np.ndarray:
    if a.dtype == object and len(a) and not (-(2**63) <= min(a) and max(a) < 2**63):
        raise OverflowError("an inner product does not fit a 64-bit integer")
    return a.astype(np.int64)


_GIVEN = "ask bigint, asks bigint, block bigint, list int, lists int, at array<int>, local array<bigint>, more boolean, products bigint"


def _first(blocks: DataFrame, asks: DataFrame, lists: int, depth: int) -> DataFrame:
    """Phase 1: a row for each query, block and list."""
    last = blocks.agg(F.coalesce(F.max("h"), F.lit(-1))).first()[0]
    every = F.explode(F.sequence(F.lit(0).cast("long"), F.lit(max(last, 0)).cast("long"))).alias("h")
    sent = asks.select(F.col("block").alias("asks"), "ask", F.col("dim").alias("qdim"), F.col("body").alias("qbody"), every)
    # Spark takes the queries for as small as their files, but here they are once for every block: never to the driver for a broadcast.
    joined = blocks.select("block", "h", "dim", "size", "body").join(sent.hint("merge"), "h")

    def run(key, table):
        out = []
        for r in range(table.num_rows):
            block, dim, size, asks_, qdim = (table.column(c)[r].as_py() for c in ("block", "dim", "size", "asks", "qdim"))
            x, names, q = (table.column(c)[r].values.to_numpy() for c in ("body", "ask", "qbody"))
            m, n = Block(x.reshape(size, dim), q.reshape(len(names), qdim), lists), len(names)
            for i in range(len(m.parts)):
                was = m.multiplied
                at, local = m.gather(i, depth)
                columns = {
                    "ask": pa.array(names, pa.int64()), "asks": pa.array([asks_] * n, pa.int64()), "block": pa.array([block] * n, pa.int64()), "list": pa.array([i] * n, pa.int32()), "lists": pa.array([len(m.parts)] * n, pa.int32()),
                    "at": pa.array(at, pa.list_(pa.int32())), "local": pa.array([_longs(v) for v in local], pa.list_(pa.int64())), "more": pa.array([len(v) < size for v in local]), "products": pa.array([m.multiplied - was] + [0] * (n - 1), pa.int64()),
                }
                out.append(pa.table(columns))
        return pa.concat_tables(out)

    return joined.groupBy("block", "asks").applyInArrow(run, _GIVEN)


def _resolve(blocks: DataFrame, asks: DataFrame, wanted: DataFrame, lists: int, keep: int) -> DataFrame:
    """Rows (ask, point, id, score, products): whole scores of the positions ``at`` of rows (ask, asks, block, cutoff, at, owing), and
    of those that the owing lists hold from their share of the cutoff on; the best ``keep`` of each query and block."""
    held = wanted.groupBy("block", "asks").agg(F.collect_list(F.struct("ask", "cutoff", "at", "owing")).alias("want"))
    both = held.join(blocks.withColumnRenamed("point", "points"), "block").join(asks.select(F.col("block").alias("asks"), F.col("ask").alias("names"), "own", F.col("dim").alias("qdim"), F.col("body").alias("qbody")), "asks")
    both = both.select("block", "asks", "dim", "points", "id1", "id2", "sole", "body", "names", "own", "qdim", "qbody", "want")

    def run(key, table):
        out: list[list] = [[], [], [], [], []]
        for r in range(table.num_rows):
            dim, qdim, sole, names, owns, want = (table.column(c)[r].as_py() for c in ("dim", "qdim", "sole", "names", "own", "want"))
            points, id1, id2, body, qbody = (table.column(c)[r].values.to_numpy() for c in ("points", "id1", "id2", "body", "qbody"))
            sole, of = np.array(sole, bool), {a: i for i, a in enumerate(names)}
            m = Block(body.reshape(len(points), dim), qbody.reshape(len(names), qdim), lists)
            for w in want:
                j, cutoff, own, was = of[w["ask"]], w["cutoff"], owns[of[w["ask"]]], m.multiplied
                share = cutoff / len(m.parts) if cutoff is not None else -np.inf
                at = np.unique(np.concatenate([np.array(w["at"], np.int64), *(m.reaching(j, i, share) for i in w["owing"])]))
                ids = id1
                if own is not None:
                    at = at[~((id1[at] == own) & sole[at])]
                    ids = np.where(id1 == own, id2, id1)
                score = m.whole(j, at)
                if cutoff is not None:
                    at, score = at[score >= cutoff], score[score >= cutoff]
                order = sorted(range(len(at)), key=lambda i: (-score[i], ids[at[i]])) if score.dtype == object else np.lexsort((ids[at], -score))
                at, score = at[order[:keep]], score[order[:keep]]
                spent = np.zeros(len(at), np.int64)
                spent[:1] = m.multiplied - was
                for o, v in zip(out, (np.full(len(at), w["ask"]), points[at], ids[at], _longs(score), spent)):
                    o.append(v)
        return pa.table({c: pa.array(np.concatenate(o) if o else np.zeros(0, np.int64), pa.int64()) for c, o in zip(("ask", "point", "id", "score", "products"), out)})

    return both.groupBy("block", "asks").applyInArrow(run, "ask bigint, point bigint, id bigint, score bigint, products bigint")


def phases(vectors: DataFrame, k: int = K, every: int = QUERY_EVERY, scale: int = SCALE, lists: int = LISTS, rows: int = ROWS, queries: int = QUERIES, depth: int = DEPTH) -> dict[str, DataFrame]:
    """The three phases: given, led, open (requests of the last), found; and points, queries."""
    depth = max(depth, k + 1)
    points, asked, each = points_and_asks(quantised(vectors, scale), k, every)
    blocks = stored(_packed(points, "point", rows, ["point", "id1", "id2", "sole"]), "blocks")
    asks = stored(_packed(each, "ask", queries, ["ask", "own"]), "asked")
    given = stored(_first(blocks, asks, lists, depth), "given")
    none = F.expr("cast(array() as array<int>)")
    lead = F.row_number().over(Window.partitionBy("ask", "list").orderBy(F.desc("x.local"), "block", "x.at"))
    heads = given.select("ask", "asks", "block", "list", F.explode(F.slice(F.arrays_zip("at", "local"), 1, k + 1)).alias("x")).withColumn("lead", lead).where(F.col("lead") <= k + 1)
    few = heads.groupBy("ask", "asks", "block").agg(F.collect_set("x.at").alias("at")).select("*", F.lit(None).cast("long").alias("cutoff"), none.alias("owing"))
    led = cut(_resolve(blocks, asks, few, lists, k + 1))
    place = F.row_number().over(Window.partitionBy("ask").orderBy(F.desc("score")))
    cutoffs = led.withColumn("place", place).where(F.col("place") == k + 1).select("ask", F.col("score").alias("cutoff"))
    with_cut = given.join(cutoffs, "ask", "left")
    last = F.element_at("local", -1).cast("decimal(38,0)") * F.col("lists")
    owes = F.col("more") & (F.col("cutoff").isNull() | (last >= F.col("cutoff")))
    entries = F.filter(F.arrays_zip("at", "local"), lambda x: F.col("cutoff").isNull() | (x["local"].cast("decimal(38,0)") * F.col("lists") >= F.col("cutoff")))
    per = with_cut.select("ask", "asks", "block", "cutoff", entries["at"].alias("at"), F.when(owes, F.col("list")).alias("owing")).where((F.size("at") > 0) | F.col("owing").isNotNull())
    want = per.groupBy("ask", "asks", "block", "cutoff").agg(F.array_distinct(F.flatten(F.collect_list("at"))).alias("at"), F.collect_list("owing").alias("owing"))
    found = cut(_resolve(blocks, asks, want, lists, k + 1))
    return {"points": points, "queries": asked, "given": given, "led": led, "open": want, "found": found}


def top(vectors: DataFrame, k: int = K, every: int = QUERY_EVERY, scale: int = SCALE, **how) -> DataFrame:
    """query_id, rank, vec_id, score: for each query exactly the k highest scores among the rows of other ids."""
    made = phases(vectors, k, every, scale, **how)
    return ranked(made["queries"], best(made["found"], k), made["points"], k)
