"""Toxicity by the nearest labelled examples under exact TF-IDF cosine, found in a block-max inverted index.

Every word of the examples is indexed.  A word's weight in a text is (1 + log count) * idf * (d^2 + ``FLOOR``), where d is the
word's log-odds among toxic examples against all, drawn to zero by ``SHRINK`` examples at the common rate: words that tell
the labels apart count most, all others a little.  Examples lie in blocks of ``BLOCK``, neighbours by their heaviest
word; for each word the index has the blocks that hold it, with the largest weight in each.  A query visits blocks in
falling order of the bound that those maxima give and stops when no block can beat its k-th best cosine, so its
neighbours are exact.  They vote, nearer ones more; the vote is mapped to a probability by a monotone fit on the
examples themselves, each judged without itself.  A text without any known word has the base rate.

Scale: fitting uses a bounded sample of labelled rows (``SAMPLE`` rows of least hash, ``POSTINGS`` distinct words of rows in
all), so index and broadcast are bounded; the examples' own votes are cast on the executors.  Scoring maps over every
whole text once, without shuffle, and looks up equal texts once per worker in a cache of bounded size.

Defined results: null text counts as empty and gets the base rate; without labelled rows every score is 0; a doc_id with
several labels counts as toxic if one says so; its texts are an example each; ties between neighbours go to the example of
smaller doc_id, then of smaller text hash; repeated rows, null ids and further columns have no effect; an empty table gives no rows.
"""

from __future__ import annotations

import hashlib
import math
from collections import Counter
from itertools import repeat

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import in_train, stored

SAMPLE = 4096
POSTINGS = 3 << 19
NEIGHBOURS = 15
BLOCK = 8
SHRINK = 5.0
FLOOR = 0.01
THRESHOLD = 0.3
CACHE = 20_000
#: Words, from the commonest on, whose block maxima are kept for all blocks.
COMMON = 512
#: Words named as evidence.
TERMS = 5

#: ASCII other than letters and digits separates words.
_SEPARATE = bytes(c if c > 127 or chr(c).isalnum() else 32 for c in range(256))


def words(text: str) -> list[bytes]:
    return text.lower().encode().translate(_SEPARATE).split()


def _ranges(starts: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """All positions of some ranges, one range after another, and the length of each."""
    sizes = ends - starts
    return np.repeat(starts - np.cumsum(sizes) + sizes, sizes) + np.arange(sizes.sum()), sizes


class ToxicityModel:
    """The index over examples (id, label, word numbers and counts); in it they are numbered anew, block by block."""

    def __init__(self, names: list[bytes], ids: np.ndarray, labels: np.ndarray, starts: np.ndarray, terms: np.ndarray, counts: np.ndarray, neighbours: int = NEIGHBOURS):
        n, bad = len(ids), float(labels.sum())
        rate = (bad + 0.5) / (n + 1)
        self.neighbours, self.base = neighbours, bad / n if n else 0.0
        self.names, self.number = names, {w: i for i, w in enumerate(names)}
        sizes = np.diff(starts)
        owner = np.repeat(np.arange(n), sizes)
        held = np.bincount(terms, minlength=len(names))
        toxic = np.bincount(terms, labels[owner], minlength=len(names))
        p = (toxic + SHRINK * rate) / (held + SHRINK)
        apart = np.log(p / (1 - p)) - math.log(rate / (1 - rate))
        self.factor = (np.log((1 + n) / (1 + held)) + 1) * (apart * apart + FLOOR)
        weight = (1 + np.log(counts)) * self.factor[terms]
        norm = np.sqrt(np.bincount(owner, weight * weight, minlength=n))
        weight = weight / norm[owner]
        # Neighbours in the index: by heaviest word.
        by_weight = np.lexsort((-weight, owner))
        heaviest = np.full(n, -1)
        heaviest[sizes > 0] = terms[by_weight][starts[:-1][sizes > 0]]
        order = np.lexsort((np.arange(n), heaviest))
        order = order[sizes[order] > 0]
        self.place = np.full(n, -1)
        self.place[order] = np.arange(len(order))
        self.ids, self.labels, self.rank = ids[order], labels[order].astype(float), order
        at, own = _ranges(starts[order], starts[order] + sizes[order])
        self.terms, self.weights = terms[at].astype(np.int32), weight[at]
        self.starts = np.concatenate([[0], np.cumsum(own)])
        self.blocks = -(-len(order) // BLOCK)
        block = np.repeat(np.arange(len(order)) // BLOCK, own)
        key = self.terms.astype(np.int64) * max(1, self.blocks) + block
        by_key = np.argsort(key, kind="stable")
        first = np.flatnonzero(np.diff(key[by_key], prepend=-1)) if len(key) else np.zeros(0, np.int64)
        self.most = np.maximum.reduceat(self.weights[by_key], first) if len(key) else np.zeros(0)
        self.most_block = block[by_key[first]].astype(np.int32)
        self.most_starts = np.searchsorted(self.terms[by_key[first]], np.arange(len(names) + 1))
        # The commonest words are in many blocks: theirs are full rows.
        self.common = min(COMMON, len(names))
        self.full = np.zeros((self.common, self.blocks))
        head = self.most_starts[self.common]
        self.full[np.repeat(np.arange(self.common), np.diff(self.most_starts[: self.common + 1])), self.most_block[:head]] = self.most[:head]
        self.steps, self.levels = np.array([0.0, 1.0]), np.array([0.0, 1.0])

    def __getstate__(self):
        return {k: v for k, v in self.__dict__.items() if k not in ("cache", "dense")}

    def example(self, i: int) -> tuple[np.ndarray, np.ndarray]:
        own = slice(self.starts[i], self.starts[i + 1])
        return self.terms[own], self.weights[own]

    def query(self, counts: dict[bytes, int]) -> tuple[np.ndarray, np.ndarray]:
        """Known words of a text and their normalised weights."""
        found = np.fromiter(map(self.number.get, counts, repeat(-1)), np.int64, len(counts))
        times = np.fromiter(counts.values(), float, len(counts))[found >= 0]
        terms = found[found >= 0]
        q = (1 + np.log(times)) * self.factor[terms]
        return terms, q / np.sqrt((q * q).sum()) if len(q) else q

    def nearest(self, terms: np.ndarray, q: np.ndarray, without: int = -1) -> tuple[np.ndarray, np.ndarray, int]:
        """Examples and cosines of the nearest, best first, exact; and how many examples were looked at."""
        if not hasattr(self, "dense"):
            self.dense = np.zeros(len(self.factor))
        k, dense = self.neighbours, self.dense
        full = terms < self.common
        rare, weight = terms[~full], q[~full]
        at, sizes = _ranges(self.most_starts[rare], self.most_starts[rare + 1])
        bound = np.bincount(self.most_block[at], np.repeat(weight, sizes) * self.most[at], minlength=self.blocks) + q[full] @ self.full[terms[full]]
        order = np.argsort(-bound, kind="stable")
        order = order[bound[order] > 0]
        dense[terms] = q
        best_i, best_s, i, step, seen = np.zeros(0, np.int64), np.zeros(0), 0, 4, 0
        found_i: list[np.ndarray] = []
        found_s: list[np.ndarray] = []
        while i < len(order) and (len(best_s) < k or bound[order[i]] >= best_s[-1] - 1e-9):
            some = order[i : i + step]
            if len(best_s) == k:
                some = some[bound[some] >= best_s[-1] - 1e-9]
            i, step = i + step, min(16, step * 2)
            for b in some.tolist():
                lo, hi = b * BLOCK, min((b + 1) * BLOCK, len(self.ids))
                first, last = self.starts[lo], self.starts[hi]
                s = np.add.reduceat(dense[self.terms[first:last]] * self.weights[first:last], self.starts[lo:hi] - first)
                keep = s > (best_s[-1] - 1e-9 if len(best_s) == k else 0)
                if lo <= without < hi:
                    keep[without - lo] = False
                seen += hi - lo
                found_i.append(np.flatnonzero(keep) + lo)
                found_s.append(s[keep])
            best_i, best_s = np.concatenate([best_i, *found_i]), np.concatenate([best_s, *found_s])
            found_i, found_s = [], []
            first = np.lexsort((self.rank[best_i], -np.round(best_s, 12)))[:k]
            best_i, best_s = best_i[first], best_s[first]
        dense[terms] = 0
        return best_i, best_s, seen

    def vote(self, near: np.ndarray, cosines: np.ndarray) -> float:
        w = 1 / (1.05 - np.minimum(cosines, 1))
        return ((w * self.labels[near]).sum() + self.base) / (w.sum() + 1)

    def own_vote(self, i: int) -> float:
        """Vote on an example by the others."""
        near, cosines, _ = self.nearest(*self.example(i), without=i)
        return self.vote(near, cosines)

    def calibrate(self, votes: np.ndarray) -> None:
        self.steps, self.levels = isotonic(votes, self.labels)

    def score(self, text: str | None) -> tuple[float, list[int], list[str]]:
        """Probability, evidence (nearest labelled examples), the words that weigh most."""
        if not hasattr(self, "cache"):
            self.cache = {}
        key = hashlib.blake2b((text or "").encode(), digest_size=16).digest()
        if (got := self.cache.get(key)) is None:
            if len(self.cache) > CACHE:
                self.cache.clear()
            counts = Counter(words(text or ""))
            terms, q = self.query(counts)
            if len(terms):
                near, cosines, _ = self.nearest(terms, q)
                heavy = terms[np.argsort(-q, kind="stable")[:TERMS]].tolist()
                got = float(np.interp(self.vote(near, cosines), self.steps, self.levels)), self.ids[near].tolist(), [self.names[i].decode() for i in heavy]
            else:
                got = self.base, [], []
            self.cache[key] = got
        return got


def isotonic(x: np.ndarray, y: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Knots of the best non-decreasing fit of y on x, kept off 0 and 1 by one pseudo-row of each label."""
    if not len(x):
        return np.array([0.0, 1.0]), np.array([0.0, 1.0])
    pools: list[list[float]] = []
    for v in np.unique(x):
        own = y[x == v]
        pools.append([v, float(own.sum()), float(len(own))])
        while len(pools) > 1 and pools[-2][1] * pools[-1][2] >= pools[-1][1] * pools[-2][2]:
            v, a, n = pools.pop()
            pools[-1] = [max(v, pools[-1][0]), pools[-1][1] + a, pools[-1][2] + n]
    level = np.array([(a + 0.5) / (n + 1) for _, a, n in pools])
    return np.array([p[0] for p in pools]), np.maximum.accumulate(level)


def examples(docs: DataFrame, labels: DataFrame, sample: int, postings: int) -> pa.Table:
    """Rows (doc_id, toxic, words, counts) of a bounded sample of labelled texts, by doc_id and text hash."""
    marked = labels.where("doc_id is not null and toxic is not null").groupBy(F.col("doc_id").cast("long").alias("doc_id")).agg(F.max(F.col("toxic").cast("int")).alias("toxic"))
    chosen = marked.orderBy(F.xxhash64("doc_id"), "doc_id").limit(sample)
    rows = docs.select(F.col("doc_id").cast("long"), "text", F.xxhash64("text").alias("h")).join(F.broadcast(chosen), "doc_id")
    texts = rows.groupBy("doc_id", "h").agg(F.min("text").alias("text"), F.max("toxic").alias("toxic")).orderBy(F.xxhash64("doc_id"), "doc_id", "h").limit(sample)
    kind = pa.schema([("doc_id", pa.int64()), ("h", pa.int64()), ("toxic", pa.int32()), ("words", pa.list_(pa.binary())), ("counts", pa.list_(pa.int32()))])

    def run(batches):
        for b in batches:
            bags = [sorted(Counter(words(t or "")).items()) for t in b.column(2).to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), b.column(3), pa.array([[w for w, _ in r] for r in bags], kind.field("words").type), pa.array([[n for _, n in r] for r in bags], kind.field("counts").type)], schema=kind)

    parted = texts.select("doc_id", "h", "text", "toxic").repartition(32, "doc_id", "h")
    bags = stored(parted.mapInArrow(run, "doc_id bigint, h bigint, toxic int, words array<binary>, counts array<int>"), "bags")
    total, fits = 0, []
    for r in bags.select("doc_id", "h", F.size("words").alias("n")).orderBy(F.xxhash64("doc_id"), "doc_id", "h").collect():
        if total + r.n <= postings:
            total += r.n
            fits.append((r.doc_id, r.h))
    if not fits:
        return kind.empty_table()
    kept = docs.sparkSession.createDataFrame(fits, "doc_id bigint, h bigint")
    return bags.join(F.broadcast(kept), ["doc_id", "h"]).toArrow().sort_by([("doc_id", "ascending"), ("h", "ascending")])


def indexed(table: pa.Table, neighbours: int = NEIGHBOURS) -> ToxicityModel:
    """The model of examples (doc_id, toxic, words, counts); not yet calibrated."""
    table = table.combine_chunks()
    if not len(table):
        none = np.zeros(0, np.int64)
        return ToxicityModel([], none, np.zeros(0), np.zeros(1, np.int64), none, none, neighbours)
    bags = table.column("words").combine_chunks()
    every = bags.flatten().dictionary_encode()
    common = np.argsort(-np.bincount(every.indices.to_numpy()), kind="stable")  # the commonest words lie together in memory
    number = np.empty(len(common), np.int64)
    number[common] = np.arange(len(common))
    starts = np.concatenate([[0], np.cumsum(np.diff(bags.offsets.to_numpy()))])
    counts = table.column("counts").combine_chunks().flatten().to_numpy()
    return ToxicityModel(every.dictionary.take(pa.array(common)).to_pylist(), table.column("doc_id").to_numpy(), table.column("toxic").to_numpy().astype(float), starts, number[every.indices.to_numpy()], counts, neighbours)


def fit(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE, postings: int = POSTINGS, neighbours: int = NEIGHBOURS) -> ToxicityModel:
    """Learn from at most ``sample`` of the labelled texts given."""
    spark = docs.sparkSession
    model = indexed(examples(docs, labels, sample, postings), neighbours)
    n = len(model.ids)
    if not n:
        return model
    sent = spark.sparkContext.broadcast(model)

    def run(batches):
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([sent.value.own_vote(i) for i in b.column(0).to_pylist()], pa.float64())], ["id", "vote"])

    got = spark.range(0, n, 1, max(1, min(n // 64, 256))).mapInArrow(run, "id bigint, vote double").toArrow().sort_by("id")
    model.calibrate(got.column("vote").to_numpy())
    sent.unpersist()
    return model


def score(docs: DataFrame, model: ToxicityModel, threshold: float = THRESHOLD) -> DataFrame:
    """doc_id, score, predicted, evidence (doc_ids of the nearest examples), terms (the words that weigh most)."""
    sent = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches):
        for b in batches:
            m = sent.value
            got = [m.score(t) for t in b.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([g[0] for g in got], pa.float64()), pa.array([int(g[0] >= threshold) for g in got], pa.int32()), pa.array([g[1] for g in got], pa.list_(pa.int64())), pa.array([g[2] for g in got], pa.list_(pa.string()))], ["doc_id", "score", "predicted", "evidence", "terms"])

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(run, "doc_id bigint, score double, predicted int, evidence array<bigint>, terms array<string>")


def classify(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """doc_id, held_out, score, predicted, evidence, terms: learnt from the rows that may be learnt from."""
    model = fit(docs, labels.where(in_train("doc_id")))
    return score(docs, model).select("doc_id", (~in_train("doc_id")).alias("held_out"), "score", "predicted", "evidence", "terms")
