"""Near-duplicate documents by SimHash fingerprints under covering locality-sensitive hashing.

Fingerprint: majority bits of the XXH64 (seed 42) of every 4-word shingle.  Two fingerprints link when
they differ in at most ``RADIUS`` bits.  Each of the 64 positions carries a non-zero vector over GF(2)
with RADIUS + 1 coordinates; each non-zero vector v selects the positions with odd inner product as its
mask.  The vectors at RADIUS or fewer positions span too little to leave no v orthogonal to them all, so
some mask avoids every differing bit: each linked pair shares a masked value in at least one of the
2^(RADIUS+1) - 1 tables.

Scale: everything after hashing works on *distinct* fingerprints, so exact copies never meet.  A masked
value shared by more than ``SPLIT_OVER`` fingerprints is divided by a second covering family, whose
guarantee holds inside the bucket as well; a bucket of both levels leaves about 16 free bits, which bounds
it whatever the input.  Buckets give a spanning forest of their links, not all pairs, and components come
from alternating star contraction, whose steps are all aggregations and equi-joins.

Defined results: null or empty text has fingerprint 0 (linked like any other); null ids take part but
never name a component unless no other id is reachable (then null); repeated rows give a row each; an
empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

from array import array
from bisect import insort
from itertools import accumulate, islice

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import cut, freed, stored

RADIUS = 4
SHINGLE = 4
SPLIT_OVER = 512
#: Links that a task holds before it hands them on.
OUT_LINKS = 1 << 16
#: For groups by similarity: the radius that the masks cover; the distance of words' fingerprints up to which pairs that meet are
#: looked at; and the similarity of shingle sets that they then need.
COVER = 5
WIDE = 9
SIMILARITY = 0.8
#: Larger shingle sets are first compared by about so many of their hashes, and by all when that similarity is at most so much short.
SKETCH = 2048
SLACK = 0.05
#: Bins of a set's marks at most.
MARKS = 1 << 13
BITS = 64
#: Bins in which shingles are counted, to order them by rarity: a coarser count makes longer lists, not fewer links.
BINS = 1 << 18
#: Earlier shingles that a list knows of each of its sets, and what stands for a missing one.
EARLIER = 16
NONE = 2**32 - 1
#: Sets in a list beyond which it is divided by the masks.
LIST_OVER = 2048


def covering_masks(radius: int = RADIUS, family: int = 0, parts: int = 1) -> list[int]:
    """The masks of one of two families, as signed 64-bit integers.

    With several parts each position belongs to one; some part holds at most radius // parts of the differing
    bits, and its own masks, which select from it alone, cover those: fewer masks, of fewer bits each."""
    n = 2 ** (radius // parts + 1) - 1
    size = -(-BITS // parts)
    place = [(p % parts, p // parts * 11) if family == 0 else (p // size, p % size * 7) for p in range(BITS)]
    vectors = [(k, i % n + 1) for k, i in place]
    masks = [sum(1 << p for p, (k, m) in enumerate(vectors) if k == part and (m & v).bit_count() & 1) for part in range(parts) for v in range(1, n + 1)]
    return [m - (1 << BITS) if m >> (BITS - 1) else m for m in masks]


def fingerprint(text: bytes | None, shingle: int = SHINGLE) -> int:
    """Unsigned fingerprint of one UTF-8 text over shingles of ``shingle`` words."""
    words = (text or b"").lower().split()
    if not words:
        return 0
    joined = b" ".join(words)
    digest = xxhash.xxh64_intdigest
    if len(words) <= shingle:
        return digest(joined, 42)
    starts = list(accumulate((len(w) + 1 for w in words), initial=0))
    h = np.array([digest(joined[a : b - 1], 42) for a, b in zip(starts, starts[shingle:])], np.uint64)
    ones = np.zeros(BITS, np.int64)
    for at in range(0, len(h), 1 << 15):
        ones += np.unpackbits(h[at : at + (1 << 15)].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(ones * 2 > len(h), bitorder="little").view(np.uint64)[0])


def word_fingerprint(text: bytes | None) -> int:
    """Unsigned fingerprint of the set of a text's words.  Changing a word changes ``shingle`` shingles but at most two of
    the words, so near copies are much nearer here than by their shingles."""
    words = set((text or b"").lower().split())
    if not words:
        return 0
    digest = xxhash.xxh64_intdigest
    h = np.array([digest(w, 42) for w in words], np.uint64)
    ones = np.zeros(BITS, np.int64)
    for at in range(0, len(h), 1 << 15):
        ones += np.unpackbits(h[at : at + (1 << 15)].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(ones * 2 > len(h), bitorder="little").view(np.uint64)[0])


def with_fingerprint(docs: DataFrame, *keep: Column, text: str = "text", shingle: int = SHINGLE, node: bool = False) -> DataFrame:
    """The columns ``keep`` of each row, and ``fp``: its fingerprint as a signed long; with ``node`` that of its set of words, and
    a hash of its words in order, which tells texts of one fingerprint apart."""
    cols = docs.select(*keep, F.col(text).cast("binary").alias("_body"))
    more = ["fp", "node"] if node else ["fp"]

    def run(batches):
        for b in batches:
            texts = b.column(b.num_columns - 1).to_pylist()
            made = [np.array([word_fingerprint(t) if node else fingerprint(t, shingle) for t in texts], np.uint64).view(np.int64)]
            if node:
                made.append(np.array([xxhash.xxh64_intdigest(b" ".join((t or b"").lower().split()), 42) for t in texts], np.uint64).view(np.int64))
            yield pa.RecordBatch.from_arrays([*b.columns[:-1], *map(pa.array, made)], [*b.schema.names[:-1], *more])

    kinds = "".join(f"`{f.name}` {f.dataType.simpleString()}, " for f in cols.schema.fields[:-1])
    return cols.mapInArrow(run, kinds + ", ".join(f"{c} bigint" for c in more))


def _keys(fp: Column, masks: list[int], *within: Column) -> Column:
    """A row for each mask: its number and the hash of the masked value."""
    return F.posexplode(F.array(*(F.xxhash64(*within, F.lit(i), fp.bitwiseAND(F.lit(m))) for i, m in enumerate(masks))))


def spanning_links(members: np.ndarray, radius: int = RADIUS, beyond: int = -1) -> tuple[np.ndarray, np.ndarray]:
    """Links (a, b) that join exactly those members of a bucket that chains of links within it join; without those
    of ``beyond`` or fewer bits, which a pass at that radius has joined already."""
    rest = np.unique(members)
    a, b = [], []
    while len(rest) > 1:
        reached, rest = [rest[0]], rest[1:]
        while reached and len(rest):
            at = reached.pop()
            bits = np.bitwise_count((rest ^ at).view(np.uint64))
            near = bits <= radius
            if near.any():
                new = rest[near]
                told = new[bits[near] > beyond]
                a.append(np.full(len(told), at))
                b.append(told)
                reached.extend(new)
                rest = rest[~near]
    none = np.zeros(0, np.int64)
    return np.concatenate(a) if a else none, np.concatenate(b) if b else none


def _few_links(members: list[int], radius: int, beyond: int) -> list[tuple[int, int]]:
    """As spanning_links(), for a handful."""
    whole = 2**BITS - 1
    left, out = sorted(members), []
    while len(left) > 1:
        reached = [left.pop()]
        while reached and left:
            at = reached.pop()
            bits = {x: ((at ^ x) & whole).bit_count() for x in left}
            if near := [x for x in left if bits[x] <= radius]:
                out += [(at, x) for x in near if bits[x] > beyond]
                reached += near
                left = [x for x in left if bits[x] > radius]
    return out


def _keyed(rows: DataFrame, radius: int, split_over: int) -> DataFrame:
    """The columns of each row, ``key``, and ``mask`` (its number; null in split buckets): one row for each bucket that its
    ``fp`` shares with another row."""
    first = rows.select("*", _keys(F.col("fp"), covering_masks(radius, 0)).alias("mask", "key"))
    shared = cut(first.groupBy("key").agg(F.count("*").alias("n")).where("n > 1"))
    small = first.join(shared.where(F.col("n") <= split_over).select("key"), "key")
    large = first.join(shared.where(F.col("n") > split_over).select("key"), "key")
    large = large.select(*rows.columns, _keys(F.col("fp"), covering_masks(radius, 1), F.col("key")).alias("mask", "key"))
    return small.select("key", "mask", *rows.columns).union(large.select("key", F.lit(None).cast("int"), *rows.columns))


def links(fps: DataFrame, radius: int = RADIUS, split_over: int = SPLIT_OVER, cover: int | None = None, tiers: tuple[int, ...] = ()) -> DataFrame:
    """Rows (a, b): links between distinct fingerprints ``fp``, enough to span every component, at ``radius`` and
    at each smaller radius in ``tiers``.  With a ``cover`` below the radius, of the wider pairs only those that meet."""
    buckets = _keyed(fps.select("fp"), radius if cover is None else cover, split_over).groupBy("key").agg(F.collect_list("fp").alias("fps")).where(F.size("fps") > 1)

    passes = list(zip((*tiers, radius), (-1, *tiers)))

    def run(batches):
        a, b = array("q"), array("q")

        def told():
            out = pa.RecordBatch.from_arrays([pa.array(np.array(x, np.int64)) for x in (a, b)], ["a", "b"])
            del a[:], b[:]
            return out

        for batch in batches:
            column = batch.column(0)
            flat, ends = column.values.to_numpy(), column.offsets.to_numpy()
            for lo, hi in zip(ends[:-1].tolist(), ends[1:].tolist()):
                for r, beyond in passes:
                    if hi - lo <= 12:
                        for x, y in _few_links(flat[lo:hi].tolist(), r, beyond):
                            a.append(x)
                            b.append(y)
                    else:
                        x, y = spanning_links(flat[lo:hi], r, beyond)
                        a.frombytes(x.tobytes())
                        b.frombytes(y.tobytes())
                if len(a) >= OUT_LINKS:
                    yield told()
        yield told()

    found = buckets.select("fps").mapInArrow(run, "a bigint, b bigint")
    return found.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()


def open_nodes(nodes: DataFrame, radius: int, cover: int, split_over: int = SPLIT_OVER) -> DataFrame:
    """Rows (node): of the rows (node, fp, root) those whose fingerprint meets one of another root within the radius, some of them
    more than once."""
    keyed = _keyed(nodes.select("fp", "node", "root"), cover, split_over)
    sides = (F.collect_list(c).alias(c) for c in ("fp", "node", "root"))
    buckets = keyed.groupBy("key").agg(*sides, F.min("root").alias("lo"), F.max("root").alias("hi")).where("lo <> hi")

    def run(batches):
        for b in batches:
            ends = b.column(0).offsets.to_numpy().tolist()
            fps, nodes, roots = (b.column(i).values.to_numpy() for i in range(3))
            wanted = np.zeros(len(fps), bool)
            for lo, hi in zip(ends[:-1], ends[1:]):
                for i in range(lo, hi - 1):
                    near = i + 1 + np.flatnonzero((roots[i + 1 : hi] != roots[i]) & (np.bitwise_count((fps[i + 1 : hi] ^ fps[i]).view(np.uint64)) <= radius))
                    wanted[near] = True
                    wanted[i] |= len(near) > 0
            yield pa.RecordBatch.from_arrays([pa.array(np.unique(nodes[wanted]))], ["node"])

    return buckets.select("fp", "node", "root").mapInArrow(run, "node bigint")


def _commonness(sets: DataFrame) -> np.ndarray:
    """For each of BINS bins of hashes about how often they occur in the rows of _shingle_sets(), on a scale of logarithms."""

    def run(batches):
        n = np.zeros(BINS, np.int64)
        for b in batches:
            ends = b.column(2).offsets.to_numpy()
            flat = b.column(2).values.to_numpy()[ends[0] : ends[-1]].view(np.uint32)
            n += np.bincount(flat & np.uint32(BINS - 1), minlength=BINS)
        at = np.flatnonzero(n)
        yield pa.RecordBatch.from_arrays([pa.array(at.astype(np.int32)), pa.array(n[at])], ["bin", "n"])

    found = sets.mapInArrow(run, "bin int, n bigint").groupBy("bin").agg(F.sum("n").alias("n")).toArrow()
    out = np.zeros(BINS)
    out[found.column("bin").to_numpy()] = found.column("n").to_numpy()
    return np.round(6 * np.log2(np.maximum(out, 1))).astype(np.uint8)


def rare_first(s: np.ndarray, common: np.ndarray, similarity: float) -> np.ndarray:
    """So many of a set's hashes, from the rarest on, that any set which is similar enough has one of them among its own: both lack
    few enough of the other's for that, whatever the order is, if it is the same for all sets."""
    least = int(np.ceil(similarity * len(s) - 1e-9))
    return s[np.lexsort((s, common[s & np.uint32(len(common) - 1)]))][: len(s) - least + 1]


def _earlier(rare: np.ndarray) -> np.ndarray:
    """For each hash of rare_first() the EARLIER least of those before it (any hash in place of missing ones is NONE, which is left
    out of sets of them)."""
    out, held = np.full((len(rare), EARLIER), NONE, np.uint32), []
    for i, h in enumerate(rare.tolist()):
        out[i, : len(held)] = held
        if h != NONE and (len(held) < EARLIER or h < held[-1]):
            insort(held, h)
            del held[EARLIER:]
    return out


def _places(sets: DataFrame, similarity: float) -> DataFrame:
    """Rows (shingle, node, fp, root, n, early) of rows (node, fp, root, n, s): one for each hash of rare_first()."""
    common = _commonness(sets.select("node", "n", "s"))
    names = ["shingle", "node", "fp", "root", "n", "early"]

    def run(batches):
        for b in batches:
            flat, ends = b.column(4).values.to_numpy().view(np.uint32), b.column(4).offsets.to_numpy()
            at = 0
            while at < b.num_rows:
                rare, early, first = [], [], at
                while at < b.num_rows and sum(map(len, rare)) < OUT_LINKS:
                    rare.append(rare_first(flat[ends[at] : ends[at + 1]], common, similarity))
                    early += [x.tobytes() for x in _earlier(rare[-1])]
                    at += 1
                times = [len(x) for x in rare]
                columns = [pa.array(np.repeat(b.column(i).slice(first, at - first).to_numpy(), times)) for i in range(4)]
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(rare).view(np.int32)), *columns, pa.array(early, pa.binary())], names)

    return sets.select("node", "fp", "root", "n", "s").mapInArrow(run, "shingle int, node bigint, fp bigint, root bigint, n int, early binary")


def open_members(sets: DataFrame, similarity: float, radius: int = WIDE, cover: int = COVER, list_over: int = LIST_OVER) -> DataFrame:
    """Rows (key, node, fp, root, n, early), from rows (node, fp, root, n, s): the sets by the rare shingles that they share, of each
    list those that have a pair told there.  Lists of over ``list_over`` sets are divided by the masks, under which pairs meet."""
    masks = np.array(covering_masks(cover), np.int64)
    places = cut(_places(sets, similarity))
    lists = cut(places.groupBy("shingle").agg(F.count("*").alias("m"), F.min("root").alias("lo"), F.max("root").alias("hi")).where("lo <> hi"))
    columns = ["node", "fp", "root", "n", "early"]
    small = places.join(lists.where(F.col("m") <= list_over).select("shingle"), "shingle").select(F.col("shingle").cast("long").alias("key"), *columns)
    large = places.join(lists.where(F.col("m") > list_over).select("shingle"), "shingle").select(_keys(F.col("fp"), covering_masks(cover, 0), F.col("shingle")).alias("mask", "key"), *columns)

    def run(batches):
        for key, held in _held(batches, lambda b: zip(*(b.column(i).to_pylist() for i in range(1, 6)))):
            nodes, fps, roots, sizes, early = _columns(held)
            wanted = np.zeros(len(nodes), bool)
            for i in range(len(nodes) - 1):
                near = _told(fps, early, roots, sizes, i, masks, radius, similarity)
                wanted[near] = True
                wanted[i] |= len(near) > 0
            yield from _rows(key, nodes, fps, roots, sizes, early, np.flatnonzero(wanted))

    both = small.union(large.select("key", *columns))
    return both.repartition("key").sortWithinPartitions("key").mapInArrow(_batched(run), MEMBER)


#: What open_members() and may_link() tell.
MEMBER = "key bigint, node bigint, fp bigint, root bigint, n int, early binary"


def _columns(held: list[tuple]) -> list:
    """The columns of a list's rows (node, fp, root, n, early, ...) in the order of the nodes."""
    nodes, fps, roots, sizes, early, *more = zip(*held)
    at = np.argsort(np.array(nodes, np.int64), kind="stable")
    told = np.frombuffer(b"".join(early), np.uint32).reshape(-1, EARLIER)[at]
    return [*(np.array(x, np.int64)[at] for x in (nodes, fps, roots, sizes)), told, *([x[k] for k in at] for x in more)]


def _rows(key: int, nodes: np.ndarray, fps: np.ndarray, roots: np.ndarray, sizes: np.ndarray, early: np.ndarray, at: np.ndarray):
    return ((key, int(nodes[i]), int(fps[i]), int(roots[i]), int(sizes[i]), early[i].tobytes()) for i in at)


def _batched(rows):
    """Batches of MEMBER from the rows that ``rows`` makes."""
    kinds = {"key": pa.int64(), "node": pa.int64(), "fp": pa.int64(), "root": pa.int64(), "n": pa.int32(), "early": pa.binary()}

    def run(batches):
        made = rows(batches)
        while some := list(islice(made, OUT_LINKS)):
            yield pa.RecordBatch.from_arrays([pa.array(x, k) for x, k in zip(zip(*some), kinds.values())], list(kinds))

    return run


def _told(fps: np.ndarray, early: np.ndarray, roots: np.ndarray, sizes: np.ndarray, i: int, masks: np.ndarray, radius: int, similarity: float) -> np.ndarray:
    """Those members behind the i-th of a list whose pairs with it are told here: of another root, of sizes that allow the similarity,
    within the radius and under some mask together, and not known to share an earlier shingle, where they are told as well."""
    differ = fps[i + 1 :] ^ fps[i]
    near = np.flatnonzero((roots[i + 1 :] != roots[i]) & (np.bitwise_count(differ.view(np.uint64)) <= radius))
    near = near[((differ[near][:, None] & masks) == 0).any(axis=1)] + i + 1
    near = near[np.minimum(sizes[near], sizes[i]) >= similarity * np.maximum(sizes[near], sizes[i]) - 1e-9]
    own = early[i][early[i] != NONE]
    if len(own) and len(near):
        near = near[~(early[near][:, :, None] == own).any(axis=(1, 2))]
    return near


def _bucket_links(nodes: np.ndarray, fps: np.ndarray, roots: np.ndarray, sizes: np.ndarray, early: np.ndarray, sets: list[np.ndarray], masks: np.ndarray, radius: int, similarity: float):
    """Links (a, b, sure) of a list's pairs told there: of those compared by whole sets enough to span what they join; of those
    compared by samples all that may be similar enough, not sure."""
    whole = np.array([len(x) for x in sets]) == sizes
    label = roots.copy()
    for i in range(len(nodes) - 1):
        near = _told(fps, early, label, sizes, i, masks, radius, similarity)
        sure = near[whole[near] & whole[i]]
        if len(sure):
            many = np.concatenate([sets[j] for j in sure])
            place = np.minimum(np.searchsorted(sets[i], many), len(sets[i]) - 1)
            shared = np.add.reduceat((sets[i][place] == many).astype(np.int64), np.r_[0, np.cumsum(sizes[sure])[:-1]])
            like = sure[shared >= similarity * (sizes[sure] + sizes[i] - shared)]
            for j in like:
                if label[j] != label[i]:
                    label[label == label[j]] = label[i]
                    yield nodes[i], nodes[j], True
        for j in near[~(whole[near] & whole[i])]:
            least = _sampled_below(max(int(sizes[i]), int(sizes[j])))
            x, y = (v[: np.searchsorted(v, least)] for v in (sets[i], sets[j]))
            shared = len(np.intersect1d(x, y, assume_unique=True))
            if shared >= (similarity - SLACK) * (len(x) + len(y) - shared):
                yield nodes[i], nodes[j], False


def _held(batches, take):
    """Of rows (key, ...), sorted by that, the parts (key, rows) that are whole lists; ``take`` makes the rows of a batch."""
    held: list[tuple] = []
    last = None
    for b in batches:
        for at, row in zip(b.column(0).to_pylist(), take(b)):
            if held and last != at:
                yield last, held
                held = []
            last = at
            held.append(row)
    if held:
        yield last, held


def _marks(sets: DataFrame) -> DataFrame:
    """Rows (node, n, marks) of _shingle_sets(): which of 2^k bins, about four a hash, hold one."""

    def run(batches):
        for b in batches:
            flat, ends = b.column(2).values.to_numpy().view(np.uint32), b.column(2).offsets.to_numpy()
            out = []
            for i, n in enumerate(b.column(1).to_pylist()):
                bins = np.zeros(min(MARKS, 64 << max(0, (n - 1) // 16).bit_length()), np.uint8)
                bins[flat[ends[i] : ends[i + 1]] & np.uint32(len(bins) - 1)] = 1
                out.append(np.packbits(bins, bitorder="little").tobytes())
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(out, pa.binary())], ["node", "n", "marks"])

    return sets.mapInArrow(run, "node bigint, n int, marks binary")


def most_shared(sizes: np.ndarray, marks: list[np.ndarray], i: int, near: np.ndarray) -> np.ndarray:
    """How many hashes the i-th set shares with others at most: a bin that only one of two sets has holds a hash that the other lacks."""
    out = np.zeros(len(near), np.int64)
    lengths = np.array([len(marks[j]) for j in near])
    for m in np.unique(lengths):
        at, least = np.flatnonzero(lengths == m), min(int(m), len(marks[i]))
        rows = np.bitwise_or.reduce(np.stack([marks[j] for j in near[at]]).reshape(len(at), -1, least), axis=1)
        own = np.bitwise_or.reduce(marks[i].reshape(-1, least), axis=0)
        lacks = [np.bitwise_count(x).sum(axis=1, dtype=np.int64) for x in (own & ~rows, rows & ~own)]
        out[at] = np.minimum(sizes[i] - lacks[0], sizes[near[at]] - lacks[1])
    return out


def may_link(members: DataFrame, marks: DataFrame, radius: int, cover: int, similarity: float) -> DataFrame:
    """Those rows of open_members() that have a pair told there which may be similar enough by most_shared(); a pair that goes
    surely isn't.  Marks take about an eighth of the bytes of sets."""
    masks = np.array(covering_masks(cover), np.int64)

    def run(batches):
        for key, held in _held(batches, lambda b: zip(*(b.column(i).to_pylist() for i in range(1, 7)))):
            nodes, fps, roots, sizes, early, marks = _columns(held)
            marks = [np.frombuffer(x, np.uint8) for x in marks]
            wanted = np.zeros(len(nodes), bool)
            for i in range(len(nodes) - 1):
                near = _told(fps, early, roots, sizes, i, masks, radius, similarity)
                if len(near):
                    most = most_shared(sizes, marks, i, near)
                    near = near[most >= similarity * (sizes[near] + sizes[i] - most)]
                    wanted[near] = True
                    wanted[i] |= len(near) > 0
            yield from _rows(key, nodes, fps, roots, sizes, early, np.flatnonzero(wanted))

    rows = members.join(marks.drop("n"), "node").select("key", "node", "fp", "root", "n", "early", "marks")
    return rows.repartition("key").sortWithinPartitions("key").mapInArrow(_batched(run), MEMBER)


def links_within(members: DataFrame, sets: DataFrame, radius: int, cover: int, similarity: float) -> DataFrame:
    """Rows (a, b, sure), a < b, from open_members() and the sampled shingle sets (node, n, s).  Sets travel once a list, not
    once a pair, and a task holds one list."""
    masks = np.array(covering_masks(cover), np.int64)

    def take(b):
        columns = [b.column(i).to_pylist() for i in range(1, 6)]
        flat, ends = b.column(6).values.to_numpy().view(np.uint32), b.column(6).offsets.to_numpy()
        return ((*row, flat[ends[i] : ends[i + 1]].copy()) for i, row in enumerate(zip(*columns)))

    def run(batches):
        for _, held in _held(batches, take):
            nodes, fps, roots, sizes, early, found = _columns(held)
            out = [*_bucket_links(nodes, fps, roots, sizes, early, found, masks, radius, similarity)]
            pairs = [np.array(x, np.int64) for x in zip(*((min(a, b), max(a, b)) for a, b, _ in out))] if out else [np.zeros(0, np.int64)] * 2
            yield pa.RecordBatch.from_arrays([*map(pa.array, pairs), pa.array([s for *_, s in out], pa.bool_())], ["a", "b", "sure"])

    rows = members.join(sets.select("node", "s"), "node").select("key", "node", "fp", "root", "n", "early", "s")
    return rows.repartition("key").sortWithinPartitions("key").mapInArrow(run, "a bigint, b bigint, sure boolean").distinct()


def components(edges: DataFrame) -> DataFrame:
    """Rows (node, root) for each node of the undirected edges (a, b): root is the least node reachable."""
    now = cut(edges.where("a <> b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct())
    before = None
    while True:
        state = now.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if tuple(state) == before or not state[0]:
            break
        before = tuple(state)
        both = now.union(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.join(least, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        low = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(low, "u").select(F.explode(F.array(F.struct("u", F.col("m").alias("v")), F.struct(F.col("v").alias("u"), F.col("m").alias("v")))).alias("e"))
        now = cut(small.select("e.*").where("u <> v").distinct())
    return now.select(F.col("u").alias("node"), F.col("v").alias("root")).union(now.select("v", "v").distinct())


def _component_of(fps: DataFrame, radius: int, split_over: int) -> DataFrame:
    """Rows (fp, component_id) for distinct fingerprints, from rows (doc_id, fp).

    A fingerprint's node is named by its least doc_id first, so a component's least node tells the least doc_id of all:
    nothing is joined by component, however large one is."""
    node = F.struct(F.col("least_id").isNull().alias("none"), F.col("least_id").alias("id"), F.col("fp").alias("fp"))
    each = cut(fps.groupBy("fp").agg(F.min("doc_id").alias("least_id")).select("fp", node.alias("node")))
    name = lambda c: each.select(F.col("fp").alias(f"{c}_fp"), F.col("node").alias(c))
    found = links(each.select("fp"), radius, split_over).select(F.col("a").alias("a_fp"), F.col("b").alias("b_fp"))
    roots = components(found.join(name("a"), "a_fp").join(name("b"), "b_fp").select("a", "b"))
    linked = each.join(roots.select(F.col("node.fp").alias("fp"), "root"), "fp", "left")
    return cut(linked.select("fp", F.coalesce("root.id", "node.id").alias("component_id")))


def near_duplicates(docs: DataFrame, radius: int = RADIUS, split_over: int = SPLIT_OVER, shingle: int = SHINGLE) -> DataFrame:
    """One row per document: doc_id, fingerprint (16 hexadecimal digits), component_id."""
    fps = cut(with_fingerprint(docs, F.col("doc_id").cast("long").alias("doc_id"), shingle=shingle))
    named = _component_of(fps, radius, split_over)
    return fps.join(named, "fp").select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def _sampled_below(size: int, sketch: int = SKETCH) -> int:
    """The hash below which a set of that size is sampled."""
    return 1 << 32 if size <= sketch else (sketch << 32) // size


def _shingle_sets(texts: DataFrame, shingle: int) -> DataFrame:
    """Rows (node, n, s): number and, in order as unsigned, 32-bit hashes of the distinct shingles of rows (node, body)."""

    def run(batches):
        for b in batches:
            out = []
            for t in b.column(1).to_pylist():
                w = (t or b"").lower().split()
                out.append(np.unique(np.array([xxhash.xxh32_intdigest(b" ".join(w[i : i + shingle]), 42) for i in range(max(1, len(w) - shingle + 1))], np.uint32)).view(np.int32))
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([len(x) for x in out], pa.int32()), pa.array(out, pa.list_(pa.int32()))], ["node", "n", "s"])

    return texts.select("node", "body").mapInArrow(run, "node bigint, n int, s array<int>")


def _sketches(sets: DataFrame) -> DataFrame:
    """Rows (node, n, s) of _shingle_sets(), large sets sampled."""

    def run(batches):
        for b in batches:
            sizes = b.column(1).to_pylist()
            flat, ends = b.column(2).values.to_numpy(), b.column(2).offsets.to_numpy()
            out = []
            for i, n in enumerate(sizes):
                s = flat[ends[i] : ends[i + 1]]
                out.append(s[: np.searchsorted(s.view(np.uint32), _sampled_below(n))])
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(out, pa.list_(pa.int32()))], ["node", "n", "s"])

    return sets.mapInArrow(run, sets.schema)


def _similar(pairs: DataFrame, sets: DataFrame, similarity: float) -> DataFrame:
    """Those pairs (a, b) of nodes whose shingle sets have at least that Jaccard similarity."""
    both = pairs.join(sets.select(F.col("node").alias("a"), F.col("s").alias("x")), "a").join(sets.select(F.col("node").alias("b"), F.col("s").alias("y")), "b")
    shared = F.size(F.array_intersect("x", "y"))
    return both.where(shared >= similarity * (F.size("x") + F.size("y") - shared)).select("a", "b")


def groups(docs: DataFrame, shingle: int, similarity: float, radius: int = RADIUS, wide: int = WIDE, split_over: int = SPLIT_OVER, cover: int = COVER) -> DataFrame:
    """Rows (node, fp, first, root) for distinct texts: the row that stands for it, as a struct whose order
    prefers the least doc_id (then the least key, a hash of id and text), and the near-duplicate group.

    Two texts are compared when the fingerprints of their sets of words meet under the masks (all pairs within ``cover`` bits
    do, of wider ones many) and differ in at most ``wide`` bits; they link when their shingle sets are similar enough;
    groups are the components of all such links.  Two rounds ask a few pairs that tell much:
    for each fingerprint one neighbour within ``radius``, then of the spanning links one for each two groups so far.
    The last round takes all texts that meet one of another group, and asks every pair that meets of groups still apart, where they
    share one of their rarest shingles (rare_first()), as all that are similar enough do, so no link is missed: first by marks, which
    leave out only pairs that can't be similar enough, then the rest by their shingle sets; a list tells only links that join."""
    key = _row_key()
    rows = with_fingerprint(docs, key.alias("key"), F.col("doc_id").cast("long").alias("doc_id"), shingle=shingle, node=True)
    each = cut(rows.groupBy("fp", "node").agg(F.min(F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "key")).alias("first")))
    body = docs.select(key.alias("key"), F.col("text").cast("binary").alias("body"))

    def sets_of(nodes: DataFrame) -> DataFrame:
        wanted = nodes.distinct().join(each, "node").select("node", "first.key")
        texts = body.join(wanted, "key").groupBy("node").agg(F.first("body").alias("body"))
        return stored(_shingle_sets(texts, shingle), "shingles")

    def linked(pairs: DataFrame) -> DataFrame:
        return cut(_similar(pairs, sets_of(pairs.select(F.explode(F.array("a", "b")).alias("node"))), similarity))

    def rooted(found: DataFrame) -> DataFrame:
        roots = components(found).withColumnRenamed("node", "of")
        return cut(each.join(roots, F.col("node") == F.col("of"), "left").select("fp", "node", "first", F.coalesce("root", "node").alias("root")))

    stands = cut(each.groupBy("fp").agg(F.min("node").alias("node")))
    name = lambda c: stands.select(F.col("fp").alias(c), F.col("node").alias(f"n{c}"))
    edges = links(stands.select("fp"), wide, split_over, cover, (radius,)).withColumn("bits", F.bit_count(F.col("a").bitwiseXOR(F.col("b"))))
    edges = cut(edges.join(name("a"), "a").join(name("b"), "b").select(F.least("na", "nb").alias("a"), F.greatest("na", "nb").alias("b"), "bits"))
    freed(docs.sparkSession)
    same = each.join(stands.withColumnRenamed("node", "a"), "fp").where("node <> a").select("a", F.col("node").alias("b"))
    close = edges.where(F.col("bits") <= radius).groupBy("b").agg(F.min_by("a", F.struct(F.xxhash64("a", "b"), "a")).alias("a")).select("a", "b")
    asked = cut(close.union(same))
    found = linked(asked)
    now = rooted(found)
    of = lambda c: now.select(F.col("node").alias(c), F.col("root").alias(f"r{c}"))
    between = edges.join(of("a"), "a").join(of("b"), "b").where("ra <> rb").join(asked, ["a", "b"], "left_anti")
    second = cut(between.groupBy(F.least("ra", "rb"), F.greatest("ra", "rb")).agg(F.min(F.struct("a", "b")).alias("e")).select("e.*"))
    found = found.union(linked(second))
    freed(docs.sparkSession)
    now = rooted(found)
    nodes = cut(open_nodes(now, wide, cover, split_over).distinct())
    freed(docs.sparkSession)
    sets = sets_of(nodes)
    members = cut(open_members(now.select("node", "fp", "root").join(sets, "node"), similarity, wide, cover))
    freed(docs.sparkSession)
    members = cut(may_link(members, _marks(sets), wide, cover, similarity))
    freed(docs.sparkSession)
    told = cut(links_within(members, _sketches(sets), wide, cover, similarity))
    found = found.union(told.where("sure").select("a", "b"))
    unsure = told.where("not sure").select("a", "b")
    return rooted(found if unsure.isEmpty() else found.union(linked(unsure)))


def _row_key() -> Column:
    return F.xxhash64("doc_id", "text")


def keep_one(docs: DataFrame, shingle: int = SHINGLE, similarity: float = SIMILARITY) -> DataFrame:
    """The rows of ``docs`` without near duplicates: of each group the row with the least doc_id stays (nulls
    last; among repeated ids the least hash of id and text, then any of equal rows)."""
    stays = cut(groups(docs, shingle, similarity).groupBy("root").agg(F.min("first").alias("x")).select("x.key"))
    rows = docs.select(F.struct("*").alias("row"), _row_key().alias("key")).join(stays, "key", "left_semi")
    place = F.row_number().over(Window.partitionBy("key").orderBy("key"))
    return rows.withColumn("place", place).where("place = 1").select("row.*")
