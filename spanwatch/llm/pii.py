"""Personal data: fixed base patterns, and unseen identifiers found from the contexts of known ones.

Base spans of four kinds are seeds; key-like hexadecimal strings are the seeds of a fifth kind, secrets, which has no
base spans.  The tokens (words and single marks) around a seed induce lexical patterns: one, two or three tokens before it,
the token before with the token after, and the classes of two tokens before and one after.  Every text also yields
candidates, strings of a looser form of each kind that no base span covers, with the same contexts.  Patterns and instances
(the distinct strings) make a bipartite graph that is scored in rounds: a pattern is worth the summed scores of its
instances over everything seen in its place, plain words too; an instance is as certain as one of its
patterns is right.  Instances of high-confidence patterns become spans wherever candidates show them.

Scale: the texts are read once for spans and contexts, and once more only if some pattern has enough seeds,
to count what else stands in its place; those counts pass a filter of fixed size before they are shuffled.
Graph steps are aggregations (partial before the shuffle) and equi-joins over distinct edges.

Defined results: null or empty text has no spans; repeated rows give a row each; null ids stay null; an
empty table gives no rows; further columns are ignored by extract() and kept by redact().  Spans are in
code points, end exclusive, ordered by start, then kind; added spans never overlap base spans or each
other (earliest start, then longest, then kind order wins).
"""

from __future__ import annotations

import hashlib
import re
from bisect import bisect_left, bisect_right
from collections import Counter

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut, stored

KINDS = ("email", "ip", "card", "phone", "secret")
#: Kinds that have base spans; the last one is only ever discovered.
BASE = 4
#: Distinct seeds that a pattern needs; score from which patterns and instances are trusted; rounds of scoring.
MIN_SEEDS = 3
CONFIDENCE = 0.8
ROUNDS = 3
#: Bits of the filter of context hashes; tokens counted together; tokens whose hashes a worker keeps.
FILTER_BITS = 20
TOGETHER = 1 << 17
CACHE = 100_000

_LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
_DOMAIN = re.compile(r"[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)+")
_DIGIT = re.compile(r"[0-9]")
_IP = re.compile(r"(?<![0-9])[0-9]++(?:\.[0-9]++){3}")
_CARD = re.compile(r"[0-9](?:[ -]?[0-9])+")
_PHONE = re.compile(r"\+[0-9][ ().0-9-]+[0-9]")
_HINT = re.compile(r"@|[\[({]at[\])}]")
#: Looser forms: what may be an identifier of the kind if its context says so.
_LOOSE = (
    ("email", re.compile(r"(?<![A-Za-z0-9._%+-])[A-Za-z0-9._%+-]++(?:@| ?[\[({]at[\])}] ?)[A-Za-z0-9-]++(?:(?:\.| ?[\[({]dot[\])}] ?)[A-Za-z0-9-]++)*+")),
    ("ip", re.compile(r"(?<![0-9A-Fa-f.:])(?:[0-9]{1,3}(?:[.,:-][0-9]{1,3}){3}|[0-9A-Fa-f]{1,4}(?::[0-9A-Fa-f]{0,4}){3,7})(?![0-9A-Fa-f:])")),
    ("card", re.compile(r"(?<![0-9A-Za-z])[0-9](?:[ ./_-]?[0-9]){11,18}(?![0-9A-Za-z])")),
    ("phone", re.compile(r"(?<![0-9A-Za-z+])\(?[0-9](?:[ ().-]{0,2}[0-9]){6,14}(?![0-9A-Za-z])")),
    ("secret", re.compile(r"(?<![A-Za-z0-9_+/-])[A-Za-z0-9_+/-]{16,}+")),
)
_KEY = re.compile(r"[0-9a-f]{32}|[0-9a-f]{40}|[0-9a-f]{64}")
_LETTER = re.compile(r"[A-Za-z]")
_TOKEN = re.compile(r"[^\W_]+|[^\w\s]|_")


def _digits(s: str) -> str:
    return "".join(c for c in s if "0" <= c <= "9")


def luhn(digits: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = ord(c) - 48
        total += d if i % 2 == 0 else d * 2 - 9 * (d > 4)
    return total % 10 == 0


def _emails(t: str) -> list[tuple[int, int]]:
    out, end, at = [], 0, t.find("@")
    while at >= 0:
        s = at
        while s > end and t[s - 1] in _LOCAL:
            s -= 1
        if s < at and (m := _DOMAIN.match(t, at + 1)):
            out.append((s, end := m.end()))
        at = t.find("@", max(at + 1, end))
    return out


def base_spans(t: str) -> list[tuple[int, int, int]]:
    """Spans (start, kind number, end) of the base patterns, in order."""
    out = [(s, 0, e) for s, e in _emails(t)] if "@" in t else []
    if _DIGIT.search(t):
        if "." in t:
            out += [(m.start(), 1, m.end()) for m in _IP.finditer(t) if all(len(p.lstrip("0")) <= 3 and int(p.lstrip("0") or 0) <= 255 for p in m[0].split("."))]
        out += [(m.start(), 2, m.end()) for m in _CARD.finditer(t) if m.end() - m.start() >= 14 and 14 <= len(d := _digits(m[0])) <= 19 and luhn(d)]
        if "+" in t:
            out += [(m.start(), 3, m.end()) for m in _PHONE.finditer(t) if 10 <= len(_digits(m[0])) <= 15]
    return sorted(out)


def candidates(t: str, taken: list[tuple[int, int, int]]) -> list[tuple[int, int, int]]:
    """Spans of looser forms that no base span touches."""
    out = []
    digits = _DIGIT.search(t)
    for k, (kind, form) in enumerate(_LOOSE):
        if _HINT.search(t) if kind == "email" else digits:
            out += [(m.start(), k, m.end()) for m in form.finditer(t) if kind != "secret" or _DIGIT.search(m[0]) and _LETTER.search(m[0])]
    if not taken or not out:
        return out
    reach = np.maximum.accumulate([e for _, _, e in taken])
    starts = np.array([s for s, _, _ in taken])
    return [x for x in out if not (n := int(np.searchsorted(starts, x[2]))) or reach[n - 1] <= x[0]]


def is_key(found: str) -> bool:
    """A seed of the kind of secrets: hexadecimal, of the length of a common digest, with digits and letters."""
    return _KEY.fullmatch(found) is not None and _LETTER.search(found) is not None and _DIGIT.search(found) is not None


def token_class(token: str) -> str:
    return "a" if token.isalpha() else "0" if token.isdigit() else "x" if token.isalnum() else token


#: Lexical patterns: tag, the places of their tokens relative to the instance, and whether they take tokens or classes.
_PATTERNS = (("1", (-1,), False), ("2", (-2, -1), False), ("3", (-3, -2, -1), False), ("b", (-1, 1), False), ("c", (-2, -1, 1), True))
_BEGIN, _END = "^", "$"


class Contexts:
    """Lexical patterns of places in one text."""

    def __init__(self, t: str):
        found = list(_TOKEN.finditer(t))
        self.tokens = [m[0].lower() for m in found]
        self.starts, self.ends = [m.start() for m in found], [m.end() for m in found]

    def of(self, s: int, e: int) -> list[str]:
        before, after = bisect_right(self.ends, s), bisect_left(self.starts, e)
        take = lambda i: self.tokens[before + i] if i < 0 and before + i >= 0 else _BEGIN if i < 0 else self.tokens[after] if after < len(self.tokens) else _END
        return [" ".join([tag, *(token_class(take(i)) if classes else take(i) for i in places)]) for tag, places, classes in _PATTERNS]


def _hash(token: str) -> int:
    return xxhash.xxh64_intdigest(token.encode("utf-8", "surrogatepass"))


_MIX = np.array([0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0xD6E8FEB86659FD93], np.uint64)


def _mixed(tag: str, hashes: list[np.ndarray]) -> np.ndarray:
    """Hashes of patterns from those of their tokens."""
    out = np.full(len(hashes[0]), np.uint64(ord(tag) * int(_MIX[3]) % 2**64))
    for h, m in zip(hashes, _MIX):
        out = (out ^ h) * m
        out ^= out >> np.uint64(29)
    return out


def _slots(mixed: np.ndarray) -> np.ndarray:
    return (mixed >> np.uint64(64 - FILTER_BITS)).astype(np.int64)


def slot(pattern: str) -> int:
    tag, *tokens = pattern.split(" ")
    return int(_slots(_mixed(tag, [np.array([_hash(x)], np.uint64) for x in tokens]))[0])


def _name(spans: list[tuple[int, int, int]]) -> str:
    return ",".join(f"{KINDS[k]}:{s}:{e}" for s, k, e in spans)


_SEEN = "key bigint, doc_id bigint, base array<struct<s:int,k:int,e:int>>, seen array<struct<k:int,s:int,e:int,instance:string,seed:boolean,patterns:array<string>>>"


def _scan(docs: DataFrame) -> DataFrame:
    """A row per document: its key, base spans, and every seed and candidate with its patterns."""
    kind = pa.struct([("k", pa.int32()), ("s", pa.int32()), ("e", pa.int32()), ("instance", pa.string()), ("seed", pa.bool_()), ("patterns", pa.list_(pa.string()))])
    span = pa.struct([("s", pa.int32()), ("k", pa.int32()), ("e", pa.int32())])

    def run(batches):
        for b in batches:
            base, seen = [], []
            for t in b.column(2).to_pylist():
                own = base_spans(t) if t else []
                rest = candidates(t, own) if t else []
                base.append([{"s": s, "k": k, "e": e} for s, k, e in own])
                around = Contexts(t) if own or rest else None
                seen.append([{"k": k, "s": s, "e": e, "instance": t[s:e].lower(), "seed": seed or k >= BASE and is_key(t[s:e]), "patterns": around.of(s, e)} for spans, seed in ((own, True), (rest, False)) for s, k, e in spans])
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(base, pa.list_(span)), pa.array(seen, pa.list_(kind))], ["key", "doc_id", "base", "seen"])

    return docs.select(_key().alias("key"), F.col("doc_id").cast("long"), "text").mapInArrow(run, _SEEN)


def _key():
    return F.xxhash64("doc_id", "text")


class Places:
    """Counts, for wanted patterns (a filter of their hashes), of the places where their tokens stand around anything."""

    def __init__(self, wanted: np.ndarray):
        self.wanted = wanted
        self.known: dict[str, tuple[int, int]] = {}

    def _hashes(self, token: str) -> tuple[int, int]:
        got = self.known.get(token)
        if got is None:
            if len(self.known) > CACHE:
                self.known.clear()
            low = token.lower()
            got = self.known[token] = _hash(low), _hash(token_class(low))
        return got

    def count(self, texts: list[list[str]]) -> Counter:
        """``texts``: tokens of each."""
        stream: list[str] = []
        inside: list[tuple[int, int]] = []
        for tokens in texts:
            stream += [_BEGIN] * 3
            inside.append((len(stream), len(stream) + len(tokens)))
            stream += tokens
            stream.append(_END)
        if not stream:
            return Counter()
        both = np.array([self._hashes(x) for x in stream], np.uint64)
        at = np.concatenate([np.arange(a, z) for a, z in inside])
        found: Counter = Counter()
        for tag, places, classes in _PATTERNS:
            h = both[:, int(classes)]
            mixed = _mixed(tag, [h[at + i] for i in places])
            hit = np.flatnonzero(self.wanted[_slots(mixed)])
            _, first, times = np.unique(mixed[hit], return_index=True, return_counts=True)
            for i, n in zip(at[hit[first]].tolist(), times.tolist()):
                words = [stream[i + d].lower() for d in places]
                found[" ".join([tag, *(map(token_class, words) if classes else words)])] += n
        return found


def _others(docs: DataFrame, patterns: DataFrame) -> DataFrame:
    """Rows (pattern, places): how often the tokens of each pattern occur around anything."""
    slots = patterns.select("pattern").mapInArrow(lambda bs: (pa.RecordBatch.from_arrays([pa.array([slot(p) for p in b.column(0).to_pylist()], pa.int32())], ["slot"]) for b in bs), "slot int").distinct()
    mask = np.zeros(1 << FILTER_BITS, bool)
    for r in slots.toLocalIterator():
        mask[r.slot] = True
    sent = docs.sparkSession.sparkContext.broadcast(mask)

    def run(batches):
        places = Places(sent.value)
        for b in batches:
            held, size, found = [], 0, Counter()
            for t in b.column(0).to_pylist():
                held.append(_TOKEN.findall(t or ""))
                size += len(held[-1])
                if size >= TOGETHER:
                    found += places.count(held)
                    held, size = [], 0
            found += places.count(held)
            yield pa.RecordBatch.from_arrays([pa.array(found.keys(), pa.string()), pa.array(found.values(), pa.int64())], ["pattern", "places"])

    counted = docs.select("text").mapInArrow(run, "pattern string, places bigint").groupBy("pattern").agg(F.sum("places").alias("places"))
    return counted.join(patterns.select("pattern"), "pattern", "left_semi")


def scored(graph: DataFrame, rounds: int) -> DataFrame:
    """Rows (k, instance, seed, best, score) of edges (pattern, k, instance, seed, room) after so many rounds: the worth of the best
    pattern, and the chance that one of its patterns is right (1 for seeds)."""
    score = graph.groupBy("k", "instance").agg(F.max(F.col("seed").cast("double")).alias("score"))
    for _ in range(rounds):
        worth = graph.join(score, ["k", "instance"]).groupBy("pattern", "k").agg((F.sum("score") / F.max("room")).alias("worth"))
        doubt = F.sum(F.log1p(-F.least("worth", F.lit(1 - 1e-9)))).alias("doubt")
        each = graph.join(worth, ["pattern", "k"]).groupBy("k", "instance").agg(F.max("seed").alias("seed"), F.max("worth").alias("best"), doubt)
        score = cut(each.select("k", "instance", "seed", "best", F.when(F.col("seed"), 1.0).otherwise(1 - F.exp("doubt")).alias("score")))
    return score


def discover(docs: DataFrame, scanned: DataFrame, min_seeds: int = MIN_SEEDS, confidence: float = CONFIDENCE, rounds: int = ROUNDS) -> DataFrame | None:
    """Rows (k, instance): identifiers that no base pattern knows; None if there are none to look for."""
    seen = scanned.select(F.explode("seen").alias("x")).select("x.*")
    edges = cut(seen.select("k", "instance", "seed", F.explode("patterns").alias("pattern")).groupBy("pattern", "k", "instance").agg(F.max("seed").alias("seed"), F.count("*").alias("n")))
    open_ = (F.col("all") > F.col("seeds")) | (F.col("k") >= BASE)
    patterns = cut(edges.groupBy("pattern", "k").agg(F.sum(F.col("seed").cast("int")).alias("seeds"), F.count("*").alias("all")).where((F.col("seeds") >= min_seeds) & open_).select("pattern").distinct())
    if patterns.isEmpty():
        return None
    edges = edges.join(patterns, "pattern", "left_semi")
    held = edges.groupBy("pattern").agg(F.sum("n").alias("held"), F.countDistinct("instance").alias("instances"))
    room = held.join(_others(docs, patterns), "pattern", "left").select("pattern", (F.col("instances") + F.greatest(F.coalesce("places", F.lit(0)) - F.col("held"), F.lit(0))).alias("room"))
    graph = cut(edges.join(room, "pattern").select("pattern", "k", "instance", "seed", "room"))
    score = scored(graph, rounds)
    return score.where((~F.col("seed") | (F.col("k") >= BASE)) & (F.col("best") >= confidence) & (F.col("score") >= confidence)).select("k", "instance")


def _merge(base: list[dict], added: list[dict]) -> list[tuple[int, int, int]]:
    own = [(x["s"], x["k"], x["e"]) for x in base]
    end = 0
    for x in sorted(added, key=lambda x: (x["s"], -x["e"], x["k"])):
        if x["s"] >= end:
            own.append((x["s"], x["k"], x["e"]))
            end = x["e"]
    return sorted(own)


def _spans(docs: DataFrame, scanned: DataFrame, **how) -> DataFrame:
    """Rows (row, key, doc_id, base, added): ``scanned`` with the spans of discovered identifiers."""
    found = discover(docs, scanned, **how)
    if found is None:
        return scanned.select("key", "doc_id", "base", F.expr("cast(array() as array<struct<s:int,k:int,e:int>>)").alias("added"))
    each = scanned.select("key", F.explode("seen").alias("x")).where(f"not x.seed or x.k >= {BASE}").select("key", "x.k", "x.s", "x.e", "x.instance").distinct()
    added = each.join(found, ["k", "instance"], "left_semi").groupBy("key").agg(F.collect_list(F.struct("s", "k", "e")).alias("more"))
    return scanned.join(added, "key", "left").select("key", "doc_id", "base", F.coalesce("more", F.expr("cast(array() as array<struct<s:int,k:int,e:int>>)")).alias("added"))


def extract(docs: DataFrame, **how) -> DataFrame:
    """One row per document: doc_id, n_email, n_ip, n_card, n_phone, base_sha256, spans."""
    scanned = stored(_scan(docs), "pii")

    def run(batches):
        for b in batches:
            rows = []
            for doc_id, base, added in zip(*(b.column(i).to_pylist() for i in range(3))):
                own = [(x["s"], x["k"], x["e"]) for x in base]
                n = Counter(k for _, k, _ in own)
                rows.append({"doc_id": doc_id, **{f"n_{x}": n[i] for i, x in enumerate(KINDS[:BASE])}, "base_sha256": hashlib.sha256(_name(own).encode()).hexdigest(), "spans": _name(_merge(base, added))})
            yield pa.RecordBatch.from_pylist(rows, kind)

    kind = pa.schema([("doc_id", pa.int64()), *((f"n_{k}", pa.int64()) for k in KINDS[:BASE]), ("base_sha256", pa.string()), ("spans", pa.string())])
    return _spans(docs, scanned, **how).select("doc_id", "base", "added").mapInArrow(run, "doc_id bigint, n_email bigint, n_ip bigint, n_card bigint, n_phone bigint, base_sha256 string, spans string")


def redact(docs: DataFrame, **how) -> DataFrame:
    """The rows of ``docs`` with every span of the text replaced by its kind in brackets; spans that overlap
    become one, named after the first."""
    scanned = stored(_scan(docs), "pii")
    spans = _spans(docs, scanned, **how).where((F.size("base") > 0) | (F.size("added") > 0)).select("key", "base", "added").dropDuplicates(["key"])

    def run(batches):
        for b in batches:
            out = []
            for base, added in zip(b.column(1).to_pylist(), b.column(2).to_pylist()):
                cuts: list[dict] = []
                for s, k, e in _merge(base, added):
                    if cuts and s < cuts[-1]["e"]:
                        cuts[-1]["e"] = max(cuts[-1]["e"], e)
                    else:
                        cuts.append({"s": s, "e": e, "tag": f"[{KINDS[k].upper()}]"})
                out.append(cuts)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(out, kind)], ["key", "cuts"])

    kind = pa.list_(pa.struct([("s", pa.int32()), ("e", pa.int32()), ("tag", pa.string())]))
    cuts = spans.mapInArrow(run, "key bigint, cuts array<struct<s:int,e:int,tag:string>>")
    joined = docs.select(F.struct("*").alias("row"), _key().alias("key")).join(cuts, "key", "left").select("row", F.col("row.text").alias("body"), "cuts")
    until = lambda i: F.when(i == 0, F.lit(0)).otherwise(F.get("cuts", i - 1)["e"])
    pieces = F.transform("cuts", lambda x, i: F.concat(F.substring(F.col("body"), until(i) + 1, x["s"] - until(i)), x["tag"]))
    rest = F.substring(F.col("body"), F.element_at("cuts", -1)["e"] + 1, F.length("body"))
    text = F.when(F.col("cuts").isNull(), F.col("body")).otherwise(F.concat(F.array_join(pieces, ""), rest))
    return joined.select(*(text.alias("text") if c == "text" else F.col("row").getField(c).alias(c) for c in docs.columns))
