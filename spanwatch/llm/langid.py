"""Language identification by cross-parsing entropy.

For each language a suffix automaton of sample text recognises every substring of the sample.  A document
is cut greedily into the longest phrases that the automaton knows; the fewer phrases per character a
language needs, the better its sample explains the document, and the language with fewest wins.

The automata are complete transition tables over character classes: where a phrase can't be extended, the
entry leads to the state after the next phrase's first character and carries a mark, so that counting
phrases is one table lookup per character.  Documents are cut in strips of ``STRIP`` characters, each
beginning a new phrase, and all strips of a batch advance in step.

Counts are compared as entropies, phrases times the logarithm of the sample's length, so that a language with a shorter
sample, whose phrases are shorter, does not lose by that alone.

Fitting takes a bounded sample: ``SAMPLE_CHARS`` characters shared out among all languages, filled with whole texts, of the
``SAMPLE_DOCS`` distinct ones of least hash (copies count once) those that still fit.  A language none of whose texts fits its share
gives the share's length of one.  That bounds the tables sent to the workers however many rows or languages there are.
Predicting covers every whole text in one map without shuffle.

Defined results: a text that is null or has no letter is ``und`` with score 0, as is every text where
nothing could be learnt; ties go to the first language by code point; repeated rows, null ids and further
columns have no effect; an empty table gives no rows.
"""

from __future__ import annotations

import re
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import in_train

SAMPLE_DOCS = 64
#: Parts in which a language's texts are ranked first.
RANKED_IN = 32
SAMPLE_CHARS = 65_536
STRIP = 1024
#: Characters parsed together; bounds a worker's memory.
TOGETHER = 1_000_000
UNKNOWN = "und"
_MARK = 1 << 30


def suffix_automaton(codes: list[int], alphabet: int) -> np.ndarray:
    """Complete transitions [state, class] of the automaton of all substrings; marked entries begin a phrase.

    Class 0 stands for characters that the sample lacks: they are phrases of their own."""
    to: list[dict[int, int]] = [{}]
    link, length, last = [-1], [0], 0
    for c in codes:
        new = len(to)
        to.append({})
        length.append(length[last] + 1)
        link.append(0)
        p = last
        while p >= 0 and c not in to[p]:
            to[p][c] = new
            p = link[p]
        if p >= 0:
            q = to[p][c]
            if length[q] == length[p] + 1:
                link[new] = q
            else:
                clone = len(to)
                to.append(dict(to[q]))
                length.append(length[p] + 1)
                link.append(link[q])
                link[q] = link[new] = clone
                while p >= 0 and to[p].get(c) == q:
                    to[p][c] = clone
                    p = link[p]
        last = new
    table = np.empty((len(to), alphabet), np.int32)
    table[:] = _MARK
    for c, s in to[0].items():
        table[:, c] = s | _MARK
    for s, moves in enumerate(to[1:], 1):
        for c, q in moves.items():
            table[s, c] = q
    return table


@dataclass
class LanguageModel:
    languages: list[str]
    samples: list[str]

    def build(self) -> None:
        """Tables; each worker makes its own from the samples, which are much smaller."""
        if hasattr(self, "tables"):
            return
        alphabet = sorted(set().union(*map(set, self.samples)))
        self.known = {ord(c): i + 1 for i, c in enumerate(alphabet)}
        self.low = np.zeros(0x110000, np.uint16)
        for c, i in self.known.items():
            self.low[c] = i
        self.tables = [suffix_automaton([self.known[ord(c)] for c in s], len(alphabet) + 1).reshape(-1) for s in self.samples]
        self.width = len(alphabet) + 1

    def phrases(self, texts: list[str]) -> np.ndarray:
        """Phrases [text, language] of normalised texts."""
        self.build()
        out = np.zeros((len(texts), len(self.tables)), np.int64)
        at = 0
        while at < len(texts):
            end, held = at, 0
            while end < len(texts) and (end == at or held + len(texts[end]) <= TOGETHER):
                held += len(texts[end])
                end += 1
            self._together(texts[at:end], out[at:end])
            at = end
        return out

    def _together(self, texts: list[str], out: np.ndarray) -> None:
        sizes = np.array([len(t) for t in texts], np.int64)
        classes = self.low[np.frombuffer("".join(texts).encode("utf-32-le", "surrogatepass"), "<u4")].astype(np.int32)
        strips = -(-sizes // STRIP)
        owner = np.repeat(np.arange(len(texts)), strips)
        nth = np.arange(len(owner)) - np.repeat(np.cumsum(strips) - strips, strips)
        begin = (np.cumsum(sizes) - sizes)[owner] + nth * STRIP
        length = np.minimum(STRIP, sizes[owner] - nth * STRIP)
        order = np.argsort(-length, kind="stable")
        owner, begin, length = owner[order], begin[order], length[order]
        alive = np.searchsorted(-length, -np.arange(1, length.max(initial=0) + 1), side="right")
        for k, table in enumerate(self.tables):
            state = np.zeros(len(owner), np.int64)
            count = np.zeros(len(owner), np.int64)
            for i, n in enumerate(alive.tolist()):
                moved = table[state[:n] * self.width + classes[begin[:n] + i]]
                count[:n] += moved >> 30
                state[:n] = moved & (_MARK - 1)
            out[:, k] = np.bincount(owner, count, len(texts)).astype(np.int64)

    def predict(self, texts: list[str | None]) -> tuple[list[str], list[float]]:
        plain = [normalise(t or "") for t in texts]
        if not self.languages:
            return [UNKNOWN] * len(texts), [0.0] * len(texts)
        got = self.phrases(plain) * np.log(np.array([len(s) for s in self.samples]) + 1.0)
        best = got.argmin(axis=1)
        least = got[np.arange(len(got)), best]
        rest = np.where(np.arange(got.shape[1]) == best[:, None], np.inf, got).min(axis=1) if got.shape[1] > 1 else 2 * least + 1
        has = [has_letter(t) for t in texts]
        score = np.clip(2 * (1 - least / np.maximum(rest, 1)), 0, 1)
        return [self.languages[b] if h else UNKNOWN for b, h in zip(best, has)], [float(s) if h else 0.0 for s, h in zip(score, has)]


_LETTER = re.compile(r"[^\W\d_]")
_OTHER = re.compile(r"[\W\d_]+")


def has_letter(text: str | None) -> bool:
    return bool(text) and _LETTER.search(text) is not None


def normalise(text: str) -> str:
    """Lower case; every run of other characters than letters becomes one space."""
    return _OTHER.sub(" ", text.lower())


def fit(docs: DataFrame, text: str = "text", lang: str = "lang", sample_docs: int = SAMPLE_DOCS, sample_chars: int = SAMPLE_CHARS) -> LanguageModel:
    """Learn from all rows of ``docs`` that have a label and a text."""
    rows = docs.where(F.col(lang).isNotNull() & F.col(text).isNotNull()).select(F.col(lang).alias("lang"), F.col(text).alias("text"), F.xxhash64(text).alias("h"))
    count = rows.select(F.count_distinct("lang")).first()[0]
    share = sample_chars // max(1, count)
    fits = (F.length("text") >= share).alias("long")
    least = rows.select("lang", "h", fits).distinct().withColumn("part", F.spark_partition_id() % RANKED_IN)
    for by in (["lang", "part"], ["lang"]):  # the least of the least, so that no language is ranked whole in one task
        place = F.row_number().over(Window.partitionBy(*by).orderBy("long", "h"))
        least = least.withColumn("place", place).where(F.col("place") <= sample_docs).drop("place")
    least = least.select("lang", "h")
    found = rows.join(F.broadcast(least), ["lang", "h"]).groupBy("lang", "h").agg(F.min(F.substring("text", 1, share)).alias("text"), F.max(F.length("text")).alias("length"))
    got = sorted(map(tuple, found.select("lang", (F.col("length") >= share).alias("long"), "h", "text").collect()))
    langs = sorted({k for k, *_ in got})
    samples = {k: "" for k in langs}
    for k, long, _, t in got:
        plain = " " + normalise(t)
        if has_letter(t) and (len(samples[k]) + len(plain) <= share or long and not samples[k]):
            samples[k] = (samples[k] + plain)[:share]
    langs = [k for k in langs if has_letter(samples[k])]
    return LanguageModel(langs, [samples[k] for k in langs])


def predict(docs: DataFrame, model: LanguageModel, *keep: str) -> DataFrame:
    """The columns ``keep`` of every row, with lang_pred and score."""
    cols = docs.select(*keep, F.col("text").alias("_body"))
    sent = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches):
        for b in batches:
            lang, score = sent.value.predict(b.column(b.num_columns - 1).to_pylist())
            yield pa.RecordBatch.from_arrays([*b.columns[:-1], pa.array(lang, pa.string()), pa.array(score, pa.float64())], [*b.schema.names[:-1], "lang_pred", "score"])

    kinds = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in cols.schema.fields[:-1])
    return cols.mapInArrow(run, f"{kinds}, lang_pred string, score double")


def identify(docs: DataFrame) -> DataFrame:
    """doc_id, held_out, lang_pred, score: learnt from the rows that may be learnt from, applied to all."""
    model = fit(docs.where(in_train("doc_id")))
    return predict(docs, model, "doc_id").select(F.col("doc_id").cast("long"), (~in_train("doc_id")).alias("held_out"), "lang_pred", "score")


def reject_unknown(docs: DataFrame) -> DataFrame:
    """The rows of ``docs`` whose language is recognised; those without any letter go."""
    model = fit(docs.where(in_train("doc_id")))
    packed = docs.select(F.struct("*").alias("row"), "text")
    return predict(packed, model, "row").where(F.col("lang_pred") != UNKNOWN).select("row.*")
