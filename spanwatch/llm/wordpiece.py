"""Token counts: greedy longest-match word-piece lengths by one pass of an automaton.

The vocabulary's pieces form two tries, for the beginning and for the rest of a word, in one array of
states.  Each state has a failure link, the state after the pieces that the greedy match is then sure to
take, and the number of those pieces; so a word is counted in time linear in its length, and no piece is
ever built.  Where a word can't be covered it counts as one unknown piece.

The vocabulary is that of a sentencepiece model: pieces marked as word beginnings, and all others.

Scale: a map over rows without shuffle; equal words of a worker are counted once, in a cache of bounded
size.  Defined results: words are runs without ASCII white space; null or empty text counts 0; repeated
rows, null ids, an empty table and further columns have no effect; words of any length are counted whole.
"""

from __future__ import annotations

from collections import Counter
from functools import lru_cache

from spanwatch import _tokenizer_assets
import pyarrow as pa
import sentencepiece
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

MODEL = "piece_bpe_32k.model"
BEGIN = "▁"
CACHE = 400_000


def read_pieces(path: str) -> tuple[set[str], set[str]]:
    """Pieces that begin a word (without the mark) and pieces that continue one."""
    m = sentencepiece.SentencePieceProcessor(model_file=path)
    plain = [m.id_to_piece(i) for i in range(m.get_piece_size()) if not (m.is_control(i) or m.is_unknown(i) or m.is_byte(i) or m.is_unused(i))]
    begin = {p[1:] for p in plain if p[0] == BEGIN and BEGIN not in p[1:]} - {""}
    return begin, {p for p in plain if BEGIN not in p}


class PieceCounter:
    """The automaton.  States: trie nodes; 0 begins a word, 1 continues one."""

    def __init__(self, begin: set[str], rest: set[str]):
        self.to: list[dict[str, int]] = [{}, {}]
        ends = [False, False]
        for root, pieces in ((0, begin), (1, rest)):
            for p in pieces:
                s = root
                for c in p:
                    if (n := self.to[s].get(c)) is None:
                        n = self.to[s][c] = len(self.to)
                        self.to.append({})
                        ends.append(False)
                    s = n
                ends[s] = True
        self.fail, self.popped = [-1] * len(self.to), [0] * len(self.to)
        level = [0, 1]
        while level:
            below = []
            for p in level:
                for c, s in self.to[p].items():
                    below.append(s)
                    if ends[s]:
                        self.fail[s], self.popped[s] = 1, 1
                        continue
                    z, n = self.fail[p], self.popped[p]
                    while z >= 0 and c not in self.to[z]:
                        n += self.popped[z]
                        z = self.fail[z]
                    if z >= 0:
                        self.fail[s], self.popped[s] = self.to[z][c], n
            level = below
        self.cache: dict[str, int] = {}

    def count(self, word: str) -> int:
        """Pieces of one word; 1 if it can't be covered."""
        to, fail, popped = self.to, self.fail, self.popped
        s, n = 0, 0
        for c in word:
            while (t := to[s].get(c)) is None:
                n += popped[s]
                s = fail[s]
                if s < 0:
                    return 1
            s = t
        while s != 1:
            n += popped[s]
            s = fail[s]
            if s < 0:
                return 1
        return n

    def text(self, text: bytes) -> tuple[int, int]:
        """Words and pieces of a UTF-8 text."""
        words = Counter(text.split())
        if len(self.cache) > CACHE:
            self.cache.clear()
        cache, total = self.cache, 0
        for w, times in words.items():
            if (n := cache.get(w)) is None:
                n = cache[w] = self.count(w.decode())
            total += n * times
        return words.total(), total


@lru_cache(2)
def counter(path: str) -> PieceCounter:
    return PieceCounter(*read_pieces(path))


def token_counts(docs: DataFrame, path: str | None = None) -> DataFrame:
    """One row per document: doc_id, n_words, n_tokens."""
    path = path or _tokenizer_assets.path(MODEL)

    def run(batches):
        for b in batches:
            c = counter(path)
            got = [c.text(t or b"") for t in b.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column(0), *(pa.array([x[i] for x in got], pa.int64()) for i in (0, 1))], ["doc_id", "n_words", "n_tokens"])

    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("binary").alias("text")).mapInArrow(run, "doc_id bigint, n_words bigint, n_tokens bigint")
