"""Token counts of a unigram tokenizer without its tokens.

An Aho-Corasick automaton lists every vocabulary piece that ends at a place; dynamic programming carries the best
score and its number of tokens, no path. Ties go the way of the tokenizers library: of equal scores the piece that
starts first, the longest, stands.
"""

from __future__ import annotations

import ahocorasick
import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

MARK = "▁"
#: The library's penalty for a letter outside the vocabulary, below the least score.
PENALTY = 10.0
TABLE = 400_000


def vocabulary_of(path: str) -> list[tuple[str, float]]:
    """All pieces of a sentencepiece model with their scores, in the order of their ids."""
    import sentencepiece

    sp = sentencepiece.SentencePieceProcessor(model_file=path)
    return [(sp.id_to_piece(i), sp.get_score(i)) for i in range(sp.get_piece_size())]


class Counter:
    """Counts for a (piece, score) vocabulary with byte pieces for what it lacks; words start with MARK."""

    def __init__(self, vocabulary: list[tuple[str, float]]):
        self.automaton = ahocorasick.Automaton()
        for piece, score in vocabulary:
            if piece:
                self.automaton.add_word(piece, (len(piece), score))
        self.automaton.make_automaton()
        self.single = {p for p, _ in vocabulary if len(p) == 1}
        names = {p for p, _ in vocabulary}
        self.bytes = all(f"<0x{b:02X}>" in names for b in range(256))
        self.missing = min(s for _, s in vocabulary) - PENALTY
        self.known: dict[str, int] = {}
        self.rows: list[tuple[int, float]] = []

    def word(self, word: str) -> tuple[int, float]:
        """(tokens, score) of the best segmentation of one marked word."""
        n = len(word)
        score, count, open_run = [0.0] * (n + 1), [0] * (n + 1), [False] * (n + 1)
        ends: list[list[tuple[int, float]]] = [[] for _ in range(n + 1)]
        for last, (size, s) in self.automaton.iter(word):
            ends[last + 1].append((last + 1 - size, s))  # the longest piece comes first
        for end in range(1, n + 1):
            start, best = -1, 0.0
            for i, s in ends[end]:
                s += score[i]
                if start < 0 or s > best:
                    start, best, tokens, run = i, s, count[i] + 1, False
            c = word[end - 1]
            if c not in self.single:
                s = score[end - 1] + self.missing
                if start < 0 or s > best:
                    if self.bytes:
                        new = len(c.encode("utf-8", "replace"))
                    else:  # a run of unknown letters is one token
                        new = 0 if open_run[end - 1] else 1
                    start, best, tokens, run = end - 1, s, count[end - 1] + new, True
            score[end], count[end], open_run[end] = best, tokens, run
        return count[n], score[n]

    def count(self, texts: list[str | None]) -> list[tuple[int, float]]:
        split = [self.words(t or "") for t in texts]
        if len(self.known) > TABLE:
            self.known, self.rows = {}, []
        for w in set().union(*split) - self.known.keys():
            self.known[w] = len(self.rows)
            self.rows.append(self.word(MARK + w))
        tokens = np.array([r[0] for r in self.rows], np.int64)
        scores = np.array([r[1] for r in self.rows], np.float64)
        at = [np.fromiter(map(self.known.__getitem__, ws), np.int64, len(ws)) for ws in split]
        return [(int(tokens[i].sum()), float(scores[i].sum())) for i in at]

    @staticmethod
    def words(text: str) -> list[str]:
        """What stands between marks once blanks are marks and the text starts with one."""
        if not text:
            return []
        text = text.replace(" ", MARK)
        return text.removeprefix(MARK).split(MARK)


_counters: dict[int, Counter] = {}


def count_tokens(spark: SparkSession, docs: DataFrame, vocabulary: list[tuple[str, float]], *, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, n_tokens, best_score) of every whole text. Null and empty texts have no tokens.

    Repeated rows give repeated rows; extra columns are ignored. A worker holds a table of TABLE words at most.
    """
    held = spark.sparkContext.broadcast(vocabulary)
    key = hash(tuple(vocabulary))

    def run(batches):
        counter = _counters.get(key) or _counters.setdefault(key, Counter(held.value))
        for b in batches:
            texts = b.column(1).to_pylist()
            for at in range(0, len(texts), 2000):
                rows = counter.count(texts[at : at + 2000])
                yield pa.record_batch([b.column(0).slice(at, 2000), pa.array([r[0] for r in rows], pa.int64()), pa.array([r[1] for r in rows], pa.float64())], ["id", "n_tokens", "best_score"])

    rows = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).cast("string").alias("text"))
    return rows.mapInArrow(run, "id long, n_tokens long, best_score double").withColumnRenamed("id", id_col)
