"""Language identification by segmentation-marginalised unigrams.

Each language has a probability for every piece of a fixed public vocabulary. The probability of a word is the sum,
over all its segmentations into pieces, of the products of their probabilities; a forward pass adds them up without
listing them. Words are independent, so a text's score is the sum of its words' logarithms.
"""

from __future__ import annotations

import re

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import durable, slices, tidy

#: The fit takes about so many documents of a language, chosen by hash, and about so many of their most frequent words.
SAMPLE_DOCS, SAMPLE_WORDS = 400, 5_000
#: Rounds of expectation-maximisation after the first estimate from substring counts.
ROUNDS = 2
#: Part of the probability spread evenly over all pieces; probability of a letter outside the vocabulary.
SPREAD, OUTSIDE = 0.02, 1e-7
#: Runs of letters. Python's own pattern is the faster one, and lets through some numbers, which `letters` takes out.
WORD, LETTERS = re.compile(r"[^\W\d_]+"), regex.compile(r"\p{L}+")
MARK = "▁"
#: Longer words are scored with rescaling against underflow.
PLAIN = 40
#: Bytes that a worker's table of words may take, two generations of half as many each; what a word costs besides its letters.
TABLE_BYTES, WORD_BYTES = 48 << 20, 160
#: Bytes of text that are scored together, and cells of an array of substrings.
TEXT_BYTES, CELLS = 2 << 20, 500_000
#: Hashing of substrings: multipliers, and the slots of the piece table as a power of two.
STEP, SPREADER, SLOTS = np.uint64(0x100000001B3), np.uint64(0x9E3779B97F4A7C15), 18


def pieces_of(path: str) -> list[str]:
    """The pieces of a sentencepiece model, without control and byte pieces."""
    import sentencepiece

    sp = sentencepiece.SentencePieceProcessor(model_file=path)
    return [sp.id_to_piece(i).lower() for i in range(sp.get_piece_size()) if not (sp.is_control(i) or sp.is_unknown(i) or sp.is_byte(i))]


class Model:
    """Piece probabilities, one column per language; the last two rows are 'no piece' and 'a letter outside'."""

    def __init__(self, pieces: dict[str, int], languages: list[str], prob: np.ndarray):
        self.pieces, self.languages, self.prob = pieces, languages, prob
        self.longest = max(map(len, pieces))
        self.forget()
        self.index_pieces()

    def forget(self) -> None:
        """Drops what was learnt of words: places in an array of log-probabilities, in two generations."""
        none = np.empty((0, len(self.languages)))
        self.table, self.rows, self.older, self.older_rows, self.held = {}, none, {}, none, 0

    def grid(self, words: list[str]) -> np.ndarray:
        """Piece rows of all substrings of words of one length: [word, start, length - 1]."""
        n, none = len(words[0]), len(self.pieces)
        most = min(self.longest, n)
        code = np.frombuffer("".join(words).encode("utf-32-le", "replace"), np.uint32).reshape(len(words), n).astype(np.uint64)
        out = np.full((len(words), n, most), none, np.int32)
        h = np.ones((len(words), n), np.uint64)
        for k in range(1, most + 1):
            h = h[:, : n - k + 1] * STEP + code[:, k - 1 :]
            out[:, : n - k + 1, k - 1] = self.rows_of(h)
        out[:, :, 0][out[:, :, 0] == none] = none + 1
        return out

    def rows_of(self, h: np.ndarray) -> np.ndarray:
        """Rows of the pieces with these hashes, by open addressing."""
        slot = (h * SPREADER) >> np.uint64(64 - SLOTS)
        row = np.full(h.shape, len(self.pieces), np.int32)
        for _ in range(self.probes):
            row = np.where(self.keys[slot] == h, self.values[slot], row)
            slot = (slot + np.uint64(1)) & np.uint64((1 << SLOTS) - 1)
        return row

    def index_pieces(self) -> None:
        self.keys, self.values = np.zeros(1 << SLOTS, np.uint64), np.zeros(1 << SLOTS, np.int32)
        taken, self.probes = np.zeros(1 << SLOTS, bool), 1
        for p, row in self.pieces.items():
            h = 1
            for c in p:
                h = (h * int(STEP) + ord(c)) & (1 << 64) - 1
            slot, tries = (h * int(SPREADER) & (1 << 64) - 1) >> 64 - SLOTS, 1
            while taken[slot]:
                slot, tries = (slot + 1) & (1 << SLOTS) - 1, tries + 1
            taken[slot], self.keys[slot], self.values[slot] = True, h, row
            self.probes = max(self.probes, tries)

    def forward(self, words: list[str], prob: np.ndarray, grid: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """a[word, end] sums all segmentations of the first `end` letters; the logarithms were scaled by the second result."""
        n, most = grid.shape[1], grid.shape[2]
        a = np.zeros((len(words), n + 1, prob.shape[1]))
        a[:, 0] = 1
        log = np.zeros((len(words), prob.shape[1]))
        for end in range(1, n + 1):
            for k in range(1, min(most, end) + 1):
                a[:, end] += a[:, end - k] * prob[grid[:, end - k, k - 1]]
            if n > PLAIN:
                top = a[:, max(0, end - most + 1) : end + 1].max(1)
                a[:, max(0, end - most + 1) : end + 1] /= top[:, None]
                log += np.log(top)
        return a, log

    def learn(self, words: list[str]) -> np.ndarray:
        """The words' log-probabilities, a column for each language."""
        out = np.empty((len(words), len(self.languages)))
        by_size: dict[int, list[int]] = {}
        for k, w in enumerate(words):
            by_size.setdefault(len(w) + 1, []).append(k)
        for size, at in by_size.items():
            step = max(1, CELLS // (size * max(min(size, self.longest), len(self.languages))))
            for i in range(0, len(at), step):
                part = [MARK + words[k] for k in at[i : i + step]]
                a, log = self.forward(part, self.prob, self.grid(part))
                out[at[i : i + step]] = np.log(a[:, -1]) + log
        return out

    def look_up(self, words: set[str]) -> tuple[dict[str, int], np.ndarray]:
        """A table with the words' rows. Once the younger generation is full it is the older one, and that is dropped."""
        new = words - self.table.keys()
        known = [w for w in new if w in self.older]
        fresh = sorted(new.difference(known))
        self.table.update(zip([*known, *fresh], range(len(self.rows), len(self.rows) + len(new))))
        self.rows = np.concatenate([self.rows, self.older_rows[np.array([self.older[w] for w in known], np.int64)], self.learn(fresh)])
        self.held += sum(map(len, new)) + len(new) * (WORD_BYTES + 8 * len(self.languages))
        found = self.table, self.rows
        if self.held > TABLE_BYTES // 2:
            (self.older, self.older_rows), self.table, self.rows, self.held = found, {}, self.rows[:0].copy(), 0
        return found

    def score(self, texts: list[str | None]) -> tuple[list[str], list[float]]:
        found = [letters((t or "").lower()) for t in texts]
        table, rows = self.look_up(set().union(*found))
        langs, sure = [], []
        for ws in found:
            if not ws or not self.languages:
                langs.append("und")
                sure.append(0.0)
                continue
            total = rows[np.fromiter(map(table.__getitem__, ws), np.int64, len(ws))].sum(0)
            best = int(total.argmax())
            langs.append(self.languages[best])
            sure.append(float(1 / np.exp(np.clip(total - total[best], -700, 0)).sum()))
        return langs, sure


def letters(low: str) -> list[str]:
    """Runs of letters of a lower-case text."""
    found = WORD.findall(low)
    if low.isascii() or all(map(str.isalpha, found)):
        return found
    return LETTERS.findall(low)


def fit(pieces: list[str], counts: dict[str, dict[str, int]], rounds: int = ROUNDS) -> Model:
    """Expectation-maximisation of the piece probabilities on word counts per language."""
    index = {p: i for i, p in enumerate(dict.fromkeys(pieces))}
    n = len(index)
    languages = sorted(counts)
    model = Model(index, languages, np.zeros((n + 2, len(languages))))
    for c, lang in enumerate(languages):
        by_size: dict[int, list[tuple[str, int]]] = {}
        for w, k in sorted(counts[lang].items()):
            by_size.setdefault(len(w) + 1, []).append((MARK + w, k))
        grids = [([w for w, _ in ws], np.array([k for _, k in ws], float), None) for ws in by_size.values()]
        grids = [(ws, k, model.grid(ws)) for ws, k, _ in grids]
        share = np.zeros(n + 2)
        for _, k, g in grids:  # every occurrence of a piece as a substring
            np.add.at(share, g, np.broadcast_to(k[:, None, None], g.shape))
        prob = normal(share, n)
        for _ in range(rounds):
            share = np.zeros(n + 2)
            for ws, k, g in grids:
                size, most = g.shape[1], g.shape[2]
                if size > PLAIN:
                    for row, times in zip(g, k):
                        long_word(row, prob, share, times)
                    continue
                a, _ = model.forward(ws, prob[:, None], g)
                a = a[:, :, 0]
                b = np.zeros_like(a)
                b[:, size] = 1
                for i in range(size - 1, -1, -1):
                    for m in range(1, min(most, size - i) + 1):
                        b[:, i] += prob[g[:, i, m - 1]] * b[:, i + m]
                for m in range(1, most + 1):
                    i = np.arange(size - m + 1)
                    use = a[:, i] * prob[g[:, i, m - 1]] * b[:, i + m] / np.maximum(a[:, size, None], 1e-300)
                    np.add.at(share, g[:, i, m - 1], use * k[:, None])
            prob = normal(share, n)
        model.prob[:, c] = prob
    return model


def long_word(row: np.ndarray, prob: np.ndarray, share: np.ndarray, times: float) -> None:
    """Adds a word's expected uses of pieces to share, by logarithms: its probability may be below the least number."""
    size, most = row.shape
    with np.errstate(divide="ignore"):
        log = np.log(prob)[row]
    a, b = np.full(size + 1, -np.inf), np.full(size + 1, -np.inf)
    a[0] = b[size] = 0.0
    for end in range(1, size + 1):
        m = np.arange(1, min(most, end) + 1)
        a[end] = np.logaddexp.reduce(a[end - m] + log[end - m, m - 1])
    for i in range(size - 1, -1, -1):
        m = np.arange(1, min(most, size - i) + 1)
        b[i] = np.logaddexp.reduce(log[i, m - 1] + b[i + m])
    for m in range(1, most + 1):
        i = np.arange(size - m + 1)
        np.add.at(share, row[i, m - 1], times * np.exp(a[i] + log[i, m - 1] + b[i + m] - a[size]))


def normal(share: np.ndarray, n: int) -> np.ndarray:
    prob = np.zeros(n + 2)
    prob[:n] = (1 - SPREAD) * share[:n] / max(share[:n].sum(), 1e-300) + SPREAD / n
    prob[n + 1] = OUTSIDE
    return prob


#: Hashes are compared as numbers below this.
HASHES = 1 << 20


def hashed_part(of: "F.Column", part: "F.Column") -> "F.Column":
    """True for this part of all values, chosen by hash; for all of them from 1 on."""
    return F.pmod(of, F.lit(HASHES)) < part * HASHES


def train(spark: SparkSession, docs: DataFrame, pieces: list[str], *, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", sample_docs: int = SAMPLE_DOCS, sample_words: int = SAMPLE_WORDS) -> Model:
    """Fits on rows with a language: about `sample_docs` documents of each, and about `sample_words` of their most frequent words.

    Both are chosen by shares of hashes, so no language's rows meet in one task: all rows of a language, or all words, if
    there are no more than that, else as many as expected. Of words as frequent as the last one a share is taken.
    """
    rows = docs.select(F.col(id_col).alias("id"), F.col(lang_col).alias("lang"), F.col(text_col).alias("text")).where("lang is not null and text is not null")
    sizes = {r.lang: r.n for r in rows.groupBy("lang").agg(F.count("*").alias("n")).collect()}
    if not sizes:
        return fit(pieces, {})
    parts = spark.createDataFrame([(lang, sample_docs / n) for lang, n in sizes.items()], "lang string, part double")
    chosen = rows.join(F.broadcast(parts), "lang").where(hashed_part(F.xxhash64("id", "text"), F.col("part")))
    low = F.regexp_extract_all(F.lower("text"), F.lit(r"(\p{L}+)"), F.lit(1))
    counts = durable(spark, chosen.select("lang", F.explode(low).alias("word")).groupBy("lang", "word").count(), "words")
    cuts, above = [], dict.fromkeys(sizes, 0)
    for r in counts.groupBy("lang", "count").agg(F.count("*").alias("n")).orderBy(F.desc("count")).collect():
        if above[r.lang] < sample_words:
            cuts.append((r.lang, r["count"], min(1.0, (sample_words - above[r.lang]) / r.n)))
            above[r.lang] += r.n
    taken = counts.join(F.broadcast(spark.createDataFrame(cuts, "lang string, count long, part double")), ["lang", "count"])
    held: dict[str, dict[str, int]] = {lang: {} for lang in sizes}
    for r in taken.where(hashed_part(F.xxhash64("word"), F.col("part"))).collect():
        held[r.lang][r.word] = r["count"]
    return fit(pieces, {k: v for k, v in held.items() if v})


def identify(spark: SparkSession, docs: DataFrame, model: Model, *, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, lang_pred, score): score is the posterior of the language under equal priors, 0 to 1.

    'und' with score 0 if the text is null or has no letters. Repeated rows give repeated rows; extra columns are ignored.
    """
    held = spark.sparkContext.broadcast(model)

    def run(batches):
        m = held.value
        m.forget()
        try:
            for b in batches:
                for part in slices(b, 1, TEXT_BYTES):
                    langs, sure = m.score(part.column(1).to_pylist())
                    yield pa.record_batch([part.column(0), pa.array(langs, pa.string()), pa.array(sure, pa.float64())], ["id", "lang_pred", "score"])
        finally:
            m.forget()
            tidy()

    rows = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).cast("string").alias("text"))
    return rows.mapInArrow(run, "id long, lang_pred string, score double").withColumnRenamed("id", id_col)
