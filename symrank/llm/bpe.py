"""BPE encoding and decoding by a prefix-sharing traversal of the trie of distinct words.

The encoding of a symbol string ends in exactly one token t such that the rest is encoded as itself and t may
follow the rest's last token. So one token per prefix, its last, describes the encodings of all prefixes.
Distinct words, sorted, are a depth-first walk over their trie: a word goes on from the states of the prefix
that it shares with the word before.
"""

from __future__ import annotations

import gc
import hashlib
import json
import re
import unicodedata
from functools import lru_cache

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import regex
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import slices, tidy

#: White space of the normalizer's pattern; Arrow also splits on U+001C to U+001F.
SPACE = "\t\n\x0b\x0c\r \x85\xa0\u1680\u2000-\u200a\u2028\u2029\u202f\u205f\u3000"
SPACES = re.compile(f"[{SPACE}]+")
#: Bytes that a worker's tables of pieces of text, of words and of pairs of tokens may take together; what an entry costs
#: beside its letters; the text that is encoded together is a BATCH_PART of the tables.
MEMORY, ENTRY, PAIR, BATCH_PART = 136 << 20, 250, 100, 16


def byte_letters() -> list[str]:
    """The printable character that stands for each byte in byte-level vocabularies."""
    plain = [*range(ord("!"), ord("~") + 1), *range(ord("¡"), ord("¬") + 1), *range(ord("®"), ord("ÿ") + 1)]
    spare = iter(range(256, 512))
    return [chr(b) if b in plain else chr(next(spare)) for b in range(256)]


@lru_cache(1)
def newer_letters() -> frozenset[str]:
    """Letters and numbers to the pattern library that this Python's Unicode version has not assigned."""
    everything = "".join(map(chr, [*range(0xD800), *range(0xE000, 0x110000)]))
    return frozenset(c for c in regex.findall(r"[\p{L}\p{N}]", everything) if unicodedata.category(c) == "Cn")


class Table(dict):
    """A dict in two generations within a byte budget: once the younger is full it becomes the older one, which is dropped.
    What is still asked for moves to the younger in time."""

    def __init__(self, budget: int):
        super().__init__()
        self.budget, self.held, self.older = budget // 2, 0, {}

    def put(self, key, value, size: int) -> None:
        self[key] = value
        self.held += size + ENTRY

    def missing(self, keys: set) -> set:
        """Those of the keys that neither generation has; those of the older one move."""
        new = keys - self.keys()
        if self.older:
            for k in new & self.older.keys():
                value = self.older[k]
                self.put(k, value, 2 * len(k) + (len(value[0]) + len(value[1])))
            new -= self.keys()
        return new

    def turn(self) -> None:
        """Between two uses: starts a generation if this one is full."""
        if self.held > self.budget:
            self.older = dict(self)
            self.clear()
            self.held = 0

    def forget(self) -> None:
        self.clear()
        self.older, self.held = {}, 0


class Codec:
    """Encoder and decoder for a tokenizers file with a BPE model whose last symbol of a word carries a suffix."""

    def __init__(self, spec: str | dict, memory: int = MEMORY):
        spec = json.loads(spec) if isinstance(spec, str) else spec
        model = spec["model"]
        self.suffix = model["end_of_word_suffix"] or ""
        self.vocab: dict[str, int] = model["vocab"]
        merges = [tuple(m.split(" ")) if isinstance(m, str) else tuple(m) for m in model["merges"]]
        self.rank = {m: r for r, m in reversed(list(enumerate(merges)))}
        self.letters = byte_letters()
        self.special = {t["content"]: t["id"] for t in spec["added_tokens"]}
        self.cut_special = re.compile("(" + "|".join(map(re.escape, sorted(self.special, key=len, reverse=True))) + ")") if self.special else None
        self.words = regex.compile(spec["pre_tokenizer"]["pretokenizers"][0]["pattern"]["Regex"])
        self.by_id = {i: t for t, i in self.vocab.items()} | {i: t for t, i in self.special.items()}
        # ids of reachable tokens: those within a word, and those that end one, without their suffix
        self.inner: dict[str, int] = {t: i for t, i in self.vocab.items() if len(t) == 1}
        self.final: dict[str, int] = {t[0]: i for t, i in self.vocab.items() if t[1:] == self.suffix}
        self.halves: dict[str, tuple[str, str]] = {}  # the pair whose merge completes a token
        for t in dict.fromkeys(a + b for a, b in merges):
            if t in self.vocab and self.merge(self.symbols(t)) == [t]:
                ends = self.suffix and t.endswith(self.suffix)
                (self.final if ends else self.inner)[t[: -len(self.suffix)] if ends else t] = self.vocab[t]
        self.inner_sizes, self.final_sizes = self.sizes(self.inner), self.sizes(self.final)
        self.step = 1 + max(self.by_id, default=0)
        self.follows: dict[int, bool] = {}  # by left * step + right
        self.grown: dict[str, list] = {}
        self.starts: dict[str, list] = {}
        self.known = Table(memory // 4)  # a piece's ids, joined, and its tokens, joined
        self.coded = Table(memory * 3 // 8)  # the same of a word
        self.pairs = memory * 3 // 8

    def forget(self) -> None:
        """Drops what was learnt of words; the vocabulary stays."""
        self.known.forget()
        self.coded.forget()
        self.follows.clear()
        self.grown.clear()
        self.starts.clear()

    @staticmethod
    def sizes(tokens: dict[str, int]) -> dict[str, list[int]]:
        """Lengths of the tokens by their last two letters, longest first."""
        out: dict[str, set[int]] = {}
        for t in tokens:
            out.setdefault(t[-2:], set()).add(len(t))
        return {k: sorted(v, reverse=True) for k, v in out.items()}

    def symbols(self, token: str) -> tuple[str, ...]:
        if self.suffix and token.endswith(self.suffix) and len(token) > len(self.suffix):
            body = token[: -len(self.suffix)]
            return (*body[:-1], body[-1] + self.suffix)
        return tuple(token)

    def merge(self, symbols) -> list[str]:
        """Plain BPE: the best-ranked pair, leftmost first, until none is left."""
        now = list(symbols)
        whole = "".join(now)
        while len(now) > 1:
            best = min(range(len(now) - 1), key=lambda i: self.rank.get((now[i], now[i + 1]), 1 << 40))
            if (now[best], now[best + 1]) not in self.rank:
                break
            if len(now) == 2:
                self.halves[whole] = (now[0], now[1])
            now[best : best + 2] = [now[best] + now[best + 1]]
        return now

    def edges(self, token: str, side: int) -> list[tuple[int, str]]:
        """(rank of the merge that makes it, token) of the growing tokens at the left (0) or right (1) edge."""
        out = []
        while token in self.halves:
            out.append((self.rank[self.halves[token]], token))
            token = self.halves[token][side]
        out.append((-1, token))
        return out[::-1]

    def may_follow(self, left: int, right: int) -> bool:
        """Does plain BPE leave this pair of ids as it is? It does if no merge across the border ever comes first."""
        key = left * self.step + right
        if (ok := self.follows.get(key)) is None:
            if len(self.follows) * PAIR > self.pairs:
                self.follows.clear()
                self.grown.clear()
                self.starts.clear()
            ok = self.follows[key] = self.border_holds(self.by_id[left], self.by_id[right])
        return ok

    def border_holds(self, left: str, right: str) -> bool:
        never = 1 << 40
        a = self.grown.get(left) or self.grown.setdefault(left, self.edges(left, 1))
        b = self.starts.get(right) or self.starts.setdefault(right, self.edges(right, 0))
        i = j = 0
        while True:
            across = self.rank.get((a[i][1], b[j][1]), never)
            next_a = a[i + 1][0] if i + 1 < len(a) else never
            next_b = b[j + 1][0] if j + 1 < len(b) else never
            # equal ranks merge from the left
            if across < next_a and across <= next_b and across < never:
                return False
            if next_a == next_b == never:
                return True
            if next_a <= next_b:
                i += 1
            else:
                j += 1

    def encode_sorted(self, words: list[str]):
        """Yields the ids of each word's tokens; sorted words share the states of common prefixes.

        A state is the last token of a prefix: of the tokens that end there the one that may follow the last token of
        what is before it.
        """
        follows, may_follow, step = self.follows, self.may_follow, self.step
        before, last, size = "", [], []  # the last token of each prefix within a word, and its length
        for w in words:
            n, whole = 0, len(w)
            most = min(len(last), whole - 1)
            while n < most and w[n] == before[n]:
                n += 1
            del last[n:], size[n:]
            for end in range(n + 1, whole + 1):
                ends_word = end == whole
                tokens, sizes = (self.final, self.final_sizes) if ends_word else (self.inner, self.inner_sizes)
                for k in sizes.get(w[end - 2 : end] if end > 1 else w[0], ()) or (1,):
                    if k > end or (t := tokens.get(w[end - k : end])) is None:
                        continue
                    if k == end:
                        break
                    left = last[end - k - 1]
                    ok = follows.get(left * step + t)
                    if may_follow(left, t) if ok is None else ok:
                        break
                else:  # a letter by itself is a token too
                    t, k = tokens.get(w[end - 1]), 1
                    if t is None or end > 1 and not may_follow(last[end - 2], t):
                        raise ValueError(f"a symbol outside the vocabulary: {w[end - 1]!r}")
                if not ends_word:
                    last.append(t)
                    size.append(k)
            out, at = [t], whole - k
            while at:
                out.append(last[at - 1])
                at -= size[at - 1]
            out.reverse()
            yield out
            before = w

    def learn(self, pieces: dict[str, bool]) -> dict[str, tuple[str, str]]:
        """Ids and tokens, ready to be joined, of white-space separated pieces of text. Those marked go into the table, as do
        their words: what is met once in a batch is seldom met again soon, and would crowd the others out."""
        coded, known, by_id = self.coded, self.known, self.by_id
        coded.turn()
        out = {}
        if known.older:
            for p in pieces:
                if (value := known.older.get(p)) is not None:
                    out[p] = value
        of = {p: self.split(p) for p in pieces if p not in out}
        new = sorted(coded.missing({w for ws in of.values() for w in ws}))
        for w, tokens in zip(new, self.encode_sorted(new)):
            ids, spelt = " ".join(map(str, tokens)), " ".join([by_id[t] for t in tokens])
            coded.put(w, (ids, spelt), len(ids) + len(spelt) + 2 * len(w))
        for p, ws in of.items():
            if len(ws) == 1:
                out[p] = coded[ws[0]]
            else:
                both = [coded[w] for w in ws]
                out[p] = " ".join([x[0] for x in both]), " ".join([x[1] for x in both])
        for p, value in out.items():
            if pieces[p]:
                known.put(p, value, 2 * len(p) + len(value[0]) + len(value[1]))
        return out

    def split(self, piece: str) -> list[str]:
        """Spelt words of a piece. Plain letters, maybe with a full stop or comma, need no pattern."""
        if piece.isascii():
            low = piece.lower()
            if low.isalpha():
                return [low]
            if low[-1] in ".," and low[:-1].isalpha():
                return [low[:-1], low[-1]]
        text = self.normal(piece)
        if newer_letters().isdisjoint(text):
            return [self.spell(w) for w in self.words.findall(text)]
        # letters of a later Unicode version than the tokenizer's are no letters to it
        known = "".join("\ue000" if c in newer_letters() else c for c in text)
        return [self.spell(text[m.start() : m.end()]) for m in self.words.finditer(known)]

    @staticmethod
    def normal(piece: str) -> str:
        # lower-casing goes by single characters here, so a final sigma is no special case
        return unicodedata.normalize("NFC", piece).replace("Σ", "σ").lower()

    def spell(self, word: str) -> str:
        return word if word.isalpha() and word.isascii() else "".join([self.letters[b] for b in word.encode("utf-8", "replace")])

    def sections(self, text: str) -> list[tuple[str, bool]]:
        """(text, is it a special token?) in order."""
        if not self.special or not any(s in text for s in self.special):
            return [(text, False)]
        return [(x, i % 2 == 1) for i, x in enumerate(self.cut_special.split(text)) if x]

    def encode(self, texts: list[str | None]) -> list[tuple[int, str, str]]:
        """For each text: its number of tokens, its ids joined by one space, its decoded text."""
        n, ids, tokens = self.encode_array(pa.array([t or "" for t in texts], pa.string()), lambda joined: joined)
        return list(zip(n.to_pylist(), ids.to_pylist(), tokens.to_pylist()))

    def encode_array(self, texts: pa.Array, made) -> tuple[pa.Array, pa.Array, pa.Array]:
        """Numbers of tokens, and what `made` makes of the arrays of joined ids and of decoded texts, one after the other, for an
        Arrow array without nulls. Only distinct pieces are looked at here; splitting, looking up and joining are Arrow's."""
        odd = pc.match_substring_regex(texts, "[\x1c-\x1f]|" + "|".join(map(re.escape, self.special))) if self.special else pc.match_substring_regex(texts, "[\x1c-\x1f]")
        rest = {int(k): self.encode_odd(texts[int(k)].as_py()) for k in np.flatnonzero(odd.to_numpy(zero_copy_only=False))}
        split = pc.utf8_split_whitespace(pc.utf8_trim_whitespace(pc.if_else(odd, "", texts)))
        offsets, coded = split.offsets, split.flatten().dictionary_encode()
        del split
        pieces, at = coded.dictionary.to_pylist(), coded.indices
        often = (np.bincount(at.to_numpy(), minlength=len(pieces)) > 1).tolist()
        del coded
        known = self.known
        known.turn()
        new = self.learn({p: k for p, k in zip(pieces, often) if p and p not in known})
        both = [(new[p] if p in new else known[p]) if p else ("", "") for p in pieces]
        del pieces, new
        n, out = None, []
        for k in (0, 1):
            values = pa.array([x[k] for x in both], pa.string())
            joined = pc.binary_join(pa.ListArray.from_arrays(offsets, values.take(at)), " ")
            if rest:
                fixed = joined.to_pylist()
                for j, r in rest.items():
                    fixed[j] = r[k]
                joined = pa.array(fixed, pa.string())
            if n is None:
                n = pc.if_else(pc.equal(joined, ""), 0, pc.add(pc.count_substring(joined, " "), 1)).cast(pa.int64())
            out.append(made(joined))
            del joined, values
        return n, *out

    def encode_odd(self, text: str) -> tuple[str, str]:
        """(ids, tokens) of a text with special tokens or with characters that only some take for white space."""
        ids, tokens = [], []
        for x, special in self.sections(text):
            if special:
                ids.append(str(self.special[x]))
                tokens.append(x)
                continue
            pieces = [p for p in SPACES.split(x) if p]
            new = self.learn(dict.fromkeys(pieces, False))
            for p in pieces:
                ids.append(new[p][0])
                tokens.append(new[p][1])
        return " ".join(ids), " ".join(tokens)

    def decode(self, ids: list[int]) -> str:
        """Tokens joined by a space, as a file without a decoder asks for; unknown ids are skipped."""
        return " ".join(self.by_id[i] for i in ids if i in self.by_id)


_codecs: dict[int, Codec] = {}


def read_spec(path: str) -> str:
    with open(path, encoding="utf-8") as f:
        return f.read()


def encode_documents(spark: SparkSession, docs: DataFrame, spec: str, *, id_col: str = "doc_id", text_col: str = "text", output: str = "digests", memory: int = MEMORY) -> DataFrame:
    """Encodes and decodes every whole text; spec is the JSON of the tokenizer (a fixed file, broadcast). With less memory for
    a worker's tables more words are encoded anew; the result is the same.

    output='digests': (doc_id, n_tokens, ids_sha256, decoded_sha256), 'tokens': (doc_id, n_tokens, ids array, decoded).
    Null and empty texts have no tokens. Repeated rows give repeated rows, extra columns are ignored, an empty table gives
    no rows. A worker holds the vocabulary, a small part of `memory` as text or one longer text, and tables within `memory`,
    which it drops at the end of its task.
    """
    if output not in ("digests", "tokens"):
        raise ValueError(f"unknown output {output!r}")
    held = spark.sparkContext.broadcast(spec)
    key = hash((spec, memory))
    digest = lambda texts: pa.array([hashlib.sha256(t.as_buffer()).hexdigest() for t in texts], pa.string())

    def run(batches):
        codec = _codecs.get(key)
        if codec is None:
            _codecs.clear()  # one vocabulary in a worker
            codec = _codecs.setdefault(key, Codec(held.value, memory))
        collecting = gc.isenabled()
        gc.disable()  # the tables hold no cycles, and walking through them takes a fifth of the time
        try:
            for b in batches:
                for part in slices(b, 1, memory // BATCH_PART):
                    n, ids, tokens = codec.encode_array(pc.fill_null(part.column(1), ""), digest if output == "digests" else lambda joined: joined)
                    pa.default_memory_pool().release_unused()
                    if output == "digests":
                        yield pa.record_batch([part.column(0), n, ids, tokens], ["id", "n_tokens", "ids_sha256", "decoded_sha256"])
                    else:
                        lists = pa.array([[int(x) for x in i.split()] for i in ids.to_pylist()], pa.list_(pa.int64()))
                        yield pa.record_batch([part.column(0), n, lists, tokens], ["id", "n_tokens", "ids", "decoded"])
        finally:
            codec.forget()
            if collecting:
                gc.enable()
            tidy()

    kept = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).cast("string").alias("text"))
    more = "ids_sha256 string, decoded_sha256 string" if output == "digests" else "ids array<long>, decoded string"
    return kept.mapInArrow(run, f"id long, n_tokens long, {more}").withColumnRenamed("id", id_col)
