"""One shard of a collection: symbols, Burrows-Wheeler transform, index, and batches of count queries."""

from __future__ import annotations

import time

import numpy as np

from . import vectors
from .bits import PART, Work, dump, load, nest, part
from .wavelet import Wavelet

UNITS = ("byte", "char", "token")
WAVELETS = {"wt_balanced": ("balanced", False), "wt_huffman": ("huffman", False), "wt_rrr": ("huffman", True)}
LAYOUTS = ("joined", "per_symbol")


def token_hash(token: str) -> int:
    import hashlib

    return int.from_bytes(hashlib.blake2b(token.encode(), digest_size=8).digest(), "little") >> 1


def symbols_of(text: str, unit: str) -> np.ndarray:
    """Raw symbols: bytes of UTF-8, code points, or hashes of blank-separated tokens."""
    if unit == "byte":
        return np.frombuffer(text.encode("utf-8", "replace"), np.uint8).astype(np.int64)
    if unit == "char":
        return np.frombuffer(text.encode("utf-32-le", "replace"), np.uint32).astype(np.int64)
    if unit == "token":
        return np.array([token_hash(t) for t in text.split()], np.int64)
    raise ValueError(f"unknown unit {unit!r}")


def concatenated(texts: list[str], unit: str) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(codes with a terminator 0 after each text, alphabet of raw symbols for codes from 1, text of each position)."""
    raw, sizes = flat_symbols(texts, unit)
    sizes = sizes + 1
    doc = np.repeat(np.arange(len(texts), dtype=np.int32), sizes)
    codes = np.zeros(sizes.sum(), np.int64)
    inside = np.ones(len(codes), bool)
    inside[np.cumsum(sizes) - 1] = False
    if unit == "token":
        alphabet, at = np.unique(raw, return_inverse=True)
        codes[inside] = at + 1
    else:  # small numbers need no sort
        alphabet = np.flatnonzero(np.bincount(raw)).astype(np.int64)
        code_of = np.zeros(int(alphabet[-1]) + 1 if len(alphabet) else 1, np.int64)
        code_of[alphabet] = np.arange(1, len(alphabet) + 1)
        codes[inside] = code_of[raw]
    return codes, alphabet, doc


def flat_symbols(texts: list[str], unit: str) -> tuple[np.ndarray, np.ndarray]:
    """Raw symbols of all texts, one after the other, and how many each has."""
    if unit == "char":
        return np.frombuffer("".join(texts).encode("utf-32-le", "replace"), np.uint32), np.array([len(t) for t in texts], np.int64)
    raw = [t.encode("utf-8", "replace") for t in texts] if unit == "byte" else [symbols_of(t, unit) for t in texts]
    sizes = np.array([len(r) for r in raw], np.int64)
    return (np.frombuffer(b"".join(raw), np.uint8) if unit == "byte" else np.concatenate(raw) if raw else np.empty(0, np.int64)), sizes


def suffix_order(codes: np.ndarray, doc: np.ndarray | None, sigma: int) -> np.ndarray:
    """Positions in the order of their suffixes, each ending at its text's terminator; terminators by text.

    Ranks by as many symbols as a word holds, then doubles; only suffixes that are not alone stay in work. Equal keys are
    told apart afterwards, so sorts needn't be stable; places take four bytes. Places tell texts apart too, so doc may be None.
    """
    n = len(codes)
    if n == 0:
        return np.empty(0, np.int64)
    place = np.int32 if n < 1 << 31 else np.int64
    bits = max(1, int(sigma).bit_length())
    h = max(1, min(16, 62 // bits))
    # a key is the next h symbols, zeros from the terminator on; `open_` where none came yet
    key, open_ = codes.astype(np.int64), codes != 0
    for k in range(1, min(h, n)):
        key <<= bits
        key[: n - k] |= codes[k:] * open_[: n - k]
        open_[: n - k] &= codes[k:] != 0
    order = np.argsort(key).astype(place)
    # keys with a terminator in them: by text, that is, by place
    slots = np.flatnonzero(~open_[order])
    ends = order[slots]
    order[slots] = ends[np.lexsort((ends, key[ends]))]
    key.sort()  # as the order has them, without a second array
    new = np.empty(n, bool)
    new[0] = True
    np.not_equal(key[1:], key[:-1], out=new[1:])
    del key
    new[slots] = True
    rank = np.empty(n, place)
    rank[order] = np.maximum.accumulate(np.where(new, np.arange(n, dtype=place), place(0)))
    left = order[~(new & np.append(new[1:], True))]
    del order, open_, slots, ends, new
    while len(left):
        # both ranks in a word; among equal ones any order will do
        pair = rank[left].astype(np.int64)
        head_bits = n.bit_length()
        pair <<= head_bits
        for k in range(0, len(left), PART):
            pair[k : k + PART] |= rank[np.minimum(left[k : k + PART].astype(np.int64) + h, n - 1)]
        o = np.argsort(pair)
        left = left[o]
        del o
        pair.sort()
        first = (pair >> head_bits).astype(place)
        new = np.append(True, pair[1:] != pair[:-1])
        del pair
        head = np.append(True, first[1:] != first[:-1])
        at = np.arange(len(left), dtype=place)
        start = np.maximum.accumulate(np.where(new, at, place(0)))
        rank[left] = first + start - np.maximum.accumulate(np.where(head, at, place(0)))
        left = left[~(new & np.append(new[1:], True))]
        h *= 2
        del first, new, head, at, start
    out = np.empty(n, place)
    for k in range(0, n, PART):
        out[rank[k : k + PART]] = np.arange(k, min(k + PART, n))
    return out


def transform(codes: np.ndarray, order: np.ndarray) -> np.ndarray:
    """The symbol before each suffix; a terminator before a text's first."""
    out = np.empty(len(order), codes.dtype)
    for at in range(0, len(order), PART):
        now = order[at : at + PART]
        out[at : at + PART] = np.where(now > 0, codes[np.maximum(now - 1, 0)], 0)
    return out


class Joined:
    """Places of a transform's symbols in the joined vector, by position, made for each slice that is asked for."""

    def __init__(self, s: np.ndarray):
        self.s = s

    def __len__(self) -> int:
        return len(self.s)

    def __getitem__(self, at: slice) -> np.ndarray:
        return self.s[at].astype(np.int64) * len(self.s) + np.arange(*at.indices(len(self.s)))


def inverse(s: np.ndarray, texts: int) -> list[np.ndarray]:
    """The texts' codes, from the transform: text d's terminator is the d-th suffix."""
    first = np.concatenate([[0], np.cumsum(np.bincount(s, minlength=1))])
    by = np.argsort(s, kind="stable")
    before = np.empty(len(s), np.int64)
    before[by] = np.arange(len(s)) - first[s[by]]
    out = []
    for d in range(texts):
        at, found = d, []
        while (c := int(s[at])) != 0:
            found.append(c)
            at = int(first[c] + before[at])
        out.append(np.array(found[::-1], np.int64))
    return out


class Asked:
    """A batch's rounds of distinct requests to one transform, with their answers, and the counts they lead to."""

    def __init__(self):
        self.rounds, self.requests, self.shared_ns, self.counts = [], 0, 0.0, None


class ShardIndex:
    """Counts patterns in one shard by backward search."""

    def __init__(self, structure, layout, unit, alphabet, c_before, n, body, options):
        self.structure, self.layout, self.unit, self.alphabet = structure, layout, unit, alphabet
        self.c_before, self.n, self.body, self.options = c_before, n, body, options

    @property
    def sigma(self) -> int:
        return len(self.alphabet) + 1

    @classmethod
    def build(cls, texts: list[str], structure="zs", layout="joined", unit="char", **options) -> "ShardIndex":
        if structure not in vectors.STRUCTURES and structure not in WAVELETS:
            raise ValueError(f"unknown structure {structure!r}")
        if layout not in LAYOUTS:
            raise ValueError(f"unknown layout {layout!r}")
        codes, alphabet = concatenated(texts, unit)[:2]
        codes = codes.astype(np.min_scalar_type(len(alphabet)))
        s = transform(codes, suffix_order(codes, None, len(alphabet) + 1))
        del codes
        return cls.of_transform(s, alphabet, structure, layout, unit, **options)

    @classmethod
    def of_transform(cls, s: np.ndarray, alphabet: np.ndarray, structure="zs", layout="joined", unit="char", **options) -> "ShardIndex":
        """From a transform that is there already, so that several indexes can share it."""
        sigma, n = len(alphabet) + 1, len(s)
        counts = np.bincount(s, minlength=sigma)
        c_before = np.concatenate([[0], np.cumsum(counts)])
        if structure in WAVELETS:
            shape, rrr = WAVELETS[structure]
            body = Wavelet.build(s, sigma, shape, rrr)
        elif (structure, layout) == ("plain", "joined"):  # bits can be set in any order
            body = vectors.build(structure, Joined(s), sigma * n, **options)
        else:
            # positions of each symbol, in order; small codes are dealt out instead of compared
            by = np.argsort(s.astype(np.uint16) if sigma <= 1 << 16 else s, kind="stable")
            if layout == "joined":
                body = vectors.build(structure, s[by].astype(np.int64) * n + by, sigma * n, sigma=sigma, **options)
            else:
                body = [vectors.build(structure, by[c_before[c] : c_before[c + 1]], n, sigma=sigma, **options) for c in range(sigma)]
        return cls(structure, layout, unit, alphabet, c_before, n, body, options)

    def before(self, c: np.ndarray, i: np.ndarray, work: Work) -> np.ndarray:
        """Suffixes that start with a smaller symbol than c, and those of c among the first i."""
        work.add("ranks", len(c))
        if self.structure in WAVELETS:
            return self.c_before[c] + self.body.rank(c, i, work)
        if self.layout == "joined":
            return self.body.rank(c * self.n + i, work)
        out = np.empty(len(c), np.int64)
        order = np.argsort(c, kind="stable")
        edge = np.flatnonzero(np.concatenate([[True], c[order][1:] != c[order][:-1], [True]]))
        for a, b in zip(edge[:-1], edge[1:]):
            at = order[a:b]
            sym = int(c[at[0]])
            out[at] = self.c_before[sym] + self.body[sym].rank(i[at], work)
        return out

    def encode(self, patterns: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """(codes, right-aligned, -1 where absent; lengths)."""
        raw, size = flat_symbols(patterns, self.unit)
        out = np.zeros((len(size), max(1, int(size.max(initial=0)))), np.int64)
        if len(self.alphabet):
            at = np.minimum(np.searchsorted(self.alphabet, raw), len(self.alphabet) - 1)
            found = np.where(self.alphabet[at] == raw, at + 1, -1)
        else:
            found = np.full(len(raw), -1, np.int64)
        out[np.arange(out.shape[1]) >= out.shape[1] - size[:, None]] = found
        return out, size

    def count(self, patterns: list[str], work: Work | None = None, steps: list | None = None, asked: Asked | None = None) -> np.ndarray:
        """Occurrences of each pattern; the empty one occurs before every symbol and terminator.

        asked: kept between indexes of one transform. The first leaves its rounds of requests there; another answers them all,
        and only if an answer differs it searches by itself. CPU time has the part that rounds share either way.
        """
        work = Work() if work is None else work
        if asked is not None and asked.counts is not None:
            began, mine = time.process_time(), Work()
            if all(np.array_equal(self.before(c, i, mine), found) for c, i, found in asked.rounds):
                mine.add("requests", asked.requests)
                mine.add("cpu_ns", asked.shared_ns + (time.process_time() - began) * 1e9)
                for name, value in mine.items():
                    work.add(name, value)
                return asked.counts
            asked = None
        inside = 0.0
        codes, size = self.encode(patterns)
        began = time.process_time()
        lo, hi = np.zeros(len(size), np.int64), np.full(len(size), self.n, np.int64)
        live = np.arange(len(size))
        for t in range(1, codes.shape[1] + 1):
            live = live[(size[live] >= t) & (hi[live] > lo[live])]
            if not len(live):
                break
            c = codes[live, -t]
            hi[live[c < 0]] = lo[live[c < 0]]
            live, c = live[c >= 0], c[c >= 0]
            if not len(live):
                continue
            # equal requests of different patterns are answered once
            sym = np.concatenate([c, c])
            pos = np.concatenate([lo[live], hi[live]])
            distinct, back = np.unique(sym * (self.n + 1) + pos, return_inverse=True)
            sym_, pos_ = distinct // (self.n + 1), distinct % (self.n + 1)
            entered = time.process_time()
            answers = self.before(sym_, pos_, work)
            inside += time.process_time() - entered
            found = answers[back]
            lo[live], hi[live] = found[: len(live)], found[len(live) :]
            work.add("requests", len(sym))
            if asked is not None:
                asked.rounds.append((sym_, pos_, answers))
                asked.requests += len(sym)
            if steps is not None:
                steps.append((t, len(live), len(distinct)))
        took = time.process_time() - began
        work.add("cpu_ns", took * 1e9)
        if asked is not None:
            asked.counts, asked.shared_ns = np.maximum(hi - lo, 0), (took - inside) * 1e9
        return np.maximum(hi - lo, 0)

    def size(self) -> tuple[int, int]:
        """(payload, directory) bits, with the symbol counts among the latter."""
        bodies = self.body if isinstance(self.body, list) else [self.body]
        sizes = [b.size() for b in bodies]
        return sum(s[0] for s in sizes), sum(s[1] for s in sizes) + 64 * len(self.c_before)

    def info(self) -> list[dict]:
        bodies = self.body if isinstance(self.body, list) else [self.body]
        return [b.info() | {"m": b.m, "n": b.n} for b in bodies] if self.structure not in WAVELETS else []

    def dump(self) -> bytes:
        arrays = {"alphabet": self.alphabet, "c_before": self.c_before, "n": np.array([self.n])}
        if isinstance(self.body, list):
            for k, b in enumerate(self.body):
                arrays |= nest(f"body{k}", b.arrays())
        else:
            arrays |= nest("body", self.body.arrays())
        return dump(arrays)

    @classmethod
    def load(cls, blob: bytes, structure="zs", layout="joined", unit="char", **options) -> "ShardIndex":
        a = load(blob)
        if structure in WAVELETS:
            body = Wavelet.of(part("body", a))
        elif layout == "joined":
            body = vectors.restore(structure, part("body", a), **options)
        else:
            groups: dict[str, dict] = {}
            for k, v in a.items():
                head, _, rest = k.partition("/")
                if head.startswith("body"):
                    groups.setdefault(head, {})[rest] = v
            body = [vectors.restore(structure, groups[f"body{k}"], **options) for k in range(len(groups))]
        return cls(structure, layout, unit, a["alphabet"], a["c_before"], int(a["n"][0]), body, options)
