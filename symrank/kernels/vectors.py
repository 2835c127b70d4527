"""Compressed bitvectors: Elias-Fano, bitmaps of filled buckets, and split upper parts. All answer rank and select."""

from __future__ import annotations

import numpy as np

from symrank.functions import sizing

from .bits import BYTES, PART, Bits, Fields, Work, low_mask, nest, part, smaller_lanes, summed_lanes

PROBES = ("linear", "binary", "wide", "two_level", "auto")
BOUNDS = ("two_select", "select_scan")
LANES, STRIDE = 8, 16


def below(lower: Fields, lo: np.ndarray, hi: np.ndarray, r: np.ndarray, probe: str, work: Work) -> np.ndarray:
    """How many of the sorted remainders lower[lo:hi] are smaller than r, for each request."""
    if probe == "auto":
        probe = sizing.probe_of(lower.ell)
    if probe in ("wide", "two_level") and lower.ell > 8:
        probe = "binary"  # lanes hold eight bits
    if probe == "binary":
        return by_halves(lower, lo, hi, r, work) - lo
    if probe == "linear":
        return one_by_one(lower, lo, hi - lo, r, 1, work)
    start, end = lo, hi
    if probe == "two_level":
        # every STRIDE-th remainder until one isn't smaller, then what is between it and the one before
        passed = one_by_one(lower, lo, -(-(hi - lo) // STRIDE), r, STRIDE, work)
        start = lo + np.maximum(passed - 1, 0) * STRIDE
        end = np.minimum(start + STRIDE, hi)
    return by_lanes(lower, start, end, r, work) + (start - lo)


def by_halves(lower: Fields, lo: np.ndarray, hi: np.ndarray, r: np.ndarray, work: Work) -> np.ndarray:
    a, b = lo.copy(), hi.copy()
    while (open_ := a < b).any():
        mid = (a + b) >> 1
        less = lower.get(np.minimum(mid, max(0, lower.n - 1))) < r
        work.add("compared", open_.sum())
        a, b = np.where(open_ & less, mid + 1, a), np.where(open_ & ~less, mid, b)
    return a


def one_by_one(lower: Fields, lo: np.ndarray, size: np.ndarray, r: np.ndarray, stride: int, work: Work) -> np.ndarray:
    """Of `size` remainders, every stride-th from lo on, those smaller than r; each request stops at the first that isn't."""
    found, live, k = np.zeros(len(lo), np.int64), np.flatnonzero(size > 0), 0
    while len(live):
        work.add("compared", len(live))
        live = live[lower.get(lo[live] + k * stride) < r[live]]
        k += 1
        found[live] = k
        live = live[size[live] > k]
    return found


def by_lanes(lower: Fields, lo: np.ndarray, hi: np.ndarray, r: np.ndarray, work: Work) -> np.ndarray:
    """LANES remainders at a time, each in a byte of a word, compared with r in all bytes by one subtraction."""
    found, live, k = np.zeros(len(lo), np.int64), np.flatnonzero(hi > lo), 0
    wanted = r.astype(np.uint64) * BYTES
    while len(live):
        work.add("compared", len(live))
        at = lo[live] + k
        here = np.minimum(hi[live] - at, LANES)
        less = smaller_lanes(lower.eight(at), wanted[live]) & low_mask(8 * here)
        n = np.bitwise_count(less).astype(np.int64)
        k += LANES
        found[live] += n
        live = live[(n == LANES) & (hi[live] - lo[live] > k)]
    return found


class Plain:
    """The bits themselves."""

    kind = "plain"

    def __init__(self, bits: Bits):
        self.bits, self.m, self.n = bits, bits.m, bits.n

    @classmethod
    def build(cls, x, m, **_) -> "Plain":
        return cls(Bits.at(x, m))

    def rank(self, i, work):
        return self.bits.rank(i, work)

    def select(self, k, work):
        return self.bits.select(k, work)

    def size(self):
        return self.bits.size()

    def info(self):
        return {"ell": 0, "filled": 0}

    def arrays(self):
        return self.bits.arrays()

    @classmethod
    def of(cls, a, **_):
        return cls(Bits.of(a))


class SortedArray:
    """The members themselves, searched by bisection."""

    kind = "sorted"

    def __init__(self, x: np.ndarray, m: int):
        self.x, self.m, self.n = x, m, len(x)

    @classmethod
    def build(cls, x, m, **_):
        return cls(np.asarray(x, np.int64), m)

    def rank(self, i, work):
        work.add("compared", len(i) * max(1, self.n.bit_length()))
        return np.searchsorted(self.x, i)

    def select(self, k, work):
        return self.x[k]

    def size(self):
        return 64 * self.n, 0

    def info(self):
        return {"ell": 0, "filled": 0}

    def arrays(self):
        return {"x": self.x, "head": np.array([self.m])}

    @classmethod
    def of(cls, a, **_):
        return cls(a["x"], int(a["head"][0]))


class EliasFano:
    """Remainders in order, and bucket sizes in unary: a zero for each member, a one after each bucket."""

    kind = "ef"

    def __init__(self, lower: Fields, upper: Bits, m: int, trim: bool, probe: str = "binary", bounds: str = "select_scan"):
        self.lower, self.upper, self.m, self.n, self.ell, self.trim = lower, upper, m, lower.n, lower.ell, trim
        self.probe, self.bounds = probe, bounds

    @classmethod
    def build(cls, x, m, width="qfloor1", trim=True, probe="binary", bounds="select_scan", **_):
        x = np.asarray(x, np.int64)
        ell = sizing.width(m, len(x), width)
        count = sizing.buckets(m, ell) if trim else max(sizing.buckets(m, ell), 1 << max(0, sizing.word_bits(m) - ell))
        ends = np.cumsum(np.bincount(x >> ell, minlength=count)) + np.arange(count) if count else np.empty(0, np.int64)
        return cls(Fields.pack(x & ((1 << ell) - 1), ell), Bits.at(ends, len(x) + count), m, trim, probe, bounds)

    def bucket(self, b: np.ndarray, work: Work) -> tuple[np.ndarray, np.ndarray]:
        """Index range of the remainders of buckets b."""
        before = np.where(b > 0, self.upper.select(np.maximum(b - 1, 0), work), -1)
        lo = before + 1 - b
        if self.bounds == "two_select":
            return lo, self.upper.select(b, work) - b
        # the next one after `before`, word by word
        at = before + 1
        word = at >> 6
        w = self.upper.words[word] & ~((np.uint64(1) << (at & 63).astype(np.uint64)) - np.uint64(1))
        while (empty := w == 0).any():
            word = word + empty
            w = np.where(empty, self.upper.words[np.minimum(word, len(self.upper.words) - 1)], w)
        end = word * 64 + np.bitwise_count((w & -w.astype(np.int64).view(np.uint64)) - np.uint64(1)).astype(np.int64)
        work.add("scanned_bits", (end - at + 1).sum())
        return lo, end - b

    def rank(self, i, work):
        if not self.n:
            return np.zeros(len(i), np.int64)
        inside = i < self.m
        q = np.where(inside, i, 0)
        lo, hi = self.bucket(q >> self.ell, work)
        found = lo + below(self.lower, lo, hi, q & ((1 << self.ell) - 1), self.probe, work)
        return np.where(inside, found, self.n)

    def select(self, k, work):
        # before the k-th zero of the upper part stand k zeros, and a one for each bucket before its own
        return (self.upper.select0(k, work) - k << self.ell) | self.lower.get(k)

    def size(self):
        return self.n * self.ell + self.upper.m, self.upper.size()[1]

    def info(self):
        return {"ell": self.ell, "filled": 0}

    def arrays(self):
        return nest("lower", self.lower.arrays()) | nest("upper", self.upper.arrays()) | {"head": np.array([self.m, self.trim])}

    @classmethod
    def of(cls, a, probe="binary", bounds="select_scan", **_):
        return cls(Fields.of(part("lower", a)), Bits.of(part("upper", a)), int(a["head"][0]), bool(a["head"][1]), probe, bounds)


def filled_by_width(x: np.ndarray, m: int) -> list[int]:
    """Filled buckets at every width from 0: two sorted neighbours part at the widths up to their highest bit that differs.
    Takes what x has, however long the vector is; alphabets of tokens make it many times the text."""
    x = np.asarray(x, np.int64)
    if (x[1:] < x[:-1]).any():
        x = np.sort(x)
    bits = sizing.word_bits(m)
    parted = np.zeros(65, np.int64)
    for at in range(0, len(x) - 1, PART):
        now = x[at : at + PART + 1]
        differ = (now[1:] ^ now[:-1]).view(np.uint64)
        for step in (1, 2, 4, 8, 16, 32):
            differ |= differ >> np.uint64(step)
        parted += np.bincount(np.bitwise_count(differ), minlength=65)
    # a width of ell parts those whose highest difference is bit ell, counted from 1 as ell + 1, or a higher one
    over = np.cumsum(parted[::-1])[::-1]
    return [int(len(x) > 0) + int(over[ell + 1]) for ell in range(bits + 1)]


class ZeroSkip:
    """A bit for each bucket: filled or not; and the bitmaps of the filled ones, side by side."""

    kind = "zs"

    def __init__(self, upper: Bits, lower: Bits, ell: int, m: int):
        self.upper, self.lower, self.ell, self.m = upper, lower, ell, m
        self.n = lower.n if ell else upper.n

    @staticmethod
    def choose(x, m, width, sigma=1) -> int:
        if isinstance(width, int):
            return max(0, min(width, sizing.word_bits(m)))
        if width == "worst_case":
            return min(sizing.zs_width_worst(sigma), sizing.word_bits(m))
        if width == "clustered":
            return min(sizing.zs_width_clustered(sigma), sizing.word_bits(m))
        if width == "runs":
            runs = 1 + int((np.diff(x) > 1).sum()) if len(x) else 0
            return min(sizing.zs_width_runs(m, runs), sizing.word_bits(m))
        if width not in ("best", "qfloor1"):
            raise ValueError(f"unknown width {width!r}")
        sizes = [sizing.zs_bits(m, ell, f) for ell, f in enumerate(filled_by_width(x, m))]
        return int(np.argmin(sizes)) if sizes else 0

    @classmethod
    def build(cls, x, m, width="best", sigma=1, **_):
        x = np.asarray(x, np.int64)
        ell = cls.choose(x, m, width, sigma)
        b = x >> ell
        first = np.concatenate([[True], b[1:] != b[:-1]]) if len(b) else np.empty(0, bool)
        upper = Bits.at(b[first], sizing.buckets(m, ell))
        if not ell:
            return cls(upper, Bits.at([], 0), 0, m)
        j = np.cumsum(first) - 1
        return cls(upper, Bits.at((j << ell) + (x & ((1 << ell) - 1)), int(first.sum()) << ell), ell, m)

    def rank(self, i, work):
        b = i >> self.ell
        j = self.upper.rank(b, work)
        if not self.ell:
            return j
        hit = (b < self.upper.m) & (self.upper.get(np.minimum(b, max(0, self.upper.m - 1))) == 1)
        return self.lower.rank((j << self.ell) + np.where(hit, i & ((1 << self.ell) - 1), 0), work)

    def select(self, k, work):
        if not self.ell:
            return self.upper.select(k, work)
        p = self.lower.select(k, work)
        return (self.upper.select(p >> self.ell, work) << self.ell) | (p & ((1 << self.ell) - 1))

    def size(self):
        (a, b), (c, d) = self.upper.size(), self.lower.size() if self.ell else (0, 0)
        return a + c, b + d

    def info(self):
        return {"ell": self.ell, "filled": self.upper.n}

    def arrays(self):
        return nest("upper", self.upper.arrays()) | nest("lower", self.lower.arrays()) | {"head": np.array([self.ell, self.m])}

    @classmethod
    def of(cls, a, **_):
        return cls(Bits.of(part("upper", a)), Bits.of(part("lower", a)), int(a["head"][0]), int(a["head"][1]))


class SplitUpper:
    """Remainders as in Elias-Fano; a bit for each bucket and an array of the filled buckets' sizes, less one."""

    kind = "pu"

    def __init__(self, lower: Fields, upper: Bits, sizes: Fields, sums: Fields, sample: int, m: int, probe: str = "auto"):
        self.lower, self.upper, self.sizes, self.sums, self.sample, self.m = lower, upper, sizes, sums, sample, m
        self.n, self.ell, self.probe = lower.n, lower.ell, probe

    @classmethod
    def build(cls, x, m, width="qfloor1", probe="auto", sample=None, **_):
        x = np.asarray(x, np.int64)
        ell = sizing.width(m, len(x), width)
        filled, count = np.unique(x >> ell, return_counts=True)
        sample = sample or sizing.pu_sample(len(x), ell)
        starts = np.cumsum(count) - count
        sums = np.append(starts[::sample], len(x)) if len(starts) else np.zeros(1, np.int64)
        return cls(Fields.pack(x & ((1 << ell) - 1), ell), Bits.at(filled, sizing.buckets(m, ell)), Fields.pack(count - 1, ell), Fields.pack(sums, sizing.word_bits(len(x) + 1)), sample, m, probe)

    def starts(self, j: np.ndarray, work: Work) -> np.ndarray:
        """Members before the j-th filled bucket: the nearest stored sum and the sizes since, eight in one step if they fit in bytes."""
        first, left = j - j % self.sample, j % self.sample
        out = self.sums.get(j // self.sample) + left
        if self.ell > 8:
            for k in range(int(left.max(initial=0))):
                more = left > k
                work.add("summed_sizes", more.sum())
                out[more] += self.sizes.get(first[more] + k)
            return out
        for k in range(0, int(left.max(initial=0)), LANES):
            more = np.flatnonzero(left > k)
            work.add("summed_sizes", len(more))
            out[more] += summed_lanes(self.sizes.eight(first[more] + k) & low_mask(8 * np.minimum(left[more] - k, LANES)))
        return out

    def rank(self, i, work):
        if not self.n:
            return np.zeros(len(i), np.int64)
        inside = i < self.m
        q = np.where(inside, i, 0)
        b = q >> self.ell
        j = self.upper.rank(b, work)
        hit = self.upper.get(b) == 1
        full = j >= self.upper.n
        lo = np.where(full, self.n, self.starts(np.minimum(j, max(0, self.upper.n - 1)), work))
        size = np.where(hit, self.sizes.get(np.minimum(j, max(0, self.sizes.n - 1))) + 1, 0)
        found = lo + below(self.lower, lo, lo + size, q & ((1 << self.ell) - 1), self.probe, work)
        return np.where(inside, found, self.n)

    def select(self, k, work):
        a, b = np.zeros(len(k), np.int64), np.full(len(k), max(0, self.upper.n - 1), np.int64)
        while (a < b).any():
            mid = (a + b + 1) >> 1
            ok = self.starts(mid, work) <= k
            a, b = np.where((a < b) & ok, mid, a), np.where((a < b) & ~ok, mid - 1, b)
        return (self.upper.select(a, work) << self.ell) | self.lower.get(k)

    def size(self):
        return self.lower.size() + self.upper.m + self.sizes.size(), self.upper.size()[1] + self.sums.size()

    def info(self):
        return {"ell": self.ell, "filled": self.upper.n}

    def arrays(self):
        return nest("lower", self.lower.arrays()) | nest("upper", self.upper.arrays()) | nest("sizes", self.sizes.arrays()) | nest("sums", self.sums.arrays()) | {"head": np.array([self.sample, self.m])}

    @classmethod
    def of(cls, a, probe="auto", **_):
        return cls(Fields.of(part("lower", a)), Bits.of(part("upper", a)), Fields.of(part("sizes", a)), Fields.of(part("sums", a)), int(a["head"][0]), int(a["head"][1]), probe)


#: Structure name: class and the options it implies.
STRUCTURES = {
    "plain": (Plain, {}),
    "sorted": (SortedArray, {}),
    "ef_library": (EliasFano, {"trim": False, "width": "qfloor1", "probe": "linear", "bounds": "two_select"}),
    "ef_trimmed": (EliasFano, {"trim": True, "width": "qfloor1", "probe": "binary", "bounds": "select_scan"}),
    "zs": (ZeroSkip, {"width": "best"}),
    "pu": (SplitUpper, {"width": "qfloor1", "probe": "auto"}),
}


def build(structure: str, x: np.ndarray, m: int, **options):
    kind, defaults = STRUCTURES[structure]
    return kind.build(x, m, **{**defaults, **{k: v for k, v in options.items() if v is not None}})


def restore(structure: str, arrays: dict[str, np.ndarray], **options):
    kind, defaults = STRUCTURES[structure]
    return kind.of(arrays, **{**defaults, **{k: v for k, v in options.items() if v is not None}})


def predecessor(v, x: np.ndarray, work: Work) -> np.ndarray:
    """Largest member <= x, or -1."""
    r = v.rank(np.clip(x + 1, 0, v.m), work)
    return np.where(r > 0, v.select(np.maximum(r - 1, 0), work) if v.n else 0, -1)


def successor(v, x: np.ndarray, work: Work) -> np.ndarray:
    """Smallest member >= x, or -1."""
    r = v.rank(np.clip(x, 0, v.m), work)
    return np.where(r < v.n, v.select(np.minimum(r, max(0, v.n - 1)), work) if v.n else 0, -1)
