"""Wavelet trees over symbol codes, balanced or Huffman-shaped, on plain or block-compressed bits."""

from __future__ import annotations

import heapq
from functools import lru_cache

import numpy as np

from .bits import PART, Bits, Fields, Work, low_mask, nest, part, summed_lanes

RRR_BLOCK, RRR_SUPER = 15, 32


def balanced_codes(sigma: int) -> dict[int, str]:
    width = max(0, (sigma - 1).bit_length())
    return {c: format(c, f"0{width}b") if width else "" for c in range(sigma)}


def huffman_codes(counts: dict[int, int]) -> dict[int, str]:
    """Codes by least frequency, then smallest symbol."""
    heap = [(n, c, c) for c, n in sorted(counts.items()) if n > 0]
    symbols = [c for _, c, _ in heap]
    heapq.heapify(heap)
    pairs = []
    while len(heap) > 1:
        a, b = heapq.heappop(heap), heapq.heappop(heap)
        heapq.heappush(heap, (a[0] + b[0], min(a[1], b[1]), ~len(pairs)))
        pairs.append((a[2], b[2]))
    # from the root, the last pair, down; a pair is told by the complement of its place, a symbol by itself
    codes = {~(len(pairs) - 1) if pairs else c: "" for c in symbols[:1]}
    for k in range(len(pairs) - 1, -1, -1):
        code = codes.pop(~k)
        codes[pairs[k][0]], codes[pairs[k][1]] = code + "0", code + "1"
    return {c: codes[c] for c in symbols}


def aligned(codes: list[str]) -> tuple[np.ndarray, np.ndarray, int]:
    """(codes as numbers, their first bit the highest of all lengths; lengths; the longest)."""
    size = np.array([len(c) for c in codes], np.int64)
    depth = int(size.max(initial=0))
    return np.array([int(c or "0", 2) for c in codes], np.int64) << (depth - size), size, depth


@lru_cache(1)
def rrr_tables() -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(class of a block, offset within its class, start of each class in the decoding table, decoding table)."""
    values = np.arange(1 << RRR_BLOCK)
    kind = np.bitwise_count(values.astype(np.uint64)).astype(np.int64)
    decode = np.argsort(kind, kind="stable")
    first = np.searchsorted(kind[decode], np.arange(RRR_BLOCK + 2))
    offset = np.empty(1 << RRR_BLOCK, np.int64)
    offset[decode] = np.arange(1 << RRR_BLOCK) - first[kind[decode]]
    return kind, offset, first, decode


def rrr_offset_bits() -> np.ndarray:
    first = rrr_tables()[2]
    return np.array([max(0, int(n - 1).bit_length()) for n in np.diff(first)], np.int64)


@lru_cache(1)
def rrr_pair_bits() -> np.ndarray:
    """Bits of the offsets of the two classes in a byte."""
    width = rrr_offset_bits()
    return (width[:, None] + width[None, :]).reshape(-1).astype(np.uint8)


LOW_HALVES = np.uint64(0x0F0F0F0F0F0F0F0F)


class RRR:
    """Blocks of RRR_BLOCK bits as (number of ones, index among those with as many), the indexes in as few bits as their
    class needs; counts, and where the indexes go on, per RRR_SUPER blocks."""

    def __init__(self, m: int, kinds: Fields, offsets: np.ndarray, ranks: Fields, places: Fields):
        self.m, self.kinds, self.offsets, self.ranks, self.places = m, kinds, offsets, ranks, places
        self.n = int(ranks.get(np.array([ranks.n - 1]))[0])
        self.width = rrr_offset_bits()

    @classmethod
    def at(cls, positions: np.ndarray, m: int) -> "RRR":
        kind, offset, _, _ = rrr_tables()
        blocks = (m // RRR_BLOCK // RRR_SUPER + 1) * RRR_SUPER
        value = np.zeros(blocks, np.int64)
        for at in range(0, len(positions), PART):
            p = np.asarray(positions[at : at + PART], np.int64)
            np.bitwise_or.at(value, p // RRR_BLOCK, 1 << (p % RRR_BLOCK))
        kinds = kind[value]
        ranks = np.concatenate([[0], np.cumsum(kinds.reshape(-1, RRR_SUPER).sum(1))])
        bits = rrr_offset_bits()[kinds]
        ends = np.cumsum(bits)
        words, start, total = np.zeros((int(ends[-1]) >> 6) + 2, np.uint64), ends - bits, int(ends[-1])
        word, off = start >> 6, (start & 63).astype(np.uint64)
        v = offset[value].astype(np.uint64)
        np.bitwise_or.at(words, word, v << off)
        over = (start & 63) + bits > 64
        np.bitwise_or.at(words, word[over] + 1, v[over] >> (np.uint64(64) - off[over]))
        return cls(m, Fields.pack(kinds, 4), words, Fields.pack(ranks, (m + 1).bit_length()), Fields.pack(start[::RRR_SUPER], max(1, total.bit_length())))

    def rank(self, i: np.ndarray, work: Work | None = None) -> np.ndarray:
        block, inside = i // RRR_BLOCK, i % RRR_BLOCK
        sup = block // RRR_SUPER
        # the classes of a superblock are two words of sixteen fields; those before the block stay, others are class 0
        two = self.kinds.words[(sup * 2)[:, None] + np.arange(2)]
        left = block - sup * RRR_SUPER
        kind = (two[np.arange(len(i)), left >> 4] >> ((left & 15) * 4).astype(np.uint64) & np.uint64(15)).astype(np.int64)
        two &= low_mask(np.clip(4 * left[:, None] - np.array([0, 64]), 0, 64))
        upto = (summed_lanes(two & LOW_HALVES) + summed_lanes(two >> np.uint64(4) & LOW_HALVES)).sum(1)
        # offsets of class 0 take no bits
        start = self.places.get(sup) + rrr_pair_bits()[two.view(np.uint8)].sum(1, dtype=np.int64)
        offset = Fields(self.offsets, 1, 0).read(start) & low_mask(self.width[kind])
        _, _, first, decode = rrr_tables()
        value = decode[first[kind] + offset.astype(np.int64)]
        if work is not None:
            work.add("summed_classes", (block - sup * RRR_SUPER + 1).sum())
        return self.ranks.get(sup) + upto + np.bitwise_count((value & ((1 << inside) - 1)).astype(np.uint64)).astype(np.int64)

    def size(self) -> tuple[int, int]:
        """Bits of classes and offsets; of counts and places."""
        return self.kinds.size() + 64 * (len(self.offsets) - 1), self.ranks.size() + self.places.size()

    def arrays(self):
        return nest("kinds", self.kinds.arrays()) | nest("ranks", self.ranks.arrays()) | nest("places", self.places.arrays()) | {"offsets": self.offsets, "m": np.array([self.m])}

    @classmethod
    def of(cls, a):
        return cls(int(a["m"][0]), Fields.of(part("kinds", a)), a["offsets"], Fields.of(part("ranks", a)), Fields.of(part("places", a)))


def packed(bits: np.ndarray) -> np.ndarray:
    """Words of the bits, and one more where they end with a word."""
    words = np.zeros((len(bits) // 64 + 1) * 8, np.uint8)
    words[: -(-len(bits) // 8)] = np.packbits(bits, bitorder="little")
    return words.view(np.uint64)


#: Nodes of a level that are parted one by one.
FEW = 256


def parted(level: np.ndarray, turn: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """The symbols of nodes of these sizes, each node's with turn 0 before those with turn 1, in order. Wide alphabets have
    many small nodes: these are all parted at once."""
    ends, out = np.cumsum(sizes), np.empty_like(level)
    if len(sizes) <= FEW:
        for a, b in zip((ends - sizes).tolist(), ends.tolist()):
            now, up = level[a:b], turn[a:b]
            zeros = b - int(np.count_nonzero(up))
            out[a:zeros], out[zeros:b] = now[~up], now[up]
        return out
    one, zero = np.flatnonzero(turn), np.flatnonzero(~turn)
    upto = np.searchsorted(one, ends)
    ones = np.diff(upto, prepend=0)
    # the j-th one of all goes as far from its node's end as it is from the node's last; zeros move up by the ones before
    out[np.repeat(ends - upto, ones) + np.arange(len(one))] = level[one]
    out[np.repeat(upto - ones, sizes - ones) + np.arange(len(zero))] = level[zero]
    return out


class Wavelet:
    """All nodes' bits in one array, node after node; a symbol's rank follows its code from the root."""

    kind = "wt"

    def __init__(self, bits, starts: np.ndarray, codes: list[str], n: int):
        self.bits, self.starts, self.codes, self.n = bits, starts, codes, n
        value, size, depth = aligned(codes)
        self.path = np.full((len(codes), depth), -1, np.int32)
        self.turn = np.zeros((len(codes), depth), np.int8)
        first = 0
        for k in range(depth):
            here = np.flatnonzero(size > k)
            nodes, at = np.unique(value[here] >> (depth - k), return_inverse=True)
            self.path[here, k], self.turn[here, k] = first + at, value[here] >> (depth - k - 1) & 1
            first += len(nodes)
        self.before = self.bits.rank(starts) if len(starts) else np.empty(0, np.int64)

    @classmethod
    def build(cls, s: np.ndarray, sigma: int, shape: str = "balanced", rrr: bool = False) -> "Wavelet":
        counts = np.bincount(s, minlength=sigma)
        by = huffman_codes(dict(enumerate(counts.tolist()))) if shape == "huffman" else balanced_codes(sigma)
        codes = [by.get(c, "") for c in range(sigma)]
        value, size, depth = aligned(codes)
        pieces, starts, total = [np.empty(0, bool)], [np.empty(0, np.int64)], 0
        # a level has the symbols that go on, node after node; the next one has each node's zeros before its ones
        level = np.asarray(s).astype(np.min_scalar_type(max(1, sigma)))
        for k in range(depth):
            if not (goes := size > k).all():
                level = level[goes[level]]
            here = np.flatnonzero(goes)
            nodes, at = np.unique(value[here] >> (depth - k), return_inverse=True)
            sizes = np.bincount(at, counts[here], len(nodes)).astype(np.int64)
            starts.append(total + np.cumsum(sizes) - sizes)
            turn = (value >> (depth - k - 1) & 1).astype(bool)[level]
            pieces.append(turn)
            total += len(level)
            level = parted(level, turn, sizes)
        del level
        bits = np.concatenate(pieces)
        del pieces
        body = RRR.at(np.flatnonzero(bits), total) if rrr else Bits(packed(bits), total)
        return cls(body, np.concatenate(starts), codes, len(s))

    def rank(self, c: np.ndarray, i: np.ndarray, work: Work) -> np.ndarray:
        """Occurrences of symbol c before position i."""
        i = np.array(i, np.int64)
        live = np.arange(len(i))
        for k in range(self.path.shape[1]):
            live = live[self.path[c[live], k] >= 0]
            if not len(live):
                break
            node, now = self.path[c[live], k], i[live]
            ones = self.bits.rank(self.starts[node] + now, work) - self.before[node]
            i[live] = np.where(self.turn[c[live], k] == 1, ones, now - ones)
            work.add("levels", len(live))
        return i

    def size(self):
        """Payload, and directory with the nodes' starts and the codes."""
        payload, directory = self.bits.size()
        return payload, directory + 64 * len(self.starts) + 8 * len("\n".join(self.codes))

    def arrays(self):
        return nest("bits", self.bits.arrays()) | {"starts": self.starts, "codes": np.frombuffer("\n".join(self.codes).encode() or b"\0", np.uint8), "head": np.array([self.n, isinstance(self.bits, RRR), len(self.codes)])}

    @classmethod
    def of(cls, a):
        bits = part("bits", a)
        codes = a["codes"].tobytes().decode().strip("\0").split("\n") if a["head"][2] else []
        return cls(RRR.of(bits) if a["head"][1] else Bits.of(bits), a["starts"], codes, int(a["head"][0]))


__all__ = ["Fields", "RRR", "Wavelet", "balanced_codes", "huffman_codes", "rrr_offset_bits"]
