"""Bit arrays with rank and select directories, packed fields, and the container of a shard's arrays."""

from __future__ import annotations

import json

import numpy as np

BLOCK_WORDS = 8
BLOCK = 64 * BLOCK_WORDS
SAMPLE = 512
#: Numbers that are worked on at a time where a step needs several copies of them; even.
PART = 1 << 18
ONE, ALL = np.uint64(1), np.uint64(0xFFFFFFFFFFFFFFFF)


def low_mask(k: np.ndarray) -> np.ndarray:
    """Words with the lowest k bits set, 0 <= k <= 64."""
    k = np.asarray(k, np.uint64)
    return np.where(k >= 64, ALL, (ONE << (k & np.uint64(63))) - ONE)


def bits_at(positions: np.ndarray, m: int) -> np.ndarray:
    """Words of a bit array of length m with ones at the positions."""
    words = np.zeros(m // 64 + 1, np.uint64)
    for at in range(0, len(positions), PART):
        p = np.asarray(positions[at : at + PART], np.int64)
        np.bitwise_or.at(words, p >> 6, ONE << (p & 63).astype(np.uint64))
    return words


def ones_of(words: np.ndarray) -> np.ndarray:
    return np.flatnonzero(np.unpackbits(words.view(np.uint8), bitorder="little"))


def in_word(w: np.ndarray, left: np.ndarray) -> np.ndarray:
    """Place of the left-th one of each word, by halves."""
    at = np.zeros(len(w), np.int64)
    for half in (32, 16, 8, 4, 2, 1):
        low = np.bitwise_count(w >> at.astype(np.uint64) & low_mask(half)).astype(np.int64)
        up = left >= low
        left, at = left - low * up, at + half * up
    return at


def halved(words: np.ndarray) -> np.ndarray:
    """Words of a bit array of half the length: the OR of each two neighbouring bits, packed."""
    if len(words) > PART:
        return np.concatenate([halved(words[at : at + PART]) for at in range(0, len(words), PART)])
    x = (words | words >> ONE) & np.uint64(0x5555555555555555)
    for step, mask in ((1, 0x3333333333333333), (2, 0x0F0F0F0F0F0F0F0F), (4, 0x00FF00FF00FF00FF), (8, 0x0000FFFF0000FFFF), (16, 0x00000000FFFFFFFF)):
        x = (x | x >> np.uint64(step)) & np.uint64(mask)
    if len(x) % 2:
        x = np.append(x, np.uint64(0))
    return x[::2] | x[1::2] << np.uint64(32)


def lanes(w: np.ndarray, ell: int) -> np.ndarray:
    """Words whose bytes are the eight lowest fields of `ell` <= 8 bits: fields move apart by halves, quarters, eighths."""
    for fields, lane in ((4, 32), (2, 16), (1, 8)):
        low = (1 << fields * ell) - 1
        keep = np.uint64(sum(low << at for at in range(0, 64, 2 * lane)))
        w = (w & keep) | (w << np.uint64(lane - fields * ell) & np.uint64(sum(low << at + lane for at in range(0, 64, 2 * lane))))
    return w


BYTES, HIGH, PAIRS = np.uint64(0x0101010101010101), np.uint64(0x8080808080808080), np.uint64(0x00FF00FF00FF00FF)


def smaller_lanes(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """The high bit of each byte of x that is smaller than the same byte of y."""
    less = ((x | HIGH) - (y & ~HIGH)) ^ ((x ^ ~y) & HIGH)
    return ((~x & y) | (~(x ^ y) & less)) & HIGH


def summed_lanes(x: np.ndarray) -> np.ndarray:
    """Sum of the eight bytes of each word."""
    return (((x & PAIRS) + (x >> np.uint64(8) & PAIRS)) * np.uint64(0x0001000100010001) >> np.uint64(48)).astype(np.int64)


class Work(dict):
    """Counts of elementary steps by name."""

    def add(self, name: str, n) -> None:
        self[name] = self.get(name, 0) + int(n)


#: The bits of a block before each of its places, as rows of words.
BEFORE = low_mask(np.clip(np.arange(BLOCK)[:, None] - 64 * np.arange(BLOCK_WORDS), 0, 64))


class Bits:
    """Plain bits with an absolute count per BLOCK bits."""

    def __init__(self, words: np.ndarray, m: int, directory: np.ndarray | None = None):
        self.m = int(m)
        self.words = np.asarray(words, np.uint64)
        blocks = self.m // BLOCK + 1
        if len(self.words) < blocks * BLOCK_WORDS:
            self.words = np.concatenate([self.words, np.zeros(blocks * BLOCK_WORDS - len(self.words), np.uint64)])
        self.blocks = self.words[: blocks * BLOCK_WORDS].reshape(blocks, BLOCK_WORDS)
        if directory is None:
            counts = np.bitwise_count(self.blocks).sum(1, dtype=np.int64)
            directory = np.concatenate([[0], np.cumsum(counts)])
        self.directory = np.asarray(directory, np.int64)
        self.n = int(self.directory[-1])
        self.zeros: np.ndarray | None = None

    @classmethod
    def at(cls, positions: np.ndarray, m: int) -> "Bits":
        return cls(bits_at(positions, (int(m) // BLOCK + 1) * BLOCK - 1), m)

    def get(self, i: np.ndarray) -> np.ndarray:
        return (self.words[i >> 6] >> (i & 63).astype(np.uint64) & ONE).astype(np.int64)

    def rank(self, i: np.ndarray, work: Work | None = None) -> np.ndarray:
        """Ones before position i, 0 <= i <= m."""
        block, inside = i >> 9, i & (BLOCK - 1)
        if work is not None:
            work.add("popcount_words", ((inside >> 6) + 1).sum())
        words = self.blocks[block]
        words &= BEFORE[inside]
        # eight counts are the bytes of a word
        return self.directory[block] + summed_lanes(np.bitwise_count(words).view(np.uint64)[:, 0])

    def select(self, k: np.ndarray, work: Work | None = None) -> np.ndarray:
        """Position of the k-th one, from 0; k must be below n."""
        block = np.searchsorted(self.directory, k, "right") - 1
        left = k - self.directory[block]
        upto = np.cumsum(np.bitwise_count(self.blocks[block]), 1, dtype=np.int16)
        word = (upto <= left.astype(np.int16)[:, None]).sum(1)
        left = left - np.where(word > 0, upto[np.arange(len(k)), np.maximum(word - 1, 0)], 0)
        if work is not None:
            work.add("selects", len(k))
            work.add("popcount_words", len(k) * 2)
        return block * BLOCK + word * 64 + in_word(self.words[block * BLOCK_WORDS + word], left)

    def select0(self, k: np.ndarray, work: Work | None = None) -> np.ndarray:
        """Position of the k-th zero, from 0; k must be below m - n."""
        if self.zeros is None:
            self.zeros = np.arange(len(self.directory), dtype=np.int64) * BLOCK - self.directory
        block = np.searchsorted(self.zeros, k, "right") - 1
        left = k - self.zeros[block]
        words = ~self.words[(block * BLOCK_WORDS)[:, None] + np.arange(BLOCK_WORDS)]
        upto = np.cumsum(np.bitwise_count(words).astype(np.int64), 1)
        word = (upto <= left[:, None]).sum(1)
        row = np.arange(len(k))
        left = left - np.where(word > 0, upto[row, np.maximum(word - 1, 0)], 0)
        if work is not None:
            work.add("selects", len(k))
            work.add("popcount_words", len(k) * 2)
        return block * BLOCK + word * 64 + in_word(words[row, word], left)

    def size(self) -> tuple[int, int]:
        """Payload and directory bits."""
        return self.m, 64 * (self.m // BLOCK + 2)

    def arrays(self) -> dict[str, np.ndarray]:
        return {"words": self.words, "directory": self.directory, "m": np.array([self.m])}

    @classmethod
    def of(cls, a: dict[str, np.ndarray]) -> "Bits":
        return cls(a["words"], int(a["m"][0]), a["directory"])


class Fields:
    """Fixed-width unsigned fields, packed."""

    def __init__(self, words: np.ndarray, ell: int, n: int):
        self.words, self.ell, self.n = words, int(ell), int(n)

    @classmethod
    def pack(cls, values: np.ndarray, ell: int) -> "Fields":
        words = np.zeros(len(values) * ell // 64 + 2, np.uint64)
        for at in range(0, len(values) if ell else 0, PART):
            v = np.asarray(values[at : at + PART], np.uint64)
            bit = np.arange(at, at + len(v), dtype=np.int64) * ell
            word, off = bit >> 6, (bit & 63).astype(np.uint64)
            np.bitwise_or.at(words, word, v << off)
            over = off.astype(np.int64) + ell > 64
            np.bitwise_or.at(words, word[over] + 1, v[over] >> (np.uint64(64) - off[over]))
        return cls(words, ell, len(values))

    def get(self, i: np.ndarray) -> np.ndarray:
        if not self.ell:
            return np.zeros(np.shape(i), np.int64)
        bit = np.asarray(i, np.int64) * self.ell
        word, off = bit >> 6, (bit & 63).astype(np.uint64)
        # in two shifts, as one by 64 is none
        high = self.words[word + 1] << ONE << (np.uint64(63) - off)
        return ((self.words[word] >> off | high) & np.uint64((1 << self.ell) - 1)).view(np.int64)

    def read(self, bit: np.ndarray) -> np.ndarray:
        """The 64 bits from each place on; beyond the last field they are anything."""
        word, off = bit >> 6, (bit & 63).astype(np.uint64)
        last = len(self.words) - 1
        high = self.words[np.minimum(word + 1, last)] << ONE << (np.uint64(63) - off)
        return self.words[np.minimum(word, last)] >> off | high

    def eight(self, i: np.ndarray) -> np.ndarray:
        """Fields i to i + 7, of at most eight bits, as the bytes of a word; beyond the last field they are anything."""
        return lanes(self.read(np.asarray(i, np.int64) * self.ell), self.ell)

    def size(self) -> int:
        return self.n * self.ell

    def arrays(self) -> dict[str, np.ndarray]:
        return {"words": self.words, "shape": np.array([self.ell, self.n])}

    @classmethod
    def of(cls, a: dict[str, np.ndarray]) -> "Fields":
        return cls(a["words"], int(a["shape"][0]), int(a["shape"][1]))


def dump(arrays: dict[str, np.ndarray]) -> bytes:
    """Named arrays as one byte string: a JSON table of contents, then the arrays, read back without copying."""
    contents, at, body = [], 0, []
    for name, a in arrays.items():
        a = np.ascontiguousarray(a)
        contents.append([name, a.dtype.str, list(a.shape), at, a.nbytes])
        pad = -a.nbytes % 8
        body += [a.reshape(-1).view(np.uint8).data, bytes(pad)]
        at += a.nbytes + pad
    head = json.dumps(contents).encode()
    head += b" " * (-(len(head) + 8) % 8)
    return b"".join([len(head).to_bytes(8, "little"), head, *body])


def load(blob: bytes) -> dict[str, np.ndarray]:
    n = int.from_bytes(blob[:8], "little")
    view = memoryview(blob)[8 + n :]
    return {name: np.frombuffer(view[at : at + size], dtype).reshape(shape) for name, dtype, shape, at, size in json.loads(bytes(blob[8 : 8 + n]))}


def nest(prefix: str, arrays: dict[str, np.ndarray]) -> dict[str, np.ndarray]:
    return {f"{prefix}/{k}": v for k, v in arrays.items()}


def part(prefix: str, arrays: dict[str, np.ndarray]) -> dict[str, np.ndarray]:
    return {k[len(prefix) + 1 :]: v for k, v in arrays.items() if k.startswith(prefix + "/")}
