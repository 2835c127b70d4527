"""Sets of numbers by key, such as inverted lists, stored as compressed bitvectors and asked in batches.

A set is cut into parts by ranges of its members, so a long one is built, stored and asked by several tasks. A part is a row
of bytes; requests meet the rows of their key, each row answers all of its requests at once, and the parts' answers are
added up.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from symrank.kernels import vectors
from symrank.kernels.bits import Work, dump, load

#: Members of a part lie in a range of 2^PART_BITS numbers.
PART_BITS = 24
ROWS = "key string, part long, n long, payload_bits long, stored_bytes long, blob binary"
#: Parts that are handed over together.
GROUP = 500


def _packed(structure: str, options: dict, bits: int):
    """On rows (key, x) sorted by key and x: a row for each key and range."""

    def made(key: str, part: int, x: np.ndarray) -> tuple:
        v = vectors.build(structure, x - (part << bits), int(x[-1]) - (part << bits) + 1, **options)
        blob = dump(v.arrays())
        return key, part, v.n, v.size()[0], len(blob), blob

    def batch(rows: list[tuple]) -> pa.RecordBatch:
        types = [pa.string(), *[pa.int64()] * 4, pa.binary()]
        return pa.record_batch([pa.array(c, t) for c, t in zip(zip(*rows), types)], [c.split()[0] for c in ROWS.split(", ")])

    def run(batches: Iterator[pa.RecordBatch]):
        held: list[np.ndarray] = []
        last, out = None, []
        for b in batches:
            keys, x = b.column(0).dictionary_encode(), b.column(1).to_numpy()
            if not len(x):
                continue
            code, part = keys.indices.to_numpy(), x >> bits
            cut = np.flatnonzero((code[1:] != code[:-1]) | (part[1:] != part[:-1])) + 1
            for lo, hi in zip([0, *cut], [*cut, len(x)]):
                now = keys.dictionary[int(code[lo])].as_py(), int(part[lo])
                if now != last and held:
                    out.append(made(*last, np.concatenate(held)))
                    held = []
                last = now
                held.append(x[lo:hi])
            if len(out) >= GROUP:
                yield batch(out)
                out = []
        if held:
            out.append(made(*last, np.concatenate(held)))
        if out:
            yield batch(out)

    return run


def _asked(structure: str, options: dict, bits: int):
    """On rows (key, part, blob, numbers): for each number its rank in the part, and the members next to it."""

    def run(batches):
        for b in batches:
            cols: list[list] = [[], [], [], [], []]
            for key, part, blob, asked in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), b.column(2), b.column(3)):
                v, i = vectors.restore(structure, load(blob.as_buffer()), **options), np.asarray(asked.values)
                base, work = part << bits, Work()
                at = np.clip(i - base, 0, v.m)
                r = v.rank(at, work)
                upto = v.rank(np.clip(i - base + 1, 0, v.m), work)
                before, after = np.full(len(i), -1), np.full(len(i), -1)
                before[upto > 0] = v.select(upto[upto > 0] - 1, work) + base
                after[r < v.n] = v.select(r[r < v.n], work) + base
                for c, x in zip(cols, (np.full(len(i), key, object), i, r, before, after)):
                    c.append(x)
            if cols[0]:
                cols = [np.concatenate(c) for c in cols]
                yield pa.record_batch([pa.array(cols[0], pa.string()), pa.array(cols[1]), pa.array(cols[2]), pa.array(cols[3], mask=cols[3] < 0), pa.array(cols[4], mask=cols[4] < 0)], ["key", "i", "rank", "predecessor", "successor"])

    return run


def _selected(structure: str, options: dict, bits: int):
    def run(batches):
        for b in batches:
            for key, part, blob, before, asked in zip(*(b.column(k).to_pylist() for k in (0, 1)), b.column(2), b.column(3).to_pylist(), b.column(4)):
                v, k = vectors.restore(structure, load(blob.as_buffer()), **options), np.asarray(asked.values)
                k = k[(k >= before) & (k < before + v.n)]
                x = v.select(k - before, Work()) + (part << bits) if len(k) else k
                yield pa.record_batch([pa.array([key] * len(k), pa.string()), pa.array(k), pa.array(x)], ["key", "k", "x"])

    return run


class Postings:
    def __init__(self, rows: DataFrame, structure: str, options: dict, bits: int):
        self.rows, self.structure, self.options, self.bits = rows, structure, options, bits

    @classmethod
    def build(cls, sets: DataFrame, structure: str = "zs", bits: int = PART_BITS, **options) -> "Postings":
        """sets: (key string, x long), x not negative; repeats count once."""
        parted = sets.select("key", "x").where("x is not null").withColumn("part", F.shiftright("x", bits)).repartition("key", "part").dropDuplicates(["key", "part", "x"])
        rows = parted.sortWithinPartitions("key", "x").select("key", "x").mapInArrow(_packed(structure, options, bits), ROWS)
        return cls(rows, structure, {k: v for k, v in options.items() if k in ("probe", "bounds")}, bits)

    def saved(self, save) -> "Postings":
        """The same over rows that `save` has written and reads back."""
        return Postings(save(self.rows), self.structure, self.options, self.bits)

    def near(self, requests: DataFrame) -> DataFrame:
        """(key, i, rank, predecessor, successor) from distinct (key, i): members below i, the last one up to i, the first from
        i on; null without one. Keys without a set are left out."""
        asked = requests.groupBy("key").agg(F.collect_set("i").alias("asked"))
        met = self.rows.select("key", "part", "blob").join(asked, "key").mapInArrow(_asked(self.structure, self.options, self.bits), "key string, i long, rank long, predecessor long, successor long")
        return met.groupBy("key", "i").agg(F.sum("rank").alias("rank"), F.max("predecessor").alias("predecessor"), F.min("successor").alias("successor"))

    def select(self, requests: DataFrame) -> DataFrame:
        """(key, k, x) from (key, k): the k-th member, from 0; without one there is no row."""
        sizes = self.rows.select("key", "part", "n")
        # a key has few parts: one for 2^bits numbers
        upto = sizes.alias("a").join(sizes.alias("b"), F.expr("a.key = b.key and b.part < a.part"), "left").groupBy("a.key", "a.part").agg(F.coalesce(F.sum("b.n"), F.lit(0)).alias("before"))
        asked = requests.groupBy("key").agg(F.collect_set("k").alias("asked"))
        met = self.rows.select("key", "part", "blob").join(upto, ["key", "part"]).join(asked, "key").select("key", "part", "blob", "before", "asked")
        return met.mapInArrow(_selected(self.structure, self.options, self.bits), "key string, k long, x long")

    def sizes(self) -> DataFrame:
        """(key, n, payload_bits, stored_bytes)."""
        return self.rows.groupBy("key").agg(F.sum("n").alias("n"), F.sum("payload_bits").alias("payload_bits"), F.sum("stored_bytes").alias("stored_bytes"))
