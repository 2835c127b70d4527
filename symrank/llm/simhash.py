"""SimHash near-dedup by a self-join of the binary trie of fingerprints.

Fingerprints that differ in at most two bits agree in at least one of three blocks of bits. So the trie is laid
out three times, each time with another block on top; one task then holds the subtrie under one block value,
walks pairs of its nodes together, adds up the bits in which they differ, and prunes pairs past the budget.
A subtrie with too many fingerprints is dealt out by pairs of its nodes some levels deeper.
"""

from __future__ import annotations

from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import components, durable, slices, tidy

SHINGLE, SEED, RADIUS = 3, 42, 2
#: (rotation to the left, bits on top) of each layout of the trie.
BLOCKS = ((0, 22), (22, 21), (43, 21))
#: A subtrie with more fingerprints is dealt out by node pairs DEEPER levels below.
SUBTRIE, DEEPER = 20_000, 8
#: Node pairs with at most this many pairs of fingerprints are compared outright.
LEAF = 16
#: Bytes of text that are taken apart together.
TEXT_BYTES = 4 << 20


def fingerprint(text: str | None, shingle: int = SHINGLE) -> int:
    """64-bit fingerprint: a bit is 1 if set in over half the XXH64 of the shingles, repeats included; no words: 0."""
    words = (text or "").encode("utf-8", "replace").lower().split()
    if not words:
        return 0
    line = b" ".join(words)
    ends = np.cumsum([len(w) + 1 for w in words])
    starts, ends = (ends - [len(w) + 1 for w in words]).tolist(), (ends - 1).tolist()
    spans = zip(starts, ends[shingle - 1 :]) if len(words) >= shingle else [(0, len(line))]
    digest = xxhash.xxh64_intdigest
    h = np.array([digest(line[a:b], SEED) for a, b in spans], np.uint64)
    total = np.zeros(64, np.int64)
    for i in range(0, len(h), 1 << 14):
        total += np.unpackbits(h[i : i + (1 << 14)].astype(">u8").view(np.uint8).reshape(-1, 8), axis=1).sum(0, dtype=np.int64)
    return int(np.packbits(2 * total > len(h)).view(">u8")[0])


def _fingerprints(batches):
    for b in batches:
        for part in slices(b, 1, TEXT_BYTES):
            out = np.array([fingerprint(t) for t in part.column(1).to_pylist()], np.uint64).view(np.int64)
            yield pa.record_batch([part.column(0).cast(pa.int64()), pa.array(out)], ["id", "fp"])
    tidy()


def close_pairs(values: np.ndarray, pairs: np.ndarray, depth: int, radius: int) -> tuple[np.ndarray, np.ndarray]:
    """Index pairs of the values at most `radius` bits apart.

    values: sorted within each node. pairs: columns (lo, hi, lo, hi, bits that differ so far) of nodes that share
    their first `depth` bits but for those counted.
    """
    found: list[tuple[np.ndarray, np.ndarray]] = []
    while len(pairs):
        a0, a1, b0, b1, err = pairs.T
        size = (a1 - a0) * (b1 - b0)
        leaf = (size <= LEAF) | (depth >= 64)
        if leaf.any():
            small = pairs[leaf]
            n = size[leaf]
            of = np.repeat(np.arange(len(small)), n)
            at = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
            width = (small[:, 3] - small[:, 2])[of]
            i, j = small[of, 0] + at // width, small[of, 2] + at % width
            ok = (i < j) | (small[of, 0] != small[of, 2])
            i, j = i[ok], j[ok]
            near = np.bitwise_count(values[i] ^ values[j]) <= radius
            found.append((i[near], j[near]))
            pairs = pairs[~leaf]
            if not len(pairs):
                break
            a0, a1, b0, b1, err = pairs.T
        ones = np.concatenate([[0], np.cumsum((values >> np.uint64(63 - depth)) & np.uint64(1))]).astype(np.int64)
        a, b = a1 - (ones[a1] - ones[a0]), b1 - (ones[b1] - ones[b0])
        same = a0 == b0
        kids = [np.stack(x, 1) for x in ((a0, a, b0, b, err), (a, a1, b, b1, err), (a0, a, b, b1, err + 1))]
        kids.append(np.stack((a, a1, b0, b, err + 1), 1)[~same])
        pairs = np.concatenate(kids)
        pairs = pairs[(pairs[:, 4] <= radius) & (pairs[:, 0] < pairs[:, 1]) & (pairs[:, 2] < pairs[:, 3])]
        pairs = pairs[(pairs[:, 0] != pairs[:, 2]) | (pairs[:, 1] - pairs[:, 0] > 1)]
        depth += 1
    if not found:
        return np.empty(0, np.int64), np.empty(0, np.int64)
    return tuple(np.concatenate(x) for x in zip(*found))


def forest(i: np.ndarray, j: np.ndarray) -> tuple[list[int], list[int]]:
    """Of the links, as few as connect the same nodes."""
    up: dict[int, int] = {}

    def root(x: int) -> int:
        while (p := up.get(x, x)) != x:
            up[x] = up.get(p, p)
            x = up[x]
        return x

    kept: tuple[list[int], list[int]] = ([], [])
    for x, y in zip(i.tolist(), j.tolist()):
        a, b = root(x), root(y)
        if a != b:
            up[max(a, b)] = min(a, b)
            kept[0].append(x)
            kept[1].append(y)
    return kept


def _links(radius: int):
    """On partitions sorted by (block, top, lo, hi, value): the links within each group, as a forest."""

    def solve(rows):
        block, top, lo, hi, value, rep = rows
        cuts = changes(rows)
        start, end = np.append(0, cuts), np.append(cuts, len(block))
        out: tuple[list, list] = ([], [])
        for deep in (False, True):
            for b, (_, bits) in enumerate(BLOCKS):
                pick = (block[start] == b) & ((lo[start] >= 0) == deep) & (end - start > 1)
                s, e = start[pick], end[pick]
                if deep:
                    child = (value >> np.uint64(64 - bits - DEEPER)) & np.uint64((1 << DEEPER) - 1)
                    far = np.append(0, np.cumsum(child != lo.astype(np.uint64)))
                    mid, own = e - (far[e] - far[s]), lo[s] == hi[s]
                    err = np.bitwise_count((lo[s] ^ hi[s]).astype(np.uint64)).astype(np.int64)
                    pairs = np.stack((s, np.where(own, e, mid), np.where(own, s, mid), e, err), 1)
                    pairs = pairs[(pairs[:, 0] < pairs[:, 1]) & (pairs[:, 2] < pairs[:, 3])]
                else:
                    pairs = np.stack((s, e, s, e, np.zeros_like(s)), 1)
                i, j = forest(*close_pairs(value, pairs, bits + DEEPER * deep, radius))
                out[0].extend(rep[i].tolist())
                out[1].extend(rep[j].tolist())
        return pa.record_batch([pa.array(out[0], pa.int64()), pa.array(out[1], pa.int64())], ["a", "b"])

    def changes(rows):
        return np.logical_or.reduce([c[1:] != c[:-1] for c in rows[:4]]).nonzero()[0] + 1

    def run(batches):
        held = None
        for batch in batches:
            cols = [batch.column(k).to_numpy(zero_copy_only=False) for k in range(6)]
            cols[4] = cols[4].view(np.uint64) ^ np.uint64(1 << 63)  # stored so that signed order is trie order
            held = cols if held is None else [np.concatenate(x) for x in zip(held, cols)]
            if len(held[0]) >= 100_000 and len(at := changes(held)):
                yield solve([x[: at[-1]] for x in held])
                held = [x[at[-1] :] for x in held]
        if held is not None and len(held[0]):
            yield solve(held)

    return run


def trie_links(spark: SparkSession, prints: DataFrame, *, radius: int = RADIUS, subtrie: int = SUBTRIE) -> DataFrame:
    """Links (a, b) between ids of distinct fingerprints, (id, fp), that connect all within `radius` bits."""
    if radius >= len(BLOCKS):
        raise ValueError("with three blocks the radius is 2 at most")
    rotate = lambda r: "fp" if r == 0 else f"shiftleft(fp, {r}) | shiftrightunsigned(fp, {64 - r})"
    layouts = ", ".join(f"named_struct('block', {b}, 'bits', {bits}, 'value', {rotate(r)})" for b, (r, bits) in enumerate(BLOCKS))
    rows = prints.selectExpr("id", f"inline(array({layouts}))").selectExpr("block", "shiftrightunsigned(value, 64 - bits) as top", "bits", "value", "id")
    full = rows.groupBy("block", "top").count().where(F.col("count") > subtrie).select("block", "top", F.lit(True).alias("full"))
    full = durable(spark, full, "subtries")
    # most often there is none, and then nothing needs to be joined
    if full.isEmpty():
        dealt = rows.selectExpr("block", "top", "-1 as lo", "-1 as hi", "value", "id")
    else:
        masks = ", ".join(str(sum(1 << k for k in ks)) for n in range(radius + 1) for ks in combinations(range(DEEPER), n))
        tagged = rows.join(full, ["block", "top"], "left")
        child = f"cast(shiftrightunsigned(value, 64 - bits - {DEEPER}) & {(1 << DEEPER) - 1} as int)"
        deep = tagged.where("full").withColumn("c", F.expr(child)).selectExpr("block", "top", f"explode(transform(array({masks}), m -> c ^ m)) as d", "c", "value", "id")
        dealt = tagged.where("full is null").selectExpr("block", "top", "-1 as lo", "-1 as hi", "value", "id").unionByName(deep.selectExpr("block", "top", "least(c, d) as lo", "greatest(c, d) as hi", "value", "id"))
    dealt = dealt.selectExpr("block", "top", "lo", "hi", "value ^ (-9223372036854775807L - 1L) as value", "id")
    dealt = dealt.repartition("block", "top", "lo", "hi").sortWithinPartitions("block", "top", "lo", "hi", "value")
    return dealt.mapInArrow(_links(radius), "a long, b long")


def near_duplicates(spark: SparkSession, docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", radius: int = RADIUS, subtrie: int = SUBTRIE) -> DataFrame:
    """One row per document: (doc_id, fingerprint as 16 hex digits, component_id).

    Documents whose fingerprints differ in at most `radius` bits are linked; component_id is the smallest id
    reachable over links. Null and empty texts have fingerprint zero and are linked like any other. Repeated rows
    give repeated rows; a null id belongs to the component of its fingerprint. Extra columns are ignored; an empty
    table gives no rows.
    """
    prints = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text")).mapInArrow(_fingerprints, "id long, fp long")
    prints = durable(spark, prints, "fingerprints")
    distinct = durable(spark, prints.groupBy("fp").agg(F.min("id").alias("id"), F.count("*").alias("n")), "distinct")
    # a null id can't name a node; its fingerprint takes part only beside documents that have one
    links = trie_links(spark, distinct.where("id is not null").select("id", "fp"), radius=radius, subtrie=subtrie)
    found = components(spark, links, "a", "b")
    moved = distinct.join(found, distinct.id == found.node, "left").where("n > 1 or component is not null").selectExpr("fp", "coalesce(component, id) as component")
    moved = durable(spark, moved, "moved")
    if moved.count() <= BROADCAST_ROWS:
        moved = F.broadcast(moved)
    return prints.join(moved, "fp", "left").select(F.col("id").alias(id_col), F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), F.coalesce("component", "id").alias("component_id"))


#: Fingerprints with a component of their own to look up are broadcast up to this many rows of 16 bytes.
BROADCAST_ROWS = 200_000
