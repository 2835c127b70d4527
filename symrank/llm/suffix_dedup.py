"""Removal of byte strings that an earlier document holds too, by rounds of growing prefixes on sampled suffixes.

Sorting all positions of all documents by growing prefixes would move dozens of bytes for every byte of text. A
sample of positions is enough: of each threshold-long window the position whose ANCHOR-byte prefix has the least hash
(its anchor). Equal windows have equal anchors at equal offsets, so every repeat is found from there, and a twentieth
of the positions are moved. As in prefix doubling, each round is a Spark sort of the positions that are left, by a longer
prefix than before, until they are unique or the threshold is reached; names of strings are hashes here, not ranks:

1. rank by the first ANCHOR bytes: an anchor that no other document has is unique and leaves;
2. rank by the pair (anchor, whole neighbourhood that the anchor answers for): equal ones are repeats at once, in all
   documents but the first; what differs in both directions stays with one representative per neighbourhood;
3. rank by half the remaining offset to either side: unique ones leave;
4. rank by the threshold: the windows themselves, kept if an earlier document has the same.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import discard, durable

THRESHOLD, ANCHOR = 50, 20
#: Bytes of text that are hashed at a time (arrays of some words a byte should stay in the cache), and settled together.
HASHED, CHUNK = 150_000, 6_000_000
#: Neighbourhoods of HASHED bytes.
ROWS = 2_000
#: Ids of documents are broadcast up to this many.
BROADCAST_ROWS = 500_000
#: Keys that hold more than a HOT_PART of all rows, as far as every SAMPLE-th document tells, at most so many. They are dealt
#: over many tasks; which ones are found changes no result.
SAMPLE, HOT_PART, HOT_KEYS = 64, 20_000, 4_096
_POS = np.uint64(0xFFFFFF)
_DUMMY = np.int64(-1) << np.int64(63)


def mix(a: np.ndarray, b: np.ndarray, seed: int = 0) -> np.ndarray:
    x = (a ^ np.uint64(seed) if seed else a) * np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(31)
    x += b
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(29)
    return x


def prefix_hashes(buf: bytes, seed: int = 0) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of the ANCHOR- and 32-byte strings that start at each position, doubled up from eight bytes."""
    n = len(buf) - 7
    eight = np.empty(n, "<u8")
    for o in range(min(8, n)):
        eight[o::8] = np.frombuffer(buf, "<u8", count=(n - o + 7) // 8, offset=o)
    h16 = mix(eight[:-8], eight[8:], seed)
    anchor = mix(h16[:-4], eight[ANCHOR - 8 :], seed)
    return anchor, mix(h16[:-16], h16[16:], seed)


def neighbourhoods(parts: list[tuple[int, int, bytes]], threshold: int = THRESHOLD) -> list[np.ndarray]:
    """For (doc id, first byte's offset, bytes) parts: [anchor hash, neighbourhood hash, id, packed place] of every anchor.

    A place packs the first window's start, the number of windows, and the anchor's offset from that start.
    """
    none = [np.empty(0, np.int64)] * 4
    size = np.array([len(p[2]) for p in parts], np.int64)
    count = np.maximum(size - threshold + 1, 0)
    if not count.sum():
        return none
    anchor, h32 = prefix_hashes(b"".join([p[2] for p in parts]) + bytes(32))
    key = (anchor & ~_POS) | np.arange(len(anchor), dtype=np.uint64)
    wide, done = threshold - ANCHOR + 1, 1
    while 2 * done <= wide:
        key = np.minimum(key[:-done], key[done:])
        done *= 2
    if done < wide:
        key = np.minimum(key[: done - wide], key[wide - done :])
    first = np.cumsum(size) - size
    doc = np.repeat(np.arange(len(parts)), count)
    start = np.arange(len(doc)) - np.repeat(np.cumsum(count) - count, count) + first[doc]
    at = (key[start] & _POS).astype(np.int64)
    new = np.flatnonzero(np.concatenate([[True], (at[1:] != at[:-1]) | (doc[1:] != doc[:-1])]))
    windows = np.diff(np.append(new, len(at)))
    a, m, doc = start[new], at[new], doc[new]
    long = windows + threshold - 1
    # as many 32-byte strings as the longest neighbourhood needs
    steps = -(-(2 * threshold - ANCHOR) // 32)
    whole = h32[a]
    for k in range(1, steps - 1):
        whole = mix(whole, h32[a + (long - 32) * k // (steps - 1)])
    whole = mix(whole, h32[a + long - 32] + long.astype(np.uint64))
    ids = np.array([p[0] for p in parts], np.int64)[doc]
    offset = a - first[doc] + np.array([p[1] for p in parts], np.int64)[doc]
    return [anchor[m].view(np.int64), whole.view(np.int64), ids, offset << 16 | windows << 8 | (m - a)]


def settle(cols: list[np.ndarray]) -> list[np.ndarray]:
    """Within a chunk, all but the first document of equal neighbourhoods are repeats already: they are marked by a
    negated place and dealt anywhere, so a passage of very many documents is no hot key."""
    order = np.lexsort((cols[2], cols[1], cols[0]))
    h, c, ids, place = (x[order] for x in cols)
    new = np.concatenate([[True], (h[1:] != h[:-1]) | (c[1:] != c[:-1])]) if len(h) else np.empty(0, bool)
    later = ids > ids[np.flatnonzero(new)][np.cumsum(new) - 1]
    h = np.where(later, c ^ (place * np.int64(0x9E3779B97F4A7C1) + ids), h)
    return [h, c, ids, np.where(later, ~place, place)]


def _anchors(threshold: int):
    def run(batches):
        for b in batches:
            parts, held, found, total = [], 0, [], 0
            for i, text in zip(b.column(0).to_pylist(), b.column(1)):
                raw = text.as_buffer().to_pybytes() if text.is_valid else b""
                for o in range(0, max(1, len(raw) - threshold + 1), HASHED):
                    part = raw[o : o + HASHED + threshold - 1]
                    parts.append((i, o, part))
                    held += len(part)
                    if held >= HASHED:
                        found.append(neighbourhoods(parts, threshold))
                        parts, held, total = [], 0, total + held
                    if total >= CHUNK:
                        yield batch(settle([np.concatenate(c) for c in zip(*found)]))
                        found, total = [], 0
            found.append(neighbourhoods(parts, threshold))
            yield batch(settle([np.concatenate(c) for c in zip(*found)]))

    def batch(cols):
        return pa.record_batch([pa.array(c) for c in cols], ["h", "c", "id", "place"])

    return run


def _ranked(hot: list[int]):
    """On rows sorted by (h, c, id): repeats, and what must be looked at closer. A hot h is dealt over several tasks, and
    taken to have several neighbourhoods."""
    return lambda batches: ranked_rows(batches, np.array(hot, np.int64))


def ranked_rows(batches, hot: np.ndarray):
    carry = [np.empty(0, np.int64)] * 4
    for b in batches:
        h, c, ids, place = (np.concatenate([x, b.column(k).to_numpy()]) for k, x in enumerate(carry))
        if not len(h):
            continue
        group = np.concatenate([[True], h[1:] != h[:-1]])
        run = group | np.concatenate([[True], c[1:] != c[:-1]])
        starts, g = np.flatnonzero(run), np.cumsum(group) - 1
        first = ids[starts][np.cumsum(run) - 1]
        runs = np.bincount(g[starts])
        many = runs[g] > 1
        if len(hot):
            many |= np.isin(h, hot)
        mine = place != _DUMMY
        marked = (place < 0) & mine
        repeat = ((ids > first) | marked) & mine
        close = many & (ids == first) & mine & ~marked
        # the last group may go on
        last = g == g[-1]
        tail = last & (ids == first) & ~marked
        if many[-1]:
            carry = [np.array([h[-1]] * 2), np.array([~c[-1], c[-1]]), np.array([first[-1]] * 2), np.array([_DUMMY] * 2)]
        else:
            carry = [x[tail] for x in (h, c, ids, place)]
        at = np.where(marked, ~place, place)
        yield pa.record_batch([pa.array(np.concatenate([ids[k] for k in (repeat, close)])), pa.array(np.concatenate([at[k] for k in (repeat, close)])), pa.array(np.repeat([True, False], [repeat.sum(), close.sum()]))], ["id", "place", "again"])


def _sides(threshold: int):
    """The neighbourhoods to look at, each by the anchor and half the remaining offset to its left, and to its right.

    Any window starts at least half the offset before its anchor, or else ends as far behind it.
    """
    half = (threshold - ANCHOR) // 2

    def run(batches):
        for b in batches:
            ids, place, raw = [], [], []
            for i, text, places in zip(b.column(0).to_pylist(), b.column(1), b.column(2)):
                whole = text.as_buffer()
                p = np.asarray(places.values)
                ids.append(np.full(len(p), i))
                place.append(p)
                raw += [whole.slice(x, n).to_pybytes() for x, n in zip((p >> 16).tolist(), ((p >> 8 & 255) + threshold - 1).tolist())]
            for at in range(0, len(raw), ROWS):
                if at == 0:
                    ids, place = np.concatenate(ids), np.concatenate(place)
                part, i, p = raw[at : at + ROWS], ids[at : at + ROWS], place[at : at + ROWS]
                size = (p >> 8 & 255) + threshold - 1
                m = p & 255
                first = np.cumsum(size) - size + m
                h32 = prefix_hashes(b"".join(part) + bytes(48))[1]
                strings = pa.array(part, pa.binary())
                for side, ok, start in ((0, m >= half, first - half), (1, m + ANCHOR + half <= size, first)):
                    k = np.flatnonzero(ok)
                    key = mix(h32[start[k]], h32[start[k] + ANCHOR + half - 32] + np.uint64(side))
                    yield pa.record_batch([pa.array(key.view(np.int64)), pa.array(i[k]), pa.array(p[k] << 1 | side), strings.take(pa.array(k))], ["k", "id", "place", "raw"])

    return run


def _shared(hot: list[int]):
    """Of rows sorted by (k, id) those whose k has more than one id, as every hot k has; those are dealt over several tasks."""

    def run(batches):
        if not hot:
            yield from shared_rows(batches)
            return
        among, straight = np.array(hot, np.int64), []

        def rest():
            for b in batches:
                known = np.isin(b.column(0).to_numpy(), among)
                if known.any():
                    straight.append(b.filter(pa.array(known)))
                yield b.filter(pa.array(~known))

        for b in shared_rows(rest()):
            yield from straight
            straight.clear()
            yield b
        yield from straight

    return run


def shared_rows(batches):
    held: list[pa.RecordBatch] = []  # rows of the last k while it has one id
    last = None  # (k, its first id, more than one id?)
    for b in batches:
        k, ids = b.column(0).to_numpy(), b.column(1).to_numpy()
        if not len(k):
            continue
        start = np.flatnonzero(np.concatenate([[True], k[1:] != k[:-1]]))
        stop = np.append(start[1:], len(k))
        many = ids[start] != ids[stop - 1]
        goes_on = last is not None and k[0] == last[0]
        if goes_on:
            many[0] |= last[2] or ids[stop[0] - 1] != last[1]
            if many[0]:
                yield from held
        if not goes_on or many[0] or len(start) > 1:
            held = []
        yield b.filter(pa.array(np.repeat(many, stop - start)))
        if not many[-1]:
            held.append(b.slice(int(start[-1])))
        first = last[1] if goes_on and len(start) == 1 else ids[start[-1]]
        last = (k[-1], first, bool(many[-1]))


def _windows(threshold: int):
    """(k1, k2, id, s): 128 bits of every window that a shared side covers. Later documents of a chunk are settled at once."""
    half = (threshold - ANCHOR) // 2
    least = threshold - ANCHOR - half

    def run(batches):
        for b in batches:
            found, total = [], 0
            for at in range(0, len(b), ROWS):
                part = b.slice(at, ROWS)
                ids, place = part.column(1).to_numpy(), part.column(2).to_numpy()
                side, p = place & 1, place >> 1
                a, w, m = p >> 16, p >> 8 & 255, p & 255
                size = w + threshold - 1
                lo, hi = np.where(side == 0, 0, np.maximum(0, m - least)), np.where(side == 0, np.minimum(w - 1, m - half), w - 1)
                n = np.maximum(hi - lo + 1, 0)
                of = np.repeat(np.arange(len(n)), n)
                j = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n) + lo[of]
                start = (np.cumsum(size) - size)[of] + j
                buf = b"".join(part.column(3).to_pylist()) + bytes(48)
                keys = []
                for seed in (0, 0x5851F42D4C957F2D):
                    h32 = prefix_hashes(buf, seed)[1]
                    key = h32[start]
                    if threshold > 64:
                        key = mix(key, h32[start + 32], seed)
                    keys.append(mix(key, h32[start + threshold - 32], seed).view(np.int64))
                found.append([*keys, ids[of], a[of] + j])
                total += len(j)
                if total >= 500_000 or at + ROWS >= len(b):
                    cols = settle([np.concatenate(c) for c in zip(*found)])
                    yield pa.record_batch([pa.array(c) for c in cols], ["k1", "k2", "id", "s"])
                    found, total = [], 0

    return run


def _late(threshold: int):
    """Of windows sorted by (k1, k2, id) the spans of those that an earlier document has."""

    def run(batches):
        carry = None
        for b in batches:
            k1, k2, ids, s = (c.to_numpy() for c in b.columns)
            if not len(k1):
                continue
            new = np.concatenate([[True], (k1[1:] != k1[:-1]) | (k2[1:] != k2[:-1])])
            starts = np.flatnonzero(new)
            first = ids[starts]
            if carry is not None and (k1[0], k2[0]) == carry[:2]:
                first[0] = carry[2]
            carry = (k1[-1], k2[-1], first[-1])
            late = (ids > first[np.cumsum(new) - 1]) | (s < 0)
            at = np.where(s < 0, ~s, s)[late]
            yield pa.record_batch([pa.array(ids[late]), pa.array(at), pa.array(at + threshold)], ["id", "a", "b"])

    return run


def merged(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Maximal runs covered by the spans [a, b)."""
    order = np.argsort(a, kind="stable")
    a, b = a[order], np.maximum.accumulate(b[order])
    new = np.concatenate([[True], a[1:] > b[:-1]])
    return a[new], b[np.append(np.flatnonzero(new)[1:] - 1, len(a) - 1)]


def _cut(batches):
    for b in batches:
        out = []
        for text, spans in zip(b.column(1), b.column(2)):
            raw = text.as_py()
            s = spans.values
            x, y = merged(s.field(0).to_numpy(), s.field(1).to_numpy())
            kept, at = hashlib.sha256(), 0
            for p, q in zip(x.tolist(), y.tolist()):
                kept.update(raw[at:p])
                at = q
            kept.update(raw[at:])
            out.append((int((y - x).sum()), len(x), kept.hexdigest()))
        yield pa.record_batch([b.column(0), *(pa.array([o[k] for o in out], t) for k, t in ((0, pa.int64()), (1, pa.int64()), (2, pa.string())))], ["id", "n_removed", "n_spans", "kept_sha256"])


def hot_keys(rows: DataFrame, key: str) -> list[int]:
    """Keys of a sample's rows (key, id), of more than one id, with more than a HOT_PART of them."""
    counts = durable(rows.sparkSession, rows.groupBy(key).agg(F.count("*").alias("n"), F.min("id").alias("least"), F.max("id").alias("most")).where("n > 3 and least < most"), "sampled")
    total = rows.count()
    found = counts.where(F.col("n") * HOT_PART > total).orderBy(F.desc("n"), key).limit(HOT_KEYS)
    out = [r[0] for r in found.select(key).collect()]
    discard(counts)
    return out


def dealt(rows: DataFrame, key: str, other: str, hot: list[int]) -> DataFrame:
    """rows by key, hot ones by key and other, sorted by both and the id."""
    by = F.when(F.col(key).isin(hot), F.xxhash64(key, other)).otherwise(F.col(key)) if hot else F.col(key)
    return rows.repartition(by).sortWithinPartitions(*dict.fromkeys((key, other, "id")))


def repeated_spans(spark: SparkSession, texts: DataFrame, *, threshold: int = THRESHOLD) -> DataFrame:
    """Spans (id, a, b) of bytes, overlapping, that lie in `threshold`-byte strings also in a text with a smaller id.

    texts: (id, raw binary), without nulls, no text that is equal to one with a smaller id needs to be there.
    """
    if not 50 <= threshold <= 80:
        raise ValueError("anchors and places are laid out for thresholds of 50 to 80 bytes")
    schema, some = "h long, c long, id long, place long", F.pmod(F.xxhash64("id"), F.lit(SAMPLE)) == 0
    hot = hot_keys(texts.where(some).mapInArrow(_anchors(threshold), schema), "h")
    anchors = texts.mapInArrow(_anchors(threshold), schema)
    ranked = dealt(anchors, "h", "c", hot).mapInArrow(_ranked(hot), "id long, place long, again boolean")
    ranked = durable(spark, ranked, "ranked")
    asked = ranked.where("not again").groupBy("id").agg(F.collect_list("place").alias("places"))
    schema = "k long, id long, place long, raw binary"
    sides = lambda part: part.join(asked, "id").select("id", "raw", "places").mapInArrow(_sides(threshold), schema)
    hot = hot_keys(sides(texts.where(some)).select("k", "id"), "k")
    shared = dealt(sides(texts), "k", "id", hot).mapInArrow(_shared(hot), schema)
    shared = durable(spark, shared, "shared")
    windows = shared.mapInArrow(_windows(threshold), "k1 long, k2 long, id long, s long").repartition("k1").sortWithinPartitions("k1", "k2", "id")
    late = durable(spark, windows.mapInArrow(_late(threshold), "id long, a long, b long"), "late")
    discard(shared)
    return ranked.where("again").selectExpr("id", "shiftright(place, 16) as a", f"shiftright(place, 16) + (shiftright(place, 8) & 255) - 1 + {threshold} as b").unionByName(late)


def remove_repeats(spark: SparkSession, docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", threshold: int = THRESHOLD) -> DataFrame:
    """(doc_id, n_bytes, n_removed, n_spans, kept_sha256): what stays of each text without its repeated bytes.

    Texts are UTF-8 bytes, null is empty. A byte goes if a `threshold`-byte string that covers it also starts in a
    document with a smaller id; strings are judged on the input. Repeated rows of an id must have equal texts and
    give equal rows; rows with a null id lose nothing and make nothing a repeat. Extra columns are ignored.
    """
    rows = docs.select(F.col(id_col).cast("long").alias("id"), F.encode(F.coalesce(F.col(text_col), F.lit("")), "UTF-8").alias("raw"))
    sizes = durable(spark, rows.select("id", F.length("raw").cast("long").alias("n_bytes"), F.unhex(F.sha2("raw", 256)).alias("sha")), "sizes")
    firsts = sizes.where("id is not null").groupBy("sha").agg(F.min("id").alias("keep"), F.count("*").alias("n")).where("n > 1").select("sha", "keep")
    firsts = durable(spark, firsts, "firsts")
    if firsts.limit(BROADCAST_ROWS + 1).count() <= BROADCAST_ROWS:  # a text with very many copies needn't meet in one task
        firsts = F.broadcast(firsts)
    copies = durable(spark, sizes.join(firsts, "sha").where("id > keep").select("id").distinct(), "copies")
    few = copies.limit(BROADCAST_ROWS + 1).count() <= BROADCAST_ROWS
    texts = rows.where(f"id is not null and length(raw) >= {threshold}").join(F.broadcast(copies) if few else copies, "id", "left_anti")

    spans = repeated_spans(spark, texts, threshold=threshold).groupBy("id").agg(F.collect_list(F.struct("a", "b")).alias("spans"))
    spans = durable(spark, spans, "spans")
    some = spans.select("id")
    if some.limit(BROADCAST_ROWS + 1).count() <= BROADCAST_ROWS:  # most texts needn't be moved
        texts = texts.join(F.broadcast(some), "id", "left_semi")
    cut = texts.join(spans, "id").select("id", "raw", "spans").mapInArrow(_cut, "id long, n_removed long, n_spans long, kept_sha256 string")
    cut = durable(spark, cut.dropDuplicates(["id"]), "cut")
    gone = copies.selectExpr("id", "true as copy")
    gone = F.broadcast(gone) if few else gone
    whole = f"copy and n_bytes >= {threshold}"
    empty = hashlib.sha256(b"").hexdigest()
    return sizes.join(gone, "id", "left").join(cut, "id", "left").select(
        F.col("id").alias(id_col),
        "n_bytes",
        F.expr(f"case when {whole} then n_bytes else coalesce(n_removed, 0L) end").alias("n_removed"),
        F.expr(f"case when {whole} then 1L else coalesce(n_spans, 0L) end").alias("n_spans"),
        F.expr(f"case when {whole} then '{empty}' else coalesce(kept_sha256, lower(hex(sha))) end").alias("kept_sha256"),
    )
