"""Benchmark decontamination with built-in functions only.

Every document is compared with every benchmark item on all windows of the item's size, in whatever order they hold
its shingles. A window at the wanted similarity has a least number of places with shingles of the item; runs of so many
places bound the windows' starts exactly, and what has no such run is dropped before anything is moved. Windows and items get SimHash fingerprints; an index over blocks of their bits finds all
item fingerprints within the radius (one block more than bits may differ, so one block must be equal), and the exact
similarity of the weighted shingles, their multiplicities being the weights, decides.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import durable

SHINGLE, SIMILARITY = 5, 0.8
#: Bits that fingerprints may differ in. At similarity 0.8 some 10 of 64 do, give or take 3.
RADIUS = 20
#: Broadcast up to so many bytes, shuffle beyond.
BROADCAST_BYTES = 24 << 20
#: Broadcast up to this many places of shingles.
BROADCAST_PLACES = 2_000_000


def words(text) -> "F.Column":
    """Lower-case runs of letters and digits; null has none."""
    return F.array_remove(F.split(F.lower(F.coalesce(text, F.lit(""))), r"[^\p{L}\p{N}]+"), "")


def shingle_hashes(w: str, k: int) -> "F.Column":
    parts = ", ".join(f"{w}[i + {j}]" for j in range(k))
    return F.expr(f"if(size({w}) >= {k}, transform(sequence(0, size({w}) - {k}), i -> xxhash64({parts})), cast(array() as array<bigint>))")


def simhash(hashes: str) -> "F.Column":
    """A bit is 1 if set in over half of the hashes. Up to 127 hashes are counted for eight bits at once, a byte for each."""
    plain = f"aggregate(sequence(0, 63), 0L, (x, b) -> x | if(2 * size(filter({hashes}, h -> getbit(h, b) = 1)) > size({hashes}), shiftleft(1L, b), 0L))"
    eights = f"transform(sequence(0, 7), j -> aggregate({hashes}, 0L, (x, h) -> x + (shiftrightunsigned(h, j) & {0x0101010101010101}L)))"
    bits = f"aggregate({eights}, struct(0L as f, 0 as j), (x, c) -> struct(x.f | " + " | ".join(f"if(2 * (shiftrightunsigned(c, {8 * b}) & 255) > size({hashes}), shiftleft({1 << 8 * b}L, x.j), 0L)" for b in range(8)) + " as f, x.j + 1 as j), x -> x.f)"
    return F.expr(f"if(size({hashes}) <= 127, {bits}, {plain})")


def blocks(bits: int) -> list[tuple[int, int]]:
    """(first bit, width) of the blocks: 64 bits dealt as evenly as possible."""
    edge = [64 * i // bits for i in range(bits + 1)]
    return [(a, b - a) for a, b in zip(edge, edge[1:])]


def block_keys(fp: str, n: int) -> "F.Column":
    return F.expr("array(" + ", ".join(f"struct({i} as block, shiftrightunsigned({fp}, {a}) & {(1 << w) - 1}L as part)" for i, (a, w) in enumerate(blocks(n))) + ")")


def window_starts(places: str, m: str, d: str, need: str) -> str:
    """Starts, of the windows of m among d shingles, that have `need` of the sorted places inside; 0 if d is m at most."""
    lo, hi = f"greatest(0, {places}[i + {need} - 1] - {m} + 1)", f"least({places}[i], {d} - {m})"
    runs = f"filter(sequence(0, size({places}) - {need}), i -> {lo} <= {hi})"
    return f"case when {d} <= {m} then array(0) when size({places}) < {need} then cast(array() as array<int>) else array_distinct(flatten(transform({runs}, i -> sequence({lo}, {hi})))) end"


def small(df: DataFrame, size: str) -> DataFrame:
    """df, to be broadcast if its rows' sizes in bytes, an SQL expression, add up to little. df must be cheap to read twice."""
    return F.broadcast(df) if (df.selectExpr(f"sum({size})").first()[0] or 0) <= BROADCAST_BYTES else df


def benchmark_matches(spark: SparkSession, docs: DataFrame, items: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", item_id: str = "item_id", item_text: str = "text", shingle: int = SHINGLE, similarity: float = SIMILARITY, radius: int = RADIUS) -> DataFrame:
    """(doc_id, item_id, similarity, bits, first_word, n_windows), one row per document and item that it holds.

    A document holds an item if a window of the item's size (the whole document if it is shorter) has a
    fingerprint within `radius` bits of the item's and a weighted shingle similarity of at least `similarity`.
    Texts of fewer than `shingle` words are one shingle; items without words match nothing. The row tells the best
    window, the first of equals, and how many windows pass. Null texts are empty, a null id is a document of its
    own, repeated rows count once, extra columns are ignored; without items or documents there are no rows.
    """
    if not 0 < similarity <= 1 or not 0 <= radius < 64:
        raise ValueError("similarity must be in (0, 1] and radius in [0, 63]")
    w = items.select(F.col(item_id).alias("item"), words(F.col(item_text)).alias("iw")).where("size(iw) > 0").withColumn("k", F.least(F.lit(shingle), F.size("iw")))
    w = w.selectExpr("item", "iw", "k", "size(iw) - k + 1 as m")
    parts = None
    for k in range(1, shingle + 1):
        part = w.where(F.col("k") == k).withColumn("ih", shingle_hashes("iw", k))
        parts = part if parts is None else parts.unionByName(part)
    grams_of = lambda c: F.expr(f"if(size({c}) < k, array({c}[0]), transform(sequence(0, size({c}) - k), i -> concat_ws(' ', slice({c}, i + 1, k))))")
    index = durable(spark, parts.withColumns({"ifp": simhash("ih"), "b": grams_of("iw")}), "items")
    sizes = sorted(r.k for r in index.select("k").distinct().collect())  # at most `shingle` values
    grams = small(durable(spark, index.selectExpr("item", "k", "m", "posexplode(ih) as (q, h)"), "grams"), "60 + length(string(item))")
    text = docs.select(F.col(id_col).alias("id"), words(F.col(text_col)).alias("w"))

    found = None
    for k in sizes:
        at = text.select("id", F.posexplode(shingle_hashes("w", k)).alias("p", "h")).join(grams.where(F.col("k") == k).drop("k"), "h")
        # each window over the threshold, and each shorter document, has that many places with shingles of the item at least
        part = at.groupBy("id", "item", "m").agg(F.sort_array(F.collect_set("p")).alias("places")).withColumn("need", F.ceil(F.col("m") * F.lit(similarity) - 1e-9).cast("int"))
        part = part.where("size(places) >= need and exists(sequence(0, greatest(0, size(places) - need)), i -> get(places, i + need - 1) - places[i] < m)")
        part = part.select("id", F.lit(k).alias("k"), "m", "places")
        found = part if found is None else found.unionByName(part)
    if found is None:
        return docs.sparkSession.createDataFrame([], schema(docs, items, id_col, item_id))
    hits = durable(spark, found.groupBy("id").agg(F.collect_set(F.struct("k", "m", "places")).alias("asked")), "hits")

    # an int for each place, some for each row
    size = hits.selectExpr("sum(aggregate(asked, 10L, (x, a) -> x + size(a.places)))").first()[0] or 0
    both = text.alias("t").join(F.broadcast(hits.withColumnRenamed("id", "hit")) if size <= BROADCAST_PLACES else hits.withColumnRenamed("id", "hit"), F.expr("id <=> hit"))
    windows = None
    for k in sizes:
        # of m shingles each, so the similarity is shared / (2 m - shared)
        starts = window_starts("a.places", "a.m", f"(size(w) - {k - 1})", f"cast(ceil(a.m * {2 * similarity / (1 + similarity)!r}D - 1e-9D) as int)")
        part = both.selectExpr("id", f"explode(flatten(transform(filter(asked, a -> a.k = {k}), a -> transform({starts}, s -> struct(a.m as m, s as start, slice(w, s + 1, a.m + {k - 1}) as ww))))) as x")
        part = part.selectExpr("id", f"{k} as k", "x.m", "x.start", "x.ww").withColumn("wh", shingle_hashes("ww", k))
        windows = part if windows is None else windows.unionByName(part)
    windows = windows.dropDuplicates(["id", "k", "m", "start", "ww"]).withColumns({"wfp": simhash("wh"), "a": grams_of("ww"), "window": F.monotonically_increasing_id()}).drop("ww", "wh")
    windows = durable(spark, windows, "windows")  # else each use of a fingerprint makes it anew, and each number is another
    keyed = durable(spark, index.select("item", "k", "m", "ifp", F.explode(block_keys("ifp", radius + 1)).alias("key")), "blocks")
    # only fingerprints go through the blocks
    near = windows.select("window", "k", "m", "wfp", F.explode(block_keys("wfp", radius + 1)).alias("key")).join(small(keyed, "80 + length(string(item))"), ["k", "m", "key"])
    near = near.withColumn("bits", F.expr("bit_count(wfp ^ ifp)")).where(F.col("bits") <= radius)
    # a pair within the radius is met once for each equal block; the first of them counts
    first = " ".join(f"when (wfp & {hex_mask(a, n)}) = (ifp & {hex_mask(a, n)}) then {i}" for i, (a, n) in enumerate(blocks(radius + 1)))
    near = near.where(F.expr(f"key.block = case {first} end")).select("window", "item", "bits")
    near = near.join(windows.select("window", "id", "start", "a"), "window").join(small(index.select("item", "b"), "60 + length(string(item)) + length(concat_ws(' ', b))"), "item")
    shared = "if(size(array_distinct(b)) = size(b), size(array_intersect(a, b)), aggregate(array_distinct(a), 0, (x, g) -> x + least(size(filter(a, y -> y = g)), size(filter(b, y -> y = g)))))"
    near = near.withColumn("both", F.expr(shared)).withColumn("similarity", F.expr("both / (size(a) + size(b) - both)"))
    near = near.where(F.col("similarity") >= F.lit(similarity) - 1e-12)
    best = near.groupBy("id", "item").agg(F.max(F.struct("similarity", (-F.col("start")).alias("start"), (-F.col("bits")).alias("bits"))).alias("best"), F.count("*").alias("n_windows"))
    return best.selectExpr(f"id as {id_col}", f"item as {item_id}", "best.similarity", "-best.bits as bits", "cast(-best.start as bigint) as first_word", "n_windows")


def hex_mask(first: int, width: int) -> str:
    v = ((1 << width) - 1) << first
    return f"{v - (1 << 64)}L" if v == 1 << 63 else (f"{v - (1 << 64)}L" if v >> 63 else f"{v}L")


def schema(docs: DataFrame, items: DataFrame, id_col: str, item_id: str) -> str:
    return f"{id_col} {docs.schema[id_col].dataType.simpleString()}, {item_id} {items.schema[item_id].dataType.simpleString()}, similarity double, bits int, first_word bigint, n_windows bigint"
