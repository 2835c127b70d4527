"""Compressed bitvectors as tables. A set is (bv, x) with x below m; requests are (req, bv, i) or (req, bv, k).

Each answer is a few equi-joins of requests with blocks and an expression inside the block, so a batch of requests of any
size is dealt like any other join, and a small one is broadcast by the planner.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from symrank.functions import columns as C
from symrank.functions import sizing

from .prefix import BLOCK_BITS, exclusive, ordinal, previous

GROUP = 64
#: Words, buckets or groups are numbered 2^PART_BITS at a time, in so many tasks at most.
PART_BITS, MOST_PARTS = 16, 10_000


def words(ones: DataFrame, by: list[str], x: str, length: int, owners: DataFrame) -> DataFrame:
    """(…by, word, bits, before): 64-bit words of the bit arrays, all of them up to `length`, with the ones before each."""
    held = ones.groupBy(*by, C.word_of(x).alias("word")).agg(F.bit_or(C.bit_of(x)).alias("bits"))
    every = numbered(owners, by, "word", length // 64 + 1)
    full = every.join(held, [*by, "word"], "left").withColumn("bits", F.coalesce("bits", F.lit(0)))
    return exclusive(full.withColumn("_ones", F.bit_count("bits").cast("long")), by, "word", "_ones", "before").drop("_ones")


def numbered(owners: DataFrame, by: list[str], name: str, n: int) -> DataFrame:
    """Each owner with the numbers below n, made in parts by as many tasks as those ask for."""
    last = max(0, n - 1) >> PART_BITS
    parts = owners.select(*by, F.explode(F.sequence(F.lit(0).cast("long"), F.lit(last).cast("long"))).alias("_part"))
    parts = parts.repartition(min(last + 1, MOST_PARTS), *by, "_part")
    return parts.select(*by, F.explode(F.expr(f"sequence(_part << {PART_BITS}, least({max(0, n - 1)}L, (_part + 1 << {PART_BITS}) - 1))")).alias(name))


def owners_of(ones: DataFrame) -> DataFrame:
    return ones.select("bv").distinct()


class Plain:
    def __init__(self, ones: DataFrame, m: int):
        self.m, self.table = m, words(ones, ["bv"], "x", m, owners_of(ones))

    def rank(self, requests: DataFrame) -> DataFrame:
        r = requests.withColumn("word", C.word_of("i")).join(self.table, ["bv", "word"], "left")
        return r.select("req", "bv", "i", F.coalesce(F.col("before") + C.rank_in_word("bits", F.col("i") % 64), F.lit(0)).alias("rank"))

    def select(self, requests: DataFrame) -> DataFrame:
        """(req, bv, k, x): the k-th member, null if there is none. Words are met by ranges of their running counts."""
        t = self.table.withColumn("upto", F.col("before") + F.bit_count("bits")).where("bits <> 0")
        # an equi-join: each word is listed under every group of ordinals that it overlaps
        t = t.withColumn("g", F.explode(F.sequence(F.shiftright("before", 6), F.shiftright(F.col("upto") - 1, 6))))
        r = requests.withColumn("g", F.shiftright("k", 6)).alias("r").join(t.alias("t"), F.expr("r.bv = t.bv and r.g = t.g and k >= before and k < upto"), "left")
        return r.select("r.req", "r.bv", "r.k", (F.col("word") * 64 + C.select_in_word("bits", F.col("k") - F.col("before"))).alias("x"))


    def select0(self, requests: DataFrame) -> DataFrame:
        """(req, bv, k, x): the k-th position that is no member, null if there is none below m."""
        t = self.table.withColumn("zeros", F.col("word") * 64 - F.col("before")).withColumn("upto", F.col("zeros") + 64 - F.bit_count("bits")).where("upto > zeros")
        t = t.withColumn("g", F.explode(F.sequence(F.shiftright("zeros", 6), F.shiftright(F.col("upto") - 1, 6))))
        r = requests.withColumn("g", F.shiftright("k", 6)).alias("r").join(t.alias("t"), F.expr("r.bv = t.bv and r.g = t.g and k >= zeros and k < upto"), "left")
        x = F.col("word") * 64 + C.select_in_word(F.bitwise_not("bits"), F.col("k") - F.col("zeros"))
        return r.select("r.req", "r.bv", "r.k", F.when(x < self.m, x).alias("x"))


class EliasFano:
    """Groups of GROUP buckets: members before the group, each bucket's size and sorted remainders."""

    def __init__(self, ones: DataFrame, m: int, width: str | int = "qfloor1", trim: bool = True, n: int | None = None):
        n = ones.count() if n is None else n
        self.ones, self.m, self.n, self.trim, self.ell = ones, m, n, trim, sizing.width(m, n, width)
        self.buckets = sizing.buckets(m, self.ell) if trim else max(sizing.buckets(m, self.ell), 1 << max(0, sizing.word_bits(m) - self.ell))

    def split(self) -> DataFrame:
        return self.ones.select("bv", "x", C.quotient("x", self.ell).alias("bucket"), C.remainder("x", self.ell).cast("int").alias("rem"))

    def lower(self) -> DataFrame:
        return self.split().groupBy("bv", "bucket").agg(F.sort_array(F.collect_list("rem")).alias("rem"))

    def upper(self) -> DataFrame:
        """(bv, pos): the ones of the unary upper part, one after the members of each bucket."""
        size = self.split().groupBy("bv", "bucket").agg(F.count("*").alias("size"))
        every = numbered(owners_of(self.ones), ["bv"], "bucket", self.buckets)
        full = every.join(size, ["bv", "bucket"], "left").withColumn("size", F.coalesce("size", F.lit(0)))
        return exclusive(full, ["bv"], "bucket", "size", "start").select("bv", (F.col("start") + F.col("size") + F.col("bucket")).alias("pos"))

    def upper_words(self) -> DataFrame:
        """The same as 32-bit words, (bv, word, bits)."""
        return self.upper().groupBy("bv", F.shiftright("pos", 5).alias("word")).agg(F.sum(F.shiftleft(F.lit(1).cast("long"), 0) * F.pow(F.lit(2.0), F.col("pos") % 32)).cast("long").alias("bits"))

    def directory(self) -> DataFrame:
        """(bv, bucket, start, size) of filled buckets."""
        size = self.split().groupBy("bv", "bucket").agg(F.count("*").alias("size"))
        return exclusive(size, ["bv"], "bucket", "size", "start")

    def groups(self) -> DataFrame:
        held = self.lower().select("bv", C.quotient("bucket", 6).alias("g"), F.struct((F.col("bucket") % GROUP).alias("b"), "rem").alias("e"), F.size("rem").alias("s"))
        held = held.groupBy("bv", "g").agg(F.map_from_entries(F.collect_list("e")).alias("rems"), F.sum("s").alias("s"))
        every = numbered(owners_of(self.ones), ["bv"], "g", self.buckets // GROUP + 1)
        full = every.join(held, ["bv", "g"], "left").withColumn("s", F.coalesce("s", F.lit(0)))
        return exclusive(full, ["bv"], "g", "s", "start").drop("s")

    def rank(self, requests: DataFrame, probe: str = "binary", bounds: str = "select_scan") -> DataFrame:
        """(req, bv, i, rank, compared, selects, scanned): the answer and the steps that the search options would take."""
        r = requests.withColumn("q", C.quotient("i", self.ell)).withColumn("g", C.quotient("q", 6)).join(self.groups(), ["bv", "g"], "left")
        r = r.withColumn("b", F.col("q") % GROUP).withColumn("r", C.remainder("i", self.ell).cast("int"))
        r = r.withColumn("bucket", F.coalesce(F.try_element_at("rems", F.col("b")), F.array().cast("array<int>")))
        before = F.expr("coalesce(aggregate(map_values(map_filter(rems, (k, v) -> k < b)), 0L, (s, v) -> s + size(v)), 0L)")
        r = r.withColumns({"lo": F.coalesce("start", F.lit(0)) + before, "size": F.size("bucket"), "less": F.expr("size(filter(bucket, v -> v < r))")})
        return r.select("req", "bv", "i", (F.col("lo") + F.col("less")).alias("rank"), compared(probe, self.ell).cast("long").alias("compared"), F.lit(2 if bounds == "two_select" else 1).cast("long").alias("selects"), (F.lit(0) if bounds == "two_select" else F.col("size") + 1).cast("long").alias("scanned"))

    def bits(self) -> int:
        return sizing.ef_bits(self.m, self.n, self.ell, self.trim)


def compared(probe: str, ell: int) -> "F.Column":
    """Comparisons of an in-bucket search, from columns size and less."""
    if probe == "auto":
        probe = sizing.probe_of(ell)
    if probe in ("wide", "two_level") and ell > 8:
        probe = "binary"
    scan = F.least(F.col("less") + 1, F.col("size"))
    if probe == "linear":
        return scan
    if probe == "wide":
        return F.ceil(scan / 8)
    if probe == "binary":
        return F.ceil(F.log2(F.col("size") + 1))
    if probe == "two_level":
        heads = F.ceil(F.col("size") / 16)
        passed = F.ceil(F.col("less") / 16)
        left = F.col("less") - 16 * F.greatest(passed - 1, F.lit(0))
        rest = F.least(F.col("size") - 16 * F.greatest(passed - 1, F.lit(0)), F.lit(16))
        return F.least(passed + 1, heads) + F.ceil(F.least(left + 1, rest) / 8)
    raise ValueError(f"unknown probe {probe!r}")


def width_sweep(ones: DataFrame, m: int) -> DataFrame:
    """(bv, ell, filled, bits): filled buckets and size of the zero-skipping form at every width.

    Each level is made from the one before by joining neighbours, so the work shrinks with the levels.
    """
    level = ones.select("bv", F.col("x").alias("b")).distinct()
    out = None
    for ell in range(sizing.word_bits(m) + 1):
        if ell:
            level = level.select("bv", F.shiftright("b", 1).alias("b")).distinct()
        part = level.groupBy("bv").agg(F.count("*").alias("filled")).withColumn("ell", F.lit(ell))
        out = part if out is None else out.unionByName(part)
    return out.select("bv", "ell", "filled", C.zs_bits(F.lit(m).cast("long"), "filled", "ell").alias("bits"))


def sweep_in_one_pass(ones: DataFrame, m: int) -> DataFrame:
    """The same from gaps: neighbours x < y share their bucket from the width of the highest bit in which they differ.

    One sort of the set, by blocks, and a count per level, instead of a distinct per level.
    """
    gap = previous(ones.select("bv", "x", F.col("x").alias("member")), ["bv"], "x", "member", "y")
    # a member opens a bucket at every width below that of the highest bit that differs from the member before it
    top = F.when(F.col("y").isNull(), sizing.word_bits(m) + 1).otherwise(F.length(F.bin(F.col("x").bitwiseXOR(F.col("y")))))
    levels = gap.groupBy("bv", top.alias("top")).agg(F.count("*").alias("k"))
    every = levels.select("bv", F.explode(F.expr(f"sequence(0, least(top - 1, {sizing.word_bits(m)}))")).alias("ell"), "k")
    found = every.groupBy("bv", "ell").agg(F.sum("k").alias("filled"))
    return found.select("bv", "ell", "filled", C.zs_bits(F.lit(m).cast("long"), "filled", "ell").alias("bits"))


def best_width(sweep: DataFrame) -> DataFrame:
    """(bv, ell, bits): the least size over all widths, the smaller width of equals; sizes have more than one valley."""
    return sweep.groupBy("bv").agg(F.min(F.struct("bits", "ell", "filled")).alias("s")).select("bv", "s.ell", "s.bits", "s.filled")


class ZeroSkip:
    """Words that tell filled buckets, and the bitmap of each filled bucket by its ordinal."""

    def __init__(self, ones: DataFrame, m: int, ell: int):
        self.ones, self.m, self.ell = ones, m, ell
        self.upper = words(ones.select("bv", C.quotient("x", ell).alias("b")).distinct(), ["bv"], "b", sizing.buckets(m, ell), owners_of(ones))

    def lower(self) -> DataFrame:
        """(bv, j, parts, before): bitmap of the j-th filled bucket as a map of words, ones before it; a guard closes each vector."""
        bits = self.ones.select("bv", C.quotient("x", self.ell).alias("b"), C.remainder("x", self.ell).alias("o"))
        part = bits.groupBy("bv", "b", C.word_of("o").alias("w")).agg(F.bit_or(C.bit_of("o")).alias("bits"))
        rows = part.groupBy("bv", "b").agg(F.map_from_entries(F.collect_list(F.struct("w", "bits"))).alias("parts"), F.sum(F.bit_count("bits")).alias("s"))
        rows = exclusive(ordinal(rows, ["bv"], "b", "j"), ["bv"], "b", "s", "before")
        guard = rows.groupBy("bv").agg((F.max("j") + 1).alias("j"), F.sum("s").alias("before"))
        return rows.select("bv", "j", "parts", "before").unionByName(guard, allowMissingColumns=True)

    def rank(self, requests: DataFrame) -> DataFrame:
        r = requests.withColumn("b", C.quotient("i", self.ell)).withColumn("word", C.word_of("b")).join(self.upper.withColumnRenamed("before", "filled"), ["bv", "word"], "left")
        at = F.col("b") % 64
        r = r.withColumns({"j": F.coalesce(F.col("filled") + C.rank_in_word("bits", at), F.lit(0)), "hit": F.coalesce(C.bit_in_word("bits", at), F.lit(False))}).drop("bits")
        if not self.ell:
            return r.select("req", "bv", "i", F.col("j").alias("rank"))
        r = r.join(self.lower(), ["bv", "j"], "left").withColumn("o", C.remainder("i", self.ell))
        full = F.expr("aggregate(map_values(map_filter(parts, (k, v) -> k < shiftright(o, 6))), 0L, (s, v) -> s + bit_count(v))")
        last = C.rank_in_word(F.coalesce(F.try_element_at("parts", C.word_of("o")), F.lit(0).cast("long")), F.col("o") % 64)
        return r.select("req", "bv", "i", (F.coalesce("before", F.lit(0)) + F.when(F.col("hit"), full + last).otherwise(0)).cast("long").alias("rank"))


class SplitUpper:
    """Words that tell filled buckets, segments of their sizes less one with a running sum each, and the remainders."""

    def __init__(self, ones: DataFrame, m: int, width: str | int = "qfloor1", sample: int | None = None, n: int | None = None):
        n = ones.count() if n is None else n
        self.ef = EliasFano(ones, m, width, n=n)
        self.ones, self.m, self.n, self.ell = ones, m, n, self.ef.ell
        self.sample = sample or sizing.pu_sample(n, self.ell)
        self.upper = words(ones.select("bv", C.quotient("x", self.ell).alias("b")).distinct(), ["bv"], "b", sizing.buckets(m, self.ell), owners_of(ones))

    def filled(self) -> DataFrame:
        return ordinal(self.ef.lower(), ["bv"], "bucket", "j")

    def sizes(self) -> DataFrame:
        """(bv, seg, sizes, sum_before), and a guard segment with the total."""
        s = self.filled().select("bv", F.expr(f"j div {self.sample}").alias("seg"), "j", (F.size("rem") - 1).alias("z"))
        s = s.groupBy("bv", "seg").agg(F.transform(F.sort_array(F.collect_list(F.struct("j", "z"))), lambda e: e["z"]).alias("sizes"), (F.sum("z") + F.count("*")).alias("s"))
        s = exclusive(s, ["bv"], "seg", "s", "sum_before")
        guard = s.groupBy("bv").agg((F.max("seg") + 1).alias("seg"), F.sum("s").alias("sum_before")).withColumn("sizes", F.array().cast("array<int>"))
        return s.select("bv", "seg", "sizes", "sum_before").unionByName(guard)

    def bucket_start(self, requests: DataFrame) -> DataFrame:
        """requests with j, hit and start: members before the bucket of i."""
        r = requests.withColumn("b", C.quotient("i", self.ell)).withColumn("word", C.word_of("b")).join(self.upper, ["bv", "word"], "left")
        at = F.col("b") % 64
        r = r.withColumns({"j": F.coalesce(F.col("before") + C.rank_in_word("bits", at), F.lit(0)), "hit": F.coalesce(C.bit_in_word("bits", at), F.lit(False))}).drop("bits", "before", "word")
        r = r.withColumn("seg", F.expr(f"j div {self.sample}")).join(self.sizes(), ["bv", "seg"], "left")
        inside = F.expr(f"aggregate(slice(sizes, 1, int(j % {self.sample})), 0L, (s, v) -> s + v + 1)")
        return r.withColumn("start", F.coalesce(F.col("sum_before") + inside, F.lit(0))).select(*requests.columns, "b", "j", "hit", "start")

    def rank(self, requests: DataFrame) -> DataFrame:
        r = self.bucket_start(requests).join(self.filled().select("bv", "j", "rem"), ["bv", "j"], "left").withColumn("r", C.remainder("i", self.ell).cast("int"))
        return r.select("req", "bv", "i", (F.col("start") + F.when(F.col("hit"), F.expr("size(filter(rem, v -> v < r))")).otherwise(0)).cast("long").alias("rank"))

    def bits(self) -> "F.Column":
        return C.pu_bits(F.lit(self.m), F.lit(self.n), "filled", F.lit(self.ell), F.lit(self.sample))


def with_requests(ones: DataFrame, requests: DataFrame) -> DataFrame:
    """(bv, p, x, one, req): members and requests as one table by position."""
    asked = requests.select("bv", F.col("i").alias("p"), F.lit(None).cast("long").alias("x"), F.lit(0).alias("one"), "req")
    return ones.select("bv", F.col("x").alias("p"), "x", F.lit(1).alias("one"), F.lit(None).cast("long").alias("req")).unionByName(asked)


def reference_rank(ones: DataFrame, requests: DataFrame) -> DataFrame:
    """Ranks by one running count over members and requests together, in two levels."""
    at = with_requests(ones, requests).groupBy("bv", "p").agg(F.sum("one").alias("one"))
    told = exclusive(at, ["bv"], "p", "one", "rank").select("bv", F.col("p").alias("i"), "rank")
    return requests.join(told, ["bv", "i"]).select("req", "bv", "i", "rank")


def neighbours(ones: DataFrame, requests: DataFrame, bits: int = BLOCK_BITS) -> DataFrame:
    """(req, bv, i, predecessor, successor): nearest member at or before, and at or after, each request. As-of in both
    directions, in two levels; a member at the request itself is both. A block holds positions that agree but for their
    lowest `bits`: more for sparse sets, so that blocks are few."""
    at = with_requests(ones, requests).groupBy("bv", "p").agg(F.max("x").alias("x"))
    told = previous(previous(at, ["bv"], "p", "x", "low", bits), ["bv"], "p", "x", "high", bits, back=True)
    told = told.select("bv", F.col("p").alias("i"), F.coalesce("x", "low").alias("predecessor"), F.coalesce("x", "high").alias("successor"))
    return requests.join(told, ["bv", "i"]).select("req", "bv", "i", "predecessor", "successor")


def dense_buckets(ones: DataFrame, ell: int) -> DataFrame:
    """(bv, filled, dense, largest): buckets, those smaller as bitmaps than as remainders, and the fullest."""
    s = ones.groupBy("bv", C.quotient("x", ell).alias("b")).agg(F.count("*").alias("s"))
    return s.groupBy("bv").agg(F.count("*").alias("filled"), F.count_if(F.col("s") * ell >= (1 << ell)).alias("dense"), F.max("s").alias("largest"))


def occupancy(ones: DataFrame, ell: int) -> DataFrame:
    """(bv, size, buckets): how many buckets hold how many members."""
    s = ones.groupBy("bv", C.quotient("x", ell).alias("b")).agg(F.count("*").alias("size"))
    return s.groupBy("bv", "size").agg(F.count("*").alias("buckets"))
