"""Pattern-counting indexes over sharded collections.

A shard is a set of whole documents small enough for one task. Its transform and index are built inside one Arrow call;
what is stored is one row of bytes per shard. A batch of patterns is broadcast, every shard counts it by backward search,
tasks add up the counts of their shards, and a final aggregate adds up the tasks.
"""

from __future__ import annotations

import json
from dataclasses import asdict, dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from symrank.kernels.bits import Work
from symrank.kernels.shard import LAYOUTS, UNITS, WAVELETS, ShardIndex
from symrank.kernels.vectors import BOUNDS, PROBES, STRUCTURES

from symrank.session import durable

from .prefix import exclusive

#: Text of a shard, in bytes. The build needs some 25 to 75 bytes for each.
SHARD_BYTES = 4 << 20
#: Smaller shards aren't made for the sake of parallel tasks. Shards that a task builds, one after the other.
LEAST_BYTES, TASK_SHARDS = 256 << 10, 16
#: Patterns that are broadcast at a time; a larger batch is counted in several slices, by hash.
BATCH = 1_000_000
#: Bits of plain vectors, symbols by alphabet, that a task counts in at a time.
PLAIN_BITS = 1 << 30
#: Requests for ranks that meet a shard's bytes in one row.
ASKED = 100_000
SHARD_SCHEMA = "shard long, docs long, n long, sigma long, payload_bits long, directory_bits long, info string, blob binary"


@dataclass(frozen=True)
class IndexSpec:
    structure: str = "zs"
    layout: str = "joined"
    unit: str = "char"
    width: str | int | None = None
    probe: str | None = None
    bounds: str | None = None
    sample: int | None = None
    shard_bytes: int = SHARD_BYTES
    extra: dict = field(default_factory=dict, hash=False)

    def __post_init__(self):
        for value, allowed in ((self.structure, (*STRUCTURES, *WAVELETS)), (self.layout, LAYOUTS), (self.unit, UNITS), (self.probe, (None, *PROBES)), (self.bounds, (None, *BOUNDS))):
            if value not in allowed:
                raise ValueError(f"{value!r} is none of {allowed}")
        if self.structure in WAVELETS and self.layout != "joined":
            raise ValueError("a wavelet tree has no per-symbol layout")
        if self.probe and self.structure not in ("ef_library", "ef_trimmed", "pu") or self.bounds and not self.structure.startswith("ef"):
            raise ValueError(f"{self.structure} takes no such search option")

    def options(self) -> dict:
        return {k: v for k, v in (("width", self.width), ("probe", self.probe), ("bounds", self.bounds), ("sample", self.sample)) if v is not None}

    def stored(self) -> dict:
        return {k: v for k, v in self.options().items() if k in ("probe", "bounds")}


def assign_shards(docs: DataFrame, shard_bytes: int = SHARD_BYTES, shards: int | None = None, by: str = "hash") -> DataFrame:
    """docs with a shard: by a hash of the id, as many as their bytes ask for, or by ranges of ids of about equal bytes.

    Whole documents only, so no match is cut.
    """
    if by == "range":
        sized = docs.withColumn("_bytes", F.octet_length("text"))
        return exclusive(sized, [], "doc_id", "_bytes", "_at").withColumn("shard", F.expr(f"_at div {shard_bytes}")).drop("_bytes", "_at")
    if by != "hash":
        raise ValueError(f"unknown dealing {by!r}")
    shards = shards or max(1, shard_count(docs, shard_bytes))
    return docs.withColumn("shard", F.pmod(F.xxhash64("doc_id"), F.lit(shards)))


def shard_count(docs: DataFrame, shard_bytes: int = SHARD_BYTES) -> int:
    """As many shards as the text's bytes ask for; of a small collection one for every task that could run, unless tiny; 0 for none."""
    total, n = docs.agg(F.coalesce(F.sum(F.octet_length("text")), F.lit(0)), F.count("*")).first()
    if not n:
        return 0
    wanted = min(2 * docs.sparkSession.sparkContext.defaultParallelism, -(-total // LEAST_BYTES))
    return max(1, -(-total // shard_bytes), wanted)


#: Rows of an Arrow batch that become Python strings at a time.
ROWS = 500


def texts_by_shard(batches):
    """(shard, its texts) from rows (shard, text) sorted by shard: a task holds the text of one shard at a time."""
    now, texts = None, []
    for b in batches:
        for at in range(0, len(b), ROWS):
            rows = b.slice(at, ROWS)
            for shard, text in zip(rows.column(0).to_pylist(), rows.column(1).to_pylist()):
                if shard != now and texts:
                    yield now, texts
                    texts = []
                now = shard
                texts.append(text)
    if texts:
        yield now, texts


def _built(spec: IndexSpec, texts: list[str]) -> ShardIndex:
    return ShardIndex.build(texts, spec.structure, spec.layout, spec.unit, **spec.options())


#: What a text's symbols are, for telling them apart.
SYMBOLS = {"char": str, "byte": lambda t: t.encode("utf-8", "replace"), "token": str.split}


def pieces(spec: IndexSpec, texts: list[str], most: int = PLAIN_BITS):
    """The texts, in runs that are indexed one after the other. Plain bits grow with the alphabet, so one with thousands of
    symbols asks for several runs; whole texts only, so counts add up. Of other structures there is one run."""
    todo = [texts]
    while todo:
        now = todo.pop()
        if spec.structure == "plain" and len(now) > 1:
            sizes, sigma = [len(SYMBOLS[spec.unit](t)) + 1 for t in now], 1 + len(set().union(*map(SYMBOLS[spec.unit], now)))
            if sum(sizes) * sigma > most:
                half = min(max(1, int(np.searchsorted(np.cumsum(sizes), sum(sizes) / 2))), len(now) - 1)
                todo += [now[half:], now[:half]]
                continue
        yield now


def _build(spec: IndexSpec):
    """On rows sorted by shard and id: one row of index for each shard."""

    def row_of(shard: int, docs: int, ix: ShardIndex):
        payload, directory = ix.size()
        row = [[shard], [docs], [ix.n], [ix.sigma], [payload], [directory], [json.dumps(ix.info())], [ix.dump()]]
        return pa.record_batch([pa.array(v, t) for v, t in zip(row, [pa.int64()] * 6 + [pa.string(), pa.binary()])], [c.split()[0] for c in SHARD_SCHEMA.split(", ")])

    def run(batches):
        for shard, texts in texts_by_shard(batches):
            yield row_of(shard, len(texts), _built(spec, texts))

    return run


def dealt_by_shard(docs: DataFrame, shards: int) -> DataFrame:
    """docs in partitions by shard number, whole shards each, as even as can be, sorted by shard and id."""
    parts = max(1, min(shards, max(2 * docs.sparkSession.sparkContext.defaultParallelism, -(-shards // TASK_SHARDS))))
    return docs.repartitionById(parts, F.pmod(F.col("shard"), F.lit(parts)).cast("int")).sortWithinPartitions("shard", "doc_id")


class Index:
    def __init__(self, spec: IndexSpec, shards: DataFrame, empty: bool = False, groups: DataFrame | None = None, texts: DataFrame | None = None):
        """empty: nothing was there to be built. groups: (shard, by), the group of documents that a shard holds. texts: (shard,
        text) that `shards` are built from when they are read; batches are then counted where a shard is built, and its bytes,
        many times the text for some structures, go nowhere."""
        self.spec, self.shards, self.empty, self.groups, self.texts = spec, shards, empty, groups, texts

    def opened(self, whole: bool = True):
        """(rows, function): the function makes (shard, index) one by one from Arrow batches of the rows. whole: one index a
        shard; else, where they are built, there may be several, whose counts add up."""
        spec = self.spec
        if self.texts is not None:

            def built(batches):
                for shard, texts in texts_by_shard(batches):
                    for some in [texts] if whole else pieces(spec, texts):
                        yield shard, _built(spec, some)

            return self.texts, built

        def loaded(batches):
            for b in batches:
                for shard, blob in zip(b.column(0).to_pylist(), b.column(1)):
                    yield shard, ShardIndex.load(blob.as_buffer(), spec.structure, spec.layout, spec.unit, **spec.stored())

        return self.shards.select("shard", "blob"), loaded

    @classmethod
    def build(cls, docs: DataFrame, spec: IndexSpec | None = None, shards: int | None = None, by: str | None = None) -> "Index":
        """docs: (doc_id, text), ids distinct. Null texts are left out, empty ones hold their terminator. With `by`, a column of
        docs, a shard holds documents of one group only, so that counts can be asked by group and other shards left out."""
        spec = spec or IndexSpec()
        if by is not None:
            return cls.grouped(docs, spec, by)
        kept = docs.where("text is not null").select(F.col("doc_id").cast("long").alias("doc_id"), "text")
        shards = shards or shard_count(kept, spec.shard_bytes)
        if not shards:
            return cls(spec, docs.sparkSession.createDataFrame([], SHARD_SCHEMA), True)
        dealt = dealt_by_shard(assign_shards(kept, spec.shard_bytes, shards), shards)
        texts = dealt.select("shard", "text")
        return cls(spec, texts.mapInArrow(_build(spec), SHARD_SCHEMA), texts=texts)

    @classmethod
    def grouped(cls, docs: DataFrame, spec: IndexSpec, by: str) -> "Index":
        kept = docs.where("text is not null").select(F.col("doc_id").cast("long").alias("doc_id"), "text", F.col(by).cast("string").alias("by"))
        sizes = kept.groupBy("by").agg(F.sum(F.octet_length("text")).alias("bytes"))
        # a group's shards have consecutive numbers, as many as its bytes ask for
        sizes = exclusive(sizes.withColumn("n", F.expr(f"1 + bytes div {spec.shard_bytes}")).withColumn("at", F.xxhash64("by")), [], "at", "n", "first", 48)
        sizes = durable(sizes.select("by", "first", "n"), "groups")
        count = sizes.agg(F.sum("n")).first()[0]
        if not count:
            return cls(spec, docs.sparkSession.createDataFrame([], SHARD_SCHEMA), True, sizes.selectExpr("first as shard", "by"))
        dealt = kept.join(sizes.withColumnRenamed("by", "g"), F.expr("by <=> g")).withColumn("shard", F.col("first") + F.pmod(F.xxhash64("doc_id"), F.col("n")))
        groups = sizes.select(F.explode(F.sequence("first", F.col("first") + F.col("n") - 1)).alias("shard"), "by")
        texts = dealt_by_shard(dealt.select("shard", "doc_id", "text"), count).select("shard", "text")
        return cls(spec, texts.mapInArrow(_build(spec), SHARD_SCHEMA), False, groups, texts)

    def only(self, groups: list) -> "Index":
        """The index over these groups: the others' shards are not read."""
        wanted = self.groups.where(F.col("by").isin(groups))
        return Index(self.spec, self.shards.join(F.broadcast(wanted.select("shard")), "shard", "left_semi"), self.empty, wanted)

    def count_by(self, patterns: list[str] | DataFrame) -> DataFrame:
        """(by, pattern, n): how often each pattern occurs in the documents of each group, 0 included."""
        batch = self.batch(patterns)
        held = self.shards.sparkSession.sparkContext.broadcast(sorted(r.pattern for r in batch.limit(BATCH + 1).collect()))
        if len(held.value) > BATCH:
            raise ValueError(f"by groups, at most {BATCH} patterns can be counted at a time")

        rows, opened = self.opened(whole=False)

        def run(batches):
            for shard, ix in opened(batches):
                n = ix.count(held.value)
                met = np.flatnonzero(n)
                yield pa.record_batch([pa.array([shard] * len(met), pa.int64()), pa.array([held.value[k] for k in met.tolist()], pa.string()), pa.array(n[met], pa.int64())], ["shard", "pattern", "n"])

        found = rows.mapInArrow(run, "shard long, pattern string, n long")
        found = found.join(self.groups, "shard").groupBy("by", "pattern").agg(F.sum("n").alias("n")).withColumnsRenamed({"by": "g", "pattern": "p"})
        every = self.groups.select("by").distinct().join(F.broadcast(batch))
        return every.join(found, F.expr("by <=> g and pattern = p"), "left").select("by", "pattern", F.coalesce("n", F.lit(0)).alias("n"))

    def batch(self, patterns: list[str] | DataFrame) -> DataFrame:
        """The distinct patterns, (pattern), of a list or of a DataFrame with such a column."""
        if isinstance(patterns, DataFrame):
            return durable(patterns.select("pattern").where("pattern is not null").distinct(), "batch")
        return self.shards.sparkSession.createDataFrame([(p,) for p in sorted(set(patterns))], "pattern string")

    def count(self, patterns: list[str] | DataFrame) -> DataFrame:
        """(pattern, n): how often each pattern occurs, 0 included. A list or a DataFrame with a column pattern; repeats count once.
        An index built over no documents gives no rows."""
        batch = self.batch(patterns)
        if self.empty:
            return batch.selectExpr("pattern", "0L as n").where("false")
        found = self.counted(batch).groupBy("pattern").agg(F.sum("n").alias("n"))
        return batch.join(found, "pattern", "left").select("pattern", F.coalesce("n", F.lit(0)).alias("n"))

    def counted(self, batch: DataFrame) -> DataFrame:
        """(pattern, n) with a row for each pattern that occurs in a task's shards, not yet added up.

        batch: distinct patterns. What a task emits is bounded by the patterns that it meets, not by the batch.
        """
        slices = -(-batch.count() // BATCH)
        out = None
        for k in range(max(1, slices)):
            part = batch if slices <= 1 else batch.where(F.pmod(F.xxhash64("pattern"), F.lit(slices)) == k)
            found = self.counted_slice(sorted(r.pattern for r in part.collect()))
            out = found if out is None else out.unionByName(found)
        return out

    def counted_slice(self, patterns: list[str]) -> DataFrame:
        held, (rows, opened) = self.shards.sparkSession.sparkContext.broadcast(patterns), self.opened(whole=False)

        def run(batches):
            total = None
            for _, ix in opened(batches):
                n = ix.count(held.value)
                del ix  # before the next one is there
                total = n if total is None else total + n
            if total is not None:
                met = np.flatnonzero(total)
                yield pa.record_batch([pa.array([held.value[k] for k in met.tolist()], pa.string()), pa.array(total[met], pa.int64())], ["pattern", "n"])

        return rows.mapInArrow(run, "pattern string, n long")

    def work(self, patterns: list[str]) -> DataFrame:
        """(shard, measure, value): the elementary steps that a batch takes in each shard, CPU nanoseconds among them."""
        held, (rows, opened) = self.shards.sparkSession.sparkContext.broadcast(sorted(set(patterns))), self.opened()

        def run(batches):
            for shard, ix in opened(batches):
                work = Work()
                ix.count(held.value, work)
                yield pa.record_batch([pa.array([shard] * len(work)), pa.array(list(work), pa.string()), pa.array([float(v) for v in work.values()])], ["shard", "measure", "value"])

        return rows.mapInArrow(run, "shard long, measure string, value double")

    def locality(self, patterns: list[str]) -> DataFrame:
        """(step, live, distinct_requests): how many patterns are alive and how many different ranks they ask for."""
        held, (rows, opened) = self.shards.sparkSession.sparkContext.broadcast(sorted(set(patterns))), self.opened()

        def run(batches):
            for _, ix in opened(batches):
                steps: list = []
                ix.count(held.value, None, steps)
                cols = np.array(steps, np.int64).reshape(-1, 3).T
                yield pa.record_batch([pa.array(c) for c in cols], ["step", "live", "distinct_requests"])

        found = rows.mapInArrow(run, "step long, live long, distinct_requests long")
        return found.groupBy("step").agg(F.sum("live").alias("live"), F.sum("distinct_requests").alias("distinct_requests"))

    def rank(self, requests: DataFrame) -> DataFrame:
        """(req, shard, glyph, i, rank) from (req, shard, glyph, i): occurrences of a glyph among the first i symbols of a
        shard's transform; null beyond it or without the shard. Requests meet their shard's bytes once, by a join."""
        spec = self.spec
        salts = 1 + requests.count() // ASKED
        asked = requests.groupBy("shard", F.pmod(F.xxhash64("req"), F.lit(salts)).alias("salt")).agg(F.collect_list(F.struct("req", "glyph", "i")).alias("asked"))

        def run(batches):
            for b in batches:
                for shard, blob, asked in zip(b.column(0).to_pylist(), b.column(1), b.column(2)):
                    a = {f: asked.values.field(f) for f in ("req", "glyph", "i")}
                    i, ranks = a["i"].to_numpy(), pa.nulls(len(asked), pa.int64())
                    if blob.is_valid:
                        ix = ShardIndex.load(blob.as_buffer(), spec.structure, spec.layout, spec.unit, **spec.stored())
                        codes = ix.encode(a["glyph"].to_pylist())[0][:, -1]
                        inside = (i >= 0) & (i <= ix.n)
                        ok, found = inside & (codes >= 0), np.zeros(len(i), np.int64)
                        found[ok] = ix.before(codes[ok], i[ok], Work()) - ix.c_before[codes[ok]]
                        ranks = pa.array(found, mask=~inside)
                    yield pa.record_batch([a["req"], pa.array([shard] * len(i), pa.int64()), a["glyph"], a["i"], ranks], ["req", "shard", "glyph", "i", "rank"])

        return asked.join(self.shards.select("shard", "blob"), "shard", "left").select("shard", "blob", "asked").mapInArrow(run, "req long, shard long, glyph string, i long, rank long")

    def sizes(self) -> DataFrame:
        """One row: shards, n, payload and directory bits per symbol, stored bytes."""
        per = lambda c: F.sum(c) / F.sum("n")
        return self.shards.agg(F.count("*").alias("shards"), F.sum("n").alias("n"), per("payload_bits").alias("bits_per_symbol"), per("directory_bits").alias("directory_per_symbol"), F.sum(F.octet_length("blob")).alias("bytes"))

    def save(self, path: str, mode: str = "errorifexists") -> "Index":
        """Shards as Parquet, the specification beside them as a one-row table."""
        spark = self.shards.sparkSession
        self.shards.write.mode(mode).option("parquet.block.size", 64 << 20).parquet(f"{path}/shards")
        spark.createDataFrame([(json.dumps(asdict(self.spec)),)], "spec string").coalesce(1).write.mode("overwrite").parquet(f"{path}/spec")
        return Index(self.spec, spark.read.schema(SHARD_SCHEMA).parquet(f"{path}/shards"))

    def save_table(self, name: str, buckets: int = 64) -> None:
        """Shards as a table bucketed and sorted by shard, so that joins with requests need not move it."""
        self.shards.write.mode("overwrite").bucketBy(buckets, "shard").sortBy("shard").saveAsTable(name)

    @classmethod
    def load(cls, spark: SparkSession, path: str) -> "Index":
        spec = IndexSpec(**json.loads(spark.read.parquet(f"{path}/spec").first().spec))
        return cls(spec, spark.read.schema(SHARD_SCHEMA).parquet(f"{path}/shards"))

    def append(self, docs: DataFrame, path: str, batch: int) -> None:
        """New documents as new shards under a partition of their own; the same batch written again replaces itself."""
        built = Index.build(docs, self.spec).shards
        built.write.mode("overwrite").parquet(f"{path}/shards/batch={batch}")


class SplitIndex:
    """For documents too large for a shard: pieces of `piece` characters that go on for `longest` - 1 more, and an index of
    those overlaps alone. A match that starts in an overlap is counted by its own piece too, so the overlaps' count is
    taken off. Patterns have `longest` characters at most."""

    def __init__(self, docs: DataFrame, spec: IndexSpec | None = None, piece: int = 1 << 20, longest: int = 64):
        spec = spec or IndexSpec()
        if spec.unit != "char" or not 0 < longest <= piece:
            raise ValueError("pieces are cut by characters, and longer than any pattern")
        self.longest = longest
        cut = docs.where("text is not null").select("doc_id", "text", F.explode(F.sequence(F.lit(0), F.floor(F.greatest(F.length("text") - 1, F.lit(0)) / piece))).alias("k"))
        # a piece is a document of its own to the index; its id only has to be distinct
        named = F.xxhash64("doc_id", "k").alias("doc_id")
        self.pieces = Index.build(cut.select(named, F.expr(f"substring(text, int(k * {piece} + 1), {piece + longest - 1})").alias("text")), spec)
        self.overlaps = Index.build(cut.where(F.length("text") > (F.col("k") + 1) * piece).select(named, F.expr(f"substring(text, int((k + 1) * {piece} + 1), {longest - 1})").alias("text")), spec)

    def count(self, patterns: list[str]) -> DataFrame:
        if any(not 0 < len(p) <= self.longest for p in patterns):
            raise ValueError(f"patterns have 1 to {self.longest} characters")
        batch = self.pieces.batch(patterns)
        more = self.overlaps.counted(batch).select("pattern", (-F.col("n")).alias("n"))
        found = self.pieces.counted(batch).unionByName(more).groupBy("pattern").agg(F.sum("n").alias("n"))
        return batch.join(found, "pattern", "left").select("pattern", F.coalesce("n", F.lit(0)).alias("n"))
